"""The pipeline's stages, one after the other, against what each promises of its own input."""

from flowlake import _tokenizer_assets
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from flowlake.llm import language, minhash, mixing, secrets


def test_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    stage = dict(corpus_pipeline.STAGES)
    folder = f"{spark.conf.get('spark.checkpoint.dir')}/stages"

    def kept(name, rows):
        stage[name](spark, rows, data).write.mode("overwrite").parquet(f"{folder}/{name}")
        return spark.read.parquet(f"{folder}/{name}")

    known = kept("language", docs)
    assert known.columns == docs.columns and known.count() >= 0.95 * docs.where("text rlike '[A-Za-z]'").count()
    assert known.where("text is null or not text rlike '[\\\\p{L}]'").count() == 0
    assert known.exceptAll(docs).count() == 0 and language.keep_known(known).count() > 0

    single = kept("near_dedup", known)
    classes = minhash.classes(known)
    assert single.columns == docs.columns
    assert sorted(r.doc_id for r in single.select("doc_id").collect()) == sorted(r.component_id for r in classes.select("component_id").distinct().collect())

    clean = kept("secrets", single)
    assert clean.columns == docs.columns and clean.count() == single.count()
    assert secrets.scan(clean).where("n_access + n_hex > 0").count() == 0
    same = single.join(secrets.scan(single).where("spans = ''").select("doc_id"), "doc_id", "left_semi").select("doc_id", "text")
    assert same.exceptAll(clean.select("doc_id", "text")).count() == 0

    mixed = kept("mixing", clean)
    assert mixed.columns == docs.columns and mixed.distinct().exceptAll(clean.distinct()).count() == 0
    assert mixed.groupBy("doc_id").count().agg(F.max("count")).first()[0] <= mixing.MOST

    encoded = kept("encoding", mixed).select("doc_id", "ids", "decoded").distinct().collect()
    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    text = {r.doc_id: r.text for r in mixed.collect()}
    assert {r.doc_id for r in encoded} == set(text)
    for r in encoded:
        ids = lib.encode(text[r.doc_id] or "", add_special_tokens=False).ids
        assert list(r.ids) == ids and r.decoded == lib.decode(ids, skip_special_tokens=False)
