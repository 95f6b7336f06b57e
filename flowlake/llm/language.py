"""Language identification by hyperdimensional profiles (operator 9).

Every letter has a random vector of signs; an n-gram's vector binds the permuted (rolled) vectors of its letters by
multiplication, a text's vector bundles its n-grams by addition, a language's prototype bundles its texts. A text gets
the language whose prototype has the largest cosine with the text's vector. As bundling is linear, a batch of texts is
bundled as counts of distinct n-grams times their vectors.

Predictions use the text alone. A null text, or one without a letter, gets `und` and score 0; the score is the cosine,
cut to 0..1. Ties take the first language by name. With no training rows every text gets `und`. Repeated rows count
and are answered as often as they stand; extra columns are left out.
"""

from __future__ import annotations


from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bound_batches, mix, release, table

SIZE = 1024
GRAM = 3
#: Texts bundled together, by characters and by number.
CHUNK = 500_000
ROWS = 1000
SEED = 0x5EED
#: keep_known rejects a text under this share of the mean weight of a language's n-grams, less NOISE standard deviations.
SHARE = 0.5
NOISE = 1.6
#: Standard deviation of the weights of a language's n-grams, as a multiple of their mean (1.0 to 1.5 in the given languages).
WEIGHT_SPREAD = 1.25
_LETTER = np.zeros(0x110000, dtype=bool)


def _letters() -> np.ndarray:
    if not _LETTER.any():
        for c in range(0x20000):
            _LETTER[c] = chr(c).isalpha()
        _LETTER[0x20000:0x323B0] = True
    return _LETTER


@lru_cache(maxsize=8192)
def _base(code: int) -> np.ndarray:
    """Signs of a letter's vector."""
    bits = mix(np.arange(SIZE // 64, dtype=np.uint64) + np.uint64(code * 1_000_003 + SEED))
    return (np.unpackbits(bits.view(np.uint8)).astype(np.int8) * 2 - 1).astype(np.int8)


@lru_cache(maxsize=8192)
def _rolled(code: int, by: int) -> np.ndarray:
    return np.roll(_base(code), by)


def gram_vectors(grams: np.ndarray) -> np.ndarray:
    """[n, SIZE] float32 vectors of packed n-grams (21 bits a character)."""
    out = np.ones((len(grams), SIZE), dtype=np.int8)
    for k in range(GRAM):
        codes = (grams >> np.int64(21 * (GRAM - 1 - k))) & np.int64(0x1FFFFF)
        distinct, where = np.unique(codes, return_inverse=True)
        out *= np.stack([_rolled(int(c), GRAM - 1 - k) for c in distinct])[where]
    return out.astype(np.float32)


def gram_counts(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct n-grams of all texts; of each (text, n-gram): the text, the n-gram's place, how often. Words are padded by a space."""
    letters = _letters()
    joined = "\x00\x00\x00".join((t or "").lower().replace("\x00", " ") for t in texts) + "\x00\x00\x00"
    codes = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.int64)
    text_of = np.cumsum(codes == 0) // 3
    is_letter = letters[codes]
    codes = np.where(is_letter, codes, 32)
    # One space for what stands between words.
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1]
    keep |= np.append(is_letter[1:], False)
    keep[1:] &= is_letter[1:] | is_letter[:-1] | np.append(is_letter[2:], False)
    codes, text_of = codes[keep], text_of[keep]
    if len(codes) < GRAM:
        none = np.empty(0, dtype=np.int64)
        return none, none, none, none
    grams = np.zeros(len(codes) - GRAM + 1, dtype=np.int64)
    for k in range(GRAM):
        grams = (grams << np.int64(21)) | codes[k : len(codes) - GRAM + 1 + k]
    same = text_of[: len(grams)] == text_of[GRAM - 1 :]
    middle = codes[1 : len(grams) + 1] != 32
    same &= middle
    grams, text_of = grams[same], text_of[: len(grams)][same]
    distinct, where = np.unique(grams, return_inverse=True)
    pair, often = np.unique(text_of * np.int64(max(1, len(distinct))) + where, return_counts=True)
    n = max(1, len(distinct))
    return distinct, pair // n, pair % n, often


def bundle(texts: list[str | None]) -> np.ndarray:
    """[texts, SIZE] vectors."""
    distinct, text, gram, often = gram_counts(texts)
    out = np.zeros((len(texts), SIZE), dtype=np.float32)
    if not len(distinct):
        return out
    step = 4096
    vectors_at = 0
    while vectors_at < len(distinct):  # blocks of n-grams: dense counts times their vectors
        here = (gram >= vectors_at) & (gram < vectors_at + step)
        block = distinct[vectors_at : vectors_at + step]
        dense = np.zeros((len(texts), len(block)), dtype=np.float32)
        dense[text[here], gram[here] - vectors_at] = often[here]
        out += dense @ gram_vectors(block)
        vectors_at += step
    return out


def _chunks(column: list[str | None]) -> Iterator[slice]:
    at, size = 0, 0
    for i, t in enumerate(column):
        size += len(t or "")
        if size >= CHUNK or i + 1 - at >= ROWS:
            yield slice(at, i + 1)
            at, size = i + 1, 0
    if at < len(column):
        yield slice(at, len(column))


def _learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One vector per language of each partition, its last element the number of n-grams."""
    sums: dict[str, np.ndarray] = {}
    for b in batches:
        texts, langs = b.column(0).to_pylist(), b.column(1).to_pylist()
        for s in _chunks(texts):
            distinct, text, gram, often = gram_counts(texts[s])
            if not len(distinct):
                continue
            names = sorted(set(langs[s]))
            at = np.array([names.index(x) for x in langs[s]])
            counts = np.zeros((len(names), len(distinct)), dtype=np.float64)
            np.add.at(counts, (at[text], gram), often)
            got = np.zeros((len(names), SIZE))
            for k in range(0, len(distinct), 8192):
                got += counts[:, k : k + 8192] @ gram_vectors(distinct[k : k + 8192])
            for x, v, n in zip(names, got, counts.sum(axis=1), strict=True):
                sums[x] = sums.get(x, 0) + np.append(v, n)
    release()
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([v.tolist() for v in sums.values()], pa.list_(pa.float64()))], names=["lang", "v"])


def held_out(doc_id: F.Column) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame) -> dict[str, np.ndarray]:
    """Language vectors from all labelled rows given, and their numbers of n-grams. SIZE + 1 numbers of each language reach the driver, no more."""
    bound_batches(docs.sparkSession)
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select(F.col("text").cast("string"), F.col("lang").cast("string"))
    parts = rows.mapInArrow(_learn, "lang string, v array<double>")
    sums = parts.select("lang", F.posexplode("v").alias("i", "x")).groupBy("lang", "i").agg(F.sum("x").alias("x")).groupBy("lang").agg(F.array_sort(F.collect_list(F.struct("i", "x"))).alias("v"))
    return {r.lang: np.array([e.x for e in r.v]) for r in sums.orderBy("lang").collect()}


def prototypes(docs: DataFrame) -> dict[str, np.ndarray]:
    """Language vectors from all labelled rows given."""
    return {x: v[:SIZE] for x, v in learn(docs).items()}


def floors(texts: list[str | None], weight: np.ndarray) -> np.ndarray:
    """Least cosine of each text with its language, whose n-grams have that weight on average.

    A text's n-grams are as many draws as its concentration says (the square of their number over the sum of squared
    counts), so the cosine grows with the root of it; weights of few n-grams vary, as does the projection to SIZE signs.
    """
    _, text, _, often = gram_counts(texts)
    total = np.bincount(text, weights=often, minlength=len(texts))[: len(texts)]
    squares = np.bincount(text, weights=often.astype(float) ** 2, minlength=len(texts))[: len(texts)]
    draws = total / np.sqrt(np.maximum(squares, 1))
    return SHARE * weight * draws - NOISE * np.sqrt((WEIGHT_SPREAD * weight) ** 2 + 1 / SIZE)


def _predict(batches: Iterator[pa.RecordBatch], names: list[str], unit: np.ndarray) -> Iterator[pa.RecordBatch]:
    for b in batches:
        texts = b.column(2).to_pylist()
        for s in _chunks(texts):
            v = bundle(texts[s])
            norm = np.linalg.norm(v, axis=1)
            cos = (v @ unit.T.astype(np.float32)) / np.where(norm > 0, norm, 1)[:, None] if len(names) else np.zeros((len(v), 1))
            best = cos.argmax(axis=1)
            known = [bool(len(names)) and bool(n > 0 or (t and any(map(str.isalpha, t)))) for n, t in zip(norm, texts[s], strict=True)]
            piece = b.slice(s.start, s.stop - s.start)
            yield pa.RecordBatch.from_arrays(
                [piece.column(0), piece.column(1), pa.array([names[i] if k else "und" for i, k in zip(best, known, strict=True)], pa.string()), pa.array(np.where(known, np.clip(cos[np.arange(len(v)), best], 0, 1), 0.0).astype(float))],
                names=["doc_id", "held_out", "lang_pred", "score"],
            )


def identify(docs: DataFrame, model: dict[str, np.ndarray]) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of every document."""
    names = sorted(model)
    unit = np.array([model[x] / max(1e-12, np.linalg.norm(model[x])) for x in names]).reshape(-1, SIZE)
    rows = docs.select(F.col("doc_id").cast("long"), held_out(F.col("doc_id")).alias("held_out"), F.col("text").cast("string"))
    return rows.mapInArrow(lambda it: _predict(it, names, unit), "doc_id long, held_out boolean, lang_pred string, score double")


def keep_known(docs: DataFrame) -> DataFrame:
    """documents without those that no language fits: no letter at all, or a cosine too low for the text's length with the nearest prototype."""
    learned = learn(docs.where(~held_out(F.col("doc_id"))))
    names = sorted(learned)
    unit = np.array([learned[x][:SIZE] / max(1e-12, np.linalg.norm(learned[x][:SIZE])) for x in names]).reshape(-1, SIZE)
    # Mean weight of a language's n-grams in its unit vector: the norm over the number.
    weight = {x: float(np.linalg.norm(learned[x][:SIZE]) / np.sqrt(SIZE) / max(1.0, learned[x][SIZE])) for x in names}

    def kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = b.schema.get_field_index("text")
            texts = b.column(at).to_pylist()
            fed = pa.RecordBatch.from_arrays([b.column(at), b.column(at), b.column(at)], names=["a", "b", "c"])
            flags: list[bool] = []
            for s, p in zip(_chunks(texts), _predict([fed], names, unit), strict=True):
                found = p.column(2).to_pylist()
                least = floors(texts[s], np.array([weight.get(x, 0.0) for x in found]))
                flags += [x != "und" and score >= f for x, score, f in zip(found, p.column(3).to_pylist(), least, strict=True)]
            yield b.filter(pa.array(flags, pa.bool_()))
        release()

    return docs.mapInArrow(kept, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return identify(docs, prototypes(docs.where(~held_out(F.col("doc_id")))))
