"""The training-data operators against libraries and brute force."""

import hashlib
import re
from collections import Counter

import numpy as np
from flowlake import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from flowlake.llm import bpe, brown, hnsw, html_text, language, minhash, mixing, secrets, spotsigs, url_filter

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string"
ODD = ["", None, "   ", "!!!", "the the the", "A" * 5000, "é" * 300, "<|endoftext|> it's \x00 ΑΣ ½"]


def docs(spark, texts):
    return spark.createDataFrame([(i, t, None if i % 5 == 4 else "en", f"s{i % 3}" if i % 7 else None, len(t or ""), "x") for i, t in enumerate(texts)], SCHEMA)


@pytest.fixture(scope="module")
def texts(spark, data):
    return [r.text for r in spark.read.parquet(f"{data}/documents.parquet").orderBy("doc_id").limit(120).collect()]


def test_bpe_is_the_library(spark, texts):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib, all_texts = Tokenizer.from_file(path), texts + ODD
    got = bpe.encode(docs(spark, all_texts), path).orderBy("doc_id").collect()
    for r, t in zip(got, all_texts, strict=True):
        e = lib.encode(t or "", add_special_tokens=False).ids
        assert list(r.ids) == e and r.decoded == lib.decode(e, skip_special_tokens=False) and r.n_tokens == len(e)


def test_bpe_word_by_word():
    c = bpe.Codec(_tokenizer_assets.path("word_bpe_49k.json"))
    words = {"interesting", "interest", "inter", "a", "zzzzzz", "Ünïcode".lower()}
    for w, ids in c.encode_words(words).items():
        assert [c.names[i] for i in ids] == c.merge(c._path(w))


def test_fingerprints(spark, texts):
    all_texts = texts[:40] + ODD
    got = {r.doc_id: r for r in spotsigs.edited(docs(spark, all_texts)).collect()}
    n = len(all_texts)
    assert len(got) == n
    for i, t in enumerate(all_texts):
        t, nxt = t or "", all_texts[(i - 1) % n] or ""
        h = len(t) // 2
        assert got[i].edited_sha256 == hashlib.sha256((t[: len(t) - h] + nxt[:h]).encode()).hexdigest()
        a, b = ({x for x in got[k].fingerprint.split(",") if x} for k in (i, (i - 1) % n))
        assert got[i].near_next == pytest.approx(len(a & b) / len(a | b) if a | b else 1.0)


def test_similar_pairs_lose_nothing(spark, texts):
    base = texts[0].split()
    near = [" ".join(base), " ".join([*base[:-1], "other"]), " ".join(base[: len(base) // 2])] + texts[1:30]
    d = docs(spark, near)
    sets = {r.doc_id: set(r.sigs) for r in spotsigs.add_signatures(d, "text", "sigs").collect()}
    first = {}
    for i in sorted(sets):
        first.setdefault(frozenset(sets[i]), i)
    ids = sorted(first.values())
    want = {(i, j) for i in ids for j in ids if i < j and sets[i] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}
    assert {tuple(sorted((r.a, r.b))) for r in spotsigs.similar_pairs(d).collect()} == want


def test_vectors(spark):
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(40, 16))
    v = np.concatenate([centres, *[c + rng.normal(size=(6, 16)) * 0.15 for c in centres[:20]], centres[:3]])
    rows = [(i, [float(x) for x in r]) for i, r in enumerate(v)] + [(900, None), (901, [0.0] * 16), (902, [float("nan")] + [1.0] * 15)]
    got = {r.vec_id: r for r in hnsw.links(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    u = v / np.linalg.norm(v, axis=1)[:, None]
    near = u @ u.T >= 0.9
    assert len(got) == len(rows)
    for i in range(len(v)):
        assert got[i].n_links == near[i].sum() - 1
    for i in (900, 901, 902):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)


def test_url_rules(spark):
    urls = ["http://a.ORG/x", "https://x.example.org/es/1", "https://example.org/en/12?q", "http://m.com/fr/9#t", "http://m.com/de/", None, "nothing", "http://org", "http://notexample.org/es/1", "http://com/fr"]
    rows = url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), url_filter.RULES).orderBy("page_id").collect()
    assert [r.rule for r in rows] == ["org/", "example.org/es/", "example.org/en/1", "com/fr/", "com/de/", None, None, None, "org/", None]
    assert [r.verdict for r in rows][:6] == ["allow", "block", "block", "allow", "block", "allow"]
    assert url_filter.judge(spark.createDataFrame([(1, "http://a.b/c")], "page_id long, url string"), []).first().rule is None


def test_targets_and_quotas():
    t = mixing.targets([100, 100, 10], [5, 2, 1])
    assert t.max() <= 200 and t[2] <= 20 and abs(t.sum() - 315) < 1e-9
    q = mixing.split_tree(np.array([7, 0, 100]), 8, 1)
    assert (q.sum(axis=0) == [7, 0, 100]).all() and (q >= 0).all()


def test_mixing(spark, texts):
    d = docs(spark, texts + ODD)
    a, b = (sorted(map(str, mixing.sample(d).collect())) for _ in range(2))
    assert a == b
    p = mixing.sample(d).toPandas()
    assert (p.taken <= 2 * p["size"]).all() and len(p) == len(texts) + len(ODD)
    src = {i: f"s{i % 3}" if i % 7 else None for i in range(len(p))}
    for _, g in p.groupby(p.doc_id.map(src), dropna=False):
        assert abs(g.taken.sum() - g.target.iloc[0]) <= 2
    assert mixing.sample(d.limit(0)).count() == 0


def test_secrets(spark):
    key = "AKIA" + "ABCDEFGH12345678"
    cases = ["token=abc", "password: 'hunter2x'", f"x {key} y", "é api_key=zzzzzz 0123456789abcdef01234567", "plain words of a text", "q7Rz0vXk3LmN8pTt5WyB2cHd9FgJ4sUe", None, "tokentoken=abcdef password=token:abcdef"]
    rows = secrets.scan(docs(spark, cases)).orderBy("doc_id").collect()
    pattern = re.compile("(?:" + "|".join("".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in k) for k in ("password", "passwd", "secret", "token", "api_?key")) + ")[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)")
    for r, t in zip(rows, cases, strict=True):
        t = t or ""
        s = [(m.start(), 0, m.end()) for m in pattern.finditer(t) if len(m[1]) >= 6] + [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20] + [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
        printed = ",".join(f"{secrets.KINDS[k]}:{a}:{b}" for a, k, b in sorted(s))
        assert r.base_sha256 == hashlib.sha256(printed.encode()).hexdigest()
    assert "random:0:32" in rows[5].spans and rows[4].spans == ""
    clean = {r.doc_id: r.text for r in secrets.redact(docs(spark, cases)).collect()}
    assert clean[2] == "x <secret> y" and clean[4] == cases[4] and clean[6] is None and "0123456789abcdef" not in clean[3]


def test_html():
    assert html_text.main_text("<body><nav><a>m</a></nav><article><h1>T&amp;t</h1><p>One, <b>t</b>wo.<p>Three\n four.</article><footer>f</footer>") == "T&t One, two. Three four."
    assert html_text.main_text(None) == html_text.main_text("") == html_text.main_text("<script>x<p>y") == ""
    assert html_text.main_text("<div class='sidebar'>a, b.</div><div id=content><p>Long text, with points. More.</p><div class=comments>Nice.</div></div>") == "Long text, with points. More."


def test_signatures_estimate():
    rng = np.random.default_rng(3)
    a = np.unique(rng.integers(0, 1 << 62, 400).astype(np.uint64))
    wa, wb = rng.integers(1, 4, len(a)).astype(float), rng.integers(1, 4, len(a)).astype(float)
    s = minhash.signatures(np.concatenate([a, a]), np.concatenate([wa, wb]), np.repeat([0, 1], len(a)), 2)
    assert abs((s[0] == s[1]).mean() - np.minimum(wa, wb).sum() / np.maximum(wa, wb).sum()) < 0.2


def test_near_copies(spark, texts):
    long = [t for t in texts if len(t.split()) > 100][:10]
    near = long + [t.replace(t.split()[50], "zzz", 1) for t in long[:5]] + long[:2] + ODD + ["", "!!!"]
    got = {r.doc_id: r.component_id for r in minhash.classes(docs(spark, near)).collect()}
    sets = [minhash.shingles(t) for t in near]
    parent = list(range(len(near)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(near)):
        for j in range(i):
            same = (near[i] or "") == (near[j] or "") if not len(sets[i][0]) or not len(sets[j][0]) else minhash.similarity(sets[i], sets[j]) >= 0.8
            if same:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    assert got == {i: root(i) for i in range(len(near))}
    assert minhash.keep_first(docs(spark, near)).count() == len({root(i) for i in range(len(near))})


def test_language(spark, data):
    d = spark.read.parquet(f"{data}/documents.parquet")
    model = language.prototypes(d.where(~language.held_out(d.doc_id)))
    p = language.identify(d, model).join(d.select("doc_id", "lang"), "doc_id").toPandas()
    assert (p[p.held_out].lang_pred == p[p.held_out].lang).mean() > 0.95
    odd = {r.doc_id: r for r in language.identify(docs(spark, ODD), model).collect()}
    assert [odd[i].lang_pred for i in range(4)] == ["und"] * 4 and odd[4].lang_pred == "en"
    assert language.identify(docs(spark, ["text"]), {}).first().lang_pred == "und"


@pytest.mark.parametrize("head", [1 << 19, 50])
def test_scores(spark, texts, head, monkeypatch):
    monkeypatch.setattr(brown, "HEAD", head)
    all_texts = texts[:60] + ODD
    d = docs(spark, all_texts)
    train = d.where(~brown.held_out(d.doc_id))
    model, counts = brown.train(train)
    got = brown.score(d, model, counts).toPandas().set_index("doc_id")
    table = str.maketrans({c: c + 32 for c in range(65, 91)})
    split = lambda t: [*re.findall("[^\x20\x09-\x0d]+", (t or "").translate(table)), None]
    c = Counter(w for r in train.collect() for w in split(r.text))
    n, v = sum(c.values()), len(c)
    for i, t in enumerate(all_texts):
        w = split(t)
        base = sum(np.log10((c[x] + 1) / (n + v + 1)) for x in w)
        assert got.loc[i].n_tokens == len(w) and got.loc[i].n_known == sum(c[x] > 0 for x in w)
        assert got.loc[i].base_score == pytest.approx(base) and got.loc[i].train_tokens == n and got.loc[i].score < 0


def test_exchange_finds_groups():
    rng = np.random.default_rng(0)
    pairs = np.zeros((12, 12))
    for i in range(12):
        for j in range(12):
            pairs[i, j] = 50 + rng.integers(5) if i % 2 != j % 2 else 1
    cls = brown.exchange(pairs, 12, 12, 2)
    assert len({*zip(cls.tolist(), [i % 2 for i in range(12)])}) == 2

