"""The operators' methods against brute force, and hostile tables."""

import math
import random
import string

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from flowlake.llm import brown, common, hnsw, html_text, minhash, mixing, secrets, spotsigs, url_filter

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def roots(n, links):
    parent = list(range(n))

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for a, b in links:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    return [root(i) for i in range(n)]


@pytest.mark.parametrize(("block", "split"), [(1024, 8192), (7, 8192), (16, 20)])
def test_large_group_of_edits(spark, block, split, monkeypatch):
    """Copies of copies: most are unlike the first text, and links are found through others; blocks and divided buckets included."""
    monkeypatch.setattr(minhash, "BLOCK", block)
    monkeypatch.setattr(minhash, "SPLIT", split)
    rng = random.Random(7)
    word = lambda: "".join(rng.choice(string.ascii_lowercase) for _ in range(6))
    texts = [" ".join(word() for _ in range(120))]
    for _ in range(119):
        words = rng.choice(texts[-60:] if rng.random() < 0.8 else texts[:1]).split()
        for _ in range(rng.randrange(1, 5)):
            words[rng.randrange(len(words))] = word()
        texts.append(" ".join(words))
    sets = [minhash.shingles(t) for t in texts]
    links = [(i, j) for i in range(len(texts)) for j in range(i) if minhash.similarity(sets[i], sets[j]) >= 0.8]
    want = roots(len(texts), links)
    got = {r.doc_id: r.component_id for r in minhash.classes(docs(spark, texts)).collect()}
    missed = sum(got[i] != got[j] for i, j in links)
    print(f"recall {1 - missed / len(links):.4f} of {len(links)} links")
    assert missed <= 0.02 * len(links) and len(set(got.values())) <= len(set(want)) + 2
    assert all(want[got[i]] == want[i] for i in got)


def test_pairs_of_a_large_bucket_without_a_later_band(spark, monkeypatch):
    """Two texts that meet in one band only are found however large that band's bucket is."""
    monkeypatch.setattr(minhash, "SPLIT", 3)
    r = np.random.default_rng(3)
    sig = r.integers(0, 256, (8, minhash.K), dtype=np.uint8)
    text = " ".join(f"w{i}" for i in range(60))
    for place in (2, minhash.BANDS - 1):
        sig[1] = sig[0]
        sig[1].reshape(minhash.BANDS, -1)[np.arange(minhash.BANDS) != place, 0] ^= 1
        members = [(7, place, i, i, s.view(np.int64).tolist(), 56, 360) for i, s in enumerate(sig)]
        members = spark.createDataFrame(members, "key long, place int, id long, comp long, sig array<long>, weight long, size long")
        texts = spark.createDataFrame([(i, text) for i in range(8)], "id long, text string")
        assert [tuple(sorted(x)) for x in minhash.cross_links(members, texts, 0.8).collect()] == [(0, 1)]


def test_large_component_is_not_divided(spark, monkeypatch):
    """However large a bucket's main component, what is outside is compared with all of it; only what is outside counts for a division."""
    monkeypatch.setattr(minhash, "BLOCK", 8)
    monkeypatch.setattr(minhash, "SPLIT", 20)
    monkeypatch.setattr(minhash, "_divided", None)
    a, b, c = ([f"{x}{i}" for i in range(60)] for x in "abc")
    edited = lambda w, i: " ".join([*w[:i], f"new{i}", *w[i + 1 :]])
    texts = [edited(a, i % 56) for i in range(60)] + [" ".join(a), edited(b, 50), " ".join(b), " ".join(c)]
    sig = np.arange(minhash.K, dtype=np.uint8).view(np.int64).tolist()
    members = [(7, 0, i, 0 if i < 60 else i, sig, 56, 336) for i in range(64)]
    members = spark.createDataFrame(members, "key long, place int, id long, comp long, sig array<long>, weight long, size long")
    got = minhash.cross_links(members, spark.createDataFrame(list(enumerate(texts)), "id long, text string"), 0.8).collect()
    assert {tuple(sorted(0 if i < 60 else i for i in x)) for x in got} == {(0, 60), (61, 62)}
    # The pipeline's stage, by brute force.
    sets = [minhash.shingles(t) for t in texts]
    want = roots(64, [(i, j) for i in range(64) for j in range(i) if minhash.similarity(sets[i], sets[j]) >= 0.8])
    kept = corpus_pipeline.drop_near_copies(spark, docs(spark, texts), "").collect()
    assert sorted(r.doc_id for r in kept) == sorted(set(want)) == [0, 61, 63]


def test_recall_of_near_copies(spark):
    """Every pair of similarity 0.8 or more among the documents of a table, against brute force."""
    table = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = table.select("doc_id", "text").where("text is not null").collect()
    sets = [minhash.shingles(r.text) for r in rows]
    size = np.array([c.sum() for _, c in sets])
    first = {}
    for i, (x, _) in enumerate(sets):
        for h in x.tolist():
            first.setdefault(h, []).append(i)
    near = {(i, j) for group in first.values() if 1 < len(group) for k, i in enumerate(group) for j in group[:k] if 0.8 <= size[i] / size[j] <= 1.25}
    pairs = [(rows[i].doc_id, rows[j].doc_id) for i, j in near if minhash.similarity(sets[i], sets[j]) >= 0.8]
    got = {r.doc_id: r.component_id for r in minhash.classes(table).collect()}
    found = sum(got[a] == got[b] for a, b in pairs)
    print(f"recall {found / len(pairs):.4f} of {len(pairs)} pairs")
    assert len(pairs) > 50 and found >= 0.99 * len(pairs)


def test_vectors_with_layers(spark, monkeypatch):
    monkeypatch.setattr(hnsw, "SHARDS", 2)
    rng = np.random.default_rng(4)
    n, k = 20_000, 16
    centres = rng.normal(size=(n // 8, k))
    v = centres[rng.integers(0, len(centres), n)] + rng.normal(size=(n, k)) * 0.17
    v[:50] *= 1e200
    v[50:100] *= 1e-200
    graph = hnsw.Graph(hnsw._unit(v[:10_000]))
    assert len(graph.layers) >= 3
    got = hnsw.links(spark.createDataFrame(list(enumerate(v.tolist())), "vec_id long, embedding array<double>")).toPandas().set_index("vec_id").sort_index()
    u = hnsw._unit(v)
    links, want = [], np.zeros(n, dtype=int)
    for at in range(0, n, 1000):
        near = u[at : at + 1000] @ u.T >= 0.9
        want[at : at + 1000] = near.sum(axis=1) - 1
        i, j = np.nonzero(near)
        links += [(a, b) for a, b in zip((i + at).tolist(), j.tolist()) if a > b]
    print(f"recall {got.n_links.sum() / want.sum():.5f} of {want.sum()} link ends")
    assert (got.n_links.to_numpy() <= want).all() and got.n_links.sum() >= 0.999 * want.sum()
    assert (got.component_id.to_numpy() == np.array(roots(n, links))).mean() > 0.999


def test_exact_products_when_beams_fail():
    rng = np.random.default_rng(1)
    g = hnsw.Graph(hnsw._unit(rng.normal(size=(300, 4))))
    g.layers = [(np.arange(300), np.full((300, hnsw.MOST_DEGREE), -1))]  # a graph without edges
    asked = hnsw._unit(rng.normal(size=(40, 4)))
    assert [x.tolist() for x in g.within(asked, 0.9)] == [np.flatnonzero(r).tolist() for r in asked @ g.v.T >= 0.9 - 1e-4]


def test_blocks_are_permuted(spark):
    n = 97
    d = spark.range(n).select(mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(3), F.lit(1)).alias("p"), mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(3), F.lit(2)).alias("q")).toPandas()
    assert sorted(d.p) == sorted(d.q) == list(range(n)) and (d.p != d.q).mean() > 0.9
    assert abs(np.corrcoef(np.arange(n), d.p)[0, 1]) < 0.35 and (np.diff(d.p) == 1).mean() < 0.2


def test_taken_is_what_drawn_blocks_hold(spark, monkeypatch):
    """The mix by brute force: lines, blocks and quotas laid out in Python."""
    monkeypatch.setattr(mixing, "BLOCK_WORDS", 16)
    rng = random.Random(0)
    texts = [" ".join("w" * rng.randrange(1, 4) for _ in range(rng.randrange(0, 70))) for _ in range(150)]
    d = docs(spark, texts)
    got = mixing.sample(d).toPandas().set_index("doc_id").sort_index()
    sizes = [len(t.split()) for t in texts]
    assert got["size"].tolist() == sizes
    u = {r.doc_id: r.u for r in d.select("doc_id", F.xxhash64("doc_id", F.xxhash64("text"), F.lit(mixing.SEED)).alias("u")).collect()}
    order = {r.doc_id: (r.h, r.u) for r in d.select("doc_id", F.xxhash64(F.xxhash64("doc_id", F.xxhash64("text"), F.lit(mixing.SEED)), F.lit(mixing.SEED + 1)).alias("h"), F.xxhash64("doc_id", F.xxhash64("text"), F.lit(mixing.SEED)).alias("u")).collect()}
    assert len(u) == len(order)
    for s in range(3):
        own = sorted((i for i in range(150) if i % 3 == s), key=lambda i: (order[i], sizes[i]))
        total = sum(sizes[i] for i in own)
        goal = round(got.loc[own[0]].target)
        times, left = divmod(goal, total)
        full = total // 16
        at = spark.range(full).select(mixing.permuted(F.col("id"), F.lit(full).cast("long"), F.lit(s), F.lit(times).cast("long"), F.lit(mixing.SEED)).alias("p")).toPandas().p.tolist()
        where = {b: p for b, p in enumerate([*at, full])}
        line = [w for i in own for w in [i] * sizes[i]]
        taken = dict.fromkeys(own, 0)
        for k, i in enumerate(line):
            p = where[k // 16]
            taken[i] += times + (p < left // 16 or (p == left // 16 and k % 16 < left % 16))
        assert taken == got.loc[own].taken.to_dict() and sum(taken.values()) == goal


def test_columns_of_any_name(spark):
    d = docs(spark, ["one two three password=abcdefgh", None, "", "a b"]).withColumns({c: F.lit(1) for c in ("size", "rows", "blocks", "ends", "target", "taken", "source_size", "draws", "all", "base", "start", "_size", "_row", "_all")})
    assert mixing.resample(d).columns == secrets.redact(d).columns == minhash.keep_first(d).columns == d.columns
    assert {r.text for r in secrets.redact(d).collect()} == {"one two three <secret>", None, "", "a b"}
    mixing.resample(d).collect()
    assert minhash.keep_first(d).count() == 3


def test_empty_tables(spark):
    none = docs(spark, ["x"]).limit(0)
    assert minhash.classes(none).count() == secrets.scan(none).count() == spotsigs.edited(none).count() == mixing.resample(none).count() == 0


def test_battery(spark):
    rng = random.Random(3)
    runs = ["".join(rng.choice(string.ascii_letters + string.digits + "+/") for _ in range(n)) for n in (20, 33, 64)] + ["abcdef0123456789" * 2, "the-long-and-winding-road-1", "AbCdEfGhIjKlMnOpQrStUv", "aaaaaaaaaaaaaaaaaaaa1", "A1B2C3D4E5F6G7H8I9J0KK"]
    q = lambda z: 1 / (1 + math.exp(min(300.0, 1.5976 * z + 0.07056 * z**3)))
    got = spark.createDataFrame([(r,) for r in runs], "r string").select("r", secrets.battery(F.col("r")).alias("b")).collect()
    for r, b in got:
        n = len(r)
        size = 16 if r.strip("0123456789abcdef") == "" or r.strip("0123456789ABCDEF") == "" else 36 if not any(c.isupper() for c in r) and r.isalnum() or not any(c.islower() for c in r) and r.isalnum() else 52 if r.isalpha() else 64
        letters = {16: string.digits + (string.ascii_lowercase if r.lower() == r else string.ascii_uppercase), 36: string.digits + (string.ascii_lowercase if r.lower() == r else string.ascii_uppercase), 52: string.ascii_uppercase + string.ascii_lowercase, 64: string.digits + string.ascii_uppercase + string.ascii_lowercase + "+/"}[size]
        x = np.array([letters.index({"-": "+", "_": "/"}.get(c, c)) for c in r], dtype=float)
        chi = sum((x == v).sum() ** 2 for v in set(x)) * size / n - n
        free = size - 1
        uniform = q(((chi / free) ** (1 / 3) - (1 - 2 / (9 * free))) / math.sqrt(2 / (9 * free)))
        high = x * 2 >= size
        up, changes = high.sum(), (high[1:] != high[:-1]).sum() + 1
        mean = 2 * up * (n - up) / n + 1
        runs_p = 0.0 if up in (0, n) else 2 * q(abs(changes - mean) / math.sqrt(max(1e-9, (mean - 1) * (mean - 2) / (n - 1))))
        var = ((x - x.mean()) ** 2).sum()
        serial = 0.0 if var == 0 else 2 * q(abs(((x[1:] - x.mean()) * (x[:-1] - x.mean())).sum() / var) * math.sqrt(n))
        kind = [0 if c.isdigit() else 1 if c.islower() else 2 if c.isupper() else 3 for c in r]
        same = sum(a == b for a, b in zip(kind[1:], kind))
        share = {16: (100 + 36) / 256, 36: (100 + 676) / 1296, 52: 0.5, 64: (100 + 676 * 2 + 4) / 4096}[size]
        alike = q((same - share * (n - 1)) / math.sqrt(share * (1 - share) * (n - 1)))
        assert np.allclose([b.uniform, b.runs, b.serial, b.alike], [uniform, runs_p, serial, alike], atol=1e-9), r


def test_false_discovery_step(spark):
    """Accepted runs of a text are those that a weighted step-up at the level leaves, by brute force; letters of both cases are judged too."""
    rng = random.Random(9)
    key = lambda n, a: "".join(rng.choice(a) for _ in range(n))
    kinds = [string.ascii_letters, string.ascii_letters + string.digits, string.ascii_lowercase + string.digits]
    texts = [" ".join([key(rng.randrange(20, 60), rng.choice(kinds)) for _ in range(4)] + ["-".join(rng.sample("open shut house river table green seven north".split(), 4)) + str(k) for k in range(5)]) for _ in range(30)]
    texts += ["x" * 30 + " " + " ".join(f"password=abc{i:06d}" for i in range(700))]
    runs = {t: [(t.index(r), len(r)) for r in t.split() if len(r) >= 20 and sum([any(map(str.isdigit, r)), any(map(str.islower, r)), any(map(str.isupper, r))]) > 1 and (any(map(str.isdigit, r)) or r.lower() != r)] for t in texts[:-1]}
    rows = secrets.scan(docs(spark, texts)).orderBy("doc_id").collect()
    every = sorted({t[a : a + n] for t, rs in runs.items() for a, n in rs})
    p = dict(spark.createDataFrame([(r,) for r in every], "r string").select("r", secrets.chance(F.col("r"))).collect())
    for row, t in zip(rows, texts[:-1]):
        order = sorted((p[t[a : a + n]] * n / secrets.FROM, a, n) for a, n in runs[t])
        cut = max([i + 1 for i, (x, _, _) in enumerate(order) if x * len(order) <= secrets.FDR * (i + 1)], default=0)
        assert sorted(f"random:{a}:{a + n}" for _, a, n in order[cut:]) == sorted(x for x in row.spans.split(",") if x.startswith("random"))
    assert rows[-1].n_assign == 700
    clean = secrets.redact(docs(spark, texts[-1:])).first().text
    assert clean == "x" * 30 + " <secret>" * 700


def test_any_ids(spark):
    """The next document over 64-bit ids, outliers and nulls."""
    rng = random.Random(2)
    ids = [rng.randrange(-(1 << 63), 1 << 63) for _ in range(60)] + list(range(40)) + [(1 << 63) - 1, -(1 << 63)]
    rows = [(i, f"the text of {k} words is here {k}", "en", "s", 1) for k, i in enumerate(ids)]
    got = {r.doc_id: r for r in spotsigs.edited(spark.createDataFrame(rows, SCHEMA)).collect()}
    text = {r[0]: r[1] for r in rows}
    down = sorted(text, reverse=True)
    import hashlib

    for i, n in zip(down, down[1:] + down[:1]):
        h = len(text[i]) // 2
        assert got[i].edited_sha256 == hashlib.sha256((text[i][: len(text[i]) - h] + text[n][:h]).encode()).hexdigest()


def test_probabilities_sum_to_one_and_scores(spark, data, monkeypatch):
    monkeypatch.setattr(brown, "HEAD", 300)
    d = spark.read.parquet(f"{data}/documents.parquet").limit(80)
    m, counts = brown.train(d.where(~brown.held_out(d.doc_id)))
    c = {int(r.w) & (2**64 - 1): r.c for r in counts.collect()}
    assert np.allclose((10**m.step).sum(axis=1), 1)
    per = np.zeros(brown.SYMBOLS)
    cls = {int(w): int(k) for w, k in zip(m.words, m.cls[:-1])}
    emit = {}
    for w, n in c.items():
        k = cls.get(w, brown.RARE)
        emit[w] = 1.0 if k == brown.STOP else n / m.total[k] if k < brown.CLASSES else (n + 1) / (m.rare_n + m.rare_v + 1)
        per[k] += emit[w]
    per[brown.RARE] += 1 / (m.rare_n + m.rare_v + 1)
    used = np.array([k in set(cls.values()) or k == brown.RARE for k in range(brown.SYMBOLS)])
    assert np.allclose(per[used], 1)
    # More words have a class of their own than the seeds, and scores are those of the definition.
    got = {r.doc_id: r.score for r in brown.score(d, m, counts).collect()}
    for r in d.collect():
        _, h = brown.tokens([r.text])
        before, total = brown.STOP, 0.0
        for w in h.tolist():
            k = cls.get(w, brown.RARE)
            total += m.step[before, k] + (math.log10(emit[w]) if w in emit else -math.log10(m.rare_n + m.rare_v + 1))
            before = k
        assert got[r.doc_id] == pytest.approx(total)


def test_classes_beyond_the_seeds(spark, monkeypatch):
    """Words that follow one another in turn: classes chosen by neighbours agree with the seeds'."""
    monkeypatch.setattr(brown, "SEEDS", 20)
    rng = random.Random(1)
    left, right = [f"l{k}" for k in range(60)], [f"r{k}" for k in range(60)]
    weights = [1 / (k + 1) for k in range(60)]
    texts = [" ".join(w for _ in range(200) for w in (rng.choices(left, weights)[0], rng.choices(right, weights)[0])) for _ in range(30)]
    m, _ = brown.train(docs(spark, texts))
    name = {int(common.hashed_words(w.encode(), common.WHITE)[2][0]): w[0] for w in left + right}
    kinds = {}
    for w, k in zip(m.words.tolist(), m.cls):
        if w in name and k < brown.CLASSES:
            kinds.setdefault(int(k), []).append(name[w])
    assert sum(map(len, kinds.values())) >= 110
    assert sum(max(v.count("l"), v.count("r")) for v in kinds.values()) >= 0.9 * sum(map(len, kinds.values()))


@pytest.mark.parametrize("head", [5, 60, 400])
def test_words_beyond_the_table(spark, data, monkeypatch, head):
    """However few words the table takes, every word used twice or more has the class, and every text the score, of a table of all."""
    monkeypatch.setattr(brown, "SEEDS", 30)
    d = spark.read.parquet(f"{data}/documents.parquet").limit(60)
    # A few long texts, whose ends are rarer than many words, null, and repeated rows.
    d = d.groupBy((d.doc_id % 9).alias("doc_id")).agg(F.concat_ws(" ", F.sort_array(F.collect_list("text"))).alias("text"))
    d = d.unionByName(d.limit(2)).unionByName(spark.createDataFrame([(20, None), (21, "never seen zq1 zq1"), (22, "")], "doc_id long, text string")).coalesce(2)
    d = common.cut(d)
    whole, all_counts = brown.train(d.where("doc_id <> 21"))
    want = sorted(map(tuple, brown.score(d, whole, all_counts).collect()))
    monkeypatch.setattr(brown, "HEAD", head)
    m, counts = brown.train(d.where("doc_id <> 21"))
    classes = lambda m: {int(w): int(k) for w, k in zip(m.words, m.cls[:-1]) if k != brown.RARE}
    assert classes(m) == classes(whole) and (m.rare_n, m.rare_v) == (whole.rare_n, whole.rare_v)
    got = sorted(map(tuple, brown.score(d, m, counts).collect()))
    assert [r[:5] for r in got] == [r[:5] for r in want]
    assert np.allclose([r[5:] for r in got], [r[5:] for r in want])
    assert len(m.near_words) <= max(head, 30) + 31 < len(whole.words)


def test_long_texts_hash_alike(monkeypatch):
    rng = random.Random(0)
    raw = " ".join("x" * rng.randrange(1, 40) + str(rng.random()) for _ in range(3000)).encode() + b" " + b"y" * 70_000
    whole = common.hashed_words(raw, common.WHITE)
    monkeypatch.setattr(common, "HASH_BLOCK", 1000)
    for a, b in zip(whole, common.hashed_words(raw, common.WHITE)):
        assert (a == b).all()


def test_path_ratios():
    page = "<body><div class=a><p>Long text, with points. More of it.</p><p>Again, a text.</p></div><div class=b><a href=x>Home</a><a href=y>Two</a></div></body>"
    nodes = html_text.read(page)
    sizes, points = html_text._sums(nodes, False)
    # Three paths: a's p (two nodes), b's a (two nodes).
    assert sorted(sizes.values()) == [3.5, (35 + 14) / 2] and sorted(points.values()) == [0.0, 2.5]
    weights, content = html_text.weigh(nodes)
    k = math.exp(-0.5)
    smooth = lambda x, y: (x + k * y) / (1 + k)
    fused = [smooth(24.5, 3.5) * (1 + smooth(2.5, 0)), smooth(3.5, 24.5) * (1 + smooth(0, 2.5))]
    assert np.allclose(sorted(weights.values()), sorted([fused[0] * 49, fused[1] * 7]))
    spread = np.std(fused)
    assert len(content) == sum(f >= min(spread, max(fused)) for f in fused)
    deep = "<div>" * 8000 + "Text, at last." + "</div>" * 8000
    assert html_text.main_text(deep) == "Text, at last."


def test_long_hosts(spark):
    urls = ["http://" + "a." * 30_000 + "x.example.org/es/1", "http://" + "b." * 30_000 + "nowhere/x"]
    got = url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), url_filter.RULES).orderBy("page_id").collect()
    assert [r.rule for r in got] == ["example.org/es/", None]
