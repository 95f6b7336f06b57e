"""Cases that the operators once left out."""

import random
import string

from flowlake.llm import html_text, language, minhash, secrets

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def test_short_and_late_keys(spark):
    rng = random.Random(5)
    letters = string.ascii_letters + string.digits + "+/"
    draw = lambda n, a=letters: "".join(rng.choice(a) for _ in range(n))
    kinds = [(n, a) for n in (20, 22, 23) for a in (letters, string.ascii_lowercase + string.digits)]
    keys = [[draw(n, a) for _ in range(40)] for n, a in kinds]
    words = "open shut house river table green seven north paper stone".split()
    joined = [sep.join([*rng.sample(words, 4), str(rng.randrange(2000))]) for sep in "_-/" for _ in range(40)]
    # A key behind more than 40 letters.
    late = "".join(rng.choice(string.ascii_letters) for _ in range(60)) + "7" + draw(20)
    texts = [f"see {k} there" for ks in keys for k in ks] + [f"see {j} there" for j in joined] + [late]
    found = [r.spans for r in secrets.scan(docs(spark, texts)).orderBy("doc_id").collect()]
    for i, (n, _) in enumerate(kinds):
        assert sum(f"random:4:{4 + n}" in x for x in found[40 * i : 40 * i + 40]) >= 34
    assert sum(bool(x) for x in found[240:360]) <= 2
    assert found[360] == f"random:0:{len(late)}"


def test_all_content_paths():
    long, more = "A first paragraph, with points. It goes on, and on.", "Another paragraph, as good. It ends, at last."
    page = f"<body><div><p>{long} {long}</p></div><div><p>{more} <b>Bold.</b></p></div><div><a href=x>Home</a></div></body>"
    assert html_text.main_text(page) == f"{long} {long} {more} Bold."
    page = f"<article><h2>One</h2><p>{long}</p></article><article><h2>Two</h2><p>{more}</p></article><div class=ad>Buy, now.</div>"
    assert html_text.main_text(page) == f"One {long} Two {more}"
    # Names are evidence only: a block of high ratio stays, one of low ratio goes.
    short = "<article>" + "<p>Few words.</p>" * 3
    assert long in html_text.main_text(f"{short}<div class=notice><p>{long}</p></div><div class=related>More</div></article>")
    assert "More" not in html_text.main_text(f"{short}<div class=notice><p>{long}</p></div><div class=related>More</div></article>")
    assert html_text.main_text(f"<div class='side-by-side'><p>{long}</p></div>") == long


def test_rows_without_own_id(spark, data):
    texts = [r.text for r in spark.read.parquet(f"{data}/documents.parquet").orderBy("doc_id").collect()]
    a, b, c, d = [t for t in texts if len(set(t.split())) > 60][:4]
    rows = [(None, a), (None, b), (None, None), (7, c), (7, d), (9, d), (3, d), (None, a), (7, c)]
    table = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], SCHEMA)
    kept = sorted(((r.doc_id, r.text) for r in minhash.keep_first(table).collect()), key=str)
    assert kept == sorted([(None, a), (None, b), (None, None), (7, c), (3, d)], key=str)
    # Both texts of doc_id 7 link: c to itself, d to 9 and 3.
    got = sorted(((r.doc_id, r.component_id) for r in minhash.classes(table).collect()), key=str)
    assert got == sorted([(None, None)] * 4 + [(7, 3)] * 3 + [(9, 3), (3, 3)], key=str)


def test_junk_and_unlearned_languages_go(spark):
    data = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    rng = random.Random(2)
    junk = ["".join(rng.choice(string.ascii_lowercase + " ") for _ in range(n)) for n in (100, 400, 4000)]
    polish = "Wczoraj wieczorem poszliśmy na spacer wzdłuż rzeki, żeby zobaczyć, jak zachodzi słońce nad starym miastem i mostem."
    finnish = "Eilen illalla kävelimme joen rantaa pitkin katsomaan, kuinka aurinko laskee vanhan kaupungin ja sillan taakse."
    code = "for (int i = 0; i < n; ++i) { if (buf[i] == NULL) return -1; memcpy(dst + i, src, sizeof(struct row)); printf(fmt, argv[i]); }"
    clean = ["Von.", "Osrañ.", "That it.", "Des enberge die enver.", "Of anntre erthnd, thlyre to the."]
    base = [*junk, polish, finnish, code, *clean, None, "123 !!"]
    table = docs(spark, base).withColumn("doc_id", language.F.col("doc_id") - 1000).withColumn("lang", language.F.lit(None).cast("string"))
    kept = {r.text for r in language.keep_known(data.union(table)).where("doc_id < 0").collect()}
    assert kept == set(clean)
    left = language.keep_known(data.union(table)).where("doc_id >= 0").count()
    assert left >= 0.995 * data.where("text rlike '[A-Za-z]'").count()
