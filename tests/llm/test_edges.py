"""Nulls, empty and long texts, ties and repeated rows, empty tables, extra columns: every dealt operator gives its defined result."""

import hashlib

import pytest

import corpus_pipeline
from meshspark.llm import decontaminate, html_text, jaccard_join, language_id, near_vectors, packing, quality, secret_scan, token_file, url_filter

DOCS = "doc_id long, text string, lang string, source string, n_chars long, k string, t string, n long, x string"
WORDS = "one two three four five six seven eight nine ten eleven twelve".split()


@pytest.fixture(scope="module")
def docs(spark):
    long = " ".join(f"w{i % 997}" for i in range(60_000))
    rows = [(1, "", "en"), (2, None, "en"), (3, "   \n", None), (4, " ".join(WORDS), "en"), (5, " ".join(WORDS), "fr"), (5, " ".join(WORDS), "fr"), (6, long, None), (7, long + " more", "en"), (None, " ".join(WORDS), None), (8, "x", "de"), (9, "1234 !!", None)]
    return spark.createDataFrame([(i, t, lang, None, len(t) if t else None, "k", "t", 1, "x") for i, t, lang in rows], DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def by_id(df):
    return {r[0]: r.asDict() for r in df.collect()}


def test_near_vectors(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [1.0, 0.0]), (4, [0.0, 0.0]), (5, None), (6, [float("nan"), 1.0]), (7, [None, 1.0]), (8, [0.0, -1.0]), (9, [1.0, 0.0, 0.0]), (10, []), (None, [1.0, 0.0]), (11, [float("inf"), 1.0])]
    df = spark.createDataFrame([(i, v, 0, "s") for i, v in rows], "vec_id long, embedding array<float>, label int, rep string")
    got = by_id(near_vectors.near_components(df))
    assert [got[i]["n_links"] for i in range(1, 12)] == [2, 2, 2, 0, 0, 0, 0, 0, 0, 0, 0]
    assert [got[i]["component_id"] for i in range(1, 12)] == [1, 1, 1, 4, 5, 6, 7, 8, 9, 10, 11]
    assert got[None]["component_id"] is None and len(got) == 12
    assert near_vectors.near_components(df.limit(0)).count() == 0


def test_secret_scan(docs, none):
    got = by_id(secret_scan.scan(docs))
    assert got[2]["base_sha256"] == hashlib.sha256(b"").hexdigest() and got[2]["spans"] == ""
    assert secret_scan.scan(docs).count() == docs.count() and secret_scan.scan(none).count() == 0
    assert secret_scan.redact_documents(docs).count() == docs.count()


def test_language_id(docs, none):
    got = by_id(language_id.identify(docs, language_id.train(docs)))
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (1, 2, 3, 9))
    assert got[4]["lang_pred"] in ("en", "fr", "de") and 0 <= got[4]["score"] <= 1
    empty = by_id(language_id.identify(docs, language_id.train(none)))
    assert empty[4]["lang_pred"] == "und"


def test_url_filter(spark):
    urls = [None, "", "no scheme", "http://", "http://EXAMPLE.com/en/7x?q", "https://a.b.example.net/de/8#f", "http://x.org/es/1", "http://x.org/e", "ftp://com/en/", "http://examplecom/en/7"]
    df = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)], "page_id long, url string, host string")
    rules = spark.createDataFrame([*url_filter.RULES, ("block", None, "/")], "action string, host string, path string")
    got = by_id(url_filter.filter_urls(df, rules))
    assert [got[i]["rule"] for i in range(10)] == [None, None, None, None, "example.com/en/7", "example.net/de/8", "org/es/", None, "com/en/", None]
    assert [got[i]["verdict"] for i in (4, 5, 6, 7, 8)] == ["allow", "block", "block", "allow", "block"]
    assert got[0]["host"] == got[0]["path"] == got[2]["host"] == "" and got[4]["host"] == "example.com"
    assert url_filter.filter_urls(df, rules.limit(0)).where("verdict = 'allow'").count() == 10


def test_token_file(spark, docs, none, tmp_path):
    token_file.write_tokens(docs, str(tmp_path / "a"))
    got = sorted(token_file.read_tokens(spark, str(tmp_path / "a"), with_ids=True).collect(), key=lambda r: r["start"])
    assert [r["k"] for r in got] == [None, 1, 2, 3, 4, 5, 5, 6, 7, 8, 9]
    assert [r["start"] for r in got] == [sum(r["n_tokens"] for r in got[:i]) for i in range(len(got))]
    tok = token_file.encode([r["text"] for r in docs.where("doc_id IN (6, 9)").orderBy("doc_id").collect()], 2)
    assert got[7]["ids"] == tok[0].tolist() and got[10]["ids"] == tok[1].tolist()
    token_file.write_tokens(none, str(tmp_path / "b"))
    assert token_file.read_tokens(spark, str(tmp_path / "b")).count() == 0


def test_html_text(spark):
    pages = [None, "", "<html>", "plain words here", "<p>a<p>b &lt;c&gt;", "<script>x</script>", "<nav>menu</nav><article>T<b>i</b>t\n  le</article><footer>f</footer>", "<div class='ad'>buy", "<!-- x", "<p a='>'>q</p>"]
    df = spark.createDataFrame([(i, None, h, "t") for i, h in enumerate(pages)], "page_id long, url string, html string, text string")
    got = by_id(html_text.extract(df))
    assert [got[i]["text"] for i in range(10)] == ["", "", "", "plain words here", "a b <c>", "", "Tit le", "", "", "q"]
    assert all(got[i]["n_chars"] == len(got[i]["text"]) for i in range(10))


def test_jaccard_join(docs, none):
    got = jaccard_join.similar_components(docs).collect()
    assert len(got) == docs.count()
    at = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got}
    assert at[1] == (0, 1) and at[2] == (0, 2) and at[3] == (0, 3) and at[5] == (9, 4) and at[7][1] == 6 and at[None] == (9, None) and at[8] == (1, 8)
    assert jaccard_join.similar_components(none).count() == 0
    kept = sorted((r["doc_id"] for r in jaccard_join.keep_one(docs).collect()), key=str)
    assert kept == [1, 2, 3, 4, 6, 8, 9, None]


def test_packing(docs, none):
    got = packing.pack(docs).collect()
    assert packing.pack(none).count() == 0
    per: dict = {}
    for r in got:
        per.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in per.values():
        end = 0
        for at, n in sorted(places):
            assert at == end
            end += n
        assert end <= packing.CAPACITY


def test_quality(spark, docs, none):
    labels = spark.createDataFrame([(4, 1), (5, 0), (None, 1), (8, None)], "doc_id long, quality int")
    model = quality.train(docs, labels)
    got = quality.score(docs, model).collect()
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got)
    assert quality.score(docs, quality.train(none, labels.limit(0))).where("score = 0.5").count() == docs.count()


def test_decontaminate(spark, docs, none):
    item = "Alice Smith bought 12 apples and 7 pears for 3 dollars at the market near Paris on that day"
    bench = spark.createDataFrame([(1, item, "d"), (2, None, "d"), (3, "", "d"), (3, "short", "d")], "item_id long, text string, doc string")
    extra = [(20, "Intro. " + item + ". End."), (21, "So, then Bob Jones bought 15 apples and 9 pears for 4 dollars at the market near Rome on that day"), (22, "Alice Smith sold nothing at all on that day and went away")]
    more = spark.createDataFrame([(i, t, None, None, 0, "k", "t", 1, "x") for i, t in extra], DOCS)
    got = {r["doc"]: r for r in decontaminate.leaks(docs.unionByName(more), bench).collect()}
    assert set(got) == {20, 21} and got[20]["exact"] and not got[21]["exact"]
    assert decontaminate.leaks(docs, bench.limit(0)).count() == 0 and decontaminate.leaks(none, bench).count() == 0
    assert decontaminate.drop_leaked(docs.unionByName(more), bench).count() == docs.count() + 1


def test_pipeline_stages_keep_columns(spark, docs):
    slim = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for name, f in corpus_pipeline.STAGES[1:4]:
        out = f(spark, slim, "/root/testdata/sf0.001")
        assert out.columns == slim.columns, name
