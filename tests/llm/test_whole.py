"""Cases in which an operator once did less than its whole job."""

import gc
import time
from collections import Counter
from unittest import mock

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from meshspark.llm import decontaminate, html_text, jaccard_join, memory, packing, quality, secret_scan, tokens, url_filter

LONG = ("long text " * 30).strip()


def test_windows_decide_on_pages_with_article():
    story = ("a story told " * 20).strip()
    assert html_text.main_text(f"<div class=content>{story}</div><article>{LONG}</article>") == f"{story} {LONG}"
    assert html_text.main_text(f"<p>{LONG}</p><section class=comments><article>{story}</article></section>") == LONG
    assert html_text.main_text(f"<p>{LONG}</p><article class=promo>{story}</article>") == LONG
    # a bare tag decides nothing: without a surge in it, the article's short line beyond a dive goes
    assert html_text.main_text(f"<body><div>{LONG}</div><nav>menu</nav><article>Short.</article></body>") == LONG


def test_parts_dropped_inside_a_container_do_not_end_a_run():
    page = "<div><h1>Short title</h1><div class=ad>buy</div><p>{}</p><div class=ad>buy</div><p>A short closing line.</p></div>"
    for p in (page, page.replace("div>", "body>", 1)[:-6] + "</body>"):
        assert html_text.main_text(p.format(LONG)) == f"Short title {LONG} A short closing line."
    assert html_text.main_text(f"<div><p>{LONG}</p><p><a href=1>all link</a></p><p>end.</p></div>") == f"{LONG} all link end."
    # between containers a dropped part still ends it
    assert html_text.main_text(f"<div>Site</div><nav>menu</nav><div>{LONG}</div><footer>f</footer><div>Small print</div>") == LONG


def test_document_on_the_first_bit_of_the_screen_is_linked(spark):
    bit = F.pmod(F.xxhash64("id"), F.lit(jaccard_join.BITMAP_BITS))
    first, last = (spark.range(1 << 27).where(bit == b).first()["id"] for b in (0, jaccard_join.BITMAP_BITS - 1))
    screen = jaccard_join.bitmap_of(spark.createDataFrame([(first,), (last,)], "id long"), "id")
    assert screen[0] == 1 and screen[-1] == 128 and not screen[1:-1].any()
    words = [f"w{i}" for i in range(200)]
    texts = [(first, " ".join(words)), (last, " ".join(words + ["more"])), (7, " ".join(words[::-1]))]
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.similar_components(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
    assert got == {first: min(first, last), last: min(first, last), 7: 7}


def leaked(spark, item, text):
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    found = decontaminate.leaks(spark.createDataFrame([(1, text)], "doc_id long, text string"), bench).collect()
    return (found[0]["covered"], found[0]["item_tokens"], found[0]["exact"]) if found else None


def test_covered_tokens_are_united_over_shifts(spark):
    words = [f"word{chr(97 + i // 20)}{chr(97 + i % 20)}" for i in range(40)]
    split = " ".join([*words[:13], "really", *words[13:26], "indeed", *words[26:]])
    assert leaked(spark, " ".join(words), f"before {split} after") == (40, 40, True)
    back = " ".join([*words[26:], *words[13:26], *words[:13]])  # not in order
    assert leaked(spark, " ".join(words), back) is None


def test_runs_of_names_are_one_name(spark):
    item = "the train from Springfield to the old harbour leaves with all the people who live near Springfield on market days"
    assert leaked(spark, item, "so " + item.replace("Springfield", "New York") + " then") == (20, 20, False)
    assert leaked(spark, item.replace("Springfield", "New York"), item) == (22, 22, False)


def test_a_slot_conflict_voids_its_own_windows_only(spark):
    words = [f"word{chr(97 + i // 20)}{chr(97 + i % 20)}" for i in range(60)]
    words[20] = words[40] = "12"
    other = [*words[:40], "15", *words[41:]]
    assert leaked(spark, " ".join(words), " ".join(other)) == (59, 60, False)
    fruit = "if somebody has 2 apples and 3 pears then how many fruits are there in all of the baskets"
    assert leaked(spark, fruit, fruit.replace("2", "5").replace("3", "5")) == (19, 19, False)
    twice = fruit.replace("2", "7") + " or " + fruit.replace("2", "8")
    assert leaked(spark, fruit, twice) == (19, 19, False)


def test_short_items_are_found_in_longer_documents(spark):
    around = "some words before it {} and some more words after it"
    assert leaked(spark, "who wrote this old song", around.format("who wrote this old song")) == (5, 5, True)
    assert leaked(spark, "how many minutes are in 3 days", around.format("how many minutes are in 5 days")) == (7, 7, False)
    assert leaked(spark, "who wrote this old song", around.format("who wrote that old song")) is None
    # slots alone match their own values only
    assert leaked(spark, "12 15", around.format("13 17")) is None
    assert leaked(spark, "12 15", around.format("12 15")) == (2, 2, True)


def test_packing_comes_back_to_other_fillings():
    lengths = Counter([336, 398, 414, 665, 676, 902, 1027, 1108, 1217, 1271])
    plan, facts = packing.make_plan(lengths, 2048)
    assert facts["bins"] == facts["lower_bound"] == 4 and facts["best_fit"] == facts["bin_completion"] == 5 and facts["optimal"]
    assert Counter(x for f, n in plan for x in f * n) == lengths and all(sum(f) <= 2048 for f, _ in plan)
    # without nodes the incumbent stands, and is not called optimal
    assert packing.make_plan(lengths, 2048, nodes=0)[1] | {"waste": 0} == facts | {"bins": 5, "optimal": False, "waste": 0}


VALUE = "Zx81kQp0LmN47rTa"


def test_pairs_of_many_forms_are_lexed():
    forms = """run --private-key=VALUE now|run --private-key VALUE now|java -Dpwd=VALUE Main|env["SIGNING_KEY"] = "VALUE"|passphrase: str = "VALUE"
--db-passphrase=VALUE|<entry name="passphrase">VALUE</entry>|<passphrase>VALUE</passphrase>|<db passphrase="VALUE"/>|signing_key = decode("VALUE")
{"private": {"key": "VALUE"}}|private:;  key: VALUE;x: 1|a = "VALUE";b = a;signing_key = b|props.setProperty("db.passphrase", "VALUE");
export BASE=VALUE;SIGNING_KEY=${BASE}|Authorization: Bearer VALUE|const signingKey = `VALUE`|db := "VALUE";credential => db|# passphrase: "VALUE"
it's a passphrase = 'VALUE'|signing_key: Dict[str, str] = 'VALUE'|passphrase = \"\"\"VALUE\"\"\"|let signing_key: &str = "VALUE"|credentials: |-;  VALUE;other: x"""
    for form in forms.replace("\n", "|").replace("|-;", "\1").split("|"):
        text = form.replace("\1", "|;").replace(";", "\n").replace("VALUE", VALUE)
        at = text.index(VALUE)
        assert secret_scan.lexed_spans(text) == [(at, at + len(VALUE), "lexed")], text


def test_values_in_pieces_are_lexed():
    for text in ('signing_key = "Zx81kQp0" + "LmN47rTa"', 'signing_key = ("Zx81kQp0"\n   "LmN47rTa")', 'a = "Zx81kQp0"\nsigning_key = a + "LmN47rTa"'):
        assert [text[a:b] for a, b, _ in secret_scan.lexed_spans(text)] == ["Zx81kQp0", "LmN47rTa"], text


def test_what_gives_no_secret():
    assert secret_scan.lexed_spans("--verbose --out file.txt a[1] = 2 and count: int = 12") == []
    for text in (f'signing_key = os.getenv("DB_{VALUE}")', f'auth:\n  url: {VALUE}', f'color = "{VALUE}"', f"the signing key is known, {VALUE} isn't it"):
        assert secret_scan.lexed_spans(text) == [], text


def test_scans_take_time_in_proportion_to_the_text():
    for piece in ('password = "abcdefgh1" ', "key: ", "'", '{"key":', "key:\n", '<key a="', "key = a(", '"key1"+', "key: |\n a\n", "key"):
        began = time.process_time()
        secret_scan.all_spans("key = 1 " + piece * (300_000 // len(piece)))
        assert time.process_time() - began < 20, piece
    for piece in ("<p ", "<p a='", '<p a="', "<div>", "<script></script ", "<body>", "</p", '<p a="\' '):
        began = time.process_time()
        html_text.main_text(piece * (300_000 // len(piece)) + "'" + "</b>" * 20_000)
        assert time.process_time() - began < 20, piece


def test_the_longest_rule_is_the_one_of_most_characters(spark):
    pages = spark.createDataFrame([(1, "http://www.example.com/aaaaaaaaaaaa"), (2, "http://www.example.com/ab"), (3, "http://b.org/")], "page_id long, url string")
    rules = spark.createDataFrame([("block", "com", "/aaaaaaaaaaaa"), ("allow", "example.com", "/a"), ("allow", "b.org", "/"), ("block", "b.org", "/")], "action string, host string, path string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in url_filter.filter_urls(pages, rules).collect()}
    assert got == {1: ("com/aaaaaaaaaaaa", "block"), 2: ("example.com/a", "allow"), 3: ("b.org/", "block")}


def test_one_row_of_a_repeated_id_stays_by_its_columns(spark):
    rows = [(1, "b text here", "x"), (1, "a text here", "y"), (2, "some other words", "z"), (None, "a text here", "n")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for part in (docs, docs.orderBy("source", ascending=False)):
        assert sorted(map(str, (tuple(r) for r in jaccard_join.keep_one(part).collect()))) == sorted(map(str, [rows[1], rows[2], rows[3]]))


def test_the_sample_has_its_size_however_many_documents_there_are(spark):
    docs = spark.range(30_000).selectExpr("id AS doc_id", "concat('words of ', id) AS text")
    share = quality.SAMPLE_DOCS
    labels = docs.selectExpr("doc_id", "1 AS quality")
    model = quality.train(docs, labels, sample_docs=500)
    assert model.cuts.shape[1] and share > 500
    huge = quality.sample_bound(10**11, 40_000)
    assert 0 < huge < 1 << 63 and abs(huge / (1 << 63) * 10**11 - 40_000) < 1


def test_spare_keys_are_never_needed():
    """Linked sets share a key that neither leaves out, whatever the order of keys."""
    import numpy as np

    rnd = np.random.default_rng(4)
    layout = jaccard_join.bands(80)
    for n in (5, 40, 300, 1500):
        for _ in range(40):
            a = np.unique(rnd.integers(0, 1 << 62, n).astype(np.uint64))
            k = int(len(a) * rnd.uniform(0, 0.11))
            b = np.unique(np.concatenate([a[k:], rnd.integers(0, 1 << 62, k).astype(np.uint64)]))
            if 100 * len(np.intersect1d(a, b)) < 80 * len(np.union1d(a, b)):
                continue
            keys = [jaccard_join.keys_of(s, layout, 80) for s in (a, b)]
            order = {x: rnd.random() for x in np.concatenate(keys).tolist()}
            left = []
            for s, own in zip((a, b), keys):
                spare, kept = jaccard_join.spares(s, layout, 80), set()
                for bit in (0, 1):
                    mine = sorted((x for x in own.tolist() if x & 1 == bit), key=order.get)
                    kept |= set(mine[: len(mine) - spare[bit]])
                left.append(kept)
            assert left[0] & left[1]


def test_a_process_keeps_the_memory_of_one_operator():
    def memories():
        gc.collect()
        return sum(isinstance(x, memory.ByteMemory) for x in gc.get_objects())

    texts = ["a text of some words", None]
    batch = pa.RecordBatch.from_pydict({"doc_id": [1, 2], "text": texts})
    docs = mock.Mock(schema=mock.sentinel.schema)
    secret_scan.redact_documents(docs)
    redacted = docs.mapInArrow.call_args.args[0]
    quality.keep_good(docs, quality.fit(np.zeros((0, 20)), np.zeros((0, 20))))
    judged = docs.mapInArrow.call_args.args[0]

    tokens.encode(texts, 0)
    decontaminate.windows(["a text of some words"])
    assert memories() == 1
    assert pa.Table.from_batches(redacted([batch])).to_pylist() == batch.to_pylist() and not memories()
    tokens.encode(texts, 0)
    first = tokens.encoder()
    tokens.encode(texts, 0)
    assert tokens.encoder() is first and memories() == 1  # an operator's own stays from task to task
    del first
    assert pa.Table.from_batches(judged([batch])).to_pylist() == batch.to_pylist() and not memories()


def test_plans_of_packing_need_no_python_workers(spark):
    docs = spark.createDataFrame([(i, "some words " * i) for i in range(9)], "doc_id long, text string")
    assert "Scan ExistingRDD" not in packing.pack(docs)._jdf.queryExecution().executedPlan().toString()
    assert packing.pack(docs.limit(0)).count() == 0
