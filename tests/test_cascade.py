import re

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tokencascade.functions.rules import rules
from tokencascade.operators import baseline, evaluate, mining, tokenizer
from tokencascade.operators.examples import EXAMPLES, PLANTS
from tokencascade.streaming import stream

from .conftest import SF


def tokens(spark, texts, **options):
    rows = tokenizer.token_arrays(spark.createDataFrame([(t,) for t in texts], "text string"), **options).collect()
    return [[(x.token, x.token_class) for x in r.tokens] for r in rows]


@pytest.mark.parametrize("profile", ["submission", "revised"])
def test_worked_examples(spark, profile):
    some = [(t, list(k)) for p, t, k in EXAMPLES if p == profile]
    assert [[a for a, _ in x] for x in tokens(spark, [t for t, _ in some], profile=profile)] == [k for _, k in some]


def test_edge_inputs(spark):
    got = tokens(spark, [None, "", " \n\t", "ab ", "👍🏽 é", "<b\nc='d'>x"])
    assert [[a for a, _ in x] for x in got] == [[], [], [], ["ab", ""], ["👍🏽", "é"], ["<b\nc='d'>", "x"]]


def test_executors_agree_and_conserve(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    some = rules()
    for r in tokenizer.token_arrays(docs).select("text", "tokens").collect():
        got = [(x.token, x.token_class) for x in r.tokens]
        assert got == tokenizer.python_tokens(r.text, some)
        assert "".join(re.sub(r"\s", "", a) for a, _ in got) == re.sub(r"\s", "", r.text)


def test_order_matters(spark):
    """Addresses moved behind the brackets are cut: the order is not arbitrary."""
    some = rules()
    df = spark.createDataFrame([("2016-05-15",)], "text string")
    first = [x.token for x in tokenizer.token_arrays(df, rule_list=some).first().tokens]
    assert first == ["2016", "-05", "-15"]
    url_late = [r for r in some if r.rule_id != "R3"] + [r for r in some if r.rule_id == "R3"]
    df = spark.createDataFrame([("http://a.de/x(y)",)], "text string")
    assert [x.token for x in tokenizer.token_arrays(df, rule_list=some).first().tokens][0].startswith("http://a.de/x(y")
    assert [x.token for x in tokenizer.token_arrays(df, rule_list=url_late).first().tokens][0] != "http://a.de/x(y"


def test_switches(spark):
    assert [a for a, _ in tokens(spark, ["deineMutter"], split_camel_case=False)[0]] == ["deineMutter"]
    assert [a for a, _ in tokens(spark, ["WS05/06"], experimental=("year_pair",))[0]] == ["WS", "05/06"]
    assert [a for a, _ in tokens(spark, ["Muster2007"], experimental=("citation",))[0]] == ["Muster", "2007"]
    assert [a for a, _ in tokens(spark, ["Blume2000"], experimental=("citation",))[0]] == ["Blume", "2000"]  # the harm it does
    assert [a for a, _ in tokens(spark, ["3-5"], experimental=("hyphen_range",))[0]] == ["3", "-", "5"]


def test_plan_has_no_exchange_and_each_rule_once(spark):
    df = tokenizer.tokenize(spark.read.parquet(f"{SF}/documents.parquet"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    assert plan.count("[?!]+") == 1


def test_baseline_variants(spark):
    df = spark.createDataFrame([("a\\b, c-d\n<br>\n<i>x</i>",)], "text string")
    assert baseline.baseline_arrays(df).first().tokens == ["a\\b", ",", "c", "-", "d", "<br>", "<i>x</i>"]
    assert baseline.baseline_arrays(df, backslash=True).first().tokens[:3] == ["a", "\\", "b"]


def test_metric_identities(spark):
    df = spark.createDataFrame([("x", ["ab", "c"], ["a", "bc"], ["ab", "c"], [])], "dataset string, gold array<string>, s array<string>, same array<string>, none array<string>")
    rows = {r.system: r for r in evaluate.prf(evaluate.boundary_counts(df, ("s", "same", "none"))).collect()}
    assert (rows["s"].tp, rows["s"].fp, rows["s"].fn) == (1, 1, 1)
    assert rows["same"].f1 == rows["same"].precision == rows["same"].recall == 1
    assert rows["none"].precision is None and rows["none"].recall == 0
    swapped = evaluate.prf(evaluate.boundary_counts(df, ("gold",), gold="s")).first()
    assert (swapped.precision, swapped.recall) == (rows["s"].recall, rows["s"].precision)


def test_boundary_rows_equal_arrays(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(20)
    arrays = tokenizer.token_arrays(docs).select("doc_id", evaluate.boundaries("tokens.token").alias("b")).collect()
    rows = evaluate.boundary_rows(tokenizer.tokenize(docs)).collect()
    assert sorted((r.doc_id, x) for r in arrays for x in r.b) == sorted((r.doc_id, r.offset) for r in rows)


def test_published_arithmetic():
    f1 = {(s, d): f for s, d, _, _, f in evaluate.PUBLISHED}
    assert [round((f1[s, "cmc"] + f1[s, "web"]) / 2, 2) for s in ("baseline", "submission", "revised")] == [96.73, 99.57, 99.73]
    assert sum(a for _, a, _ in evaluate.PUBLISHED_ERRORS) == 25 + 33 and sum(b for *_, b in evaluate.PUBLISHED_ERRORS) == 23 + 27
    assert len(PLANTS) == len({p[1] for p in PLANTS})


def test_mining(spark):
    df = spark.createDataFrame([("usw. usw. usw. und MySpace A&B",)], "t string")
    assert [tuple(r) for r in mining.mine_abbreviations(df, "t").collect()] == [("usw", 3, 0)]
    assert [r.entry for r in mining.mine_camel(df, "t").collect()] == ["MySpace"]
    assert [r.entry for r in mining.mine_amp_plus(df, "t").collect()] == ["A&B"]


def test_stream_equals_batch(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(stream.EVENTS).parquet(str(tmp_path / "in"))
    run = stream.class_counts(stream.token_stream(source)).writeStream.outputMode("complete").format("memory").queryName("counted").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "check")).start()
    run.awaitTermination(120)
    batch = stream.class_counts(stream.token_stream(spark.read.parquet(f"{SF}/events.parquet").select("event_id", "ts", "props")))
    assert sorted(map(tuple, spark.table("counted").collect())) == sorted(map(tuple, batch.collect()))


def test_plain_words_are_set_aside_and_nothing_else(spark):
    """Runs of plain words pass by the rules in one segment; words of lists, and what a rule reads from a neighbour, do not change."""
    from tokencascade.functions.rules import plain_words, rules

    plain = tokenizer._python(plain_words(rules()).pattern.replace(r"\z", r"\Z"))
    assert [m[0] for m in plain.finditer("so ja aka nein  Wort. am 3. Mai xD gut\n")] == ["so ja ", "nein  ", "am ", "Mai ", "gut\n"]
    assert plain_words(rules(lexicons={"netspeak": ("na ja",)})) is None
    texts = ["am 3. so ja 3.", "aka Aka lol. so\n 's ist", "max [at] so [dot] de ja", "'so ja' er'", "XD so xD", "so , ja 3.\n wort", "a B c", "ja"]
    for options in ({}, {"profile": "submission"}, {"lexicons": {"netspeak": ("so", "ja"), "multi_dot": ("wo",)}}):
        for text in texts:
            r = tokenizer.token_arrays(spark.createDataFrame([(text,)], "text string"), **options).first()
            assert [(x.token, x.token_class) for x in r.tokens] == tokenizer.python_tokens(text, rules(**options)), (text, options)


def test_python_executor_holds_few_texts_at_a_time(spark):
    """Batches go back every so many characters; rows, nulls and other columns stay."""
    df = spark.createDataFrame([(i, "Am 3. Mai, d.h. 80kg." if i % 5 else None) for i in range(40)], "doc_id long, text string").coalesce(1)
    whole = tokenizer.tokenize(df).orderBy("doc_id", "token_no").collect()
    for at_once in (1, 50, 10**6):
        assert tokenizer.tokenize_pandas(df, at_once=at_once).orderBy("doc_id", "token_no").collect() == whole
    rows = tokenizer.tokenize_pandas(df.withColumn("n", F.array(F.lit(1))), keys=("doc_id", "n"), explode=False, at_once=50).collect()
    assert [(r.doc_id, r.n, len(r.tokens)) for r in rows] == [(i, [1], 9 if i % 5 else 0) for i in range(40)]


def test_dictionary_counts_equal_boundary_counts(spark):
    """Counted where the tokens are made, in parts of any size, with nulls, empty texts and tokens; nothing but counts shuffles."""
    texts = ["Am 3. Mai, d.h. 80kg.", None, "", "max (at) example (dot) org <a b='c d'>3.  x</a>", "😀\u00a0ab", "so ja nein"] * 7
    rows = [("ab"[i % 2], t, (t or "").split(" ") + ["", "x y"][: i % 3], [t] if t and i % 4 else None) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "dataset string, text string, gold array<string>, baseline array<string>").coalesce(1)
    arrays = df
    for p in ("submission", "revised"):
        arrays = tokenizer.token_arrays(arrays, "text", p, profile=p).withColumn(p, F.transform(p, lambda t: t["token"]))
    want = sorted(map(tuple, evaluate.boundary_counts(arrays, ("submission", "revised")).collect()))
    base = sorted(map(tuple, evaluate.boundary_counts(df.where("baseline is not null"), ("baseline",)).collect()))
    for at_once in (1, 30, 10**6):
        got = evaluate.dictionary_counts(df, (), ("submission", "revised"), at_once=at_once)
        assert sorted(map(tuple, got.collect())) == want
        got = evaluate.dictionary_counts(df.where("baseline is not null"), ("baseline",), (), at_once=at_once)
        assert sorted(map(tuple, got.collect())) == base
    plan = evaluate.dictionary_counts(df, ("baseline",), ("revised",))._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "ArrowEvalPython" not in plan


ODD = ["Am 3. Mai\u2028 und\u2029 3.\x85 so", "3.\u00a0 Mai 12. \u00a0x", "max [at] example [dot] org a@b.de", "<a b='c d'>\n<x>\r\nvor <b> x\n<y>\x85", None, "", " \n\t", "\u00a0", "Äß ÷x é× Ωμέγα naïve œuvre",
       "lol lolita xd Xd XD :D km kmh nein-ja d.h. dh.", "3.", "3. ", "a\x0bb\x0cc\x1cd", "x  \n 4.  \n y", "<!-- a --> b < c", "\x00 😀é ١. x"]


def test_sizes_by_distinct_chunks_equal_those_of_the_texts(spark):
    """Cut at the bytes of all texts at once, from any place of an array: the same tokens as text by text, also those of the baseline in Spark."""
    some = [tuple(rules(profile=p)) for p in ("submission", "revised")]
    texts = ODD + [t for _, t, _ in EXAMPLES] + [f"so {p[1]} ja. {p[1]}" for p in PLANTS]
    base = baseline.baseline_arrays(spark.createDataFrame(list(enumerate(texts)), "i int, text string")).orderBy("i").collect()
    assert [r.tokens or [] for r in base] == [baseline.python_tokens(t) for t in texts]
    want = [[tokenizer.bare_lengths(x for x, _ in tokenizer.python_tokens(t, r)) for t in texts] for r in some] + [[tokenizer.bare_lengths(r.tokens or []) for r in base]]
    sizes = evaluate.Sizes(tuple(some), True)
    for start, end in [(0, len(texts)), *((i, i + 2) for i in range(len(texts) - 1)), (3, 3)]:
        got = list(sizes.texts(pa.array(["3. ", *texts, "x"]).slice(start + 1, end - start)))
        assert [(a.tolist(), n.tolist()) for a, n in got] == [([x for t in w[start:end] for x in t], [len(t) for t in w[start:end]]) for w in want]


def test_plain_words_reach_no_rule_and_no_dictionary(spark):
    """Score queries: words that no rule matches cost no look-up, however many there are, and the baseline's tokens are not made by Spark."""
    from tokencascade.queries import QUERIES

    sizes = evaluate.Sizes(tuple(tuple(rules(profile=p)) for p in ("submission", "revised")), True)
    words = ["".join(chr(97 + i // 26**k % 26) for k in range(4)) + "ende" for i in range(20_000)]
    got = list(sizes.texts(pa.array([" ".join(words), "Äußerst lol", "x" * 10**6])))
    assert [(a.tolist(), n.tolist()) for a, n in got] == [([8] * 20_000 + [7, 3, 10**6], [20_000, 2, 1])] * 3 and list(sizes.known) == ["lol"]
    # a rule of which nothing is known, or with entries that a longer word may begin with, sends every chunk to the dictionary
    listed = rules(lexicons={"multi_dot": ["so"]})
    assert evaluate.Sizes((tuple(listed),), False).listed is None and [a.tolist() for a, _ in evaluate.Sizes((tuple(listed),), False).texts(pa.array(["sofort anders"]))] == [tokenizer.bare_lengths(x for x, _ in tokenizer.python_tokens("sofort anders", listed))]
    plan = QUERIES["score_ranges"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "baseline#" not in plan


def test_dictionary_agrees_in_the_row(spark, tmp_path):
    """Tokens of both executors are compared in the row: no join or exchange of them, and texts of one key do not mix."""
    from tokencascade.queries import QUERIES

    texts = ["Am 3. Mai\u2028 und 3.\u2028", "٣:٤٥ ٣.٤ und 3.\r\n<b>x</b>", None, "", " \n", "das ist 'so'\u2029 3.", "so. So, a.b.c. 12.5.2016 80kg ;-) A&B"]
    spark.createDataFrame([(1, 1, t) for t in texts], "conv_id long, turn int, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    spark.createDataFrame([(1, t) for t in texts], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, t) for t in texts], "page_id long, html string").write.parquet(f"{tmp_path}/pages.parquet")
    df = QUERIES["dictionary_agrees"](spark, str(tmp_path))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "collect_list" not in plan and "hashpartitioning" not in plan
    assert sorted(map(tuple, df.collect())) == [("conversations", 0), ("documents", 0), ("pages", 0)]
