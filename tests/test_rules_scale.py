"""Every rule on its worst texts, through Spark: no stack overflow, and time that grows with the text, not its square."""

import re
import time

import pytest
from pyspark.sql import functions as F

from tokencascade.functions.lexicons import LEXICONS
from tokencascade.functions.rules import all_rules, rules
from tokencascade.operators import mining, tokenizer

N = 100_000
WORST = (
    "<a" + ' b="c"' * N + ">", "<a" + " b" * N, "<!--" * N, "<!-- " + "- <" * N, "<!" * N, "x@b" + ".c" * N, "x@" + "b.cd." * N + "1", "a" * N + "@", "a@" * N,
    "a[at]b" + ".c" * N, "a[at]b" + "[dot]c" * N, "a [at] b" + " (dot) c" * N, "a." * N + "x", "a.de." * N + "1", "a.de/" * N, "a" + ".de" * N, "a-" * N + ".de", "a/" * N + "x.q", "a/b.jpg/" * N, "a.jpg" * N,
    "http://" * N, "http://" + "(" * N, "www." * N, "doi:" + "." * N, "a" + "&b" * N, "a" * N + "&", "a&" * N, ":-(" * N, ";)" * N, "@a" * N, "#a" * N, "*a" * N, "*a*" * N,
    "aB" * N, "aIn" * N, "a" * N + "In", "a" * N + "B" * N, "a." * N, "ab." * N, "1." * N, "1/" * N, "1" * N + "/", "1" * N + "/" + "1" * N + "/", "1,2e+" * N, "1.5" * N, "-1" * N, "12:30:" * N, "2016-05-" * N, "05/15/" * N,
    "," * N + "a", ".,;:" * N + "a", "!?" * N, "->" * N, "--" * N, "'a" * N, "'a'" * N, "a' " * N, "`" * N, "[(" * N, "–" * N, "." * N, "3. " * N, "3." + " " * N + "(", " " * N, "\u00a0" * N, "\ue000" * N, "a\n" * N, "ä" * N, "👍" * N,
)


def test_every_rule_survives_its_worst_text(spark):
    """Each rule alone on every text of 100,000 repetitions, and the whole cascade of either profile."""
    df = spark.createDataFrame([(i, t) for i, t in enumerate(WORST)], "doc_id long, text string").repartition(8, "doc_id").cache()
    df.count()
    for rule in all_rules():
        began = time.time()
        tokenizer.mark(df, rule.rule_id).groupBy("doc_id").agg(F.count("*")).write.format("noop").mode("overwrite").save()
        assert time.time() - began < 30, rule.rule_id
    for profile in ("submission", "revised"):
        began = time.time()
        bad = tokenizer.conserved(df, profile=profile).where("not conserved").count()
        assert bad == 0 and time.time() - began < 120, profile
    df.unpersist()


def test_special_characters_come_back(spark):
    texts = ["\ue000\ue001\ue002\ue003\ue004\ue005 \ue002\ue003 \uf8fe\uf8fd", "a\ue002b. \ue002\ue005\ue004", "\ue000", "x\ue001:-) \ue002"]
    rows = tokenizer.token_arrays(spark.createDataFrame([(t,) for t in texts], "text string")).collect()
    for r in rows:
        assert "".join(x.token for x in r.tokens) == re.sub(r"\s", "", r.text)


def one(spark, text, **options):
    r = tokenizer.token_arrays(spark.createDataFrame([(text,)], "text string"), **options).first()
    assert [(x.token, x.token_class) for x in r.tokens] == tokenizer.python_tokens(text, rules(**options))
    return [x.token for x in r.tokens]


@pytest.mark.parametrize(
    ("text", "want"),
    [
        ("1,2e+5 und 3e-7", ["1,2e+5", "und", "3e-7"]),
        ("a+b C&A", ["a", "+", "b", "C&A"]),
        ("ja ;) ;D :-/ :o 8-) :3 =/", ["ja", ";)", ";D", ":-/", ":o", "8-)", ":3", "=/"]),
        ("um 12:30 (S. 8) &auml;) x", ["um", "12:30", "(", "S.", "8", ")", "&auml", ";", ")", "x"]),
        ("'Hallo' sagt Hans' Freund, 's ist so 'n Haus'", ["'", "Hallo", "'", "sagt", "Hans'", "Freund", ",", "'s", "ist", "so", "'n", "Haus'"]),
        ("('Haus')", ["(", "'", "Haus", "'", ")"]),
        ("Bzw. so ist Max. da", ["Bzw.", "so", "ist", "Max", ".", "da"]),
        ("max[AT]example(dot)org max (at) example (dot) org", ["max[AT]example(dot)org", "max (at) example (dot) org"]),
        ("Am 3. www.x.de und 3.", ["Am", "3.", "www.x.de", "und", "3", "."]),
        ("a.de.com.x b.info/c.d, Ende.Dann", ["a.de.com", ".", "x", "b.info/c.d", ",", "Ende.Dann"]),
        ("a/b.jpg/c x@b.de1 y@b.c.de.f", ["a/b.jpg", "/c", "x@b.de", "1", "y@b.c.de", ".", "f"]),
        ("eins ,,zwei.. drei,. x", ["eins", ",", ",zwei", "..", "drei", ",", ".", "x"]),
    ],
)
def test_readings(spark, text, want):
    assert one(spark, text) == want


def test_options(spark):
    assert one(spark, "3. Mai am 4.", ordinal_policy="always") == ["3.", "Mai", "am", "4."]
    assert one(spark, "3. Mai am 4.", ordinal_policy="never") == ["3", ".", "Mai", "am", "4", "."]
    assert one(spark, "*kopfkraatz*", action_word="keep") == ["*kopfkraatz*"]
    with pytest.raises(ValueError):
        rules(ordinal_policy="sometimes")


def test_parts_and_lines_keep_all_tokens(spark):
    text = "Am 3. Mai, d.h. 80kg.\nNoch eine Zeile ohne Ende " + "x" * 200 + " usw. so\n\n2016-05-15"
    df = spark.createDataFrame([(1, text, "clash", 5)], "doc_id long, text string, tokens string, _text int")
    whole = [r.token for r in tokenizer.tokenize(df).orderBy("token_no").collect()]
    lines = [r.token for r in tokenizer.tokenize(df, by_line=True).orderBy("line_no", "token_no").collect()]
    parts = [r.token for r in tokenizer.tokenize(df, by_line=True, max_chars=40).orderBy("line_no", "part_no", "token_no").collect()]
    assert whole == lines and "".join(parts) == "".join(whole) and max(map(len, parts)) == 200


def test_mined_lists_feed_the_cascade(spark):
    """Lists of the published sizes, one of them mined from texts: same tokens as by hand, one hash set a list."""
    texts = spark.createDataFrame([("MeineFirma und MeineFirma bzw. usf. usf.",)], "t string")
    camel = [r.entry for r in mining.mine_camel(texts, "t").collect()]
    dots = [r.entry + "." for r in mining.mine_abbreviations(texts, "t").collect()]
    many = {
        "internal_capitals": [f"Wort{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676)}Teil" for i in range(7005 - len(camel))] + camel,
        "plus_ampersand": [f"Haus{i}&Hof" for i in range(643)], "abbreviations": [f"abk{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676)}." for i in range(1104 - len(dots))] + dots,
        "multi_dot": [f"Dipl.-X{i}." for i in range(29)],
    }
    assert len(set(many["internal_capitals"])) == 7005 and len(set(many["abbreviations"])) == 1104
    text = "MeineFirma WortabcTeil deineMutter usf. haus17&hof Haus3&Hof Dipl.-X7. O'Neil's"
    began = time.time()
    df = tokenizer.token_arrays(spark.createDataFrame([(text,)], "text string"), lexicons=many)
    assert "InSet" in df._jdf.queryExecution().optimizedPlan().toString() or "INSET" in df._jdf.queryExecution().optimizedPlan().toString()
    got = [x.token for x in df.first().tokens]
    assert got == ["MeineFirma", "WortabcTeil", "deine", "Mutter", "usf.", "haus17&hof", "Haus3&Hof", "Dipl.-X7.", "O'Neil's"]
    assert time.time() - began < 60
    assert set(LEXICONS) >= set(many)


def test_long_texts_score_in_time(spark):
    from tokencascade.operators import evaluate

    df = spark.createDataFrame([(1, ["ab"] * 300_000, ["a", "b"] * 300_000)], "dataset int, gold array<string>, s array<string>")
    began = time.time()
    r = evaluate.boundary_counts(df, ("s",)).first()
    assert (r.tp, r.fp, r.fn) == (300_000, 300_000, 0) and time.time() - began < 60
    text = "ja nein " * 100_000
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    assert tokenizer.with_spacing(df).where("space_after and (first_token = (token_no = 0))").count() == 200_000


def test_dictionary_executor_is_the_cascade(spark):
    texts = [(1, "Am 3. Mai, 3. Dr. X, am 3.\nmax (at) example (dot) org <a b='c d'>3.  \n x</a> 'Hallo' deineMutter, ;-) 3. www.a.de 12.5. 4."), (2, None), (3, "  "), (4, "3.")]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    a = [(r.doc_id, r.token, r.token_class) for r in tokenizer.tokenize(df).orderBy("doc_id", "token_no").collect()]
    b = [(r.doc_id, r.token, r.token_class) for r in tokenizer.tokenize_dictionary(df).orderBy("doc_id", "chunk_no", "in_chunk").collect()]
    assert a == b
