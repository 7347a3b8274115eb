import math

import duckdb
import pytest

from tokencascade.queries import QUERIES, SQL

from .conftest import SF

TABLES = "region nation customer supplier part orders lineitem events documents pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    return None if isinstance(v, float) and math.isnan(v) else round(v, 9) if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_oracle(spark, duck, name):
    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    r = duck.execute(SQL[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == cols
    want = [tuple(plain(row[names.index(c)]) for c in cols) for row in r.fetchall()]
    got = [tuple(plain(v) for v in row) for row in df.select(*cols).collect()]
    assert sorted(got, key=repr) == sorted(want, key=repr)


def test_entry_works_without_the_pipeline_operators(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 4
    assert set(QUERIES) <= set(entry.queries())


def test_letter_dots_of_whole_texts(spark, duck, tmp_path):
    texts = ["Das ist z. B. so, d.h. anders.", "z..B. a.b.c. x...", "ä. 1a. A1. \u00a0Ö.\nE.", "(S. 8) keine", "", None]
    want = [(0, "z."), (0, "B."), (0, "d."), (0, "h."), (1, "B."), (1, "a."), (1, "b."), (1, "c."), (2, "ä."), (2, "Ö."), (2, "E."), (3, "S.")]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = QUERIES["mark_letter_dot_documents"](spark, str(tmp_path)).orderBy("key", "match_no").collect()
    assert [(r.key, r.match) for r in got] == want
    duck.execute(f"create or replace temp view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    assert sorted(duck.execute(SQL["mark_letter_dot_documents"]).fetchall()) == [tuple(r) for r in got]
    duck.execute("drop view temp.documents")


@pytest.mark.parametrize("name", ["lexicon_sizes", "rule_table", "udtf_tokens", "sql_tokenize", "published_ranking", "published_macro", "published_harmonic", "published_error_sums", "worked_examples"])
def test_reads_a_given_table(spark, name):
    assert "FileScan parquet" in QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
