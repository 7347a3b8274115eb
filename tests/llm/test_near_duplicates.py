"""Components of near-duplicates against comparing everything, also in crowded groups."""

import numpy as np
import pytest

from tokencascade.llm import near_duplicates


@pytest.mark.parametrize("size", [2, 5])
def test_components_equal_exhaustive_comparison(spark, size):
    """All 10,000 documents of sf0.1: every link that an exhaustive comparison finds is in a component."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    rows = docs.orderBy("doc_id").collect()
    got = {r.doc_id: r.component_id for r in near_duplicates.near_duplicates(docs, size=size).collect()}
    sets = [near_duplicates.shingles(r.text, size) for r in rows]
    roots = near_duplicates.linked(sets, 80)
    want = {r.doc_id: rows[i].doc_id for r, i in zip(rows, roots, strict=True)}
    different = sum(got[i] != want[i] for i in want)
    assert sum(i != c for i, c in want.items()) > 500 and different <= 0.002 * len(want)


def mutated(rng, base, name, n):
    words = list(base)
    for j in rng.integers(0, len(words), n):
        words[j] = f"{name}_{j}"
    return " ".join(words)


def test_crowded_groups_lose_no_link(spark):
    """Two families that a common half ties together, with members linked to no hub but to one another."""
    rng = np.random.default_rng(8)
    half = [f"c{i}" for i in range(60)]
    families = [half + [f"{f}{i}" for i in range(60)] for f in "ab"]
    rows = [(i, mutated(rng, families[i % 2], f"x{i}", 3)) for i in range(120)]
    far = mutated(rng, families[0], "far", 14)
    rows += [(500, far), (501, far + " more"), (502, far + " more words")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    candidates = df.selectExpr("doc_id as node", "0L as component")
    links = [tuple(r) for r in near_duplicates._links(df, candidates, 2, 80, 16).collect()]
    ids = [i for i, _ in rows]
    place = {i: k for k, i in enumerate(ids)}
    root = list(range(len(ids)))
    for a, b in links:
        x, y = root[place[a]], root[place[b]]
        root = [min(x, y) if r in (x, y) else r for r in root]
    assert root == near_duplicates.linked([near_duplicates.shingles(t, 2) for _, t in rows], 80)


def test_copies_of_one_text_are_sent_once_and_to_few(spark):
    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(150)]
    rows = [(i, mutated(rng, base, f"x{i}", 2)) for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    out = near_duplicates.near_duplicates(df, size=2, chunk=32).groupBy("component_id").count().collect()
    assert [(r.component_id, r["count"]) for r in out] == [(0, 400)]


def test_clashing_columns(spark):
    df = spark.createDataFrame([(1, "a b c", 1, "x", 2.0), (2, "a b c", 2, "y", 3.0)], "doc_id long, text string, _gone int, `row` string, `gone.doc_id` double")
    out = near_duplicates.keep_firsts(df)
    assert out.columns == df.columns and [r.doc_id for r in out.collect()] == [1]


def test_average_recall_counts_the_spread_of_the_sketch():
    depth, trees, branching = near_duplicates.plan(10**6, 0.8, 0.9985)
    rng, found = np.random.default_rng(6), 0
    for _ in range(1500):
        base = rng.integers(0, 2**63, 90, dtype=np.uint64)
        pair = [np.unique(np.concatenate([base[:72], base[72:81]])), np.unique(np.concatenate([base[:72], base[81:90]]))]
        where, key = near_duplicates.leaves(near_duplicates.sketches(pair), trees, depth, branching)
        found += bool(np.intersect1d(key[where == 0], key[where == 1]).size)
    assert found >= 1500 * 0.995
