"""Exact top-k inner products by an impact-ordered index, score at a time.

Each block of vectors is indexed by impact, once: a posting (dimension, vector, value) belongs to the segment of its
value's quantised size; segments are kept by falling impact and, within one, lists by dimension. Queries of a block
read the segments in that order and add each posting's share to the scores of its vector. What a vector can still gain
or lose is at most the query's norm times the norm of the values not yet read (and at most the query's absolute sum
times the largest of those). A query stops when that proves that only a few vectors can be among its best k; these are
scored again in full. Where there is no proof, all segments are read. Scores are 64-bit integers throughout; a block and
queries whose sums could leave 62 bits are compared in full in Python's integers, without the index, and a score that is
no 64-bit number is an error.

Queries and vectors meet block against block, on a grid of equi-join keys: each task holds one block of either. A block
of queries first searches one block of vectors; the k-th score found there is a floor for the others: a query passes
over a block whose bounds (norms, and the range of each dimension) prove that nothing in it reaches the floor. The k
best of each block are merged by query.

Defined results: vectors that are null, or hold null or non-finite components, and rows with null vec_id take no part;
a shorter vector counts as padded with zeros; rows that share a vec_id are each a candidate but never for a query of
that id, and a query id that occurs twice is asked once, with the first of its vectors in order; fewer than k candidates
are all returned; an empty table gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import materialize

LEVELS = 16  # impact levels of a block, at most
FEW = 32  # possible members at which a query stops
BATCH = 64  # queries whose scores a task holds at a time: they stay in a core's cache
PROBE = 4  # queries that are tried for a proof before all are


def whole_numbers(rows: list) -> np.ndarray:
    """floor(256 x) of vectors, padded with zeros: int64, or Python integers where that is too small."""
    out = np.zeros((len(rows), max(map(len, rows), default=0)))
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    if not out.size or np.abs(out).max() < 2.0**54:
        return np.floor(256 * out).astype(np.int64)
    return np.array([[math.floor(256 * x) if abs(x) < 2.0**900 else int(x) * 256 for x in row] for row in out.tolist()], object)


class ImpactIndex:
    """Posting lists of a block of integer vectors by falling impact level, and the norms left after each level."""

    def __init__(self, x: np.ndarray):
        self.x = x
        self.low, self.high = (x.min(0), x.max(0)) if len(x) else (np.zeros(x.shape[1]),) * 2
        self.segments = []
        self.norm = np.full(len(x), np.inf)
        if x.dtype != np.int64:
            return
        size = np.abs(x)
        step = max(1, -(-int(size.max(initial=0) + 1) // LEVELS))
        level = size // step
        left = (x.astype(float) ** 2).sum(1)
        self.norm = np.sqrt(left)
        for k in np.unique(level[x != 0])[::-1]:
            dim, vec = np.nonzero(((level == k) & (x != 0)).T)
            value = x[vec, dim]
            left = left - np.bincount(vec, value.astype(float) ** 2, len(x))
            cuts = np.flatnonzero(np.r_[True, dim[1:] != dim[:-1]])
            lists = [(int(dim[i]), vec[i:j], value[i:j]) for i, j in zip(cuts, np.r_[cuts[1:], len(dim)], strict=True)]
            self.segments.append((lists, np.sqrt(np.maximum(left, 0) + 1e-6 * self.norm**2), float(k * step)))

    def bounds(self, queries: np.ndarray) -> np.ndarray:
        """No vector of the block scores more than this with each query."""
        if self.x.dtype != np.int64 or queries.dtype != np.int64:
            return np.full(len(queries), np.inf)
        q = queries.astype(float)
        ranges = np.maximum(q, 0) @ self.high.astype(float) + np.minimum(q, 0) @ self.low.astype(float)
        most = np.minimum(ranges, np.sqrt((q * q).sum(1)) * self.norm.max(initial=0))
        return most + 1e-9 * np.abs(q).sum(1) * np.maximum(np.abs(self.low), np.abs(self.high)).astype(float).max(initial=0) + 1

    def search(self, queries: np.ndarray, own: np.ndarray, ids: np.ndarray, k: int, floor: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
        """(places, scores) of the k best vectors of each query, ties to smaller ids; own: places a query must skip.
        Vectors that score less than ``floor`` may be left out."""
        n, out = len(self.x), [np.empty(0, np.int64)] * len(queries)
        floor = np.full(len(queries), -np.inf) if floor is None else floor
        open_ = np.flatnonzero(self.bounds(queries) >= floor) if n else np.empty(0, np.int64)
        reach = float(np.abs(queries.astype(float)).sum(1).max(initial=0)) * max(float(np.abs(self.x.astype(float)).max(initial=0)), 1)
        small = self.x.dtype == queries.dtype == np.int64 and reach < 2.0**62
        kind = (np.float64 if reach < 2.0**53 else np.int64) if small else object  # whole numbers below 2 ** 53 are exact in either
        x, queries = self.x.astype(kind), queries.astype(kind)
        segments = self.segments if small else []
        norms, sums = (np.sqrt((queries.astype(float) ** 2).sum(1)), np.abs(queries.astype(float)).sum(1)) if small else (None, None)
        scores = np.zeros((n, len(open_)), kind if small else np.int64)
        asked = np.ascontiguousarray(queries[open_].T)
        for lists, left, edge in segments:
            for dim, vec, value in lists:
                scores[vec] += value.astype(kind)[:, None] * asked[dim][None, :]
            for some in (np.arange(min(PROBE, len(open_))), np.arange(len(open_))):
                part, which = scores[:, some].astype(float), open_[some]
                slack = np.minimum(left[:, None] * norms[which][None, :], sums[which][None, :] * edge) * (1 + 1e-9) + 1e-12 * np.abs(part) + 1
                now = np.where(own[which].T, -np.inf, part)
                kth = np.partition(now - slack, max(0, n - k), axis=0)[max(0, n - k)]
                possible = now + slack >= np.maximum(kth, floor[which])[None, :]
                done = possible.sum(0) <= max(FEW, k)
                if not done.any():
                    break
            if not done.any():
                continue
            for c in np.flatnonzero(done):
                out[open_[c]] = np.flatnonzero(possible[:, c] & ~own[open_[c]])
            open_, scores, asked = open_[~done], np.ascontiguousarray(scores[:, ~done]), np.ascontiguousarray(asked[:, ~done])
            if not len(open_):
                break
        for q in open_:
            out[q] = np.flatnonzero(~own[q])
        result = []
        for q, places in enumerate(out):
            exact = x[places] @ queries[q] if len(places) else np.empty(0, np.int64)
            few = np.flatnonzero(exact >= np.sort(exact)[-k]) if len(places) > k else np.arange(len(places))
            order = sorted(few.tolist(), key=lambda i: (-int(exact[i]), ids[places[i]]))[:k]
            result.append((places[order], exact[order]))
        return result


def _index(group: pd.DataFrame) -> pd.DataFrame:
    """One row a block, (i, ids, index), from rows (vec_id, e, i)."""
    import pickle

    group = group.sort_values("vec_id", kind="stable")
    data = pickle.dumps((group["vec_id"].to_numpy(np.int64), ImpactIndex(whole_numbers(list(group["e"])))), 5)
    return pd.DataFrame({"i": [int(group["i"].iloc[0])], "data": [data]})


def _search(k: int):
    import pickle

    def run(blocks: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(blocks) and len(queries):
            ids, index = pickle.loads(blocks["data"].iloc[0])  # bytes that _index of this job wrote
            q = whole_numbers(list(queries["e"]))
            width = index.x.shape[1]
            q = np.pad(q, ((0, 0), (0, max(0, width - q.shape[1]))))[:, :width]  # beyond the block's width its vectors are 0
            asked, floor = queries["vec_id"].to_numpy(), queries["floor"].to_numpy(float)
            for at in range(0, len(q), BATCH):
                some = asked[at : at + BATCH]
                for query, (places, scores) in zip(some, index.search(q[at : at + BATCH], some[:, None] == ids[None, :], ids, k, floor[at : at + BATCH]), strict=True):
                    for p, score in zip(places, scores, strict=True):
                        if not -(2**63) <= int(score) < 2**63:
                            raise OverflowError(f"the score of {query} and {ids[p]} is no 64-bit number")
                        out.append((query, ids[p], int(score)))
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"]).astype("int64")

    return run


def top_k(vectors: DataFrame, is_query, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5,
          block: int = 4096, query_block: int = 2048) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k best of all vectors for each query; ``is_query`` is a condition on
    vec_id. Components are turned into floor(256 * x)."""
    fit = F.col("e").isNotNull() & F.forall("e", lambda x: F.coalesce(F.abs(x.cast("double")) < float("inf"), F.lit(False)))
    v = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("e")).where(F.col("vec_id").isNotNull() & fit)
    v = materialize(v.select("vec_id", F.col("e").cast("array<double>").alias("e")), "vectors")
    asked = materialize(v.where(is_query).groupBy("vec_id").agg(F.min("e").alias("e")), "queries")
    blocks, query_blocks = max(1, math.ceil(v.count() / block)), max(1, math.ceil(asked.count() / query_block))
    place = lambda n, salt: F.pmod(F.xxhash64("vec_id", F.lit(salt)), F.lit(n)).cast("int")
    index = materialize(v.select("vec_id", "e", place(blocks, 1).alias("i")).groupBy("i").applyInPandas(_index, "i int, data binary"), "index")
    grid = index.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(query_blocks - 1))))
    asked = asked.select("vec_id", "e", place(query_blocks, 2).alias("j"))
    home = F.pmod("j", F.lit(blocks)).cast("int")
    result = "query_id long, vec_id long, score long"
    first = asked.withColumn("i", home).withColumn("floor", F.lit(float("-inf")))
    best = materialize(grid.where(F.col("i") == home).groupBy("i", "j").cogroup(first.groupBy("i", "j")).applyInPandas(_search(k), result), "first")
    if blocks > 1:
        kth = best.groupBy("query_id").agg(F.min("score").cast("double").alias("kth"), F.count("*").alias("n")).where(F.col("n") >= k).select(F.col("query_id").alias("vec_id"), "kth")
        floor = F.coalesce(F.col("kth") - F.abs("kth") * 1e-12 - 1, F.lit(float("-inf")))
        rest = asked.join(kth, "vec_id", "left").select("vec_id", "e", "j", floor.alias("floor"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("i")).where(F.col("i") != home)
        best = best.union(grid.where(F.col("i") != home).groupBy("i", "j").cogroup(rest.groupBy("i", "j")).applyInPandas(_search(k), result))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return best.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


SQL = r"""
WITH v AS MATERIALIZED (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS x FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(range(1, 1 + least(len(q.x), len(c.x))), lambda i: q.x[i] * c.x[i]))::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""


def query(spark, sf_dir: str) -> DataFrame:
    """op6: the five best vectors for every fiftieth, over all embeddings."""
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 50 == 0)
