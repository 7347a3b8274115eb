"""Mixing sources to target weights by weighted fair queueing (native: DataFrame functions only).

Documents of a source queue in a shuffled order. The k-th has virtual finish time (source tokens up to and including
it) / (target of the source); a second round of the same queue follows the first, later by (tokens of the source) /
(target). The stream is every round of every document that begins before virtual time 1, when each source has been served
its target; a document in service at that time is two pieces, up to it and beyond it, so that a long document does not
carry its source past its share. The stream is sorted by finish time and cut where its running total reaches the
budget: time is dealt into SLOTS ranges, to each of which fair queueing gives the same share of the words; sums of
the ranges, added up, say in which the budget runs out, and the rows of that one are added up in order. Pieces of whole
words lose a part of a word at time 1, so the last words of the budget come from the first pieces behind it.
``merged`` gives the stream itself, ``mix`` what it takes of each document: the same cut, read off by finish time.

No source is gathered in one task: a source's queue is cut into 4,096 buckets by the shuffle key, bucket sums give
each bucket its offset, and only the rows of one (source, bucket) meet in a task.

Defined results: null text has size 0 and takes nothing; null source is a source of its own, last in the order; rows
with the same doc_id (null included) are separate documents next to each other in the queue; an empty table gives an
empty result; other columns of the input are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import materialize

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SLOTS = 65_536  # ranges of virtual time


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, most: int = 2) -> DataFrame:
    """From (source, source_size) to the same with weight and target, one row a source.

    Weights repeat over the sources in code-point order, null last. A source takes at most ``most`` times its size and
    what it cannot take is shared again by weight: filling sources in the order of size / weight, source i is full
    exactly if the level left by the full ones before it still reaches its limit. One window over one row a source.
    """
    order = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (order % len(weights) + 1).cast("int"))
    s = sources.select("source", "source_size", weight.alias("weight"))
    s = s.withColumn("limit_", (most * F.col("source_size")).cast("double"))
    before = Window.orderBy(F.col("limit_") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    level = (budget * F.sum("source_size").over(everything) - F.coalesce(F.sum("limit_").over(before), F.lit(0.0))) / (
        F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    )
    s = s.withColumn("_level", level)
    s = s.withColumn("_full", F.col("limit_") <= F.col("_level") * F.col("weight"))
    s = s.withColumn("_final", F.max(F.when(~F.col("_full"), F.col("_level"))).over(everything))
    return s.select("source", "source_size", "weight", F.when(F.col("_full"), F.col("limit_")).otherwise(F.col("_final") * F.col("weight")).alias("target"))


def _queue_key(id_col: Column) -> Column:
    """The shuffle: a hash of the id as 32 hexadecimal digits, the same in every run and every engine."""
    return F.md5(F.concat(F.lit("mix-"), F.coalesce(id_col.cast("string"), F.lit("null"))).cast("binary"))


def queue(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source",
          weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, most: int = 2) -> DataFrame:
    """The written table (doc_id, source, size, source_size, target, start, _s) of all rows; start is the place in words in
    the queue of the source, _s orders sources."""
    sized = docs.select(
        F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"),
        F.coalesce(F.regexp_count(text_col, F.lit(WORD)), F.lit(0)).cast("long").alias("size"), _queue_key(F.col(id_col)).alias("u"),
    )
    sized = materialize(sized, "sizes").withColumn("bucket", F.substring("u", 1, 3))
    sized = sized.withColumn("_s", F.when(F.col("source").isNull(), F.lit("z")).otherwise(F.concat(F.lit("s"), F.col("source"))))
    buckets = sized.groupBy("_s", "bucket").agg(F.first("source").alias("source"), F.sum("size").alias("bucket_size"))
    goals = targets(buckets.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), weights, budget, most)
    earlier = Window.partitionBy("_s").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = buckets.select("_s", "bucket", F.coalesce(F.sum("bucket_size").over(earlier), F.lit(0)).alias("offset"))
    goals = goals.withColumn("_s", F.when(F.col("source").isNull(), F.lit("z")).otherwise(F.concat(F.lit("s"), F.col("source")))).drop("source")
    offsets = materialize(offsets.join(goals, "_s"), "offsets")
    order = Window.partitionBy("_s", "bucket").orderBy("u", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    queued = sized.withColumn("_in", F.sum("size").over(order)).join(offsets, ["_s", "bucket"])
    return materialize(queued.select("doc_id", "source", "size", "source_size", "target", (F.col("offset") + F.col("_in") - F.col("size")).alias("start"), "_s"), "queue")


def _pieces(most: int) -> Column:
    """Array of (round, lo, hi, finish) of the pieces of a row of the queue."""
    goal, out = F.floor("target"), []
    for r in range(most):
        lo = F.col("start") + r * F.col("source_size")
        hi = lo + F.col("size")
        for a, b in ((lo, F.least(hi, goal)), (F.greatest(lo, goal), hi)):
            piece = F.struct(F.lit(r).alias("round"), a.alias("lo"), b.alias("hi"), (b / F.col("target")).alias("finish"), F.col("_s").alias("s"))
            out.append(F.when((lo < goal) & (a < b), piece))
    return F.filter(F.array(*out), lambda x: x.isNotNull())


def _stream(queued: DataFrame, budget: float, most: int) -> tuple[DataFrame, DataFrame, int]:
    """Pieces by slot of time, (slot, before, words) of the slots, and the budget in words."""
    pieces = queued.where("target > 0").select("doc_id", "source", "size", F.explode(_pieces(most)).alias("p"))
    pieces = pieces.select("doc_id", "source", "size", "p.*", F.least(F.floor(F.col("p.finish") * SLOTS), F.lit(SLOTS)).alias("slot"))
    sums = pieces.groupBy("slot").agg(F.sum(F.col("hi") - F.col("lo")).alias("words"))  # at most SLOTS + 1 rows
    before = F.coalesce(F.sum("words").over(Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    slots = materialize(sums.select("slot", "words", before.alias("before")), "slots")
    total = queued.agg(F.sum("size").alias("n")).first()["n"] or 0
    return pieces, slots, int(budget * total)


def _cut(pieces: DataFrame, slots: DataFrame, words: int) -> DataFrame:
    """Pieces with what the budget leaves of them, as ``taken``: running totals within slots, on top of the slots before."""
    order = Window.partitionBy("slot").orderBy("finish", "s", "lo").rowsBetween(Window.unboundedPreceding, 0)
    rows = pieces.join(F.broadcast(slots.select("slot", "before")), "slot")
    until = F.col("before") + F.sum(F.col("hi") - F.col("lo")).over(order)
    left = words - (until - (F.col("hi") - F.col("lo")))
    return rows.withColumn("taken", F.greatest(F.lit(0).cast("long"), F.least(F.col("hi") - F.col("lo"), left)))


def mix(docs: DataFrame, budget: float = 1.5, most: int = 2, **options) -> DataFrame:
    """(doc_id, source, size, source_size, target, taken, finish) per input row; finish is the virtual time at which
    the first round of the document ends (null where the target is 0)."""
    queued = queue(docs, budget=budget, most=most, **options)
    pieces, slots, words = _stream(queued, budget, most)
    last = pieces.join(F.broadcast(slots.where((F.col("before") < words) & (F.col("before") + F.col("words") >= words)).select("slot")), "slot")
    last = _cut(last, slots, words).where("taken > 0").agg(F.max(F.struct("finish", "s", "lo", "taken")).alias("last"))
    at = materialize(last.select("last.*"), "cut").first()  # one row
    key = lambda x: F.struct(x["finish"], x["s"], x["lo"])
    if at["finish"] is None:
        taken = F.lit(0).cast("long")
    else:
        end = F.struct(F.lit(at["finish"]), F.lit(at["s"]), F.lit(at["lo"]).cast("long"))
        words_of = lambda x: F.when(key(x) < end, x["hi"] - x["lo"]).when(key(x) == end, F.lit(at["taken"]).cast("long")).otherwise(0).cast("long")
        taken = F.aggregate(F.transform(_pieces(most), words_of), F.lit(0).cast("long"), lambda a, x: a + x)
    return queued.select(
        "doc_id", "source", "size", "source_size", "target", F.when(F.col("target") > 0, taken).otherwise(F.lit(0).cast("long")).alias("taken"),
        F.when(F.col("target") > 0, (F.col("start") + F.col("size")) / F.col("target")).alias("finish"),
    )


def merged(docs: DataFrame, budget: float = 1.5, most: int = 2, **options) -> DataFrame:
    """The mix as a stream: (doc_id, source, size, round, taken, finish), range-sorted by finish time and cut at the
    budget; the pieces of a document that time 1 divides are two rows."""
    pieces, slots, words = _stream(queue(docs, budget=budget, most=most, **options), budget, most)
    rows = _cut(pieces, slots, words).where("taken > 0")
    return rows.orderBy("finish", "s", "lo").select("doc_id", "source", "size", "round", "taken", "finish")


def sample(docs: DataFrame, **options) -> DataFrame:
    """The mixture as rows of ``docs`` (doc_id, text, source and any others): a document is repeated as often as its
    taken words fill it, to the nearest whole number, and one with no words stays out.

    Rows that share a doc_id are one document here: they get the copies of the first of them. Other columns may have any
    names.
    """
    copies = mix(docs, **options).where("size > 0").select("doc_id", F.round(F.col("taken") / F.col("size")).cast("int").alias("n"))
    copies = copies.where("n > 0").groupBy("doc_id").agg(F.max("n").alias("n")).select(F.struct("doc_id", "n").alias("copies"))
    rows = docs.select(F.struct(*[docs[f"`{c}`"] for c in docs.columns]).alias("row"))
    rows = rows.join(copies, F.col("row.doc_id").eqNullSafe(F.col("copies.doc_id")))
    return rows.withColumn("again", F.explode(F.sequence(F.lit(1), F.col("copies.n")))).select("row.*")


SQL = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
                  md5('mix-' || coalesce(doc_id::VARCHAR, 'null')) AS u FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight,
             (2 * source_size)::DOUBLE AS lim FROM s),
l AS (SELECT *, (1.5::DOUBLE * sum(source_size) OVER ()::DOUBLE - coalesce(sum(lim) OVER b, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level
      FROM w WINDOW b AS (ORDER BY lim / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT *, lim <= level * weight AS is_full FROM l),
t AS (SELECT source, source_size, CASE WHEN is_full THEN lim ELSE max(CASE WHEN NOT is_full THEN level END) OVER () * weight END AS target FROM f),
q AS MATERIALIZED (SELECT d.*, t.source_size, t.target, floor(t.target)::BIGINT AS goal, row_number() OVER () AS row, CASE WHEN d.source IS NULL THEN 'z' ELSE 's' || d.source END AS s,
             sum(size) OVER (PARTITION BY d.source ORDER BY u, doc_id, size ROWS UNBOUNDED PRECEDING)::BIGINT - size AS start
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
r AS (SELECT row, s, target, goal, start + k * source_size AS lo, start + k * source_size + size AS hi FROM q, (VALUES (0), (1)) AS n(k)),
p AS (SELECT row, s, target, lo, least(hi, goal) AS hi FROM r WHERE lo < goal UNION ALL SELECT row, s, target, goal, hi FROM r WHERE lo < goal AND hi > goal),
c AS (SELECT row, hi - lo AS words, sum(hi - lo) OVER (ORDER BY hi / target, s, lo ROWS UNBOUNDED PRECEDING) AS until FROM p WHERE hi > lo AND target > 0),
k AS (SELECT row, sum(greatest(0, least(words, (SELECT floor(1.5 * sum(size))::BIGINT FROM d) - (until - words))))::BIGINT AS taken FROM c GROUP BY row)
SELECT doc_id, size, source_size, target, coalesce(taken, 0)::BIGINT AS taken FROM q LEFT JOIN k USING (row)
"""


def query(spark, sf_dir: str) -> DataFrame:
    """op1: every row of documents with the words the mix takes, in the order of the mix."""
    out = mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.orderBy("finish", "doc_id").select("doc_id", "size", "source_size", "target", "taken")
