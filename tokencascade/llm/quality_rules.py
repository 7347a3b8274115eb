"""Host-level quality rules (native: DataFrame functions only).

Every document is measured by a few text rules. Rule failures are added up by host, the host's failure rate is shrunk
towards the corpus by a beta prior fitted to the hosts themselves (method of moments), and the verdict on the host is
joined back: on a host judged bad, a document that fails a soft rule goes too. A document that passes every rule is
never rejected because of its host.

Defined results: null text counts as empty (no words, so it fails the word floor); null hosts form one host of their
own; repeated rows are measured one by one; an empty table gives an empty result. Columns of the input other than the
three named are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import materialize

SPACE = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
#: Size of the host table up to which it is sent whole to every executor (rows of three short columns).
BROADCAST_HOSTS = 20_000


def _repeat_words(hashes: str, wanted: Column) -> tuple[Column, Column, Column]:
    """Columns, each built on the one before: sorted (hash, place) of 3-word windows, places of windows found more than
    once, and the number of words those windows cover. Sorting is the dear part: it is done only where ``wanted``."""
    pairs = F.when(wanted, F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    same = lambda x, j: x["h"] == F.get(F.col("_pairs"), j)["h"]
    found = F.sort_array(F.transform(F.filter("_pairs", lambda x, j: same(x, j - 1) | same(x, j + 1)), lambda x: x["i"]))
    covered = F.aggregate(
        F.transform("_found", lambda x, j: F.least(F.lit(3), F.coalesce(F.get(F.col("_found"), j + 1) - x, F.lit(3)))),
        F.lit(0), lambda a, x: a + x,
    )
    return pairs, found, covered


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", carry: bool = False, verdict_only: bool = False) -> DataFrame:
    """(doc_id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, base_failed) per row, and with ``carry`` the whole
    input row as struct _row.

    A text whose windows are all distinct repeats no word. With ``verdict_only`` n_repeat_words is also left null where it
    cannot decide base_failed: in short texts, and where d surplus windows (windows less distinct ones) are too few. At
    most 2d windows have an equal one, and they cover at most 6d words, which is half the text only if 12d > n_words."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    df = docs.select(F.col(id_col).alias("doc_id"), F.col(host_col).cast("string").alias("host"), text.alias("_t"), *([F.struct("*").alias("_row")] if carry else []))
    df = df.withColumn("_w", F.filter(F.split("_t", SPACE), lambda x: x != ""))
    df = df.withColumn("_lines", F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    places = F.when(F.size("_w") >= 3, F.sequence(F.lit(0), F.size("_w") - 3)).otherwise(F.array().cast("array<int>"))
    at = lambda i: F.get(F.col("_w"), i)
    df = df.withColumn("_h", F.transform(places, lambda i: F.xxhash64(at(i), at(i + 1), at(i + 2))))
    df = df.withColumn("_surplus", F.size("_h") - F.size(F.array_distinct("_h")))
    wanted = (F.size("_w") >= 50) & (12 * F.col("_surplus") > F.size("_w")) if verdict_only else F.col("_surplus") > 0
    pairs, found, covered = _repeat_words("_h", wanted)
    df = df.withColumn("_pairs", pairs).withColumn("_found", found)
    df = df.select(
        "doc_id", "host", *(["_row"] if carry else []),
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        (F.length("_t") - F.length(F.translate("_t", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        (covered if verdict_only else F.coalesce(covered, F.lit(0))).cast("long").alias("n_repeat_words"),
        F.size("_lines").cast("long").alias("n_lines"),
    )
    return df.withColumn("base_failed", (F.col("n_words") < 50) | F.coalesce(100 * F.col("n_repeat_words") > 50 * F.col("n_words"), F.lit(False)))


def soft_failed() -> Column:
    """Rules that only count on a bad host: many symbols, many repeated lines, or words far too short or long."""
    return (
        (10 * F.col("n_symbols") > F.col("n_words"))
        | (10 * F.col("n_dup_lines") > 3 * F.col("n_lines"))
        | (F.col("word_chars") < 2 * F.col("n_words"))
        | (F.col("word_chars") > 15 * F.col("n_words"))
    )


def host_rates(measured: DataFrame) -> DataFrame:
    """(host, n_docs, n_failed, rate): failure rates shrunk by a beta prior whose mean and strength fit the hosts.

    With m the pooled rate and v the variance of the hosts' raw rates, weighted by documents, the prior has
    m(1-m)/v - 1 pseudo-documents, kept within 1 and 1000 (1000 where hosts do not differ).
    """
    fails = F.sum((F.col("base_failed") | soft_failed()).cast("long"))
    hosts = measured.groupBy("host").agg(F.count("*").alias("n_docs"), fails.alias("n_failed"))
    pooled = hosts.agg(
        (F.sum("n_failed") / F.sum("n_docs")).alias("m"),
        (F.sum(F.col("n_failed") * F.col("n_failed") / F.col("n_docs")) / F.sum("n_docs")).alias("s"),
    ).select("m", (F.col("s") - F.col("m") * F.col("m")).alias("v"))
    strength = F.when(F.col("v") > 1e-12, F.greatest(F.lit(1.0), F.least(F.lit(1000.0), F.col("m") * (1 - F.col("m")) / F.col("v") - 1))).otherwise(F.lit(1000.0))
    prior = pooled.select("m", strength.alias("k"))
    return hosts.join(F.broadcast(prior)).select(  # one row on the broadcast side: an aggregate without keys
        "host", "n_docs", "n_failed", ((F.col("n_failed") + F.col("m") * F.col("k")) / (F.col("n_docs") + F.col("k"))).alias("rate")
    )


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", bad_rate: float = 0.5) -> DataFrame:
    """``measure`` plus host_rate and kept. The measures are written once to the shared folder (no text in them), so the
    text is read once; the host table is broadcast only when it has at most BROADCAST_HOSTS rows."""
    measured = materialize(measure(docs, id_col, text_col, host_col), "quality")
    hosts = materialize(host_rates(measured), "hosts")
    rates = hosts.select(F.col("host").alias("_h"), F.col("rate").alias("host_rate"))
    if hosts.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        rates = F.broadcast(rates)
    out = measured.join(rates, F.col("host").eqNullSafe(F.col("_h")), "left").drop("_h")
    bad = F.col("base_failed") | ((F.col("host_rate") > bad_rate) & soft_failed())
    return out.withColumn("kept", ~bad)


def keep(docs: DataFrame, bad_rate: float = 0.5) -> DataFrame:
    """The rows of ``docs`` (columns doc_id, text, source and any others) that ``judge`` keeps, all columns as they are.

    A first pass finds the hosts' rates, a second measures each row again beside the row itself, so that no text is
    shuffled as long as the host table is small enough to be broadcast.
    """
    hosts = materialize(host_rates(measure(docs, verdict_only=True)), "hosts").select(F.col("host").alias("_h"), "rate")
    if hosts.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        hosts = F.broadcast(hosts)
    # a filter is not pushed below a non-deterministic column, where it would repeat the nested rule expressions
    measured = measure(docs, carry=True, verdict_only=True).withColumn("_barrier", F.rand())
    out = measured.join(hosts, F.col("host").eqNullSafe(F.col("_h")), "left")
    bad = F.col("base_failed") | ((F.col("rate") > bad_rate) & soft_failed())
    return out.where(~bad & (F.col("_barrier") >= 0)).select("_row.*")


SQL = r"""
WITH t AS MATERIALIZED (SELECT row_number() OVER () AS row, doc_id, source AS host, coalesce(text, '') AS t FROM documents),
w AS MATERIALIZED (SELECT *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM t),
x AS (SELECT row, unnest(range(1, len(w) - 1)) AS pos, w FROM w WHERE len(w) >= 3),
y AS (SELECT row, pos FROM (SELECT row, pos, count(*) OVER (PARTITION BY row, w[pos] || ' ' || w[pos + 1] || ' ' || w[pos + 2]) AS n FROM x) WHERE n > 1),
z AS (SELECT row, sum(least(3, coalesce(nxt - pos, 3))) AS n_repeat_words FROM (SELECT row, pos, lead(pos) OVER (PARTITION BY row ORDER BY pos) AS nxt FROM y) GROUP BY row),
m AS (SELECT doc_id, host, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
             (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
             (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, len(lines)::BIGINT AS n_lines,
             coalesce(z.n_repeat_words, 0)::BIGINT AS n_repeat_words
      FROM w LEFT JOIN z USING (row)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
             10 * n_symbols > n_words OR 10 * n_dup_lines > 3 * n_lines OR word_chars < 2 * n_words OR word_chars > 15 * n_words AS soft FROM m),
hosts AS (SELECT host, count(*) AS n_docs, sum((base_failed OR soft)::INT) AS n_failed FROM b GROUP BY host),
pooled AS (SELECT sum(n_failed) / sum(n_docs) AS m, sum(n_failed * n_failed / n_docs) / sum(n_docs) AS s FROM hosts),
prior AS (SELECT m, CASE WHEN s - m * m > 1e-12 THEN greatest(1.0, least(1000.0, m * (1 - m) / (s - m * m) - 1)) ELSE 1000.0 END AS k FROM pooled),
rates AS (SELECT host, (n_failed + m * k) / (n_docs + k) AS rate FROM hosts, prior)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT (base_failed OR (rate > 0.5 AND soft)) AS kept
FROM b JOIN rates ON b.host IS NOT DISTINCT FROM rates.host
"""


def query(spark, sf_dir: str) -> DataFrame:
    """op5: every row of documents with its measures and verdict."""
    out = judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
