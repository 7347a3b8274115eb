"""Constructed gold: plain words of a table, one planted phrase a text, and a full stop.

Stands in for test sets that are not at hand; scores on it show how the measures move, not how good a tokenizer is.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.corpus import spread
from .baseline import baseline_arrays
from .examples import CLASSES, PLANTS
from .pages import page_text
from .tokenizer import token_arrays

SYSTEMS = ("baseline", "submission", "revised")
PAGES = 10**12  # keys of pages begin here


def carriers(text: str):
    """The words of a text that every tokenizer leaves whole: small letters, the first perhaps a capital."""
    return F.regexp_extract_all(text, F.lit(r"(?<![^\s\u00a0])\p{Lu}?\p{Ll}{2,}+(?![^\s\u00a0])"), 0)


def plants(spark: SparkSession) -> DataFrame:
    rows, seen = [], {}
    for dataset, phrase, gold, _, _, _, token_class, category in PLANTS:
        rows.append((dataset, seen.setdefault(dataset, 0), phrase, list(gold), token_class, category))
        seen[dataset] += 1
    return spark.createDataFrame(rows, "dataset string, plant_no int, phrase string, plant_gold array<string>, token_class string, category string")


def corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(dataset, doc_key, genre, token_class, category, n_plain, text, gold): conversations for chat, documents and the text
    of pages for web. Genre is the role, the source, or 'page'; n_plain the number of plain words before the plant."""
    read = lambda t: spread(spark.read.parquet(f"{sf_dir}/{t}.parquet"))
    cmc = read("conversations").select(F.lit("cmc").alias("dataset"), (F.col("conv_id") * 1000 + F.col("turn")).alias("doc_key"), F.coalesce("role", F.lit("none")).alias("genre"), "text")
    web = read("documents").select(F.lit("web").alias("dataset"), F.col("doc_id").alias("doc_key"), F.coalesce("source", F.lit("none")).alias("genre"), "text")
    page = page_text(read("pages")).select(F.lit("web").alias("dataset"), (F.col("page_id") + PAGES).alias("doc_key"), F.lit("page").alias("genre"), "text")
    sizes = {d: sum(p[0] == d for p in PLANTS) for d in ("cmc", "web")}
    n = F.when(F.col("dataset") == "cmc", sizes["cmc"]).otherwise(sizes["web"])
    rows = cmc.union(web).union(page).withColumn("plant_no", F.pmod(F.col("doc_key") * 31 + 7, n).cast("int")).withColumn("_c", carriers("text"))
    rows = rows.join(F.broadcast(plants(spark)), ["dataset", "plant_no"])  # the plants are a fixed list
    return rows.select("dataset", "doc_key", "genre", "token_class", "category", F.size("_c").alias("n_plain"), F.array_join(F.concat("_c", F.array("phrase", F.lit("."))), " ").alias("text"), F.concat("_c", "plant_gold", F.array(F.lit("."))).alias("gold"))


def tokenized(df: DataFrame, profiles: tuple[str, ...] = ("submission", "revised"), **options) -> DataFrame:
    """The corpus with one array of token strings a system."""
    df = baseline_arrays(df, "text", "baseline")
    for p in profiles:
        df = token_arrays(df, "text", p, profile=p, **options).withColumn(p, F.transform(p, lambda t: t["token"]))
    return df


def expected() -> list[tuple[str, int, str, str, int, str, int, int, int]]:
    """(dataset, plant_no, token_class, category, gold boundaries, system, fp, fn, tp) of each plant by hand-written
    tokens: the arithmetic of the oracle, which never calls a tokenizer."""
    ends = lambda tokens: {sum(len(t.replace(" ", "")) for t in tokens[: i + 1]) for i in range(len(tokens))}
    out, seen = [], {}
    for dataset, _, gold, *systems, token_class, category in PLANTS:
        number = seen.setdefault(dataset, 0)
        seen[dataset] += 1
        for name, tokens in zip(SYSTEMS, systems, strict=True):
            g, s = ends(gold), ends(tokens or gold)
            out.append((dataset, number, token_class, category, len(g), name, len(s - g), len(g - s), len(g & s)))
    return out


def expected_errors(system: str) -> list[tuple[str, int, str, str, int, str]]:
    """(dataset, plant_no, phrase without blanks, kind, offset in it, category) of each plant's wrong boundaries."""
    ends = lambda tokens: {sum(len(t.replace(" ", "")) for t in tokens[: i + 1]) for i in range(len(tokens))}
    out, seen = [], {}
    for dataset, phrase, gold, *systems, _, category in PLANTS:
        number = seen.setdefault(dataset, 0)
        seen[dataset] += 1
        g, s = ends(gold), ends(systems[SYSTEMS.index(system)] or gold)
        out += [(dataset, number, phrase.replace(" ", ""), kind, at, category or "E13") for kind, some in (("fp", s - g), ("fn", g - s)) for at in sorted(some)]
    return out


def expected_classes() -> list[tuple[str, int, str, int]]:
    """(dataset, plant_no, class, n) of the tokens that the revised rules make of each plant."""
    out, seen = [], {}
    for dataset, phrase, *_, token_class, _ in PLANTS:
        number = seen.setdefault(dataset, 0)
        seen[dataset] += 1
        some = CLASSES.get(phrase, (token_class,))
        out += [(dataset, number, c, some.count(c)) for c in sorted(set(some))]
    return out
