"""Language of web pages by fusing evidence in Bayes' rule.

Four kinds of evidence are taken as independent given the language:
* the main text, by byte trigrams of words (naive Bayes, learned from labelled documents); the mean log-likelihood a
  trigram counts as that of at most TEXT_WEIGHT trigrams, so that a long page does not make the rest meaningless;
* the language that the markup declares (html lang, or a content-language meta), right with probability DECLARED;
* the address: a country ending of the host, a language label in front of it or a first path step, right with
  probability ADDRESS;
* the host's prior: how the other pages of the host came out by the first three, smoothed towards its domain, that
  towards all pages (Dirichlet priors of HOST_WEIGHT and DOMAIN_WEIGHT pages). The sums come from grouped aggregation,
  and a page's own share is taken off before its host speaks for it.

The first pass is written to the shared folder without page texts; sums by host and domain are pre-aggregated, so a
host with a third of all pages is no hot group, and joined back by Spark's choice of join.

The trigram model counts all documents with a language, pre-aggregated in the tasks; there are at most 2 ** 24 byte
trigrams a language, and their table is all that is broadcast. Defined results: null or empty pages have no text evidence
and null or unreadable addresses none of theirs, in which case the rest decides; a declared language that no labelled
document has counts as no declaration; without labelled documents lang is null; repeated rows are judged one by one; an
empty table gives an empty result.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .html_extract import main_text
from .storage import materialize

TEXT_WEIGHT = 60
PENDING = 4_000_000  # trigrams that a task holds before it counts them
DECLARED, ADDRESS = 0.9, 0.85
HOST_WEIGHT, DOMAIN_WEIGHT = 5.0, 20.0
SUFFIXES = {"de": "de", "at": "de", "es": "es", "mx": "es", "ar": "es", "fr": "fr", "uk": "en", "us": "en", "au": "en", "ie": "en"}
_LANG = re.compile(r"<html\b[^>]*?\blang\s*=\s*[\"']?([A-Za-z]{2,3})\b", re.I)
_META = re.compile(r"<meta\b[^>]*?content-language[^>]*?content\s*=\s*[\"']?([A-Za-z]{2,3})\b", re.I)
_URL = re.compile(r"^(?:[a-z][a-z0-9+.-]*:)?//(?:[^/@]*@)?([^/:?#]+)(?::\d+)?(?:/([^/?#]*))?", re.I)
_FLAT = bytes(c if c >= 128 or chr(c).isalpha() else 32 for c in range(256))


def trigrams(text: str | None) -> np.ndarray:
    """Byte trigrams of the words of a text, one blank round each word, as 24-bit numbers."""
    flat = b" ".join((text or "").lower().encode("utf-8", "surrogatepass").translate(_FLAT).split())
    if not flat:
        return np.empty(0, np.int64)
    b = np.frombuffer(b" " + flat + b" ", np.uint8).astype(np.int64)
    return (b[:-2] << 16) | (b[1:-1] << 8) | b[2:]


class TextModel:
    """Log-probabilities of trigrams in each language, add-half smoothed, unknown ones last."""

    def __init__(self, languages: list[str], gram: np.ndarray, n: np.ndarray):
        """The language, trigram and count of each distinct pair."""
        self.languages = sorted(set(languages))
        self.grams, at = np.unique(gram, return_inverse=True)
        table = np.full((len(self.grams) + 1, len(self.languages)), 0.5)
        number = {lang: i for i, lang in enumerate(self.languages)}
        table[at, [number[lang] for lang in languages]] += n
        self.logs = np.log(table / table.sum(0)).astype(np.float32) if len(self.languages) else table

    def evidence(self, text: str | None) -> np.ndarray:
        g = trigrams(text)
        if not len(g) or not len(self.grams):
            return np.zeros(len(self.languages))
        at = np.minimum(np.searchsorted(self.grams, g), len(self.grams) - 1)
        at = np.where(self.grams[at] == g, at, len(self.grams))
        return self.logs[at].mean(0, dtype=float) * min(len(g), TEXT_WEIGHT)


def declared(page: str | None) -> str | None:
    """The language code that the markup declares."""
    m = page and (_LANG.search(page) or _META.search(page))
    return m[1].lower() if m else None


def address(url: str | None) -> tuple[str | None, str | None, list[str]]:
    """(host, domain, language codes that the address names) of a page's address."""
    m = _URL.match(url.strip()) if url else None
    if not m:
        return None, None, []
    host = m[1].lower().rstrip(".")
    labels = host.split(".")
    said = [SUFFIXES.get(labels[-1]), labels[0] if len(labels) > 2 and len(labels[0]) == 2 else None, m[2].lower()[:2] if m[2] and re.fullmatch(r"[A-Za-z]{2}(?:[-_][A-Za-z]{2})?", m[2]) else None]
    return host, ".".join(labels[-2:]), [s for s in said if s]


def _said(code: str, languages: list[str], right: float) -> np.ndarray:
    """Log-likelihoods of a code being named, by language."""
    others = max(1, len(languages) - 1)
    return np.log([right if l == code else (1 - right) / others for l in languages]) if code in languages else np.zeros(len(languages))


def _gram_counts(batches):
    def counted(waiting: dict[str, list[np.ndarray]]):
        for lang, some in waiting.items():
            n = np.bincount(np.concatenate(some))
            g = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g, pa.int64()), pa.array(n[g], pa.int64())], names=["lang", "gram", "n"])

    waiting, size = {}, 0
    for batch in batches:
        for lang, text in zip(batch.column(0), batch.column(1), strict=True):
            g = trigrams(text.as_py())
            waiting.setdefault(lang.as_py(), []).append(g)
            size += len(g)
            if size > PENDING:
                yield from counted(waiting)
                waiting, size = {}, 0
    yield from counted(waiting)


def train(docs: DataFrame) -> TextModel:
    """A model from all documents (text, lang) with a language."""
    counts = docs.where("lang is not null").select(F.col("lang").cast("string").alias("lang"), "text").mapInArrow(_gram_counts, "lang string, gram long, n long")
    counts = counts.groupBy("lang", "gram").agg(F.sum("n").alias("n")).toArrow()
    return TextModel(counts["lang"].to_pylist(), counts["gram"].to_numpy(), counts["n"].to_numpy())


def identify(pages: DataFrame, docs: DataFrame) -> DataFrame:
    """(page_id, url, declared, lang, confidence) per row of pages (page_id, url, html)."""
    shared = pages.sparkSession.sparkContext.broadcast(model := train(docs))
    languages = model.languages

    def first(batches):
        m = shared.value
        for batch in batches:
            rows = []
            for url, page in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                host, domain, codes = address(url)
                code = declared(page)
                e = m.evidence(main_text(page))
                if code:
                    e = e + _said(code, languages, DECLARED)
                for c in codes:
                    e = e + _said(c, languages, ADDRESS)
                p = np.exp(e - e.max()) if len(e) else e
                rows.append((host, domain, code, e.tolist(), (p / p.sum()).tolist() if len(e) else []))
            host, domain, code, e, p = ([r[k] for r in rows] for k in range(5))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(host, pa.string()), pa.array(domain, pa.string()), pa.array(code, pa.string()), pa.array(e, pa.list_(pa.float64())), pa.array(p, pa.list_(pa.float64()))],
                names=["page_id", "url", "host", "domain", "declared", "e", "p"],
            )

    kinds = {c: pages.schema[c].dataType.simpleString() for c in ("page_id", "url")}
    seen = pages.select("page_id", "url", "html").mapInArrow(first, f"page_id {kinds['page_id']}, url {kinds['url']}, host string, domain string, declared string, e array<double>, p array<double>")
    seen = materialize(seen, "evidence")
    n = len(languages)
    if not n:
        return seen.select("page_id", "url", "declared", F.lit(None).cast("string").alias("lang"), F.lit(None).cast("double").alias("confidence"))
    sums = lambda: [F.sum(F.get("p", F.lit(k))).alias(f"s{k}") for k in range(n)]
    hosts = seen.where("host is not null").groupBy("host", "domain").agg(F.count("*").alias("n"), *sums())
    hosts = materialize(hosts.select("host", "domain", "n", F.array(*[f"s{k}" for k in range(n)]).alias("h")), "hosts")
    add = lambda: [F.sum(F.get("h", F.lit(k))).alias(f"s{k}") for k in range(n)]
    domains = hosts.groupBy("domain").agg(F.sum("n").alias("dn"), *add()).select("domain", "dn", F.array(*[f"s{k}" for k in range(n)]).alias("d"))
    everything = hosts.agg(F.sum("n").alias("n"), *add()).first()
    total = float(everything["n"] or 0)
    world = [((everything[f"s{k}"] or 0) + 1.0) / (total + n) for k in range(n)]
    priors = materialize(hosts.join(domains, "domain").select("host", "n", "h", "dn", "d"), "priors").withColumnRenamed("host", "_h")
    out = seen.join(priors, F.col("host") == F.col("_h"), "left")
    level = lambda k: (F.coalesce(F.get("d", F.lit(k)) - F.get("p", F.lit(k)), F.lit(0.0)) + DOMAIN_WEIGHT * world[k]) / (F.coalesce(F.col("dn") - 1, F.lit(0)) + DOMAIN_WEIGHT)
    prior = lambda k: (F.coalesce(F.get("h", F.lit(k)) - F.get("p", F.lit(k)), F.lit(0.0)) + HOST_WEIGHT * level(k)) / (F.coalesce(F.col("n") - 1, F.lit(0)) + HOST_WEIGHT)
    total_log = F.array(*[F.get("e", F.lit(k)) + F.log(F.greatest(prior(k), F.lit(1e-12))) for k in range(n)])
    out = out.select("page_id", "url", "declared", total_log.alias("t")).withColumn("top", F.array_max("t"))
    best = F.element_at(F.array(*map(F.lit, languages)), F.array_position("t", F.col("top")).cast("int"))
    return out.select("page_id", "url", "declared", best.alias("lang"), (1 / F.aggregate(F.transform("t", lambda x: F.exp(x - F.col("top"))), F.lit(0.0), lambda a, x: a + x)).alias("confidence"))


def query(spark, sf_dir: str) -> DataFrame:
    """op10: every page with its language."""
    return identify(spark.read.parquet(f"{sf_dir}/pages.parquet"), spark.read.parquet(f"{sf_dir}/documents.parquet"))
