"""Toxicity by two class-conditional Kneser-Ney models over the bytes of words.

Each class has a model of the next byte of a word given the seven bytes before it (fewer at the word's start), learned
from the distinct words of its documents. With c the class's counts and D(n) the discount of a count n (one discount each for
1, 2, and 3 or more),

    p(x | seven) = (c(seven x) - D(c(seven x))) / c(seven) + (sum of the discounts after seven) / c(seven) * shared(x | two)

The shared distribution, to which both classes back off, is that of continuation counts over both classes: in how many
different longer histories ``x`` follows the last two bytes, itself discounted and backed off to the number of different
pairs that ``x`` follows. An expression too rare for a class is thus judged by what all documents say, alike in both
classes, and one that only toxic documents use is not. Of a text are taken the log-likelihood ratio of its words a
byte (so that length cancels), and the ratios of its four most telling words (so that a long clean text does not drown
an insult). A logistic regression, fitted to labelled rows that the two models have not seen, turns them into a score.

Labels are learned only from rows whose crc32 of the id, modulo 3, is not 1, and the counts that score come from every
one of them, by grouped aggregation of distinct words and then of byte sequences, which are kept exactly, not hashed. The
regression is fitted first, to rows of remainder 2 measured by counts of those of remainder 0 alone; both counts come out of
one pass. The table has a row for each history, with its at most 256 followers, and grows with the corpus, so it is
never broadcast: texts are packed once into chunks whose words are numbered, a chunk asks for each history once, and
what it asked for meets it again by an equi-join. Only the classifier, the regression, is fitted to a sample: at most
``fit_docs`` toxic and twice as many ordinary rows of remainder 2, chosen by a hash of the id. The weight of the
classes is counted over all labels outside the held-out third.

Defined results: null and empty texts are scored like texts without evidence; null labels are not used, repeated labels
of one document count once each; repeated rows are scored one by one; without labels of both classes every score is the
share of toxic labels (0 if none); an empty table gives an empty result. Labels, languages, sources and ids never enter
a score, and columns other than doc_id, text and toxic are not looked at.
"""

from __future__ import annotations

import math
import uuid

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import materialize, release

HISTORY, SHORT = 7, 2  # bytes of history in the classes' models and in the shared one
#: Discounts of counts 1, 2 and more. Larger than counts of counts would give: what one or two documents hold says little.
DISCOUNTS = (0.98, 1.8, 2.5)
CHUNK = 48_000_000  # bytes of text whose words are numbered together
SLICE = 40_000  # words whose grams are held at a time
_U = np.uint64
_FLAT = bytes(c if chr(c).isalnum() or c >= 128 else 32 for c in range(256))
FEATURES = 6
COUNTS = ("toxic_0", "plain_0", "toxic", "plain")  # documents by label: those of remainder 0, and all that may be learned from
NAMES = [f"f{k}" for k in range(FEATURES)]


def words(text: str | None) -> list[bytes]:
    """Lower-case words of a text as bytes, cut at all ASCII but letters and digits."""
    return (text or "").lower().encode("utf-8", "surrogatepass").translate(_FLAT).split()


def grams(some: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(gram, word number) of each byte of words with edges but the first: the byte in the lowest eight bits, the up to
    seven bytes before it above. No byte is 0, so that short histories are told from long ones."""
    if not some:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    data = np.frombuffer(b"".join(b"^%b$" % w for w in some), np.uint8).astype(np.uint64)
    size = np.array([len(w) + 2 for w in some], np.int64)
    owner = np.repeat(np.arange(len(some)), size)
    place = np.arange(len(data)) - (np.cumsum(size) - size)[owner]
    out = data.copy()
    for i in range(1, min(HISTORY, len(data) - 1) + 1):
        out[i:] |= np.where(place[i:] >= i, data[: len(data) - i], _U(0)) << _U(8 * i)
    inner = place > 0
    return out[inner], owner[inner]


def fit_logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Coefficients, intercept last, by Newton steps with a ridge on standardised features."""
    mean, scale = x.mean(0), x.std(0) + 1e-9
    z = np.c_[(x - mean) / scale, np.ones(len(x))]
    beta = np.zeros(z.shape[1])
    penalty = np.r_[np.full(x.shape[1], ridge), 1e-6]
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ beta, -30, 30)))
        h = (z * (weight * p * (1 - p))[:, None]).T @ z + np.diag(penalty)
        beta += np.linalg.solve(h, z.T @ (weight * (y - p)) - penalty * beta)
    slope = beta[:-1] / scale
    return np.r_[slope, beta[-1] - slope @ mean]


def remainder(id_col: str):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 3


def _codes(numbers: np.ndarray) -> bytes:
    """Rising numbers as their differences, low bytes first and then high ones, compressed."""
    return zstandard.compress(np.diff(numbers, prepend=0).astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes(), 1)


def _numbers(codes: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.decompress(codes), np.uint8).reshape(4, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view("<u4")[:, 0]).astype(np.int64)


def _packed(batches):
    """Rows of (doc_id, text) to rows (chunk, doc_id, n, codes), the n distinct words of a text as numbers, the commonest
    words of the chunk first, and one row (chunk, words) with all words of the chunk in that order."""
    schema = None
    ids: list = []
    sets: list[np.ndarray] = []
    number: dict[bytes, int] = {}
    size = 0

    def chunk():
        every = list(number)
        used = np.bincount(np.concatenate(sets), minlength=len(every)) if every else np.empty(0, np.int64)
        order = np.argsort(-used, kind="stable")
        place = np.empty(len(every), np.int64)
        place[order] = np.arange(len(every))
        name = uuid.uuid4().int >> 65
        for i in range(0, len(ids), 2000):
            some = [np.sort(place[x]) for x in sets[i : i + 2000]]
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(some)), pa.array(ids[i : i + 2000], schema), pa.array(list(map(len, some)), pa.int64()), pa.array(list(map(_codes, some)), pa.binary()), pa.nulls(len(some), pa.binary())], names=["chunk", "doc_id", "n", "codes", "words"])
        yield pa.RecordBatch.from_arrays([pa.array([name]), pa.nulls(1, schema), pa.array([len(every)]), pa.nulls(1, pa.binary()), pa.array([zstandard.compress(b" ".join([every[i] for i in order]), 3)])], names=["chunk", "doc_id", "n", "codes", "words"])

    for batch in batches:
        schema = batch.schema.field(0).type
        for i, text in zip(batch.column(0), batch.column(1), strict=True):
            text = text.as_py() or ""
            each = set(words(text))
            for w in each:
                number.setdefault(w, len(number))
            ids.append(i.as_py())
            sets.append(np.fromiter(map(number.__getitem__, each), np.int64, len(each)))
            size += len(text)
            if size >= CHUNK:
                yield from chunk()
                ids, sets, number, size = [], [], {}, 0
    if ids:
        yield from chunk()


def _words(blob: bytes) -> list[bytes]:
    return zstandard.decompress(blob).split()


def _counted(texts: pa.Table, known_words: pa.Table) -> pa.Table:
    """(gram, counts) of the labelled documents of one chunk, counted by label and by whether the remainder is 0."""
    every = _words(known_words["words"][0].as_py())
    counts = np.zeros((4, len(every)), np.int64)
    for label, part, codes in zip(*(texts[c].to_pylist() for c in ("label", "part", "codes")), strict=True):
        counts[(0 if label == 1 else 1) + (0 if part == 0 else 2), _numbers(codes)] += 1
    counts[2:] += counts[:2]
    used = np.flatnonzero(counts.any(0))
    parts = []
    for i in range(0, len(used), SLICE):
        some = used[i : i + SLICE]
        g, owner = grams([every[k] for k in some])
        g, at = np.unique(g, return_inverse=True)
        parts.append(pa.table([pa.array(g.view(np.int64)), *[pa.array(np.bincount(at, n[some][owner], len(g)).astype(np.int64)) for n in counts]], names=["gram", *COUNTS]))
    return pa.concat_tables(parts) if parts else pa.table([pa.array([], pa.int64())] * 5, names=["gram", *COUNTS])


def _ratio(c: list[np.ndarray], shared: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of the followers of histories (toxic and plain counts, shared probability; rows of one history from ``start`` on):
    log p(toxic) / p(plain) of each, and of a follower never seen after each history."""
    size = np.diff(np.r_[start, len(shared)])
    p, back = [], []
    for n in c:
        off = np.select([n == 0, n == 1, n == 2], [0.0, *DISCOUNTS[:2]], DISCOUNTS[2])
        total = np.add.reduceat(n, start)
        rest = np.where(total > 0, np.add.reduceat(off, start) / np.maximum(total, 1), 1.0)
        p.append((n - off) / np.repeat(np.maximum(total, 1), size) + np.repeat(rest, size) * shared)
        back.append(rest)
    return np.log(p[0] / p[1]), np.log(back[0] / back[1])


def _modelled(batches):
    """(history, followers) to (history, back_0, back, next, ratio_0, ratio): followers as bytes, ratios as float32."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = batch.column(1).value_lengths().to_numpy()
        start = np.cumsum(size) - size
        x, t0, p0, t, p, shared0, shared = (c.to_numpy(zero_copy_only=False).astype(float) for c in batch.column(1).flatten().flatten())
        (r0, b0), (r, b) = _ratio([t0, p0], shared0, start), _ratio([t, p], shared, start)
        cut = lambda a: [a[i : i + n].tobytes() for i, n in zip(start, size, strict=True)]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(b0.astype(np.float32)), pa.array(b.astype(np.float32)), *(pa.array(cut(a), pa.binary()) for a in (x.astype(np.uint8), r0.astype("<f4"), r.astype("<f4")))],
            names=["history", "back_0", "back", "next", "ratio_0", "ratio"],
        )


def _asked(batches):
    """(chunk, words) to the histories of the words, each once."""
    for batch in batches:
        for chunk, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            some = _words(blob)
            h = np.unique(np.concatenate([np.empty(0, _U), *[np.unique(grams(some[i : i + SLICE])[0] >> _U(8)) for i in range(0, len(some), SLICE)]])).view(np.int64)
            for i in range(0, len(h), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array([chunk] * len(h[i : i + 100_000])), pa.array(h[i : i + 100_000])], names=["chunk", "history"])


def _answered(batches):
    """Rows (chunk, history, back, next, ratio) gathered into few rows (chunk, answers): arrays, compressed together."""
    def rows(waiting):
        table = pa.Table.from_batches(waiting)
        chunk = table["chunk"].to_numpy()
        order = np.lexsort((table["history"].to_numpy(), chunk))
        table, chunk = table.take(pa.array(order)), chunk[order]
        cuts = np.flatnonzero(np.r_[True, chunk[1:] != chunk[:-1]])
        names, blobs = [], []
        for i, j in zip(cuts, np.r_[cuts[1:], len(chunk)], strict=True):
            part = table.slice(i, j - i)
            following = part["next"].to_pylist()
            names.append(int(chunk[i]))
            blobs.append(_joined(part["history"].to_numpy().astype("<u8"), part["back"].to_numpy().astype("<f4"), following, part["ratio"].to_pylist()))
        return pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(blobs, pa.binary())], names=["of", "answers"])

    waiting, n = [], 0
    for batch in batches:
        waiting.append(batch)
        n += batch.num_rows
        if n > 500_000:
            yield rows(waiting)
            waiting, n = [], 0
    if n:
        yield rows(waiting)


def _joined(history: np.ndarray, back: np.ndarray, following: list[bytes], ratio: list[bytes]) -> bytes:
    """Model rows in one string of bytes: number, differences of the histories, numbers of followers, and the rest."""
    steps = np.diff(history, prepend=_U(0)).astype("<u8").view(np.uint8).reshape(-1, 8).T.tobytes()
    size = (np.array([len(x) for x in following], np.int64) - 1).astype(np.uint8).tobytes()
    return zstandard.compress(np.array([len(history)], "<u4").tobytes() + steps + size + back.astype("<f4").view(np.uint8).reshape(-1, 4).T.tobytes() + b"".join(following) + np.frombuffer(b"".join(ratio), "<f4").view(np.uint8).reshape(-1, 4).T.tobytes(), 1)


class Known:
    """Log ratios of bytes after histories: what a model says of the grams of some words."""

    def __init__(self, blobs: list[bytes]):
        histories, sizes, backs, nexts, ratios = [], [], [], [], []
        for blob in blobs:
            data = zstandard.decompress(blob)
            n = int(np.frombuffer(data, "<u4", 1)[0])
            planes = lambda at, rows, of: np.ascontiguousarray(np.frombuffer(data, np.uint8, rows * of, at).reshape(of, rows).T)
            histories.append(np.cumsum(planes(4, n, 8).view("<u8")[:, 0], dtype=np.uint64))
            sizes.append(np.frombuffer(data, np.uint8, n, 4 + 8 * n).astype(np.int64) + 1)
            backs.append(planes(4 + 9 * n, n, 4).view("<f4")[:, 0])
            m = int(sizes[-1].sum())
            nexts.append(np.frombuffer(data, np.uint8, m, 4 + 13 * n))
            ratios.append(planes(4 + 13 * n + m, m, 4).view("<f4")[:, 0])
        history, size, back = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((histories, np.uint64), (sizes, np.int64), (backs, np.float32)))
        self.grams = (np.repeat(history, size) << _U(8)) | np.concatenate(nexts) if nexts else np.empty(0, np.uint64)
        order = np.argsort(self.grams)
        self.grams, self.ratio = self.grams[order], np.concatenate(ratios)[order] if ratios else np.empty(0)
        order = np.argsort(history)
        self.history, self.back = history[order], back[order]

    def word_ratios(self, some: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Sum of the log ratios of the bytes of each word, and their number."""
        out = [np.zeros(0)], [np.zeros(0, np.int64)]
        for i in range(0, len(some), SLICE):
            part = some[i : i + SLICE]
            g, owner = grams(part)
            value = np.zeros(len(g))
            if len(self.history):
                h = g >> _U(8)
                at = np.minimum(np.searchsorted(self.history, h), len(self.history) - 1)
                value = np.where(self.history[at] == h, self.back[at], 0.0)
                at = np.minimum(np.searchsorted(self.grams, g), len(self.grams) - 1)
                value = np.where(self.grams[at] == g, self.ratio[at], value)
            out[0].append(np.bincount(owner, value, len(part)))
            out[1].append(np.bincount(owner, minlength=len(part)))
        return np.concatenate(out[0]), np.concatenate(out[1])


def _measured(rows: pa.Table, answers: pa.Table) -> pa.Table:
    """Features of the documents of one chunk."""
    texts = rows.filter(rows["words"].is_null())
    (blob,) = rows["words"].drop_null().to_pylist()
    total, count = Known(answers["answers"].to_pylist()).word_ratios(_words(blob))
    out = np.zeros((FEATURES, texts.num_rows))
    for i, codes in enumerate(texts["codes"].to_pylist()):
        w = _numbers(codes)
        if len(w):
            value = total[w]
            top = np.sort(np.partition(value, max(0, len(w) - 4))[-4:])[::-1]
            out[0, i] = value.sum() / count[w].sum()
            out[1 : 1 + len(top), i] = top
            out[1 + len(top) : 5, i] = top[-1]
            out[5, i] = math.log1p(len(w))
    return pa.table([texts["doc_id"], *map(pa.array, out)], names=["doc_id", *NAMES])


def pack(docs: DataFrame) -> DataFrame:
    """The written table of _packed."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    return materialize(docs.select("doc_id", "text").mapInArrow(_packed, f"chunk long, doc_id {kind}, n long, codes binary, words binary"), "packed")


def gram_counts(packed: DataFrame, known: DataFrame) -> DataFrame:
    """(gram, counts) of the words of the labelled rows (doc_id, label, part). Labels grow with the corpus, so they meet
    the packed texts by a merge join."""
    own = packed.where(F.col("codes").isNotNull() & F.col("doc_id").isNotNull() & (remainder("doc_id") != 1)).select("doc_id", "chunk", "codes").join(known.hint("merge"), "doc_id").drop("doc_id")
    known_words = packed.where(F.col("codes").isNull()).select(F.col("chunk").alias("of"), "words")
    counted = own.groupBy("chunk").cogroup(known_words.groupBy("of")).applyInArrow(_counted, "gram long, " + ", ".join(f"{c} long" for c in COUNTS))
    return materialize(counted.groupBy("gram").agg(*[F.sum(c).alias(c) for c in COUNTS]), "grams")


def shared_model(counted: DataFrame) -> DataFrame:
    """(tail, shared_0, shared): the probability of a byte after two, of which there are at most 2 ** 24, by continuation
    counts over both classes, from remainder 0 and from all rows."""
    tail = F.col("gram").bitwiseAND(F.lit((1 << 8 * (SHORT + 1)) - 1)).alias("tail")
    tails = counted.groupBy(tail).agg(F.count_if(F.col("toxic_0") + F.col("plain_0") > 0).alias("n_0"), F.count("*").alias("n"))
    tails = materialize(tails, "tails").withColumn("x", F.col("tail").bitwiseAND(F.lit(255))).withColumn("two", F.shiftright("tail", 8))
    one = {r["x"]: r for r in tails.groupBy("x").agg(F.count_if(F.col("n_0") > 0).alias("n_0"), F.count("*").alias("n")).collect()}  # at most 256 rows
    of = Window.partitionBy("two")  # at most 256 rows a key
    out = []
    for c in ("n_0", "n"):
        total = sum(r[c] for r in one.values()) + 256
        alone = F.get(F.array(*[F.lit(float((one[x][c] if x in one else 0) + 1) / total) for x in range(256)]), F.col("x").cast("int"))
        n, kinds = F.sum(c).over(of), F.count_if(F.col(c) > 0).over(of)
        backed = F.greatest(F.col(c) - DISCOUNTS[0], F.lit(0.0)) / n + DISCOUNTS[0] * kinds / n * alone
        out.append(F.when(n > 0, backed).otherwise(alone).alias(c.replace("n", "shared")))
    return tails.select("tail", *out)


def model(counted: DataFrame) -> DataFrame:
    """(history, back_0, back, next, ratio_0, ratio), one row a history."""
    tail = F.col("gram").bitwiseAND(F.lit((1 << 8 * (SHORT + 1)) - 1))
    rows = counted.withColumn("tail", tail).join(shared_model(counted), "tail")
    row = F.struct(F.col("gram").bitwiseAND(F.lit(255)).cast("int").alias("x"), *COUNTS, "shared_0", "shared")
    grouped = rows.groupBy(F.shiftrightunsigned("gram", 8).alias("history")).agg(F.collect_list(row).alias("f"))  # at most 256 rows a history
    return materialize(grouped.mapInArrow(_modelled, "history long, back_0 float, back float, next binary, ratio_0 binary, ratio binary"), "model")


def measure(packed: DataFrame, table: DataFrame, side: str = "") -> DataFrame:
    """(doc_id, features) per row of the packed documents, written once; side '_0' takes the counts of remainder 0."""
    asked = packed.where(F.col("codes").isNull()).select("chunk", "words").mapInArrow(_asked, "chunk long, history long")
    answers = asked.join(table.select("history", F.col(f"back{side}").alias("back"), "next", F.col(f"ratio{side}").alias("ratio")), "history").select("chunk", "history", "back", "next", "ratio")
    answers = answers.mapInArrow(_answered, "of long, answers binary")
    kind = packed.schema["doc_id"].dataType.simpleString()
    out = packed.select("chunk", "doc_id", "codes", "words").groupBy("chunk").cogroup(answers.groupBy("of")).applyInArrow(_measured, f"doc_id {kind}, " + ", ".join(f"{c} double" for c in NAMES))
    return materialize(out, "features")


def score(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, fit_docs: int = 1000) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of docs (columns doc_id, text), learned from labels (doc_id, toxic)."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & (remainder("doc_id") != 1)).select("doc_id", F.col("toxic").cast("int").alias("label"), remainder("doc_id").alias("part"))
    totals = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    share = totals.get(1, 0) / max(1, sum(totals.values()))
    packed = pack(docs)
    counted = gram_counts(packed, known)
    table = model(counted)
    picks = [known.where((F.col("part") == 2) & (F.col("label") == label)).orderBy(F.xxhash64("doc_id"), "doc_id").limit((2 - label) * fit_docs) for label in (0, 1)]
    picks = materialize(picks[0].union(picks[1]), "picks")  # at most 3 * fit_docs short rows
    sample = pack(docs.join(F.broadcast(picks.select("doc_id")), "doc_id", "left_semi"))
    rows = measure(sample, table, "_0").join(F.broadcast(picks), "doc_id").select("label", *NAMES).toPandas()
    measured = measure(packed, table)
    release(packed, sample, counted, table)
    y = rows["label"].to_numpy(float)
    if 0 < y.sum() < len(y):
        weight = np.where(y == 1, share / y.mean(), (1 - share) / (1 - y.mean()))
        beta = fit_logistic(rows.iloc[:, 1:].to_numpy(), y, weight)
    else:
        beta = np.r_[np.zeros(FEATURES), math.log(max(share, 1e-9) / max(1 - share, 1e-9))]
    z = F.lit(float(beta[-1]))
    for name, slope in zip(NAMES, beta[:-1], strict=True):
        z = z + float(slope) * F.col(name)
    out = measured.select("doc_id", (remainder("doc_id") == 1).alias("held_out"), (1 / (1 + F.exp(-z))).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def query(spark, sf_dir: str) -> DataFrame:
    """op8: every row of documents with its score."""
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
