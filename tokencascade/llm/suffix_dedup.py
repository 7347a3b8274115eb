"""Removal of byte strings that a document with a smaller id also holds: blockwise suffix sorting with a cover sample.

A full suffix array of the corpus is not needed, and at 100 TB would not fit: only suffixes that agree with another one
on LENGTH bytes matter. The method works in three steps, each on one block or bucket at a time:

1. Cover sample. Every window of LENGTH bytes picks the position of its smallest hashed GRAM-byte string (leftmost of
   equals). Equal windows pick equal positions, so the picked positions cover every possible match, at about one byte
   in sixteen. Consecutive windows with one pick form a region. A block (a range of doc_ids, documents in order) keeps
   each distinct (gram, region) once and sends 12 bytes for it to the bucket of the gram's hash: nothing is sent per
   occurrence, so a passage that a third of all documents hold costs one entry a block.
2. Ranks of the sample. A bucket sorts its entries and answers each block: this region is in an earlier block (all its
   windows are repeats), or this is the first of its kind but other regions share its gram (a tie to resolve).
3. Suffix buckets. For tied first entries the block sends the bytes round the gram. A bucket takes the suffixes that
   start at one offset at a time and orders them by the words of their first LENGTH bytes; ties longer than the step of
   the difference cover {0, 1, 2, 4} mod 8 are settled by ranks computed beforehand at the covered offsets, so that a
   suffix is never compared by more than its first few bytes and one rank. The answer is a mask of the starts whose
   string a smaller document holds.

Blocks then mark the covered bytes and hash what remains. Texts cross the network compressed, by block, three times;
entries cross once. Memory is bounded by the size of a block, of a bucket and of the longest document.

Defined results: null and empty texts have 0 bytes and the hash of nothing; rows with the same doc_id are not smaller
than one another; rows with null doc_id come after all others; texts shorter than LENGTH are never touched; an empty
table gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import materialize

LENGTH, GRAM = 50, 20
STARTS = LENGTH - GRAM + 1  # windows that can pick one position
CONTEXT = 2 * (LENGTH - GRAM) + GRAM
ENTRY = 12  # bytes of an entry: the low 32 bits of the gram's hash and all 64 of the region's
COVER = (0, 1, 2, 4)  # every difference modulo 8 occurs between two of these
NULL_ID = 2**63 - 1
EDGES = 50_000
_U = np.uint64
_BYTE = np.random.default_rng(41).integers(0, 2**63, 256, dtype=np.uint64) * _U(2) + _U(1)
_STEP = np.random.default_rng(43).integers(0, 2**63, 8, dtype=np.uint64) * _U(2) + _U(1)


def _scramble(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(32))) * _U(0x9FB21C651E98DF25)
    return x ^ (x >> _U(35))


def _window_hashes(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the GRAM and of the LENGTH bytes from each position on, by joining hashes of half the length."""
    h = {1: _BYTE[buf]}
    for i, n in enumerate((1, 2, 4, 8, 16)):
        h[2 * n] = h[n][:-n] * _STEP[i] + (h[n][n:] ^ (h[n][n:] >> _U(29)))
    gram = _scramble(h[16][: len(buf) - GRAM + 1] * _STEP[5] + h[4][16:][: len(buf) - GRAM + 1])
    n = len(buf) - LENGTH + 1
    whole = _scramble((h[32][:n] * _STEP[6] + h[16][32:][:n]) * _STEP[7] + h[2][48:][:n])
    return gram, whole


def _regions(buf: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, ...]:
    """(gram hash, region hash, document, first start, last start, pick) of the regions of documents put end to end."""
    if len(buf) < LENGTH:
        return tuple(np.empty(0, t) for t in (np.uint64, np.uint64, np.int64, np.int64, np.int64, np.int64))
    gram, whole = _window_hashes(buf)
    low = (gram & ~_U(0xFFFFFFFF)) | np.arange(len(gram), dtype=np.uint64)  # a piece has fewer than 2**32 bytes
    span = 1
    while 2 * span <= STARTS:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    low = np.minimum(low[: len(low) - STARTS + span], low[STARTS - span :])
    pick = (low & _U(0xFFFFFFFF)).astype(np.int64)
    valid = np.ones(len(buf) + 1, bool)
    for e in ends:
        valid[max(0, e - LENGTH + 1) : e] = False
    starts = np.flatnonzero(valid[: len(pick)])
    if not len(starts):
        return _regions(buf[:0], ends[:0])
    picks = pick[starts]
    cut = np.flatnonzero((picks[1:] != picks[:-1]) | (starts[1:] != starts[:-1] + 1)) + 1
    lo, hi = starts[np.r_[0, cut]], starts[np.r_[cut, len(starts)] - 1]
    at = picks[np.r_[0, cut]]
    region = _scramble(whole[lo] * _U(0x94D049BB133111EB) + _scramble(whole[hi] + ((hi - lo) * 64 + (at - lo)).astype(np.uint64)))
    return gram[at], region, np.searchsorted(ends, lo, side="right"), lo, hi, at


class Block:
    """The documents of one block in order of doc_id, their regions, and the block's distinct entries by bucket."""

    def __init__(self, ids: list[int], packed: list[bytes], buckets: int):
        unzip = zstandard.ZstdDecompressor()
        rows = sorted((i, unzip.decompress(z)) for i, z in zip(ids, packed, strict=True))
        self.ids = np.array([i for i, _ in rows], np.int64)
        self.texts = [t for _, t in rows]
        parts, piece, first, n = [], [], 0, 0
        for k, t in enumerate(self.texts):
            piece.append(t)
            n += len(t)
            if n > 1_000_000 or k == len(self.texts) - 1:
                ends = np.cumsum([len(x) for x in piece])
                g, r, d, lo, hi, at = _regions(np.frombuffer(b"".join(piece), np.uint8), ends)
                base = np.r_[0, ends][d]
                parts.append((g, r, d + first, lo - base, hi - base, at - base))
                piece, first, n = [], k + 1, 0
        if not parts:
            parts = [_regions(np.empty(0, np.uint8), np.empty(0, np.int64))]
        gram, region, self.doc, self.lo, self.hi, self.at = (np.concatenate(x) for x in zip(*parts, strict=True))
        bucket = ((gram >> _U(32)) % _U(buckets)).astype(np.int64)
        order = np.lexsort((self.doc, region, gram, bucket))
        g, r = gram[order], region[order]
        new = np.r_[True, (g[1:] != g[:-1]) | (r[1:] != r[:-1])] if len(order) else np.empty(0, bool)
        heads = np.flatnonzero(new)
        self.entry = np.empty(len(order), np.int64)
        self.entry[order] = np.cumsum(new) - 1
        self.gram, self.region = g[heads], r[heads]
        self.first = order[heads]  # an occurrence of the entry in its smallest document
        self.buckets, cut = np.unique(bucket[order][heads], return_index=True)  # only those that the block has entries in
        self.cut = np.r_[cut, len(heads)]

    def part(self, bucket: int) -> slice:
        """The entries of a bucket."""
        k = int(np.searchsorted(self.buckets, bucket))
        return slice(int(self.cut[k]), int(self.cut[k + 1]))

    def starts(self, status: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document, start, windows) of runs of repeated windows, given the answers to the entries."""
        later = self.ids[self.doc] > self.ids[self.doc[self.first]][self.entry]
        whole = later | (status[self.entry] == 1)
        runs = [(self.doc[whole], self.lo[whole], self.hi[whole] - self.lo[whole] + 1)]
        part = np.flatnonzero(~whole & (mask[self.entry] != 0))
        for o in range(STARTS) if len(part) else ():
            s = self.at[part] - (STARTS - 1) + o
            ok = ((mask[self.entry[part]] >> _U(o)) & _U(1) != 0) & (s >= self.lo[part]) & (s <= self.hi[part])
            runs.append((self.doc[part][ok], s[ok], np.ones(ok.sum(), np.int64)))
        return tuple(np.concatenate(x) for x in zip(*runs, strict=True))


def _entries(buckets: int):
    def run(group: pd.DataFrame) -> pd.DataFrame:
        block = Block(group["doc_id"].tolist(), group["z"].tolist(), buckets)
        out = []
        number = int(group["block"].iloc[0])
        for k, b in enumerate(block.buckets.tolist()):
            g, r = block.gram[block.cut[k] : block.cut[k + 1]], block.region[block.cut[k] : block.cut[k + 1]]
            out.append((b, number, (g & _U(0xFFFFFFFF)).astype("<u4").tobytes() + r.astype("<u8").tobytes()))
        return pd.DataFrame(out, columns=["bucket", "block", "data"])

    return run


def _rank_sample(null_from: int):
    def run(group: pd.DataFrame) -> pd.DataFrame:
        """Statuses of the entries of a bucket: 1 for a region that an earlier block has, 2 for a first one among several
        regions of its gram, else 0. Blocks from ``null_from`` on hold rows without an id, none of which is earlier."""
        counts = [len(d) // ENTRY for d in group["data"]]
        gram = np.concatenate([np.frombuffer(d, "<u4", n) for d, n in zip(group["data"], counts, strict=True)])
        region = np.concatenate([np.frombuffer(d, "<u8", n, 4 * n) for d, n in zip(group["data"], counts, strict=True)])
        block = np.minimum(np.repeat(group["block"].to_numpy(), counts), null_from)
        order = np.lexsort((block, region, gram))
        g, r, block = gram[order], region[order], block[order]
        new_gram = np.r_[True, g[1:] != g[:-1]]
        new = new_gram | np.r_[True, r[1:] != r[:-1]]
        first = block == block[np.flatnonzero(new)][np.cumsum(new) - 1]
        kinds = np.add.reduceat(new.astype(np.int64), np.flatnonzero(new_gram))[np.cumsum(new_gram) - 1]
        status = np.empty(len(order), np.uint8)
        status[order] = np.where(~first, 1, np.where(kinds > 1, 2, 0))
        pack = zstandard.ZstdCompressor(level=1)
        parts = np.split(status, np.cumsum(counts)[:-1])
        return pd.DataFrame({"block": group["block"], "bucket": group["bucket"], "kind": 1, "data": [pack.compress(p.tobytes()) for p in parts]})

    return run


def _answers(block: Block, replies: pd.DataFrame, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    status, mask = np.zeros(len(block.gram), np.uint8), np.zeros(len(block.gram), np.uint64)
    unzip = zstandard.ZstdDecompressor()
    for kind, bucket, data in zip(replies["kind"], replies["bucket"], replies["data"], strict=True):
        data = unzip.decompress(data)
        if kind == 1:
            status[block.part(bucket)] = np.frombuffer(data, np.uint8)
        else:
            pairs = np.frombuffer(data, "<u4").reshape(-1, 2)
            mask[pairs[:, 0]] = pairs[:, 1]
    return status, mask


_TIE = np.dtype([("gram", "<u8"), ("doc", "<i8"), ("entry", "<u4"), ("lo", "i1"), ("hi", "i1"), ("bytes", "u1", CONTEXT)])


def _ties(buckets: int):
    def run(docs: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        if not len(docs):
            return pd.DataFrame({"bucket": [], "block": [], "data": []})
        block = Block(docs["doc_id"].tolist(), docs["z"].tolist(), buckets)
        status, _ = _answers(block, replies, buckets)
        tied = np.flatnonzero(status == 2)
        first = block.first[tied]
        rows = np.zeros(len(tied), _TIE)
        rows["gram"], rows["entry"], rows["doc"] = block.gram[tied], tied, block.ids[block.doc[first]]
        rows["lo"], rows["hi"] = block.lo[first] - block.at[first], block.hi[first] - block.at[first]
        back = LENGTH - GRAM
        for k, (d, at) in enumerate(zip(block.doc[first].tolist(), block.at[first].tolist(), strict=True)):
            text = block.texts[d][max(0, at - back) : at + LENGTH]
            skip = max(0, back - at)
            rows["bytes"][k, skip : skip + len(text)] = np.frombuffer(text, np.uint8)
        cut = np.searchsorted(tied, block.cut)
        pack = zstandard.ZstdCompressor(level=3)
        number = int(docs["block"].iloc[0])
        out = [(b, number, pack.compress(rows[cut[k] : cut[k + 1]].tobytes())) for k, b in enumerate(block.buckets.tolist()) if cut[k] < cut[k + 1]]
        return pd.DataFrame(out, columns=["bucket", "block", "data"])

    return run


def _dense(columns: list[np.ndarray]) -> np.ndarray:
    """Ranks, from 0, of rows compared column by column."""
    order = np.lexsort(columns[::-1])
    new = np.zeros(len(order), bool)
    for c in columns:
        s = c[order]
        new[1:] |= s[1:] != s[:-1]
    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(new)
    return out


def repeated_starts(gram: np.ndarray, doc: np.ndarray, lo: np.ndarray, hi: np.ndarray, text: np.ndarray) -> np.ndarray:
    """For each row a mask of its starts whose LENGTH bytes also start in a row of the same gram with a smaller doc.

    ``text`` has CONTEXT bytes a row with the gram in the middle; start o (0 to STARTS - 1) is valid from lo to hi, given
    relative to the gram. Suffixes of one start are ordered at a time. Ranks of the strings of SAMPLE bytes at covered
    offsets are computed first; a start reaches the next covered offset within 4 bytes and by it the whole of its string
    but for a few bytes at the end, which are compared directly.
    """
    n = len(gram)
    out = np.zeros(n, np.uint64)
    if n < 2:
        return out
    name = _dense([gram])
    sample = LENGTH - 4  # from any start, the next covered offset is at most 3 bytes away
    words = lambda at, size: [np.ascontiguousarray(np.pad(text[:, at : at + size], ((0, 0), (0, -size % 8)))).view(">u8").astype(np.uint64)[:, k] for k in range((size + 7) // 8)]
    ranks = {o: _dense([name, *words(o, sample)]) for o in range(STARTS + 4) if o % 8 in COVER and o + sample <= CONTEXT}
    for o in range(STARTS):
        rel = o - (STARTS - 1)
        rows = np.flatnonzero((lo <= rel) & (rel <= hi))
        if len(rows) < 2:
            continue
        skip = next(d for d in range(8) if (o + d) % 8 in COVER)
        columns = [ranks[o + skip], *words(o, skip)] if skip <= 4 and o + skip in ranks else words(o, LENGTH)
        if columns[0] is ranks.get(o + skip):
            tail = o + skip + sample
            columns += words(tail, o + LENGTH - tail) if tail < o + LENGTH else []
        else:
            columns = [name, *columns]
        same = _dense([c[rows] for c in columns])
        least = np.full(same.max() + 1, NULL_ID)
        np.minimum.at(least, same, doc[rows])
        out[rows[doc[rows] > least[same]]] |= _U(1 << o)
    return out


def _resolve(group: pd.DataFrame) -> pd.DataFrame:
    unzip = zstandard.ZstdDecompressor()
    parts = [np.frombuffer(unzip.decompress(d), _TIE) for d in group["data"]]
    rows = np.concatenate(parts)
    masks = np.split(repeated_starts(rows["gram"], rows["doc"], rows["lo"], rows["hi"], rows["bytes"]), np.cumsum(list(map(len, parts)))[:-1])
    pack = zstandard.ZstdCompressor(level=1)
    out = []
    for number, part, mask in zip(group["block"], parts, masks, strict=True):
        some = np.flatnonzero(mask)
        if len(some):
            data = np.stack([part["entry"][some].astype("<u4"), mask[some].astype("<u4")], 1)
            out.append((number, int(group["bucket"].iloc[0]), 2, pack.compress(data.tobytes())))
    return pd.DataFrame(out, columns=["block", "bucket", "kind", "data"])


def _cut(buckets: int):
    def run(docs: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(docs):
            block = Block(docs["doc_id"].tolist(), docs["z"].tolist(), buckets)
            doc, start, windows = block.starts(*_answers(block, replies, buckets))
            order = np.argsort(doc, kind="stable")
            cut = np.searchsorted(doc[order], np.arange(len(block.ids) + 1))
            for k, (i, text) in enumerate(zip(block.ids.tolist(), block.texts, strict=True)):
                mine = order[cut[k] : cut[k + 1]]
                kept, removed, spans = text, 0, 0
                if len(mine):
                    steps = np.zeros(len(text) + 1, np.int64)
                    np.add.at(steps, start[mine], 1)
                    np.add.at(steps, start[mine] + windows[mine] + LENGTH - 1, -1)
                    gone = np.cumsum(steps[:-1]) > 0
                    removed, spans = int(gone.sum()), int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
                    kept = np.frombuffer(text, np.uint8)[~gone].tobytes()
                out.append((int(docs["block"].iloc[0]), i, len(text), removed, spans, hashlib.sha256(kept).hexdigest(), kept))
        return pd.DataFrame(out, columns=["block", "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return run


def _deflate(edges: np.ndarray, low: int, high: int, parts: int, null_from: int, null_blocks: int):
    """Rows (doc_id, text) to (block, doc_id, compressed text). Between two edges ids are dealt evenly into ``parts`` blocks;
    rows without an id have blocks of their own, by a hash of the text."""
    import pyarrow as pa
    import xxhash

    def run(batches):
        pack = zstandard.ZstdCompressor(level=1)
        lows, highs = np.r_[low, edges].astype(float), np.r_[edges, high].astype(float)
        for batch in batches:
            raw = [(t.as_py() or "").encode("utf-8", "surrogatepass") for t in batch.column(1)]
            lost = np.asarray(batch.column(0).is_null())
            ids = np.asarray(batch.column(0).fill_null(NULL_ID))
            at = np.searchsorted(edges, ids, side="left")
            share = (ids - lows[at]) / np.maximum(highs[at] - lows[at], 1)
            block = at * parts + np.clip(np.floor(share * parts), 0, parts - 1).astype(np.int64)
            block = np.where(lost, null_from + np.array([xxhash.xxh3_64_intdigest(r) % null_blocks if l else 0 for r, l in zip(raw, lost, strict=True)], np.int64), block)
            yield pa.RecordBatch.from_arrays([pa.array(block), pa.array(ids), pa.array([pack.compress(r) for r in raw], pa.binary())], names=["block", "doc_id", "z"])

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 6_000_000,
                   bucket_bytes: int = 8_000_000, keep_bytes: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) per input row, and kept (the remaining bytes) on request.

    Blocks are ranges of doc_id. Their edges are quantiles of the table, at most EDGES numbers however large it is; where
    that many ranges are more than ``block_bytes`` each, the ids between two edges are dealt evenly into several blocks.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    size = F.sum(F.octet_length("text"))
    of = docs.agg(F.coalesce(size, F.lit(0)).alias("n"), F.coalesce(F.sum(F.when(F.col("doc_id").isNull(), F.octet_length("text"))), F.lit(0)).alias("lost"), F.coalesce(F.min("doc_id"), F.lit(0)).alias("low"), F.coalesce(F.max("doc_id"), F.lit(0)).alias("high")).first()
    blocks = max(1, math.ceil(of["n"] / block_bytes))
    ranges = min(EDGES, blocks)
    parts, null_blocks = math.ceil(blocks / ranges), max(1, math.ceil(of["lost"] / block_bytes))
    buckets = max(12, math.ceil(of["n"] * ENTRY / 16 / bucket_bytes))
    edges = docs.where("doc_id is not null").approxQuantile("doc_id", [i / ranges for i in range(1, ranges)], 1 / (8 * ranges)) if ranges > 1 else []
    edges = np.array(sorted({int(e) for e in edges}), np.int64)
    null_from = (len(edges) + 1) * parts
    packed = docs.mapInArrow(_deflate(edges, of["low"], of["high"], parts, null_from, null_blocks), "block long, doc_id long, z binary")
    entries = packed.groupBy("block").applyInPandas(_entries(buckets), "bucket long, block long, data binary")
    reply = "block long, bucket long, kind int, data binary"
    ranks = materialize(entries.groupBy("bucket").applyInPandas(_rank_sample(null_from), reply), "ranks")
    ties = packed.groupBy("block").cogroup(ranks.groupBy("block")).applyInPandas(_ties(buckets), "bucket long, block long, data binary")
    masks = materialize(ties.groupBy("bucket").applyInPandas(_resolve, reply), "masks")
    out = packed.groupBy("block").cogroup(ranks.union(masks).groupBy("block")).applyInPandas(
        _cut(buckets), "block long, doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"
    )
    out = out.withColumn("doc_id", F.when(F.col("block") < null_from, F.col("doc_id"))).drop("block")
    return out if keep_bytes else out.drop("kept")


def query(spark, sf_dir: str) -> DataFrame:
    """op4: every row of documents with what is removed from it."""
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
