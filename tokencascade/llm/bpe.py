"""Byte-pair encoding and decoding with a given vocabulary, by an index of pair occurrences.

Texts are cut at special tokens, normalized (NFC, white space, lower case) and split into white-space-free chunks;
chunks not met before are split further into pieces, and all new pieces of a batch are encoded together: one list of
symbols holds them end to end, an index maps each mergeable pair to all its positions, and the ranks that occur wait in
a heap. The lowest rank is applied at all its positions from left to right; each merge withdraws the two pairs beside
it and enters the two new ones. A rank below the present one that a merge brings up is applied at once, as merging piece
by piece would. Encoded chunks are remembered up to a fixed number, so a frequent chunk costs one look-up.

Vocabulary files are those of the public tokenizers package; the driver reads the file (its size is that of the
vocabulary, whatever the data) and ships the tables with the task. The encoding equals that of the tokenizers library
for word_bpe_49k.json; decoding joins the tokens' texts by a space, as that library does where a file names no decoder.

Defined results: null and empty texts have no tokens, and decode to nothing; repeated rows are encoded one by one;
texts of any length are encoded whole; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

REMEMBERED = 800_000
BATCH_CHARS = 1_500_000
#: White space as Unicode defines it; Python's own split also takes the four separators 1C to 1F.
_SPACE = "\t\n\x0b\x0c\r \x85\xa0  -     　"
_SPLIT = re.compile(f"[{_SPACE}]+")
_ODD = re.compile("[\x1c-\x1f]")
_PIECE = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|\p{{L}}+|\p{{N}}|[^{_SPACE}\p{{L}}\p{{N}}]+")


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: itself where printable in Latin-1, else the next free code point from 256."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


class Vocabulary:
    """Merge ranks, first symbols and token texts of a word-end byte-pair tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            whole = json.load(f)
        ids = whole["model"]["vocab"]
        end = whole["model"]["end_of_word_suffix"]
        self.text = {i: t for t, i in ids.items()} | {x["id"]: x["content"] for x in whole["added_tokens"]}
        self.number = {i: str(i) for i in self.text}
        self.special = {x["content"]: x["id"] for x in whole["added_tokens"]}
        letters = byte_letters()
        self.inner, self.last = (np.array([ids[c + e] for c in letters], np.int64) for e in ("", end))
        self.pairs = []  # by rank: left, right, merged
        for pair in whole["model"]["merges"]:
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.pairs.append((ids[a], ids[b], ids[a + b]))
        self.merges = {a << 16 | b: r for r, (a, b, _) in reversed([*enumerate(self.pairs)])}
        self.keys = np.array(sorted(self.merges), np.int64)
        self.ranks = np.array([self.merges[k] for k in self.keys.tolist()], np.int64)


def encode_pieces(pieces: list[str], v: Vocabulary) -> list[list[int]]:
    """Token ids of each piece; all pieces share one pair index."""
    if not pieces:
        return []
    data = [p.encode("utf-8", "surrogatepass") for p in pieces]
    start = np.cumsum([0, *map(len, data)])
    letters = np.frombuffer(b"".join(data), np.uint8)
    first = v.inner[letters]
    first[start[1:] - 1] = v.last[letters[start[1:] - 1]]
    n = len(first)
    after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
    after[start[1:] - 1] = before[start[:-1]] = -1
    key = first[:-1] << 16 | first[1:]
    at = np.minimum(np.searchsorted(v.keys, key), len(v.keys) - 1)
    spots = np.flatnonzero((v.keys[at] == key) & (after[:-1] > 0))
    ranks = v.ranks[at[spots]]
    order = np.argsort(ranks, kind="stable")
    spots, ranks = spots[order], ranks[order]
    cuts = np.flatnonzero(np.diff(ranks, prepend=-1))
    places = {r: x.tolist() for r, x in zip(ranks[cuts].tolist(), np.split(spots, cuts[1:]), strict=True)} if len(spots) else {}
    symbol, after, before, start = first.tolist(), after.tolist(), before.tolist(), start.tolist()
    merges, pairs = v.merges.get, v.pairs
    heap = list(places)
    heapq.heapify(heap)
    while heap:
        rank = heapq.heappop(heap)
        spots = places.pop(rank, None)
        if spots is None:
            continue
        a, b, new = pairs[rank]
        spots.sort()
        for k, i in enumerate(spots):
            if symbol[i] != a or (j := after[i]) < 0 or symbol[j] != b:
                continue
            symbol[i], symbol[j] = new, -1
            after[i] = beyond = after[j]
            lower = False
            if beyond > 0:
                before[beyond] = i
                if (r := merges(new << 16 | symbol[beyond])) is not None:
                    if r in places:
                        places[r].append(i)
                    else:
                        places[r] = [i]
                        heapq.heappush(heap, r)
                    lower = r <= rank
            if (left := before[i]) >= 0 and (r := merges(symbol[left] << 16 | new)) is not None:
                if r in places:
                    places[r].append(left)
                else:
                    places[r] = [left]
                    heapq.heappush(heap, r)
                lower |= r <= rank
            if lower:
                places.setdefault(rank, []).extend(spots[k + 1 :])
                heapq.heappush(heap, rank)
                break
    alive = np.array(symbol, np.int64)
    ends = np.cumsum(alive >= 0)[np.array(start[1:]) - 1].tolist()
    ids = alive[alive >= 0].tolist()
    return [ids[s:e] for s, e in zip([0, *ends], ends, strict=False)]


class Encoder:
    """Encodes texts in batches; what it remembers of chunks is bounded."""

    def __init__(self, v: Vocabulary):
        self.v = v
        self.ids: dict[str, str] = {}
        self.texts: dict[str, str] = {}
        self.cut = re.compile("(" + "|".join(map(re.escape, v.special)) + ")") if v.special else None

    def _chunks(self, text: str) -> list[str]:
        text = unicodedata.normalize("NFC", text)
        if "Σ" in text:  # lower() makes it a final sigma at a word's end
            text = text.replace("Σ", "σ")
        text = text.lower()
        return [c for c in _SPLIT.split(text) if c] if _ODD.search(text) else text.split()

    def chunks(self, text: str | None) -> list[str]:
        """Chunks of a text in order; special tokens are chunks of their own, told by a leading blank."""
        if not text:
            return []
        if self.cut is None or "<|" not in text:
            return self._chunks(text)
        out = []
        for part in self.cut.split(text):
            out += [" " + part] if part in self.v.special else self._chunks(part)
        return out

    def learn(self, chunks: set[str]) -> None:
        """Encode chunks not met before. A piece is also a chunk of its own, so pieces are remembered alike."""
        ids, texts, number, said = self.ids, self.texts, self.v.number, self.v.text
        several, pieces = [], set()
        for c in chunks:
            if c not in ids:
                if c[0] == " ":
                    ids[c], texts[c] = number[self.v.special[c[1:]]], c[1:]
                    continue
                found = _PIECE.findall(c)
                if len(found) > 1:
                    several.append((c, found))
                pieces.update(found)
        pieces = [p for p in pieces if p not in ids]
        for p, coded in zip(pieces, encode_pieces(pieces, self.v), strict=True):
            ids[p] = " ".join([number[i] for i in coded])
            texts[p] = " ".join([said[i] for i in coded])
        for c, found in several:
            ids[c] = " ".join([ids[p] for p in found])
            texts[c] = " ".join([texts[p] for p in found])

    def encode(self, texts: list[str | None]) -> list[tuple[str, str]]:
        """(ids joined by a space, decoded text) of each text."""
        if len(self.ids) > REMEMBERED:
            self.ids.clear()
            self.texts.clear()
        each = [self.chunks(t) for t in texts]
        self.learn(set().union(*each))
        ids, said = self.ids.__getitem__, self.texts.__getitem__
        return [(" ".join(map(ids, c)), " ".join(map(said, c))) for c in each]


def decode(ids: list[int], v: Vocabulary) -> str:
    """Text of token ids, special tokens included."""
    return " ".join([v.text[i] for i in ids])


_encoder: list[Encoder] = []  # of the vocabulary used last: a reused worker keeps no others


def _batches(table: pa.RecordBatch, encoder: Encoder):
    """Pieces of a record batch of bounded text, with their encodings."""
    texts, at = table.column(1), 0
    while at < table.num_rows:
        end, n = at, 0
        part: list[str | None] = []
        while end < table.num_rows and (n < BATCH_CHARS or not part):
            part.append(texts[end].as_py())
            n += len(part[-1] or "")
            end += 1
        yield table.slice(at, end - at), encoder.encode(part)
        at = end


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) per input row, and on request ids (array of int) and decoded."""
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary(path))
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        v = shared.value
        if not _encoder or _encoder[0].v is not v:
            _encoder[:] = [Encoder(v)]
        encoder = _encoder[0]
        digest = lambda s: hashlib.sha256(s.encode("utf-8", "surrogatepass")).hexdigest()
        for batch in batches:
            for part, coded in _batches(batch, encoder):
                columns = [part.column(0), pa.array([i.count(" ") + 1 if i else 0 for i, _ in coded], pa.int64()), pa.array([digest(i) for i, _ in coded]), pa.array([digest(t) for _, t in coded])]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    columns += [pa.array([list(map(int, i.split())) for i, _ in coded], pa.list_(pa.int32())), pa.array([t for _, t in coded], pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    more = ", ids array<int>, decoded string" if with_ids else ""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string{more}")


def query(spark, sf_dir: str) -> DataFrame:
    """op9: every row of documents, encoded and decoded."""
    from tokencascade import _tokenizer_assets

    return encode(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("word_bpe_49k.json"))
