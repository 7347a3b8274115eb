"""The cascade as DataFrame operators."""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from ..functions.rules import ACROSS, Rule, all_rules, plain_words, rules
from ..plans import cascade

#: White space of the rules.
SPACE = " \t\n\x0b\f\r\u00a0"
NO_SPACE = dict.fromkeys(map(ord, SPACE))
_BYTES = np.arange(256)
#: Which bytes are white space by themselves, so all of it but the no-break space, and which are digits or letters.
WHITE, DIGIT = np.isin(_BYTES, [ord(c) for c in SPACE if c.isascii()]), np.isin(_BYTES, list(b"0123456789"))
SMALL, LETTER = (_BYTES >= ord("a")) & (_BYTES <= ord("z")), np.isin(_BYTES | 0x20, list(range(ord("a"), ord("z") + 1))) & (_BYTES < 128)
#: The same behind the byte C3, with which the letters of Latin-1 begin; two signs stand among them.
SMALL_C3, LETTER_C3 = (_BYTES >= 0x9F) & (_BYTES <= 0xBF) & (_BYTES != 0xB7), (_BYTES >= 0x80) & (_BYTES <= 0xBF) & (_BYTES != 0x97) & (_BYTES != 0xB7)


def token_arrays(df: DataFrame, text_col: str = "text", out: str = "tokens", rule_list: list[Rule] | None = None, **options) -> DataFrame:
    """``df`` with column ``out``: array of (token, token_class). One projection, no exchange; null text gives an empty array.
    Runs of plain words are set aside once the rules that match across white space are through, so the others pass over them."""
    some = rule_list if rule_list is not None else rules(**options)
    across = max((i + 1 for i, r in enumerate(some) if r.rule_id in ACROSS), default=0)
    first, rest = some[:across], some[across:]
    if plain := plain_words(rest):
        first = [*first, plain]
    df = df.withColumn(out, cascade.open_segments(text_col))
    for bundle in cascade.bundles([*first, *rest]):
        df = df.withColumn(out, cascade.steps(out, bundle))
    return df.withColumn(out, cascade.split_whitespace(out)).withColumn(out, cascade.restore(out))


def exploded(df: DataFrame, keys: tuple[str, ...], arrays: str = "tokens") -> DataFrame:
    """(keys, token_no, token, token_class): outer form, so that the generator adds no filters that repeat the cascade."""
    rows = df.select(*keys, F.posexplode_outer(arrays).alias("token_no", "t")).where("t is not null")
    return rows.select(*keys, "token_no", F.col("t.token").alias("token"), F.col("t.token_class").alias("token_class"))


def tokenize(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), with_class: bool = True, explode: bool = True,
             by_line: bool = False, max_chars: int | None = None, **options) -> DataFrame:
    """Token rows, or one array a text where ``explode`` is off. Options: those of ``rules``.

    ``by_line`` tokenizes lines one by one, in rows that also have line_no (tags then do not span lines); ``max_chars``
    cuts texts, or lines, at white space into parts of at most so many characters where that is possible, each a row with
    part_no, so that one giant text becomes many short ones. Column names of the input other than the keys do not matter.
    """
    out, numbers = df.select(*keys, F.col(text_col).alias("_text")), list(keys)
    if by_line:
        out = out.select(*numbers, F.posexplode_outer(F.split("_text", "\n")).alias("line_no", "_text"))
        numbers.append("line_no")
    if max_chars:
        whole = F.length("_text") <= max_chars
        parts = F.regexp_extract_all("_text", F.lit(rf"(?s)(.{{1,{max_chars}}}(?=[\s\u00a0]|\z)|[^\s\u00a0]++|[\s\u00a0])"), 1)
        out = out.select(*numbers, F.posexplode_outer(F.when(whole, F.array("_text")).otherwise(parts)).alias("part_no", "_text"))
        numbers.append("part_no")
    out = token_arrays(out, "_text", **options).drop("_text")
    if not explode:
        return out
    out = exploded(out, tuple(numbers))
    return out if with_class else out.drop("token_class")


def mark(df: DataFrame, rule_id: str, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keys, match_no, match, token_class): the matches of one rule alone; a groups rule gives its groups."""
    rule = next(r for r in all_rules() if r.rule_id == rule_id)
    out = df.select(*keys, F.col(text_col).alias("_text")).withColumn("_s", cascade.open_segments("_text")).drop("_text")
    out = out.withColumn("_s", cascade.step("_s", rule)).withColumn("_s", F.filter("_s", lambda s: s["token_class"].isNotNull())).withColumn("_s", cascade.restore("_s"))
    return exploded(out, keys, "_s").select(*keys, F.col("token_no").alias("match_no"), F.col("token").alias("match"), "token_class")


def running(sizes: Column, levels: int = 2) -> Column:
    """Running sums of an array of bigint. An aggregate that appends copies its array at each step, so it works on pieces
    of 64; the sums of the pieces are added up in the same way. The work grows with the array, not with its square."""
    longs = "array<bigint>"

    def plain(xs: Column) -> Column:
        return F.aggregate(xs, F.array().cast(longs), lambda a, n: F.concat(a, F.array(F.coalesce(F.get(a, F.size(a) - 1), F.lit(0)) + n)))

    def joined(pieces: Column) -> Column:
        sums = F.transform(pieces, lambda p: F.aggregate(p, F.lit(0).cast("long"), lambda a, n: a + n))
        ends = running(sums, levels - 1)
        add = lambda starts: F.flatten(F.transform(pieces, lambda p, i: F.transform(plain(p), lambda v: v + F.coalesce(F.get(starts, i - 1), F.lit(0)))))
        return cascade.let(ends, add)

    if not levels:
        return plain(sizes)
    cut = lambda xs: F.transform(F.sequence(F.lit(0), F.greatest(F.floor((F.size(xs) - 1) / 64).cast("int"), F.lit(0))), lambda k: F.slice(xs, k * 64 + 1, 64))
    return F.when(sizes.isNotNull(), cascade.let(cascade.let(sizes, cut), joined))


def bare_length(x: Column) -> Column:
    """Characters of a token but white space."""
    return F.length(F.translate(x, SPACE, "")).cast("long")


def with_spacing(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), **options) -> DataFrame:
    """Token rows with space_after (white space or the end follows) and first_token (the text's first). Found by offsets in
    the text without white space against those of its chunks, inside the row."""
    out = token_arrays(df.select(*keys, F.col(text_col).alias("_text")), "_text", **options)
    chunks = F.filter(F.split("_text", r"[\s\u00a0]+"), lambda x: x != "")
    out = out.withColumn("_ends", running(F.transform(chunks, lambda x: F.length(x).cast("long"))))
    out = out.withColumn("_at", running(F.transform("tokens", lambda t: bare_length(t["token"]))))
    # ends of chunks and of tokens in one order: a token's end that a chunk's end stands before has white space behind it
    ends = F.concat(F.transform("_ends", lambda x: F.struct(x.alias("at"), F.lit(-1).alias("no"))), F.transform("_at", lambda x, i: F.struct(x.alias("at"), i.alias("no"))))
    out = out.withColumn("_all", F.array_sort(ends))
    after = lambda x, i: F.coalesce((F.get(F.col("_all"), i - 1)["at"] == x["at"]) & (F.get(F.col("_all"), i - 1)["no"] == -1), F.lit(False))
    out = out.withColumn("_after", F.transform("_all", lambda x, i: F.struct(x["no"].alias("no"), after(x, i).alias("space"))))
    out = out.withColumn("_after", F.filter("_after", lambda x: x["no"] >= 0))
    rows = out.select(*keys, F.posexplode_outer(F.arrays_zip("tokens", "_after")).alias("token_no", "t")).where("t.tokens is not null")
    return rows.select(*keys, "token_no", F.col("t.tokens.token").alias("token"), F.col("t.tokens.token_class").alias("token_class"),
                       F.col("t._after.space").alias("space_after"), (F.col("token_no") == 0).alias("first_token"))


def detokenize(tokens: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keys, text) from rows of with_spacing: white space comes back as single blanks."""
    piece = F.concat("token", F.when(F.col("space_after"), F.lit(" ")).otherwise(F.lit("")))
    grouped = tokens.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("token_no", piece.alias("p")))).alias("_p"))
    return grouped.select(*keys, F.trim(F.array_join(F.transform("_p", lambda x: x["p"]), "")).alias("text"))


def conserved(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), **options) -> DataFrame:
    """(keys, conserved): the tokens hold every character of the text but its white space."""
    out = token_arrays(df.select(*keys, F.col(text_col).alias("_text")), "_text", **options)
    bare = lambda c: F.regexp_replace(c, r"[\s\u00a0]+", "")
    return out.select(*keys, (bare(F.coalesce("_text", F.lit(""))) == bare(F.array_join(F.transform("tokens", lambda t: t["token"]), ""))).alias("conserved"))


@lru_cache(1000)
def _python(pattern: str) -> re.Pattern:
    import regex

    # in Java \s and \d are ASCII, and $ stands before any line end; rules use \s in classes only, the others outside of them
    pattern = re.sub(r"(?<!\\)\$", lambda _: r"(?=(?:\r\n|[\n\r\x85\u2028\u2029])?\Z)", pattern.replace(r"\d", "[0-9]"))
    return regex.compile(pattern.replace(r"\s", r" \t\n\x0b\f\r").replace(r"\z", r"\Z"))


@lru_cache(100)
def _filled(replacement: str):
    """A replacement with $1 and so on as a function, since the regular expressions parse a text of it for each match."""
    parts = re.split(r"\$(\d)", replacement)
    return lambda m: "".join(m[int(x)] if i % 2 else x for i, x in enumerate(parts))


def _refined(segments: list[tuple[str, str | None]], rule_list: list[Rule]) -> list[tuple[str, str | None]]:
    """The segments after some rules."""
    for rule in rule_list:
        pattern = _python(rule.pattern)
        out: list[tuple[str, str | None]] = []
        for piece, token_class in segments:
            if token_class is not None or (rule.guard and rule.guard not in piece):
                out.append((piece, token_class))
                continue
            at = 0
            for m in pattern.finditer(piece):
                if rule.effect == "lexicon" and (m[0].lower() if rule.fold_case else m[0]) not in rule.listed:
                    continue
                out.append((piece[at : m.start()], None))
                if rule.effect == "groups":
                    out += zip(m.groups(), rule.classes, strict=True)
                elif rule.effect == "cut":
                    pieces = _python(rule.cut[0]).sub(_filled(rule.cut[1]), m[0])
                    out += [(x, rule.token_class) for x in pieces.split(" ")]
                else:
                    out.append((m[0], rule.token_class))
                at = m.end()
            out.append((piece[at:], None))
        segments = [s for s in out if s[0]]
    return segments


def _words(segments: list[tuple[str, str | None]]) -> list[tuple[str, str]]:
    return [t for piece, c in segments for t in ([(piece, c)] if c else [(w, "word") for w in re.split(f"[{SPACE}]+", piece) if w])]


def python_tokens(text: str | None, rule_list: list[Rule]) -> list[tuple[str, str]]:
    """The same cascade over one text in Python: the second executor and the differential check of the first. It tests no hints."""
    return _words(_refined([(text.rstrip(SPACE), None)] if text else [], rule_list))


def bare_lengths(tokens: Iterable[str]) -> list[int]:
    """Characters but white space of each token."""
    return [len(t.translate(NO_SPACE)) for t in tokens]


class Dictionary:
    """The cascade by distinct chunks, each tokenized once while it is kept. Rules that match across white space run on the texts
    first; a number with a full stop keeps the next chunk with it, since whether it is an ordinal depends on that, and so does a
    line end that is no white space, for Java's $ stands before the last one; all other rules look no further than a chunk."""

    KEPT, LONGEST = 400_000, 60  # chunks kept at most, and characters of a kept one: longer ones hardly come again

    def __init__(self, rule_list: Iterable[Rule], lengths: bool = False):
        self.kept = (lambda tokens: bare_lengths(t for t, _ in tokens)) if lengths else list
        self.across = [r for r in rule_list if r.rule_id in ACROSS]
        rest = [r for r in rule_list if r.rule_id not in ACROSS]
        plain = plain_words(rest)
        self.plain = _python(plain.pattern) if plain else None
        self.bundles = [(_python(b[0].needs) if b[0].needs else None, [(_python(r.hint) if r.hint else None, r) for r in b]) for b in cascade.bundles(rest)]
        self.known: dict[str, list] = {}
        self.space, self.ordinal, self.cut = re.compile(f"[{SPACE}]+"), re.compile(rf"(?:[0-9]\.|[\x85\u2028\u2029])[{SPACE}]"), re.compile(rf"(?<![0-9]\.)(?<![\x85\u2028\u2029{SPACE}])[{SPACE}]+|^[{SPACE}]+")

    def chunk(self, text: str) -> list[tuple[str, str]]:
        """The tokens of one chunk. Where all of it holds nothing that a rule needs, no piece of it does."""
        if self.plain and self.plain.fullmatch(text):
            return _words([(text, None)]) if self.space.search(text) else [(text, "word")]
        segments: list[tuple[str, str | None]] = [(text, None)]
        for needs, bundle in self.bundles:
            if needs is None or needs.search(text):
                for hint, rule in bundle:
                    if (hint is None or hint.search(text)) and (not rule.guard or rule.guard in text):
                        segments = _refined(segments, [rule])
        return _words(segments)

    def chunks(self, text: str | None) -> list[list]:
        """The tokens of each chunk, or their lengths but for white space, and each match across white space as a chunk of its own."""
        known, out = self.known, []
        if not text:
            return out
        for piece, token_class in _refined([(text.rstrip(SPACE), None)], [r for r in self.across if (not r.guard or r.guard in text) and (not r.needs or _python(r.needs).search(text))]):
            if token_class:
                out.append(self.kept([(piece, token_class)]))
                continue
            for chunk in (self.cut if self.ordinal.search(piece) else self.space).split(piece):
                tokens = known.get(chunk)
                if tokens is None:
                    tokens = self.kept(self.chunk(chunk)) if chunk.strip(SPACE) else []
                    if len(chunk) <= self.LONGEST:
                        if len(known) >= self.KEPT:
                            known.clear()
                        known[chunk] = tokens
                out.append(tokens)
        return [x for x in out if x]


def spans(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Where the texts of an array begin and end in its bytes, and these; a null is empty."""
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    if not len(texts):
        return np.zeros(1, "int64"), np.zeros(0, "uint8")
    _, ends, data = texts.buffers()
    ends = np.frombuffer(ends, "int64")[texts.offset : texts.offset + len(texts) + 1]
    return ends - ends[0], np.frombuffer(data or b"", "uint8")[ends[0] : ends[-1]]


def chunk_spans(ends: np.ndarray, data: np.ndarray, whole: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the chunks of all texts begin and stop in their bytes. Texts are cut at white space, but not where the Dictionary keeps the
    next chunk with one, not behind a no-break space, which is white space to some tokenizers only, and not at all where ``whole`` is set."""
    at = np.flatnonzero(WHITE[data])
    row = np.searchsorted(ends, at, "right") - 1
    first = np.ones(len(at), bool)
    first[1:] = (at[1:] != at[:-1] + 1) | (row[1:] != row[:-1])
    runs, row = at[first], row[first]
    a, b, c = (np.where(runs - k >= ends[row], data[np.maximum(runs - k, 0)], 0) for k in (3, 2, 1))
    held = whole[row] | ((c == ord(".")) & DIGIT[b]) | ((b == 0xC2) & ((c == 0x85) | (c == 0xA0))) | ((a == 0xE2) & (b == 0x80) & ((c == 0xA8) | (c == 0xA9)))
    cuts = at[~held[np.cumsum(first) - 1]]
    starts, stops = (np.sort(np.concatenate(x), kind="stable") for x in ((ends[:-1], cuts + 1), (ends[1:], cuts)))
    some = stops > starts
    return starts[some], stops[some]


def distinct_chunks(texts: pa.Array, whole: np.ndarray, listed: int | None = None) -> tuple[list[str], int, np.ndarray, np.ndarray]:
    """The distinct chunks of all texts, the number of each chunk of each text among them, and how many chunks each text has. Done on
    the bytes of all texts at once.

    A chunk of small letters of Latin-1, the first of any case, and of more than ``listed`` characters is not sought among the others if it
    is not very long: its number is that of its characters behind theirs. The second result is one more than the most of these."""
    ends, data = spans(texts)
    starts, stops = chunk_spans(ends, data, whole)
    many = np.diff(np.searchsorted(starts, ends))
    if not len(starts):
        return [], 0, np.zeros(0, "int64"), many

    which, plain, top = np.zeros(len(starts), "int64"), np.zeros(len(starts), bool), 0
    if listed is not None:
        edges = np.stack([starts, stops], 1).ravel()
        count = lambda bits: np.add.reduceat(np.append(bits, False), edges, dtype="int64")[::2]
        size = count((data & 0xC0) != 0x80)
        other = ~(SMALL[data] | (data == 0xC3) | (SMALL_C3[data] & (np.roll(data, 1) == 0xC3)))
        lead, then = data[starts], np.minimum(starts + 1, len(data) - 1)
        capital = other[starts] | ((lead == 0xC3) & other[then])
        letter = LETTER[lead] | ((lead == 0xC3) & LETTER_C3[data[then]])
        plain = letter & (count(other) == capital) & (size > listed) & (size <= Dictionary.LONGEST)
        top = int(size[plain].max(initial=-1)) + 1
        which[plain] = size[plain]
    starts, stops, chunks = starts[~plain], stops[~plain], []
    if len(starts):
        edges, n = np.stack([starts, stops], 1).ravel(), 2 * len(starts) - 1  # every other string is what lies between two chunks
        strings = pa.Array.from_buffers(pa.large_string(), n, [None, pa.py_buffer(edges), pa.py_buffer(data)])
        coded = strings.take(pa.array(np.arange(0, n, 2))).dictionary_encode()
        chunks = coded.dictionary.to_pylist()
        which[~plain] = coded.indices.to_numpy()
    which[plain] += len(chunks)
    return chunks, top, which, many


TOKENS = ArrayType(StructType([StructField("token", StringType()), StructField("token_class", StringType())]))


def _in_python(df: DataFrame, kind: ArrayType, make, at_once: int) -> DataFrame:
    """``df`` with ``tokens`` in place of its last column, a text: the function that ``make()`` gives makes a list of tuples of it. Texts of ``at_once``
    characters together, or one longer text, are held as tokens at a time, and go back as Arrow arrays before the next ones,
    however many rows Spark sends in a batch."""
    names = kind.elementType.names
    types = [pa.string() if f.dataType == StringType() else pa.int32() for f in kind.elementType.fields]

    def tokens(part: pa.RecordBatch, texts: list[str | None], each) -> pa.RecordBatch:
        rows = [each(t) for t in texts]
        ends = [0]
        for x in rows:
            ends.append(ends[-1] + len(x))
        fields = [pa.array([t[i] for x in rows for t in x], y) for i, y in enumerate(types)]
        array = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.StructArray.from_arrays(fields, names))
        return pa.RecordBatch.from_arrays([*part.columns[:-1], array], [*part.schema.names[:-1], "tokens"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = make()
        for batch in batches:
            texts, size, start = [], 0, 0
            for i, text in enumerate(batch.columns[-1]):
                texts.append(text.as_py())
                size += len(texts[-1] or "")
                if size >= at_once or i + 1 == batch.num_rows:
                    yield tokens(batch.slice(start, len(texts)), texts, each)
                    texts, size, start = [], 0, i + 1

    return df.mapInArrow(run, StructType([*df.schema.fields[:-1], StructField("tokens", kind)]))


def tokenize_pandas(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), explode: bool = True, at_once: int = 1_000_000, **options) -> DataFrame:
    """As tokenize, by the Python executor, that holds few tokens at a time."""
    some = rules(**options)
    arrays = _in_python(df.select(*keys, F.col(text_col).alias("_text")), TOKENS, lambda: lambda t: python_tokens(t, some), at_once)
    return exploded(arrays, keys) if explode else arrays


@lru_cache(8)
def dictionary(some: tuple[Rule, ...], lengths: bool = False) -> Dictionary:
    """The dictionary of a worker, which outlives a task."""
    return Dictionary(some, lengths)


def tokenize_dictionary(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), explode: bool = True, at_once: int = 1_000_000, **options) -> DataFrame:
    """As tokenize, in the columns (keys, chunk_no, in_chunk, token, token_class), or (keys, tokens) where ``explode`` is off, but
    each distinct chunk is tokenized once by each Python worker, as long as its dictionary keeps it. No exchange."""
    some, picked = tuple(rules(**options)), df.select(*keys, F.col(text_col).alias("_text"))

    def flat():
        chunks = dictionary(some).chunks
        return lambda t: list(chain.from_iterable(chunks(t)))

    def numbered():
        chunks = dictionary(some).chunks
        return lambda t: [(i, j, *x) for i, c in enumerate(chunks(t)) for j, x in enumerate(c)]

    if not explode:
        return _in_python(picked, TOKENS, flat, at_once)
    kind = ArrayType(StructType([StructField("chunk_no", IntegerType()), StructField("in_chunk", IntegerType()), *TOKENS.elementType.fields]))
    arrays = _in_python(picked, kind, numbered, at_once)
    return arrays.select(*keys, F.explode_outer("tokens").alias("t")).where("t is not null").select(*keys, "t.*")


def register_sql(spark) -> None:
    """SQL function tokenize_text(text) and table function tokens(text), revised profile."""
    from pyspark.sql.functions import udtf

    some = rules()

    @F.pandas_udf("array<struct<token:string,token_class:string>>")
    def tokenize_text(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: [{"token": a, "token_class": b} for a, b in python_tokens(t, some)])

    @udtf(returnType="token_no: int, token: string, token_class: string")
    class Tokens:
        def eval(self, text: str):
            for i, (a, b) in enumerate(python_tokens(text, some)):
                yield i, a, b

    spark.udf.register("tokenize_text", tokenize_text)
    spark.udtf.register("tokens", Tokens)
