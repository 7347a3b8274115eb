"""Secrets in whole texts: three fixed patterns, and sliding-window entropy over long runs.

Patterns: an assignment to a name such as password or api_key with a value of 8 or more characters; an access key id of
16 or more; a run of 32 or more hexadecimal digits. To these spans the entropy scan adds its own. Its candidates are
maximal runs of 20 or more of ``A-Za-z0-9+/_=-``. A window of WINDOW characters slides over a candidate. Kept for it are
the counts of its characters, the sum of n log n over them, and how many of its characters are digits, small letters,
capitals, other signs, and within the hexadecimal alphabet in either case; all are updated by the one character that
leaves and the one that enters, so a window costs the same however wide it is. The class of a window follows from these
counts, and it counts if its entropy reaches the floor of its class: hexadecimal (digits and letters a-f of one case or
both), small letters with digits, capitals with digits, or letters of both cases with digits. Windows that count and
touch form a span, of kind entropy.

Suppressed are candidates that the allow list knows as a whole (names made of words, UUIDs, digits only, one character
repeated, lock-file checksums), spans that hold a placeholder word, and spans inside one of a fixed pattern.

Only texts that hold a keyword, the access prefix or a long run are looked at by regular expressions at all. Each text
is scanned by itself, in batches; nothing is shuffled.

Defined results: null and empty texts have no spans; repeated rows are scanned one by one; texts of any length are
scanned whole; an empty table gives an empty result; only the id and the text column are looked at.
"""

from __future__ import annotations

import hashlib
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("assign", "access", "hex", "entropy")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
WORDS = (b"password", b"passwd", b"secret", b"token", b"api_key", b"apikey")
WINDOW, SHORTEST = 20, 20
#: Bits a character that a window must reach, by class. Words of invented or real prose stay below the last three, since
#: they hold no digits; the floors lie under what 20 random characters of the class give nearly always.
FLOORS = {"hex": 3.0, "lower": 3.4, "upper": 3.4, "mixed": 3.6}
#: Digits that a window of small letters, or of capitals, must hold beside them: names with a number at the end have fewer.
SOME_DIGITS = 2
PLACEHOLDERS = ("example", "placeholder", "changeme", "your_", "xxxx")
_SEPARATORS = re.compile("[_/=+-]+")
_NAME = re.compile("[A-Za-z]?[a-z]*")
_NAME_END = re.compile("[A-Za-z]?[a-z]*[0-9]{0,4}")
_WHOLE = tuple(re.compile(p) for p in ("[0-9]+", "[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}", "sha(?:1|256|384|512)-[A-Za-z0-9+/=]+"))
_RUN = np.zeros(256, bool)
_RUN[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-")] = True
_NLOGN = [0.0] + [n * math.log2(n) for n in range(1, WINDOW + 1)]


def window_entropies(text: str, width: int = WINDOW) -> list[float]:
    """Shannon entropy, in bits a character, of each window of ``width`` characters, by incremental counts."""
    counts: dict[str, int] = {}
    nlogn = _NLOGN if width == WINDOW else [0.0] + [n * math.log2(n) for n in range(1, width + 1)]
    total, out = 0.0, []
    for i, c in enumerate(text):
        if i >= width:
            gone = text[i - width]
            n = counts[gone]
            counts[gone] = n - 1
            total += nlogn[n - 1] - nlogn[n]
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += nlogn[n + 1] - nlogn[n]
        if i >= width - 1:
            out.append(math.log2(width) - total / width)
    return out


def allowed(run: str) -> bool:
    """Whether a candidate is no secret as a whole. Names are cut at separators and tested word by word: one look at each
    character, whatever stands between the words."""
    if run[0] * len(run) == run or any(p.fullmatch(run) for p in _WHOLE):
        return True
    *names, last = _SEPARATORS.split(run)
    if all(map(_NAME.fullmatch, names)) and _NAME_END.fullmatch(last):
        return True
    return all(not w or (w.isalpha() and w.isupper()) for w in (*names, last))


_DIGIT, _LOWER, _UPPER, _SIGN, _HEX = 1, 2, 4, 8, 16
_BITS = {c: (_DIGIT if c.isdigit() else _LOWER if c.islower() else _UPPER if c.isupper() else _SIGN) | (_HEX if c in "0123456789abcdefABCDEF" else 0)
         for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"}


def window_class(digits: int, lower: int, upper: int, hexadecimal: int, width: int) -> str | None:
    """The class of a window by what it holds, None if no secret looks so."""
    if not digits or digits == width:
        return None
    if hexadecimal == width:
        return "hex"
    if lower and upper:
        return "mixed"
    if digits < SOME_DIGITS:
        return None
    return "lower" if lower else "upper" if upper else None


def entropy_spans(run: str) -> list[tuple[int, int]]:
    """Spans of a candidate run whose windows count, merged where they touch; none if the allow list has the run."""
    if len(run) < SHORTEST or allowed(run):
        return []
    bits = [_BITS[c] for c in run]
    held = {_DIGIT: 0, _LOWER: 0, _UPPER: 0, _HEX: 0}
    out: list[tuple[int, int]] = []
    entropies = window_entropies(run)
    for i, new in enumerate(bits):
        for k in held:
            if new & k:
                held[k] += 1
        if i >= WINDOW:
            gone = bits[i - WINDOW]
            for k in held:
                if gone & k:
                    held[k] -= 1
        at = i - WINDOW + 1
        if at < 0:
            continue
        kind = window_class(held[_DIGIT], held[_LOWER], held[_UPPER], held[_HEX], WINDOW)
        if kind and entropies[at] >= FLOORS[kind] - 1e-9:
            if out and at <= out[-1][1]:
                out[-1] = (out[-1][0], at + WINDOW)
            else:
                out.append((at, at + WINDOW))
    return [x for x in out if not any(w in run[x[0] : x[1]].lower() for w in PLACEHOLDERS)]


def spans(text: str | None) -> list[tuple[int, int, int]]:
    """(start, kind number, end) in code points, sorted: the fixed patterns' spans and those that entropy adds."""
    text = text or ""
    if len(text) < 8:
        return [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    raw = text.encode("utf-8", "surrogatepass")
    low, found = raw.lower(), []
    if any(w in low for w in WORDS):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    if b"AKIA" in raw:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    stops = np.flatnonzero(~_RUN[np.frombuffer(raw, np.uint8)])
    stops = np.r_[-1, stops, len(raw)]
    long = np.flatnonzero(np.diff(stops) > SHORTEST)
    added = []
    for at, end in zip(stops[long].tolist(), stops[long + 1].tolist(), strict=True):
        start = at + 1 if len(raw) == len(text) else len(raw[: at + 1].decode("utf-8", "surrogatepass"))
        run = raw[at + 1 : end].decode("ascii")
        found += [(start + m.start(), 2, start + m.end()) for m in HEX.finditer(run) if m.end() - m.start() >= 32]
        added += [(start + a, 3, start + b) for a, b in entropy_spans(run)]
    found += [x for x in added if not any(s <= x[0] and x[2] <= e for s, _, e in found)]
    return sorted(found)


def redacted(text: str, found: list[tuple[int, int, int]]) -> str:
    """The text with every span, overlapping ones as one, replaced by a mark."""
    out, at = [], 0
    for s, _, e in found:
        if s >= at:
            out += [text[at:s], "[secret]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def _rows(batches):
    for batch in batches:
        each = [spans(t.as_py()) for t in batch.column(1)]
        said = lambda x: ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in x)
        base = [[x for x in found if x[1] < 3] for found in each]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *[pa.array([sum(x[1] == k for x in found) for found in each], pa.int64()) for k in range(3)],
             pa.array([hashlib.sha256(said(x).encode()).hexdigest() for x in base], pa.string()), pa.array([said(x) for x in each], pa.string())],
            names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
        )


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) per input row."""
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(
        _rows, f"doc_id {kind}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"
    )


def redact(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the secrets in its text column replaced by a mark; all other columns, and null texts, as they are."""
    place = docs.columns.index(text_col)

    def run(batches):
        for batch in batches:
            texts = [t if t is None or not (found := spans(t)) else redacted(t, found) for t in batch.column(place).to_pylist()]
            yield batch.set_column(place, batch.schema.field(place), pa.array(texts, batch.schema.field(place).type))

    return docs.mapInArrow(run, docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    """op3: every row of documents with its secrets."""
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
