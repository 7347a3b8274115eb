"""Two plain tokenizers to compare with."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Characters that the baseline sets off, as a character class. Fixed values; the reading with a backslash is optional.
SET_OFF = r"""([.!?,:;+*()"' -])"""
SET_OFF_BACKSLASH = r"""([.!?,:;+*()\\"' -])"""


def _pattern(backslash: bool) -> str:
    """The class without its blank, at which the line is split anyhow."""
    return (SET_OFF_BACKSLASH if backslash else SET_OFF).replace("' -", "'-")


def baseline_arrays(df: DataFrame, text_col: str = "text", out: str = "tokens", backslash: bool = False) -> DataFrame:
    """``df`` with ``out``: tokens of all lines in order; a line that is one tag is passed over as a whole."""
    line = lambda x: F.when(x.rlike(r"^<[^>]+>$"), F.array(x)).otherwise(F.split(F.regexp_replace(x, _pattern(backslash), " $1 "), r"\s+"))
    return df.withColumn(out, F.filter(F.flatten(F.transform(F.split(text_col, "\n"), line)), lambda x: x != ""))


#: A line that is one tag, which Java lets a line end stand behind.
_TAG = re.compile(r"<[^>]+>(?:\r\n|[\r\x85\u2028\u2029])?\Z")
_SET_OFF, _BLANKS = re.compile(_pattern(False)), re.compile(r"[ \t\n\x0b\f\r]+")


def python_tokens(text: str | None) -> list[str]:
    """The tokens of baseline_arrays for one text in Python. Those of a text are those of its chunks where it holds no ``<``."""
    lines = (text or "").split("\n")
    return [t for x in lines for t in ([x] if _TAG.match(x) else _BLANKS.split(_SET_OFF.sub(r" \1 ", x))) if t]


def baseline_tokenize(df: DataFrame, text_col: str = "text", keys: tuple[str, ...] = ("doc_id",), backslash: bool = False) -> DataFrame:
    """(keys, line_no, token_no, token), both numbers from 0, lines with no token left out."""
    pattern = _pattern(backslash)
    lines = df.select(*keys, F.posexplode_outer(F.split(text_col, "\n")).alias("line_no", "line")).where("line is not null")
    tokens = F.when(F.col("line").rlike(r"^<[^>]+>$"), F.array("line")).otherwise(F.split(F.regexp_replace("line", pattern, " $1 "), r"\s+"))
    rows = lines.select(*keys, "line_no", F.posexplode_outer(F.filter(tokens, lambda x: x != "")).alias("token_no", "token"))
    return rows.where("token is not null")


def whitespace_arrays(df: DataFrame, text_col: str = "text", out: str = "tokens") -> DataFrame:
    """``df`` with ``out``: runs of anything but white space."""
    return df.withColumn(out, F.filter(F.split(text_col, r"[\s\u00a0]+"), lambda x: x != ""))
