"""Text of web pages for tokenizing: tags off, the commonest character references decoded."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rules import all_rules

#: Character references that are decoded, the ampersand last. Fixed values.
REFERENCES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&"))


def page_text(df: DataFrame, html_col: str = "html", out: str = "text") -> DataFrame:
    """``df`` with ``out``: the page with each tag of rule R1 as one blank; null stays null."""
    tag = next(r.pattern for r in all_rules() if r.rule_id == "R1")
    text = F.regexp_replace(html_col, tag, " ")
    for reference, char in REFERENCES:
        text = F.replace(text, F.lit(reference), F.lit(char))
    return df.withColumn(out, text)
