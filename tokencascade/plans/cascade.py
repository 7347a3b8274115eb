"""Column steps of the cascade: an array of segments, open (class null) or closed, that each rule refines.

A rule marks its matches in an open segment with a private-use character and splits there; closed segments are passed
by. Each step names the running column once, so the whole cascade collapses into one projection without an exchange.
Where a text has one of the two marking characters, or the escape, it stands as the escape and a letter-like sign of its
own until the end, so that every character comes back as it was.
"""

from __future__ import annotations

from itertools import groupby

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.rules import PLAIN, Rule

MARK, INNER, ESCAPE = "\ue000", "\ue001", "\ue002"
#: What stands for a special character; the escape is put in first and taken out last.
STANDS = ((ESCAPE, ESCAPE + "\ue005"), (MARK, ESCAPE + "\ue003"), (INNER, ESCAPE + "\ue004"))
SEGMENTS = "array<struct<piece:string,token_class:string>>"


def let(x: Column, use) -> Column:
    """``use(x)`` with x evaluated once, however often it is named there."""
    return F.get(F.transform(F.array(x), use), 0)


def _open(x: Column) -> Column:
    return F.struct(x.alias("piece"), F.lit(None).cast("string").alias("token_class"))


def _closed(x: Column, token_class) -> Column:
    return F.struct(x.alias("piece"), (F.lit(token_class) if isinstance(token_class, str) else token_class).alias("token_class"))


def open_segments(text: str) -> Column:
    """The text, without white space at its end, as one open segment; null gives none."""
    safe = F.col(text)
    for char, stand in STANDS:
        safe = F.replace(safe, F.lit(char), F.lit(stand))
    safe = F.regexp_replace(F.when(F.col(text).rlike(f"[{MARK}-{ESCAPE}]"), safe).otherwise(F.col(text)), r"(?<![\s\u00a0])[\s\u00a0]++\z", "")
    return F.when(F.col(text).isNull(), F.array().cast(SEGMENTS)).otherwise(F.array(_open(safe)))


def _split(piece: Column, rule: Rule) -> Column:
    if rule.effect == "groups":
        k = rule.groups
        marked = F.regexp_replace(piece, rule.pattern, MARK + MARK.join(f"${i + 1}" for i in range(k)) + MARK)
        classes = F.array(F.lit(None).cast("string"), *map(F.lit, rule.classes))
        return F.transform(F.split(marked, MARK, -1), lambda x, i: _closed(x, F.get(classes, i % (k + 1))))
    marked = F.regexp_replace(piece, f"({rule.pattern})", f"{MARK}$1{MARK}")
    parts = F.split(marked, MARK, -1)
    if rule.effect == "cut":
        pattern, replacement = rule.cut
        cut = lambda x: F.transform(F.split(F.regexp_replace(x, pattern, replacement.replace(" ", INNER)), INNER, -1), lambda y: _closed(y, rule.token_class))
        return F.flatten(F.transform(parts, lambda x, i: F.when(i % 2 == 1, cut(x)).otherwise(F.array(_open(x)))))
    return F.transform(parts, lambda x, i: _closed(x, F.when(i % 2 == 1, F.lit(rule.token_class))))


def _quoted(s: str) -> str:
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _lexicon_step(segments: str | Column, rule: Rule) -> Column:
    """The step of a rule that keeps those matches that a list has. One SQL text: a list of thousands is parsed in a second,
    and Catalyst makes a hash set of it, so a look-up costs the same whatever the list's size."""
    entries = ", ".join(map(_quoted, sorted({e.lower() if rule.fold_case else e for e in rule.entries}))) or "null"
    marked = f"split(regexp_replace(s.piece, {_quoted(f'({rule.pattern})')}, {_quoted(f'{MARK}$1{MARK}')}), {_quoted(MARK)}, -1)"
    known = f"{'lower(x)' if rule.fold_case else 'x'} IN ({entries})"
    joined = f"array_join(transform({marked}, (x, i) -> CASE WHEN i % 2 = 1 AND {known} THEN concat({_quoted(MARK)}, x, {_quoted(MARK)}) ELSE x END), '')"
    closed = f"named_struct('piece', y, 'token_class', CASE WHEN j % 2 = 1 THEN {_quoted(rule.token_class)} END)"
    guard = f" AND contains(s.piece, {_quoted(rule.guard)})" if rule.guard else ""
    guard += f" AND s.piece RLIKE {_quoted(rule.hint)}" if rule.hint else ""
    each = f"CASE WHEN s.token_class IS NULL{guard} THEN transform(split({joined}, {_quoted(MARK)}, -1), (y, j) -> {closed}) ELSE array(s) END"
    segments = F.col(segments) if isinstance(segments, str) else segments
    return F.filter(F.flatten(F.call_function("transform", segments, F.expr(f"s -> {each}"))), lambda s: s["piece"] != "")


def step(segments: str | Column, rule: Rule) -> Column:
    """The segments after one rule."""
    if rule.effect == "lexicon":
        return _lexicon_step(segments, rule)

    def each(s: Column) -> Column:
        hit = s["token_class"].isNull()
        if rule.guard:
            hit = hit & s["piece"].contains(rule.guard)
        if rule.hint:
            hit = hit & s["piece"].rlike(rule.hint)
        return F.when(hit, _split(s["piece"], rule)).otherwise(F.array(s))

    return F.filter(F.flatten(F.transform(segments, each)), lambda s: s["piece"] != "")


def bundles(some: list[Rule]) -> list[list[Rule]]:
    """Rules in a row that need the same, together."""
    return [b for needs, row in groupby(some, lambda r: r.needs) for b in ([list(row)] if needs else [[r] for r in row])]


def steps(segments: str, bundle: list[Rule]) -> Column:
    """The segments after the rules of a bundle. A segment without what they need is passed by once for all of them, so that
    the work goes with what there is to match and not with rules times segments."""
    if bundle[0].needs is None:
        return step(segments, bundle[0])

    def each(s: Column) -> Column:
        out = F.array(s)
        for rule in bundle:
            out = step(out, rule)
        return F.when(s["token_class"].isNull() & s["piece"].rlike(bundle[0].needs), out).otherwise(F.array(s))

    return F.flatten(F.transform(segments, each))


def split_whitespace(segments: str) -> Column:
    """Open segments and runs of plain words cut at white space, the pieces being words; the last step."""
    # a split at a regular expression compiles it anew for each string, one at a blank does not
    parts = lambda x: F.when(x.rlike(r"[\t\n\x0b\f\r\u00a0]"), F.split(x, r"[\s\u00a0]+")).otherwise(F.split(x, " "))
    words = lambda s: F.transform(F.filter(parts(s["piece"]), lambda x: x != ""), lambda x: _closed(x, "word"))
    return F.flatten(F.transform(segments, lambda s: F.when(F.coalesce(s["token_class"], F.lit(PLAIN)) == PLAIN, words(s)).otherwise(F.array(s))))


def restore(segments: str) -> Column:
    """Tokens as (token, token_class), with escaped characters back in place."""
    def back(x: Column) -> Column:
        out = x
        for char, stand in reversed(STANDS):
            out = F.replace(out, F.lit(stand), F.lit(char))
        return F.when(x.contains(ESCAPE), out).otherwise(x)

    return F.transform(segments, lambda s: F.struct(back(s["piece"]).alias("token"), s["token_class"].alias("token_class")))
