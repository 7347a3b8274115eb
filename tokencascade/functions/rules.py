"""The ordered rule table: what each rule matches, and what it does to an open segment.

Effects: ``protect`` gives the match its class and closes it to later rules; ``groups`` cuts the match into its groups,
each with a class (a null class leaves the group open); ``lexicon`` protects those matches that a word list has; ``cut`` cuts a
match further, by a second pattern. Patterns are Java regular expressions; a rule's guard is a cheap test that a segment must pass.

Every repeated group is possessive and every match begins where a run of its characters begins, so that no text, however
long, is read more than a few times or costs the matcher a stack frame a repetition. Where a plain pattern would try
shorter repetitions (the last label of a host that is a known ending, the last path step that is a file), the pattern
repeats units that end in such a place, each behind a look-ahead for the next unit.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Mapping
from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

from .lexicons import LEXICONS

W = r"\p{L}\p{N}"
S = r"\s\u00a0"  # white space, of which the no-break space is no part in Java
TAIL = rf"[{W}/#=&_~+-]"
REST = rf"[^{S}<>\"]*{TAIL}"
#: Class of a run of plain words, until it is cut into words.
PLAIN = "plain words"
#: Rules whose matches may hold white space; they come first in the cascade.
ACROSS = ("R1", "R2", "R2b")
#: What each rule needs, by the rules of a row.
NEEDS = {rule_id: needs for needs, row in (
    (r"[\[({](?i:at)[\])}]", "R2b"), (r"[.:]", "R3 R3w R4 R5b R5"), (r"[:=8;]", "R6g R6w"), (r"[@#*&+]", "R7 R8 R9 R10 R11"), (r"\p{Ll}\p{Lu}", "R12e R12i R12n R12"), (r"\.", "R14 R13 R15"),
    (r"\p{N}", "R18a R18b R18c R19 R20 R21 R22 R23"), (rf"[^{W}\s\u00a0]", "R24 R25 R27 R27s R26 R28 R30 R29")) for rule_id in row.split()}
#: What a segment must hold for one rule to match, where that is tested sooner than the rule itself. Neither these nor the needs look
#: round what they hold, so what a text lacks its pieces lack too.
HINTS = {"R6g": r"[:=8]", "R10": r"[&+]", "R11": r"[&+]", "R12e": "emojiQ", "R18a": r"\d[./]\d", "R18b": r"\d-\d", "R18c": r"\d\.\d", "R19": r"\d:\d",
         "R20": r"\d\.", "R21": r"\d/\d|[¼½¾⅓⅔]", "R24": r"[?!]", "R25": r"[<>←→↑↓⇒⇐]", "R27": r"[`'\"„“”‚‘«»‹›]", "R26": r"[()\[\]{}]", "R28": r"\.\.|…", "R30": r"[–—]", "R29": r"[.,;:]"}
LISTS = {"R4": "top_level_domains", "R5": "file_extensions", "R5b": "file_extensions", "R6": "emoticons", "R6b": "emoticons_added", "R10": "plus_ampersand",
         "R12n": "internal_capitals", "R13": "abbreviations", "R14": "multi_dot", "R17": "netspeak", "R22": "units"}
ORDINALS = {"nonfinal": rf"(?=[{S}]+(?:\p{{L}}|$))", "always": rf"(?=[{S}]|$)"}


@dataclass(frozen=True)
class Rule:
    rule_id: str
    pattern: str
    token_class: str
    effect: str = "protect"
    guard: str | None = None
    classes: tuple[str | None, ...] = ()
    entries: tuple[str, ...] = ()
    fold_case: bool = False
    only: str | None = None  # profile that alone has the rule
    cut: tuple[str, str] | None = None  # where a match is cut further: pattern, and its replacement with a blank at the cut
    plain: str | None = None  # what it may match at the beginning of a plain word, '' for nothing; None where that is not known
    longest: int | None = None  # characters of the longest plain word that ``plain`` matches, if it matches whole words only
    needs: str | None = None  # what a segment must hold for the rule to match; rules in a row that need the same are passed by together
    hint: str | None = None  # the same for this rule alone

    @property
    def groups(self) -> int:
        return len(self.classes)

    @cached_property
    def listed(self) -> frozenset[str]:
        """The entries as they are looked up."""
        return frozenset(e.lower() if self.fold_case else e for e in self.entries)


def _any(entries: Iterable[str]) -> str:
    return "|".join(re.escape(e) for e in sorted(set(entries), key=lambda e: (-len(e), e)))


def _email() -> str:
    """The host is cut after the last label that begins with two letters: labels before it are passed over in units."""
    run, unit = rf"[{W}._%+-]", rf"(?:\.(?!\p{{L}}{{2}})[{W}-]++)*+\.\p{{L}}{{2}}"
    return rf"(?:\G|(?<!{run})){run}++@[{W}-]++(?:{unit}[{W}-]*+(?={unit}))*+{unit}\p{{L}}*+"


def _host(endings: str) -> str:
    """Labels up to the last one that is a known ending."""
    end = rf"(?:{endings})(?![{W}-])"
    unit = rf"(?:(?!{end})[{W}-]++\.)*+{end}"
    return rf"(?<![{W}@._/-])[{W}-]++\.(?:{unit}\.(?={unit}))*+{unit}(?:/{REST})?"


def _path(extensions: str) -> str:
    """Steps up to the last one that holds a known extension, and of that one up to the extension."""
    step, file = rf"[{W}_.-]", rf"[{W}_.-]+\.(?:{extensions})(?![{W}])"
    unit = rf"(?:(?!{file}){step}++/)*+(?={file})"
    return rf"(?<![{W}/._-]){step}++/(?:{unit}{step}++/(?={unit}))*+{unit}{file}"


def _capital(e: str) -> str:
    return e[:1].upper() + e[1:]


def _plain(rule_id: str, lists: Mapping[str, Iterable[str]]) -> str | None:
    """``Rule.plain`` of the rules below. Each of them needs a sign, a digit or a capital behind a small letter, but for entries of
    those lists that are its own alternatives. An entry with white space may reach over words, so nothing is known then."""
    entries = [e for e in lists[LISTS[rule_id]]] if rule_id in LISTS else []
    if any(re.search(r"[\s\u00a0]", e) for e in entries):
        return None
    if rule_id not in ("R6", "R6b", "R14", "R17") or not (letters := [e for e in entries if e.isalpha()]):
        return ""
    return f"(?:{_any(letters)})" + ("" if rule_id == "R14" else rf"(?![{W}])")


def _longest(rule_id: str, lists: Mapping[str, Iterable[str]]) -> int | None:
    """``Rule.longest`` of the rules below, from the lists whose entries ``_plain`` takes as whole words."""
    return max((len(e) for e in lists[LISTS[rule_id]] if e.isalpha()), default=0) if rule_id in ("R6", "R6b", "R17") else None


def longest_listed(some: Iterable[Rule]) -> int | None:
    """A chunk of small letters, the first one of any case, with more characters than this matches no rule of ``some``. None where
    that is not known."""
    longest = [(r.longest if r.plain else None) if r.plain != "" else 0 for r in some]
    return None if None in longest else max(longest, default=0)


def plain_words(some: Iterable[Rule]) -> Rule | None:
    """A rule for runs of plain words, white space behind them included: chunks of small letters, the first one of any case, that no
    rule of ``some`` can match. None where that is not known of some rule. It looks at whole chunks only, and the other rules
    look from a chunk no further than whether a letter begins the next one or nothing follows, which are alike to them."""
    if any(r.plain is None for r in some):
        return None
    none_of = "".join(f"(?!{x})" for x in sorted({r.plain for r in some if r.plain}))
    return Rule("plain", rf"(?<![^{S}])(?:{none_of}\p{{L}}\p{{Ll}}*+(?:[{S}]++|\z))++", PLAIN)


def all_rules(lexicons: Mapping[str, Iterable[str]] | None = None) -> list[Rule]:
    """Every rule that is on in some profile, in order; ``lexicons`` replaces lists by name."""
    lists = {**LEXICONS, **(lexicons or {})}
    words = lambda name: _any(lists[name])
    word = rf"(?<![{W}_])"
    at, dot = r"(?:\[(?i:at)\]|\((?i:at)\)|\{(?i:at)\})", r"(?:\[(?i:dot|punkt)\]|\((?i:dot|punkt)\)|\{(?i:dot|punkt)\})"
    attribute = r"[\s]++[\p{L}\p{N}:._-]++(?:[\s]*+=[\s]*+(?:\"[^\"<]*+\"|'[^'<]*+'))?+"
    clitic = r"(?:s|n|ne|nen|nem|ner|m|r|ns|ran|rauf|raus|rein|mal)"
    out = [
        Rule("R1", rf"(?s)<!--(?:[^<-]++|<(?!!--)|-(?!->))*+-->|<[!?][^<>]*+>|</?\p{{L}}[\p{{L}}\p{{N}}:._-]*+(?:{attribute})*+[\s]*+/?>", "xml_tag", guard="<"),
        Rule("R2", _email(), "email", guard="@"),
        Rule("R2b", rf"(?:\G|(?<![{W}._%+-]))[{W}._%+-]++ ?{at} ?[{W}-]++(?:(?: ?{dot} ?|\.)[{W}-]++)++", "email_obfuscated", only="revised"),
        Rule("R3", rf"{word}(?:(?:https?|ftp|svn)://|doi:){REST}", "url", guard=":"),
        Rule("R3w", rf"{word}www\.{REST}", "url", guard="www"),
        Rule("R4", _host(words("top_level_domains")), "url", guard="."),
        Rule("R5b", _path(words("file_extensions")), "file_name", guard="/", only="revised"),
        Rule("R5", rf"(?<![{W}_.-])[{W}_-][{W}_.-]*\.(?:{words('file_extensions')})(?![{W}])", "file_name", guard="."),
        Rule("R6b", rf"(?<![{W}:;])(?:{words('emoticons_added')})(?![{W}])|(?<=\p{{L}})(?:;-\))(?![{W}])", "emoticon", only="revised"),
        Rule("R6", rf"(?<![{W}])(?:{words('emoticons')})(?![{W}])", "emoticon"),
        Rule("R6g", rf"(?<![\p{{N}}:;=])[:=]['’]?[-o^]?['’]?[)(\]\[DPO|*\\](?![{W}/])|(?<![{W}:;=./])[:=]['’]?-?[/o3](?![{W}/])|(?<![{W}:;=.,])8-['’]?[)(D](?![{W}])", "emoticon"),
        Rule("R6w", rf"(?<![\p{{N}}:;=])(?<!&#?[{W}]{{1,8}});['’]?[-o^]?[)(\]\[DPpoO*|](?![{W}/])", "emoticon", guard=";", only="revised"),
        Rule("R7", rf"(?<![{W}_@])@[{W}_]+", "mention", guard="@"),
        Rule("R8", rf"(?<![{W}_#&])#\p{{L}}[{W}_]*", "hashtag", guard="#"),
        Rule("R9", rf"(?<![{W}*])(\*)(\p{{L}}[{W}_-]*+)(\*)(?![{W}*])", "action_word", "groups", guard="*", classes=("symbol", "action_word", "symbol")),
        Rule("R10", rf"(?<![{W}])[{W}]++(?:[&+][{W}]++)++", "amp_plus_name", "lexicon", entries=tuple(lists["plus_ampersand"])),
        Rule("R11", rf"(?<=[{W}])(?!(?<=\d[eE])\+\d)[&+](?=[{W}])", "symbol"),
        Rule("R12e", rf"{word}emojiQ\p{{L}}+", "emoji_name", guard="emojiQ"),
        Rule("R12i", r"(?<!\p{L})\p{L}*\p{Ll}In(?:nen)?(?!\p{L})", "internal_i", guard="In"),
        Rule("R12n", r"(?<!\p{L})\p{L}*\p{Ll}\p{Lu}\p{L}*(?!\p{L})", "camel_name", "lexicon", entries=tuple(lists["internal_capitals"])),
        Rule("R12", r"(?<!\p{L})\p{L}*\p{Ll}\p{Lu}\p{L}*(?!\p{L})", "camel_part", "cut", cut=(r"(\p{Ll})(\p{Lu})", "$1 $2")),
        Rule("R14", rf"(?<![{W}])(?:{words('multi_dot')})", "abbreviation", guard="."),
        Rule("R13", rf"(?<![{W}])\p{{L}}{{2,}}\.", "abbreviation", "lexicon", guard=".",
             entries=(*lists["abbreviations"], *(c for e in lists["abbreviations"] if (c := _capital(e)) not in lists["capitalised_words"]))),
        Rule("R15", rf"(?<![{W}])\p{{L}}\.(?!\.)", "abbreviation", guard="."),
        Rule("R17", rf"(?<![{W}])(?:{words('netspeak')})(?![{W}])", "netspeak"),
        Rule("R18a", r"(?<![\p{N}.,/])(\d{1,2}[./])(\d{1,2}[./])(\d{4}|\d{2})(?![\p{N}/]|\.\d)", "date_part", "groups", classes=("date_part",) * 3),
        Rule("R18b", r"(?<![\p{N}-])(\d{4})(-\d{2})(-\d{2})(?![\p{N}-])", "date_part", "groups", guard="-", classes=("date_part",) * 3),
        Rule("R18c", r"(?<![\p{N}.,/])(\d{1,2}\.)(\d{1,2}\.)(?![\p{N}.])", "date_part", "groups", guard=".", classes=("date_part",) * 2),
        Rule("R19", r"(?<![\p{N}:])\d{1,2}:\d{2}(?::\d{2})?(?![\p{N}:])", "time", guard=":"),
        Rule("R20", rf"(?<![{W}.,-])\d{{1,4}}\.{ORDINALS['nonfinal']}", "ordinal", guard="."),
        Rule("R21", r"(?<![\p{N}/.,-])\d++/\d++(?![\p{N}/])|[¼½¾⅓⅔]", "fraction"),
        Rule("R22", rf"(?<![{W}.,-])([+-]?\d++(?:[.,]\d++)*+)({words('units')})(?![{W}])", "number", "groups", classes=("number", "unit")),
        Rule("R23", rf"(?<![{W}.,/#-])[+-]?\d++(?:[.,]\d++)*+(?:[eE][+-]?\d++)?+(?![{W}/-])", "number"),
        Rule("R24", r"[?!]+", "punct_run"),
        Rule("R25", r"-{1,2}>|<-{1,2}|=>|[←→↑↓⇒⇐]", "arrow"),
        Rule("R27", r"``|''|[\"„“”‚‘«»‹›]", "quote"),
        Rule("R27s", rf"(?<=^|[{S}(\[{{])'(?=[{W}])(?!{clitic}(?![{W}']))|(?<=[{W}.,?!])'(?=$|[{S}.,;:?!)\]}}])(?:(?<![sßzxSZX]')|(?<=(?:^|[{S}(\[{{])'[{W}-]{{1,60}}'))", "quote", guard="'"),
        Rule("R26", r"[()\[\]{}]", "bracket"),
        Rule("R28", r"\.{2,}|…", "ellipsis"),
        Rule("R30", r"[–—]", "dash", only="revised"),
        Rule("R29", rf"(?<![.,;:])[.,;:]++(?=[{S}]|$)|(?<=^|[{S}])[.,;:]", "punct", "cut", cut=(r"(.)", "$1 ")),
    ]
    return [replace(r, plain=_plain(r.rule_id, lists), longest=_longest(r.rule_id, lists), needs=NEEDS.get(r.rule_id), hint=HINTS.get(r.rule_id)) for r in out]


#: Ideas that cost more than they gain, off by default: each splits what the standard rules leave whole on purpose.
EXPERIMENTAL = (
    Rule("hyphen_range", r"(?<=\p{N})-(?=\p{N})", "dash", plain="", needs=NEEDS["R18a"]),
    Rule("year_pair", r"(?<=\p{Lu})(?=\d{2}/\d{2}(?!\d))(\d{2}/\d{2})", "fraction", plain="", needs=NEEDS["R18a"]),
    Rule("citation", r"(?<=\p{Ll})(?:19|20)\d{2}(?!\d)", "number", plain="", needs=NEEDS["R18a"]),
)


def rules(profile: str = "revised", split_camel_case: bool = True, drop: tuple[str, ...] = (), experimental: tuple[str, ...] = (),
          keep: tuple[str, ...] | None = None, lexicons: Mapping[str, Iterable[str]] | None = None, ordinal_policy: str = "nonfinal",
          action_word: str = "split") -> list[Rule]:
    """The rules of a profile, 'submission' or 'revised', in order; R10 folds case only when revised (named R10i).

    ``drop`` leaves rules out and ``keep`` takes single ones of the revised profile into the other. ``lexicons`` replaces
    word lists by name (lists found by mining, say). ``ordinal_policy``: digits and a full stop are one token unless they
    end a line ('nonfinal'), wherever white space or the end follows ('always'), or never. ``action_word``: a word in
    asterisks is three tokens ('split') or one ('keep').
    """
    if ordinal_policy not in ("nonfinal", "always", "never") or action_word not in ("split", "keep"):
        raise ValueError(f"unknown ordinal_policy {ordinal_policy!r} or action_word {action_word!r}")
    out = [r for r in EXPERIMENTAL if r.rule_id in experimental and r.rule_id != "hyphen_range"]
    for r in all_rules(lexicons):
        if r.rule_id == "R10" and (profile == "revised" or (keep and "R10i" in keep)) and "R10i" not in drop:
            r = replace(r, fold_case=True)
        if r.rule_id == "R20" and ordinal_policy != "nonfinal":
            if ordinal_policy == "never":
                continue
            r = replace(r, pattern=r.pattern.replace(ORDINALS["nonfinal"], ORDINALS["always"]))
        if r.rule_id == "R9" and action_word == "keep":
            r = replace(r, effect="protect", classes=())
        if (r.only in (None, profile) or (keep and r.rule_id in keep)) and r.rule_id not in drop and (split_camel_case or r.rule_id != "R12"):
            if r.rule_id == "R18a":
                out += [x for x in EXPERIMENTAL if x.rule_id in experimental and x.rule_id == "hyphen_range"]
            out.append(r)
    first = [r for r in out if r.rule_id in ("year_pair", "citation")]
    rest = [r for r in out if r not in first]
    at = next(i for i, r in enumerate(rest) if r.rule_id == "R18a")
    return rest[:at] + first + rest[at:]


def rules_df(spark: SparkSession, profile: str = "revised") -> DataFrame:
    """(rule_order, rule_id, token_class, effect) for inspection."""
    return spark.createDataFrame([(i, r.rule_id, r.token_class, r.effect) for i, r in enumerate(rules(profile))], "rule_order int, rule_id string, token_class string, effect string")
