"""Patterns in which ``*`` stands for zero or more characters, ``[abc]`` for one of some, and the whole word must match.

``\\*`` and ``\\[`` are a literal star and bracket; a bracket that nothing closes, an empty pair and any other backslash stand for themselves.
The same grammar as column expressions for tables of patterns and on the driver for single ones.
"""

from __future__ import annotations

import itertools
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexigram.functions.grams import MARKER, _col, empty_strings, of_text

_STAR, _CLASS = "\x02", "\x03"  # stand for a literal star and for a class while a pattern is cut at its wildcards
_TOKEN = r"(?s)\\[*\[]|\[[^\]]+\]|\*|."


def _tokens(pattern: Column | str) -> Column:
    return F.regexp_extract_all(_col(pattern), F.lit(_TOKEN), F.lit(0))


def _cut(pattern: Column | str) -> Column:
    plain = lambda t: F.when(t == "\\*", _STAR).when(t == "\\[", "[").when(F.char_length(t) > 1, _CLASS).otherwise(t)
    return F.array_join(F.transform(_tokens(pattern), plain), "")


def fragments(pattern: Column | str) -> Column:
    """Literal pieces between wildcards and classes, with markers at anchored ends; pieces without characters are left out."""
    parts = F.split(F.concat(F.lit(MARKER), _cut(pattern), F.lit(MARKER)), f"[*{_CLASS}]+", -1)
    return F.transform(F.filter(parts, lambda f: f != ""), lambda f: F.replace(f, F.lit(_STAR), F.lit("*")))


def prefix(pattern: Column | str) -> Column:
    """Literal text before the first wildcard or class."""
    return F.replace(F.regexp_extract(_cut(pattern), f"(?s)^[^*{_CLASS}]*", 0), F.lit(_STAR), F.lit("*"))


def is_full(pattern: Column | str) -> Column:
    """Neither wildcards nor classes."""
    return ~F.rlike(_cut(pattern), F.lit(f"[*{_CLASS}]"))


def literal(pattern: Column | str) -> Column:
    """The word that a pattern without wildcards and classes stands for."""
    return F.replace(_cut(pattern), F.lit(_STAR), F.lit("*"))


def to_like(pattern: Column | str) -> Column:
    """The same as a LIKE pattern, with ``\\`` as the escape; a class is any character, so ``to_regex`` decides where there is one."""
    quoted = F.regexp_replace(_cut(pattern), r"([%_\\])", r"\\$1")
    return F.replace(F.translate(quoted, "*" + _CLASS, "%_"), F.lit(_STAR), F.lit("*"))


def to_regex(pattern: Column | str) -> Column:
    quote = lambda t: F.regexp_replace(t, r"([^A-Za-z0-9])", r"\\$1")
    members = lambda t: F.substr(t, F.lit(2), F.char_length(t) - 2)
    one = lambda t: F.when(t == "*", ".*").when(t == "\\*", "\\*").when(t == "\\[", "\\[").when(F.char_length(t) > 1, F.concat(F.lit("["), quote(members(t)), F.lit("]"))).otherwise(quote(t))
    return F.concat(F.lit("(?s)^"), F.array_join(F.transform(_tokens(pattern), one), ""), F.lit("\\z"))


def shapes(pats: DataFrame) -> DataFrame:
    """``qid, shape, rx``: what ``MATCHES`` takes."""
    return pats.select("qid", to_like("pattern").alias("shape"), F.when(F.contains(_cut("pattern"), F.lit(_CLASS)), to_regex("pattern")).alias("rx"))


#: Whether ``word`` matches a row of ``shapes``.
MATCHES = "word like shape and (rx is null or word rlike rx)"


def grams(pattern: Column | str, n: int, skip_prefix: bool = False) -> Column:
    """Distinct n-grams that every match must have; ``skip_prefix`` leaves out those of an anchored first fragment.

    Single characters carry no marker.
    """
    parts = fragments(pattern)
    if n == 1:
        first, last = F.lit(MARKER), F.lit(MARKER)
        parts = F.transform(parts, lambda f, i: F.when((i == 0) & F.startswith(f, first), F.substr(f, F.lit(2))).otherwise(f)) if not skip_prefix else parts
        parts = F.transform(parts, lambda f, i: F.when((i == F.size(parts) - 1) & F.endswith(f, last), F.substr(f, F.lit(1), F.char_length(f) - 1)).otherwise(f))
    if skip_prefix:
        anchored = lambda f, i: ~((i == 0) & F.startswith(f, F.lit(MARKER)))
        parts = F.filter(parts, anchored)
    each = F.transform(parts, lambda f: of_text(f, n))
    return F.array_distinct(F.coalesce(F.flatten(each), empty_strings()))


def pattern_grams(patterns: DataFrame, n: int, skip_prefix: bool = False) -> DataFrame:
    """``qid, gram`` of a table of patterns; patterns without a gram have no row."""
    return patterns.select("qid", F.explode(grams("pattern", n, skip_prefix)).alias("gram"))


# Single patterns, on the driver.

_PART = re.compile(r"\\([*\[])|\[([^\]]+)\]|(\*)|(.)", re.S)


def parse(pattern: str) -> list[list[frozenset[str]]]:
    """Fragments of a pattern with classes, each a list of character sets; markers stand at anchored ends."""
    out: list[list[frozenset[str]]] = [[frozenset(MARKER)]]
    for literal, members, star, plain in _PART.findall(pattern):
        if star:
            if out[-1]:
                out.append([])
        else:
            out[-1].append(frozenset(members or literal or plain))
    if starts_open(pattern):
        out = out[1:]
    if not ends_open(pattern):
        out[-1].append(frozenset(MARKER))
    return [f for f in out if f]


#: Texts that a piece with classes may stand for, up to which its grams are used; beyond it says nothing, which leaves the work to the matcher.
ALTERNATIVES = 64


def starts_open(pattern: str) -> bool:
    """Whether a wildcard is at the start."""
    return pattern.startswith("*")


def ends_open(pattern: str) -> bool:
    return bool(_PART.findall(pattern)) and bool(_PART.findall(pattern)[-1][2])


def clauses(pattern: str, n: int, max_alternatives: int = ALTERNATIVES) -> list[list[list[str]]]:
    """Conjunction of disjunctions of conjunctions: for each fragment its alternatives, each a list of grams.

    A fragment with more alternatives than the bound says nothing, which leaves the work to the matcher.
    """
    out = []
    for f in parse(pattern):
        size = 1
        for s in f:
            size *= len(s)
        if len(f) < n or size > max_alternatives:
            continue
        texts = ["".join(t) for t in itertools.product(*[sorted(s) for s in f])]
        out.append([sorted({t[i : i + n] for i in range(len(t) - n + 1)}) for t in texts])
    return out


def regex(pattern: str) -> str:
    """A regular expression for a pattern, as Python writes it; ``to_regex`` is the one for Spark."""
    parts = []
    for literal, members, star, plain in _PART.findall(pattern):
        if star:
            parts.append(".*")
        elif members:
            parts.append("[" + "".join(re.escape(c) for c in members) + "]")
        else:
            parts.append(re.escape(literal or plain))
    return "(?s)^" + "".join(parts) + r"\Z"
