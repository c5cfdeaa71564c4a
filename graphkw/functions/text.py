"""Tokens, segments, patterns and random edits as column expressions.

A segment is written as its tokens in order of the alphabet, joined by one space (a multiset: order in the text doesn't
count, repeats do). A pattern is written with ``+`` before a joined and ``/`` before a cut token.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+"


def tokens(text: Column) -> Column:
    """Lower-case tokens in order; null gives none."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(TOKEN), F.lit(0))


def segment(words: Column) -> Column:
    return F.array_join(F.array_sort(words), " ")


def windows(words: Column, longest: int, shape: str = "tight") -> Column:
    """All segments of 1 to ``longest`` tokens: of neighbouring tokens (tight), or of any tokens within ``longest`` neighbours (wide).

    Each choice of places counts once.
    """
    n = F.size(words)

    def at(offsets: tuple[int, ...]) -> Column:
        count = F.greatest(n - F.lit(offsets[-1]), F.lit(0))
        places = F.when(count > 0, F.sequence(F.lit(0), F.greatest(count, F.lit(1)) - 1)).otherwise(F.array().cast("array<int>"))
        return F.transform(places, lambda i: segment(F.array(*[F.get(words, i + o) for o in offsets])))

    choices = [(0, *more) for k in range(longest) for more in combinations(range(1, longest), k)]
    if shape == "tight":
        choices = [tuple(range(k)) for k in range(1, longest + 1)]
    return F.flatten(F.array(*[at(c) for c in choices]))


def tokenize(df: DataFrame, key: str, column: str, *, lower: bool = True) -> DataFrame:
    """(key, pos, token), positions from 0."""
    words = tokens(F.col(column)) if lower else F.regexp_extract_all(F.coalesce(F.col(column), F.lit("")), F.lit(TOKEN), F.lit(0))
    return df.select(key, F.posexplode(words).alias("pos", "token"))


def open_segment(pattern: Column) -> Column:
    """Of a pattern: the segment that a join would extend."""
    return segment(F.split(F.element_at(F.split(pattern, "/"), -1), r"\+"))


def previous_segments(pattern: Column) -> Column:
    """Of a pattern: the closed segments, distinct and in order, joined by ``|``."""
    parts = F.split(pattern, "/")
    closed = F.slice(parts, 1, F.size(parts) - 1)
    return F.array_join(F.array_sort(F.array_distinct(F.transform(closed, lambda s: segment(F.split(s, r"\+"))))), "|")


def extend_pattern(pattern: Column, action: Column, token: Column, n: int) -> Column:
    """The pattern after one more action, cut to its last ``n`` tokens."""
    longer = F.concat(pattern, action, token)
    count = F.size(F.split(longer, r"[+/]"))
    return F.when(count > n, F.regexp_replace(longer, r"^[^+/]+[+/]", "")).otherwise(longer)


def segments_of(rewrite: Column) -> Column:
    """A rewrite's segments, in order, each in canonical form."""
    return F.transform(F.split(rewrite, "/"), lambda s: segment(F.split(s, r"\+")))


def random_edit(token: Column, query: Column, pos: Column) -> Column:
    """One insertion, deletion or substitution by arithmetic on ids; tokens of up to four letters stay."""
    n = F.char_length(token)
    place = F.pmod(query * 13 + pos * 5, n).cast("int")
    letter = F.chr((F.pmod(query + pos, F.lit(26)) + 97).cast("long"))
    head, tail = F.substring(token, F.lit(1), place), F.substring(token, place + 1, n)
    rest = F.substring(token, place + 2, n)
    op = F.pmod(query * 7 + pos, F.lit(3))
    edited = F.when(op == 0, F.concat(head, letter, tail)).when(op == 1, F.concat(head, rest)).otherwise(F.concat(head, letter, rest))
    return F.when(n > 4, edited).otherwise(token)
