"""Spans of regular expressions in native columns: leftmost non-overlapping matches with code point offsets.

A text is split at the pattern: the pieces between matches, and the matches themselves, give every start by a running sum.
Patterns with lookbehind see the same text in both calls, so split() and regexp_extract_all() find the same matches.

Nothing here compares all matches of a text with each other: running folds go block by block (n * sqrt(n) references copied for n
matches), overlaps are found by binary search, and candidates meet only those of their own cluster of overlapping ones.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = "struct<kind:string,order:int,start:int,end:int,value:string>"
NONE = f"array<{SPAN}>"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once, however often body names it."""
    return F.transform(F.array(value), body)[0]


def block_size(n: Column) -> Column:
    return F.greatest(F.lit(1), F.ceil(F.sqrt(n)).cast("int"))


def blocks_of(values: Column) -> Column:
    """A non-empty array cut into about as many blocks as a block has values."""
    return let(block_size(F.size(values)), lambda b: F.transform(F.sequence(F.lit(0), F.floor((F.size(values) - 1) / b).cast("int")), lambda c: F.slice(values, c * b + 1, b)))


def running(values: Column, fold: Callable[[Column, Column], Column]) -> Column:
    """For each number of an array, the fold of 0 and all numbers before it."""

    def trail(first: Column, numbers: Column) -> Column:
        return F.aggregate(numbers, F.array(first), lambda acc, v: F.concat(acc, F.array(fold(F.element_at(acc, -1), v))))

    def all_blocks(blocks: Column) -> Column:
        totals = F.transform(blocks, lambda b: F.aggregate(b, F.lit(0), lambda acc, v: fold(acc, v)))
        return let(trail(F.lit(0), totals), lambda heads: F.flatten(F.transform(blocks, lambda b, i: F.slice(trail(heads[i], b), F.lit(1), F.size(b)))))

    return F.when(F.size(values) == 0, F.array().cast("array<int>")).otherwise(let(blocks_of(values), all_blocks))


def spans(text: str, pattern: str, kind: str, order: int, guard: str | None = None, lead: int = 0, shortest: int = 1) -> Column:
    """All matches of `pattern` in the column `text`; guard: a cheaper pattern that every text with a match satisfies.

    With `lead`, each also has `before`, so many characters that come before it; no match is shorter than `shortest`.
    """
    found = F.regexp_extract_all(F.col(text), F.lit(pattern), F.lit(0))
    between = F.split(F.col(text), pattern, -1)
    reach = -(-lead // shortest)
    nothing = F.array().cast(f"array<{SPAN[:-1]},before:string>>" if lead else NONE)

    def one(pieces: Column, at: Column, piece: Column, i: Column) -> Column:
        start = at[i] + F.char_length(piece["gap"])
        fields = [F.lit(kind).alias("kind"), F.lit(order).alias("order"), start.alias("start"), (start + F.char_length(piece["hit"])).alias("end"), piece["hit"].alias("value")]
        if lead:
            near = F.transform(F.slice(pieces, F.greatest(i - reach, F.lit(0)) + 1, F.least(i, F.lit(reach))), lambda p: F.concat(p["gap"], p["hit"]))
            fields.append(F.substring(F.concat(F.array_join(near, ""), piece["gap"]), -lead, lead).alias("before"))
        return F.struct(*fields)

    def placed(pieces: Column) -> Column:
        lengths = F.transform(pieces, lambda p: F.char_length(p["gap"]) + F.char_length(p["hit"]))
        return let(running(lengths, lambda a, b: a + b), lambda at: F.transform(pieces, lambda p, i: one(pieces, at, p, i)))

    # the last gap has no match behind it
    pairs = F.filter(F.arrays_zip(between.alias("gap"), found.alias("hit")), lambda p: p["hit"].isNotNull())
    return F.when(F.col(text).rlike(guard or pattern), let(pairs, placed)).otherwise(nothing)


def overlapping(a: Column, b: Column) -> Column:
    return (a["start"] < b["end"]) & (b["start"] < a["end"])


def below(numbers: Column, x: Column) -> Column:
    """How many of the sorted numbers are below x, by binary search."""

    def halve(a: Column, _: Column) -> Column:
        middle = F.shiftright(a["lo"] + a["hi"], 1)
        low = F.get(numbers, middle) < x
        more = a["lo"] < a["hi"]
        return F.struct(F.when(more & low, middle + 1).otherwise(a["lo"]).alias("lo"), F.when(more & ~low, middle).otherwise(a["hi"]).alias("hi"))

    return F.aggregate(F.sequence(F.lit(1), F.char_length(F.bin(F.size(numbers)))), F.struct(F.lit(0).alias("lo"), F.size(numbers).alias("hi")), halve)["lo"]


def apart(found: Column, base: Column) -> Column:
    """The spans that overlap none of base."""

    def against(ordered: Column) -> Column:
        starts = F.transform(ordered, lambda b: b["start"])
        ends = F.concat(F.transform(ordered, lambda b: b["end"]), F.array(F.lit(0)))
        # spans that start before another's end reach beyond its start, or none of them meets it
        return let(starts, lambda s: let(running(ends, F.greatest), lambda reach: F.filter(found, lambda t: F.get(reach, below(s, t["end"])) <= t["start"])))

    ordered = F.array_sort(F.transform(base, lambda b: F.struct(b["start"].alias("start"), b["end"].alias("end"))))
    return F.when((F.size(base) == 0) | (F.size(found) == 0), found).otherwise(let(ordered, against))


def clusters(ordered: Column) -> Column:
    """Structs with start and end, sorted by start, cut into arrays where none reaches into the next; for a non-empty array."""

    def cut(firsts: Column) -> Column:
        return F.transform(firsts, lambda p, j: F.slice(ordered, p + 1, F.coalesce(F.get(firsts, j + 1), F.size(ordered)) - p))

    def fresh(reach: Column) -> Column:
        return F.filter(F.sequence(F.lit(0), F.size(ordered) - 1), lambda i: ordered[i]["start"] >= reach[i])

    ends = F.transform(ordered, lambda s: s["end"])
    return let(running(ends, F.greatest), lambda reach: let(fresh(reach), cut))


def number(found: Column, kind: str) -> Column:
    return F.size(F.filter(found, lambda s: s["kind"] == kind)).cast("long")


def digest(found: Column, by: tuple[str, ...]) -> Column:
    """kind:start:end of spans, sorted by the named fields, comma-joined."""
    keyed = F.array_sort(F.transform(found, lambda s: F.struct(*[s[f].alias(f"k{i}") for i, f in enumerate(by)], s["end"].alias("last"), F.concat_ws(":", s["kind"], s["start"], s["end"]).alias("said"))))
    return F.array_join(F.transform(keyed, lambda s: s["said"]), ",")
