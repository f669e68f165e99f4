"""Places of regular-expression matches, by SQL functions alone.

Spark has no function for offsets. ``split`` by a pattern gives what lies between its matches, so running
sums over the code points of gaps and matches give every match's start. The running sums are made by doubling
(each round adds what lies 1, 2, 4, ... places before), as appending to an array in a fold would take
quadratic time in a text with many matches.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NO_SPANS = "array<struct<start:int,end:int,word:string>>"


def running_sums(numbers: Column) -> Column:
    """The sum of each number and those before it; arrays of up to 2^31 numbers."""

    def double(sums: Column, step: Column) -> Column:
        return F.when(F.size(sums) > step, F.transform(sums, lambda x, i: x + F.when(i >= step, F.get(sums, i - step)).otherwise(0))).otherwise(sums)

    return F.aggregate(F.lit([1 << k for k in range(31)]), numbers, double)


def spans(text: Column, pattern: str, needs: str | None = None, group: int = 0) -> Column:
    """(start, end, word) of each match, end exclusive, in code points; ``word`` is what ``group`` took.

    ``needs`` is a cheap pattern that every text with a match also matches; other texts are not searched.
    """
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    words = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    lengths = F.zip_with(F.slice(F.split(text, pattern, -1), F.lit(1), F.size(whole)), whole, lambda gap, match: F.char_length(gap) + F.char_length(match))
    found = F.zip_with(running_sums(lengths), F.zip_with(whole, words, lambda m, w: F.struct(F.char_length(m).alias("n"), w.alias("word"))), lambda end, x: F.struct((end - x["n"]).alias("start"), end.alias("end"), x["word"].alias("word")))
    return F.when(text.rlike(needs or pattern), found).otherwise(F.array().cast(NO_SPANS))


def blanked(text: Column, pattern: str, keep: Column | None, filler: str) -> Column:
    """``text`` with every match overwritten by as many ``filler``; ``keep`` (one boolean a match) spares some."""
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    written = lambda m: F.repeat(F.lit(filler), F.char_length(m))
    instead = F.transform(whole, written) if keep is None else F.zip_with(whole, keep, lambda m, k: F.when(k, m).otherwise(written(m)))
    return F.when(text.rlike(pattern), F.array_join(F.zip_with(F.split(text, pattern, -1), F.concat(instead, F.array(F.lit(""))), lambda gap, x: F.concat(gap, x)), "")).otherwise(text)
