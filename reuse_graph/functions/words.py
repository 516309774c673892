"""Column functions on word arrays, and seeded draws that SQL engines can repeat."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPACE = "[ \\t\\r\\n]+"


def tokenize(text: Column, unit: str = "word", lower: bool = False) -> Column:
    """Words (runs without blank, tab or line breaks) or single characters of a text; null gives an empty array."""
    text = F.coalesce(F.lower(text) if lower else text, F.lit(""))
    return F.filter(F.split(text, SPACE if unit == "word" else ""), lambda w: w != "")


def joined(words: Column) -> Column:
    return F.array_join(words, " ")


def marker_id(words: Column) -> Column:
    return F.md5(joined(words).cast("binary"))


def is_subarray(short: Column, long: Column) -> Column:
    """True when the words of short occur consecutively in long. Words hold no blank, so padded strings decide."""
    pad = lambda c: F.concat(F.lit(" "), joined(c), F.lit(" "))
    return F.contains(pad(long), pad(short))


def is_prefix(short: Column, long: Column) -> Column:
    return (F.size(short) <= F.size(long)) & (F.slice(long, F.lit(1), F.size(short)) == short)


def is_suffix(short: Column, long: Column) -> Column:
    return (F.size(short) <= F.size(long)) & (F.slice(long, F.size(long) - F.size(short) + 1, F.size(short)) == short)


def common_prefix_length(a: Column, b: Column) -> Column:
    """Words that two arrays share from their starts: the depth of the lowest common ancestor of two suffixes."""
    differs = F.array_position(F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False))), F.lit(False))
    return F.when(differs == 0, F.least(F.size(a), F.size(b))).otherwise(differs - 1).cast("long")


def windows(words: Column, n: int) -> Column:
    """All n-word slices, as (pos from 0, gram) structs; empty when there are fewer words."""
    last = F.size(words) - n
    at = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
    return F.transform(at, lambda i: F.struct(i.alias("pos"), F.slice(words, i + 1, n).alias("gram")))


def draw(seed: int, purpose: str, *keys: Column) -> Column:
    """Uniform number in [0, 1) from the first 32 bits of an md5 of seed, purpose and keys."""
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(purpose), *[k.cast("string") for k in keys])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
