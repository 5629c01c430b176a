"""Values to arrays of set elements, in built-in functions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def every_word(text: Column) -> Column:
    """Lower-case words between white space, repeats included."""
    return F.filter(F.split(F.lower(F.trim(text)), r"\s+"), lambda w: w != "")


def words(text: Column) -> Column:
    """Distinct lower-case words between white space."""
    return F.array_distinct(every_word(text))


def lines(text: Column) -> Column:
    return F.split(text, "\n")


def qgrams(s: Column, n: int) -> Column:
    """All substrings of n characters, in order, repeats included; none for a shorter string."""
    chars = F.regexp_extract_all(s, F.lit("(?s)."), F.lit(0))
    if n == 1:
        return chars
    starts = F.sequence(F.lit(0), F.length(s) - n)
    grams = F.transform(starts, lambda i: F.concat(*(F.get(chars, i + j) for j in range(n))))
    return F.when(F.length(s) >= n, grams).otherwise(F.array().cast("array<string>"))


def numbered(bag: Column) -> Column:
    """A bag as a set: every copy of an element carries its number, 1 and up."""
    ordered = F.array_sort(bag)
    return F.transform(ordered, lambda x, i: F.concat(x, F.lit("\x01"), (i + 2 - F.array_position(ordered, x)).cast("string")))


def hashed(elements: Column) -> Column:
    """Elements as sorted distinct 64-bit hashes; nulls are dropped."""
    return F.sort_array(F.array_distinct(F.transform(F.filter(elements, lambda x: x.isNotNull()), lambda x: F.xxhash64(x))))


def numbers(elements: Column) -> Column:
    """Integer elements as sorted distinct longs; nulls are dropped."""
    return F.array_sort(F.array_distinct(F.filter(elements.cast("array<bigint>"), lambda x: x.isNotNull())))


def sign_set(vector: Column) -> Column:
    """Positions of the positive components of a dense vector."""
    return F.filter(F.transform(vector, lambda x, i: F.when(x > 0, i.cast("bigint"))), lambda x: x.isNotNull())


def vector_to_set(bits: Column) -> Column:
    """Positions of the ones of a 0/1 vector."""
    return F.filter(F.transform(bits, lambda x, i: F.when(x == 1, i.cast("bigint"))), lambda x: x.isNotNull())


def html_text(html: Column) -> Column:
    """Rough text of a page: scripts, styles, comments and tags out."""
    no_raw = F.regexp_replace(html, r"(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>|<!--.*?-->", " ")
    return F.regexp_replace(no_raw, r"(?s)<[^>]*>", " ")


def overlap(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)).cast("bigint")
