"""Labels as column expressions: normal form, tokens, and the form without blanks. Null in, null out."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def norm(label: Column) -> Column:
    """Without name space, camel case and separators opened to blanks, in lower case."""
    local = F.regexp_replace(label, "^.*[#/]", "")
    opened = F.regexp_replace(local, "([a-z])([A-Z])", "$1 $2")
    return F.trim(F.lower(F.regexp_replace(opened, "[-_ ]+", " ")))


def tokens(label: Column) -> Column:
    return F.split(norm(label), " ")


def squash(label: Column) -> Column:
    return F.replace(norm(label), F.lit(" "), F.lit(""))


def display(label: Column) -> Column:
    return F.upper(norm(label))


def deletions(text: Column, most: int) -> Column:
    """`text` and every string left after deleting up to `most` characters. Two strings within `most` edits share one."""
    one = lambda t: F.transform(F.sequence(F.lit(1), F.greatest(F.length(t), F.lit(1))), lambda i: F.concat(F.substring(t, F.lit(1), i - 1), F.substring(t, i + 1, F.length(t))))
    ring = F.array(text)
    every = ring
    for _ in range(most):
        ring = F.array_distinct(F.flatten(F.transform(ring, one)))
        every = F.array_union(every, ring)
    return every


def jaccard(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


def edit_similarity(a: Column, b: Column, most: int) -> Column:
    """1 - distance / longer length; null beyond `most` edits."""
    d = F.levenshtein(a, b, most)
    return F.when(d >= 0, 1 - d / F.greatest(F.length(a), F.length(b), F.lit(1)))


def containment(a: Column, b: Column) -> Column:
    """Shorter by longer length where one holds the other, else 0."""
    la, lb = F.length(a), F.length(b)
    return F.when(F.contains(a, b) | F.contains(b, a), F.least(la, lb) / F.greatest(la, lb, F.lit(1))).otherwise(0.0)
