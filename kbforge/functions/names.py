"""Names, ratios and tokens as expressions that stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MILLION = 1_000_000


def name_key(name: Column) -> Column:
    """Lower case, without a category prefix, blanks collapsed: what two spellings of a name share."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(name), r"^category:", ""), r"\s+", " "))


def ppm(part: Column, whole: Column) -> Column:
    """part of whole in millionths, rounded down; 0 if there is no whole."""
    return F.when(whole > 0, F.floor(F.lit(MILLION).cast("long") * part / whole)).otherwise(0).cast("long")


def tokens(text: Column) -> Column:
    """Words of letters and digits, in lower case."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda x: x != "")


def ngrams(words: Column, most: int) -> Column:
    """start (from 1), n and gram of all runs of 1 to most words."""
    size = F.size(words)

    def of(n: int) -> Column:
        at = F.when(size >= n, F.sequence(F.lit(1), size - n + 1)).otherwise(F.array().cast("array<int>"))
        return F.transform(at, lambda i: F.struct(i.alias("start"), F.lit(n).alias("n"), F.array_join(F.slice(words, i, n), " ").alias("gram")))

    return F.flatten(F.array(*[of(n) for n in range(1, most + 1)]))


def name_similarity(parent: Column, child: Column) -> Column:
    """How much a child's name looks like a part of its parent's kind, in millionths: the first rule that fires."""
    p, c = name_key(parent), name_key(child)
    pt, ct = F.split(p, " "), F.split(c, " ")
    singular = lambda x: F.regexp_replace(x, "s$", "")
    both = F.size(F.array_intersect(pt, ct))
    every = F.size(F.array_union(pt, ct))
    started = F.lit(False)
    for word in ("of", "in", "from", "for"):
        started = started | F.startswith(c, F.concat(p, F.lit(f" {word} ")))
    return (
        F.when(F.startswith(c, F.concat(p, F.lit(" by "))), 1_000_000)
        .when(started, 900_000)
        .when(singular(F.element_at(pt, -1)) == singular(F.element_at(ct, -1)), 800_000)
        .when(both == F.size(F.array_distinct(pt)), 600_000)
        .when(both > 0, F.floor(500_000 * both / every))
        .otherwise(0)
        .cast("long")
    )
