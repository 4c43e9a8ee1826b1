"""Mixing sources to target weights by pivotal dependent rounding.

Each source has a target number of words; a document of it is copied target / source size times on
average, so floor of that for certain and one more with the fractional probability. Two documents of a
source with fractional probabilities trade expected words, in a random direction that keeps both
expectations, until one of them is decided; a group of documents therefore ends with at most one that is
undecided, and the words taken differ from the expectation by less than that document. The undecided
ones meet again in the next level of a tree, until each source has one at most, which takes the nearer side.
Longer documents trade first, so that the last one is mostly short; a source misses its target by at
most half of its last document.

Draws and groups follow from a document's id and text (and its number among equal rows), so rows without id spread over
the groups like others, and reruns agree whatever the layout.

Defined cases: a null text has size 0 and is never taken; a null source is a source, the last one; rows
that repeat are documents of their own that are decided one by one; an empty table gives an empty one.
Only doc_id, text and source are read; other columns pass by name untouched in `mixed`, whose own names begin with two
underscores.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from kbforge.llm.tables import word_count, written

#: Weights of the sources in order of their code points, repeated.
WEIGHTS = (3.0, 1.0, 2.0)
SHARE, MOST = 1.5, 2.0
#: Documents of a group of the first level, groups of a level that meet in one of the next, and groups of a task.
GROUP, ARITY, CELLS = 64, 64, 256
_EPS = 1e-9


def targets(sizes: list[int], share: float = SHARE, most: float = MOST, weights: tuple[float, ...] = WEIGHTS) -> list[float]:
    """Words wanted of each source: by weight, but none above its cap; what a cap cuts off is shared by the others."""
    w = [weights[i % len(weights)] for i in range(len(sizes))]
    out, free, left = [0.0] * len(sizes), [i for i, s in enumerate(sizes) if s > 0], share * sum(sizes)
    while free:
        unit = left / sum(w[i] for i in free)
        full = [i for i in free if unit * w[i] > most * sizes[i]]
        if not full:
            for i in free:
                out[i] = unit * w[i]
            break
        for i in full:
            out[i] = most * sizes[i]
            left -= out[i]
        free = [i for i in free if i not in full]
    return out


def round_group(size: np.ndarray, p: np.ndarray, tag: np.ndarray, salt: int, last: bool) -> np.ndarray:
    """Decides all fractional p (in the order given) but one, keeping the sum of size * p. last: that one too.

    The draws depend on the documents alone, so that a task that runs again draws the same."""
    p = p.astype(float).copy()
    rng = np.random.default_rng([salt, len(p), *(int(x) & 0xFFFFFFFF for x in tag[:4])])
    open_ = -1
    for i in range(len(p)):
        if not _EPS < p[i] < 1 - _EPS:
            p[i] = round(p[i])
            continue
        if open_ < 0:
            open_ = i
            continue
        a, b = open_, i
        # words that can move from a to b, and from b to a, before one of the two is decided
        to_b = min(p[a] * size[a], (1 - p[b]) * size[b])
        to_a = min(p[b] * size[b], (1 - p[a]) * size[a])
        move = to_b if rng.random() * (to_a + to_b) < to_a else -to_a
        p[a] -= move / size[a]
        p[b] += move / size[b]
        for x in (a, b):
            if p[x] < _EPS or p[x] > 1 - _EPS:
                p[x] = round(p[x])
        rest = [x for x in (a, b) if 0 < p[x] < 1]
        open_ = rest[0] if rest else -1
    if last and open_ >= 0:
        p[open_] = float(p[open_] >= 0.5)
    return p


def _level(salt: int, last: bool):
    """Decides each group of a partition that is sorted by group; a group may begin in one batch and end in a later one."""

    def decided(rows: pa.Table) -> pa.RecordBatch:
        p = round_group(rows["size"].to_numpy(), rows["p"].to_numpy(), rows["tag"].to_numpy(), salt, last)
        return rows.set_column(rows.schema.get_field_index("p"), "p", pa.array(p)).combine_chunks().to_batches()[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: list[pa.RecordBatch] = []
        now: tuple[int, int] | None = None
        for batch in batches:
            at, cell = batch.column("at").to_numpy(), batch.column("cell").to_numpy()
            cuts = np.flatnonzero((at[1:] != at[:-1]) | (cell[1:] != cell[:-1])) + 1
            for a, b in zip([0, *cuts], [*cuts, len(at)], strict=True):
                if a == b:
                    continue
                own = (int(at[a]), int(cell[a]))
                if own != now and open_:
                    yield decided(pa.Table.from_batches(open_))
                    open_ = []
                now = own
                open_.append(batch.slice(a, b - a))
        if open_:
            yield decided(pa.Table.from_batches(open_))

    return run


def plan(docs: DataFrame, share: float = SHARE, most: float = MOST, weights: tuple[float, ...] = WEIGHTS, seed: int = 7) -> DataFrame:
    """Copies of each row of docs: doc_id, source, size, source_size, target, copies. Reruns agree.

    The totals of the sources come to the driver; their number is that of distinct sources, not of documents."""
    spark = docs.sparkSession
    key = [F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), F.xxhash64("text").alias("mark")]
    # equal rows are one with a count until they are dealt: so the k-th of them is the same in every run
    sized = written(docs.select(*key).groupBy("doc_id", "source", "size", "mark").agg(F.count(F.lit(1)).alias("rows")))
    totals = sorted(sized.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).alias("words"), F.sum("rows").alias("docs")).collect(), key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-32-be")))
    wanted = targets([r["words"] for r in totals], share, most, weights)
    n_docs = sum(r["docs"] for r in totals)
    schema = "at int, source string, source_size long, target double, base int, frac double"
    made = []
    for k, (r, t) in enumerate(zip(totals, wanted, strict=True)):
        rate = t / r["words"] if r["words"] else 0.0
        base = min(math.floor(rate + _EPS), int(most))
        frac = rate - base
        made.append((k, r["source"], r["words"], float(t), base, frac if frac > _EPS else 0.0))
    rates = spark.createDataFrame(made, schema)
    rated = sized.join(F.broadcast(rates), sized["source"].eqNullSafe(rates["source"])).drop(rates["source"])
    buckets = max(1, math.ceil(n_docs / GROUP))
    rated = rated.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows"))))
    rows = rated.select("at", "doc_id", "mark", "size", F.when(F.col("size") > 0, F.col("frac")).otherwise(0.0).alias("p"), F.xxhash64("doc_id", "mark", "k", "at", F.lit(seed)).alias("tag"))
    # whole rates need no rounding
    todo = rows.where("p > 0")
    out_schema = "at int, doc_id long, mark long, size long, p double, tag long, cell long"
    parts: list[DataFrame] = []
    level = 0
    while True:
        todo = todo.select("at", "doc_id", "mark", "size", "p", "tag", F.pmod(F.xxhash64("tag", F.lit(seed + 1)) if level == 0 else F.xxhash64("cell"), F.lit(buckets)).alias("cell"))
        last = buckets == 1
        dealt = todo.repartition(max(1, buckets // CELLS), "at", "cell").sortWithinPartitions("at", "cell", F.desc("size"), "tag", "doc_id", "mark")
        decided = written(dealt.mapInArrow(_level(seed + level, last), out_schema))
        parts.append(decided.where("p <= 0 or p >= 1"))
        if last:
            break
        todo, buckets, level = decided.where("p > 0 and p < 1"), math.ceil(buckets / ARITY), level + 1
    chosen = parts[0]
    for x in parts[1:]:
        chosen = chosen.unionByName(x)
    fixed = rows.where("p <= 0").select("at", "doc_id", "mark", "size", "p")
    every = chosen.select("at", "doc_id", "mark", "size", "p").unionByName(fixed)
    r = F.broadcast(rates)
    return every.join(r, "at").select("doc_id", "source", "mark", "size", "source_size", "target", (F.when(F.col("size") > 0, F.col("base") + F.round("p").cast("int")).otherwise(0)).alias("copies"))


def mixed(docs: DataFrame, share: float = SHARE, most: float = MOST, weights: tuple[float, ...] = WEIGHTS, seed: int = 7) -> DataFrame:
    """docs with each row as often as the mix takes it. Rows that share id, source and text share their copies, the first ones
    one more where these don't go up evenly."""
    copies = plan(docs, share, most, weights, seed)
    per = written(copies.groupBy("doc_id", "source", "mark").agg(F.sum("copies").cast("long").alias("__copies"), F.count(F.lit(1)).alias("__rows")).where("__copies > 0"))
    same = lambda a, b: a["doc_id"].eqNullSafe(b["doc_id"]) & a["source"].eqNullSafe(b["source"]) & (a["__mark"] == b["mark"])
    left = docs.withColumns({"__mark": F.xxhash64("text"), "__part": F.spark_partition_id()})
    joined = left.join(per, same(left, per)).select(*[left[c] for c in docs.columns], "__mark", "__part", "__copies", "__rows")
    even = joined.where("__copies % __rows = 0").select(*docs.columns, (F.col("__copies") / F.col("__rows")).cast("int").alias("__n"))
    # the others are numbered within their key, by parts of the table, so that no task holds all rows of a key
    uneven = written(joined.where("__copies % __rows <> 0"))
    key = ["doc_id", "source", "__mark"]
    in_order = Window.partitionBy(*key).orderBy("__part")
    before = uneven.groupBy(*key, "__part").agg(F.count(F.lit(1)).alias("__c")).withColumn("__before", F.sum("__c").over(in_order) - F.col("__c")).withColumnsRenamed({c: f"__k_{c}" for c in [*key, "__part"]})
    met = uneven["doc_id"].eqNullSafe(before["__k_doc_id"]) & uneven["source"].eqNullSafe(before["__k_source"]) & (uneven["__mark"] == before["__k___mark"]) & (uneven["__part"] == before["__k___part"])
    at = F.row_number().over(Window.partitionBy(*key, "__part").orderBy(F.lit(0))) + F.col("__before")
    numbered = uneven.join(before, met).withColumn("__at", at)
    more = numbered.select(*docs.columns, (F.floor(F.col("__copies") / F.col("__rows")) + (F.col("__at") <= F.col("__copies") % F.col("__rows")).cast("int")).cast("int").alias("__n")).where("__n > 0")
    return even.unionByName(more).select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("__n"))).alias("__k")).drop("__k")
