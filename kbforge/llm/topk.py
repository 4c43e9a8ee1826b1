"""Exact top-k inner products by norm-bucketed retrieval.

Vectors are dealt to ranges of length, longest first, and a range to buckets of bounded size. The bucket of the longest vectors
gives every query a first threshold: the k-th best score so far. The threshold over (query length x longest length of
a bucket) is the cosine that a vector of the bucket needs; above 1 no vector of the bucket can enter, and a block of queries of
which none can gain doesn't meet the bucket at all. Buckets are looked at in waves, each WAVE times as many as all before, and
every wave raises the thresholds for the next.

Within a bucket each query chooses by its needed cosine: a high one makes coordinate pruning pay (the unit vectors must lie in a
narrow range at the query's largest coordinates), a low one only length pruning (a vector must be long enough, and the
bucket is in order of length). Only what is left is verified by its integer product: coordinate pruning gathers the
survivors, and queries with length pruning of about the same reach share one product over the head of the bucket.
Buckets and queries are blocks of bounded size, and a query keeps k rows of each wave at most, so no task holds more than two blocks.

Defined cases: a vector that is null or holds a null or a value that isn't finite takes no part, nor does one without id; one
that is shorter than another counts as padded with zeros; rows that repeat an id are candidates each, none of them for a query of
that id, and a query that repeats is answered once; other columns are not read; an empty table gives none.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from kbforge.llm.tables import batch_rows, written

#: Vectors in a bucket and queries in a block, and how many times as many buckets a wave has as all before.
BUCKET, BLOCK, WAVE = 8192, 1024, 8
#: Needed cosines from here on are pruned by coordinates, below by length; coordinates looked at; queries of one product.
COSINE, FOCUS, TOGETHER = 0.6, 4, 64
_NONE = -(2**62)


def _kept(score: np.ndarray, ids: np.ndarray, floor: int, own: int, k: int) -> np.ndarray:
    """Places of the k best scores that reach the floor, but for the query's own id: by falling score, then id."""
    at = np.flatnonzero((score >= floor) & (ids != own))
    if len(at) > k:
        least = np.partition(score[at], len(at) - k)[len(at) - k]
        at = at[score[at] >= least]
    return at[np.lexsort((ids[at], -score[at]))[:k]]


def best(q: np.ndarray, q_id: np.ndarray, v: np.ndarray, v_id: np.ndarray, floor: np.ndarray, k: int, seen: list[int] | None = None) -> list[tuple[int, int, int]]:
    """(row of q, id, score) of the k best of v for each query whose score reaches the query's floor.

    v is in falling order of length. A floor is a score that k vectors elsewhere are known to reach. seen gathers how many
    products were made."""
    out: list[tuple[int, int, int]] = []
    dim = min(q.shape[1], v.shape[1])
    v_len, q_len = (np.sqrt((x.astype(float) ** 2).sum(1)) for x in (v, q))
    unit: np.ndarray | None = None
    # sums of whole numbers below 2^53 are exact in floating point, which is faster
    exact = float(np.abs(v).max(initial=0)) * float(np.abs(q).max(initial=0)) * dim < 2**52
    a, b = (q[:, :dim].astype(float), v[:, :dim].astype(float)) if exact else (q[:, :dim], v[:, :dim])
    by_length: list[tuple[int, int]] = []
    for i in range(len(q)):
        if q_len[i] and len(v) and v_len[0]:
            need = floor[i] / (q_len[i] * v_len[0])
        else:
            need = -math.inf if floor[i] <= 0 else math.inf
        if need > 1 + 1e-9:
            continue
        if need < COSINE:
            reach = len(v) if floor[i] <= 0 else int(np.searchsorted(-v_len, -(floor[i] / q_len[i]) * (1 - 1e-9), "right"))
            by_length.append((reach, i))
            continue
        if unit is None:
            unit = v / np.maximum(v_len, 1e-300)[:, None]
        at, u = np.arange(len(v)), q[i] / q_len[i]
        for f in np.argsort(-np.abs(u[:dim]))[:FOCUS]:
            # with cosine c to u, coordinate f of the unit vector lies within u_f c +- sqrt((1-u_f^2)(1-c^2)), c from need to 1
            slack = math.sqrt(max(0.0, (1 - u[f] ** 2) * (1 - need**2))) + 1e-9
            low, high = min(u[f] * need, u[f]) - slack, max(u[f] * need, u[f]) + slack
            x = unit[at, f]
            at = at[(x >= low) & (x <= high)]
        score = (b[at] @ a[i]).astype(np.int64)
        if seen is not None:
            seen.append(len(at))
        out += [(i, int(v_id[at[j]]), int(score[j])) for j in _kept(score, v_id[at], floor[i], q_id[i], k)]
    by_length.sort()
    for begin in range(0, len(by_length), TOGETHER):
        some = by_length[begin : begin + TOGETHER]
        reach, rows = some[-1][0], [i for _, i in some]
        scores = (a[rows] @ b[:reach].T).astype(np.int64)
        if seen is not None:
            seen.append(scores.size)
        for (own, i), score in zip(some, scores, strict=True):
            out += [(i, int(v_id[j]), int(score[j])) for j in _kept(score[:own], v_id[:own], floor[i], q_id[i], k)]
    return out


def _searched(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple[int, int, int]] = []
            for x in batch.to_pylist():
                q_id, v_id = np.frombuffer(x["q_ids"], "<i8"), np.frombuffer(x["ids"], "<i8")
                q, v = (np.frombuffer(x[c], "<i8").reshape(len(ids), -1) for c, ids in (("q_rows", q_id), ("rows", v_id)))
                rows += [(int(q_id[i]), y, s) for i, y, s in best(q, q_id, v, v_id, np.frombuffer(x["floors"], "<i8"), k)]
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], pa.int64()) for c in range(3)], names=["query_id", "vec_id", "score"])

    return run


_BLOCK = "block long, longest double, ids binary, rows binary"


def _blocks(most: int):
    """Blocks of rows (id, x, n2) that come in order, of so many rows at most."""

    def block(serial: int, ids: list[int], xs: list[list[int]]) -> pa.RecordBatch:
        m = np.zeros((len(xs), max(1, max(len(x) for x in xs))), np.int64)
        for r, x in zip(m, xs, strict=True):
            r[: len(x)] = x
        longest = float(np.sqrt((m.astype(float) ** 2).sum(1)).max())
        values = ((serial, pa.int64()), (longest, pa.float64()), (np.array(ids, "<i8").tobytes(), pa.binary()), (m.astype("<i8").tobytes(), pa.binary()))
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in values], names=["block", "longest", "ids", "rows"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        xs: list[list[int]] = []
        serial = TaskContext.get().partitionId() << 32
        for batch in batches:
            ids += batch.column("id").to_pylist()
            xs += batch.column("x").to_pylist()
            while len(ids) >= most:
                yield block(serial, ids[:most], xs[:most])
                ids, xs, serial = ids[most:], xs[most:], serial + 1
        if ids:
            yield block(serial, ids, xs)

    return run


def _floors(queries: DataFrame, found: DataFrame | None, k: int) -> DataFrame:
    """The blocks of queries with the floor of each query, and the least of these."""
    if found is None:
        floors = F.transform("order", lambda _: F.lit(_NONE).cast("long"))
        return queries.withColumn("floors", floors).withColumn("least", F.lit(_NONE).cast("long"))
    kth = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("low")).where(F.col("n") >= k)
    each = queries.select("q_block", F.posexplode("order").alias("at", "query_id")).join(kth, "query_id", "left")
    floors = each.groupBy("q_block").agg(F.array_sort(F.collect_list(F.struct("at", F.coalesce("low", F.lit(_NONE)).alias("f")))).alias("fs"))
    floors = floors.select("q_block", F.transform("fs", lambda x: x["f"]).alias("floors"))
    return queries.join(floors, "q_block").withColumn("least", F.array_min("floors"))


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The floors of each block as bytes."""
    for batch in batches:
        cells = pa.array([np.array(x, "<i8").tobytes() for x in batch.column("floors").to_pylist()], pa.binary())
        yield batch.set_column(batch.schema.get_field_index("floors"), "floors", cells)


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20) -> DataFrame:
    """query_id, rank, vec_id, score for each row of queries (id, x) against vectors (id, x), x arrays of integers.

    An id of queries is that of the vector itself, which is no candidate of its own."""
    spark = vectors.sparkSession
    n2 = F.aggregate("x", F.lit(0).cast("long"), lambda a, y: a + y * y)
    sized = written(vectors.select("id", "x", n2.alias("n2")))
    ranges = max(1, math.ceil(sized.count() / BUCKET))
    with batch_rows(spark, BUCKET):
        # ranges of length, of equal lengths by id
        ordered = sized.repartitionByRange(ranges, F.desc("n2"), "id").sortWithinPartitions(F.desc("n2"), "id")
        v = written(ordered.mapInArrow(_blocks(BUCKET), _BLOCK))
        asked = queries.select("id", "x").dropDuplicates(["id"]).repartition(max(1, math.ceil(queries.count() / BLOCK)), "id")
        q = written(asked.sortWithinPartitions("id").mapInArrow(_blocks(BLOCK), _BLOCK))
    q = q.select(F.col("block").alias("q_block"), F.col("longest").alias("q_longest"), F.col("ids").alias("q_ids"), F.col("rows").alias("q_rows"))
    with batch_rows(spark, 64):
        in_order = q.select("q_block", "q_ids").mapInArrow(_unpacked, "q_block long, order array<long>")
        order = written(in_order)
    # a wave is a range of ranks of the buckets, longest first: the metadata alone is ranked
    rank = F.row_number().over(Window.orderBy(F.desc("longest"), "block"))
    ranked = written(v.select("block", "longest").withColumn("rank", rank))
    buckets = ranked.count()
    found, begin, end = None, 0, 1
    best_first = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("vec_id").asc())
    while begin < max(1, buckets):
        floors = _floors(order, found, k).drop("order")
        pairs = floors.join(q.select("q_block", "q_longest"), "q_block").join(
            ranked.where((F.col("rank") > begin) & (F.col("rank") <= end)), (F.col("least") <= 0) | (F.col("least") <= F.col("q_longest") * F.col("longest") * (1 + 1e-9))
        )
        with batch_rows(spark, 4):
            bound = pairs.select("q_block", "block", "floors").mapInArrow(_packed, "q_block long, block long, floors binary")
            both = bound.join(q.select("q_block", "q_ids", "q_rows"), "q_block").join(v.select("block", "ids", "rows"), "block")
            new = both.select("q_ids", "q_rows", "ids", "rows", "floors").mapInArrow(_searched(k), "query_id long, vec_id long, score long")
            every = new if found is None else found.unionByName(new)
            found = written(every.withColumn("rank", F.row_number().over(best_first)).where(F.col("rank") <= k).drop("rank"))
        begin, end = end, end + WAVE * end
    return found.withColumn("rank", F.row_number().over(best_first).cast("int")).select("query_id", "rank", "vec_id", "score")


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        orders = [np.frombuffer(x, "<i8").tolist() for x in batch.column("q_ids").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("q_block"), pa.array(orders, pa.list_(pa.int64()))], names=["q_block", "order"])


def quantized(embeddings: DataFrame, scale: int = 64) -> DataFrame:
    """id and x, floor(scale * component) as integers, of the vectors that have an id and are whole and finite."""
    e = embeddings.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("e"))
    whole = e.where(F.col("id").isNotNull() & F.col("e").isNotNull() & ~F.exists("e", lambda y: y.isNull() | F.isnan(y) | (F.abs(y) == F.lit(float("inf")))))
    return whole.select("id", F.transform("e", lambda y: F.floor(y * scale)).alias("x"))
