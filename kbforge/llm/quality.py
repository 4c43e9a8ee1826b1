"""Quality rules: fixed base rules, then robust multivariate outliers for each language and source.

A document's statistics are transformed to a vector; for each (lang, source) the minimum covariance
determinant estimate of centre and scatter is found by concentration steps from two starts, the coordinate-wise
median and spread, and the plain mean and covariance: each step keeps the share COVER of the rows nearest to the current
estimate (by Mahalanobis distance) and takes mean and covariance of these. Of the two ends the one of the smaller
determinant counts, and mean and covariance of all rows near to it are the last estimate. Every
step is an aggregate over all rows; only sums travel. A document whose squared distance exceeds the
chi-square quantile is rejected.

Statistics that are the same for most documents (no symbols, no repeats) would give a scatter of zero;
FLOOR, a least standard deviation for each statistic, keeps small differences from counting as outliers.
A group of fewer than SMALL documents takes the estimate over its language, then that over all.

Defined cases: a null text has no words and fails the base rules; null lang or source form groups of
their own; a statistic is always finite; an empty table gives none. Only documents that pass the base
rules enter the estimates. Rows keep their other columns in `filtered`.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.llm.spans import Texts, by_bytes, mix, windows
from kbforge.llm.tables import batch_rows, drop, written

WINDOW, LEAST_WORDS, REPEAT_PERCENT = 8, 20, 30
#: Share of the rows in the covariance, steps, and smallest group that has an estimate of its own.
COVER, STEPS, SMALL = 0.75, 4, 200
#: Upper tail of the chi-square distribution beyond which a document is left out of the last estimate, and is rejected.
NEAR, TAIL = 0.025, 1e-9
STATS = ("z_words", "z_length", "z_symbols", "z_lines", "z_repeats", "z_distinct", "z_alpha", "z_line_words")
#: Least standard deviations, in the units of the transformed statistics.
FLOOR = (1.5, 0.12, 0.04, 0.10, 0.10, 0.10, 0.05, 0.8)
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
_ALPHA = np.zeros(256, bool)
_ALPHA[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
_COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_distinct", "n_alpha")


def _sums(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(flags, dtype=np.int64)))
    return total[at[1:]] - total[at[:-1]]


def _later_equals(keys: np.ndarray) -> np.ndarray:
    """Whether an earlier item has the same key."""
    out = np.zeros(len(keys), bool)
    if len(keys):
        order = np.argsort(keys, kind="stable")
        same = keys[order][1:] == keys[order][:-1]
        out[order[1:][same]] = True
    return out


def measure(texts: pa.Array) -> dict[str, np.ndarray]:
    """The counts of each text."""
    t = Texts(texts)
    begin, end, first = t.words()
    h = t.hashes(begin, end)
    owner = np.repeat(np.arange(t.n), np.diff(first))
    chars = (t.data & 0xC0) != 0x80
    in_words = np.concatenate(([0], np.cumsum(chars, dtype=np.int64)))
    lengths = in_words[end] - in_words[begin]
    salt = mix(np.arange(t.n, dtype=np.uint64) + np.uint64(99))
    w, at = windows(h, first, WINDOW)
    full = np.diff(first) >= WINDOW
    w_owner = np.repeat(np.arange(t.n), np.diff(at))
    keys = w ^ salt[w_owner]
    uniq, inverse, n = np.unique(keys, return_inverse=True, return_counts=True)
    again = (n[inverse] > 1) & full[w_owner]
    cover = np.zeros(len(h) + 1, np.int64)
    starts = np.arange(len(w)) - at[w_owner] + first[w_owner]
    np.add.at(cover, starts[again], 1)
    np.add.at(cover, np.minimum(starts[again] + WINDOW, len(h)), -1)
    repeated = np.cumsum(cover)[:-1] > 0
    lb, le, lf = t.lines()
    has = np.searchsorted(begin, le) > np.searchsorted(begin, lb)
    l_owner = np.repeat(np.arange(t.n), np.diff(lf))
    lh = t.hashes(lb[has], le[has]) ^ salt[l_owner[has]]
    dup = np.zeros(len(lb), bool)
    dup[np.flatnonzero(has)] = _later_equals(lh)
    return {
        "n_words": np.diff(first), "word_chars": _sums(lengths, first),
        "n_symbols": _sums(_SYMBOL[t.data], t.at), "n_dup_lines": _sums(dup, lf), "n_repeat_words": _sums(repeated, first), "n_lines": _sums(has, lf),
        "n_distinct": _sums(~_later_equals(h ^ salt[owner]), first), "n_alpha": _sums(_ALPHA[t.data] & chars, t.at),
    }


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in by_bytes(batches, -1):
        got = measure(batch.column(batch.num_columns - 1))
        yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *(pa.array(got[c].astype(np.int64)) for c in _COUNTS)], names=[*batch.schema.names[:-1], *_COUNTS])


def statistics(docs: DataFrame, *keep) -> DataFrame:
    """The kept columns, lang, source, the counts, base_failed and the transformed statistics of each row."""
    rows = docs.select(*keep, F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("text").cast("string").alias("__text"))
    schema = rows.drop("__text").schema
    for c in _COUNTS:
        schema = schema.add(c, "long")
    out = rows.mapInArrow(_measured, schema)
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    per = lambda c: F.sqrt(F.col(c) / n)
    z = {
        "z_words": F.log1p(F.col("n_words").cast("double")), "z_length": F.log1p(F.col("word_chars") / n), "z_symbols": per("n_symbols"), "z_lines": F.sqrt(F.col("n_dup_lines") / F.greatest("n_lines", F.lit(1))), "z_repeats": per("n_repeat_words"),
        "z_distinct": per("n_distinct"), "z_alpha": F.col("n_alpha") / F.greatest("word_chars", F.lit(1)), "z_line_words": F.log1p(n / F.greatest("n_lines", F.lit(1))),
    }
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    return out.withColumn("base_failed", failed).withColumns(z)


def _survival(df: int, x: float) -> float:
    if df % 2 == 0:
        return math.exp(-x / 2) * sum((x / 2) ** i / math.factorial(i) for i in range(df // 2))
    return math.erfc(math.sqrt(x / 2)) + math.exp(-x / 2) * sum((x / 2) ** (i + 0.5) / math.gamma(i + 1.5) for i in range((df - 1) // 2))


def _chi2(df: int, tail: float) -> float:
    """Upper quantile of the chi-square distribution, by bisection of its survival function."""

    low, high = 0.0, 1000.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if _survival(df, mid) > tail else (low, mid)
    return high


#: Estimates are made of each source of a language (level 0), each language (1) and all (2) at once.
_BY = ("level", "lang", "source")
_KEYS = "level int, lang string, source string"
#: Groups whose sums a task holds before it hands them on.
HELD = 4096


def _matrix(batch: pa.RecordBatch, name: str) -> np.ndarray:
    """A column of lists of one length, a row for each."""
    return batch.column(name).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)


def _codes(batch: pa.RecordBatch) -> np.ndarray:
    """A number for each row, which the rows of its group in the batch share."""
    code = batch.column("level").to_numpy(zero_copy_only=False).astype(np.int64)
    for c in ("lang", "source"):
        coded = batch.column(c).dictionary_encode("encode")
        code = code * (len(coded.dictionary) + 1) + coded.indices.to_numpy(zero_copy_only=False)
    return code


def _groups(batch: pa.RecordBatch, at: np.ndarray) -> list[tuple]:
    return list(zip(*(batch.column(c).take(pa.array(at)).to_pylist() for c in _BY), strict=True))


def _laid(groups: list[tuple], values: np.ndarray, name: str) -> pa.RecordBatch:
    """Groups with a list of numbers each."""
    keys = [pa.array([g[i] for g in groups], t) for i, t in enumerate((pa.int32(), pa.string(), pa.string()))]
    at = np.arange(len(groups) + 1, dtype=np.int32) * np.int32(values.shape[1])
    return pa.RecordBatch.from_arrays([*keys, pa.ListArray.from_arrays(pa.array(at), pa.array(np.ascontiguousarray(values).ravel()))], names=[*_BY, name])


def _distances(batch: pa.RecordBatch, d: int) -> np.ndarray:
    """Squared distances of the rows from each of their group's estimates (estimates x rows); of equal rows equal to the last bit.

    An estimate is a count, the centre, the upper half of the precision, and the logarithm of the scatter's determinant."""
    z, e = np.ascontiguousarray(_matrix(batch, "z").T), np.ascontiguousarray(_matrix(batch, "estimate").T)
    a, b = np.triu_indices(d)
    e = e.reshape(-1, 2 + d + len(a), batch.num_rows)
    diff = z - e[:, 1 : 1 + d]
    out = np.zeros((len(e), batch.num_rows))
    for k in range(len(a)):
        out += (1.0 if a[k] == b[k] else 2.0) * e[:, 1 + d + k] * diff[:, a[k]] * diff[:, b[k]]
    return out


def _far(d: int):
    """The distances of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                far = _distances(batch, d)
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in _BY), *map(pa.array, far)], names=[*_BY, *(f"d{i}" for i in range(len(far)))])

    return run


def _added(d: int, limit: float | None = None):
    """Count, sums and sums of products of each group's rows; with estimates once for each, of the rows within the limit or its limits."""
    a, b = np.triu_indices(d)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, np.ndarray] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            z = _matrix(batch, "z")
            terms = np.column_stack((np.ones(len(z)), z, z[:, a] * z[:, b]))
            if "estimate" in batch.schema.names:
                near = _distances(batch, d) <= (_matrix(batch, "limits").T if limit is None else limit)
                terms = np.hstack([terms * x[:, None] for x in near])
            code = _codes(batch)
            order = np.argsort(code, kind="stable")
            at = np.flatnonzero(np.diff(code[order], prepend=-1))
            for group, total in zip(_groups(batch, order[at]), np.add.reduceat(terms[order], at, axis=0), strict=True):
                held[group] = held[group] + total if group in held else total
            if len(held) > HELD:
                yield _laid(list(held), np.array(list(held.values())), "sums")
                held = {}
        if held:
            yield _laid(list(held), np.array(list(held.values())), "sums")

    return run


def _solve(floors: tuple[float, ...], cover: float):
    """Adds the sums of each group, which come in order of the groups, and turns them into estimates, scaled to be consistent."""
    d = len(floors)
    a, b = np.triu_indices(d)
    inside = 1.0
    if cover < 1:
        # share of the variance that the inner part of a normal has
        inside = (1 - _survival(d + 2, _chi2(d, 1 - cover))) / cover

    def solved(groups: list[tuple], sums: np.ndarray) -> pa.RecordBatch:
        some = np.flatnonzero(sums[:, :: 1 + d + len(a)].any(1))
        s = sums[some].reshape(len(some), -1, 1 + d + len(a))
        n = s[:, :, :1]
        mean = s / np.maximum(n, 1)
        centre = mean[:, :, 1 : 1 + d]
        cov = np.empty((*centre.shape, d))
        cov[:, :, a, b] = cov[:, :, b, a] = mean[:, :, 1 + d :]
        cov = (cov - centre[..., :, None] * centre[..., None, :]) / inside
        # a spread below its floor is raised to it
        at = np.arange(d)
        cov[..., at, at] = np.maximum(cov[..., at, at], np.square(floors))
        log_det = np.where(n[..., 0] > 0, np.linalg.slogdet(cov)[1], np.inf)
        made = np.concatenate((n, centre, np.linalg.inv(cov)[..., a, b], log_det[..., None]), axis=2)
        return _laid([groups[i] for i in some], made.reshape(len(some), s.shape[1] * made.shape[2]), "estimate")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_group, so_far = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            at = np.flatnonzero(np.diff(_codes(batch), prepend=-1))
            groups, sums = _groups(batch, at), np.add.reduceat(_matrix(batch, "sums"), at, axis=0)
            if groups[0] == open_group:
                sums[0] += so_far
            elif open_group is not None:
                groups, sums = [open_group, *groups], np.vstack((so_far, sums))
            # the last group may go on
            open_group, so_far = groups[-1], sums[-1]
            if len(groups) > 1:
                yield solved(groups[:-1], sums[:-1])
        if open_group is not None:
            yield solved([open_group], so_far[None])

    return run


def _starts(floors: tuple[float, ...]):
    """The two first estimates of each group: by its quartiles, and the one that it has."""
    d = len(floors)
    a, b = np.triu_indices(d)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                q, plain = _matrix(batch, "quartiles").reshape(-1, d, 3), _matrix(batch, "estimate")
                spread = np.maximum((q[:, :, 2] - q[:, :, 0]) / 1.349, floors)
                precision = np.where(a == b, 1 / np.square(spread[:, a]), 0.0)
                log_det = 2 * np.log(spread).sum(1, keepdims=True)
                yield _laid(_groups(batch, np.arange(len(q))), np.hstack((plain[:, :1], q[:, :, 1], precision, log_det, plain)), "estimate")

    return run


def _least(d: int):
    """Of the estimates of each group the one of the smallest determinant."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                e = _matrix(batch, "estimate").reshape(batch.num_rows, -1, 2 + d + d * (d + 1) // 2)
                at = np.arange(len(e))
                yield _laid(_groups(batch, at), e[at, e[:, :, -1].argmin(1)], "estimate")

    return run


def _opened(d: int):
    """Estimates as count, centre and whole precision."""
    a, b = np.triu_indices(d)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                e = _matrix(batch, "estimate")
                precision = np.empty((len(e), d, d))
                precision[:, a, b] = precision[:, b, a] = e[:, 1 + d : -1]
                lists = [pa.array(x.tolist(), pa.list_(pa.float64())) for x in (e[:, 1 : 1 + d], precision.reshape(len(e), d * d))]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in _BY), pa.array(e[:, 0].astype(np.int64)), *lists], names=[*_BY, "n", "centre", "precision"])

    return run


def _distance(names: tuple[str, ...]):
    d = len(names)
    diff = [F.col(c) - F.element_at("centre", i + 1) for i, c in enumerate(names)]
    # the precision is symmetric
    return sum((diff[i] * (F.element_at("precision", i * d + i + 1) * diff[i] + sum((2 * F.element_at("precision", i * d + j + 1) * diff[j] for j in range(i + 1, d)), F.lit(0.0))) for i in range(d)), F.lit(0.0))


def _with(rows: DataFrame, of_group: DataFrame) -> DataFrame:
    e = of_group.withColumnsRenamed({c: f"__{c}" for c in _BY})
    return rows.join(e, [rows[c].eqNullSafe(e[f"__{c}"]) for c in _BY]).drop(*[f"__{c}" for c in _BY])


def _solved(rows: DataFrame, floors: tuple[float, ...], cover: float, limit: float | None = None) -> DataFrame:
    """An estimate from each group's rows; if these come with estimates one for each, from the rows within the limit or their limits."""
    sums = rows.mapInArrow(_added(len(floors), limit), f"{_KEYS}, sums array<double>").repartition(*_BY).sortWithinPartitions(*_BY)
    return written(sums.mapInArrow(_solve(floors, cover), f"{_KEYS}, estimate array<double>"))


def estimates(rows: DataFrame, names: tuple[str, ...] = STATS, floors: tuple[float, ...] = FLOOR, cover: float = COVER, steps: int = STEPS) -> DataFrame:
    """The minimum covariance determinant estimate of every (level, lang, source) of rows, reweighted.

    The steps from both starts are taken together. Distances and sums are made in tasks, so that a step is two small plans."""
    d = len(names)
    z = rows.select(*_BY, F.array(*names).alias("z"))
    quartiles = rows.groupBy(*_BY).agg(F.flatten(F.array(*[F.percentile_approx(c, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 1000) for c in names])).alias("quartiles"))
    now = written(_with(quartiles, _solved(z, floors, 1.0)).mapInArrow(_starts(floors), f"{_KEYS}, estimate array<double>"))
    for _ in range(steps):
        far = _with(z, now).mapInArrow(_far(d), f"{_KEYS}, d0 double, d1 double")
        limits = far.groupBy(*_BY).agg(F.array(*[F.percentile_approx(c, F.lit(cover), 1000) for c in ("d0", "d1")]).alias("limits"))
        before, limited = now, written(_with(limits, now))
        now = _solved(_with(z, limited), floors, cover)
        drop(before)
        drop(limited)
    # of the two the one of the smaller determinant
    least = now.mapInArrow(_least(d), f"{_KEYS}, estimate array<double>")
    last = _solved(_with(z, least), floors, 1 - NEAR, _chi2(d, NEAR))
    return written(last.mapInArrow(_opened(d), f"{_KEYS}, n long, centre array<double>, precision array<double>"))


def verdicts(docs: DataFrame, *keep, tail: float = TAIL, small: int = SMALL) -> DataFrame:
    """The kept columns, the counts, base_failed, d2 (squared distance; null if base_failed) and kept."""
    with batch_rows(docs.sparkSession, 1000):
        rows = written(statistics(docs, *keep))
    none = F.lit(None).cast("string")
    levels = F.array(*[F.struct(F.lit(i).alias("level"), lang.alias("lang"), source.alias("source")) for i, (lang, source) in enumerate(((F.col("lang"), F.col("source")), (F.col("lang"), none), (none, none)))])
    made = estimates(rows.where(~F.col("base_failed")).select(F.inline(levels), *STATS))
    own, lang, every = (made.where(F.col("level") == i).select(*[F.col(c).alias(f"e{i}_{c}") for c in ("lang", "source", "n", "centre", "precision")]) for i in range(3))
    joined = rows.join(own, rows["lang"].eqNullSafe(own["e0_lang"]) & rows["source"].eqNullSafe(own["e0_source"]), "left").join(lang, rows["lang"].eqNullSafe(lang["e1_lang"]), "left").join(F.broadcast(every), F.lit(True), "left")
    first = lambda x: F.when(F.col("e0_n") >= small, F.col(f"e0_{x}")).when(F.col("e1_n") >= small, F.col(f"e1_{x}")).otherwise(F.col(f"e2_{x}"))
    judged = joined.withColumn("centre", first("centre")).withColumn("precision", first("precision"))
    judged = judged.withColumn("d2", F.when(~F.col("base_failed"), _distance(STATS)))
    ok = ~F.col("base_failed") & F.coalesce(F.col("d2") <= _chi2(len(STATS), tail), F.lit(True))
    return judged.withColumn("kept", ok).select(*[x for x in rows.columns if x not in STATS], "d2", "kept")


def filtered(docs: DataFrame, tail: float = TAIL, small: int = SMALL) -> DataFrame:
    """The documents that are kept, as they were.

    A row is judged by its lang, source and text alone, so the verdicts of the rejected come back by a
    hash of these; equal rows share a verdict."""
    key = F.xxhash64(F.col("text"), F.col("lang"), F.col("source"), F.length("text"))
    rejected = verdicts(docs, key.alias("__key"), tail=tail, small=small).where(~F.col("kept")).select("__key").distinct()
    return docs.withColumn("__key", key).join(rejected, "__key", "left_anti").select(*docs.columns)
