"""URL rules looked up in a Bloom filter cascade instead of a join.

A rule is a host and a path; it fits its host and all subdomains where the path begins with the rule's.
The keys that a URL can meet are its host's suffixes, each with the path's prefixes of a length that
some rule has; the longest listed key wins. A cascade of Bloom filters tells listed keys from all other
keys of the corpus: level 1 holds the listed keys, level 2 the corpus keys that level 1 takes for listed,
level 3 the listed keys that level 2 takes for these, and so on until a level errs on no key. Over
that complete universe the answer is exact, and a page is judged where it lies, with no join or shuffle.

A filter's bits follow from the number of its keys, so what is broadcast is known before: 1.44 bits a
listed key and level beyond the first, and MAX_BYTES at most; beyond that `judge` raises ValueError
and asks for the rules in parts.

Defined cases: a null url or one without :// has an empty host and path, and no rule fits; no rules: all
is allowed; repeated rules count once, and a rule both allowed and blocked is blocked; an empty table
gives none. Rows keep their other columns, unless these bear a result's name.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kbforge.llm.spans import mix
from kbforge.llm.tables import written

MAX_BYTES = 256 << 20
#: (verdict, host, path)
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))


class Bloom:
    """A Bloom filter over 64-bit hashes."""

    def __init__(self, hashes: np.ndarray, rate: float, salt: int) -> None:
        n = max(1, len(hashes))
        self.bits = max(64, math.ceil(-n * math.log(rate) / math.log(2) ** 2))
        if self.bits > 8 * MAX_BYTES:
            raise ValueError(f"a level of {n} keys needs more than {MAX_BYTES} bytes; give the rules in parts")
        self.k, self.salt = max(1, round(-math.log2(rate))), salt
        self.words = np.zeros((self.bits + 7) // 8, np.uint8)
        for at in self._at(hashes):
            np.bitwise_or.at(self.words, at >> 3, (1 << (at & 7)).astype(np.uint8))

    def _at(self, hashes: np.ndarray) -> Iterator[np.ndarray]:
        h = mix(hashes.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15 * (self.salt + 1) & (2**64 - 1)))
        step = mix(h) | np.uint64(1)
        for i in range(self.k):
            yield ((h + np.uint64(i) * step) % np.uint64(self.bits)).astype(np.int64)

    def __contains__(self, hashes: np.ndarray) -> np.ndarray:
        raise TypeError("use has()")

    def has(self, hashes: np.ndarray) -> np.ndarray:
        out = np.ones(len(hashes), bool)
        for at in self._at(hashes):
            out &= (self.words[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool)
        return out


def listed(levels: list[Bloom], hashes: np.ndarray) -> np.ndarray:
    """Whether each key is listed: the parity of the first level that doesn't hold it."""
    out = np.zeros(len(hashes), bool)
    todo = np.arange(len(hashes))
    for k, level in enumerate(levels):
        todo = todo[level.has(hashes[todo])]
        out[todo] = k % 2 == 0
    return out


def _hashes(list_of: pa.Array) -> np.ndarray:
    return list_of.to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)


def _errs(levels):
    """Corpus keys, not listed, that all levels so far take for listed: each batch's distinct ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = np.unique(_hashes(batch.column(0).flatten()))
            h = h[~np.isin(h, levels.value[1])]
            yield pa.RecordBatch.from_arrays([pa.array(h[listed(levels.value[0], h)].view(np.int64))], names=["h"])

    return run


def build(keys: DataFrame, wanted: np.ndarray) -> list[Bloom]:
    """The cascade that tells the wanted keys from all others of the universe (column hs: arrays of hashes).

    A level's errors are gathered as distinct hashes; level 1 is made so that there are about as many of
    them as listed keys, whatever the size of the universe, and each later level halves them."""
    sc = keys.sparkSession.sparkContext
    universe = keys.select(F.sum(F.size("hs").cast("long"))).first()[0] or 0
    rate = min(0.5, max(1, len(wanted)) / (math.sqrt(2) * max(1, universe)))
    levels = [Bloom(wanted, rate, 0)]
    inside, outside = wanted, None
    while True:
        if len(levels) % 2:  # who of the universe is wrongly taken for listed
            if outside is None:
                shared = sc.broadcast((levels, wanted))
                outside = np.array([r["h"] for r in keys.select("hs").mapInArrow(_errs(shared), "h long").distinct().collect()], np.int64).view(np.uint64)
            else:
                outside = outside[levels[-1].has(outside)]
            wrong = outside
        else:
            inside = inside[levels[-1].has(inside)]
            wrong = inside
        if not len(wrong):
            return levels
        levels.append(Bloom(wrong, 0.5, len(levels)))


def _first(rules, blocks):
    """For each URL the position, from 1, of its first listed key, and whether that is a block rule."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hs = batch.column(batch.num_columns - 1)
            sizes = hs.value_lengths().fill_null(0).to_numpy()
            flat = _hashes(hs.flatten())
            hit = listed(rules.value, flat)
            ends = np.cumsum(sizes)
            hits = np.flatnonzero(hit)
            at = np.searchsorted(hits, ends - sizes)
            found = (at < len(hits)) & (hits[np.minimum(at, len(hits) - 1)] < ends) if len(hits) else np.zeros(len(ends), bool)
            place = np.where(found, hits[np.minimum(at, max(0, len(hits) - 1))] - (ends - sizes) + 1, 0) if len(hits) else np.zeros(len(ends), np.int64)
            block = np.zeros(len(ends), bool)
            block[found] = listed(blocks.value, flat[(ends - sizes)[found] + place[found] - 1])
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(place.astype(np.int32)), pa.array(block)], names=[*batch.schema.names[:-1], "__place", "__block"])

    return run


def parts(url):
    """Host and path of a url column."""
    u = F.coalesce(url, F.lit(""))
    after = F.when(F.instr(u, "://") > 0, F.substring_index(F.concat(u, F.lit("")), "://", 1))
    rest = F.when(after.isNotNull(), F.substring(u, F.length(after) + 4, F.length(u)))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^([^?#]*)", 1)
    low = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.coalesce(low, F.lit("")), F.coalesce(path, F.lit(""))


def judge(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """pages with host, path, rule (null if none fits) and verdict. rules: verdict, host, path.

    Rules come to the driver once to build level 1 (their number is bounded by MAX_BYTES)."""
    spark = pages.sparkSession
    own = rules.groupBy("host", "path").agg(F.min(F.when(F.col("verdict") == "block", 0).otherwise(1)).alias("v")).withColumn("h", F.xxhash64(F.concat("host", "path")))
    rows = own.select("h", "v", F.length("path").alias("n")).collect()
    lengths = sorted({r["n"] for r in rows})
    every = np.array([r["h"] for r in rows], np.int64).view(np.uint64)
    block = np.array([r["h"] for r in rows if not r["v"]], np.int64).view(np.uint64)
    host, path = parts(F.col("url"))
    keep = [c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]
    split = pages.select(*keep, host.alias("host"), path.alias("path"))
    labels = F.split("host", r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    prefixes = F.filter(F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in lengths]), lambda x: x.isNotNull()) if lengths else F.array().cast("array<string>")
    # the longest key first, and of equally long ones that of the longer host
    keys = F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: F.struct((-F.length(s) - F.length(p)).alias("a"), (-F.length(s)).alias("b"), F.concat(s, p).alias("key")))))
    split = split.withColumn("__keys", F.when(F.col("host") == "", F.array().cast("array<string>")).otherwise(F.transform(F.array_sort(keys), lambda x: x["key"])))
    split = split.withColumn("__hs", F.transform("__keys", lambda k: F.xxhash64(k)))
    universe = written(split.select(F.col("__hs").alias("hs")).distinct())
    sc = spark.sparkContext
    all_rules, blocks = sc.broadcast(build(universe, every)), sc.broadcast(build(spark.createDataFrame([([int(x) for x in every.view(np.int64)],)], "hs array<long>"), block))
    schema = T.StructType([*split.drop("__hs").schema.fields, T.StructField("__place", T.IntegerType()), T.StructField("__block", T.BooleanType())])
    found = split.mapInArrow(_first(all_rules, blocks), schema)
    hit = F.col("__place") > 0
    return found.select(*keep, "host", "path", F.when(hit, F.element_at("__keys", F.greatest("__place", F.lit(1)))).alias("rule"), F.when(hit, F.when(F.col("__block"), "block").otherwise("allow")).otherwise(default).alias("verdict"))
