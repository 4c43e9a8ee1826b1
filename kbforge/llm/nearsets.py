"""N-gram Jaccard join of whole documents by token groups, up to connected components.

A document's set is its distinct k-word shingles. Equal sets are one node. Sets that could be similar are
found through parts of the token universe: hashing deals the universe to m parts, and a key is made of a part
and all that a set has in it. m exceeds the largest symmetric difference of a pair that reaches the
threshold (by sizes) by the parts that may be empty, one, and SPARE more: such a pair then agrees on
more than `spare` parts. So each set may leave out its `spare` most popular keys, in an order that all sets
share: the least popular key of a pair stays with both. A passage that many documents share costs no more
than a few keys each, and these are the popular ones; no frequent shingle or passage brings documents together.

Keys travel as sorted bytes, a chunk of sets at a time, dealt by ranges of their values. A key that many sets of a chunk
hold sends one count to its range, while its holders go elsewhere, dealt by chunk, so no range grows with a popular key.

Sets that kept a key which another set kept too are partitioned into groups of similar sets (by the most popular
of their keys), in blocks of bounded size; a group of several blocks puts one of its sets, the same, into each.
All pairs within a block are counted, so a family of near copies is one component after work that grows with its size.
Then blocks of different components that share a key are compared: each block's token union is stored as bits, bits of the other
block's union bound the overlap of each set with it, a set opens the other block only if the bound reaches the threshold, and
only sets that open a block travel there to be counted exactly. Each step yields stars of links, never all
pairs; components come from alternating star contractions.

Defined cases: null or empty texts, or such of white space, have an empty set, link with nothing and are
components of their own; a text of fewer than k words is one shingle; rows that repeat, or share an id,
share a node or a component; a row without id takes part, and has the least id of its component, or null; an
empty table gives none. Only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from kbforge.llm.spans import Texts, by_bytes, mix, windows
from kbforge.llm.tables import batch_rows, drop, settled, written

#: Tokens in a block of sets, and wanted sets up to which a join may broadcast (32 bytes each).
BLOCK_TOKENS, BROADCAST_ROWS = 200_000, 1_000_000
#: A set may leave out one key for so many tokens that a pair may differ in.
SPARE = 4
#: Keys and owners (set and size class) of a chunk, holders in a chunk that make a key popular, tokens of a range, and ranges.
CHUNK, OWNERS, POPULAR, RANGE_TOKENS, RANGES = 2_000_000, 65_000, 32, 2_000_000, (32, 1 << 16)
#: Nodes that a task contracts at a time.
EDGES = 1_000_000
_RATIO = 1.5
#: Documents, and blocks or pairs of blocks, in an Arrow batch.
_ROWS, _PAIRS = 1000, 8


def bounds(most: int) -> np.ndarray:
    """Where the size classes begin: 1, 2, 3, ..., later each half as large again."""
    out = [1]
    while out[-1] <= most:
        out.append(max(out[-1] + 1, int(out[-1] * _RATIO)))
    return np.array(out)


def parts_of(cls: int, edges: np.ndarray, num: int, den: int) -> tuple[int, int, int]:
    """Parts for a size class, how many of them may be empty, and how many keys a set may leave out. No parts: only equal sets can link."""
    differ = (int(edges[cls + 1]) - 1) * (den - num) // num
    slack, spare = 2 + differ // 12, differ // SPARE
    return (differ + 1 + slack + spare, slack, spare) if differ else (0, 0, 0)


def keys_of(tokens: np.ndarray, edges: np.ndarray, num: int, den: int) -> list[tuple[int, np.ndarray]]:
    """For a set's own size class and those of the smaller sets that it could link with: how many keys it may leave out, and its keys."""
    n = len(tokens)
    least = -(-num * n // den)
    low, high = (int(np.searchsorted(edges, x, "right")) - 1 for x in (least, n))
    made = []
    spread = mix(tokens + np.uint64(0x51ED270B))
    for cls in range(low, high + 1):
        m, slack, spare = parts_of(cls, edges, num, den)
        if not m:
            continue
        part = (mix(tokens ^ np.uint64(cls * 0x9E3779B1 + 17)) >> np.uint64(33)).astype(np.int64) % m
        content = np.zeros(m, np.uint64)
        np.add.at(content, part, spread)
        full = np.bincount(part, minlength=m) > 0
        key = mix(content ^ mix(np.arange(m, dtype=np.uint64) + np.uint64((cls + 1) << 40)))
        made.append((spare, key if m - int(full.sum()) > slack else key[full]))
    return made


def sets_of(texts: pa.Array, k: int) -> list[np.ndarray]:
    """The distinct shingle hashes of each text, in order."""
    t = Texts(texts).lowered()
    begin, end, first = t.words()
    w, at = windows(t.hashes(begin, end), first, k)
    return [np.unique(w[at[i] : at[i + 1]]) for i in range(t.n)]


def signature(tokens: np.ndarray) -> tuple[int, int]:
    """128 bits that tell a set from others."""
    a = mix(tokens + np.uint64(0xA5A5A5A5)).sum(dtype=np.uint64)
    b = mix(tokens ^ np.uint64(0x3C3C3C3C3C3C3C3C)).sum(dtype=np.uint64)
    return int(np.int64(a.view(np.int64))), int(np.int64(b.view(np.int64)))


def _long(rows: list[int]) -> pa.Array:
    return pa.array(rows, pa.int64())


def _described(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, 2):
            sets = sets_of(batch.column(2), k)
            marks = [signature(x) for x in sets]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), _long([len(x) for x in sets]), _long([a for a, _ in marks]), _long([b for _, b in marks])], names=["doc_id", "th", "n", "s1", "s2"])

    return run


_CHUNKS = "to long, chunk long, key long, keys binary, owners binary"


def _chunk_rows(to: list[int], chunk: list[int | None], key: list[int | None], keys: list[bytes | None], owners: list[bytes | None]) -> pa.RecordBatch:
    cols = [_long(to), _long(chunk), _long(key), pa.array(keys, pa.binary()), pa.array(owners, pa.binary())]
    return pa.RecordBatch.from_arrays(cols, names=["to", "chunk", "key", "keys", "owners"])


def _planes(keys: np.ndarray) -> bytes:
    """48-bit keys in order, a byte of all of them at a time: the upper ones hardly change, so they compress."""
    return np.ascontiguousarray(keys.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 5::-1].T).tobytes()


def _unplaned(data: bytes) -> np.ndarray:
    rows = np.frombuffer(data, np.uint8).reshape(6, -1)
    out = np.zeros((rows.shape[1], 8), np.uint8)
    out[:, 5::-1] = rows.T
    return out.view("<u8").ravel()


def _chunk(held: list[tuple[int, int, np.ndarray]], chunk: int, ranges: int) -> pa.RecordBatch:
    """A chunk's keys by range, the holders of popular keys by chunk, and what its owners are."""
    keys = np.concatenate([x for _, _, x in held]) >> np.uint64(16)
    owner = np.repeat(np.arange(len(held)), [len(x) for _, _, x in held]).astype("<u2")
    order = np.argsort(keys, kind="stable")
    keys, owner = keys[order], owner[order]
    begin = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    size = np.diff(np.append(begin, len(keys)))
    popular = size >= POPULAR
    plain = np.repeat(~popular, size)
    side = -1 - chunk % ranges
    rows: list[tuple] = [(side, chunk, None, np.array([a for a, _, _ in held], "<i8").tobytes(), np.array([r for _, r, _ in held], "<u4").tobytes())]
    for i in np.flatnonzero(popular):
        key = int(keys[begin[i]])
        rows.append((key * ranges >> 48, None, key, None, None))
        rows.append((side, chunk, key, None, owner[begin[i] : begin[i] + size[i]].tobytes()))
    keys, owner = keys[plain], owner[plain]
    at = np.searchsorted(keys, np.array([-(-(r << 48) // ranges) for r in range(ranges + 1)], np.uint64))
    for r in np.flatnonzero(at[1:] > at[:-1]):
        rows.append((int(r), chunk, None, _planes(keys[at[r] : at[r + 1]]), owner[at[r] : at[r + 1]].tobytes()))
    return _chunk_rows(*(list(x) for x in zip(*rows, strict=True)))


def _keyed(k: int, num: int, den: int, ranges: int):
    """The keys of each set, once in a task, in chunks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        edges = bounds(1 << 20)
        held: list[tuple[int, int, np.ndarray]] = []
        chunk, size = TaskContext.get().partitionId() << 32, 0
        for batch in by_bytes(batches, 0):
            for tokens in sets_of(batch.column(0), k):
                own = signature(tokens)
                if not len(tokens) or own in seen:
                    continue
                seen.add(own)
                if len(tokens) >= edges[-2]:
                    edges = bounds(2 * len(tokens))
                for spare, keys in keys_of(tokens, edges, num, den):
                    held.append((own[0], spare, keys))
                    size += len(keys)
                if size >= CHUNK or len(held) >= OWNERS:
                    yield _chunk(held, chunk, ranges)
                    held, size, chunk = [], 0, chunk + 1
        if held:
            yield _chunk(held, chunk, ranges)

    return run


_SHARED = "chunk long, key long, keys binary, owners binary, holders binary"


def _shared(table: pa.Table) -> pa.Table:
    """Of a range, the keys that more than one owner holds, and how many do, by chunk; what isn't of a range as it is."""
    if table.column("to")[0].as_py() < 0:
        return table.select(["chunk", "key", "keys", "owners"]).append_column("holders", pa.nulls(table.num_rows, pa.binary()))
    chunks, marked, parts = table.column("chunk").to_pylist(), table.column("key").to_pylist(), list(zip(table.column("keys").to_pylist(), table.column("owners").to_pylist(), strict=True))
    popular = np.unique(np.array([x for x in marked if x is not None], np.uint64))
    own = [i for i, x in enumerate(marked) if x is None]
    lists = [_unplaned(parts[i][0]) for i in own]
    every, inverse, n = np.unique(np.concatenate([*lists, np.zeros(0, np.uint64)]), return_inverse=True, return_counts=True)
    n = np.where(np.isin(every, popular), 2**32 - 1, n).astype("<u4")
    out: list[tuple] = []
    at = 0
    for i, keys in zip(own, lists, strict=True):
        holders = n[inverse[at : at + len(keys)]]
        at += len(keys)
        ok = holders > 1
        if ok.any():
            out.append((chunks[i], None, keys[ok].astype("<u8").tobytes(), np.frombuffer(parts[i][1], "<u2")[ok].tobytes(), holders[ok].tobytes()))
    types = (pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary())
    return pa.table([pa.array([x[j] for x in out], t) for j, t in enumerate(types)], names=["chunk", "key", "keys", "owners", "holders"])


def _kept(table: pa.Table) -> pa.Table:
    """Of a chunk, each owner's keys but for its most popular ones."""
    keys, owners, holders = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    s1 = spare = None
    for row in table.select(["key", "keys", "owners", "holders"]).to_pylist():
        own = row["owners"]
        if row["holders"] is not None:
            keys.append(np.frombuffer(row["keys"], "<u8"))
            owners.append(np.frombuffer(own, "<u2").astype(np.int64))
            holders.append(np.frombuffer(row["holders"], "<u4").astype(np.int64))
        elif row["key"] is not None:
            owners.append(np.frombuffer(own, "<u2").astype(np.int64))
            keys.append(np.full(len(owners[-1]), row["key"], np.uint64))
            holders.append(np.full(len(owners[-1]), 2**32 - 1))
        else:
            s1, spare = np.frombuffer(row["keys"], "<i8"), np.frombuffer(own, "<u4")
    key, owner, held = np.concatenate(keys), np.concatenate(owners), np.concatenate(holders)
    order = np.lexsort((key, -held, owner))
    key, owner = key[order], owner[order]
    first = np.searchsorted(owner, np.arange(len(spare)))
    stays = np.arange(len(owner)) - first[owner] >= spare[owner]
    return pa.table({"key": pa.array(key[stays].astype(np.int64)), "s1": pa.array(s1[owner[stays]])})


def _whole(k: int):
    """The wanted sets, each once in a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        for batch in by_bytes(batches, 0):
            s1, s2, tokens = [], [], []
            for x in sets_of(batch.column(0), k):
                own = signature(x)
                if len(x) and own not in seen:
                    seen.add(own)
                    s1.append(own[0])
                    s2.append(own[1])
                    tokens.append(x.tobytes())
            yield pa.RecordBatch.from_arrays([_long(s1), _long(s2), pa.array(tokens, pa.binary())], names=["s1", "s2", "tokens"])

    return run


def _per_set(flags: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(flags)))
    return total[at[1:]] - total[at[:-1]]


def links(left: list[np.ndarray], right: list[np.ndarray], same: bool, num: int, den: int) -> list[tuple[int, int]]:
    """The links between two groups of sets (or within one) as stars: each linked set with the first of those that it reaches. Places, right ones behind left ones.

    Overlaps of one set with all of the right are counted from the lists of the sets that hold each token. A set that is
    already joined with all others is passed over, so near copies of one set cost one count of these."""
    sizes = np.array([len(x) for x in right])
    tokens, inverse = np.unique(np.concatenate(right), return_inverse=True)
    holders = np.repeat(np.arange(len(right)), sizes)[np.argsort(inverse, kind="stable")]
    at = np.concatenate(([0], np.cumsum(np.bincount(inverse, minlength=len(tokens)))))
    offset = 0 if same else len(left)
    label = np.arange(offset + len(right))
    for i, own in enumerate(left):
        apart = label[offset:] != label[i]
        if not apart.any():
            continue
        place = np.minimum(np.searchsorted(tokens, own), len(tokens) - 1)
        place = place[tokens[place] == own]
        n = at[place + 1] - at[place]
        which = np.repeat(at[place] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum()) if len(n) else np.zeros(0, np.int64)
        over = np.bincount(holders[which], minlength=len(right))
        for j in np.flatnonzero(apart & (den * over >= num * (len(own) + sizes - over))) + offset:
            low, high = sorted((label[i], label[j]))
            if low != high:
                label[label == high] = low
    return [(int(label[j]), int(j)) for j in np.flatnonzero(label != np.arange(len(label)))]


def _split(tokens: bytes, sizes: bytes) -> list[np.ndarray]:
    return np.split(np.frombuffer(tokens, np.uint64), np.cumsum(np.frombuffer(sizes, "<i8"))[:-1])


def _within(num: int, den: int):
    """The links within each block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            for n, z, t in zip(*(batch.column(c).to_pylist() for c in ("nodes", "sizes", "tokens")), strict=True):
                nodes, sets = np.frombuffer(n, "<i8"), _split(t, z)
                for x, y in links(sets, sets, True, num, den):
                    a.append(int(nodes[x]))
                    b.append(int(nodes[y]))
            yield pa.RecordBatch.from_arrays([_long(a), _long(b)], names=["a", "b"])

    return run


def _bits_of(tokens: np.ndarray, bits: int) -> np.ndarray:
    return (mix(tokens ^ np.uint64(0x7F4A7C15)) % np.uint64(bits)).astype(np.int64)


def _unions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The token union of each block as a field of bits, eight for a token."""
    for batch in batches:
        fields = []
        for t in batch.column("tokens").to_pylist():
            union = np.unique(np.frombuffer(t, np.uint64))
            on = np.zeros(8 * len(union), bool)
            on[_bits_of(union, len(on))] = True
            fields.append(np.packbits(on).tobytes())
        yield pa.RecordBatch.from_arrays([batch.column("block"), pa.array(fields, pa.binary())], names=["block2", "field"])


def _opened(num: int, den: int):
    """The sets of a block whose overlap with another block's union may reach the threshold: they travel to that block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for to, field, n, z, t in zip(*(batch.column(c).to_pylist() for c in ("block2", "field", "nodes", "sizes", "tokens")), strict=True):
                on = np.unpackbits(np.frombuffer(field, np.uint8)).astype(bool)
                tokens, sizes, nodes = np.frombuffer(t, np.uint64), np.frombuffer(z, "<i8"), np.frombuffer(n, "<i8")
                at = np.concatenate(([0], np.cumsum(sizes)))
                ok = den * _per_set(on[_bits_of(tokens, len(on))], at) >= num * sizes
                if ok.any():
                    out.append((to, nodes[ok].tobytes(), sizes[ok].tobytes(), tokens[np.repeat(ok, sizes)].tobytes()))
            types = (pa.int64(), pa.binary(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in out], t) for j, t in enumerate(types)], names=["block", "nodes2", "sizes2", "tokens2"])

    return run


def _compared(num: int, den: int):
    """The links between the sets of a block and those that opened it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            for n1, z1, t1, n2, z2, t2 in zip(*(batch.column(c).to_pylist() for c in ("nodes2", "sizes2", "tokens2", "nodes", "sizes", "tokens")), strict=True):
                nodes = np.concatenate((np.frombuffer(n1, "<i8"), np.frombuffer(n2, "<i8")))
                for x, y in links(_split(t1, z1), _split(t2, z2), False, num, den):
                    a.append(int(nodes[x]))
                    b.append(int(nodes[y]))
            yield pa.RecordBatch.from_arrays([_long(a), _long(b)], names=["a", "b"])

    return run


_BLOCK = "block long, nodes binary, sizes binary, tokens binary"


def _blocked(table: pa.Table) -> pa.Table:
    node = table.column("node").to_numpy()
    nodes, first = np.unique(node, return_index=True)
    tokens = [table.column("tokens")[int(i)].as_py() for i in first]
    sizes = np.array([len(x) // 8 for x in tokens], "<i8")
    values = (table.column("block")[0].as_py(), nodes.astype("<i8").tobytes(), sizes.tobytes(), b"".join(tokens))
    return pa.table([pa.array([v], t) for v, t in zip(values, (pa.int64(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["block", "nodes", "sizes", "tokens"])


def _contracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The links of a task, EDGES at a time, as stars: u, v (the least that u reaches over these)."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while (y := up.setdefault(x, x)) != x:
            up[x] = x = up[y]
        return x

    def stars() -> pa.RecordBatch:
        out = [(x, r) for x in up if (r := root(x)) != x]
        return pa.RecordBatch.from_arrays([_long([x for x, _ in out]), _long([r for _, r in out])], names=["u", "v"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            x, y = root(a), root(b)
            if x != y:
                up[max(x, y)] = min(x, y)
        if len(up) >= EDGES:
            yield stars()
            up.clear()
    if up:
        yield stars()


def components(edges: DataFrame) -> DataFrame:
    """node and component (the smallest node that it reaches) for every node of the links a, b.

    Alternating large and small stars; the links of a round are a written table, which each task first contracts on its own;
    the largest stars are handled by joins with a minimum for each node, and the driver sees a count and a checksum."""
    star = "u long, v long"
    now = written(edges.where("a <> b").mapInArrow(_contracted, star))
    mark = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = written(large)
        small_low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(small_low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small_low.select("u", F.col("m").alias("v"))).distinct()
        # a scan of the written links has few tasks if there are few links, so that these meet
        small = written(small)
        before, now = now, written(small.mapInArrow(_contracted, star))
        for x in (before, large, small):
            drop(x)
        got = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if (got["n"], got["h"]) == mark:
            return now.select(F.col("u").alias("node"), F.col("v").alias("component"))
        mark = (got["n"], got["h"])


def candidates(rows: DataFrame, tokens: int, k: int, num: int, den: int) -> DataFrame:
    """key, s1: keys that sets (by the first half of their marks) hold and keep, but for those that no other set keeps."""
    ranges = min(max(RANGES[0], tokens // RANGE_TOKENS), RANGES[1])
    with batch_rows(rows.sparkSession, _ROWS):
        chunks = rows.select("text").mapInArrow(_keyed(k, num, den, ranges), _CHUNKS)
        shared = chunks.groupBy("to").applyInArrow(_shared, _SHARED)
        kept = written(shared.groupBy("chunk").applyInArrow(_kept, "key long, s1 long"))
    holders = kept.groupBy("key").agg(F.min("s1").alias("low"), F.max("s1").alias("high"), F.count(F.lit(1)).alias("popular")).where("low < high")
    return kept.join(holders.select("key", "popular"), "key").distinct()


def _of_one_id(told: DataFrame, nodes: DataFrame) -> DataFrame:
    """Links between the different sets of rows that share an id: each with the id's first."""
    rows = told.where("n > 0 and doc_id is not null")
    several = rows.groupBy("doc_id").agg(F.min(F.struct("s1", "s2")).alias("low"), F.max(F.struct("s1", "s2")).alias("high")).where("low < high").select("doc_id")
    held = rows.join(several, "doc_id", "left_semi").join(nodes.select("s1", "s2", "node"), ["s1", "s2"]).select("doc_id", "node").distinct()
    return held.join(held.groupBy("doc_id").agg(F.min("node").alias("a")), "doc_id").where("a <> node").select("a", F.col("node").alias("b"))


def joined(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """doc_id, n_shingles, component_id of every row; sets link where den * intersection >= num * union."""
    spark = docs.sparkSession
    rows = settled(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")))
    rows = rows.withColumn("th", F.xxhash64("text"))
    with batch_rows(spark, _ROWS):
        told = written(rows.select("doc_id", "th", "text").mapInArrow(_described(k), "doc_id long, th long, n long, s1 long, s2 long"))
    nodes = told.where("n > 0").groupBy("s1", "s2", "n").agg(F.min("doc_id").alias("doc"), F.min("th").alias("th"))
    nodes = written(nodes.withColumn("node", F.monotonically_increasing_id()))
    tokens = nodes.agg(F.sum("n")).first()[0] or 0
    shared = written(candidates(rows, tokens, k, num, den))
    home = shared.groupBy("s1").agg(F.max(F.struct("popular", "key")).alias("h")).select("s1", F.col("h.key").alias("home"))
    members = written(nodes.join(home, "s1").select("s1", "s2", "n", "node", "th", "home"))
    parts = members.groupBy("home").agg(F.ceil(F.sum("n") / BLOCK_TOKENS).alias("parts"), F.min(F.struct("node", "s1", "s2", "th")).alias("first"))
    placed = members.join(parts, "home").withColumn("block", F.xxhash64("home", F.pmod(F.xxhash64("s1", "s2"), F.col("parts"))))
    members = written(placed.select("s1", "s2", "n", "node", "th", "block", F.when(F.col("parts") > 1, F.col("first")).alias("first")))
    # the first set of a group of several blocks is in each of them
    guests = members.where("first is not null").select("first.s1", "first.s2", "first.node", "first.th", "block").distinct()
    wanted = members.select("s1", "s2", "node", "th", "block").unionByName(guests).distinct()
    small = members.count() <= BROADCAST_ROWS
    hint = F.broadcast if small else lambda x: x
    sets = rows.select("th", "text").join(hint(members.select("th").distinct()), "th", "left_semi").select("text")
    with batch_rows(spark, _ROWS):
        found = sets.mapInArrow(_whole(k), "s1 long, s2 long, tokens binary").join(hint(wanted), ["s1", "s2"])
        blocks = written(found.select("block", "node", "tokens").groupBy("block").applyInArrow(_blocked, _BLOCK))
    with batch_rows(spark, _PAIRS):
        inner = written(blocks.mapInArrow(_within(num, den), "a long, b long"))
    linked = components(inner.unionByName(_of_one_id(told, nodes)))
    # keys that sets of different components hold, and the blocks that they bring together
    known = written(members.join(linked, "node", "left").select("s1", "n", "block", F.coalesce("component", "node").alias("c")))
    of_block = known.groupBy("block").agg(F.min("n").alias("least"), F.max("n").alias("most"), F.sum("n").alias("total"), F.min("c").alias("c"), F.max("c").alias("c_high"))
    of_block = of_block.withColumn("c", F.when(F.col("c") == F.col("c_high"), F.col("c"))).drop("c_high")
    held = shared.select("key", "s1").join(known.select("s1", "block", "c"), "s1")
    live = held.groupBy("key").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low < high").select("key")
    cells = written(held.join(live, "key", "left_semi").select("key", "block").distinct().join(of_block, "block"))
    other = cells.select("key", *[F.col(x).alias(f"{x}2") for x in ("block", "least", "most", "total", "c")])
    sizes_fit = (F.col("most") * den >= F.col("least2") * num) & (F.col("most2") * den >= F.col("least") * num)
    met = cells.join(other, "key").where((F.col("block") < F.col("block2")) & sizes_fit & ~F.coalesce(F.col("c") == F.col("c2"), F.lit(False)))
    # the smaller block's sets ask the larger
    asks = F.col("total") <= F.col("total2")
    met = met.select(F.when(asks, F.col("block")).otherwise(F.col("block2")).alias("block"), F.when(asks, F.col("block2")).otherwise(F.col("block")).alias("block2")).distinct()
    with batch_rows(spark, _PAIRS):
        unions = blocks.mapInArrow(_unions, "block2 long, field binary")
        opened = met.join(unions, "block2").join(blocks, "block").mapInArrow(_opened(num, den), "block long, nodes2 binary, sizes2 binary, tokens2 binary")
        across = written(opened.join(blocks, "block").mapInArrow(_compared(num, den), "a long, b long"))
    whole = components(across.unionByName(linked.select(F.col("node").alias("a"), F.col("component").alias("b"))))
    for x in (shared, members, blocks, inner, linked, known, cells, across):
        drop(x)
    component = F.coalesce("component", "node")
    of_node = written(nodes.join(whole, "node", "left").select("s1", "s2", "doc", component.alias("c")))
    drop(whole)
    drop(nodes)
    least = of_node.groupBy("c").agg(F.min("doc").alias("component_id"))
    by_set = of_node.join(least, "c").select("s1", "s2", "component_id")
    return (
        told.select("doc_id", "n", "s1", "s2").join(by_set, ["s1", "s2"], "left")
        .select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))
    )


def one_of_each(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """docs without the rows whose component has a smaller id, and without repeats of a row.

    Rows without id stay."""
    gone = joined(docs, k, num, den).where(F.col("component_id") < F.col("doc_id")).select("doc_id").distinct()
    kept = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    mark = F.xxhash64("text")
    again = docs.where("doc_id is not null").groupBy("doc_id", mark.alias("h")).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("doc_id").distinct()
    if again.isEmpty():
        return kept
    # only the rows of ids that repeat are ranked
    again = written(again)
    of_text = Window.partitionBy("doc_id", mark).orderBy(F.lit(0))
    ranked = kept.join(again, "doc_id", "left_semi").select(*docs.columns, F.row_number().over(of_text).alias("__row")).where("__row = 1").select(*docs.columns)
    return kept.join(again, "doc_id", "left_anti").select(*docs.columns).unionByName(ranked)
