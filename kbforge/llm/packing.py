"""Best-fit packing of token sequences by hierarchical residual packing.

Every document becomes token ids and an end id. One longer than a sequence is cut into whole sequences,
behind a first piece that holds the rest. Each partition packs its pieces best-fit, longest first;
sequences that are nearly full are done, the others travel on as items of their summed length. A level
deals these items at random to fewer groups, each of bounded size, which pack them again, up to one
group or until nothing merges any more. Only (item, length) moves between levels; where a piece lies is
put together at the end by joining the levels.

Defined cases: a null or empty text is a document of the end id alone; rows that repeat are packed each;
an empty table gives no pieces; only doc_id and text are read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.llm.spans import Texts, by_bytes
from kbforge.llm.tables import batch_rows, written

LENGTH, END = 2048, 0
#: Items that one task packs at a time; a sequence with less room than SLACK is done.
GROUP, SLACK = 16_384, 4
VOCABULARY = "byte_bpe_50k"
_SPECIAL = b"<|endoftext|>"
_WIDE_SPACE = (b"\xc2\x85", b"\xc2\xa0", b"\xe1\x9a\x80", b"\xe2\x80", b"\xe2\x81\x9f", b"\xe3\x80\x80")
_CACHE, _ROWS = 400_000, 2000


@cache
def _library(name: str):
    from kbforge import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))


@cache
def _ranks(name: str):
    import base64

    from kbforge import _tokenizer_assets
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb"))}
    return tiktoken.Encoding("byte", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


class Encoder:
    """Ids of many texts. Equal stretches between single spaces have equal ids, so each is encoded once.

    A single space between two characters that aren't white space always begins a token of the
    byte-level vocabulary; cutting there changes no id. Texts with white space beyond ASCII or the
    special string go to the tokenizer as they are.
    """

    def __init__(self, name: str = VOCABULARY) -> None:
        self.name, self.seen = name, {}

    def _ids(self, stretch: str) -> np.ndarray:
        return np.array(_ranks(self.name).encode_ordinary(stretch), dtype=np.uint32)

    def encode(self, texts: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
        """All ids in order, and where each text's ids begin (and end)."""
        t = Texts(texts)
        data, size = t.data, len(t.data)
        odd = np.zeros(t.n, bool)
        raw = data.tobytes()
        for x in (*_WIDE_SPACE, _SPECIAL):
            at = raw.find(x)
            while at >= 0:
                i = int(np.searchsorted(t.at, at, "right")) - 1
                odd[i] = True
                at = raw.find(x, int(t.at[i + 1]))
        white = np.zeros(256, bool)
        white[[0x20, *range(0x09, 0x0E), *range(0x1C, 0x20)]] = True
        w = white[data]
        cut = np.zeros(size, bool)
        if size > 2:
            cut[1:-1] = (data[1:-1] == 0x20) & ~w[:-2] & ~w[2:]
        cut[t.at[t.at < size]] = True
        begin = np.flatnonzero(cut)
        first = np.searchsorted(begin, t.at)
        pieces = pa.Array.from_buffers(pa.large_string(), len(begin), [None, pa.py_buffer(np.append(begin, size).astype(np.int64)), pa.py_buffer(raw)]) if len(begin) else pa.array([], pa.large_string())
        coded = pieces.dictionary_encode()
        if len(self.seen) > _CACHE:
            self.seen.clear()
        own = []
        for s in coded.dictionary.to_pylist():
            ids = self.seen.get(s)
            if ids is None:
                ids = self.seen[s] = self._ids(s)
            own.append(ids)
        lengths = np.array([len(x) for x in own], dtype=np.int64)
        starts = np.concatenate(([0], np.cumsum(lengths)))[:-1] if len(own) else np.zeros(0, np.int64)
        flat = np.concatenate(own) if own else np.zeros(0, np.uint32)
        which = coded.indices.to_numpy(zero_copy_only=False)
        per = lengths[which] if len(which) else np.zeros(0, np.int64)
        ends = np.concatenate(([0], np.cumsum(per)))
        take = np.repeat(starts[which] - ends[:-1], per) + np.arange(ends[-1]) if len(which) else np.zeros(0, np.int64)
        ids, at = flat[take], ends[first]
        if odd.any():
            out, to = [], [0]
            for i in range(t.n):
                out.append(np.array(_library(self.name).encode(raw[t.at[i] : t.at[i + 1]].decode(), add_special_tokens=False).ids, dtype=np.uint32) if odd[i] else ids[at[i] : at[i + 1]])
                to.append(to[-1] + len(out[-1]))
            ids, at = np.concatenate(out), np.array(to)
        return ids, at


def best_fit(sizes: np.ndarray, room: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Longest first, each to the fullest bin that still holds it: bin and offset of each item, and the fill of each bin."""
    bin_of, offset = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    open_: list[list[int]] = [[] for _ in range(room + 1)]  # bins by free room
    some = np.zeros(room + 2, bool)
    fill: list[int] = []
    for i in np.argsort(-sizes, kind="stable"):
        s = int(sizes[i])
        free = s + int(some[s : room + 1].argmax())
        if s <= room and some[free]:
            b = open_[free].pop()
            some[free] = bool(open_[free])
        else:
            b, free = len(fill), room
            fill.append(0)
        bin_of[i], offset[i] = b, fill[b]
        fill[b] += s
        left = free - s
        if left:
            open_[left].append(b)
            some[left] = True
    return bin_of, offset, np.array(fill, dtype=np.int64)


def _pack(items: np.ndarray, room: int, serial: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    bin_of, offset, fill = best_fit(items, room)
    top = TaskContext.get().partitionId() << 36 if TaskContext.get() else 0
    return top + serial + bin_of, offset, fill[bin_of] if len(items) else offset, serial + len(fill)


def _pieces(length: int, end: int, vocabulary: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, serial = Encoder(vocabulary), 0
        held: list[np.ndarray] = []

        def flush() -> pa.RecordBatch:
            nonlocal serial, held
            cols = np.concatenate(held, axis=1) if held else np.zeros((5, 0), np.int64)
            held = []
            bins, offset, fill, serial = _pack(cols[3], length, serial)
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (cols[0],)] + [pa.array(cols[1].astype(np.int32))] + [pa.array(x, pa.int64()) for x in (cols[2], cols[3], cols[4], bins, offset, fill)], names=["doc_id", "piece", "start", "length", "ids_crc32", "item", "offset", "fill"])

        waiting = 0
        nulls: list[pa.RecordBatch] = []
        for batch in by_bytes(batches, 1, 16 << 20):
            ids, at = encoder.encode(batch.column(1))
            known = batch.column(0).is_valid().to_numpy(zero_copy_only=False)
            docs = batch.column(0).fill_null(0).to_numpy()
            tail = np.array([end], np.uint32)
            rows = []
            for i in range(batch.num_rows):
                own = np.concatenate((ids[at[i] : at[i + 1]], tail))
                n = len(own)
                start, piece = 0, 0
                while start < n:
                    stop = start + (n % length or length) if not piece else start + length
                    rows.append((docs[i] if known[i] else -(2**63), piece, start, stop - start, zlib.crc32(own[start:stop].astype("<u4").tobytes())))
                    start, piece = stop, piece + 1
            if rows:
                held.append(np.array(rows, dtype=np.int64).T)
                waiting += len(rows)
            if waiting >= GROUP:
                yield flush()
                waiting = 0
        nulls.append(flush())
        yield from (x for x in nulls if x.num_rows)

    return run


def _again(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches) if (batches := list(batches)) else None
        if table is None or not table.num_rows:
            return
        item, fill = table.column(0).to_numpy(), table.column(1).to_numpy()
        order = np.lexsort((item, fill))
        bins, offset, filled, _ = _pack(fill[order], length, 0)
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (item[order], bins, offset, filled)], names=["item", "into", "shift", "fill"])

    return run


def pack(docs: DataFrame, length: int = LENGTH, end: int = END, vocabulary: str = VOCABULARY) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, item long, offset long, fill long"
    with batch_rows(docs.sparkSession, _ROWS):
        pieces = written(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_pieces(length, end, vocabulary), schema))
    out = pieces.withColumnRenamed("item", "sequence_id")
    bins = written(pieces.where(F.col("fill") < length - SLACK).groupBy("item").agg(F.max("fill").alias("fill")))
    n, level = bins.count(), 0
    while n > 1:
        groups = max(1, -(-n // GROUP))
        level += 1
        # ids of this level must differ from those of the others
        dealt = bins.repartition(groups, F.xxhash64("item", F.lit(level))) if groups > 1 else bins.coalesce(1)
        moved = written(dealt.mapInArrow(_again(length), "item long, into long, shift long, fill long").withColumn("into", F.col("into") + F.lit(level << 58)))
        out = out.join(moved.select(F.col("item").alias("sequence_id"), "into", "shift"), "sequence_id", "left").select(
            "doc_id", "piece", "start", "length", "ids_crc32", F.coalesce("into", "sequence_id").alias("sequence_id"), (F.col("offset") + F.coalesce("shift", F.lit(0))).alias("offset")
        )
        bins = written(moved.where(F.col("fill") < length - SLACK).groupBy(F.col("into").alias("item")).agg(F.max("fill").alias("fill")))
        left = bins.count()
        if groups == 1 or left > 0.98 * n or level >= 31:
            break
        n = left
    return out.select(F.when(F.col("doc_id") != F.lit(-(2**63)), F.col("doc_id")).alias("doc_id"), "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
