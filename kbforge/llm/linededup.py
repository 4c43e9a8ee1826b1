"""Line dedup by pairwise alignment: common blocks of lines go from the later document.

Documents overlap if they share a run of consecutive lines that have MIN_WORDS words together. The shortest
such runs from each line on and up to each line (a long line is one by itself) propose the pair of each
later holder with the first holder (and with the one before, for a run that is rare: RARE holders at most),
so the pairs grow with the lines and not with their square. Any line of a common block of enough words is in
one of these runs within the block, so a later holder always meets an earlier one that shares the run,
however short the lines are. A pair is aligned by patience diff: equal head and tail, then the
longest increasing run of lines that are unique in both documents (the rare lines of the pair), then the
stretches between these in turn. Blocks of aligned lines with MIN_WORDS words in all or more are deleted
from the later document. What such a diff leaves (passages that stand twice, in crossing order, or next to
other lines) is matched with all blocks of the earlier document, so in the end a line is deleted just if it
is in a block of consecutive lines, of enough words, that the earlier document holds anywhere. The first
holder of a line keeps it.

Only hashes of lines travel; the lines of an earlier document that very many pair with travel in copies, each of which
serves a bounded number of pairs. The texts are joined once with what is to be deleted.

Defined cases: documents are ordered by doc_id (one that isn't a whole number counts as none), and rows without an id come last, in the order of their
texts' hashes; rows that repeat an id and a text are one document and share its result; a null text stays
null; lines are compared as they are but for white space at their ends; an empty table gives none. Other
columns pass by name, but for names that begin with two underscores; a column called n_chars is counted anew.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.llm.spans import Texts, by_bytes, mix
from kbforge.llm.tables import batch_rows, written

MIN_WORDS, RARE = 5, 16
#: Pairs that one copy of an earlier document serves; one with more pairs is copied for each further so many.
SERVED = 256
#: Documents, or pairs of these, in an Arrow batch.
_ROWS = 1000
#: Base of the hashes of runs, and its inverse.
_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 1 << 64)


def _runs(h: np.ndarray, words: np.ndarray, first: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shortest runs of lines with enough words from each line on and up to each line, and the first run of each text."""
    n = len(h)
    upto, at = np.concatenate(([0], np.cumsum(words))), np.arange(n)
    text = np.repeat(np.arange(len(first) - 1), np.diff(first))
    to = np.maximum(np.searchsorted(upto, upto[:-1] + min_words, "left"), at + 1)
    since = np.minimum(np.searchsorted(upto, upto[1:] - min_words, "right") - 1, at)
    on = to <= first[text + 1]
    back = (since >= first[text]) & (to[since] != at + 1)
    b, e = np.concatenate((at[on], since[back])), np.concatenate((to[on], at[back] + 1))
    text = np.concatenate((text[on], text[back]))
    power, inverse = (np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(n, x, np.uint64))), dtype=np.uint64) for x in (_BASE, _BACK))
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(h * power[:n], dtype=np.uint64)))
    runs = mix((sums[e] - sums[b]) * inverse[b] + (e - b).astype(np.uint64))
    return runs[np.argsort(text, kind="stable")], np.concatenate(([0], np.cumsum(np.bincount(text, minlength=len(first) - 1))))


def _lines(min_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, 2):
            t = Texts(batch.column(2))
            begin, end, first = t.lines()
            wb, we, _ = t.words()
            low, high = np.searchsorted(wb, begin), np.searchsorted(wb, end)
            words = high - low
            # from the first word to the last, so that white space at the ends doesn't count
            b = np.where(words > 0, wb[np.minimum(low, max(0, len(wb) - 1))] if len(wb) else begin, begin)
            e = np.where(words > 0, we[np.maximum(high - 1, 0)] if len(we) else begin, begin)
            h = t.hashes(b, e)
            runs, per = _runs(h, words, first, min_words)
            lists = [pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(x)) for at, x in ((first, h.view(np.int64)), (first, words.astype(np.int32)), (per, runs.view(np.int64)))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *lists], names=["doc", "tag", "lines", "words", "runs"])

    return run


def aligned(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Places of equal lines of a and b by patience diff, in order."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 >= a1 or b0 >= b1:
            continue
        once: dict[int, int] = {}
        for i in range(a0, a1):
            once[a[i]] = -1 if a[i] in once else i
        there: dict[int, int] = {}
        for j in range(b0, b1):
            if once.get(b[j], -1) >= 0:
                there[b[j]] = -1 if b[j] in there else j
        pairs = [(once[x], j) for x, j in there.items() if j >= 0]
        pairs.sort(key=lambda p: p[1])
        tops: list[int] = []
        ends: list[int] = []
        back: list[int] = []
        for k, (i, _) in enumerate(pairs):
            p = bisect_left(tops, i)
            back.append(ends[p - 1] if p else -1)
            if p == len(tops):
                tops.append(i)
                ends.append(k)
            else:
                tops[p], ends[p] = i, k
        chain = []
        k = ends[-1] if ends else -1
        while k >= 0:
            chain.append(pairs[k])
            k = back[k]
        x, y = a0, b0
        for i, j in reversed(chain):
            todo.append((x, i, y, j))
            out.append((i, j))
            x, y = i + 1, j + 1
        if chain:
            todo.append((x, a1, y, b1))
    return sorted(out)


def left_over(a: list[int], b: list[int], words: list[int], min_words: int, gone: set[int]) -> list[int]:
    """Lines of b, but for those gone, in any block of consecutive lines that a holds too and that has enough words."""
    held, open_ends = set(a), []
    j = 0
    while j < len(b):
        k, total, more = j, 0, False
        while k < len(b) and b[k] in held:
            total, more, k = total + words[k], more or k not in gone, k + 1
        if more and total >= min_words:
            open_ends.append((j, k))
        j = k + 1
    if not open_ends:
        return []
    # a suffix automaton of a, less its lines that no open stretch of b has: these only part blocks
    wanted = {x for j, k in open_ends for x in b[j:k]}
    link, size, step = [-1], [0], [{}]
    last, apart = 0, True
    for x in a:
        x = x if x in wanted else None
        if x is None and apart:
            continue
        apart = x is None
        now = len(link)
        link.append(0)
        size.append(size[last] + 1)
        step.append({})
        p = last
        while p >= 0 and x not in step[p]:
            step[p][x] = now
            p = link[p]
        if p >= 0:
            q = step[p][x]
            if size[p] + 1 == size[q]:
                link[now] = q
            else:
                copy = len(link)
                link.append(link[q])
                size.append(size[p] + 1)
                step.append(dict(step[q]))
                while p >= 0 and step[p].get(x) == q:
                    step[p][x] = copy
                    p = link[p]
                link[q] = link[now] = copy
        last = now
    out = []
    for j, k in open_ends:
        # the longest block of a that ends at each line of b; where it begins never goes back
        at, begin, held_words, done = 0, j, 0, j
        for i in range(j, k):
            while at and b[i] not in step[at]:
                at = link[at]
                while i - begin > size[at]:
                    held_words -= words[begin]
                    begin += 1
            at = step[at][b[i]]
            held_words += words[i]
            if held_words >= min_words:
                out += (x for x in range(max(begin, done), i + 1) if x not in gone)
                done = i + 1
    return out


def deleted(a: list[int], b: list[int], words: list[int], min_words: int) -> list[int]:
    """Lines of b, the later document, in common blocks that have enough words."""
    out, block, last = [], [], (-2, -2)
    for i, j in [*aligned(a, b), (-9, -9)]:
        if (i, j) != (last[0] + 1, last[1] + 1):
            if sum(words[x] for x in block) >= min_words:
                out += block
            block = []
        block.append(j)
        last = (i, j)
    return sorted(out + left_over(a, b, words, min_words, set(out)))


def _compared(min_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            gone = [deleted(a.as_py(), b.as_py(), w.as_py(), min_words) for a, b, w in zip(*(batch.column(c) for c in (2, 3, 4)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(gone, pa.list_(pa.int32()))], names=["doc", "tag", "gone"])

    return run


def _order(docs: DataFrame):
    """The two columns that order documents: id (none: last) and a hash of the text."""
    return F.coalesce(docs["doc_id"].cast("long"), F.lit(2**63 - 1)), F.xxhash64(docs["text"])


def marked(docs: DataFrame, min_words: int = MIN_WORDS, rare: int = RARE) -> DataFrame:
    """docs with __gone, the places (from 0) of the lines that are to be deleted; null if none is."""
    doc, tag = _order(docs)
    rows = docs.where(F.col("text").isNotNull()).select(doc.alias("doc"), tag.alias("tag"), F.col("text").cast("string").alias("text"))
    with batch_rows(docs.sparkSession, _ROWS):
        told = written(rows.mapInArrow(_lines(min_words), "doc long, tag long, lines array<long>, words array<int>, runs array<long>"))
    each = told.select(F.struct("doc", "tag").alias("d"), F.explode("runs").alias("h"))
    holders = each.groupBy("h", "d").agg(F.count(F.lit(1)).alias("k")).select("h", "d")
    first = holders.groupBy("h").agg(F.min("d").alias("first"), F.max("d").alias("last"), F.count(F.lit(1)).alias("n")).where("first < last")
    shared = written(holders.join(first, "h").select("h", "d", "first", "n"))
    stars = shared.where("first < d").select("d", F.col("first").alias("a"))
    few = shared.where(F.col("n") <= rare).groupBy("h").agg(F.array_sort(F.collect_list("d")).alias("ds"))
    chains = few.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("ds") - 1), lambda i: F.struct(F.element_at("ds", i + 1).alias("d"), F.element_at("ds", i).alias("a")))).alias("p")).select("p.d", "p.a")
    pairs = stars.unionByName(chains).distinct().select(F.col("d.doc").alias("doc"), F.col("d.tag").alias("tag"), F.col("a.doc").alias("a_doc"), F.col("a.tag").alias("a_tag"))
    once = told.dropDuplicates(["doc", "tag"])
    earlier = once.select(F.col("doc").alias("a_doc"), F.col("tag").alias("a_tag"), F.col("lines").alias("a_lines"))
    # a document that very many pair with (the first holder of a passage of a third of all) is copied, and its pairs dealt to the copies
    pairs = written(pairs)
    share = pairs.groupBy("a_doc", "a_tag").agg(F.ceil(F.count(F.lit(1)) / SERVED).cast("int").alias("shares"))
    earlier = earlier.join(share, ["a_doc", "a_tag"]).withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1))).drop("shares")
    dealt = pairs.join(share, ["a_doc", "a_tag"]).withColumn("share", F.pmod(F.xxhash64("doc", "tag"), F.col("shares")).cast("int")).drop("shares")
    both = dealt.join(once, ["doc", "tag"]).join(earlier, ["a_doc", "a_tag", "share"]).select("doc", "tag", "a_lines", "lines", "words")
    gone = both.mapInArrow(_compared(min_words), "doc long, tag long, gone array<int>").where(F.size("gone") > 0)
    with batch_rows(docs.sparkSession, _ROWS):
        gone = written(gone.groupBy("doc", "tag").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("gone")))).alias("__gone")))
    left = docs.withColumns({"__doc": doc, "__tag": tag})
    return left.join(gone, (left["__doc"] == gone["doc"]) & (left["__tag"] == gone["tag"]), "left").select(*[docs[c] for c in docs.columns], F.col("__gone"))


def without_common_blocks(docs: DataFrame, min_words: int = MIN_WORDS, rare: int = RARE) -> DataFrame:
    """docs with their texts less the deleted lines, n_lines and n_deleted. Columns of these names are replaced."""
    rows = marked(docs, min_words, rare)
    lines = F.split("text", "\n", -1)
    rest = F.filter(lines, lambda x, i: ~F.array_contains("__gone", i))
    text = F.when(F.col("__gone").isNull(), F.col("text")).otherwise(F.array_join(rest, "\n"))
    out = rows.withColumns({"n_lines": F.coalesce(F.size(lines), F.lit(0)).cast("long"), "n_deleted": F.coalesce(F.size("__gone"), F.lit(0)).cast("long"), "text": text})
    out = out.withColumn("n_deleted", F.when(F.col("__gone").isNull(), F.lit(0)).otherwise(F.col("n_deleted"))).withColumn("n_lines", F.when(F.col("text").isNull(), F.lit(0)).otherwise(F.col("n_lines")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__gone").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(docs.schema["n_chars"].dataType)))
    return out.drop("__gone")
