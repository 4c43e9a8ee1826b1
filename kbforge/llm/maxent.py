"""Language model scores of a hashed maximum-entropy model.

P(word | history) = P(class | history) x P(word | class, history). The classes are the most frequent words, one each, the end of
the text, and classes of the other words by their last characters. Both factors are softmaxes factored down to two ways:
the classes are the leaves of a Huffman tree of their counts, the words of a class those of a tree below it, and each branch is a
logistic choice whose weights are hashed by branch and feature of the history. Features of a class: the last of the most frequent
words before, however far (a skip), the last word, the last two, and the one before the last (a skip); of a word in its
class: the last word and the last two. A branch starts at the logarithm of its counts, so without weights the
model is the smoothed unigram model; the weights say what the history changes.

Every task trains the weights by gradient steps over its share of the training documents, the changes of all tasks are averaged
by a tree (for each weight over the tasks that moved it), and the next round goes on from there. All training documents take
part, each in one round. The number of weights grows with the training tokens, from 2^MIN_BITS to 2^MAX_BITS (64 MB, which bounds what
travels to a task); a task trains SHARE tokens at least, so the changes that travel grow as the tokens do.

Word counts are exact over the whole corpus. The TOP most frequent words travel to every task with their branches (their number
is bounded by a parameter); the others share a leaf of their class, in proportion to their counts, which are joined by
the word's hash. Words are told apart by 64-bit hashes.

Defined cases: a null or empty text is one end; a null id counts as the empty text and is trained on;
rows that repeat are scored, and trained on, each; an empty table gives none; only doc_id and text are read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.llm.spans import Texts, by_bytes, mix
from kbforge.llm.tables import batch_rows, drop, written

#: Classes: 0 is the end, then OWN single words at most, then ENDINGS by word ending.
OWN, ENDINGS = 32, 64
#: Training tokens of a weight (these are a power of two) and the bounds of their number; rounds, bounds of the tokens of a gradient step, step size.
TOKENS_A_WEIGHT, MIN_BITS, MAX_BITS = 32, 20, 24
ROUNDS, STEP, RATE = 2, (1 << 14, 1 << 16), 0.5
#: Words with a leaf of their own, and those whose last occurrence is a feature.
TOP, FREQUENT = 1 << 19, 64
#: Training tokens of a task and round, at least: a task's changes are as large as the weights.
SHARE = 4_000_000
#: Tasks whose changes meet in one group of the tree, and weights in a block.
FAN, ROWS = 32, 1 << 16
#: Which features the class and the word in its class see.
OF_CLASS, OF_WORD = (0, 1, 2, 3), (1, 2)
_START = np.uint64(0x5151515151515151)
_ODD, _ODD_32 = np.uint64(0x9E3779B97F4A7C15), np.uint32(0x9E3779B1)
_TEXTS, _TOKENS = 2000, 1 << 14


def _ending(t: Texts, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A number by the last three bytes of each word."""
    code = np.zeros(len(begin), np.uint64)
    for j in range(1, 4):
        at = end - j
        ok = at >= begin
        code[ok] = code[ok] * np.uint64(257) + t.data[at[ok]] + np.uint64(1)
    return ((mix(code) >> np.uint64(40)) % np.uint64(ENDINGS)).astype(np.int64)


class Words:
    """The words of a batch: hash, and the first word of each text."""

    def __init__(self, texts: pa.Array) -> None:
        self.texts = Texts(texts).lowered()
        self.begin, self.end, self.first = self.texts.words()
        self.hash = self.texts.hashes(self.begin, self.end)

    def endings(self, which: np.ndarray) -> np.ndarray:
        """The number of the ending of some words."""
        return _ending(self.texts, self.begin[which], self.end[which])


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

    def merged() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        h, c, n = (np.concatenate(x) for x in zip(*held, strict=True))
        u, at, inverse = np.unique(h, return_index=True, return_inverse=True)
        return u, c[at], np.bincount(inverse, weights=n, minlength=len(u)).astype(np.int64)

    def out(x: tuple[np.ndarray, np.ndarray, np.ndarray]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x[0].view(np.int64)), pa.array(x[1].astype(np.int32)), pa.array(x[2])], names=["h", "ending", "n"])

    for batch in by_bytes(batches, 0):
        w = Words(batch.column(0))
        u, at, n = np.unique(w.hash, return_index=True, return_counts=True)
        held.append((u, w.endings(at), n))
        if sum(len(x[0]) for x in held) > 3_000_000:
            held = [merged()]
            if len(held[0][0]) > 1_500_000:
                yield out(held.pop())
    if held:
        yield out(merged())


def merged_up(mass: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A Huffman tree: parent and side (0 or 1) of each of the leaves and then the branches (the last: the root), and their masses."""
    n = len(mass)
    leaves, weight = np.argsort(mass, kind="stable").tolist(), [*mass.tolist(), *[0.0] * (n - 1)]
    parent, side = np.full(2 * n - 1, -1), np.zeros(2 * n - 1, np.int8)
    i, j = 0, n
    for k in range(n, 2 * n - 1):
        for s in (0, 1):
            if i < n and (j >= k or weight[leaves[i]] <= weight[j]):
                x, i = leaves[i], i + 1
            else:
                x, j = j, j + 1
            parent[x], side[x] = k, s
            weight[k] += weight[x]
    return parent, side, np.array(weight)


class Vocabulary:
    """What every task needs: the top words, and the branches that lead to each of them.

    Leaves: the top words in order of their hashes, then what is left of each ending, then the end."""

    def __init__(self, h: np.ndarray, n: np.ndarray, ending: np.ndarray, rest: np.ndarray, docs: int, tokens: int, distinct: int, complete: bool) -> None:
        """rest: smoothed count of the words of each ending that aren't top words (and of the unknown)."""
        order = np.argsort(h)
        self.h, self.n = h[order], n[order].astype(np.int64)
        self.rest, self.docs, self.tokens, self.distinct, self.complete = rest, docs, tokens, distinct, complete
        k = len(h)
        bits = max(1, k.bit_length())
        self.shift = np.uint64(64 - bits)
        self.upper = np.searchsorted(self.h, np.arange(1 << bits, dtype=np.uint64) << self.shift)
        self.upper = np.append(self.upper, k)
        by_count = np.lexsort((self.h, -self.n))
        self.frequent = np.zeros(k + 1, bool)
        self.frequent[by_count[:FREQUENT]] = True
        own = by_count[:OWN]
        cls = np.concatenate((1 + len(own) + ending[order], 1 + len(own) + np.arange(ENDINGS), [0]))
        cls[own] = 1 + np.arange(len(own))
        self._grow(cls, np.concatenate((self.n + 0.5, rest, [docs + 0.5])), 1 + len(own) + ENDINGS)

    def _grow(self, cls: np.ndarray, mass: np.ndarray, classes: int) -> None:
        leaves = len(cls)
        up, right = np.full(2 * leaves, -1), np.zeros(2 * leaves, np.uint8)
        weight = np.concatenate((mass, np.zeros(leaves)))
        # branches: first those of the classes, then those of each class
        root, at = np.zeros(classes, np.int64), leaves + classes - 1
        by = np.argsort(cls, kind="stable")
        ends = np.cumsum(np.bincount(cls, minlength=classes))
        for c in range(classes):
            own = by[ends[c - 1] if c else 0 : ends[c]]
            name = np.concatenate((own, at + np.arange(len(own) - 1)))
            parent, side, total = merged_up(mass[own])
            up[name[:-1]], right[name[:-1]], weight[name], root[c] = name[parent[:-1]], side[:-1], total, name[-1]
            at += len(own) - 1
        name = np.concatenate((root, leaves + np.arange(classes - 1)))
        parent, side, total = merged_up(weight[root])
        up[name[:-1]], right[name[:-1]], weight[name] = name[parent[:-1]], side[:-1], total
        inner = np.zeros(leaves - 1)
        to_right = np.flatnonzero((right == 1) & (up >= 0))
        inner[up[to_right] - leaves] = weight[to_right]
        self.bias = np.log(inner / (weight[leaves : 2 * leaves - 1] - inner)).astype(np.float32)
        # the branches from the root to each leaf, one after the other
        depth = np.zeros(2 * leaves, np.int32)
        for x in self._levels(up, leaves):
            depth[x] += 1
        size = depth[:leaves]
        self.start = np.concatenate(([0], np.cumsum(size)))
        self.branch, self.side = np.empty(self.start[-1], np.int32), np.empty(self.start[-1], np.uint8)
        cur = np.arange(leaves)
        for back, x in enumerate(self._levels(up, leaves)):
            place, own = self.start[x + 1] - 1 - back, cur[x]
            self.branch[place], self.side[place] = up[own] - leaves, right[own]
            cur[x] = up[own]
        in_class = np.concatenate(([0], np.cumsum(self.branch < classes - 1)))
        self.of_class = in_class[self.start[1:]] - in_class[self.start[:-1]]
        self.of_class = self.of_class.astype(np.int32)
        self.of_word = size - self.of_class

    @staticmethod
    def _levels(up: np.ndarray, leaves: int) -> Iterator[np.ndarray]:
        """The leaves that have a branch above them, those that have two, and so on."""
        who, cur = np.arange(leaves), np.arange(leaves)
        while len(who):
            yield who
            cur = up[cur]
            on = up[cur] >= 0
            who, cur = who[on], cur[on]

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash, or -1."""
        out = np.full(len(h), -1)
        if not len(self.h):
            return out
        # the upper bits of a hash tell where in the order it could be: a few places
        upper = (h >> self.shift).astype(np.int64)
        at, todo = self.upper[upper], np.arange(len(h))
        stop = self.upper[upper + 1]
        while len(todo := todo[at[todo] < stop[todo]]):
            hit = self.h[at[todo]] == h[todo]
            out[todo[hit]] = at[todo[hit]]
            todo = todo[~hit]
            at[todo] += 1
        return out


def laid_out(w: Words, v: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """All tokens of a batch, each text's words and then its end: features, leaf, place in the vocabulary (-1: not a top word, -2: end), and the first token of each text."""
    n_texts = len(w.first) - 1
    counts = np.diff(w.first)
    first = w.first + np.arange(n_texts + 1)
    total = int(first[-1])
    is_end = np.zeros(total, bool)
    is_end[first[1:] - 1] = True
    place = np.full(total, -2)
    found = v.find(w.hash)
    place[~is_end] = found
    tail = np.flatnonzero(found < 0)
    found[tail] = len(v.h) + w.endings(tail)
    leaf = np.full(total, len(v.h) + ENDINGS)
    leaf[~is_end] = found
    # the history of a token: the words before it in its text
    h = np.full(total, _START, np.uint64)
    h[~is_end] = w.hash
    begin = np.repeat(first[:-1], counts + 1)
    at = np.arange(total)
    back = []
    for j in (1, 2):
        x = np.full(total, _START, np.uint64)
        x[j:] = h[:-j] if total > j else h[:0]
        back.append(np.where(at - begin >= j, x, _START))
    last = np.maximum.accumulate(np.where(v.frequent[np.maximum(place, -1)] & (place >= 0), at, -1)) if total else at
    last = np.concatenate(([-1], last[:-1])) if total else last
    skip = np.where(last >= begin, h[np.maximum(last, 0)], _START)
    pair = (back[0] * _ODD) ^ (back[1] + np.uint64(2))
    seen = (skip + np.uint64(5), back[0] + np.uint64(1), pair, back[1] + np.uint64(3))
    return np.stack([(mix(x) >> np.uint64(32)).astype(np.uint32) for x in seen]), leaf, place, first


def _choices(v: Vocabulary, salt: np.ndarray, weights: np.ndarray, features: np.ndarray, leaf: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]]:
    """The branches of the classes, and then of the words, on the way to each token's leaf: token, side taken, log odds of side 1, and which weights made these."""
    shift = np.uint32(33 - len(weights).bit_length())
    for size, skipped, which in ((v.of_class, None, OF_CLASS), (v.of_word, v.of_class, OF_WORD)):
        n = size[leaf]
        ends = np.cumsum(n)
        begin = v.start[leaf] if skipped is None else v.start[leaf] + skipped[leaf]
        at = np.repeat(begin - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)
        token, branch = np.repeat(np.arange(len(leaf)), n), v.branch[at]
        own = salt[branch]
        odds, used = v.bias[branch], []
        for f in which:
            hashed = features[f][token]
            hashed ^= own
            hashed *= _ODD_32
            hashed >>= shift
            used.append(hashed.astype(np.int64))
            odds += weights[used[-1]]
        yield token, v.side[at], odds, used


def _salt(v: Vocabulary) -> np.ndarray:
    return (mix(np.arange(len(v.bias), dtype=np.uint64) + np.uint64(77)) >> np.uint64(32)).astype(np.uint32)


def leaf_logs(v: Vocabulary, weights: np.ndarray, features: np.ndarray, leaf: np.ndarray) -> np.ndarray:
    """Natural log probability of each token's leaf."""
    out, salt = np.zeros(len(leaf)), _salt(v)
    for a in range(0, len(leaf), _TOKENS):
        own = leaf[a : a + _TOKENS]
        for token, side, odds, _ in _choices(v, salt, weights, features[:, a : a + _TOKENS], own):
            odds *= 1 - 2 * side.astype(np.float32)  # against the side taken
            cost = np.where(odds > 30, odds, np.log1p(np.exp(np.minimum(odds, np.float32(30)))))
            out[a : a + len(own)] -= np.bincount(token, cost, len(own))
    return out


def descend(v: Vocabulary, salt: np.ndarray, weights: np.ndarray, seen: np.ndarray, features: np.ndarray, leaf: np.ndarray, rate: float) -> None:
    """Gradient steps over a batch of tokens, in place; a weight's step shrinks as it is seen more often."""
    step = min(max(STEP[0], v.tokens >> 6), STEP[1])
    for a in range(0, len(leaf), step):
        every, off = [], []
        for _, side, odds, used in _choices(v, salt, weights, features[:, a : a + step], leaf[a : a + step]):
            every += used
            np.exp(-odds, out=odds)
            odds += 1
            off += [side - 1 / odds] * len(used)
        every = np.concatenate(every)
        n = np.bincount(every, minlength=len(weights)).astype(np.float32)
        change = np.bincount(every, np.concatenate(off), len(weights)).astype(np.float32)
        seen += n
        n *= seen
        n += 1
        change *= rate
        change /= np.sqrt(n, out=n)
        weights += change


def _trained(vocabulary, start):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v, base = vocabulary.value, start.value
        weights, seen, salt = base.copy(), np.zeros(len(base), np.float32), _salt(v)
        some = False
        for batch in by_bytes(batches, 0):
            features, leaf, _, _ = laid_out(Words(batch.column(0)), v)
            descend(v, salt, weights, seen, features, leaf, RATE)
            some = some or len(leaf) > 0
        if not some:
            return
        part = TaskContext.get().partitionId()
        weights -= base
        for k in range(0, len(weights), ROWS):
            change = weights[k : k + ROWS]
            if change.any():
                yield _change(part, k // ROWS, change, None)

    return run


def _change(part: int, block: int, change: np.ndarray, moved: np.ndarray | None) -> pa.RecordBatch:
    cols = [pa.array([part], pa.int64()), pa.array([block], pa.int32()), pa.array([change.tobytes()], pa.binary()), pa.array([moved if moved is None else moved.tobytes()], pa.binary())]
    return pa.RecordBatch.from_arrays(cols, names=["part", "block", "change", "moved"])


def _summed(table: pa.Table) -> pa.Table:
    """The sum of the changes to a block of weights, and how many tasks moved each of them."""
    change, moved = np.zeros(ROWS, np.float32), np.zeros(ROWS, np.float32)
    for x, m in zip(table.column("change"), table.column("moved"), strict=True):
        own = np.frombuffer(x.as_py(), np.float32)
        change += own
        moved += own != 0 if m.as_py() is None else np.frombuffer(m.as_py(), np.float32)
    return pa.Table.from_batches([_change(table.column("part")[0].as_py(), table.column("block")[0].as_py(), change, moved)])


_CHANGES = "part long, block int, change binary, moved binary"


def train(texts: DataFrame, v: Vocabulary, rounds: int = ROUNDS) -> np.ndarray:
    """The weights. texts: text, share (0 to 1, which round a document is in)."""
    sc = texts.sparkSession.sparkContext
    bits = min(max(MIN_BITS, (v.tokens // TOKENS_A_WEIGHT).bit_length() - 1), MAX_BITS)
    weights = np.zeros(1 << bits, np.float32)
    shared = sc.broadcast(v)
    for r in range(rounds):
        start = sc.broadcast(weights)
        own = texts.where((F.col("share") >= r / rounds) & (F.col("share") < (r + 1) / rounds)).select("text").coalesce(max(1, -(-v.tokens // (rounds * SHARE))))
        with batch_rows(texts.sparkSession, _TEXTS):
            changes = written(own.mapInArrow(_trained(shared, start), _CHANGES))
        parts = (changes.agg(F.max("part")).first()[0] or 0) + 1
        while True:
            before, changes = changes, written(changes.withColumn("part", F.floor(F.col("part") / FAN)).groupBy("part", "block").applyInArrow(_summed, _CHANGES))
            drop(before)
            parts = -(-parts // FAN)
            if parts == 1:
                break
        weights = weights.copy()
        for row in changes.toLocalIterator():
            moved = np.frombuffer(row["moved"], np.float32)
            weights[row["block"] * ROWS : (row["block"] + 1) * ROWS] += np.frombuffer(row["change"], np.float32) / np.maximum(moved, 1)
        drop(changes)
        start.unpersist()
    return weights


def _scored(vocabulary, model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v: Vocabulary = vocabulary.value
        weights = model.value
        all_ = v.tokens + 0.5 * (v.distinct + 1)
        serial = TaskContext.get().partitionId() << 36
        base_of = np.log10((v.n + 0.5) / all_)
        base_end = math.log10((v.docs + 0.5) / all_)
        for batch in by_bytes(batches, 2):
            w = Words(batch.column(2))
            features, leaf, place, first = laid_out(w, v)
            score = leaf_logs(v, weights, features, leaf) / math.log(10)
            base = np.zeros(len(place))
            top, end = place >= 0, place == -2
            base[top], base[end] = base_of[place[top]], base_end
            known = (top | (end & (v.docs > 0))).astype(np.int64)
            tail = np.flatnonzero(place == -1)
            ending = leaf[tail] - len(v.h)
            if v.complete:  # what isn't a top word was not in training
                base[tail] = math.log10(0.5 / all_)
                score[tail] += np.log10(0.5 / v.rest[ending])
                tail, ending = tail[:0], ending[:0]
            sums = lambda x: np.add.reduceat(x, first[:-1]) if len(x) else x
            n = batch.num_rows
            owner = np.searchsorted(first, tail, "right") - 1
            words = w.hash[tail - owner]
            at = np.searchsorted(owner, np.arange(n + 1)).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [pa.array(serial + np.arange(n)), batch.column(0), batch.column(1), pa.array(np.diff(first)), pa.array(sums(known)), pa.array(sums(base)), pa.array(sums(score)), pa.ListArray.from_arrays(pa.array(at), pa.array(words.view(np.int64))), pa.ListArray.from_arrays(pa.array(at), pa.array(ending.astype(np.int32)))],
                names=["row", "doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "tail", "endings"],
            )
            serial += n

    return run


def vocabulary(texts: DataFrame, top: int = TOP) -> tuple[Vocabulary, DataFrame]:
    """The vocabulary of the texts, and the counts of all their words (h, ending, n)."""
    with batch_rows(texts.sparkSession, _TEXTS):
        counts = written(texts.select("text").mapInArrow(_counted, "h long, ending int, n long").groupBy("h").agg(F.max("ending").alias("ending"), F.sum("n").alias("n")))
    docs = texts.count()
    sums = {r["ending"]: (r["n"], r["v"]) for r in counts.groupBy("ending").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect()}
    tokens, distinct = sum(n for n, _ in sums.values()), sum(v for _, v in sums.values())
    # the least count of a top word, from how many words have each count
    least, have = 1, 0
    for r in counts.groupBy("n").agg(F.count(F.lit(1)).alias("v")).orderBy(F.desc("n")).toLocalIterator():
        if have + r["v"] > top:
            least = r["n"] + 1
            break
        have += r["v"]
    rows = counts.where(F.col("n") >= least).toArrow()
    h, n, ending = rows.column("h").to_numpy().view(np.uint64), rows.column("n").to_numpy(), rows.column("ending").to_numpy().astype(np.int64)
    rest = np.full(ENDINGS, 0.5)
    for k, (c, v) in sums.items():
        rest[k] += c + 0.5 * v
    rest -= np.bincount(ending, n + 0.5, ENDINGS)
    return Vocabulary(h, n, ending, np.maximum(rest, 0.5), docs, tokens + docs, distinct + (docs > 0), least == 1), counts


def scores(docs: DataFrame, rounds: int = ROUNDS, top: int = TOP) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    sc = docs.sparkSession.sparkContext
    crc = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.pmod(crc, F.lit(5)) == 1).alias("held_out"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    training = rows.where(~F.col("held_out"))
    v, counts = vocabulary(training, top)
    share = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1 << 20)) / (1 << 20)
    weights = train(training.select("text", share.alias("share")), v, rounds)
    with batch_rows(docs.sparkSession, _TEXTS):
        told = written(
            rows.mapInArrow(_scored(sc.broadcast(v), sc.broadcast(weights)), "row long, doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, tail array<long>, endings array<int>")
        )
    out = told
    if not v.complete:
        all_ = v.tokens + 0.5 * (v.distinct + 1)
        each = told.select("row", F.explode(F.arrays_zip("tail", "endings")).alias("x")).select("row", F.col("x.tail").alias("h"), F.col("x.endings").alias("ending"))
        each = each.groupBy("row", "h", "ending").agg(F.count(F.lit(1)).alias("k"))
        rest = F.array(*[F.lit(float(x)) for x in v.rest])
        c = F.coalesce("n", F.lit(0)) + 0.5
        tail = each.join(counts.select("h", "n"), "h", "left").groupBy("row").agg(
            F.sum(F.when(F.col("n") > 0, F.col("k")).otherwise(0)).alias("t_known"), F.sum(F.col("k") * F.log10(c / all_)).alias("t_base"), F.sum(F.col("k") * F.log10(c / F.element_at(rest, F.col("ending") + 1))).alias("t_score")
        )
        more = lambda a, b: (F.col(a) + F.coalesce(b, F.lit(0))).alias(a)
        out = told.drop("tail", "endings").join(tail, "row", "left").select("doc_id", "held_out", "n_tokens", more("n_known", "t_known"), more("base_score", "t_base"), more("score", "t_score"))
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(v.tokens).cast("long").alias("train_tokens"), "base_score", "score")
