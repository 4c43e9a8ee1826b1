"""Reachability, closure, strongly connected components and lineages on edges src, dst."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.plans.cut import cut

#: Edges up to which a graph is worked on in one task.
LOCAL_EDGES = 200_000


def reachable(edges: DataFrame, root: str) -> DataFrame:
    """node and its least distance from the root, by a frontier that grows a level at a time."""
    seen = edges.sparkSession.createDataFrame([(root, 0)], "node string, depth int")
    front, depth = seen, 0
    e = edges.select("src", "dst").distinct()
    while True:
        depth += 1
        nxt = front.join(e, F.col("node") == F.col("src")).select(F.col("dst").alias("node")).distinct().join(seen, "node", "left_anti")
        front = cut(nxt.withColumn("depth", F.lit(depth)))
        if front.isEmpty():
            return seen
        seen = cut(seen.unionByName(front))


def walk(edges: DataFrame, start: DataFrame, up: bool) -> DataFrame:
    """tag, node, dist (least; 0: the start itself): what each start (tag, node) reaches along the edges, or against them.

    A frontier that grows a level at a time: work follows what is reached, and no closure of the graph is made."""
    here, there = ("dst", "src") if up else ("src", "dst")
    e = cut(edges.select("src", "dst").distinct())
    seen = front = cut(start.select("tag", "node").distinct().withColumn("dist", F.lit(0)))
    dist = 0
    while True:
        dist += 1
        step = front.join(e, F.col("node") == F.col(here)).select("tag", F.col(there).alias("node")).distinct()
        front = cut(step.join(seen, ["tag", "node"], "left_anti").withColumn("dist", F.lit(dist)))
        if front.isEmpty():
            return seen
        seen = cut(seen.unionByName(front))


def orphans(edges: DataFrame, root: str) -> DataFrame:
    """Nodes that the root doesn't reach."""
    nodes = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    return nodes.join(reachable(edges, root), "node", "left_anti")


def ancestors(edges: DataFrame) -> DataFrame:
    """node, ancestor, dist (least): the closure, by squaring: a round doubles the length of the paths."""
    now = cut(edges.select(F.col("dst").alias("node"), F.col("src").alias("ancestor"), F.lit(1).alias("dist")).distinct())
    size = now.count()
    while True:
        step = now.alias("a").join(now.alias("b"), F.col("a.ancestor") == F.col("b.node")).select(F.col("a.node").alias("node"), F.col("b.ancestor").alias("ancestor"), (F.col("a.dist") + F.col("b.dist")).alias("dist"))
        nxt = cut(now.unionByName(step).groupBy("node", "ancestor").agg(F.min("dist").alias("dist")))
        grown = nxt.agg(F.count(F.lit(1)).alias("n"), F.sum("dist").alias("d")).first()
        if (grown["n"], grown["d"]) == size:
            return nxt
        now, size = nxt, (grown["n"], grown["d"])


def trim(edges: DataFrame) -> DataFrame:
    """The edges that may lie on a cycle: those whose ends have both an edge in and an edge out, again and again."""
    now = cut(edges.select("src", "dst").where("src <> dst").distinct())
    n = now.count()
    while True:
        inner = now.select(F.col("dst").alias("x")).intersect(now.select(F.col("src").alias("x")))
        kept = now.join(inner.withColumnRenamed("x", "src"), "src", "left_semi").join(inner.withColumnRenamed("x", "dst"), "dst", "left_semi").select("src", "dst")
        now = cut(kept)
        left = now.count()
        if left == n:
            return now
        n = left


def components(edges: DataFrame, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """node, scc (least member), scc_size of every node on a cycle.

    What remains after trimming goes to one task while it is small; else labels are coloured: every node takes
    the least label that reaches it, and those that its own label's node is reached from form a component."""
    core = trim(edges)
    if core.count() <= local_edges:
        found = core.withColumn("g", F.lit(1)).groupBy("g").applyInPandas(_tarjan_rows, "node string, scc string")
    else:
        found = _coloured(core)
    size = Window.partitionBy("scc")
    return cut(found).withColumn("scc_size", F.count(F.lit(1)).over(size)).where("scc_size > 1").select("node", "scc", "scc_size")


def _coloured(core: DataFrame) -> DataFrame:
    done, e = None, core
    while not e.isEmpty():
        label = cut(e.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("label", F.col("node")))
        while True:
            pulled = e.join(label, F.col("src") == F.col("node")).groupBy("dst").agg(F.min("label").alias("other"))
            nxt = cut(label.join(pulled, F.col("node") == F.col("dst"), "left").select("node", F.least("label", F.coalesce("other", "label")).alias("label")))
            if nxt.join(label.withColumnRenamed("label", "was"), "node").where("label <> was").isEmpty():
                break
            label = nxt
        same = e.join(label.select(F.col("node").alias("src"), F.col("label").alias("ls")), "src").join(label.select(F.col("node").alias("dst"), F.col("label").alias("ld")), "dst").where("ls = ld")
        # backwards from the node that gave the label
        back = label.where("node = label").select("node", "label")
        front = back
        while True:
            nxt = same.join(front, F.col("dst") == F.col("node")).select(F.col("src").alias("node"), F.col("ls").alias("label")).distinct().join(back, "node", "left_anti")
            front = cut(nxt)
            if front.isEmpty():
                break
            back = cut(back.unionByName(front))
        got = back.select("node", F.col("label").alias("scc"))
        done = cut(got if done is None else done.unionByName(got))
        rest = e.join(got.select(F.col("node").alias("src")), "src", "left_anti").join(got.select(F.col("node").alias("dst")), "dst", "left_anti")
        e = trim(rest)
    return done if done is not None else core.select(F.col("src").alias("node"), F.col("src").alias("scc"))


def tarjan(edges: list[tuple[str, str]]) -> dict[str, str]:
    """Least member of each node's strongly connected component, without recursion."""
    out: dict[str, list[str]] = {}
    for a, b in sorted(edges):
        out.setdefault(a, []).append(b)
        out.setdefault(b, [])
    index: dict[str, int] = {}
    low: dict[str, int] = {}
    on: set[str] = set()
    stack: list[str] = []
    scc: dict[str, str] = {}
    for start in out:
        if start in index:
            continue
        index[start] = low[start] = len(index)
        stack.append(start)
        on.add(start)
        work = [(start, iter(out[start]))]
        while work:
            v, it = work[-1]
            for w in it:
                if w not in index:
                    index[w] = low[w] = len(index)
                    stack.append(w)
                    on.add(w)
                    work.append((w, iter(out[w])))
                    break
                if w in on:
                    low[v] = min(low[v], index[w])
            else:
                work.pop()
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[v])
                if low[v] == index[v]:
                    own = []
                    while True:
                        w = stack.pop()
                        on.discard(w)
                        own.append(w)
                        if w == v:
                            break
                    scc.update(dict.fromkeys(own, min(own)))
    return scc


def _tarjan_rows(rows: pd.DataFrame) -> pd.DataFrame:
    scc = tarjan(list(zip(rows["src"], rows["dst"], strict=True)))
    return pd.DataFrame({"node": list(scc), "scc": list(scc.values())})


def primary_lineage(tree: DataFrame, root: str) -> DataFrame:
    """node, path (from the node to the root), depth, by joining paths of doubling length."""
    now = cut(tree.select(F.col("child").alias("node"), F.col("parent").alias("top"), F.array("child", "parent").alias("path")))
    while not now.where(F.col("top") != root).isEmpty():
        up = now.select(F.col("node").alias("top"), F.col("top").alias("top2"), F.slice("path", 2, F.size("path")).alias("more"))
        nxt = cut(now.join(up, "top", "left").select("node", F.coalesce("top2", "top").alias("top"), F.when(F.col("more").isNull(), F.col("path")).otherwise(F.concat("path", "more")).alias("path")))
        if nxt.where(F.col("top") != root).count() and nxt.agg(F.sum(F.size("path"))).first() == now.agg(F.sum(F.size("path"))).first():
            break
        now = nxt
    return now.where(F.col("top") == root).select("node", F.array_join("path", " > ").alias("path"), (F.size("path") - 1).cast("long").alias("depth"))


def _flagged(dag: DataFrame, tree: DataFrame) -> DataFrame:
    """The edges of the DAG, with prime: whether they are in the tree."""
    t = tree.select(F.col("child").alias("dst"), F.col("parent").alias("src"), F.lit(True).alias("prime"))
    return cut(dag.select("src", "dst").join(t, ["src", "dst"], "left").select("src", "dst", F.coalesce("prime", F.lit(False)).alias("prime")))


def all_lineages(dag: DataFrame, tree: DataFrame, root: str, leaves: DataFrame, max_depth: int | None = None) -> DataFrame:
    """node, path, is_primary: all root paths of the leaves, however long. An open path after max_depth edges, if given, or a cycle is an error."""
    e = _flagged(dag, tree)
    now = leaves.select("node", F.col("node").alias("top"), F.array("node").alias("path"), F.lit(True).alias("is_primary"))
    done, depth = None, 0
    longer = F.when(F.array_contains("path", F.col("src")), F.raise_error(F.concat(F.lit("cycle of lineages at "), F.col("src"))).cast("array<string>")).otherwise(F.array_append("path", F.col("src")))
    while True:
        now = now.join(e, F.col("top") == F.col("dst")).select("node", F.col("src").alias("top"), longer.alias("path"), (F.col("is_primary") & F.col("prime")).alias("is_primary"))
        now, depth = cut(now), depth + 1
        ended = now.where(F.col("top") == root)
        done = ended if done is None else done.unionByName(ended)
        now = now.where(F.col("top") != root)
        if now.isEmpty():
            break
        if depth == max_depth:
            raise ValueError(f"lineages of more than {max_depth} edges")
    return done.select("node", F.array_join("path", " > ").alias("path"), "is_primary")


def lineage_counts(dag: DataFrame, tree: DataFrame, root: str, leaves: DataFrame) -> DataFrame:
    """node, is_primary, lineages: how many root paths a leaf has, counted from the root down by their length; no path is built."""
    e = _flagged(dag, tree)
    most = e.select("dst").distinct().count()
    now = e.sparkSession.createDataFrame([(root, True, 1)], "node string, is_primary boolean, lineages long")
    done, depth = None, 0
    while True:
        step = now.join(e, F.col("node") == F.col("src")).select(F.col("dst").alias("node"), (F.col("is_primary") & F.col("prime")).alias("is_primary"), "lineages")
        now, depth = cut(step.groupBy("node", "is_primary").agg(F.sum("lineages").alias("lineages"))), depth + 1
        done = now if done is None else done.unionByName(now)
        if now.isEmpty():
            break
        if depth > most:
            raise ValueError("cycle of lineages")
    return done.join(leaves.select("node").distinct(), "node", "left_semi").groupBy("node", "is_primary").agg(F.sum("lineages").alias("lineages"))
