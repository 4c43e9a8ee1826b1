"""Taxonomy trees: maximum arborescences under lexicographic weight vectors, and the baselines beside them.

Vectors of exact integers under component-wise addition, compared lexicographically, form an ordered group;
so contraction, which subtracts weights, stays correct. A node that lies on no cycle takes its best edge.
The choice inside a strongly connected component depends on no other component, so components are solved
apart, each in a task of its own.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.operators.graphs import components, reachable
from kbforge.plans.cut import cut

Vector = tuple[int, ...]


def best_parent(edges: DataFrame) -> DataFrame:
    """child, parent: each node's heaviest edge; of equal ones that of the smallest parent."""
    heaviest = edges.groupBy("dst").agg(F.max("w").alias("w"))
    return edges.join(heaviest, ["dst", "w"]).groupBy("dst").agg(F.min("src").alias("parent")).select(F.col("dst").alias("child"), "parent")


def maximum_branching(edges: list[tuple[str, str, Vector]], root: str) -> dict[str, str]:
    """Parent of each node but the root, of the heaviest spanning arborescence; ties go to the smallest edge.

    Every node must be reachable. Cycles of best edges are contracted level by level and opened again from
    the last level to the first."""
    # an edge now: (source, target, weight now, the edge it stands for one level below)
    level = [(a, b, w, i) for i, (a, b, w) in enumerate(edges) if a != b and b != root]
    stack, serial = [], 0
    while True:
        best: dict[str, tuple] = {}
        for e in level:
            old = best.get(e[1])
            if old is None or (e[2], _falling(e)) > (old[2], _falling(old)):
                best[e[1]] = e
        cycle_of: dict[str, str] = {}
        state: dict[str, int] = {}
        for v in sorted(best):
            path, x = [], v
            while x in best and x not in state:
                state[x] = 1
                path.append(x)
                x = best[x][0]
            if x in best and state.get(x) == 1 and x in path:
                serial += 1
                for y in path[path.index(x) :]:
                    cycle_of[y] = f"\0{serial:09d}"
            for y in path:
                state[y] = 2
        if not cycle_of:
            break
        stack.append((best, cycle_of, level))
        nxt: dict[tuple[str, str], tuple] = {}
        for k, (a, b, w, _) in enumerate(level):
            x, y = cycle_of.get(a, a), cycle_of.get(b, b)
            if x == y:
                continue
            if b in cycle_of:
                w = tuple(p - q for p, q in zip(w, best[b][2], strict=True))
            old = nxt.get((x, y))
            if old is None or w > old[2]:
                nxt[x, y] = (x, y, w, k)
        level = sorted(nxt.values(), key=lambda e: (e[0], e[1]))
    chosen = {e[3] for e in best.values()}  # places in the level below
    while stack:
        best, cycle_of, below = stack.pop()
        entered = {below[k][1] for k in chosen}
        place = {(e[0], e[1]): k for k, e in enumerate(below) if best.get(e[1]) is e}
        for v in cycle_of:
            if v not in entered:
                chosen.add(place[best[v][0], v])
        chosen = {below[k][3] for k in chosen}
    return {edges[i][1]: edges[i][0] for i in chosen}


def _falling(e: tuple) -> tuple:
    """Orders equal weights so that the smallest source wins a maximum."""
    return tuple(-ord(c) for c in e[0]) + (1,)


def _solve(rows: pd.DataFrame) -> pd.DataFrame:
    """One component: edges from outside come from one made-up root that remembers their true source."""
    inside = set(rows.loc[rows["inner"], "dst"]) | set(rows.loc[rows["inner"], "src"])
    edges, true = [], {}
    for a, b, w in sorted(zip(rows["src"], rows["dst"], map(tuple, rows["w"]), strict=True)):
        if a in inside:
            edges.append((a, b, w))
        else:
            old = true.get(b)
            if old is None or w > old[1]:
                true[b] = (a, w)
    edges += [("", b, w) for b, (_, w) in true.items()]
    parent = maximum_branching(sorted(edges), "")
    return pd.DataFrame({"child": list(parent), "parent": [p if p else true[c][0] for c, p in parent.items()]})


def solve(edges: DataFrame, root: str, scalar: int | None = None) -> DataFrame:
    """child, parent of the maximum arborescence of all that the root reaches. edges: src, dst, w.

    scalar: only this component of the vectors counts (the single-weight baseline)."""
    e = edges.where((F.col("src") != F.col("dst")) & (F.col("dst") != root))
    if scalar is not None:
        e = e.withColumn("w", F.array(F.element_at("w", scalar + 1)))
    seen = reachable(e, root).select(F.col("node").alias("src"))
    e = cut(e.join(seen, "src", "left_semi").groupBy("src", "dst").agg(F.max("w").alias("w")))
    scc = cut(components(e).select("node", "scc"))
    marked = e.join(scc.select(F.col("node").alias("dst"), F.col("scc").alias("scc")), "dst", "left").join(scc.select(F.col("node").alias("src"), F.col("scc").alias("from")), "src", "left")
    marked = cut(marked)
    plain = best_parent(marked.where("scc is null").select("src", "dst", "w"))
    cyclic = marked.where("scc is not null").withColumn("inner", F.coalesce(F.col("from") == F.col("scc"), F.lit(False)))
    return cut(plain.unionByName(cyclic.select("scc", "src", "dst", "w", "inner").groupBy("scc").applyInPandas(_solve, "child string, parent string")))


def bfs_tree(edges: DataFrame, root: str) -> DataFrame:
    """child, parent: any spanning tree, each node under the smallest parent one level nearer to the root (a baseline)."""
    depth = reachable(edges, root)
    a, b = depth.select(F.col("node").alias("src"), F.col("depth").alias("ds")), depth.select(F.col("node").alias("dst"), F.col("depth").alias("dd"))
    return edges.join(a, "src").join(b, "dst").where("dd = ds + 1").groupBy(F.col("dst").alias("child")).agg(F.min("src").alias("parent"))


def objective(edges: DataFrame, tree: DataFrame) -> DataFrame:
    """component, total: what the tree's edges weigh together."""
    w = edges.groupBy("src", "dst").agg(F.max("w").alias("w")).join(tree, (F.col("src") == F.col("parent")) & (F.col("dst") == F.col("child")))
    return w.select(F.posexplode("w").alias("component", "x")).groupBy(F.col("component").cast("long").alias("component")).agg(F.sum("x").alias("total"))


def certificate(edges: DataFrame, tree: DataFrame, root: str) -> DataFrame:
    """nodes, edges, unreachable, multi_parent, on_cycle: whether the tree spans what the root reaches."""
    reach = reachable(edges, root)
    below = reachable(tree.select(F.col("parent").alias("src"), F.col("child").alias("dst")), root)
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = n(reach, "nodes").crossJoin(n(tree, "edges")).crossJoin(n(reach.join(below, "node", "left_anti"), "unreachable"))
    out = out.crossJoin(n(tree.groupBy("child").count().where("count > 1"), "multi_parent"))
    return out.crossJoin(n(components(tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))), "on_cycle"))
