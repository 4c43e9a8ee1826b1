"""The DAG that keeps all lineages: cycles broken at their lightest edge.

The tree's edges are raised above all others first, so none of them is ever lost. Order-free form
(`reverse`): with edges in strict order by (weight, then edge), an edge goes if its head still reaches its
tail over heavier edges alone; each removed edge is then the lightest of some cycle. `greedy` keeps more:
an edge stays unless it closes a cycle with edges kept before. `dfs` follows a depth-first search and cuts
the lightest edge of each cycle that it meets, one at a time. Cycles lie within strongly connected
components, so these are worked on apart, one task each.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.operators.graphs import components
from kbforge.plans.cut import cut

Edge = tuple[str, str]


def boost(edges: DataFrame, tree: DataFrame) -> DataFrame:
    """edges with a component in front of w: 1 for the tree's."""
    t = tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"), F.lit(1).cast("long").alias("up"))
    return edges.join(t, ["src", "dst"], "left").select("src", "dst", F.concat(F.array(F.coalesce("up", F.lit(0).cast("long"))), "w").alias("w"))


def _reaches(out: dict[str, set[str]], a: str, b: str) -> bool:
    seen, todo = {a}, [a]
    while todo:
        x = todo.pop()
        if x == b:
            return True
        for y in out.get(x, ()):
            if y not in seen:
                seen.add(y)
                todo.append(y)
    return False


def removed_edges(edges: list[tuple[str, str, tuple[int, ...]]], mode: str) -> list[Edge]:
    """The edges that go. Of equally heavy edges the smaller counts as the heavier."""
    ranked = [(a, b) for _, a, b in sorted((tuple(-x for x in w), a, b) for a, b, w in edges)]
    gone: list[Edge] = []
    out: dict[str, set[str]] = {}
    if mode in ("reverse", "greedy"):
        for a, b in ranked:  # from the heaviest
            if _reaches(out, b, a):
                gone.append((a, b))
                if mode == "greedy":
                    continue
            out.setdefault(a, set()).add(b)
        return gone
    if mode != "dfs":
        raise ValueError(f"no mode {mode}")
    place = {e: k for k, e in enumerate(ranked)}
    for a, b in ranked:
        out.setdefault(a, set()).add(b)
    while cycle := _cycle(out):
        worst = max(cycle, key=place.__getitem__)
        out[worst[0]].discard(worst[1])
        gone.append(worst)
    return gone


def _cycle(out: dict[str, set[str]]) -> list[Edge]:
    """The edges of the first cycle that a depth-first search in order of names meets."""
    colour: dict[str, int] = {}
    for start in sorted(out):
        if colour.get(start):
            continue
        path, work = [start], [iter(sorted(out.get(start, ())))]
        colour[start] = 1
        while work:
            for y in work[-1]:
                if colour.get(y) == 1:
                    ring = [*path[path.index(y) :], y]
                    return list(zip(ring[:-1], ring[1:], strict=True))
                if not colour.get(y):
                    colour[y] = 1
                    path.append(y)
                    work.append(iter(sorted(out.get(y, ()))))
                    break
            else:
                colour[path.pop()] = 2
                work.pop()
    return []


def _remove(mode: str):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        gone = removed_edges(list(zip(rows["src"], rows["dst"], map(tuple, rows["w"]), strict=True)), mode)
        return pd.DataFrame(gone, columns=["src", "dst"])

    return run


def break_cycles(edges: DataFrame, tree: DataFrame | None, mode: str = "reverse") -> DataFrame:
    """src, dst of the removed edges. tree: its edges are raised; None leaves the weights as they are (the ablation)."""
    e = cut((boost(edges, tree) if tree is not None else edges).where("src <> dst").groupBy("src", "dst").agg(F.max("w").alias("w")))
    scc = cut(components(e).select("node", "scc"))
    inner = e.join(scc.select(F.col("node").alias("src"), "scc"), "src").join(scc.select(F.col("node").alias("dst"), F.col("scc").alias("other")), "dst").where("scc = other")
    return cut(inner.select("scc", "src", "dst", "w").groupBy("scc").applyInPandas(_remove(mode), "src string, dst string"))


def dag(edges: DataFrame, tree: DataFrame, removed: DataFrame) -> DataFrame:
    """src, dst, is_primary: the edges that stay."""
    t = tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"), F.lit(True).alias("t"))
    kept = edges.where("src <> dst").select("src", "dst").distinct().join(removed, ["src", "dst"], "left_anti")
    return kept.join(t, ["src", "dst"], "left").select("src", "dst", F.coalesce("t", F.lit(False)).alias("is_primary"))


def invariants(edges: DataFrame, tree: DataFrame, removed: DataFrame) -> DataFrame:
    """tree_edges_lost, cyclic_nodes, missing_edges, extra_edges; all are 0 when the DAG is right."""
    d = dag(edges, tree, removed)
    t = tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))
    g = edges.where("src <> dst").select("src", "dst").distinct()
    every = d.select("src", "dst").unionByName(removed)
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = n(t.join(d, ["src", "dst"], "left_anti"), "tree_edges_lost").crossJoin(n(components(d), "cyclic_nodes"))
    return out.crossJoin(n(g.join(every, ["src", "dst"], "left_anti"), "missing_edges")).crossJoin(n(every.join(g, ["src", "dst"], "left_anti"), "extra_edges"))
