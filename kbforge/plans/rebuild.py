"""Full rebuild with times by stage, safe incremental updates, and the build report."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kbforge.operators.acyclic import break_cycles, dag
from kbforge.operators.arborescence import solve
from kbforge.operators.curate import apply_structure, apply_weights, signals, violations
from kbforge.operators.weights import assemble
from kbforge.plans.cut import cut


class Timing:
    """Wall seconds of named stages."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def stage(self, name: str) -> Iterator[None]:
        start = time.monotonic()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.monotonic() - start


@dataclass
class KnowledgeBase:
    """A build: the edges that commands leave, their weights, the tree, the acyclic graph, and what happened."""

    edges: DataFrame
    weighted: DataFrame
    tree: DataFrame
    removed: DataFrame
    dag: DataFrame
    timing: Timing
    violated: DataFrame | None = None


def rebuild(edges: DataFrame, web: DataFrame, lists: DataFrame, root: str, commands: DataFrame | None = None, automatic: DataFrame | None = None) -> KnowledgeBase:
    """Everything anew from the raw graph, each command at its stage: nodes, edges and placements before anything else,
    recommendations and preferences as the first components of the weights, single components after, then the tree and the acyclic
    graph, and last the commands that are violated. The same commands work again on a raw graph that has changed.

    web, lists: the two co-occurrence signals (src, dst, score); automatic: a tree without commands, to find redundant ones."""
    timing = Timing()
    with timing.stage("raw graph"):
        own = cut(apply_structure(edges, commands) if commands is not None else edges.select("src", "dst").distinct())
    with timing.stage("weights"):
        rec, pref = signals(own, commands) if commands is not None else (None, None)
        weighted = assemble(own, web, lists, rec, pref)
        weighted = cut(apply_weights(weighted, commands) if commands is not None else weighted)
    with timing.stage("tree and acyclic graph"):
        tree = solve(weighted, root)
        removed = break_cycles(weighted, tree)
        whole = cut(dag(own, tree, removed))
    violated = None
    if commands is not None:
        with timing.stage("reports"):
            nodes = edges.select(F.explode(F.array("src", "dst")).alias("node")).unionByName(own.select(F.explode(F.array("src", "dst")).alias("node"))).distinct()
            violated = cut(violations(commands, nodes, tree, automatic))
    return KnowledgeBase(own, weighted, tree, removed, whole, timing, violated)


def vertical_of(tree: DataFrame, root: str) -> DataFrame:
    """node, vertical: the child of the root above each node of a tree, by pointers that double their reach."""
    tops = tree.where(F.col("parent") == root).select(F.col("child").alias("node"), F.col("child").alias("vertical"))
    now = cut(tree.where(F.col("parent") != root).select(F.col("child").alias("node"), F.col("parent").alias("at")))
    done = cut(tops)
    while not now.isEmpty():
        reached = now.join(done.withColumnRenamed("node", "at"), "at").select("node", "vertical")
        left = now.join(reached, "node", "left_anti")
        hop = left.join(now.select(F.col("node").alias("at"), F.col("at").alias("next")), "at", "left").select("node", F.coalesce("next", "at").alias("at"))
        done, before, now = cut(done.unionByName(reached)), now, cut(hop)
        if now.count() == before.count() and now.exceptAll(before).isEmpty():
            break
    return done


def storage(spark: SparkSession, tables: dict[str, DataFrame], folder: str) -> DataFrame:
    """artefact, bytes, files: what each table takes on disk as Parquet."""
    conf = spark._jsc.hadoopConfiguration()
    out = []
    for name, df in tables.items():
        df.write.mode("overwrite").parquet(f"{folder}/{name}")
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{name}")
        summary = path.getFileSystem(conf).getContentSummary(path)
        out.append((name, summary.getLength(), summary.getFileCount()))
    return spark.createDataFrame(out, "artefact string, bytes long, files long")


def classify_updates(delta: DataFrame, kb_nodes: DataFrame) -> DataFrame:
    """delta (node, parent, kind: instance or synonym or other) with safe: may be applied without a rebuild.

    Safe are synonyms of known nodes, and new instances with exactly one parent, which is known."""
    parents = delta.groupBy("node").agg(F.count_distinct("parent").alias("parents"))
    known = kb_nodes.select(F.col("node").alias("parent"), F.lit(True).alias("parent_known")).distinct()
    old = kb_nodes.select("node", F.lit(True).alias("old")).distinct()
    d = delta.join(parents, "node").join(known, "parent", "left").join(old, "node", "left")
    instance = (F.col("kind") == "instance") & (F.col("parents") == 1) & F.col("old").isNull()
    safe = F.coalesce(F.col("parent_known"), F.lit(False)) & ((F.col("kind") == "synonym") | instance)
    return d.select("node", "parent", "kind", safe.alias("safe"))


def apply_safe(edges: DataFrame, delta: DataFrame, kb_nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The edges with the safe instances added, and the queue of what waits for the next rebuild."""
    judged = classify_updates(delta, kb_nodes)
    new = judged.where("safe and kind = 'instance'").select(F.col("parent").alias("src"), F.col("node").alias("dst"))
    return edges.select("src", "dst").unionByName(new), judged.where("not safe").drop("safe")


def report(before: DataFrame, after: DataFrame) -> DataFrame:
    """measure, was, now, change of two builds' measures (measure, value)."""
    a, b = before.select("measure", F.col("value").alias("was")), after.select("measure", F.col("value").alias("now"))
    return a.join(b, "measure", "full").select("measure", "was", "now", (F.coalesce("now", F.lit(0)) - F.coalesce("was", F.lit(0))).alias("change"))
