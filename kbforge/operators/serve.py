"""Traversal functions, one node at a time or precomputed for all as JSON."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class Api:
    """Functions of a tree (child, parent), set at a time: each gives node and value."""

    def __init__(self, tree: DataFrame, closure: DataFrame) -> None:
        self.tree, self.closure = tree, closure
        inner = tree.select(F.col("parent").alias("node")).distinct()
        self.leaf = tree.select(F.col("child").alias("node")).join(inner, "node", "left_anti")

    def parents(self) -> DataFrame:
        return self.tree.select(F.col("child").alias("node"), F.col("parent").alias("value"))

    def children(self) -> DataFrame:
        return self.tree.select(F.col("parent").alias("node"), F.col("child").alias("value"))

    def num_children(self) -> DataFrame:
        return self.children().groupBy("node").agg(F.count(F.lit(1)).alias("n"))

    def ancestors(self) -> DataFrame:
        return self.closure.select("node", F.col("ancestor").alias("value"))

    def descendants(self) -> DataFrame:
        return self.closure.select(F.col("ancestor").alias("node"), F.col("node").alias("value"))

    def leaves(self) -> DataFrame:
        """How many leaves lie under each inner node."""
        return self.closure.join(self.leaf, "node", "left_semi").groupBy(F.col("ancestor").alias("node")).agg(F.count(F.lit(1)).alias("n"))

    def siblings(self) -> DataFrame:
        """How many other children each node's parent has (lists of them would grow with the square of a hub)."""
        return self.tree.join(self.num_children().withColumnRenamed("node", "parent"), "parent").select(F.col("child").alias("node"), (F.col("n") - 1).alias("n"))

    def precomputed(self) -> DataFrame:
        """fn, node, json: the answer of every function that fits a row, for every node."""
        parts = [
            self.parents().select(F.lit("parents").alias("fn"), "node", F.to_json(F.struct(F.col("value").alias("parent"))).alias("json")),
            self.num_children().select(F.lit("num_children").alias("fn"), "node", F.to_json(F.struct("n")).alias("json")),
            self.ancestors().groupBy("node").agg(F.array_sort(F.collect_list("value")).alias("ancestors")).select(F.lit("ancestors").alias("fn"), "node", F.to_json(F.struct("ancestors")).alias("json")),
        ]
        return parts[0].unionByName(parts[1]).unionByName(parts[2])


def get(store: DataFrame, fn: str, node: str) -> DataFrame:
    """One stored answer; the filter reaches the files' partition of fn."""
    return store.where((F.col("fn") == fn) & (F.col("node") == node)).select("json")


def publish(store: DataFrame, path: str) -> None:
    """Writes answers partitioned by function, as the source of a key-value store."""
    store.write.mode("overwrite").partitionBy("fn").parquet(path)


def fork(base: DataFrame, added: DataFrame, dropped: DataFrame) -> DataFrame:
    """An application's own copy: the shared edges less its deletions and with its additions, over the same files."""
    return base.select("src", "dst").join(dropped, ["src", "dst"], "left_anti").unionByName(added.select("src", "dst")).distinct()
