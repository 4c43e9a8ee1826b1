"""Collects the queries of the library and the SQL that each must agree with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


class Registry:
    """Names of queries, with the function and (where SQL can say it) the oracle of each."""

    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.oracles: dict[str, str] = {}

    def query(self, name: str, oracle: str | None = None) -> Callable[[Query], Query]:
        """Decorator: registers a query under a name that isn't taken yet."""

        def keep(f: Query) -> Query:
            if name in self.queries:
                raise ValueError(f"two queries are named {name}")
            self.queries[name] = f
            if oracle is not None:
                self.oracles[name] = oracle
            return f

        return keep


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the data set, read by Spark so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
