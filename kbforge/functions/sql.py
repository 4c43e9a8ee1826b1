"""The library's functions for SQL: temporary functions of a session, native where SQL can say them."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.udtf import UserDefinedTableFunction

_KEY = r"trim(regexp_replace(regexp_replace(lower({}), '^category:', ''), '\\s+', ' '))"

#: name, parameters, type and body of each scalar function.
SCALARS = (
    ("kb_name_key", "name STRING", "STRING", _KEY.format("name")),
    ("kb_vec_add", "a ARRAY<BIGINT>, b ARRAY<BIGINT>", "ARRAY<BIGINT>", "zip_with(a, b, (x, y) -> x + y)"),
    ("kb_vec_sub", "a ARRAY<BIGINT>, b ARRAY<BIGINT>", "ARRAY<BIGINT>", "zip_with(a, b, (x, y) -> x - y)"),
    (
        "kb_wilson", "k BIGINT, n BIGINT", "STRUCT<low: DOUBLE, high: DOUBLE>",
        "named_struct('low', (k / n + 1.9208D / n - 1.96D * sqrt(k / n * (1 - k / n) / n + 0.9604D / (n * n))) / (1 + 3.8416D / n),"
        " 'high', (k / n + 1.9208D / n + 1.96D * sqrt(k / n * (1 - k / n) / n + 0.9604D / (n * n))) / (1 + 3.8416D / n))",
    ),
    ("kb_merge_terms", "a MAP<STRING, BIGINT>, b MAP<STRING, BIGINT>", "MAP<STRING, BIGINT>", "map_zip_with(a, b, (k, x, y) -> coalesce(x, 0L) + coalesce(y, 0L))"),
    (
        "kb_name_sim", "parent STRING, child STRING", "BIGINT",
        "(SELECT CAST(CASE WHEN startswith(c, p || ' by ') THEN 1000000"
        " WHEN startswith(c, p || ' of ') OR startswith(c, p || ' in ') OR startswith(c, p || ' from ') OR startswith(c, p || ' for ') THEN 900000"
        " WHEN regexp_replace(element_at(pt, -1), 's$', '') = regexp_replace(element_at(ct, -1), 's$', '') THEN 800000"
        " WHEN size(array_intersect(pt, ct)) = size(array_distinct(pt)) THEN 600000"
        " ELSE floor(500000 * size(array_intersect(pt, ct)) / size(array_union(pt, ct))) END AS BIGINT)"
        f" FROM (SELECT *, split(p, ' ') AS pt, split(c, ' ') AS ct FROM (SELECT {_KEY.format('parent')} AS p, {_KEY.format('child')} AS c)))",
    ),
)


class Ngrams:
    """start, n and gram of the runs of up to most words of a text."""

    def eval(self, text: str, most: int):
        words = [w for w in re.split(r"[\W_]+", (text or "").lower()) if w]
        for size in range(1, most + 1):
            for i in range(len(words) - size + 1):
                yield i + 1, size, " ".join(words[i : i + size])


def register(spark: SparkSession) -> list[str]:
    """Registers the functions in a session: kb_name_key, kb_name_sim, kb_vec_add, kb_vec_sub, kb_wilson, kb_merge_terms, kb_ngrams."""
    for name, args, out, body in SCALARS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {out} RETURN {body}")
    grams: UserDefinedTableFunction = F.udtf(Ngrams, returnType="start int, n int, gram string")
    spark.udtf.register("kb_ngrams", grams)
    return [*(x[0] for x in SCALARS), "kb_ngrams"]


def register_tree(spark: SparkSession, tree: DataFrame, closure: DataFrame | None = None) -> list[str]:
    """Views and table functions over a tree (child, parent): kb_parents, kb_children, kb_num_children, and with a closure
    (node, ancestor, dist) kb_ancestors, kb_descendants and kb_lineage."""
    tree.createOrReplaceTempView("kb_tree")
    functions = {
        "kb_parents": ("value STRING", "SELECT parent FROM kb_tree WHERE child = item"),
        "kb_children": ("value STRING", "SELECT child FROM kb_tree WHERE parent = item"),
        "kb_num_children": ("n BIGINT", "SELECT count(*) FROM kb_tree WHERE parent = item"),
    }
    if closure is not None:
        closure.createOrReplaceTempView("kb_closure")
        functions |= {
            "kb_ancestors": ("value STRING", "SELECT ancestor FROM kb_closure WHERE node = item"),
            "kb_descendants": ("value STRING", "SELECT node FROM kb_closure WHERE ancestor = item"),
            "kb_lineage": ("path STRING", "SELECT array_join(transform(array_sort(collect_list(struct(dist, ancestor))), x -> x.ancestor), ' > ') FROM kb_closure WHERE node = item"),
        }
    for name, (out, body) in functions.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(item STRING) RETURNS TABLE({out}) RETURN {body}")
    return list(functions)
