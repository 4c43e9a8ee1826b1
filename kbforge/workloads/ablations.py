"""What the choices buy: baselines and alternatives side by side, as small reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.operators import acyclic, integrate, mentions, relations
from kbforge.operators.graphs import ancestors
from kbforge.plans.cut import cut
from kbforge.sources.catalog import Catalog
from kbforge.workloads import REGISTRY
from kbforge.workloads.graph import built, naming
from kbforge.workloads.knowledge import infobox, part_dictionary, prioritized, queries_df, source_and_kb
from kbforge.workloads.relational import n

Q = REGISTRY.query


@Q("q_ablation_boost")
def q_ablation_boost(spark, d) -> DataFrame:
    """Tree edges lost when cycles are broken with and without the tree raised (0 with it)."""
    b = built(spark, d)
    t = b.tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))
    lost = lambda gone, name: gone.join(t, ["src", "dst"], "left_semi").agg(n().alias("lost")).withColumn("mode", F.lit(name))
    return lost(b.removed, "boosted").unionByName(lost(acyclic.break_cycles(b.weighted, None), "unboosted"))


@Q("q_ablation_lineages")
def q_ablation_lineages(spark, d) -> DataFrame:
    """Pairs of part and ancestor that a query could reach through the tree alone, and through the DAG."""
    b = built(spark, d)
    e = cut(naming(Catalog(spark, d)).distinct())
    t = e.join(b.tree.select(F.col("parent").alias("src"), F.col("child").alias("dst")), ["src", "dst"], "left_semi")
    count = lambda g, name: ancestors(g).agg(n().alias("pairs")).withColumn("over", F.lit(name))
    return count(t, "tree").unionByName(count(e, "dag"))


@Q("q_ablation_typed")
def q_ablation_typed(spark, d) -> DataFrame:
    """Relations and labels of declared predicates against free-form extraction."""
    typed = infobox(Catalog(spark, d)).where(F.col("label") == "nation")
    one = lambda r, name: r.agg(n().alias("relations"), F.count_distinct("label").alias("labels")).withColumn("how", F.lit(name))
    return one(typed, "typed").unionByName(one(prioritized(spark, d), "free"))


@Q("q_ablation_pruning")
def q_ablation_pruning(spark, d) -> DataFrame:
    """Relations that stay, and sources that keep any, by how far the graph is pruned."""
    r = cut(prioritized(spark, d))
    out = None
    for worst in range(1, 6):
        x = relations.prune_by_class(r, worst).agg(n().alias("relations"), F.count_distinct("src").alias("sources")).withColumn("worst", F.lit(worst))
        out = x if out is None else out.unionByName(x)
    return out


@Q("q_ablation_cascade")
def q_ablation_cascade(spark, d) -> DataFrame:
    """Matches of the exact case alone against the whole cascade."""
    source, kb, con = source_and_kb(spark, d)
    right = lambda m, name: m.where("kb_id is not null").agg(n().alias("matched"), F.count_if(F.col("sid") == F.col("kb_id")).alias("correct")).withColumn("how", F.lit(name))
    return right(integrate.exact(source, kb), "exact").unionByName(right(integrate.cascade(source, kb, con), "cascade"))


@Q("q_ablation_dictionary")
def q_ablation_dictionary(spark, d) -> DataFrame:
    """Mentions found by dictionary against runs of capitalised words, in short messages."""
    q = queries_df(spark)
    found = mentions.detect(q, part_dictionary(spark, d), 2).agg(n().alias("mentions")).withColumn("how", F.lit("dictionary"))
    runs = q.select(F.explode(F.regexp_extract_all("text", F.lit(r"\b[A-Z][A-Za-z0-9_]+(?: [A-Z][A-Za-z0-9_]+)*"), 0)).alias("m")).agg(n().alias("mentions")).withColumn("how", F.lit("capitals"))
    return found.unionByName(runs)
