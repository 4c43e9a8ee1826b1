"""Edge tags, signals and weight vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.functions.names import MILLION, name_similarity, ppm
from kbforge.plans.cut import cut

# A category and its article of the same name, a subcategory, an article.
TAG_WEIGHTS = {"artcat": 3, "subcategory": 2, "article": 1}


def name_of(node):
    """The name in a node's key, which is kind:class:name."""
    return F.lower(F.regexp_replace(node, r"^[a-z]+:(?:[a-z]+:)?", ""))


def tag(edges: DataFrame) -> DataFrame:
    """src, dst, tag, tag_weight of each edge: by the child's kind, and whether an article bears its category's name."""
    article = F.startswith("dst", F.lit("a:"))
    kind = F.when(article & (name_of(F.col("src")) == name_of(F.col("dst"))), "artcat").when(article, "article").otherwise("subcategory")
    weight = F.when(F.col("tag") == "artcat", 3).when(F.col("tag") == "subcategory", 2).otherwise(1)
    return edges.select("src", "dst", kind.alias("tag")).withColumn("tag_weight", weight.cast("long"))


def cooccurrence(pairs: DataFrame, mentions: DataFrame, norm: str = "jaccard") -> DataFrame:
    """src, dst, score: how often two nodes are mentioned together, in millionths of a norm.

    norm: raw, jaccard, dice, cond (of the child's documents) or npmi (rounded). Only the given pairs are
    counted: the corpus is cut to their nodes first, then each document's parents meet its children."""
    nodes = pairs.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    m = mentions.join(nodes, "node", "left_semi").distinct()
    n = m.groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    # the parents of a mentioned child that the same document mentions
    wanted = m.withColumnRenamed("node", "dst").join(pairs.select("src", "dst"), "dst")
    both = wanted.join(m.withColumnRenamed("node", "src"), ["doc", "src"], "left_semi").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("nab"))
    a, b = n.select(F.col("node").alias("src"), F.col("n").alias("na")), n.select(F.col("node").alias("dst"), F.col("n").alias("nb"))
    j = pairs.select("src", "dst").join(both, ["src", "dst"], "left").join(a, "src", "left").join(b, "dst", "left").na.fill(0, ["nab", "na", "nb"])
    if norm == "jaccard":
        score = ppm(F.col("nab"), F.col("na") + F.col("nb") - F.col("nab"))
    elif norm == "dice":
        score = ppm(2 * F.col("nab"), F.col("na") + F.col("nb"))
    elif norm == "cond":
        score = ppm(F.col("nab"), F.col("nb"))
    else:
        total = mentions.select("doc").distinct().agg(F.count(F.lit(1)).alias("total"))
        j = j.crossJoin(F.broadcast(total))
        if norm == "raw":
            score = ppm(F.col("nab"), F.col("total"))
        elif norm == "npmi":
            pmi = F.log2(F.col("nab") * F.col("total") / (F.col("na") * F.col("nb"))) / -F.log2(F.col("nab") / F.col("total"))
            score = F.when((F.col("nab") > 0) & (F.col("nab") < F.col("total")), F.round(MILLION * pmi)).otherwise(0).cast("long")
        else:
            raise ValueError(f"no norm {norm}")
    return j.select("src", "dst", score.alias("score"))


def cooccurrence_of_baskets(pairs: DataFrame, lines: DataFrame, contents: DataFrame) -> DataFrame:
    """The jaccard of `cooccurrence`, from a factored corpus: lines (doc, baskets; several a doc) and contents (basket, nodes).

    Only baskets' numbers travel, once, to their documents. There nodes are numbers too, and each document counts its
    nodes and its given pairs, so that no table of mentions is made. Documents are not null."""
    e = cut(pairs.select("src", "dst").distinct())
    number = cut(e.select(F.explode(F.array("src", "dst")).alias("node")).distinct().select("node", F.monotonically_increasing_id().alias("id")))
    a, b = number.select(F.col("node").alias("src"), F.col("id").alias("s")), number.select(F.col("node").alias("dst"), F.col("id").alias("d"))
    parents = e.join(a, "src").join(b, "dst").groupBy("d").agg(F.collect_list("s").alias("parents"))
    known = contents.select("basket", F.explode("nodes").alias("node")).join(F.broadcast(number), "node").groupBy("basket").agg(F.collect_set("id").alias("ids"))
    docs = lines.select("doc", F.explode("baskets").alias("basket")).repartition("doc").join(F.broadcast(cut(known)), "basket")
    sets = docs.groupBy("doc").agg(F.array_distinct(F.flatten(F.collect_list("ids"))).alias("ids"))
    each = sets.select("ids", F.explode("ids").alias("d")).join(F.broadcast(cut(parents)), "d", "left")
    met = F.concat(F.array(F.lit(-1).cast("long")), F.coalesce(F.array_intersect("parents", "ids"), F.array().cast("array<bigint>")))
    count = cut(each.select("d", F.explode(met).alias("s")).groupBy("s", "d").agg(F.count(F.lit(1)).alias("n")))
    own = count.where("s = -1")
    j = e.join(a, "src").join(b, "dst").join(count.withColumnRenamed("n", "nab"), ["s", "d"], "left")
    j = j.join(own.select(F.col("d").alias("s"), F.col("n").alias("na")), "s", "left").join(own.select("d", F.col("n").alias("nb")), "d", "left").na.fill(0, ["nab", "na", "nb"])
    return j.select("src", "dst", ppm(F.col("nab"), F.col("na") + F.col("nb") - F.col("nab")).alias("score"))


def name_signal(edges: DataFrame) -> DataFrame:
    """src, dst, score by the rules on the two names."""
    return edges.select("src", "dst", name_similarity(name_of(F.col("src")), name_of(F.col("dst"))).alias("score"))


def assemble(edges: DataFrame, web: DataFrame, lists: DataFrame, recommended: DataFrame | None = None, preferred: DataFrame | None = None) -> DataFrame:
    """src, dst, w: recommendation, subtree preference, tag, web and list co-occurrence, name, in falling importance."""
    out = tag(edges).distinct().join(name_signal(edges).withColumnRenamed("score", "name"), ["src", "dst"], "left")
    for df, c in ((web, "web"), (lists, "list"), (recommended, "rec"), (preferred, "pref")):
        out = out.join(df.select("src", "dst", F.col("score").alias(c)), ["src", "dst"], "left") if df is not None else out.withColumn(c, F.lit(0).cast("long"))
    w = F.array(*[F.coalesce(F.col(c), F.lit(0)).cast("long") for c in ("rec", "pref", "tag_weight", "web", "list", "name")])
    return out.groupBy("src", "dst").agg(F.max(w).alias("w"))
