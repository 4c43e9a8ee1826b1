"""Free-form relationships: extraction by origin, reciprocity, priority and pruning."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

REL = ("src", "dst", "label", "origin")
#: The text of a list item, with an anchor around it or not.
ITEM = r"<li[^>]*>\s*(?:<a[^>]*>)?([^<]*)"


def from_infobox(rows: DataFrame, subject: str, attributes: dict[str, str]) -> DataFrame:
    """Attribute values as relations: subject, value, the attribute's name as label. attributes: label to column."""
    pairs = F.array(*[F.struct(F.lit(k).alias("label"), F.col(c).alias("dst")) for k, c in attributes.items()])
    return rows.select(F.col(subject).alias("src"), F.explode(pairs).alias("p")).where("p.dst is not null").select("src", F.col("p.dst").alias("dst"), F.col("p.label").alias("label"), F.lit("infobox").alias("origin"))


def from_template(pages: DataFrame, label: str = "sidebar") -> DataFrame:
    """Anchors of a page's navigation block."""
    nav = F.regexp_extract("html", r"(?s)<nav>(.*?)</nav>", 1)
    words = F.regexp_extract_all(nav, F.lit(ITEM), 1)
    clean = F.transform(words, lambda w: F.lower(F.trim(w)))
    return pages.select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("src"), F.explode(F.array_distinct(clean)).alias("w")).where("w <> ''").select("src", F.concat(F.lit("term:"), "w").alias("dst"), F.lit(label).alias("label"), F.lit("template").alias("origin"))


def from_see_also(pages: DataFrame) -> DataFrame:
    """Pages of the same title, each to each other by a star at the smallest: links both ways."""
    titled = pages.select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")).where("title <> ''")
    first = titled.groupBy("title").agg(F.min("page_id").alias("first"))
    pairs = titled.join(first, "title").where("page_id <> first")
    node = lambda c: F.concat(F.lit("page:"), F.col(c).cast("string"))
    ends = F.explode(F.array(F.struct(node("page_id").alias("src"), node("first").alias("dst")), F.struct(node("first").alias("src"), node("page_id").alias("dst"))))
    return pairs.select(ends.alias("p")).select("p.src", "p.dst", F.lit("see also").alias("label"), F.lit("see_also").alias("origin"))


def from_text(mentions: DataFrame) -> DataFrame:
    """Mentions inside a titled stretch of text: src, dst, the title (without a leading "the") as label."""
    label = F.regexp_replace(F.trim(F.col("title")), r"(?i)^the\s+", "")
    return mentions.select("src", "dst", label.alias("label"), F.lit("text").alias("origin")).distinct()


def graph(*parts: DataFrame) -> DataFrame:
    """All relations, each once, dealt by source so that sources are worked on in parallel."""
    return reduce(DataFrame.unionByName, parts).select(*REL).dropDuplicates().repartition("src")


def reciprocity(rel: DataFrame) -> DataFrame:
    """rel with reciprocated: a relation leads back, of any label and origin."""
    pair = [F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")]
    ways = rel.select("src", *pair).groupBy("a", "b").agg(F.count_distinct("src").alias("ways"))
    return rel.select("*", *pair).join(ways, ["a", "b"]).select(*REL, ((F.col("ways") > 1) & (F.col("a") != F.col("b"))).alias("reciprocated"))


def prioritize(rel: DataFrame) -> DataFrame:
    """rel with priority, 1 best: infobox, template, see also, reciprocated text, other text."""
    p = F.when(F.col("origin") == "infobox", 1).when(F.col("origin") == "template", 2).when(F.col("origin") == "see_also", 3).when(F.col("reciprocated"), 4).otherwise(5)
    return rel.withColumn("priority", p.cast("long"))


def prune_by_class(rel: DataFrame, worst: int) -> DataFrame:
    """Only the classes up to a priority."""
    return rel.where(F.col("priority") <= worst)


def prune_to_size(rel: DataFrame, size: int) -> DataFrame:
    """The best relations, ties by their ends and label."""
    return rel.orderBy("priority", "src", "dst", "label").limit(size)


def prune_per_source(rel: DataFrame, most: int) -> DataFrame:
    """The best relations of each source."""
    w = Window.partitionBy("src").orderBy("priority", "dst", "label")
    return rel.withColumn("k", F.row_number().over(w)).where(F.col("k") <= most).drop("k")


def stats(rel: DataFrame) -> DataFrame:
    """Relations by origin, and in all (origin null)."""
    return rel.rollup("origin").agg(F.count(F.lit(1)).alias("relations"), F.count_distinct("label").alias("labels"))


def typed(rows: DataFrame, subject: str, predicates: dict[str, str]) -> DataFrame:
    """Predefined relations, the alternative: only declared predicates over known columns."""
    return from_infobox(rows, subject, predicates).withColumn("origin", F.lit("typed"))
