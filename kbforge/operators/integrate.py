"""Adding a source: concordance of categories, and a cascade of matches for its instances."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import name_key, name_similarity, ppm

#: Least score of a positive match (in thousandths) and of an accepted category pair (in millionths).
POSITIVE, ACCEPTED = 300, 600_000


def jaccard(a: Column, b: Column) -> Column:
    """Thousandths of two sets' union that both share; null if either is empty."""
    both, every = F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b))
    return F.when((F.size(a) > 0) & (F.size(b) > 0), F.floor(1000 * both / every))


def match_categories(source: DataFrame, kb: DataFrame, how: str = "combined") -> DataFrame:
    """src_cat, kb_cat, score of each source category's best partner. Both sides: category, name (of an instance).

    how: name (similarity of the category names), instances (share of the source's instance names that the
    other has) or combined (the larger). Only categories that share a word or an instance name are compared."""
    s, k = (df.select(F.col("category"), name_key(F.col("name")).alias("n")).distinct() for df in (source, kb))
    size = s.groupBy(F.col("category").alias("src_cat")).agg(F.count(F.lit(1)).alias("size"))
    shared = s.withColumnRenamed("category", "src_cat").join(k.withColumnRenamed("category", "kb_cat"), "n").groupBy("src_cat", "kb_cat").agg(F.count(F.lit(1)).alias("both"))
    by_names = shared.join(size, "src_cat").select("src_cat", "kb_cat", ppm(F.col("both"), F.col("size")).alias("inst"))
    word = lambda df, c: df.select(F.col("category").alias(c)).distinct().select(c, F.explode(F.split(name_key(F.col(c)), " ")).alias("w"))
    by_words = word(s, "src_cat").join(word(k, "kb_cat"), "w").select("src_cat", "kb_cat").distinct().withColumn("name", F.when(name_key(F.col("src_cat")) == name_key(F.col("kb_cat")), F.lit(1_000_000)).otherwise(name_similarity(F.col("kb_cat"), F.col("src_cat"))))
    both = by_names.join(by_words, ["src_cat", "kb_cat"], "full").na.fill(0, ["inst", "name"])
    score = {"name": F.col("name"), "instances": F.col("inst"), "combined": F.greatest("inst", "name")}[how]
    w = Window.partitionBy("src_cat").orderBy(F.desc("score"), "kb_cat")
    return both.select("src_cat", "kb_cat", score.cast("long").alias("score")).withColumn("k", F.row_number().over(w)).where("k = 1 and score > 0").drop("k")


def _best(candidates: DataFrame) -> DataFrame:
    """The best knowledge-base instance of each source instance: highest score, then smallest id."""
    w = Window.partitionBy("sid").orderBy(F.desc("score"), "kb_id")
    return candidates.withColumn("k", F.row_number().over(w)).where("k = 1").select("sid", "kb_id", "score")


def exact(source: DataFrame, kb: DataFrame) -> DataFrame:
    """Case 1: same name and same category."""
    return _best(source.join(kb, ["name", "category"]).select("sid", "kb_id", jaccard(F.col("keywords"), F.col("kb_keywords")).alias("score")))


def same_name(source: DataFrame, kb: DataFrame) -> DataFrame:
    """Case 2: same name, other category, and enough common attributes."""
    k = kb.withColumnRenamed("category", "kb_cat")
    return _best(source.join(k, "name").where("category <> kb_cat").select("sid", "kb_id", jaccard(F.col("keywords"), F.col("kb_keywords")).alias("score")).where(F.col("score") >= POSITIVE))


def by_concordance(source: DataFrame, kb: DataFrame, concordance: DataFrame) -> DataFrame:
    """Case 3: any instance of the mapped category with enough common attributes; those that share a keyword meet."""
    s = source.join(concordance.select(F.col("src_cat").alias("category"), "kb_cat"), "category").select("sid", "kb_cat", "keywords", F.explode("keywords").alias("w"))
    k = kb.select(F.col("category").alias("kb_cat"), "kb_id", "kb_keywords", F.explode("kb_keywords").alias("w"))
    met = s.join(k, ["kb_cat", "w"]).select("sid", "kb_id", "keywords", "kb_keywords").distinct()
    return _best(met.select("sid", "kb_id", jaccard(F.col("keywords"), F.col("kb_keywords")).alias("score")).where(F.col("score") >= POSITIVE))


def cascade(source: DataFrame, kb: DataFrame, concordance: DataFrame) -> DataFrame:
    """sid, stage, kb_id, score: cases in order, the first hit wins; then a new instance, or an alert for an unknown category."""
    left = source
    found = []
    for stage, f in (("exact", lambda s: exact(s, kb)), ("same_name", lambda s: same_name(s, kb)), ("concordance", lambda s: by_concordance(s, kb, concordance))):
        hit = f(left).select("sid", F.lit(stage).alias("stage"), F.col("kb_id").cast("long").alias("kb_id"), F.col("score").cast("long").alias("score"))
        found.append(hit)
        left = left.join(hit.select("sid"), "sid", "left_anti")
    known = concordance.select(F.col("src_cat").alias("category"), F.lit(True).alias("known"))
    rest = left.join(known, "category", "left").select("sid", F.when(F.col("known"), "created").otherwise("alert").alias("stage"), F.lit(None).cast("long").alias("kb_id"), F.lit(None).cast("long").alias("score"))
    out = rest
    for x in found:
        out = out.unionByName(x)
    return out
