"""Metadata of nodes: aliases, homonyms, signatures, traffic and frequencies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import ppm, tokens

HOUR = 3600


def canonical_url(url: Column) -> Column:
    """A URL without scheme, mobile or blog prefix, query, fragment, ending and trailing slash."""
    u = F.regexp_replace(F.lower(url), r"^[a-z]+://", "")
    u = F.regexp_replace(u, r"^(m|www|blog)\.", "")
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(u, r"[?#].*$", ""), r"\.html$", ""), r"/$", "")


def homepages(pages: DataFrame) -> DataFrame:
    """node, urls: the addresses of the pages of a title, and the homes of their sites, in order."""
    url = canonical_url(F.col("url"))
    listed = pages.select(F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("node"), F.explode(F.array(url, F.substring_index(url, "/", 1))).alias("u")).where("node <> ''")
    return listed.groupBy("node").agg(F.array_sort(F.collect_set("u")).alias("urls"))


def aliases(pages: DataFrame) -> DataFrame:
    """surface, target: every spelling of a page's URL other than the canonical one leads to it."""
    c = canonical_url(F.col("url"))
    return pages.select(F.col("url").alias("surface"), c.alias("target")).where("surface <> target").distinct()


def homonyms(senses: DataFrame) -> DataFrame:
    """surface, target, is_default of names with several meanings. senses: surface, target, views.

    The most viewed meaning is the default one, of equally viewed the smallest."""
    w = Window.partitionBy("surface")
    ranked = senses.withColumn("n", F.count(F.lit(1)).over(w)).where("n > 1")
    return ranked.withColumn("k", F.row_number().over(w.orderBy(F.desc("views"), "target"))).select("surface", "target", (F.col("k") == 1).alias("is_default"))


def signature(texts: DataFrame, k: int = 10, tfidf: bool = True) -> DataFrame:
    """node, term, score, rank: the k weightiest terms of each node's texts (node, text); score is tf x N div df, or tf."""
    t = texts.select("node", F.explode(tokens(F.col("text"))).alias("term"))
    tf = t.groupBy("node", "term").agg(F.count(F.lit(1)).alias("tf"))
    if tfidf:
        df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        n = texts.select("node").distinct().agg(F.count(F.lit(1)).alias("n"))
        tf = tf.join(df, "term").crossJoin(F.broadcast(n)).withColumn("score", F.floor(F.col("tf") * F.col("n") / F.col("df")))
    else:
        tf = tf.withColumn("score", F.col("tf"))
    w = Window.partitionBy("node").orderBy(F.desc("score"), "term")
    return tf.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select("node", "term", F.col("score").cast("long").alias("score"), "rank")


def social_signature(mentions: DataFrame, words: DataFrame, as_of: Column, hours: int = 1, k: int = 10) -> DataFrame:
    """node, term, score, rank: terms of the messages that mention a node in the hours before as_of.

    mentions: node, msg_id, ts; words: msg_id, term."""
    near = mentions.where((F.col("ts") > as_of - F.expr(f"interval {hours} hour")) & (F.col("ts") <= as_of)).select("node", "msg_id").distinct()
    n = near.join(words, "msg_id").groupBy("node", "term").agg(F.count(F.lit(1)).alias("score"))
    w = Window.partitionBy("node").orderBy(F.desc("score"), "term")
    return n.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select("node", "term", "score", "rank")


def traffic(visits: DataFrame, as_of: Column) -> DataFrame:
    """node, d1, d7, d30: visits (node, ts) in the last 1, 7 and 30 days."""
    within = lambda d: F.count_if((F.col("ts") > as_of - F.expr(f"interval {d} day")) & (F.col("ts") <= as_of))
    return visits.groupBy("node").agg(within(1).alias("d1"), within(7).alias("d7"), within(30).alias("d30"))


def document_frequency(mentions: DataFrame, documents: int | Column) -> DataFrame:
    """node, df: the share of documents that mention it, in millionths. mentions: doc, node."""
    total = documents if isinstance(documents, Column) else F.lit(documents)
    return mentions.groupBy("node").agg(F.count_distinct("doc").alias("n")).select("node", ppm(F.col("n"), total).alias("df"))


def neighbours(mentions: DataFrame, k: int = 5) -> DataFrame:
    """node, other, n, rank: what is mentioned most often in the same documents.

    A document that mentions many nodes makes many pairs; they are counted within it and then summed."""
    m = mentions.select("doc", "node").distinct()
    pairs = m.join(m.withColumnRenamed("node", "other"), "doc").where("node <> other").groupBy("node", "other").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("node").orderBy(F.desc("n"), "other")
    return pairs.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select("node", "other", "n", "rank")


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Metadata of the same nodes from two sources: sets are united, scalars taken from the first, vectors summed.

    Both: node, urls (array), handle, terms (map to counts)."""
    x, y = a.select("node", *[F.col(c).alias(f"a_{c}") for c in ("urls", "handle", "terms")]), b.select("node", *[F.col(c).alias(f"b_{c}") for c in ("urls", "handle", "terms")])
    both = x.join(y, "node", "full")
    none, empty = F.array().cast("array<string>"), F.create_map().cast("map<string,bigint>")
    terms = F.map_zip_with(F.coalesce("a_terms", empty), F.coalesce("b_terms", empty), lambda k, p, q: F.coalesce(p, F.lit(0)) + F.coalesce(q, F.lit(0)))
    return both.select("node", F.array_sort(F.array_union(F.coalesce("a_urls", none), F.coalesce("b_urls", none))).alias("urls"), F.coalesce("a_handle", "b_handle").alias("handle"), terms.alias("terms"))


def handles(first: DataFrame, second: DataFrame, third: DataFrame) -> DataFrame:
    """node, handle: from the page, else the home page, else the verified list (each: node, handle)."""
    out = first.select("node", F.col("handle").alias("h1"))
    for k, df in ((2, second), (3, third)):
        out = out.join(df.select("node", F.col("handle").alias(f"h{k}")), "node", "full")
    return out.select("node", F.coalesce("h1", "h2", "h3").alias("handle")).where("handle is not null")
