"""Pages: what they are, what they mention, and which sources answer a query."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import tokens
from kbforge.operators.graphs import walk
from kbforge.operators.relations import ITEM

#: Page kinds that hold no knowledge.
SKIPPED = ("user", "template", "help", "talk")


def classify(pages: DataFrame, title: str = "title") -> DataFrame:
    """pages with kind (article or category), without user, template, help and talk pages."""
    space = F.lower(F.when(F.instr(title, ":") > 0, F.substring_index(title, ":", 1)).otherwise(""))
    return pages.withColumn("space", space).where(~F.col("space").isin(*SKIPPED)).withColumn("kind", F.when(F.col("space") == "category", "category").otherwise("article")).drop("space")


def parse(pages: DataFrame, chunks: int | None = None) -> DataFrame:
    """page_id, title, heading, links, paragraphs of HTML pages; chunks: how many parts are parsed side by side.

    Scripts, styles and comments hold no text. A paragraph ends where the next begins, if nothing else ends it; its
    tags are left out."""
    df = pages.repartition(chunks) if chunks else pages
    df = df.select("page_id", F.regexp_replace("html", r"(?s)<!--.*?-->|<script\b.*?</script>|<style\b.*?</style>", "").alias("html"))
    inner = lambda tag: F.regexp_extract("html", rf"(?s)<{tag}>(.*?)</{tag}>", 1)
    pieces = F.split("html", r"<p(?:\s[^>]*)?>", -1)
    bare = lambda x: F.trim(F.regexp_replace(F.regexp_replace(x, r"(?s)</(?:p|article|div|body)>.*$", ""), r"<[^>]*>", " "))
    paragraphs = F.filter(F.transform(F.slice(pieces, F.lit(2), F.size(pieces)), bare), lambda x: x != "")
    return df.select("page_id", inner("title").alias("title"), inner("h1").alias("heading"), F.regexp_extract_all(inner("nav"), F.lit(ITEM), 1).alias("links"), paragraphs.alias("paragraphs"))


def relevant(pages: DataFrame, dictionary: DataFrame, k: int = 3) -> DataFrame:
    """page_id, surface, score, rank: the k dictionary entries that matter most on each page (paragraphs), tf x N div df."""
    words = pages.select("page_id", F.explode(tokens(F.array_join("paragraphs", " "))).alias("surface"))
    tf = words.join(F.broadcast(dictionary.select("surface").distinct()), "surface").groupBy("page_id", "surface").agg(F.count(F.lit(1)).alias("tf"))
    df = tf.groupBy("surface").agg(F.count(F.lit(1)).alias("df"))
    n = pages.select("page_id").distinct().agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("page_id").orderBy(F.desc("score"), "surface")
    scored = tf.join(df, "surface").crossJoin(F.broadcast(n)).withColumn("score", F.floor(F.col("tf") * F.col("n") / F.col("df")))
    return scored.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k).select("page_id", "surface", "score", "rank")


def route(mentions: DataFrame, sources: DataFrame, closure: DataFrame, scope: str = "node") -> DataFrame:
    """text_id, source_id, hits: sources assigned to the nodes of a query (text_id, node).

    scope: node (these alone), up (their ancestors too) or down (what lies under them too)."""
    own = mentions.select("text_id", "node").distinct()
    if scope == "up":
        own = own.unionByName(own.join(closure, "node").select("text_id", F.col("ancestor").alias("node"))).distinct()
    elif scope == "down":
        below = closure.select(F.col("ancestor").alias("node"), F.col("node").alias("under"))
        own = own.unionByName(own.join(below, "node").select("text_id", F.col("under").alias("node"))).distinct()
    elif scope != "node":
        raise ValueError(f"no scope {scope}")
    return own.join(sources, "node").groupBy("text_id", "source_id").agg(F.count(F.lit(1)).alias("hits"))


def advertise(relevant_: DataFrame, ads: DataFrame, k: int = 2) -> DataFrame:
    """page_id, ad, score, rank: the k advertisements whose terms (ad, surface) weigh most among a page's own terms."""
    m = relevant_.join(ads, "surface").groupBy("page_id", "ad").agg(F.sum("score").cast("long").alias("score"))
    w = Window.partitionBy("page_id").orderBy(F.desc("score"), "ad")
    return m.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def source_kb(edges: DataFrame, mentioned: DataFrame) -> DataFrame:
    """src, dst of the part of a knowledge base that a bounded set of documents mentions: its nodes and their ancestors."""
    kept = walk(edges, mentioned.select(F.lit(0).alias("tag"), "node"), up=True).select("node")
    return edges.join(kept.withColumnRenamed("node", "src"), "src", "left_semi").join(kept.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst")
