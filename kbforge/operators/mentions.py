"""Dictionary mentions in short texts, their meaning, and what applications make of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import MILLION, ngrams, tokens
from kbforge.plans.cut import cut

#: Rows of a dictionary that may be broadcast.
BROADCAST_ROWS = 5_000_000


def detect(texts: DataFrame, dictionary: DataFrame, most: int = 3, longest: bool = True) -> DataFrame:
    """text_id, surface, start_tok, n_tok of dictionary entries (surface) in texts (text_id, text).

    longest: no mention that a longer one contains, and of mentions that overlap only the left one. A text's longest
    mentions meet in one row."""
    # the words are a column of their own: inside the grams' expression each text would be split again for each gram
    grams = texts.select("text_id", tokens(F.col("text")).alias("words")).select("text_id", F.explode(ngrams(F.col("words"), most)).alias("g")).select("text_id", F.col("g.gram").alias("surface"), F.col("g.start").cast("long").alias("start_tok"), F.col("g.n").cast("long").alias("n_tok"))
    d = dictionary.select("surface").distinct()
    hits = grams.join(F.broadcast(d) if d.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else d, "surface")
    if not longest:
        return hits
    other = hits.select("text_id", F.col("start_tok").alias("s2"), F.col("n_tok").alias("n2"))
    inside = hits.join(other, "text_id").where("n2 > n_tok and s2 <= start_tok and s2 + n2 >= start_tok + n_tok").select("text_id", "start_tok", "n_tok").distinct()
    free = hits.join(inside, ["text_id", "start_tok", "n_tok"], "left_anti")
    in_order = free.groupBy("text_id").agg(F.array_sort(F.collect_list(F.struct("start_tok", "n_tok", "surface"))).alias("all"))
    none = F.struct(F.lit(0).cast("long").alias("end"), F.filter("all", lambda _: F.lit(False)).alias("kept"))
    take = lambda a, x: F.when(x["start_tok"] >= a["end"], F.struct((x["start_tok"] + x["n_tok"]).alias("end"), F.array_append(a["kept"], x).alias("kept"))).otherwise(a)
    return in_order.select("text_id", F.explode(F.aggregate("all", none, take)["kept"]).alias("m")).select("text_id", "m.surface", "m.start_tok", "m.n_tok")


def disambiguate(mentions: DataFrame, senses: DataFrame, context: DataFrame | None = None, social: DataFrame | None = None) -> DataFrame:
    """text_id, surface, node, score, verdict of each mention's meaning.

    senses: surface, node, is_default; context: text_id, term and sign: node, term (a pair of tables packed as
    text_id, node, hits); social likewise. Score: 3 x social hits + 2 x context hits + 1 for the default; the
    first needs a strict lead, else the mention stays undecided."""
    m = mentions.select("text_id", "surface").distinct().join(senses, "surface")
    score = F.when(F.col("is_default"), 1).otherwise(0)
    for weight, hits, name in ((3, social, "social"), (2, context, "context")):
        if hits is not None:
            m = m.join(hits.select("text_id", "node", F.col("hits").alias(name)), ["text_id", "node"], "left")
            score = score + weight * F.coalesce(F.col(name), F.lit(0))
    m = m.withColumn("score", score.cast("long"))
    w = Window.partitionBy("text_id", "surface").orderBy(F.desc("score"), "node")
    m = m.withColumn("k", F.row_number().over(w)).withColumn("second", F.lead("score").over(w)).where("k = 1")
    return m.select("text_id", "surface", "node", "score", F.when(F.col("second").isNull() | (F.col("second") < F.col("score")), "decided").otherwise("undecided").alias("verdict"))


def overlap(words: DataFrame, signature: DataFrame) -> DataFrame:
    """text_id, node, hits: how many of a node's signature terms a text has. words: text_id, term; signature: node, term."""
    return words.distinct().join(signature.select("node", "term").distinct(), "term").groupBy("text_id", "node").agg(F.count(F.lit(1)).alias("hits"))


def classes(senses: DataFrame, *signatures: DataFrame) -> DataFrame:
    """first, copies, senses, terms: nodes that no text can tell apart, as their smallest node and their number.

    They are senses of the same surfaces (senses: surface, is_default) and have the same terms in each signature
    (node, term; terms holds an array for each)."""
    of = senses.groupBy("node").agg(F.sort_array(F.collect_list(F.struct("surface", "is_default"))).alias("senses"))
    sets = [f"terms{i}" for i in range(len(signatures))]
    for name, signature in zip(sets, signatures, strict=True):
        of = of.join(signature.groupBy("node").agg(F.sort_array(F.collect_set("term")).alias(name)), "node", "left")
        of = of.withColumn(name, F.coalesce(name, F.array().cast("array<string>")))
    return of.groupBy("senses", *sets).agg(F.min("node").alias("first"), F.count(F.lit(1)).alias("copies")).select("first", "copies", "senses", F.array(*sets).alias("terms"))


def disambiguate_texts(mentions: DataFrame, senses: DataFrame, words: DataFrame, context: DataFrame | None = None, social: DataFrame | None = None) -> DataFrame:
    """What `disambiguate` returns with the overlaps of a text's words (text_id, term) and signatures (context and social: node, term).

    Each mention meets classes of nodes instead of nodes: a text scores all nodes of a class alike, so copies of a page cost nothing."""
    used = [(weight, signature) for weight, signature in ((3, social), (2, context)) if signature is not None]
    known = cut(classes(senses, *[signature for _, signature in used]))
    small = lambda df, c: F.broadcast(df) if (known.agg(F.sum(c)).first()[0] or 0) <= BROADCAST_ROWS else df
    meaning = known.select("first", "copies", F.explode("senses").alias("s")).select("first", "copies", "s.surface", "s.is_default")
    m = mentions.select("text_id", "surface").distinct().join(small(meaning, F.size("senses")), "surface")
    score, said = F.when(F.col("is_default"), 1).otherwise(0), words.select("text_id", "term").distinct()
    for i, (weight, _) in enumerate(used):
        terms = known.select("first", F.explode(F.element_at("terms", i + 1)).alias("term"))
        hits = said.join(small(terms, F.size(F.element_at("terms", i + 1))), "term").groupBy("text_id", "first").agg(F.count(F.lit(1)).alias(f"hits{i}"))
        m = m.join(hits, ["text_id", "first"], "left")
        score = score + weight * F.coalesce(F.col(f"hits{i}"), F.lit(0))
    m = m.withColumn("score", score.cast("long"))
    w = Window.partitionBy("text_id", "surface").orderBy(F.desc("score"), "first")
    m = m.withColumn("k", F.row_number().over(w)).withColumn("second", F.when(F.col("copies") > 1, F.col("score")).otherwise(F.lead("score").over(w))).where("k = 1")
    return m.select("text_id", "surface", F.col("first").alias("node"), "score", F.when(F.col("second").isNull() | (F.col("second") < F.col("score")), "decided").otherwise("undecided").alias("verdict"))


def events_of(mentions: DataFrame, definitions: DataFrame, min_hits: int = 1) -> DataFrame:
    """msg_id, event, hits: messages that mention enough of an event's terms. mentions: msg_id, surface; definitions: event, surface."""
    return mentions.join(F.broadcast(definitions), "surface").groupBy("msg_id", "event").agg(F.count_distinct("surface").alias("hits")).where(F.col("hits") >= min_hits)


def emerging(mentions: DataFrame, as_of, k: int = 10) -> DataFrame:
    """node, recent, before, score: the last hour's mentions (node, ts) against the 23 hours before."""
    hour, day = as_of - F.expr("interval 1 hour"), as_of - F.expr("interval 24 hour")
    ts = F.col("ts")
    n = mentions.where((ts > day) & (ts <= as_of)).groupBy("node").agg(F.count_if(ts > hour).alias("recent"), F.count_if(ts <= hour).alias("before"))
    return n.withColumn("score", F.floor(F.lit(1_000_000).cast("long") * (F.col("recent") + 1) * 23 / (F.col("before") + 1))).orderBy(F.desc("score"), "node").limit(k)


def interests(mentions: DataFrame, by: str, min_count: int = 3, k: int = 5) -> DataFrame:
    """by, node, n, rank: what is mentioned most (and often enough) for each value of a column."""
    n = mentions.groupBy(by, "node").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)
    w = Window.partitionBy(by).orderBy(F.desc("n"), "node")
    return n.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def lift(counts: DataFrame, by: str) -> DataFrame:
    """by, node, n, lift: a node's share within each value of a column over its share in all, in millionths. counts: by, node, n.

    The products of two counts are decimals: they are exact where a long would overflow or a double be rounded."""
    of, node = Window.partitionBy(by), Window.partitionBy("node")
    total = counts.agg(F.sum("n").alias("total"))
    c = counts.withColumns({"in_by": F.sum("n").over(of), "of_node": F.sum("n").over(node)}).crossJoin(F.broadcast(total))
    wide = lambda x: F.col(x).cast("decimal(16,0)")
    share = F.call_function("div", F.lit(MILLION).cast("decimal(7,0)") * wide("n") * wide("total"), wide("in_by") * wide("of_node"))
    return c.select(by, "node", "n", F.when((F.col("in_by") > 0) & (F.col("of_node") > 0), share).otherwise(0).cast("long").alias("lift"))
