"""Relations, metadata, source integration, and the applications over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import tokens
from kbforge.operators import integrate, mentions, metadata, relations
from kbforge.registry import table
from kbforge.sources.catalog import Catalog
from kbforge.workloads import REGISTRY
from kbforge.workloads.graph import CONCEPTS, MENTIONS, PARTS, TRADE
from kbforge.workloads.relational import micros, n

Q = REGISTRY.query


# --- relations -------------------------------------------------------------------------------------------------

INFOBOX = """infobox AS (SELECT 'part:' || p_partkey AS src, unnest([p_brand, p_type]) AS dst, unnest(['brand', 'type']) AS label, 'infobox' AS origin FROM part
  UNION ALL SELECT 'customer:' || c_custkey, unnest([n_name, c_mktsegment]), unnest(['nation', 'segment']), 'infobox' FROM customer JOIN nation ON n_nationkey = c_nationkey
  UNION ALL SELECT 'supplier:' || s_suppkey, n_name, 'nation', 'infobox' FROM supplier JOIN nation ON n_nationkey = s_nationkey)"""
TEMPLATE = """template AS (SELECT DISTINCT 'page:' || page_id AS src, 'term:' || w AS dst, 'sidebar' AS label, 'template' AS origin FROM
  (SELECT page_id, unnest(list_transform(string_split(split_part(split_part(html, '<nav>', 2), '</nav>', 1), '<li>')[2:], lambda x: lower(trim(regexp_replace(split_part(x, '</li>', 1), '<[^>]*>', '', 'g'))))) AS w FROM pages) WHERE w <> '')"""
SEE_ALSO = """titled AS (SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages),
pair AS (SELECT page_id AS a, min(page_id) OVER (PARTITION BY title) AS b FROM titled WHERE title <> ''),
see_also AS (SELECT 'page:' || a AS src, 'page:' || b AS dst, 'see also' AS label, 'see_also' AS origin FROM pair WHERE a <> b UNION ALL SELECT 'page:' || b, 'page:' || a, 'see also', 'see_also' FROM pair WHERE a <> b)"""
TEXTREL = "textrel AS (SELECT replace(src, 'c:', '') AS src, replace(dst, 'c:', '') AS dst, 'supplies' AS label, 'text' AS origin FROM trade)"
REL = f"{PARTS}, {TRADE}, {INFOBOX}, {TEMPLATE}, {SEE_ALSO}, {TEXTREL}, rel AS (SELECT DISTINCT * FROM (SELECT * FROM infobox UNION ALL SELECT * FROM template UNION ALL SELECT * FROM see_also UNION ALL SELECT * FROM textrel))"
RECIPROCAL = f"{REL}, recip AS (SELECT r.*, EXISTS (SELECT 1 FROM rel x WHERE x.src = r.dst AND x.dst = r.src AND r.src <> r.dst) AS reciprocated FROM rel r)"
PRIORITY = f"{RECIPROCAL}, prio AS (SELECT *, CASE WHEN origin = 'infobox' THEN 1 WHEN origin = 'template' THEN 2 WHEN origin = 'see_also' THEN 3 WHEN reciprocated THEN 4 ELSE 5 END::BIGINT AS priority FROM recip)"


def infobox(c: Catalog) -> DataFrame:
    key = lambda kind, x: F.concat(F.lit(f"{kind}:"), F.col(x).cast("string")).alias("s")
    nation = F.broadcast(c.t("nation"))
    p = relations.from_infobox(c.t("part").select(key("part", "p_partkey"), "p_brand", "p_type"), "s", {"brand": "p_brand", "type": "p_type"})
    u = relations.from_infobox(c.t("customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(key("customer", "c_custkey"), "n_name", "c_mktsegment"), "s", {"nation": "n_name", "segment": "c_mktsegment"})
    s = relations.from_infobox(c.t("supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select(key("supplier", "s_suppkey"), "n_name"), "s", {"nation": "n_name"})
    return p.unionByName(u).unionByName(s)


def text_relations(c: Catalog) -> DataFrame:
    bare = lambda x: F.replace(F.col(x), F.lit("c:"), F.lit("")).alias(x)
    return relations.from_text(c.trade().select(bare("src"), bare("dst"), F.lit("The supplies").alias("title")))


def rel(spark, d) -> DataFrame:
    c = Catalog(spark, d)
    pages = c.t("pages").select("page_id", "html")
    return relations.graph(infobox(c), relations.from_template(pages), relations.from_see_also(pages), text_relations(c))


def prioritized(spark, d) -> DataFrame:
    return relations.prioritize(relations.reciprocity(rel(spark, d)))


Q("q_rel_infobox", f"WITH {INFOBOX} SELECT * FROM infobox")(lambda spark, d: infobox(Catalog(spark, d)))
Q("q_rel_template", f"WITH {TEMPLATE} SELECT * FROM template")(lambda spark, d: relations.from_template(table(spark, d, "pages")))
Q("q_rel_see_also", f"WITH {SEE_ALSO} SELECT * FROM see_also")(lambda spark, d: relations.from_see_also(table(spark, d, "pages")))
Q("q_rel_text", f"WITH {TRADE}, {TEXTREL} SELECT DISTINCT * FROM textrel")(lambda spark, d: text_relations(Catalog(spark, d)))
Q("q_rel_graph_stats", f"WITH {REL} SELECT origin, count(*) AS relations, count(DISTINCT label) AS labels FROM rel GROUP BY ROLLUP(origin)")(lambda spark, d: relations.stats(rel(spark, d)))
Q("q_rel_reciprocal", f"WITH {RECIPROCAL} SELECT * FROM recip WHERE origin = 'text'")(lambda spark, d: relations.reciprocity(rel(spark, d)).where("origin = 'text'"))
Q("q_rel_priority", f"WITH {PRIORITY} SELECT * FROM prio")(prioritized)
Q("q_rel_pruned_class", f"WITH {PRIORITY} SELECT * FROM prio WHERE priority <= 3")(lambda spark, d: relations.prune_by_class(prioritized(spark, d), 3))
Q("q_rel_pruned_size", f"WITH {PRIORITY} SELECT * FROM prio ORDER BY priority, src, dst, label LIMIT 500")(lambda spark, d: relations.prune_to_size(prioritized(spark, d), 500))
Q("q_rel_pruned_topk", f"WITH {PRIORITY} SELECT src, dst, label, origin, reciprocated, priority FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY priority, dst, label) AS k FROM prio) WHERE k <= 2")(lambda spark, d: relations.prune_per_source(prioritized(spark, d), 2))
Q("q_rel_typed", "SELECT 'part:' || p_partkey AS src, p_brand AS dst, 'has_brand' AS label, 'typed' AS origin FROM part")(lambda spark, d: relations.typed(table(spark, d, "part").select(F.concat(F.lit("part:"), F.col("p_partkey").cast("string")).alias("s"), "p_brand"), "s", {"has_brand": "p_brand"}))

# --- metadata --------------------------------------------------------------------------------------------------

CANON = r"regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(lower(url), '^[a-z]+://', ''), '^(m|www|blog)\.', ''), '[?#].*$', ''), '\.html$', ''), '/$', '')"
VIEWS = "views AS (SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS node, ts FROM events WHERE event_type = 'view')"
SENSES = f"{VIEWS}, seen AS (SELECT node, count(*) AS v FROM views GROUP BY 1), titles AS (SELECT regexp_extract(html, '<title>([^<]*)</title>', 1) AS surface, page_id AS target FROM pages), senses AS (SELECT surface, target, coalesce(v, 0) AS views FROM titles LEFT JOIN seen ON node = target WHERE surface <> '')"
AS_OF = "(SELECT date_trunc('hour', max(ts)) + INTERVAL 1 HOUR FROM events)"


def views(spark, d) -> DataFrame:
    return table(spark, d, "events").where("event_type = 'view'").select(F.get_json_object("props", "$.k").cast("long").alias("node"), "ts")


def senses(spark, d) -> DataFrame:
    t = table(spark, d, "pages").select(F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("surface"), F.col("page_id").alias("target")).where("surface <> ''")
    return t.join(views(spark, d).groupBy(F.col("node").alias("target")).agg(n().alias("views")), "target", "left").na.fill(0, ["views"])


def as_of(spark, d):
    """The end of the data, up to the full hour."""
    return F.lit(table(spark, d, "events").select(F.date_trunc("hour", F.max("ts")) + F.expr("interval 1 hour")).first()[0]).cast("timestamp_ntz")


Q("q_alias", f"SELECT DISTINCT url AS surface, {CANON} AS target FROM pages WHERE url <> {CANON}")(lambda spark, d: metadata.aliases(table(spark, d, "pages")))
HOMONYM = f"{SENSES}, homonym AS (SELECT surface, target, row_number() OVER (PARTITION BY surface ORDER BY views DESC, target) = 1 AS is_default FROM (SELECT *, count(*) OVER (PARTITION BY surface) AS c FROM senses) WHERE c > 1)"
Q("q_homonym", f"WITH {HOMONYM} SELECT * FROM homonym")(lambda spark, d: metadata.homonyms(senses(spark, d)))
Q("q_default_sense", f"WITH {HOMONYM} SELECT surface, target FROM homonym WHERE is_default")(lambda spark, d: metadata.homonyms(senses(spark, d)).where("is_default").select("surface", "target"))
Q("q_traffic", f"WITH {VIEWS}, t AS (SELECT {AS_OF} AS t) SELECT node, count(*) FILTER (ts > t - INTERVAL 1 DAY AND ts <= t) AS d1, count(*) FILTER (ts > t - INTERVAL 7 DAY AND ts <= t) AS d7, count(*) FILTER (ts > t - INTERVAL 30 DAY AND ts <= t) AS d30 FROM views, t GROUP BY 1")(lambda spark, d: metadata.traffic(views(spark, d), as_of(spark, d)))
_TOK = r"unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'))"
SIGNATURE = "tf AS (SELECT node, term, count(*) AS tf FROM words WHERE term <> '' GROUP BY 1, 2), df AS (SELECT term, count(*) AS df FROM tf GROUP BY 1), sc AS (SELECT node, term, tf * (SELECT count(DISTINCT node) FROM words) // df AS score FROM tf JOIN df USING (term)) SELECT node, term, score::BIGINT AS score, rank FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY score DESC, term) AS rank FROM sc) WHERE rank <= 10"
Q("q_web_signature", f"WITH words AS (SELECT source AS node, {_TOK} AS term FROM documents), {SIGNATURE}")(lambda spark, d: metadata.signature(table(spark, d, "documents").select(F.col("source").alias("node"), "text")))
Q("q_web_signature_tf", f"WITH words AS (SELECT lang AS node, {_TOK} AS term FROM documents), tf AS (SELECT node, term, count(*) AS score FROM words WHERE term <> '' GROUP BY 1, 2) SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY score DESC, term) AS rank FROM tf) WHERE rank <= 10")(lambda spark, d: metadata.signature(table(spark, d, "documents").select(F.col("lang").alias("node"), "text"), tfidf=False))

# messages: events joined with the turns of conversations
MESSAGES = """nc AS (SELECT count(DISTINCT conv_id) AS n FROM conversations), turns AS (SELECT conv_id, turn, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS k, count(*) OVER (PARTITION BY conv_id) AS size FROM conversations),
message AS (SELECT e.event_id AS msg_id, e.ts, e.user_id, t.text, CAST(e.user_id % 25 AS INTEGER) AS nation FROM events e JOIN turns t ON t.conv_id = CAST(json_extract_string(e.props, '$.k') AS BIGINT) % (SELECT n FROM nc) AND t.k = e.event_id % t.size)"""
DICTIONARY = "dictionary AS (SELECT DISTINCT replace(dst, 'term:', '') AS surface FROM template WHERE length(dst) >= 9)"
WORDS = r"words AS (SELECT DISTINCT msg_id, ts, user_id, nation, term FROM (SELECT msg_id, ts, user_id, nation, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS term FROM message) WHERE term <> '')"
HEARD = f"{TEMPLATE}, {DICTIONARY}, {MESSAGES}, {WORDS}, heard AS (SELECT msg_id, ts, user_id, nation, surface AS node FROM words JOIN dictionary ON surface = term)"


def speakers_and_turns(spark, d) -> tuple[DataFrame, DataFrame]:
    """Events with the conversation that their property names (msg_id, ts, user_id, nation, conv_id), and numbered turns (conv_id, text, k, size)."""
    c = table(spark, d, "conversations")
    w = Window.partitionBy("conv_id")
    turns = c.select("conv_id", "text", (F.row_number().over(w.orderBy("turn")) - 1).alias("k"), n().over(w).alias("size"))
    convs = c.select(F.count_distinct("conv_id").alias("convs"))
    e = table(spark, d, "events").select(F.col("event_id").alias("msg_id"), "ts", "user_id", F.get_json_object("props", "$.k").cast("long").alias("p")).crossJoin(F.broadcast(convs))
    e = e.select("msg_id", "ts", "user_id", (F.col("user_id") % 25).cast("int").alias("nation"), (F.col("p") % F.col("convs")).alias("conv_id"))
    return e, turns


def messages(spark, d) -> DataFrame:
    """msg_id, ts, user_id, nation, text: each event says a turn of the conversation that its property names."""
    e, turns = speakers_and_turns(spark, d)
    return e.join(turns, "conv_id").where(F.col("msg_id") % F.col("size") == F.col("k")).select("msg_id", "ts", "user_id", "nation", "text")


def dictionary(spark, d) -> DataFrame:
    return relations.from_template(table(spark, d, "pages")).select(F.replace("dst", F.lit("term:"), F.lit("")).alias("surface")).where(F.length("surface") >= 4).distinct()


def words(spark, d) -> DataFrame:
    return messages(spark, d).select("msg_id", "ts", "user_id", "nation", F.explode(F.array_distinct(tokens(F.col("text")))).alias("term"))


def heard(spark, d) -> DataFrame:
    return words(spark, d).join(F.broadcast(dictionary(spark, d)), F.col("surface") == F.col("term")).select("msg_id", "ts", "user_id", "nation", F.col("surface").alias("node"))


Q("q_social_signature_hour", f"WITH {HEARD}, t AS (SELECT {AS_OF} AS t), near AS (SELECT DISTINCT node, msg_id FROM heard, t WHERE ts > t - INTERVAL 1 HOUR AND ts <= t), c AS (SELECT node, term, count(*) AS score FROM near JOIN words USING (msg_id) GROUP BY 1, 2) SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY score DESC, term) AS rank FROM c) WHERE rank <= 10")(lambda spark, d: metadata.social_signature(heard(spark, d), words(spark, d).select("msg_id", "term"), as_of(spark, d)))
Q("q_web_df", rf"WITH {TEMPLATE}, {DICTIONARY}, m AS (SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^\p{{L}}\p{{N}}]+')) AS surface FROM documents) SELECT surface AS node, 1000000 * count(*) // (SELECT count(*) FROM documents) AS df FROM m JOIN dictionary USING (surface) GROUP BY 1")(
    lambda spark, d: metadata.document_frequency(table(spark, d, "documents").select(F.col("doc_id").alias("doc"), F.explode(F.array_distinct(tokens(F.col("text")))).alias("node")).join(F.broadcast(dictionary(spark, d).withColumnRenamed("surface", "node")), "node", "left_semi"), table(spark, d, "documents").count())
)
Q("q_social_df", f"WITH {HEARD}, t AS (SELECT {AS_OF} AS t) SELECT node, 1000000 * count(DISTINCT msg_id) // (SELECT count(*) FROM message, t WHERE ts > t - INTERVAL 7 DAY) AS df FROM heard, t WHERE ts > t - INTERVAL 7 DAY GROUP BY 1")(lambda spark, d: _social_df(spark, d))


def _social_df(spark, d):
    near = F.col("ts") > as_of(spark, d) - F.expr("interval 7 day")
    return metadata.document_frequency(heard(spark, d).where(near).select(F.col("msg_id").alias("doc"), "node"), messages(spark, d).where(near).count())


Q("q_cooccur_topk", f"WITH {PARTS}, {MENTIONS}, c AS (SELECT a.node, b.node AS other, count(*) AS n FROM mentions a JOIN mentions b ON a.doc = b.doc AND a.node <> b.node GROUP BY 1, 2) SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, other) AS rank FROM c) WHERE rank <= 5")(lambda spark, d: metadata.neighbours(Catalog(spark, d).mentions()))

# --- integration -----------------------------------------------------------------------------------------------

_RENAME = {"ECONOMY": "BUDGET", "SMALL": "COMPACT", "MEDIUM": "MIDSIZE", "LARGE": "BIG", "PROMO": "OFFER", "STANDARD": "REGULAR"}
_RENAMED = "CASE p_type " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in _RENAME.items()) + " ELSE p_type END"
SOURCES = f"""kb AS (SELECT p_partkey AS kb_id, 'item ' || (p_partkey // 2) AS name, p_type AS category, [p_brand, 's' || p_size, 'p' || CAST(floor(p_retailprice) AS BIGINT)] AS kb_keywords FROM part),
source AS (SELECT p_partkey AS sid, CASE WHEN p_partkey % 10 = 7 THEN (p_partkey // 2) || ' item' WHEN p_partkey % 10 >= 8 THEN 'new ' || p_partkey ELSE 'item ' || (p_partkey // 2) END AS name,
  CASE WHEN p_partkey % 10 <= 3 THEN p_type WHEN p_partkey % 10 = 9 THEN 'UNKNOWN' ELSE {_RENAMED} END AS category,
  CASE WHEN p_partkey % 10 IN (6, 8) THEN ['x' || p_partkey] ELSE [p_brand, 's' || p_size, 'p' || CAST(floor(p_retailprice) AS BIGINT)] END AS keywords FROM part),
concordance(src_cat, kb_cat) AS (VALUES {", ".join(f"('{b}', '{a}')" for a, b in _RENAME.items())})"""
_JAC = "1000 * len(list_intersect(keywords, kb_keywords)) // len(list_distinct(list_concat(keywords, kb_keywords)))"
CASCADE = f"""{SOURCES}, c1 AS (SELECT sid, kb_id, score FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY score DESC, kb_id) AS k FROM (SELECT sid, kb_id, {_JAC} AS score FROM source s JOIN kb ON s.name = kb.name AND s.category = kb.category)) WHERE k = 1),
c2 AS (SELECT sid, kb_id, score FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY score DESC, kb_id) AS k FROM (SELECT sid, kb_id, {_JAC} AS score FROM source s JOIN kb ON s.name = kb.name AND s.category <> kb.category WHERE sid NOT IN (SELECT sid FROM c1)) WHERE score >= 300) WHERE k = 1),
c3 AS (SELECT sid, kb_id, score FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY score DESC, kb_id) AS k FROM (SELECT sid, kb_id, {_JAC} AS score FROM source s JOIN concordance c ON s.category = c.src_cat JOIN kb ON kb.category = c.kb_cat WHERE sid NOT IN (SELECT sid FROM c1 UNION SELECT sid FROM c2)) WHERE score >= 300) WHERE k = 1),
casc AS (SELECT sid, 'exact' AS stage, kb_id::BIGINT AS kb_id, score::BIGINT AS score FROM c1 UNION ALL SELECT sid, 'same_name', kb_id, score FROM c2 UNION ALL SELECT sid, 'concordance', kb_id, score FROM c3
  UNION ALL SELECT sid, CASE WHEN category IN (SELECT src_cat FROM concordance) THEN 'created' ELSE 'alert' END, NULL, NULL FROM source WHERE sid NOT IN (SELECT sid FROM c1 UNION SELECT sid FROM c2 UNION SELECT sid FROM c3))"""


def source_and_kb(spark, d) -> tuple[DataFrame, DataFrame, DataFrame]:
    p = table(spark, d, "part")
    half, last = F.floor(F.col("p_partkey") / 2).cast("string"), F.col("p_partkey") % 10
    words_ = F.array("p_brand", F.concat(F.lit("s"), F.col("p_size").cast("string")), F.concat(F.lit("p"), F.floor("p_retailprice").cast("string")))
    item = F.concat(F.lit("item "), half)
    renamed = F.col("p_type")
    for a, b in _RENAME.items():
        renamed = F.when(F.col("p_type") == a, b).otherwise(renamed)
    kb = p.select(F.col("p_partkey").alias("kb_id"), item.alias("name"), F.col("p_type").alias("category"), words_.alias("kb_keywords"))
    name = F.when(last == 7, F.concat(half, F.lit(" item"))).when(last >= 8, F.concat(F.lit("new "), F.col("p_partkey").cast("string"))).otherwise(item)
    category = F.when(last <= 3, F.col("p_type")).when(last == 9, "UNKNOWN").otherwise(renamed)
    keywords = F.when(last.isin(6, 8), F.array(F.concat(F.lit("x"), F.col("p_partkey").cast("string")))).otherwise(words_)
    source = p.select(F.col("p_partkey").alias("sid"), name.alias("name"), category.alias("category"), keywords.alias("keywords"))
    return source, kb, spark.createDataFrame([(b, a) for a, b in _RENAME.items()], "src_cat string, kb_cat string")


_STAGE = lambda s: f"WITH {CASCADE} SELECT sid, kb_id, score FROM casc WHERE stage = '{s}'"
Q("q_match_cascade", f"WITH {CASCADE} SELECT * FROM casc")(lambda spark, d: integrate.cascade(*source_and_kb(spark, d)))
for _k, _s in (("case1", "exact"), ("case2", "same_name"), ("case3", "concordance"), ("alerts", "alert"), ("created", "created")):
    Q(f"q_match_{_k}", _STAGE(_s))(lambda spark, d, s=_s: integrate.cascade(*source_and_kb(spark, d)).where(F.col("stage") == s).select("sid", "kb_id", "score"))
Q("q_match_quality", f"WITH {CASCADE} SELECT stage, count(*) AS n, count(*) FILTER (sid = kb_id) AS correct, 1000000 * count(*) FILTER (sid = kb_id) // count(*) AS precision_ppm FROM casc GROUP BY 1")(
    lambda spark, d: integrate.cascade(*source_and_kb(spark, d)).groupBy("stage").agg(n().alias("n"), F.count_if(F.col("sid") == F.col("kb_id")).alias("correct")).withColumn("precision_ppm", F.floor(1_000_000 * F.col("correct") / F.col("n")))
)
Q("q_match_exact_only", f"WITH {CASCADE} SELECT count(*) AS matched, count(*) FILTER (sid = kb_id) AS correct FROM c1")(lambda spark, d: integrate.exact(*source_and_kb(spark, d)[:2]).agg(n().alias("matched"), F.count_if(F.col("sid") == F.col("kb_id")).alias("correct")))
Q("q_concordance", f"""WITH {SOURCES}, s AS (SELECT DISTINCT category AS src_cat, name FROM source), k AS (SELECT DISTINCT category AS kb_cat, name FROM kb), z AS (SELECT src_cat, count(*) AS size FROM s GROUP BY 1),
o AS (SELECT src_cat, kb_cat, count(*) AS n FROM s JOIN k USING (name) GROUP BY 1, 2) SELECT src_cat, kb_cat, score FROM (SELECT src_cat, kb_cat, 1000000 * n // size AS score, row_number() OVER (PARTITION BY src_cat ORDER BY 1000000 * n // size DESC, kb_cat) AS r FROM o JOIN z USING (src_cat)) WHERE r = 1 AND score > 0""")(
    lambda spark, d: integrate.match_categories(*[x.select("category", "name") for x in source_and_kb(spark, d)[:2]], how="instances")
)

# --- applications ----------------------------------------------------------------------------------------------

QUERIES = ("small ring", "red widget vacation", "NATION_3 bolt", "large plate", "plate", "nothing here", "ring, small", "small small ring")
QUERY_SQL = "queries(text_id, text) AS (VALUES " + ", ".join(f"({i}::BIGINT, '{q}')" for i, q in enumerate(QUERIES)) + ")"
PART_DICT = "entries AS (SELECT DISTINCT lower(name) AS surface FROM parts UNION SELECT lower(noun) FROM parts UNION SELECT lower(adj) FROM parts)"
UNDERSTAND = rf"""{PARTS}, {PART_DICT}, {QUERY_SQL}, tk AS (SELECT text_id, list_filter(regexp_split_to_array(lower(text), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '') AS w FROM queries),
gr AS (SELECT text_id, unnest(list_concat([{{'s': i, 'n': 1, 'g': w[i]}} for i in range(1, len(w) + 1)], [{{'s': i, 'n': 2, 'g': w[i] || ' ' || w[i + 1]}} for i in range(1, len(w))])) AS g FROM tk),
hit AS (SELECT text_id, g.g AS surface, g.s::BIGINT AS start_tok, g.n::BIGINT AS n_tok FROM gr JOIN entries ON surface = g.g),
longest AS (SELECT * FROM hit h WHERE NOT EXISTS (SELECT 1 FROM hit o WHERE o.text_id = h.text_id AND o.n_tok > h.n_tok AND o.start_tok <= h.start_tok AND o.start_tok + o.n_tok >= h.start_tok + h.n_tok))"""


def queries_df(spark) -> DataFrame:
    return spark.createDataFrame(list(enumerate(QUERIES)), "text_id long, text string")


def part_dictionary(spark, d) -> DataFrame:
    return Catalog(spark, d).parts().select(F.explode(F.array("name", "noun", "adj")).alias("s")).select(F.lower("s").alias("surface")).distinct()


Q("q_understand", f"WITH {UNDERSTAND} SELECT * FROM longest")(lambda spark, d: mentions.detect(queries_df(spark), part_dictionary(spark, d), 2))
Q("q_mentions_all", f"WITH {UNDERSTAND} SELECT * FROM hit")(lambda spark, d: mentions.detect(queries_df(spark), part_dictionary(spark, d), 2, longest=False))
Q("q_disambiguate_default", f"WITH {HOMONYM} SELECT target::BIGINT AS text_id, surface, target AS node, 1::BIGINT AS score, 'decided' AS verdict FROM homonym WHERE is_default")(
    lambda spark, d: _default_senses(spark, d)
)


def _default_senses(spark, d):
    h = metadata.homonyms(senses(spark, d)).withColumnRenamed("target", "node")
    m = h.where("is_default").select(F.col("node").cast("long").alias("text_id"), "surface")
    return mentions.disambiguate(m, h)


Q("q_event_membership", f"WITH {HEARD}, def AS (SELECT surface, 'event' || (length(surface) % 5) AS event FROM dictionary) SELECT msg_id, event, count(DISTINCT surface) AS hits FROM heard JOIN def ON surface = node GROUP BY 1, 2 HAVING count(DISTINCT surface) >= 2")(
    lambda spark, d: mentions.events_of(heard(spark, d).select("msg_id", F.col("node").alias("surface")), _events(spark, d), 2)
)


def _events(spark, d):
    """Five made-up events, each of the terms of some lengths."""
    return dictionary(spark, d).select("surface", F.concat(F.lit("event"), (F.length("surface") % 5).cast("string")).alias("event"))


Q("q_event_hourly", f"WITH {HEARD} SELECT node, epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS h, count(*) AS n FROM heard GROUP BY 1, 2")(lambda spark, d: heard(spark, d).groupBy("node", F.window("ts", "1 hour").alias("w")).agg(n().alias("n")).select("node", micros("w.start").alias("h"), "n"))
Q("q_emerging", f"WITH {HEARD}, t AS (SELECT {AS_OF} AS t), c AS (SELECT node, count(*) FILTER (ts > t - INTERVAL 1 HOUR) AS recent, count(*) FILTER (ts <= t - INTERVAL 1 HOUR) AS before FROM heard, t WHERE ts > t - INTERVAL 24 HOUR AND ts <= t GROUP BY 1) SELECT *, 1000000 * (recent + 1) * 23 // (before + 1) AS score FROM c ORDER BY score DESC, node LIMIT 10")(lambda spark, d: mentions.emerging(heard(spark, d).select("node", "ts"), as_of(spark, d)))
Q("q_user_interests", f"WITH {HEARD}, c AS (SELECT user_id, node, count(*) AS n FROM heard GROUP BY 1, 2 HAVING count(*) >= 3) SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY n DESC, node) AS rank FROM c) WHERE rank <= 5")(lambda spark, d: mentions.interests(heard(spark, d), "user_id"))
_BOUGHT = "bought AS (SELECT DISTINCT o_custkey AS user_id, 'c:name:' || p_name AS node, o_orderkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey)"


def bought(spark, d) -> DataFrame:
    o = table(spark, d, "orders").select("o_orderkey", F.col("o_custkey").alias("user_id"))
    p = table(spark, d, "part").select("p_partkey", F.concat(F.lit("c:name:"), "p_name").alias("node"))
    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("user_id", "node", "o_orderkey").distinct()


_LIKES = f"{_BOUGHT}, likes AS (SELECT * FROM (SELECT user_id, node, count(*) AS n, row_number() OVER (PARTITION BY user_id ORDER BY count(*) DESC, node) AS rank FROM bought GROUP BY 1, 2 HAVING count(*) >= 2) WHERE rank <= 3)"
Q("q_gift_recs", f"WITH {_LIKES}, cheap AS (SELECT 'c:name:' || p_name AS node, p_partkey, row_number() OVER (PARTITION BY p_name ORDER BY p_retailprice, p_partkey) AS k FROM part) SELECT user_id, likes.node, p_partkey FROM likes JOIN cheap ON cheap.node = likes.node AND k = 1")(lambda spark, d: _gifts(spark, d))


def _gifts(spark, d):
    w = Window.partitionBy("p_name").orderBy("p_retailprice", "p_partkey")
    cheap = table(spark, d, "part").withColumn("k", F.row_number().over(w)).where("k = 1").select(F.concat(F.lit("c:name:"), "p_name").alias("node"), "p_partkey")
    return mentions.interests(bought(spark, d), "user_id", 2, 3).join(F.broadcast(cheap), "node").select("user_id", "node", "p_partkey")


_REGION = "sold AS (SELECT r_name AS region, p_type AS node, count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey JOIN part ON p_partkey = l_partkey GROUP BY 1, 2)"
Q("q_region_interests", f"WITH {_REGION} SELECT region, node, n, CAST(1000000 * (n * (SELECT sum(n) FROM sold)) // ((sum(n) OVER (PARTITION BY region)) * (sum(n) OVER (PARTITION BY node))) AS BIGINT) AS lift FROM sold")(lambda spark, d: mentions.lift(_sold(spark, d).groupBy("region", "node").agg(n().alias("n")), "region"))
Q("q_region_season", "SELECT r_name AS region, month(l_shipdate) AS month, count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP(r_name, month(l_shipdate))")(lambda spark, d: _sold(spark, d).rollup("region", "month").agg(n().alias("n")))


def _sold(spark, d) -> DataFrame:
    t = lambda x: table(spark, d, x)
    place = t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", F.col("r_name").alias("region"))
    o = t("orders").select("o_orderkey", "o_custkey").join(place, F.col("o_custkey") == F.col("c_custkey"))
    li = t("lineitem").select("l_orderkey", "l_partkey", F.month("l_shipdate").cast("long").alias("month"))
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(t("part").select("p_partkey", F.col("p_type").alias("node")), F.col("l_partkey") == F.col("p_partkey")).select("region", "node", "month")


Q("q_related_categories", f"WITH {_BOUGHT}, c AS (SELECT a.node, b.node AS other, count(*) AS n FROM bought a JOIN bought b ON a.o_orderkey = b.o_orderkey AND a.node <> b.node GROUP BY 1, 2) SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, other) AS rank FROM c) WHERE rank <= 3")(lambda spark, d: metadata.neighbours(bought(spark, d).select(F.col("o_orderkey").alias("doc"), "node"), 3))
_SELLS = "sells AS (SELECT DISTINCT l_suppkey AS source_id, 'c:type:' || p_type AS node FROM lineitem JOIN part ON p_partkey = l_partkey)"
Q("q_deepweb_route", f"WITH {_SELLS} SELECT node, count(*) AS sources FROM sells GROUP BY 1")(lambda spark, d: table(spark, d, "lineitem").select("l_suppkey", "l_partkey").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy(F.concat(F.lit("c:type:"), "p_type").alias("node")).agg(F.count_distinct("l_suppkey").alias("sources")))
Q("q_neighbourhood", f"WITH {CONCEPTS}, e AS (SELECT DISTINCT src, dst FROM concept_edges) SELECT dst AS node, src AS other, 'parent' AS how FROM e UNION ALL SELECT src, dst, 'child' FROM e UNION ALL SELECT DISTINCT a.dst, b.dst, 'sibling' FROM e a JOIN e b ON a.src = b.src AND a.dst <> b.dst")(lambda spark, d: _neighbourhood(Catalog(spark, d).concept_edges()))


def _neighbourhood(e: DataFrame) -> DataFrame:
    """Parents, children and siblings of every node."""
    up = e.select(F.col("dst").alias("node"), F.col("src").alias("other"), F.lit("parent").alias("how"))
    down = e.select(F.col("src").alias("node"), F.col("dst").alias("other"), F.lit("child").alias("how"))
    beside = e.alias("a").join(e.alias("b"), F.col("a.src") == F.col("b.src")).where("a.dst <> b.dst").select(F.col("a.dst").alias("node"), F.col("b.dst").alias("other"), F.lit("sibling").alias("how")).distinct()
    return up.unionByName(down).unionByName(beside)
