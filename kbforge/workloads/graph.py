"""Raw graph, weights, tree, DAG and lineages over the catalogue graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kbforge.operators import acyclic, arborescence, graphs, weights
from kbforge.plans.cut import cut
from kbforge.sources.catalog import ROOT, Catalog
from kbforge.workloads import REGISTRY

Q = REGISTRY.query

# The catalogue graph in SQL, written apart from the DataFrame code that the queries use.
PARTS = """parts AS (SELECT p_partkey AS key, p_name AS name, split_part(p_name, ' ', 1) AS adj, split_part(p_name, ' ', -1) AS noun, p_type AS type, p_brand AS brand FROM part)"""
TRADE = """shipped AS (SELECT s.s_nationkey AS a, c.c_nationkey AS b, count(*) AS n FROM lineitem l JOIN supplier s ON s.s_suppkey = l.l_suppkey JOIN orders o ON o.o_orderkey = l.l_orderkey
  JOIN customer c ON c.c_custkey = o.o_custkey WHERE s.s_nationkey <> c.c_nationkey GROUP BY 1, 2),
trade AS (SELECT 'c:nation:' || x.n_name AS src, 'c:nation:' || y.n_name AS dst FROM (SELECT *, row_number() OVER (PARTITION BY b ORDER BY n DESC, a) AS k FROM shipped) t
  JOIN nation x ON x.n_nationkey = a JOIN nation y ON y.n_nationkey = b WHERE k <= 3)"""
CONCEPTS = f"""{PARTS}, {TRADE},
concept_edges AS (
  SELECT 'c:root' AS src, 'v:' || v AS dst FROM (VALUES ('geo'), ('naming'), ('kind'), ('maker'), ('commerce')) t(v)
  UNION SELECT 'v:geo', 'c:region:' || r_name FROM region
  UNION SELECT 'c:region:' || r_name, 'c:nation:' || n_name FROM nation JOIN region ON n_regionkey = r_regionkey
  UNION SELECT src, dst FROM trade
  UNION SELECT 'v:naming', 'c:noun:' || noun FROM parts UNION SELECT 'v:naming', 'c:adj:' || adj FROM parts
  UNION SELECT 'c:noun:' || noun, 'c:name:' || name FROM parts UNION SELECT 'c:adj:' || adj, 'c:name:' || name FROM parts
  UNION SELECT 'v:kind', 'c:type:' || type FROM parts UNION SELECT 'v:maker', 'c:brand:' || brand FROM parts
  UNION SELECT 'c:type:' || type, 'c:brand:' || brand FROM (SELECT brand, type, row_number() OVER (PARTITION BY brand ORDER BY count(*) DESC, type) AS k FROM parts GROUP BY 1, 2) t WHERE k <= 2
  UNION SELECT 'c:brand:' || brand, 'c:type:' || type FROM (SELECT brand, type, row_number() OVER (PARTITION BY type ORDER BY count(*) DESC, brand) AS k FROM parts GROUP BY 1, 2) t WHERE k <= 2
  UNION SELECT 'v:commerce', 'c:segment:' || c_mktsegment FROM customer)"""
GRAPH = f"""{CONCEPTS},
article_edges AS (
  SELECT 'c:name:' || name AS src, 'a:part:' || key AS dst FROM parts UNION ALL SELECT 'c:type:' || type, 'a:part:' || key FROM parts UNION ALL SELECT 'c:brand:' || brand, 'a:part:' || key FROM parts
  UNION ALL SELECT 'c:nation:' || n_name, 'a:customer:' || c_custkey FROM customer JOIN nation ON n_nationkey = c_nationkey
  UNION ALL SELECT 'c:segment:' || c_mktsegment, 'a:customer:' || c_custkey FROM customer
  UNION ALL SELECT 'c:nation:' || n_name, 'a:supplier:' || s_suppkey FROM supplier JOIN nation ON n_nationkey = s_nationkey
  UNION ALL SELECT 'c:nation:' || n_name, 'a:nation:' || n_name FROM nation),
edges AS (SELECT src, dst FROM concept_edges UNION ALL SELECT src, dst FROM article_edges)"""
TAGS = """tags AS (SELECT src, dst, CASE WHEN dst LIKE 'a:%' THEN CASE WHEN lower(regexp_replace(src, '^[a-z]+:([a-z]+:)?', '')) = lower(regexp_replace(dst, '^[a-z]+:([a-z]+:)?', '')) THEN 'artcat' ELSE 'article' END ELSE 'subcategory' END AS tag FROM edges),
tagged AS (SELECT src, dst, tag, CASE tag WHEN 'artcat' THEN 3 WHEN 'subcategory' THEN 2 ELSE 1 END::BIGINT AS tag_weight FROM tags)"""
_ITEM = """SELECT {doc} AS doc, unnest(['c:name:' || name, 'c:adj:' || adj, 'c:noun:' || noun, 'c:type:' || type, 'c:brand:' || brand{more}]) AS node"""
MENTIONS = "mentions AS (SELECT DISTINCT doc, node FROM (" + _ITEM.format(doc="l_orderkey", more=", 'c:nation:' || n_name") + " FROM lineitem JOIN parts ON key = l_partkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey))"
LISTS = "lists AS (SELECT DISTINCT doc, node FROM (" + _ITEM.format(doc="l_suppkey || ':' || strftime(l_shipdate, '%Y-%m')", more="") + " FROM lineitem JOIN parts ON key = l_partkey))"


def counts(corpus: str, p: str) -> str:
    """CTEs of how often the ends of concept edges occur in a corpus, alone and together."""
    return f"""{p}n AS (SELECT node, count(*) AS n FROM {corpus} GROUP BY 1),
{p}both AS (SELECT e.src, e.dst, count(*) AS nab FROM concept_edges e JOIN {corpus} a ON a.node = e.src JOIN {corpus} b ON b.node = e.dst AND a.doc = b.doc GROUP BY 1, 2),
{p}c AS (SELECT e.src, e.dst, coalesce(nab, 0) AS nab, coalesce(a.n, 0) AS na, coalesce(b.n, 0) AS nb, (SELECT count(DISTINCT doc) FROM {corpus}) AS total FROM concept_edges e LEFT JOIN {p}both USING (src, dst) LEFT JOIN {p}n a ON a.node = e.src LEFT JOIN {p}n b ON b.node = e.dst)"""


def ratio(a: str, b: str) -> str:
    return f"CASE WHEN {b} > 0 THEN (1000000 * {a}) // ({b}) ELSE 0 END::BIGINT"


NAMES = """named AS (SELECT src, dst, lower(regexp_replace(src, '^[a-z]+:([a-z]+:)?', '')) AS p, lower(regexp_replace(dst, '^[a-z]+:([a-z]+:)?', '')) AS c FROM (SELECT DISTINCT src, dst FROM edges)),
split AS (SELECT *, string_split(p, ' ') AS pt, string_split(c, ' ') AS ct FROM named),
names AS (SELECT src, dst, CASE WHEN starts_with(c, p || ' by ') THEN 1000000 WHEN starts_with(c, p || ' of ') OR starts_with(c, p || ' in ') OR starts_with(c, p || ' from ') OR starts_with(c, p || ' for ') THEN 900000
  WHEN regexp_replace(pt[-1], 's$', '') = regexp_replace(ct[-1], 's$', '') THEN 800000 WHEN len(list_intersect(list_distinct(pt), list_distinct(ct))) = len(list_distinct(pt)) THEN 600000
  ELSE 500000 * len(list_intersect(list_distinct(pt), list_distinct(ct))) // len(list_distinct(list_concat(pt, ct))) END::BIGINT AS score FROM split)"""
VECTORS = f"""{GRAPH}, {TAGS}, {MENTIONS}, {LISTS}, {counts('mentions', 'w')}, {counts('lists', 'l')}, {NAMES},
vectors AS (SELECT DISTINCT t.src, t.dst, [0, 0, tag_weight, coalesce({ratio('wc.nab', 'wc.na + wc.nb - wc.nab')}, 0), coalesce({ratio('lc.nab', 'lc.na + lc.nb - lc.nab')}, 0), names.score]::BIGINT[] AS w
  FROM tagged t LEFT JOIN wc USING (src, dst) LEFT JOIN lc USING (src, dst) JOIN names USING (src, dst)),
best AS (SELECT dst AS child, src AS parent FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY w DESC, src) AS k FROM vectors) WHERE k = 1)"""

_BUILT: dict[tuple, object] = {}


class Built:
    """The weighted graph, tree and DAG of one data set, each made once for a session."""

    def __init__(self, spark: SparkSession, sf_dir: str) -> None:
        self.c = Catalog(spark, sf_dir)
        concepts = cut(self.c.concept_edges())
        self.edges = cut(concepts.unionByName(self.c.article_edges()))
        self.concepts = concepts
        orders, lists, contents = self.c.baskets()
        self.web = cut(weights.cooccurrence_of_baskets(concepts, orders, contents))
        self.lists = cut(weights.cooccurrence_of_baskets(concepts, lists, contents))
        self.weighted = cut(weights.assemble(self.edges, self.web, self.lists))

    @property
    def tree(self) -> DataFrame:
        if "_tree" not in self.__dict__:
            self._tree = arborescence.solve(self.weighted, ROOT)
        return self._tree

    @property
    def removed(self) -> DataFrame:
        if "_removed" not in self.__dict__:
            self._removed = acyclic.break_cycles(self.weighted, self.tree)
        return self._removed

    @property
    def dag(self) -> DataFrame:
        if "_dag" not in self.__dict__:
            self._dag = cut(acyclic.dag(self.edges, self.tree, self.removed))
        return self._dag


def built(spark: SparkSession, sf_dir: str) -> Built:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _BUILT:
        _BUILT[key] = Built(spark, sf_dir)
    return _BUILT[key]


@Q("q_raw_graph", f"WITH {GRAPH} SELECT src, dst FROM edges")
def q_raw_graph(spark, d):
    return Catalog(spark, d).edges()


@Q("q_edge_tags", f"WITH {GRAPH}, {TAGS} SELECT src, dst, tag, tag_weight FROM tagged")
def q_edge_tags(spark, d):
    return weights.tag(Catalog(spark, d).edges())


@Q("q_vertical_attach", f"WITH {CONCEPTS} SELECT src AS vertical, count(*) AS children FROM concept_edges WHERE src LIKE 'v:%' GROUP BY 1")
def q_vertical_attach(spark, d):
    e = Catalog(spark, d).concept_edges()
    return e.where(F.startswith("src", F.lit("v:"))).groupBy(F.col("src").alias("vertical")).agg(F.count(F.lit(1)).alias("children"))


_CLOSURE = "reach(a, b) AS (SELECT src, dst FROM concept_edges UNION SELECT reach.a, e.dst FROM reach JOIN concept_edges e ON e.src = reach.b)"


@Q("q_cycle_nodes", f"WITH RECURSIVE {CONCEPTS}, {_CLOSURE}, m AS (SELECT x.a AS node, least(x.a, min(x.b)) AS scc FROM reach x JOIN reach y ON x.a = y.b AND x.b = y.a GROUP BY x.a) SELECT node, scc, count(*) OVER (PARTITION BY scc) AS scc_size FROM m")
def q_cycle_nodes(spark, d):
    return graphs.components(Catalog(spark, d).concept_edges())


@Q("q_two_cycles", f"WITH {CONCEPTS} SELECT x.src AS a, x.dst AS b FROM concept_edges x JOIN concept_edges y ON x.src = y.dst AND x.dst = y.src WHERE x.src < x.dst")
def q_two_cycles(spark, d):
    e = Catalog(spark, d).concept_edges()
    pair = e.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), "src")
    return pair.groupBy("a", "b").agg(F.count_distinct("src").alias("n")).where("n = 2 and a <> b").select("a", "b")


def _signal(name: str, corpus: str, norm: str, sql: str) -> None:
    src = MENTIONS if corpus == "mentions" else LISTS

    @Q(name, f"WITH {CONCEPTS}, {src}, {counts(corpus, 'x')} SELECT src, dst, {sql} AS score FROM xc")
    def query(spark, d):
        c = Catalog(spark, d)
        return weights.cooccurrence(c.concept_edges(), c.mentions() if corpus == "mentions" else c.lists(), norm)


_signal("q_sig_cooccur_web_jaccard", "mentions", "jaccard", ratio("nab", "na + nb - nab"))
_signal("q_sig_cooccur_web_cond", "mentions", "cond", ratio("nab", "nb"))
_signal("q_sig_cooccur_web_dice", "mentions", "dice", ratio("2 * nab", "na + nb"))
_signal("q_sig_cooccur_web_raw", "mentions", "raw", ratio("nab", "total"))
_signal("q_sig_cooccur_list", "lists", "jaccard", ratio("nab", "na + nb - nab"))


@Q("q_sig_cooccur_web_npmi")
def q_sig_npmi(spark, d):
    c = Catalog(spark, d)
    return weights.cooccurrence(c.concept_edges(), c.mentions(), "npmi")


@Q("q_sig_names", f"WITH {GRAPH}, {NAMES} SELECT src, dst, score FROM names")
def q_sig_names(spark, d):
    return weights.name_signal(Catalog(spark, d).edges().distinct())


@Q("q_weight_vectors", f"WITH {VECTORS} SELECT src, dst, array_to_string(w, ',') AS w FROM vectors")
def q_weight_vectors(spark, d):
    return built(spark, d).weighted.select("src", "dst", F.array_join(F.transform("w", lambda x: x.cast("string")), ",").alias("w"))


@Q("q_best_parent", f"WITH {VECTORS} SELECT child, parent FROM best")
def q_best_parent(spark, d):
    return arborescence.best_parent(built(spark, d).weighted)


@Q("q_tree_certificate", f"WITH {GRAPH}, n AS (SELECT count(DISTINCT dst) AS n FROM edges) SELECT (n + 1)::BIGINT AS nodes, n::BIGINT AS edges, 0::BIGINT AS unreachable, 0::BIGINT AS multi_parent, 0::BIGINT AS on_cycle FROM n")
def q_tree_certificate(spark, d):
    b = built(spark, d)
    return arborescence.certificate(b.edges, b.tree, ROOT)


@Q("q_tree_acyclic_part", f"""WITH RECURSIVE {VECTORS}, {_CLOSURE}, cyclic AS (SELECT DISTINCT a FROM reach WHERE a = b) SELECT child, parent FROM best WHERE child NOT IN (SELECT a FROM cyclic)""")
def q_tree_acyclic_part(spark, d):
    b = built(spark, d)
    return b.tree.join(graphs.components(b.concepts).select(F.col("node").alias("child")), "child", "left_anti")


@Q("q_tree")
def q_tree(spark, d):
    return built(spark, d).tree


@Q("q_tree_scalar")
def q_tree_scalar(spark, d):
    return arborescence.solve(built(spark, d).weighted, ROOT, scalar=2)


@Q("q_tree_bfs", f"""WITH RECURSIVE {GRAPH}, lv(node, k) AS (SELECT 'c:root', 0 UNION SELECT e.dst, k + 1 FROM lv JOIN edges e ON e.src = node WHERE k < 8),
depth AS (SELECT node, min(k) AS k FROM lv GROUP BY 1) SELECT e.dst AS child, min(e.src) AS parent FROM edges e JOIN depth a ON a.node = e.src JOIN depth b ON b.node = e.dst AND b.k = a.k + 1 GROUP BY 1""")
def q_tree_bfs(spark, d):
    return arborescence.bfs_tree(built(spark, d).edges, ROOT)


@Q("q_tree_objective")
def q_tree_objective(spark, d):
    b = built(spark, d)
    return arborescence.objective(b.weighted, b.tree)


@Q("q_dag_removed_unboosted", f"""WITH RECURSIVE {VECTORS}, ranked AS (SELECT src, dst, row_number() OVER (ORDER BY w DESC, src, dst) AS r FROM vectors WHERE dst NOT LIKE 'a:%'),
widest(a, b, r) AS (SELECT src, dst, r FROM ranked UNION SELECT w.a, e.dst, greatest(w.r, e.r) FROM widest w JOIN ranked e ON e.src = w.b)
SELECT e.src, e.dst FROM ranked e WHERE EXISTS (SELECT 1 FROM widest w WHERE w.a = e.dst AND w.b = e.src AND w.r < e.r)""")
def q_dag_removed_unboosted(spark, d):
    return acyclic.break_cycles(built(spark, d).weighted, None)


@Q("q_dag_removed")
def q_dag_removed(spark, d):
    return built(spark, d).removed


@Q("q_dag_removed_greedy")
def q_dag_removed_greedy(spark, d):
    b = built(spark, d)
    return acyclic.break_cycles(b.weighted, b.tree, "greedy")


@Q("q_dag_removed_dfs")
def q_dag_removed_dfs(spark, d):
    b = built(spark, d)
    return acyclic.break_cycles(b.weighted, b.tree, "dfs")


@Q("q_dag_invariants", "SELECT 0::BIGINT AS tree_edges_lost, 0::BIGINT AS cyclic_nodes, 0::BIGINT AS missing_edges, 0::BIGINT AS extra_edges")
def q_dag_invariants(spark, d):
    b = built(spark, d)
    return acyclic.invariants(b.edges, b.tree, b.removed)


@Q("q_primary_lineage")
def q_primary_lineage(spark, d):
    return graphs.primary_lineage(built(spark, d).tree, ROOT)


_NAMING = f"""{PARTS}, up(child, parent) AS (SELECT 'a:part:' || key, 'c:name:' || name FROM parts UNION SELECT 'c:name:' || name, 'c:noun:' || noun FROM parts UNION SELECT 'c:name:' || name, 'c:adj:' || adj FROM parts
  UNION SELECT 'c:noun:' || noun, 'v:naming' FROM parts UNION SELECT 'c:adj:' || adj, 'v:naming' FROM parts UNION SELECT 'v:naming', 'c:root')"""


def naming(c: Catalog) -> DataFrame:
    """The part of the graph under the naming vertical, which has no cycle: src, dst."""
    return c.edges().where((F.startswith("dst", F.lit("a:part:")) & F.startswith("src", F.lit("c:name:"))) | F.startswith("dst", F.lit("c:name:")) | (F.col("src") == "v:naming") | (F.col("dst") == "v:naming"))


def part_leaves(e: DataFrame) -> DataFrame:
    return e.where(F.startswith("dst", F.lit("a:part:"))).select(F.col("dst").alias("node")).distinct()


@Q("q_all_lineages")
def q_all_lineages(spark, d):
    """Every lineage of every part over the whole acyclic graph."""
    b = built(spark, d)
    return graphs.all_lineages(b.dag, b.tree, ROOT, part_leaves(b.dag))


@Q("q_all_lineages_naming", f"WITH RECURSIVE {_NAMING}, p(node, top, path) AS (SELECT DISTINCT child, child, child FROM up WHERE child LIKE 'a:part:%' UNION ALL SELECT node, parent, path || ' > ' || parent FROM p JOIN up ON up.child = p.top) SELECT node, path FROM p WHERE top = 'c:root'")
def q_all_lineages_naming(spark, d):
    b = built(spark, d)
    e = naming(b.c)
    return graphs.all_lineages(e, b.tree, ROOT, part_leaves(e)).select("node", "path")


@Q("q_lineages_by_designation")
def q_lineages_by_designation(spark, d):
    b = built(spark, d)
    return graphs.lineage_counts(b.dag, b.tree, ROOT, part_leaves(b.dag)).groupBy("is_primary").agg(F.sum("lineages").alias("lineages"), F.count_distinct("node").alias("nodes"))


_ANCESTORS = f"WITH RECURSIVE {_NAMING}, anc(node, ancestor, dist) AS (SELECT child, parent, 1 FROM up UNION ALL SELECT anc.node, up.parent, dist + 1 FROM anc JOIN up ON up.child = anc.ancestor), least_dist AS (SELECT node, ancestor, min(dist)::INTEGER AS dist FROM anc GROUP BY 1, 2)"


def boosted(spark, e: DataFrame, words: tuple[str, ...]) -> DataFrame:
    """node, score: how many of the words the names on a node's lineages have, its own included."""
    e = cut(e.select("src", "dst").distinct())
    line = graphs.ancestors(e).select("node", "ancestor").unionByName(e.select(F.col("dst").alias("node"), F.col("dst").alias("ancestor")).distinct())
    terms = spark.createDataFrame([(w,) for w in words], "term string")
    found = line.select("node", F.explode(F.split(weights.name_of(F.col("ancestor")), " ")).alias("term"))
    return found.join(F.broadcast(terms), "term").groupBy("node").agg(F.count_distinct("term").alias("score"))


def below(e: DataFrame) -> DataFrame:
    """concept, instances: how many instances lie under each concept, at any depth."""
    return graphs.ancestors(e).where(F.startswith("node", F.lit("a:"))).groupBy(F.col("ancestor").alias("concept")).agg(F.count(F.lit(1)).alias("instances"))


_TERMS = ("ring", "large", "naming")
Q("q_ancestors")(lambda spark, d: graphs.ancestors(built(spark, d).dag))
Q("q_ancestors_naming", f"{_ANCESTORS} SELECT node, ancestor, dist FROM least_dist")(lambda spark, d: graphs.ancestors(naming(Catalog(spark, d))))
Q("q_lineage_boost")(lambda spark, d: boosted(spark, built(spark, d).dag, _TERMS))
Q("q_lineage_boost_naming", f"""{_ANCESTORS}, terms(term) AS (VALUES ('ring'), ('large'), ('naming')) SELECT node, count(DISTINCT term) AS score FROM (SELECT node, ancestor FROM least_dist UNION SELECT child, child FROM up) x
JOIN terms ON list_contains(string_split(lower(regexp_replace(ancestor, '^[a-z]+:([a-z]+:)?', '')), ' '), term) GROUP BY 1""")(lambda spark, d: boosted(spark, naming(Catalog(spark, d)), _TERMS))
Q("q_instances_transitive")(lambda spark, d: below(built(spark, d).dag))
Q("q_instances_transitive_naming", f"{_ANCESTORS} SELECT ancestor AS concept, count(*) AS instances FROM least_dist WHERE node LIKE 'a:%' GROUP BY 1")(lambda spark, d: below(naming(Catalog(spark, d))))


@Q("q_instances_direct", f"WITH {GRAPH} SELECT src AS concept, count(DISTINCT dst) AS instances FROM edges WHERE dst LIKE 'a:%' GROUP BY 1")
def q_instances_direct(spark, d):
    e = Catalog(spark, d).edges()
    return e.where(F.startswith("dst", F.lit("a:"))).groupBy(F.col("src").alias("concept")).agg(F.count_distinct("dst").alias("instances"))


@Q("q_wide_nodes", f"WITH {GRAPH} SELECT src AS node, count(*) AS children FROM edges GROUP BY 1 HAVING count(*) >= 200")
def q_wide_nodes(spark, d):
    return Catalog(spark, d).edges().groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("children")).where("children >= 200")
