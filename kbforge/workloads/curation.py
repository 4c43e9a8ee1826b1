"""Curation, audits, serving, updates and statistics over the catalogue graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kbforge.operators import arborescence, curate, graphs
from kbforge.operators.serve import Api, fork
from kbforge.plans.cut import cut, shared_path
from kbforge.plans.rebuild import apply_safe, classify_updates, rebuild, report, storage, vertical_of
from kbforge.sources.catalog import ROOT, Catalog
from kbforge.workloads import REGISTRY
from kbforge.workloads.graph import _ANCESTORS, CONCEPTS, GRAPH, PARTS, VECTORS, built, naming
from kbforge.workloads.knowledge import PRIORITY, SENSES, prioritized, senses
from kbforge.workloads.relational import n

Q = REGISTRY.query

COMMANDS = """
add node "c:extra" as concept            # a new concept under naming
add edge "v:naming" > "c:extra"
add edge "c:extra" > "c:noun:ring"
drop edge "v:naming" > "c:noun:ring"
drop node "c:segment:MACHINERY"
weigh "v:naming" > "c:adj:large" set pref=5
weigh "v:naming" > "c:adj:small" set name=77
suggest ancestor "v:naming" for "c:noun:plate"
suggest ancestor "c:nation:NATION_99" for "c:noun:plate"
require ancestor "v:naming" for /^c:noun:/
forbid ancestor "v:kind" for "c:noun:bolt"
add edge "v:kind" > "c:noun:bolt"
drop edge "v:kind" > "c:noun:bolt"
limit children of "v:naming" to 9
place concept "c:brand:Brand#11" under "v:kind" instead of "v:maker"
place instance "a:part:1" under "c:adj:large"
favor subtree "v:maker" by 5
require disjoint v:naming, v:geo
"""


def commands(spark, d, edges: DataFrame) -> DataFrame:
    nouns = [f"c:noun:{r['noun']}" for r in Catalog(spark, d).parts().select("noun").distinct().collect()]
    return curate.rows(spark, curate.expand(curate.parse(COMMANDS), nouns))


@Q("q_cmd_structure", f"""WITH {GRAPH}, x AS (SELECT DISTINCT src, dst FROM edges WHERE NOT (src = 'v:naming' AND dst = 'c:noun:ring') AND NOT (src = 'v:kind' AND dst = 'c:noun:bolt')
AND NOT (src = 'v:maker' AND dst = 'c:brand:Brand#11')
UNION SELECT 'v:naming', 'c:extra' UNION SELECT 'c:extra', 'c:noun:ring' UNION SELECT 'v:kind', 'c:brand:Brand#11' UNION SELECT 'c:adj:large', 'a:part:1') SELECT src, dst FROM x WHERE src <> 'c:segment:MACHINERY' AND dst <> 'c:segment:MACHINERY'""")
def q_cmd_structure(spark, d):
    e = Catalog(spark, d).edges()
    return curate.apply_structure(e, commands(spark, d, e))


@Q("q_cmd_weights", f"""WITH {VECTORS} SELECT src, dst, array_to_string(CASE WHEN src = 'v:naming' AND dst = 'c:adj:large' THEN [w[1], 5, w[3], w[4], w[5], w[6]] WHEN src = 'v:naming' AND dst = 'c:adj:small' THEN [w[1], w[2], w[3], w[4], w[5], 77] ELSE w END, ',') AS w FROM vectors""")
def q_cmd_weights(spark, d):
    b = built(spark, d)
    done = curate.apply_weights(b.weighted, commands(spark, d, b.edges))
    return done.select("src", "dst", F.array_join(F.transform("w", lambda x: x.cast("string")), ",").alias("w"))


@Q("q_cmd_recommend_edge", "SELECT 'v:naming' AS src, 'c:noun:ring' AS dst, 1000::BIGINT AS added")
def q_cmd_recommend_edge(spark, d):
    return curate.recommend(Catalog(spark, d).edges(), "v:naming", "c:noun:ring")


@Q("q_cmd_recommend_path", f"WITH {PARTS}, one AS (SELECT min('a:part:' || key) AS part FROM parts WHERE name = 'large ring'), nm AS (SELECT part FROM one) SELECT 'v:naming' AS src, 'c:adj:large' AS dst, 1000::BIGINT AS added UNION ALL SELECT 'c:adj:large', 'c:name:large ring', 1000")
def q_cmd_recommend_path(spark, d):
    return curate.recommend(Catalog(spark, d).edges(), "v:naming", "c:name:large ring")


@Q("q_cmd_recommend_lca", "SELECT src, dst, 1000::BIGINT AS added FROM (VALUES ('v:naming', 'c:noun:plate'), ('v:naming', 'c:adj:large'), ('c:noun:plate', 'c:name:large plate'), ('c:adj:large', 'c:name:large plate')) t(src, dst)")
def q_cmd_recommend_lca(spark, d):
    return curate.recommend(Catalog(spark, d).edges(), "c:noun:ring", "c:name:large plate")


@Q("q_cmd_prefer", f"WITH {PARTS} SELECT 'c:adj:large' AS src, 'c:name:' || name AS dst, 5::BIGINT AS added FROM (SELECT DISTINCT name FROM parts WHERE adj = 'large') UNION ALL SELECT 'c:name:' || name, 'a:part:' || key, 5 FROM parts WHERE adj = 'large'")
def q_cmd_prefer(spark, d):
    return curate.prefer(Catalog(spark, d).edges(), "c:adj:large", 5)


@Q("q_cmd_reassign", "SELECT src, dst, score, how FROM (VALUES ('v:kind', 'c:brand:Brand#11', 1000::BIGINT, 'added'), ('c:adj:large', 'a:part:1', 1000, 'added'), ('v:maker', 'c:brand:Brand#11', NULL, 'dropped')) t(src, dst, score, how)")
def q_cmd_reassign(spark, d):
    added, dropped = curate.reassign(commands(spark, d, None))
    return added.withColumn("how", F.lit("added")).unionByName(dropped.select("src", "dst", F.lit(None).cast("long").alias("score"), F.lit("dropped").alias("how")))


def curated(spark, d):
    """The knowledge base built anew with all commands."""
    b = built(spark, d)
    return rebuild(b.edges, b.web, b.lists, ROOT, commands(spark, d, b.edges), b.tree)


@Q("q_cmd_violations")
def q_cmd_violations(spark, d):
    return curated(spark, d).violated


@Q("q_constraints")
def q_constraints(spark, d):
    b = built(spark, d)
    return curate.constraints(commands(spark, d, b.edges), b.tree)


@Q("q_rebuild")
def q_rebuild(spark, d):
    """Sizes of the build with commands beside the automatic one: measure, was, now, change (the build report)."""
    b, k = built(spark, d), curated(spark, d)
    size = lambda kb, more: _measures({"edges": kb.edges.distinct(), "tree": kb.tree, "removed": kb.removed, "dag": kb.dag, **more})
    return report(size(b, {}), size(k, {"violated": k.violated}))


def _measures(tables: dict[str, DataFrame]) -> DataFrame:
    out = None
    for name, df in tables.items():
        x = df.agg(n().alias("value")).select(F.lit(name).alias("measure"), "value")
        out = x if out is None else out.unionByName(x)
    return out


@Q("q_rebuild_effects")
def q_rebuild_effects(spark, d):
    """Edges of the tree that commands changed: child, automatic and curated parent."""
    a, c = built(spark, d).tree, curated(spark, d).tree
    both = a.withColumnRenamed("parent", "automatic").join(c.withColumnRenamed("parent", "curated"), "child", "full")
    return both.where(~F.col("automatic").eqNullSafe(F.col("curated")))


@Q("q_rebuild_recycled", "SELECT true AS same")
def q_rebuild_recycled(spark, d):
    """The same commands on a refreshed graph (new parts arrive) change the concepts' tree in the same way."""
    b = built(spark, d)
    cmds = commands(spark, d, b.edges)
    late = F.startswith("dst", F.lit("a:part:")) & F.endswith("dst", F.lit("00"))
    one, two = (rebuild(e, b.web, b.lists, ROOT, cmds).tree.where(~F.startswith("child", F.lit("a:"))) for e in (b.edges.where(~late), b.edges))
    return spark.createDataFrame([(one.exceptAll(two).isEmpty() and two.exceptAll(one).isEmpty(),)], "same boolean")


@Q("q_stats_commands")
def q_stats_commands(spark, d):
    """How many commands are held, and how many violated, by verb."""
    b = built(spark, d)
    held = commands(spark, d, b.edges).groupBy("verb").agg(F.count_distinct("seq").alias("commands"))
    bad = curated(spark, d).violated.where("kind <> 'redundant'").groupBy("verb").agg(F.count_distinct("seq").alias("violated"))
    return held.join(bad, "verb", "left").na.fill(0, ["violated"])


@Q("q_stats_storage")
def q_stats_storage(spark, d):
    """Bytes of each artefact on disk."""
    b = built(spark, d)
    tables = {"raw graph": b.edges, "weights": b.weighted, "tree": b.tree, "dag": b.dag, "relations": prioritized(spark, d)}
    return storage(spark, tables, shared_path(spark, "storage"))


@Q("q_vertical_of")
def q_vertical_of(spark, d):
    return vertical_of(built(spark, d).tree, ROOT)


@Q("q_stats_descendants")
def q_stats_descendants(spark, d):
    """The instance with most ancestors and the concept with most descendants, over the acyclic graph."""
    line = cut(graphs.ancestors(built(spark, d).dag))
    up = line.where(F.startswith("node", F.lit("a:"))).groupBy("node").agg(n().alias("value")).agg(F.max("value").alias("value"), F.max_by("node", F.struct("value", "node")).alias("node")).select(F.lit("instance_with_most_ancestors").alias("measure"), "node", "value")
    down = line.where("ancestor <> 'c:root'").groupBy(F.col("ancestor").alias("node")).agg(n().alias("value")).agg(F.max("value").alias("value"), F.max_by("node", F.struct("value", "node")).alias("node")).select(F.lit("concept_with_most_descendants").alias("measure"), "node", "value")
    return up.unionByName(down)


def gold(spark, d) -> DataFrame:
    """What is right by construction: child, right (ancestor that the tree should have)."""
    c = Catalog(spark, d)
    nation = c.t("nation").join(F.broadcast(c.t("region")), F.col("n_regionkey") == F.col("r_regionkey")).select(F.concat(F.lit("c:nation:"), "n_name").alias("child"), F.concat(F.lit("c:region:"), "r_name").alias("right"))
    brand = c.parts().select(F.concat(F.lit("c:brand:"), "brand").alias("child"), F.lit("v:maker").alias("right")).distinct()
    kind = c.parts().select(F.concat(F.lit("c:type:"), "type").alias("child"), F.lit("v:kind").alias("right")).distinct()
    return nation.unionByName(brand).unionByName(kind)


def right_edges(spark, d) -> DataFrame:
    """Every edge that a right path may use: src, dst. Trade between nations and the ties of types and brands are none."""
    e = Catalog(spark, d).edges().distinct()
    nations = F.startswith("src", F.lit("c:nation:")) & F.startswith("dst", F.lit("c:nation:"))
    maker = F.startswith("src", F.lit("c:brand:")) & F.startswith("dst", F.lit("c:type:")) | F.startswith("src", F.lit("c:type:")) & F.startswith("dst", F.lit("c:brand:"))
    return e.where(~nations & ~maker)


def review(spark, d) -> DataFrame:
    """What the analysts wrote without a look at the sample: places for four of five nations, brands and types (by a hash of the name)."""
    g = gold(spark, d).where(F.pmod(F.crc32(F.col("child").cast("binary")), F.lit(5)) > 0)
    return g.select(F.pmod(F.crc32(F.col("child").cast("binary")), F.lit(2**30)).cast("int").alias("seq"), F.lit("place concept").alias("verb"), F.col("right").alias("a"), F.col("child").alias("b"), F.lit("").alias("c"), F.lit(0).cast("long").alias("n"))


@Q("q_accuracy_before_after")
def q_accuracy_before_after(spark, d):
    """Accuracy of the automatic tree and of the one rebuilt with the analysts' commands: root-to-leaf paths, right if every edge is."""
    b, right = built(spark, d), cut(right_edges(spark, d))
    after = rebuild(b.edges, b.web, b.lists, ROOT, cut(review(spark, d)))

    def one(tree: DataFrame, phase: str) -> DataFrame:
        leaves = graphs.primary_lineage(tree, ROOT).where(F.startswith("node", F.lit("a:")))
        return curate.accuracy(curate.judge(curate.sample_paths(leaves, 400), right)).withColumn("phase", F.lit(phase))

    return one(b.tree, "automatic").unionByName(one(after.tree, "curated"))


@Q("q_audit_judged")
def q_audit_judged(spark, d):
    """The sampled paths of the automatic tree with their wrong edges."""
    leaves = graphs.primary_lineage(built(spark, d).tree, ROOT).where(F.startswith("node", F.lit("a:")))
    return curate.judge(curate.sample_paths(leaves, 400), right_edges(spark, d))


@Q("q_accuracy_by_method")
def q_accuracy_by_method(spark, d):
    """Gold accuracy of the vector tree, the scalar tree, greedy parents and a breadth-first tree."""
    b, g = built(spark, d), cut(gold(spark, d))
    trees = {"vector": b.tree, "scalar": arborescence.solve(b.weighted, ROOT, scalar=2), "greedy": arborescence.best_parent(b.weighted), "bfs": arborescence.bfs_tree(b.edges, ROOT)}
    out = None
    for name, t in trees.items():
        x = curate.accuracy(g.join(t, "child").select((F.col("parent") == F.col("right")).alias("ok"))).withColumn("method", F.lit(name))
        out = x if out is None else out.unionByName(x)
    return out


@Q("q_audit_paths", "SELECT 'a:part:' || p_partkey AS node FROM part ORDER BY md5('a:part:' || p_partkey || ':7'), 'a:part:' || p_partkey LIMIT 20")
def q_audit_paths(spark, d):
    leaves = Catalog(spark, d).t("part").select(F.concat(F.lit("a:part:"), F.col("p_partkey").cast("string")).alias("node"))
    return curate.sample_paths(leaves, 20)


# The naming vertical's tree by nouns, whose answers SQL can say.
_TREE = f"{PARTS}, tree AS (SELECT 'a:part:' || key AS child, 'c:name:' || name AS parent FROM parts UNION SELECT 'c:name:' || name, 'c:noun:' || noun FROM parts UNION SELECT 'c:noun:' || noun, 'v:naming' FROM parts UNION SELECT 'v:naming', 'c:root')"
_ATREE = f"WITH RECURSIVE {_TREE}, up(node, ancestor) AS (SELECT child, parent FROM tree UNION ALL SELECT up.node, t.parent FROM up JOIN tree t ON t.child = up.ancestor)"


def noun_tree(spark, d) -> DataFrame:
    p = Catalog(spark, d).parts()
    node = lambda k, c: F.concat(F.lit(f"{k}:"), F.col(c).cast("string"))
    pairs = F.array(F.struct(node("a:part", "key").alias("child"), node("c:name", "name").alias("parent")), F.struct(node("c:name", "name").alias("child"), node("c:noun", "noun").alias("parent")), F.struct(node("c:noun", "noun").alias("child"), F.lit("v:naming").alias("parent")), F.struct(F.lit("v:naming").alias("child"), F.lit(ROOT).alias("parent")))
    return p.select(F.explode(pairs).alias("x")).select("x.child", "x.parent").distinct()


def api(t: DataFrame) -> Api:
    t = cut(t)
    return Api(t, graphs.ancestors(t.select(F.col("parent").alias("src"), F.col("child").alias("dst"))))


# every function over the solved tree, and over the acyclic graph, in which a node may have several parents
_SERVED = {"parents": Api.parents, "children": Api.children, "num_children": Api.num_children, "ancestors": Api.ancestors, "descendants": Api.descendants, "leaves": Api.leaves, "siblings": Api.siblings}
for _name, _f in _SERVED.items():
    Q(f"q_api_{_name}")(lambda spark, d, f=_f: f(api(built(spark, d).tree)))
    if _name != "siblings":
        Q(f"q_api_{_name}_dag")(lambda spark, d, f=_f: f(api(built(spark, d).dag.select(F.col("dst").alias("child"), F.col("src").alias("parent")))))
Q("q_api_lineage")(lambda spark, d: graphs.primary_lineage(built(spark, d).tree, ROOT))
Q("q_serving_json")(lambda spark, d: api(built(spark, d).tree).precomputed())


Q("q_api_lineage_naming", f"WITH RECURSIVE {_TREE}, p(node, top, path, k) AS (SELECT child, parent, child || ' > ' || parent, 1 FROM tree UNION ALL SELECT node, t.parent, path || ' > ' || t.parent, k + 1 FROM p JOIN tree t ON t.child = p.top) SELECT node, path, k::BIGINT AS depth FROM p WHERE top = 'c:root'")(lambda spark, d: graphs.primary_lineage(noun_tree(spark, d), ROOT))
Q("q_api_parents_naming", f"WITH {_TREE} SELECT child AS node, parent AS value FROM tree")(lambda spark, d: api(noun_tree(spark, d)).parents())
Q("q_api_children_naming", f"WITH {_TREE} SELECT parent AS node, child AS value FROM tree")(lambda spark, d: api(noun_tree(spark, d)).children())
Q("q_api_num_children_naming", f"WITH {_TREE} SELECT parent AS node, count(*) AS n FROM tree GROUP BY 1")(lambda spark, d: api(noun_tree(spark, d)).num_children())
Q("q_api_ancestors_naming", f"{_ATREE} SELECT node, ancestor AS value FROM up")(lambda spark, d: api(noun_tree(spark, d)).ancestors())
Q("q_api_descendants_naming", f"{_ATREE} SELECT ancestor AS node, node AS value FROM up")(lambda spark, d: api(noun_tree(spark, d)).descendants())
Q("q_api_leaves_naming", f"{_ATREE} SELECT ancestor AS node, count(*) AS n FROM up WHERE node NOT IN (SELECT parent FROM tree) GROUP BY 1")(lambda spark, d: api(noun_tree(spark, d)).leaves())
Q("q_api_siblings_naming", f"WITH {_TREE} SELECT child AS node, count(*) OVER (PARTITION BY parent) - 1 AS n FROM tree")(lambda spark, d: api(noun_tree(spark, d)).siblings())
Q("q_serving_json_naming", f"""{_ATREE} SELECT 'parents' AS fn, child AS node, '{{"parent":"' || parent || '"}}' AS json FROM tree UNION ALL SELECT 'num_children', parent, '{{"n":' || count(*) || '}}' FROM tree GROUP BY parent
UNION ALL SELECT 'ancestors', node, '{{"ancestors":[' || string_agg('"' || ancestor || '"', ',' ORDER BY ancestor) || ']}}' FROM up GROUP BY node""")(lambda spark, d: api(noun_tree(spark, d)).precomputed())
Q("q_fork", f"WITH {CONCEPTS} SELECT src, dst FROM concept_edges WHERE dst <> 'v:commerce' UNION SELECT 'c:root', 'v:mine'")(
    lambda spark, d: fork(Catalog(spark, d).concept_edges(), spark.createDataFrame([(ROOT, "v:mine")], "src string, dst string"), spark.createDataFrame([(ROOT, "v:commerce")], "src string, dst string"))
)


def delta(spark, d) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Parts whose key ends in 00 arrive late, under their names: the knowledge base without them, its nodes, and the update."""
    e = Catalog(spark, d).edges().distinct()
    late = F.startswith("dst", F.lit("a:part:")) & F.endswith("dst", F.lit("00"))
    old = e.where(~late)
    new = e.where(late & F.startswith("src", F.lit("c:name:"))).select(F.col("dst").alias("node"), F.col("src").alias("parent"), F.lit("instance").alias("kind"))
    more = spark.createDataFrame([("a:part:x", "c:name:large ring", "instance"), ("a:part:x", "c:name:small ring", "instance"), ("ring, large", "c:name:large ring", "synonym"), ("c:new", "v:naming", "concept")], "node string, parent string, kind string")
    return old, old.select(F.explode(F.array("src", "dst")).alias("node")).distinct(), new.unionByName(more)


Q("q_incremental_safe", f"WITH {GRAPH} SELECT DISTINCT src, dst FROM edges WHERE NOT (dst LIKE 'a:part:%00' AND src NOT LIKE 'c:name:%')")(lambda spark, d: apply_safe(*_update(spark, d))[0].distinct())
Q("q_incremental_queue", "SELECT * FROM (VALUES ('a:part:x', 'c:name:large ring', 'instance'), ('a:part:x', 'c:name:small ring', 'instance'), ('c:new', 'v:naming', 'concept')) t(node, parent, kind)")(lambda spark, d: apply_safe(*_update(spark, d))[1])
Q("q_incremental_classes", "SELECT kind, safe, n FROM (SELECT 'instance' AS kind, true AS safe, count(*) AS n FROM part WHERE CAST(p_partkey AS VARCHAR) LIKE '%00' UNION ALL SELECT 'instance', false, 2 UNION ALL SELECT 'synonym', true, 1 UNION ALL SELECT 'concept', false, 1) WHERE n > 0")(lambda spark, d: classify_updates(_update(spark, d)[1], _update(spark, d)[2]).groupBy("kind", "safe").agg(n().alias("n")))


def _update(spark, d) -> tuple[DataFrame, DataFrame, DataFrame]:
    old, nodes, new = delta(spark, d)
    return old, new, nodes


Q("q_stats_composition", f"""WITH {GRAPH}, nodes AS (SELECT src AS node FROM edges UNION SELECT dst FROM edges) SELECT 'concepts' AS measure, count(*) AS value FROM nodes WHERE node LIKE 'c:%' UNION ALL SELECT 'instances', count(*) FROM nodes WHERE node LIKE 'a:%'
UNION ALL SELECT 'verticals', count(*) FROM nodes WHERE node LIKE 'v:%' UNION ALL SELECT 'edges', count(*) FROM edges""")(lambda spark, d: _composition(Catalog(spark, d).edges()))


def _composition(e: DataFrame) -> DataFrame:
    nodes = e.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    kind = F.when(F.startswith("node", F.lit("c:")), "concepts").when(F.startswith("node", F.lit("a:")), "instances").otherwise("verticals")
    return nodes.groupBy(kind.alias("measure")).agg(n().alias("value")).unionByName(e.agg(n().alias("value")).select(F.lit("edges").alias("measure"), "value"))


Q("q_stats_relations", f"WITH {PRIORITY} SELECT priority, count(*) AS n FROM prio GROUP BY 1")(lambda spark, d: prioritized(spark, d).groupBy("priority").agg(n().alias("n")))
Q("q_stats_extremes", f"""WITH {SENSES}, {GRAPH.replace('parts AS', 'parts AS', 1)}, ch AS (SELECT src, count(*) AS c FROM edges GROUP BY 1), hm AS (SELECT surface, count(*) AS c FROM senses GROUP BY 1)
SELECT 'max_children_raw' AS measure, max(c)::BIGINT AS value FROM ch UNION ALL SELECT 'max_homonyms', max(c)::BIGINT FROM hm""")(lambda spark, d: _extremes(spark, d))


def _extremes(spark, d) -> DataFrame:
    children = Catalog(spark, d).edges().groupBy("src").agg(n().alias("c")).agg(F.max("c").alias("value")).select(F.lit("max_children_raw").alias("measure"), "value")
    return children.unionByName(senses(spark, d).groupBy("surface").agg(n().alias("c")).agg(F.max("c").alias("value")).select(F.lit("max_homonyms").alias("measure"), "value"))


@Q("q_stats_dag_extremes")
def q_stats_dag_extremes(spark, d):
    """The widest concept before and after cycles are broken, and the concept with most leaf descendants."""
    b = built(spark, d)
    widest = lambda e, name: e.groupBy("src").agg(n().alias("c")).agg(F.max("c").alias("value")).select(F.lit(name).alias("measure"), "value")
    e = b.tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))
    below = graphs.ancestors(e).where(F.startswith("node", F.lit("a:"))).groupBy("ancestor").agg(n().alias("c")).agg(F.max("c").alias("value")).select(F.lit("max_leaf_descendants").alias("measure"), "value")
    return widest(b.edges.distinct(), "max_children_raw").unionByName(widest(b.dag, "max_children_dag")).unionByName(below)
