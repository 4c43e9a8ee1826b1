"""Walks, commands at their stages, full rebuilds, audits, pages, formats and SQL functions on small inputs."""

import random

import pytest
from pyspark.sql import functions as F

from kbforge.functions.sql import register, register_tree
from kbforge.operators import curate, graphs, mentions, metadata, pages
from kbforge.plans.rebuild import rebuild, storage, vertical_of
from kbforge.workloads.curation import commands, q_cmd_violations
from kbforge.workloads.graph import built

SF = "/root/testdata/sf0.001"


def edges(spark, *pairs):
    return spark.createDataFrame(list(pairs), "src string, dst string")


def reached(pairs, start):
    seen, todo = {start: 0}, [start]
    while todo:
        x = todo.pop(0)
        for a, b in pairs:
            if a == x and b not in seen:
                seen[b] = seen[x] + 1
                todo.append(b)
    return seen


def test_walks_by_brute_force(spark):
    r = random.Random(3)
    pairs = sorted({(f"n{r.randint(0, 14)}", f"n{r.randint(0, 14)}") for _ in range(30)})
    starts = [(i, f"n{i}") for i in range(5)]
    for up in (False, True):
        got = {(x["tag"], x["node"]): x["dist"] for x in graphs.walk(edges(spark, *pairs), spark.createDataFrame(starts, "tag int, node string"), up).collect()}
        turned = [(b, a) for a, b in pairs] if up else pairs
        assert got == {(i, n): d for i, s in starts for n, d in reached(turned, s).items()}


def test_recommendations_of_all_kinds_at_once(spark):
    g = edges(spark, ("r", "a"), ("r", "b"), ("a", "c"), ("b", "c"), ("c", "d"), ("b", "e"), ("a", "d"))
    wishes = spark.createDataFrame([(1, "a", "d"), (2, "r", "d"), (3, "e", "d"), (4, "zz", "d")], "tag int, ancestor string, node string")
    got = {}
    for x in curate.recommended(g, wishes).collect():
        got.setdefault(x["tag"], set()).add((x["src"], x["dst"]))
    assert got[1] == {("a", "d")}
    assert got[2] == {("r", "a"), ("a", "d")}
    assert got[3] == {("b", "c"), ("c", "d")}  # over the lowest common ancestor b
    assert 4 not in got
    for tag, a, b in ((1, "a", "d"), (2, "r", "d"), (3, "e", "d")):
        assert {(x["src"], x["dst"]) for x in curate.recommend(g, a, b).collect()} == got[tag]


def test_places_and_preferences(spark):
    c = curate.rows(spark, curate.parse('place concept "x" under "p" instead of "q"\nplace concept "x" under "s"\nplace instance "y" under "p"\nfavor subtree "p" by 3'))
    added, dropped = curate.reassign(c)
    assert {(x["src"], x["dst"]) for x in added.collect()} == {("s", "x"), ("p", "y")} and dropped.count() == 0
    g = edges(spark, ("p", "m"), ("m", "y"), ("q", "x"))
    assert {(x["src"], x["dst"]) for x in curate.apply_structure(g, c).collect()} == {("p", "m"), ("m", "y"), ("q", "x"), ("s", "x"), ("p", "y")}
    _, pref = curate.signals(g, c)
    assert {(x["src"], x["dst"], x["score"]) for x in pref.collect()} == {("p", "m", 3), ("m", "y", 3)}


def test_rebuild_replays_commands(spark):
    g = edges(spark, ("c:root", "v:a"), ("c:root", "v:b"), ("v:a", "c:x:one"), ("v:b", "c:x:one"), ("c:x:one", "a:y:1"), ("v:b", "c:x:two"))
    none = spark.createDataFrame([], "src string, dst string, score long")
    first = rebuild(g, none, none, "c:root")
    parent = lambda kb: {x["child"]: x["parent"] for x in kb.tree.collect()}
    assert parent(first)["c:x:one"] == "v:a" and set(first.timing.seconds) == {"raw graph", "weights", "tree and acyclic graph"}
    c = curate.rows(spark, curate.parse('suggest ancestor "v:b" for "c:x:one"\nsuggest ancestor "v:b" for "c:x:two"\nsuggest ancestor "gone" for "c:x:two"\nforbid ancestor "v:b" for "a:y:1"'))
    again = rebuild(g, none, none, "c:root", c, first.tree)
    assert parent(again)["c:x:one"] == "v:b" and parent(again)["a:y:1"] == "c:x:one"
    assert {(x["seq"], x["kind"]) for x in again.violated.collect()} == {(2, "redundant"), (3, "dangling"), (4, "unsatisfied")}
    # a refreshed graph: the same commands work again
    more = rebuild(g.unionByName(edges(spark, ("v:a", "c:x:three"))), none, none, "c:root", c)
    assert parent(more)["c:x:one"] == "v:b" and parent(more)["c:x:three"] == "v:a"
    assert {(x["node"], x["vertical"]) for x in vertical_of(again.tree, "c:root").collect()} >= {("a:y:1", "v:b"), ("c:x:two", "v:b"), ("v:a", "v:a")}


def test_violations_look_at_instances_too(spark, tmp_path):
    """An instance that stands under its wished ancestor without commands makes its command redundant."""
    for t in ("nation", "region", "customer", "supplier", "orders", "lineitem"):
        (tmp_path / f"{t}.parquet").symlink_to(f"{SF}/{t}.parquet")
    # part 1 is the only large one and shares its noun, so its lineage is c:name:large 1 > c:adj:large
    name = F.when(F.col("p_partkey") == 1, "large 1").when(F.col("p_partkey") == 2, "small 1").otherwise(F.regexp_replace("p_name", "^large ", "huge "))
    spark.read.parquet(f"{SF}/part.parquet").withColumn("p_name", name).write.parquet(str(tmp_path / "part.parquet"))
    d = str(tmp_path)
    parent = {x["child"]: x["parent"] for x in built(spark, d).tree.collect()}
    assert parent["a:part:1"] == "c:name:large 1" and parent["c:name:large 1"] == "c:adj:large"

    def above(node):
        while node in parent:
            node = parent[node]
            yield node

    wishes = commands(spark, d, built(spark, d).edges).where(F.col("verb").isin("suggest ancestor", "require ancestor", "place concept", "place instance")).collect()
    want = {(x["seq"], x["verb"]) for x in wishes if x["a"] in above(x["b"])}
    got = {(x["seq"], x["verb"]) for x in q_cmd_violations(spark, d).where("kind = 'redundant'").collect()}
    assert got == want and (17, "place instance") in got


def test_vertical_of_deep_chains(spark):
    chain = [(f"n{i}", f"n{i + 1}") for i in range(20)] + [("r", "n0"), ("r", "m")]
    tree = spark.createDataFrame([(b, a) for a, b in chain], "child string, parent string")
    got = {x["node"]: x["vertical"] for x in vertical_of(tree, "r").collect()}
    assert got == {**{f"n{i}": "n0" for i in range(21)}, "m": "m"}


def test_constraints_of_each_kind(spark):
    tree = spark.createDataFrame([("a", "r"), ("b", "r"), ("c", "a"), ("d", "c"), ("d", "b")], "child string, parent string")
    rules = curate.rows(spark, curate.parse('limit children of "r" to 1\nlimit depth of "a" to 1\nrequire disjoint a, b\nrequire ancestor "b" for "c"\nforbid ancestor "a" for "c"'))
    got = {(x["seq"], x["verb"], x["detail"]) for x in curate.constraints(rules, tree).collect()}
    assert got == {(1, "limit children", "r"), (2, "limit depth", "d"), (3, "require disjoint", "d"), (4, "require ancestor", "c"), (5, "forbid ancestor", "c"), (0, "one parent", "d")}


def test_paths_are_judged_edge_by_edge(spark):
    paths = spark.createDataFrame([("x", "x > a > r"), ("y", "y > b > r")], "node string, path string")
    right = edges(spark, ("a", "x"), ("r", "a"), ("b", "y"))
    assert {(x["node"], x["edges"], x["wrong"], x["ok"]) for x in curate.judge(paths, right).collect()} == {("x", 2, 0, True), ("y", 2, 1, False)}


def test_overlapping_mentions(spark):
    t = spark.createDataFrame([(1, "new york city hall park")], "text_id long, text string")
    d = spark.createDataFrame([(x,) for x in ("new york city", "city hall", "hall park", "york")], "surface string")
    assert {tuple(x)[1:] for x in mentions.detect(t, d).collect()} == {("new york city", 1, 3), ("hall park", 4, 2)}


def test_awkward_pages(spark):
    html = '<title>T</title><script>var t="</p><p>no";</script><!-- <p>no</p> --><nav><ul><li><a href="/x">Anchor</a></li><li>Plain</li></ul></nav><article><h1>H</h1><p><b>one<br><p class="c">two</p><p></p>tail</article>'
    got = pages.parse(spark.createDataFrame([(1, html), (2, None)], "page_id long, html string")).orderBy("page_id").collect()
    assert got[0]["links"] == ["Anchor", "Plain"] and got[0]["paragraphs"] == ["one", "two"] and got[0]["heading"] == "H"
    home = metadata.homepages(spark.createDataFrame([("https://m.a.example/x.html?q", html)], "url string, html string")).collect()
    assert [tuple(x) for x in home] == [("T", ["a.example", "a.example/x"])]


def test_sql_functions(spark):
    assert "kb_name_sim" in register(spark)
    row = spark.sql("SELECT kb_name_sim('Rivers', 'Rivers of France') a, kb_name_sim('trees', 'old tree') b, kb_name_key(' Category:x  Y') k, kb_merge_terms(map('a', 1L), map('a', 2L, 'b', 3L)) m, kb_wilson(8, 10) w").first()
    assert (row["a"], row["b"], row["m"]) == (900_000, 800_000, {"a": 3, "b": 3}) and 0.49 < row["w"]["low"] < 0.5 and row["w"]["high"] < 1
    tree = spark.createDataFrame([("a", "r"), ("b", "a")], "child string, parent string")
    register_tree(spark, tree, graphs.ancestors(tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))))
    assert spark.sql("SELECT * FROM kb_lineage('b')").first()[0] == "a > r" and spark.sql("SELECT * FROM kb_num_children('r')").first()[0] == 1
    assert {x[0] for x in spark.sql("SELECT * FROM kb_descendants('r')").collect()} == {"a", "b"}


def test_bucketed_join_has_no_shuffle_of_its_sides(spark):
    from kbforge.registry import table
    from kbforge.workloads.formats import joined_buckets

    plan = joined_buckets(lambda t: table(spark, SF, t))._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange hashpartitioning(key" not in plan.split("SortMergeJoin")[1]


def test_storage_is_measured(spark, tmp_path):
    got = storage(spark, {"one": spark.range(10)}, str(tmp_path)).collect()
    assert got[0]["artefact"] == "one" and got[0]["bytes"] > 0


@pytest.mark.parametrize("n", [1, 7])
def test_sampled_paths_depend_on_leaf_and_seed_alone(spark, n):
    leaves = spark.createDataFrame([(f"l{i}",) for i in range(50)], "node string")
    assert curate.sample_paths(leaves, n).collect() == curate.sample_paths(leaves.repartition(5), n).collect()


def test_exceeded_rows_by_brute_force_without_pairs(spark):
    from kbforge.workloads.formats import exceeded

    rows = [(i, (None, 1, 2)[i % 3], (None, 0.0, -0.0, -5.5, float("nan"), 7.25)[i * i % 7 % 6]) for i in range(60)]
    df = spark.createDataFrame(rows, "k long, g int, v double")
    more = lambda x, y: (x != x and y == y) or x > y
    want = {k: n for k, g, v in rows if None not in (g, v) and (n := sum(g == h and w is not None and more(v, w) for _, h, w in rows))}
    assert want and {r["k"]: r["below"] for r in exceeded(df, "g", "v").collect()} == want
    # 200,000 rows of one key would make 20 billion pairs
    many = spark.range(200_000).select(F.lit(1).alias("g"), F.col("id").cast("double").alias("v"))
    assert exceeded(many, "g", "v").agg(F.sum("below")).first()[0] == 200_000 * 199_999 // 2
