"""Trees, DAGs and lineages: worked examples, and brute force on small random graphs."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from kbforge.operators import acyclic, arborescence, graphs, weights
from kbforge.operators.acyclic import removed_edges
from kbforge.operators.arborescence import maximum_branching


def random_graph(seed: int, n: int) -> dict:
    r = random.Random(seed)
    nodes = ["r", *(f"n{i}" for i in range(n))]
    edges = {(a, b): tuple(r.randint(0, 2) for _ in range(3)) for a in nodes for b in nodes[1:] if a != b and r.random() < 0.55}
    seen, grown = {"r"}, True
    while grown:
        more = {b for a, b in edges if a in seen} - seen
        seen |= more
        grown = bool(more)
    return {e: w for e, w in edges.items() if e[0] in seen}


def best_by_enumeration(edges: dict) -> tuple | None:
    nodes = sorted({b for _, b in edges})
    best = None
    for choice in itertools.product(*[[a for a, b in edges if b == v] for v in nodes]):
        up = dict(zip(nodes, choice, strict=True))
        for v in nodes:
            x, steps = v, 0
            while x != "r" and steps <= len(nodes):
                x, steps = up[x], steps + 1
            if x != "r":
                break
        else:
            total = tuple(sum(edges[up[v], v][i] for v in nodes) for i in range(3))
            best = total if best is None else max(best, total)
    return best


@pytest.mark.parametrize("seed", range(200))
def test_branching_is_optimal(seed):
    edges = random_graph(seed, 2 + seed % 4)
    got = maximum_branching(sorted((a, b, w) for (a, b), w in edges.items()), "r")
    nodes = {b for _, b in edges}
    assert set(got) == nodes
    if nodes:
        assert tuple(sum(edges[got[v], v][i] for v in nodes) for i in range(3)) == best_by_enumeration(edges)


@pytest.mark.parametrize("mode", ["reverse", "greedy", "dfs"])
def test_cycles_are_broken(mode):
    for seed in range(150):
        edges = random_graph(seed, 5)
        gone = removed_edges([(a, b, w) for (a, b), w in edges.items()], mode)
        left = set(edges) - set(gone)
        while True:
            sources = {a for a, _ in left}
            kept = {(a, b) for a, b in left if b in sources}
            if kept == left:
                break
            left = kept
        assert not left, (seed, mode)


def test_reverse_removes_by_definition():
    for seed in range(150):
        edges = random_graph(seed, 5)
        rank = {e: k for k, e in enumerate(sorted(edges, key=lambda e: (tuple(-x for x in edges[e]), e)))}
        want = set()
        for a, b in edges:
            seen, todo = {b}, [b]
            while todo:
                x = todo.pop()
                for p, q in edges:
                    if p == x and rank[p, q] < rank[a, b] and q not in seen:
                        seen.add(q)
                        todo.append(q)
            if a in seen:
                want.add((a, b))
        assert set(removed_edges([(a, b, w) for (a, b), w in edges.items()], "reverse")) == want
        assert set(removed_edges([(a, b, w) for (a, b), w in edges.items()], "greedy")) <= want


def frame(spark, edges):
    return spark.createDataFrame([(a, b, list(w)) for (a, b), w in edges.items()], "src string, dst string, w array<bigint>")


@pytest.mark.parametrize("seed", [3, 11])
def test_tree_and_dag_on_spark(spark, seed):
    edges = random_graph(seed, 7)
    e = frame(spark, edges)
    tree = arborescence.solve(e, "r")
    assert {r["child"]: r["parent"] for r in tree.collect()}.keys() == {b for _, b in edges}
    want = maximum_branching(sorted((a, b, w) for (a, b), w in edges.items()), "r")
    total = lambda t: tuple(sum(edges[p, c][i] for c, p in t.items()) for i in range(3))
    assert total({r["child"]: r["parent"] for r in tree.collect()}) == total(want)
    gone = acyclic.break_cycles(e, tree)
    assert acyclic.invariants(e, tree, gone).first().asDict() == {"tree_edges_lost": 0, "cyclic_nodes": 0, "missing_edges": 0, "extra_edges": 0}
    cert = arborescence.certificate(e, tree, "r").first()
    assert (cert["unreachable"], cert["multi_parent"], cert["on_cycle"]) == (0, 0, 0)


def test_coloured_components_equal_local(spark):
    edges = [("a", "b"), ("b", "a"), ("b", "c"), ("c", "d"), ("d", "e"), ("e", "c"), ("e", "f"), ("x", "a")]
    e = spark.createDataFrame(edges, "src string, dst string")
    local, far = ({tuple(r) for r in graphs.components(e, n).collect()} for n in (100, 0))
    assert local == far == {("a", "a", 2), ("b", "a", 2), ("c", "c", 3), ("d", "c", 3), ("e", "c", 3)}


def test_mutual_categories_lose_one_edge(spark):
    e = frame(spark, {("r", "x"): (5,), ("x", "y"): (3,), ("y", "x"): (1,)})
    tree = arborescence.solve(e, "r")
    assert [tuple(r) for r in acyclic.break_cycles(e, tree).collect()] == [("y", "x")]


def test_two_lineages_one_primary(spark):
    e = frame(spark, {("r", "century"): (1,), ("r", "method"): (1,), ("century", "p"): (1,), ("method", "p"): (2,)})
    tree = arborescence.solve(e, "r")
    dag = acyclic.dag(e, tree, acyclic.break_cycles(e, tree))
    leaf = spark.createDataFrame([("p",)], "node string")
    got = {(r["path"], r["is_primary"]) for r in graphs.all_lineages(dag, tree, "r", leaf).collect()}
    assert got == {("p > century > r", False), ("p > method > r", True)}
    assert ("p", "p > method > r", 2) in {tuple(r) for r in graphs.primary_lineage(tree, "r").collect()}


def test_lineages_of_any_length(spark):
    edges = [("r", "n0"), *((f"n{i}", f"n{i + 1}") for i in range(11)), ("n0", "n2"), ("n3", "n7"), ("r", "q")]
    dag = spark.createDataFrame(edges, "src string, dst string")
    tree = spark.createDataFrame([(b, a) for a, b in edges if (a, b) not in {("n0", "n2"), ("n3", "n7")}], "child string, parent string")
    leaves = spark.createDataFrame([("n11",), ("q",)], "node string")
    got = [tuple(r) for r in graphs.all_lineages(dag, tree, "r", leaves).collect()]
    assert sorted((n, p.count(">"), x) for n, p, x in got) == [("n11", 8, False), ("n11", 9, False), ("n11", 11, False), ("n11", 12, True), ("q", 1, True)]
    assert {tuple(r) for r in graphs.lineage_counts(dag, tree, "r", leaves).collect()} == {("n11", True, 1), ("n11", False, 3), ("q", True, 1)}
    with pytest.raises(ValueError):
        graphs.all_lineages(dag, tree, "r", leaves, 8)


def test_scalar_weights_can_differ(spark):
    e = frame(spark, {("r", "a"): (1, 9), ("r", "b"): (1, 0), ("a", "b"): (1, 5)})
    parent = lambda t: {r["child"]: r["parent"] for r in t.collect()}
    assert parent(arborescence.solve(e, "r"))["b"] == "a"
    assert parent(arborescence.solve(e, "r", scalar=0)) == {"a": "r", "b": "a"} or parent(arborescence.solve(e, "r", scalar=0)) == {"a": "r", "b": "r"}


@pytest.mark.parametrize(("parent", "child", "want"), [("actors", "actors by nationality", 1_000_000), ("towns", "towns in france", 900_000), ("ring", "small rings", 800_000), ("small ring", "small ring set", 600_000), ("a b", "b c", 166_666), ("x", "y", 0)])
def test_name_rules(spark, parent, child, want):
    got = spark.createDataFrame([(f"c:k:{parent}", f"c:k:{child}")], "src string, dst string")
    assert weights.name_signal(got).first()["score"] == want


def test_article_of_its_category_is_artcat(spark):
    got = weights.tag(spark.createDataFrame([("c:nation:Peru", "a:nation:peru"), ("c:nation:Peru", "a:x:1"), ("c:a:1", "c:b:2")], "src string, dst string"))
    assert {r["tag"]: r["tag_weight"] for r in got.collect()} == {"artcat": 3, "article": 1, "subcategory": 2}


def test_empty_graph(spark):
    e = spark.createDataFrame([], "src string, dst string, w array<bigint>")
    assert arborescence.solve(e, "r").count() == 0
    assert acyclic.break_cycles(e, None).count() == 0
    assert graphs.ancestors(e).where(F.lit(True)).count() == 0


def test_baskets_count_what_mentions_count(spark):
    pairs = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "a"), ("c", "z")], "src string, dst string")
    held = {1: ["a", "b"], 2: ["b", "c", "x"], -1: ["a"], 7: ["x"]}
    lines = [(1, [1, -1]), (1, [2, 1]), (2, [2, -1]), (3, [7]), (4, [2]), (4, [2]), (5, [1])]
    got = weights.cooccurrence_of_baskets(pairs, spark.createDataFrame(lines, "doc long, baskets array<long>"), spark.createDataFrame(list(held.items()), "basket long, nodes array<string>"))
    mentions = spark.createDataFrame(sorted({(d, n) for d, bs in lines for b in bs for n in held[b]}), "doc long, node string")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, weights.cooccurrence(pairs, mentions).collect()))
