"""Relations, metadata, matching, mentions and curation: worked examples."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from kbforge.operators import curate, integrate, mentions, metadata, relations
from kbforge.operators.serve import fork, get, publish
from kbforge.plans.rebuild import apply_safe, report


def test_reciprocity_and_priority(spark):
    rel = spark.createDataFrame([("a", "b", "spouse", "text"), ("b", "a", "married", "text"), ("a", "city", "lives", "text"), ("a", "dog", "pet", "infobox"), ("a", "a", "self", "text")], "src string, dst string, label string, origin string")
    got = {(r["src"], r["dst"]): (r["reciprocated"], r["priority"]) for r in relations.prioritize(relations.reciprocity(rel)).collect()}
    assert got == {("a", "b"): (True, 4), ("b", "a"): (True, 4), ("a", "city"): (False, 5), ("a", "dog"): (False, 1), ("a", "a"): (False, 5)}


def test_section_title_loses_its_article(spark):
    m = spark.createDataFrame([("s", "t", "The Peloponnesian War")], "src string, dst string, title string")
    assert relations.from_text(m).first()["label"] == "Peloponnesian War"


def test_homonyms_and_default(spark):
    s = spark.createDataFrame([("Socrates", "philosopher", 9), ("Socrates", "footballer", 3), ("Plato", "p", 1)], "surface string, target string, views long")
    assert {tuple(r) for r in metadata.homonyms(s).collect()} == {("Socrates", "philosopher", True), ("Socrates", "footballer", False)}


@pytest.mark.parametrize("url", ["http://www.a.com/x.html", "https://m.a.com/x/", "http://blog.a.com/x?y=1", "http://A.com/x#top"])
def test_urls_of_one_page(spark, url):
    assert spark.range(1).select(metadata.canonical_url(F.lit(url)).alias("u")).first()["u"] == "a.com/x"


def test_merge_of_metadata(spark):
    s = "node string, urls array<string>, handle string, terms map<string,bigint>"
    a, b = spark.createDataFrame([("n", ["u"], None, {"x": 1})], s), spark.createDataFrame([("n", ["v", "u"], "h", {"x": 2, "y": 1}), ("m", [], None, {})], s)
    got = {r["node"]: (r["urls"], r["handle"], r["terms"]) for r in metadata.merge(a, b).collect()}
    assert got == {"n": (["u", "v"], "h", {"x": 3, "y": 1}), "m": ([], None, {})}


def test_cascade_cases(spark):
    kb = spark.createDataFrame([(1, "salt", "movie", ["jolie"]), (2, "salt", "condiment", ["nacl"]), (3, "beetle", "car", ["vw"])], "kb_id long, name string, category string, kb_keywords array<string>")
    src = spark.createDataFrame([(1, "salt", "movie", ["jolie"]), (2, "salt", "cinema", ["jolie"]), (3, "salt", "automobile", ["vw"]), (4, "golf", "automobile", ["golf"]), (5, "x", "nothing", ["y"])], "sid long, name string, category string, keywords array<string>")
    con = spark.createDataFrame([("automobile", "car")], "src_cat string, kb_cat string")
    got = {r["sid"]: (r["stage"], r["kb_id"]) for r in integrate.cascade(src, kb, con).collect()}
    assert got == {1: ("exact", 1), 2: ("same_name", 1), 3: ("concordance", 3), 4: ("created", None), 5: ("alert", None)}


def test_longest_mention_wins(spark):
    d = spark.createDataFrame([("las vegas",), ("vacation",), ("vegas",)], "surface string")
    t = spark.createDataFrame([(1, "Las Vegas vacation!"), (2, None), (3, "")], "text_id long, text string")
    assert {tuple(r) for r in mentions.detect(t, d).collect()} == {(1, "las vegas", 1, 2), (1, "vacation", 3, 1)}
    assert mentions.detect(t, d, longest=False).count() == 3


def test_context_decides(spark):
    m = spark.createDataFrame([(1, "mel"), (2, "giant")], "text_id long, surface string")
    s = spark.createDataFrame([("mel", "actor", False), ("mel", "cook", False), ("giant", "team", False), ("giant", "store", False)], "surface string, node string, is_default boolean")
    social = spark.createDataFrame([(1, "actor", 2)], "text_id long, node string, hits long")
    got = {r["text_id"]: (r["node"], r["verdict"]) for r in mentions.disambiguate(m, s, social=social).collect()}
    assert got[1] == ("actor", "decided") and got[2][1] == "undecided"


@pytest.mark.parametrize("seed", range(3))
def test_classes_of_nodes_decide_as_nodes(spark, seed):
    r = random.Random(seed)
    kinds = [([x for x in "abcd" if r.random() < 0.6], [x for x in "efgh" if r.random() < 0.4]) for _ in range(6)]
    nodes = {f"n{i:03}": kinds[r.randrange(6)] for i in range(60 if seed else 12)}
    first = {x: min((n for n, (a, _) in nodes.items() if x in a), default=None) for x in "abcd"}
    senses = spark.createDataFrame([(x, n, first[x] == n) for n, (a, _) in nodes.items() for x in a], "surface string, node string, is_default boolean")
    near, far = (spark.createDataFrame([(n, x) for n, k in nodes.items() for x in k[i]], "node string, term string") for i in (0, 1))
    words = spark.createDataFrame([(t, x) for t in range(20) for x in "abcdefghz" if r.random() < 0.5], "text_id long, term string")
    m = words.select("text_id", F.col("term").alias("surface"))
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(mentions.disambiguate(m, senses, mentions.overlap(words, near), mentions.overlap(words, far)))
    assert want and rows(mentions.disambiguate_texts(m, senses, words, near, far)) == want
    assert rows(mentions.disambiguate_texts(m, senses, words, social=far)) == rows(mentions.disambiguate(m, senses, social=mentions.overlap(words, far)))
    # copies are one class, but for the nodes that are a surface's default
    known = mentions.classes(senses, near, far)
    assert known.count() <= len(kinds) + 4 and known.agg(F.sum("copies")).first()[0] == len({n for n, (a, _) in nodes.items() if a})


def test_emerging_and_lift(spark):
    now = dt.datetime(2024, 1, 2)
    rows = [("hot", now - dt.timedelta(minutes=5))] * 5 + [("old", now - dt.timedelta(hours=5))] * 5
    got = mentions.emerging(spark.createDataFrame(rows, "node string, ts timestamp_ntz"), F.lit(now).cast("timestamp_ntz")).collect()
    assert got[0]["node"] == "hot" and got[0]["recent"] == 5
    c = spark.createDataFrame([("town", "outdoor", 8), ("town", "city", 2), ("metro", "outdoor", 2), ("metro", "city", 8)], "region string, node string, n long")
    assert {(r["region"], r["node"]): r["lift"] for r in mentions.lift(c, "region").collect()}["town", "outdoor"] == 1_600_000


def test_lift_of_large_counts_is_exact(spark):
    rows = [("east", "a", 40_000_000_007), ("east", "b", 3), ("west", "a", 5), ("west", "b", 30_000_000_001), ("none", "c", 0)]
    got = {(r["region"], r["node"]): r["lift"] for r in mentions.lift(spark.createDataFrame(rows, "region string, node string, n long"), "region").collect()}
    of = lambda k, x: sum(r[2] for r in rows if r[k] == x)
    total = sum(r[2] for r in rows)
    assert got == {(a, b): 10**6 * n * total // (of(0, a) * of(1, b)) if n else 0 for a, b, n in rows}


def test_commands(spark):
    got = curate.parse('add edge "a" > "b"  # why\n\nweigh a > b set pref=3\nplace concept "c" under "a" instead of "b"\nsuggest ancestor a for /^n:/\nlimit depth of a to 4\nrequire disjoint a, b')
    assert [c.verb for c in got] == ["add edge", "weigh", "place concept", "suggest ancestor", "limit depth", "require disjoint"]
    assert [c.b for c in curate.expand(got, ["n:2", "x", "n:1"]) if c.verb == "suggest ancestor"] == ["n:1", "n:2"]
    with pytest.raises(ValueError, match="line 1"):
        curate.parse("do something")


def test_recommendation_cases(spark):
    e = spark.createDataFrame([("r", "x"), ("x", "y"), ("y", "n"), ("r", "n"), ("r", "h")], "src string, dst string")
    of = lambda a, n: {(r["src"], r["dst"]) for r in curate.recommend(e, a, n).collect()}
    assert of("y", "n") == {("y", "n")}
    assert of("x", "n") == {("x", "y"), ("y", "n")}
    assert of("h", "n") == {("r", "x"), ("x", "y"), ("y", "n"), ("r", "n")}


def test_accuracy_interval(spark):
    r = curate.accuracy(spark.createDataFrame([(True,)] * 7 + [(False,)] * 3, "ok boolean")).first()
    assert (r["sampled"], r["correct"], r["accuracy_ppm"]) == (10, 7, 700_000) and r["low_ppm"] < 700_000 < r["high_ppm"]


def test_safe_updates(spark):
    e = spark.createDataFrame([("c", "i1")], "src string, dst string")
    nodes = spark.createDataFrame([("c",), ("d",), ("i1",)], "node string")
    delta = spark.createDataFrame([("i2", "c", "instance"), ("i3", "c", "instance"), ("i3", "d", "instance"), ("alias", "i1", "synonym"), ("sub", "c", "concept"), ("i4", "nowhere", "instance")], "node string, parent string, kind string")
    now, queue = apply_safe(e, delta, nodes)
    assert {tuple(r) for r in now.collect()} == {("c", "i1"), ("c", "i2")}
    assert {(r["node"], r["parent"]) for r in queue.collect()} == {("i3", "c"), ("i3", "d"), ("sub", "c"), ("i4", "nowhere")}


def test_serving_and_report(spark, tmp_path):
    store = spark.createDataFrame([("parents", "a", "{}"), ("n", "a", "1")], "fn string, node string, json string")
    publish(store, str(tmp_path / "kv"))
    assert get(spark.read.parquet(str(tmp_path / "kv")), "n", "a").first()["json"] == "1"
    m = "measure string, value long"
    got = {r["measure"]: r["change"] for r in report(spark.createDataFrame([("x", 3), ("y", 1)], m), spark.createDataFrame([("x", 5), ("z", 2)], m)).collect()}
    assert got == {"x": 2, "y": -1, "z": 2}
    e = spark.createDataFrame([("a", "b"), ("a", "c")], "src string, dst string")
    assert {tuple(r) for r in fork(e, spark.createDataFrame([("a", "d")], "src string, dst string"), spark.createDataFrame([("a", "b")], "src string, dst string")).collect()} == {("a", "c"), ("a", "d")}
