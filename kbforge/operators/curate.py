"""Curation: a small command language, its effect on a graph, violated commands, constraints and audits."""

from __future__ import annotations

import re
import shlex
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kbforge.functions.names import ppm
from kbforge.operators.graphs import components, walk
from kbforge.plans.cut import cut

#: What one recommendation adds to the first component of a weight vector.
RECOMMENDED = 1000
COMPONENTS = ("rec", "pref", "tag", "web", "list", "name")


@dataclass(frozen=True)
class Command:
    """One command; what a verb doesn't use is empty."""

    seq: int
    verb: str
    a: str = ""
    b: str = ""
    c: str = ""
    n: int = 0


def parse(text: str) -> list[Command]:
    """The commands of a file, one a line; # begins a comment. Raises ValueError with the line that it can't read."""
    out = []
    for number, line in enumerate(text.splitlines(), 1):
        words = shlex.split(line, comments=True)
        if words:
            try:
                out.append(_command(number, words))
            except (ValueError, IndexError) as e:
                raise ValueError(f"line {number}: {line.strip()}") from e
    return out


def _command(seq: int, w: list[str]) -> Command:
    two = " ".join(w[:2])
    if two == "add node":
        return Command(seq, two, w[2], c=w[4])
    if two == "drop node":
        return Command(seq, two, w[2])
    if two in ("add edge", "drop edge") and w[3] == ">":
        return Command(seq, two, w[2], w[4])
    if w[0] == "weigh" and w[2] == ">" and w[4] == "set":
        name, value = w[5].split("=")
        return Command(seq, "weigh", w[1], w[3], str(COMPONENTS.index(name)), int(value))
    if two in ("place concept", "place instance") and w[3] == "under":
        return Command(seq, two, w[4], w[2], w[7] if w[5:7] == ["instead", "of"] else "")
    if two == "suggest ancestor" and w[3] == "for":
        return Command(seq, two, w[2], w[4])
    if two == "favor subtree" and w[3] == "by":
        return Command(seq, two, w[2], n=int(w[4]))
    if two in ("require ancestor", "forbid ancestor") and w[3] == "for":
        return Command(seq, two, w[2], w[4])
    if two == "require disjoint":
        a, b = " ".join(w[2:]).split(",")
        return Command(seq, two, a.strip(), b.strip())
    if two in ("limit depth", "limit children") and w[2] == "of" and w[4] == "to":
        return Command(seq, two, w[3], n=int(w[5]))
    raise ValueError(two)


def expand(commands: list[Command], nodes: list[str]) -> list[Command]:
    """Commands whose second name is /regex/ as one command for each node that it matches, in order."""
    out = []
    for c in commands:
        if m := re.fullmatch(r"/(.*)/", c.b):
            out += [Command(c.seq, c.verb, c.a, x, c.c, c.n) for x in sorted(nodes) if re.search(m[1], x)]
        else:
            out.append(c)
    return out


def rows(spark, commands: list[Command]) -> DataFrame:
    """Commands (thousands at most) as a table."""
    return spark.createDataFrame([(c.seq, c.verb, c.a, c.b, c.c, c.n) for c in commands], "seq int, verb string, a string, b string, c string, n long")


def apply_structure(edges: DataFrame, commands: DataFrame) -> DataFrame:
    """src, dst after nodes and edges are added and dropped and nodes placed elsewhere; of commands on one edge the last wins."""
    w = Window.partitionBy("a", "b").orderBy(F.desc("seq"))
    moved, left = reassign(commands)
    places = commands.where(F.col("verb").isin("add edge", "drop edge"))
    last = places.withColumn("k", F.row_number().over(w)).where("k = 1")
    added = last.where("verb = 'add edge'").select(F.col("a").alias("src"), F.col("b").alias("dst"))
    gone = last.where("verb = 'drop edge'").select(F.col("a").alias("src"), F.col("b").alias("dst"))
    nodes = commands.where("verb = 'drop node'").select("a")
    gone, added = gone.unionByName(left), added.unionByName(moved.select("src", "dst"))
    out = edges.select("src", "dst").distinct().join(F.broadcast(gone), ["src", "dst"], "left_anti").unionByName(added).distinct()
    for end in ("src", "dst"):
        out = out.join(F.broadcast(nodes.select(F.col("a").alias(end))), end, "left_anti")
    return out.select("src", "dst")


def apply_weights(weighted: DataFrame, commands: DataFrame) -> DataFrame:
    """src, dst, w with single components set; of commands on one component the last wins."""
    w = Window.partitionBy("a", "b", "c").orderBy(F.desc("seq"))
    last = commands.where("verb = 'weigh'").withColumn("k", F.row_number().over(w)).where("k = 1")
    per = last.groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.map_from_entries(F.collect_list(F.struct(F.col("c").cast("int"), "n"))).alias("set"))
    return weighted.join(F.broadcast(per), ["src", "dst"], "left").select("src", "dst", F.when(F.col("set").isNull(), F.col("w")).otherwise(F.transform("w", lambda x, i: F.coalesce(F.try_element_at("set", i), x))).alias("w"))


def reassign(commands: DataFrame) -> tuple[DataFrame, DataFrame]:
    """What `place` commands say: the edges to add (src, dst, score: a recommendation's weight) and those to drop (src, dst).

    Of commands on one node and kind the last wins; it takes effect at the next build."""
    w = Window.partitionBy("verb", "b").orderBy(F.desc("seq"))
    last = commands.where(F.col("verb").isin("place concept", "place instance")).withColumn("k", F.row_number().over(w)).where("k = 1")
    added = last.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(RECOMMENDED).cast("long").alias("score")).distinct()
    return added, last.where("c <> ''").select(F.col("c").alias("src"), F.col("b").alias("dst")).distinct()


def recommended(edges: DataFrame, wishes: DataFrame) -> DataFrame:
    """tag, src, dst, added: the edges that recommended ancestors raise. wishes: tag, ancestor, node; all are worked on at once.

    The edge itself if it exists; else a shortest path down to the node (of equal ones by the smallest nodes); else all
    edges on all paths from the node's and the ancestor's lowest common ancestor to the node. Only what lies above
    the wishes' nodes is looked at."""
    e = cut(edges.select("src", "dst").distinct())
    wishes = cut(wishes.select("tag", "ancestor", "node"))
    direct = wishes.join(e, (F.col("src") == F.col("ancestor")) & (F.col("dst") == F.col("node"))).select("tag", "src", "dst")
    rest = cut(wishes.join(direct.select("tag"), "tag", "left_anti"))
    above = cut(walk(e, rest.select("tag", "node"), up=True))
    # a path: from the ancestor each step leads one nearer to the node
    down = above.select("tag", F.col("node").alias("dst"), F.col("dist").alias("dd")).join(e, "dst").join(above.select("tag", F.col("node").alias("src"), F.col("dist").alias("ds")), ["tag", "src"])
    step = cut(down.where("ds = dd + 1").groupBy("tag", "src").agg(F.min("dst").alias("dst")))
    front = cut(rest.join(above.select("tag", F.col("node").alias("ancestor")), ["tag", "ancestor"], "left_semi").select("tag", F.col("ancestor").alias("src")))
    with_path, path = front.select("tag"), direct
    while not front.isEmpty():
        found = cut(front.join(step, ["tag", "src"]).select("tag", "src", "dst"))
        path = path.unionByName(found)
        front = found.select("tag", F.col("dst").alias("src"))
    # no path: the nearest common ancestor, and what lies between it and the node
    apart = cut(rest.join(with_path, "tag", "left_anti"))
    other = walk(e, apart.select("tag", F.col("ancestor").alias("node")), up=True).select("tag", "node", F.col("dist").alias("dx"))
    nearest = Window.partitionBy("tag").orderBy(F.col("dist") + F.col("dx"), "dist", "node")
    common = above.join(other, ["tag", "node"]).withColumn("k", F.row_number().over(nearest)).where("k = 1").select("tag", "node")
    inner = cut(e.join(above.select("tag", F.col("node").alias("src")), "src").join(above.select("tag", F.col("node").alias("dst")), ["tag", "dst"]).select("tag", "src", "dst"))
    front = seen = cut(common)
    while True:
        below = front.join(inner.withColumnRenamed("src", "node"), ["tag", "node"]).select("tag", F.col("dst").alias("node")).distinct()
        front = cut(below.join(seen, ["tag", "node"], "left_anti"))
        if front.isEmpty():
            break
        seen = cut(seen.unionByName(front))
    between = inner.join(seen.withColumnRenamed("node", "src"), ["tag", "src"], "left_semi")
    return path.unionByName(between.select("tag", "src", "dst")).distinct().withColumn("added", F.lit(RECOMMENDED).cast("long"))


def recommend(edges: DataFrame, ancestor: str, node: str) -> DataFrame:
    """src, dst, added: the edges that one recommended ancestor raises."""
    return recommended(edges, edges.sparkSession.createDataFrame([(0, ancestor, node)], "tag int, ancestor string, node string")).drop("tag")


def preferred(edges: DataFrame, wishes: DataFrame) -> DataFrame:
    """src, dst, score: all edges of favoured subtrees (tag, node, n) get a preference; those of several, the sum."""
    inside = walk(edges, wishes, up=False).join(wishes.select("tag", "n"), "tag").groupBy(F.col("node").alias("src")).agg(F.sum("n").cast("long").alias("score"))
    return edges.select("src", "dst").distinct().join(inside, "src").select("src", "dst", "score")


def prefer(edges: DataFrame, top: str, by: int) -> DataFrame:
    """src, dst, added: all edges of a subtree get a preference."""
    return preferred(edges, edges.sparkSession.createDataFrame([(0, top, by)], "tag int, node string, n int")).withColumnRenamed("score", "added")


def signals(edges: DataFrame, commands: DataFrame) -> tuple[DataFrame, DataFrame]:
    """What commands add to the first two components of the weights (src, dst, score each): recommendations and preferences."""
    wishes = commands.where("verb = 'suggest ancestor'").select(F.col("seq").alias("tag"), F.col("a").alias("ancestor"), F.col("b").alias("node"))
    raised = recommended(edges, wishes).select("src", "dst", F.col("added").alias("score")).unionByName(reassign(commands)[0])
    rec = raised.groupBy("src", "dst").agg(F.sum("score").alias("score"))
    return rec, preferred(edges, commands.where("verb = 'favor subtree'").select(F.col("seq").alias("tag"), F.col("a").alias("node"), "n"))


def _held(tree: DataFrame, wishes: DataFrame) -> DataFrame:
    """seq, a of the wishes (seq, a, b) whose a is above b in the tree (src, dst)."""
    up = walk(tree, wishes.select(F.col("b").alias("tag"), F.col("b").alias("node")).distinct(), up=True).where("dist > 0")
    return wishes.join(up.select(F.col("tag").alias("b"), F.col("node").alias("a")), ["a", "b"]).select("seq", "a", "b")


_WISHES = ("suggest ancestor", "require ancestor", "place concept", "place instance")


def violations(commands: DataFrame, nodes: DataFrame, tree: DataFrame, automatic: DataFrame | None = None) -> DataFrame:
    """seq, verb, kind: commands that name a vanished node (dangling), are undone by a later one (conflict), whose wish
    the tree doesn't fulfil (unsatisfied), or, with the tree that was built without commands, whose wish that one fulfils
    too (redundant)."""
    known = nodes.select(F.col("node").alias("x"), F.lit(True).alias("known"))
    named = commands.where(F.col("verb").isin("drop edge", "weigh", "suggest ancestor", "favor subtree", "place concept", "place instance", "require ancestor", "forbid ancestor")).select("seq", "verb", F.explode(F.array("a", "b")).alias("x")).where("x <> ''")
    dangling = named.join(F.broadcast(known), "x", "left").where("known is null").select("seq", "verb", F.lit("dangling").alias("kind")).distinct()
    later = commands.select(F.col("seq").alias("s2"), F.col("verb").alias("v2"), F.col("a").alias("a2"), F.col("b").alias("b2"))
    undone = commands.join(F.broadcast(later), (F.col("a") == F.col("a2")) & (F.col("b") == F.col("b2")) & (F.col("s2") > F.col("seq")))
    opposite = ((F.col("verb") == "add edge") & (F.col("v2") == "drop edge")) | ((F.col("verb") == "drop edge") & (F.col("v2") == "add edge"))
    conflict = undone.where(opposite).select("seq", "verb", F.lit("conflict").alias("kind")).distinct()
    wish = cut(commands.where(F.col("verb").isin(*_WISHES, "forbid ancestor")).select("seq", "verb", "a", "b"))
    edge = lambda t: t.select(F.col("parent").alias("src"), F.col("child").alias("dst"))
    held = _held(edge(tree), wish).withColumn("held", F.lit(True))
    judged = wish.join(held, ["seq", "a", "b"], "left").withColumn("ok", F.when(F.col("verb") == "forbid ancestor", F.col("held").isNull()).otherwise(F.col("held").isNotNull()))
    missed = judged.where("not ok").select("seq", "verb", F.lit("unsatisfied").alias("kind")).distinct().join(dangling.select("seq"), "seq", "left_anti")
    out = dangling.unionByName(conflict).unionByName(missed)
    if automatic is None:
        return out
    before = _held(edge(automatic), wish.where(F.col("verb").isin(*_WISHES)))
    return out.unionByName(wish.join(before, ["seq", "a", "b"], "left_semi").select("seq", "verb", F.lit("redundant").alias("kind")).distinct())


def constraints(rules: DataFrame, tree: DataFrame) -> DataFrame:
    """seq, verb, detail: nodes that break an integrity rule: required and forbidden ancestors, disjoint subtrees, limits of
    children and depth, a node on a cycle, a node with several parents (the last two need no command: seq 0)."""
    e = cut(tree.select(F.col("parent").alias("src"), F.col("child").alias("dst")))
    wide = rules.where("verb = 'limit children'").join(e.groupBy(F.col("src").alias("a")).agg(F.count(F.lit(1)).alias("k")), "a").where("k > n").select("seq", "verb", F.col("a").alias("detail"))
    below = lambda verb, c: walk(e, rules.where(F.col("verb") == verb).select(F.col("seq").alias("tag"), F.col(c).alias("node")), up=False).where("dist > 0").withColumnRenamed("tag", "seq")
    deep = below("limit depth", "a").join(rules.select("seq", "verb", "n"), "seq").where("dist > n").select("seq", "verb", F.col("node").alias("detail"))
    both = below("require disjoint", "a").join(below("require disjoint", "b").select("seq", "node"), ["seq", "node"]).select("seq", F.lit("require disjoint").alias("verb"), F.col("node").alias("detail"))
    wish = cut(rules.where(F.col("verb").isin("require ancestor", "forbid ancestor")).select("seq", "verb", "a", "b"))
    held = _held(e, wish).withColumn("held", F.lit(True))
    kin = wish.join(held, ["seq", "a", "b"], "left").where((F.col("verb") == "forbid ancestor") == F.col("held").isNotNull()).select("seq", "verb", F.col("b").alias("detail"))
    ring = components(e).select(F.lit(0).alias("seq"), F.lit("no cycle").alias("verb"), F.col("node").alias("detail"))
    several = e.groupBy("dst").agg(F.count_distinct("src").alias("k")).where("k > 1").select(F.lit(0).alias("seq"), F.lit("one parent").alias("verb"), F.col("dst").alias("detail"))
    out = wide
    for x in (deep, both, kin, ring, several):
        out = out.unionByName(x)
    return out


def sample_paths(lineages: DataFrame, n: int, seed: int = 7) -> DataFrame:
    """n root-to-leaf paths in an order that depends on leaf and seed alone."""
    return lineages.orderBy(F.md5(F.concat(F.col("node"), F.lit(f":{seed}"))), "node").limit(n)


def judge(paths: DataFrame, gold: DataFrame) -> DataFrame:
    """node, edges, wrong, ok: a path (from leaf to root, joined by " > ") is right if each of its edges is in gold (src, dst)."""
    steps = paths.select("node", F.split("path", " > ").alias("p"))
    pairs = F.transform(F.sequence(F.lit(1), F.size("p") - 1), lambda i: F.struct(F.element_at("p", i + 1).alias("src"), F.element_at("p", i).alias("dst")))
    each = steps.select("node", F.explode(pairs).alias("e")).select("node", "e.src", "e.dst")
    told = each.join(gold.select("src", "dst", F.lit(True).alias("right")).distinct(), ["src", "dst"], "left")
    return told.groupBy("node").agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("right").isNull()).alias("wrong")).withColumn("ok", F.col("wrong") == 0)


def accuracy(judged: DataFrame) -> DataFrame:
    """sampled, correct, accuracy_ppm, low_ppm, high_ppm (Wilson, 95 %) of judged paths (column ok)."""
    s = judged.agg(F.count(F.lit(1)).alias("sampled"), F.count_if("ok").alias("correct"))
    p, n, z = F.col("correct") / F.col("sampled"), F.col("sampled"), 1.96
    mid, half, whole = p + z * z / (2 * n), z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n)), 1 + z * z / n
    return s.select("sampled", "correct", ppm(F.col("correct"), F.col("sampled")).alias("accuracy_ppm"), F.floor(1e6 * (mid - half) / whole).alias("low_ppm"), F.floor(1e6 * (mid + half) / whole).alias("high_ppm"))
