"""Each operator against brute force, and with nulls, empty and long texts, ties, repeats, empty tables and clashing names."""

import collections
import hashlib
import math
import random
import re
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from kbforge.llm import linededup, maxent, mixing, nearsets, packing, personal, preference, quality, topk, urlfilter
from kbforge.llm.spans import Texts, windows

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long, size long, doc int, tag string, h string, key string, block string, n string, row string, level string, host string"


def lower(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s)


def awkward():
    """Nulls in every column, white space, one word, a long text, ties and repeats."""
    r = random.Random(5)
    vocab = [f"w{i}" for i in range(400)] + ["É", "ß", "x#y", "a|b"]
    prose = lambda k: " ".join(r.choice(vocab) for _ in range(k))
    base = "\n".join(prose(12) for _ in range(8))
    near = base.split("\n")
    texts = [None, "", " \t\n", "One", "one", "one two", base, base, "\n".join([near[0] + " extra", *near[1:]]), prose(3000) + "\n" + prose(30_000), "\u00a0wide\u3000space <|endoftext|> ok", "a b c d e f g h " * 40, prose(25)]
    texts += ["\n".join([prose(20), *near[2:6], prose(20)]) for _ in range(3)] + [prose(r.randint(20, 200)) for _ in range(40)]
    rows = [(i, t, [None, "en", "fr"][i % 3], [None, "s0", "s1", "s0"][i % 4]) for i, t in enumerate(texts)]
    rows += [(None, base, None, None), (6, base, "en", "s1"), (6, base, "en", "s1"), (None, None, None, None), (60, prose(30), "en", "s1"), (60, prose(30), "en", "s1")]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(*x, None, 1, 2, "t", "h", "k", "b", "n", "r", "l", "host") for x in awkward()]
    return spark.createDataFrame(rows, DOCS).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_words_and_lines_of_buffers():
    texts = ["ab cd  ef", None, "", "x\n\ny z", "\nq\n", "é\u00a0ß"]
    t = Texts(pa.array(texts))
    begin, end, first = t.words()
    raw = t.data.tobytes()
    got = [[raw[b:e].decode() for b, e in zip(begin[first[i] : first[i + 1]], end[first[i] : first[i + 1]], strict=True)] for i in range(len(texts))]
    assert got == [WORD.findall(x or "") for x in texts]
    begin, end, first = t.lines()
    assert [[raw[b:e].decode() for b, e in zip(begin[first[i] : first[i + 1]], end[first[i] : first[i + 1]], strict=True)] for i in range(len(texts))] == [(x or "").split("\n") for x in texts]


def test_windows_are_of_one_text():
    h = np.arange(1, 8, dtype=np.uint64)
    w, at = windows(h, np.array([0, 3, 3, 5, 7]), 3)
    assert at.tolist() == [0, 1, 1, 2, 3] and len(set(w.tolist())) == 3
    assert len(windows(h, np.array([0, 7]), 3)[0]) == 5


# --- 1: line dedup


def test_patience_alignment():
    r = random.Random(3)
    for _ in range(300):
        a, b = ([r.randint(0, 9) for _ in range(r.randint(0, 12))] for _ in range(2))
        got = linededup.aligned(a, b)
        assert all(a[i] == b[j] for i, j in got)
        assert all(x[0] < y[0] and x[1] < y[1] for x, y in zip(got, got[1:]))
    assert linededup.aligned([1, 2, 3, 4], [9, 1, 2, 8, 4]) == [(0, 1), (1, 2), (3, 4)]
    assert linededup.aligned([5, 5, 7, 5], [5, 5, 7, 5]) == [(0, 0), (1, 1), (2, 2), (3, 3)]


def test_every_common_block_is_deleted():
    p, q, long = [1, 2, 3], [4, 5], [5] * 20
    assert linededup.deleted([*p, 8, *p], [9, *p, 7], long, 5) == [1, 2, 3]
    assert linededup.deleted([7, *p, 6], [9, *p, 8, *p, 11], long, 5) == [1, 2, 3, 5, 6, 7]
    assert linededup.deleted([8, *p, 9, *q, 7], [10, *q, 11, *p, 12], long, 5) == [1, 2, 4, 5, 6]
    r = random.Random(4)
    for _ in range(2000):
        a, b = ([r.randint(0, r.choice((2, 9))) for _ in range(r.randint(0, 12))] for _ in range(2))
        words, least = [r.randint(0, 4) for _ in b], r.randint(1, 8)
        blocks = {tuple(a[i:k]) for i in range(len(a)) for k in range(i + 1, len(a) + 1)}
        want = {x for j in range(len(b)) for k in range(j + 1, len(b) + 1) if tuple(b[j:k]) in blocks and sum(words[j:k]) >= least for x in range(j, k)}
        assert linededup.deleted(a, b, words, least) == sorted(want)


def test_line_dedup_when_the_first_holder_has_it_twice(spark):
    passage = "\n".join(f"line {k} of the passage that all hold" for k in range(3))
    other = "\n".join(f"row {k} of another passage held by two" for k in range(2))
    rows = [(0, f"{passage}\nfirst\n{passage}\nbetween\n{other}\nend")] + [(i, f"start {i}\n{other}\nmiddle {i}\n{passage}\nstop {i}" if i == 1 else f"start {i}\n{passage}\nstop {i}") for i in range(1, 40)]
    got = {r["doc_id"]: r["text"] for r in linededup.without_common_blocks(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: rows[0][1], 1: "start 1\nmiddle 1\nstop 1"} | {i: f"start {i}\nstop {i}" for i in range(2, 40)}


def test_line_dedup_finds_blocks_of_short_lines(spark):
    r = random.Random(6)
    lines = ["", "a", "b c", "d e f", "g h i j", "k l m n o p"]
    verse = "\n".join(f"verse {k} here" for k in range(20))
    texts = [f"{i}\n{verse}\nend {i}" for i in range(3)] + [None, ""] + ["\n".join(r.choice(lines) for _ in range(r.randint(1, 9))) for _ in range(120)]
    got = {x["doc_id"]: x["text"] for x in linededup.without_common_blocks(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).collect()}
    seen, want = set(), {}
    for i, t in enumerate(texts):
        own = (t or "").split("\n")
        blocks = [(j, k) for j in range(len(own)) for k in range(j + 1, len(own) + 1) if len(WORD.findall("\n".join(own[j:k]))) >= 5]
        gone = {x for j, k in blocks if tuple(own[j:k]) in seen for x in range(j, k)}
        want[i] = None if t is None else "\n".join(x for j, x in enumerate(own) if j not in gone)
        seen |= {tuple(own[j:k]) for j, k in blocks}
    assert got == want and got[1] == "1\nend 1"


def lines_by_brute_force(rows, min_words):
    """Which lines go: those in a run of lines of min_words words or more that a document before holds too."""
    key = lambda i: (rows[i][0] is None, rows[i][0] or 0)
    order = sorted(range(len(rows)), key=key)
    held: set[tuple[str, ...]] = set()
    gone = {}
    for i in order:
        lines = [x.strip(" \t\r\v\f") for x in rows[i][1].split("\n")]
        n = [len(WORD.findall(x)) for x in lines]
        runs = [(a, b) for a in range(len(lines)) for b in range(a + 1, len(lines) + 1) if sum(n[a:b]) >= min_words]
        gone[i] = sorted({x for a, b in runs if tuple(lines[a:b]) in held for x in range(a, b)})
        held |= {tuple(lines[a:b]) for a, b in runs}
    return gone


def test_line_dedup_by_brute_force(spark, monkeypatch):
    monkeypatch.setattr(linededup, "SERVED", 4)
    r = random.Random(12)
    pool = [" ".join(f"w{r.randint(0, 999)}" for _ in range(r.choice([0, 1, 2, 3, 6, 9]))) for _ in range(40)]
    blocks = [[r.choice(pool) for _ in range(r.randint(1, 6))] for _ in range(12)]
    rows = []
    for i in range(60):
        lines = [line for _ in range(r.randint(1, 5)) for line in (r.choice(blocks) if r.random() < 0.6 else [" ".join(f"o{r.randint(0, 10**6)}" for _ in range(r.randint(1, 7)))])]
        rows.append((100 - i, "\n".join([*lines, "one very common line of seven words"] if i % 3 == 0 else lines)))
    got = {x["doc_id"]: x["__gone"] or [] for x in linededup.marked(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    want = lines_by_brute_force(rows, linededup.MIN_WORDS)
    assert got == {rows[i][0]: x for i, x in want.items()}
    assert sum(map(len, got.values())) > 60


def test_line_dedup_keeps_first_holders(docs):
    got = linededup.without_common_blocks(docs).collect()
    assert len(got) == docs.count() and set(got[0].asDict()) == {*docs.columns, "n_lines", "n_deleted"}
    held = collections.defaultdict(list)
    for i, t, *_ in awkward():
        for x in (t or "").split("\n"):
            if len(WORD.findall(x)) >= 5:
                held[x.strip()].append(2**63 if i is None else i)
    left = collections.defaultdict(set)
    for r in got:
        for x in (r["text"] or "").split("\n"):
            left[x.strip()].add(2**63 if r["doc_id"] is None else r["doc_id"])
    assert all(min(ids) in left[x] for x, ids in held.items())
    assert {r["n_deleted"] for r in got if r["doc_id"] == 6} == {0} and {r["n_deleted"] for r in got if r["doc_id"] == 7} == {8}
    assert [r["text"] for r in got if r["doc_id"] == 0] == [None]


# --- 2: URL filter


def test_url_rules_by_brute_force(spark):
    urls = [None, "", "no scheme", "http://", "http://com", "http://A.Example.COM/en/x?y", "https://www.example.com/en/", "http://x.net/es/1", "http://x.net/ES/1", "http://net/fr/", "http://example.com/en", "http://other.org/en/", "a://b://example.com/en/", "http://xcom/", "http://.com/", "http://x.com?q/en/"]
    urls += [f"http://h{i}.example.{t}/{p}/{i}" for i in range(200) for t in ("com", "net", "org") for p in ("en", "es")]
    pages = spark.createDataFrame([(i, u, "kept", 7) for i, u in enumerate(urls)], "page_id long, url string, host string, __extra int")
    rules = spark.createDataFrame(list(urlfilter.RULES), "verdict string, host string, path string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urlfilter.judge(pages, rules).collect()}

    def want(u):
        rest = u.split("://", 1)[1] if u and "://" in u else ""
        host = lower(re.match(r"[^/?#]*", rest)[0])
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        fits = [(len(h + p), len(h), h + p, v) for v, h, p in urlfilter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fits, default=None)
        return (host, path, best[2] if best else None, best[3] if best else "allow")

    assert got == {i: want(u) for i, u in enumerate(urls)}
    assert urlfilter.judge(pages.limit(0), rules).count() == 0
    assert {r["verdict"] for r in urlfilter.judge(pages, rules.limit(0)).collect()} == {"allow"}


def test_cascade_is_exact(spark):
    r = np.random.default_rng(1)
    every = np.unique(r.integers(0, 2**63, 20_000).astype(np.uint64))
    wanted = every[::50]
    keys = spark.createDataFrame([([int(x) for x in every[k : k + 500].view(np.int64)],) for k in range(0, len(every), 500)], "hs array<long>")
    levels = urlfilter.build(keys, wanted)
    assert np.array_equal(urlfilter.listed(levels, every), np.isin(every, wanted)) and len(levels) > 1


# --- 3: packing


def test_ids_are_the_tokenizers():
    from kbforge import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = [x[1] or "" for x in awkward()] + ["a  b   c", "it's we'll", "1 000,50 €", " lead", "trail ", "\n\n x\n", "tab\tx", "\x1c x \x85 y", "word <|endoftext|>x"]
    ids, at = packing.Encoder().encode(pa.array(texts))
    assert [ids[at[i] : at[i + 1]].tolist() for i in range(len(texts))] == [t.encode(x, add_special_tokens=False).ids for x in texts]


def test_best_fit_takes_the_fullest():
    bins, offset, fill = packing.best_fit(np.array([6, 5, 4, 3, 2]), 10)
    assert fill.tolist() == [10, 10] and bins.tolist() == [0, 1, 0, 1, 1] and offset.tolist() == [0, 0, 6, 5, 8]


def test_packing_is_whole(spark, docs, empty):
    from kbforge import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = packing.pack(docs).collect()
    want = collections.Counter()
    for i, text, *_ in awkward():
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
        start, k = 0, 0
        while start < len(ids):
            stop = start + ((len(ids) % 2048 or 2048) if k == 0 else 2048)
            want[i, k, start, stop - start, zlib.crc32(np.array(ids[start:stop], "<u4").tobytes())] += 1
            start, k = stop, k + 1
    assert collections.Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    bins = collections.defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for pieces in bins.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 2048
    assert len(bins) <= -(-sum(r["length"] for r in got) // 2048) + 2
    assert packing.pack(empty).count() == 0


# --- 4: quality


def counts_by_hand(text):
    t = text or ""
    words = WORD.findall(t)
    win = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    n = collections.Counter(win)
    hit = {j for i, x in enumerate(win) if n[x] > 1 for j in range(i, i + 8)}
    seen, dup = set(), 0
    for x in t.split("\n"):
        if WORD.search(x):
            dup += x in seen
            seen.add(x)
    return (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(hit))


def test_quality_counts(spark, docs, empty):
    got = quality.verdicts(docs, "doc_id", F.xxhash64("text").alias("t")).collect()
    cols = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    assert collections.Counter(tuple(r[c] for c in cols) for r in got) == collections.Counter(counts_by_hand(x[1]) for x in awkward())
    for r in got:
        assert r["base_failed"] == (r["n_words"] < 20 or 100 * r["n_repeat_words"] > 30 * r["n_words"])
        assert not (r["base_failed"] and r["kept"])
    assert quality.verdicts(empty, "doc_id").count() == 0


def test_quality_separates_junk(spark):
    d = spark.read.parquet(f"{SF}/documents.parquet")
    got = quality.verdicts(d, "doc_id").join(spark.read.parquet(f"{SF}/labels.parquet"), "doc_id").where("not base_failed").collect()
    good, bad = [r["kept"] for r in got if r["quality"] == 1], [r["kept"] for r in got if r["quality"] == 0]
    assert np.mean(good) >= 0.98 and np.mean(bad) <= 0.3
    kept = quality.filtered(d)
    assert kept.columns == d.columns and 0.5 * d.count() < kept.count() < d.count()


def mcd_by_hand(x, floors, cover, steps):
    """Count, centre and precision of the estimate of one group's rows."""
    d = x.shape[1]

    def solved(rows, share):
        q = quality._chi2(d, 1 - share) if share < 1 else None
        cov = np.cov(rows.T, bias=True).reshape(d, d) / (1 if q is None else (1 - quality._survival(d + 2, q)) / share)
        cov[range(d), range(d)] = np.maximum(np.diag(cov), np.square(floors))
        return len(rows), rows.mean(0), np.linalg.inv(cov), np.linalg.slogdet(cov)[1]

    far = lambda e: np.einsum("ni,ij,nj->n", x - e[1], e[2], x - e[1])
    low, mid, high = np.quantile(x, (0.25, 0.5, 0.75), axis=0, method="inverted_cdf")
    ends = []
    for e in ((0, mid, np.diag(1 / np.square(np.maximum((high - low) / 1.349, floors)))), solved(x, 1.0)):
        for _ in range(steps):
            e = solved(x[far(e) <= np.quantile(far(e), cover, method="inverted_cdf") * (1 + 1e-12)], cover)
        ends.append(e)
    return solved(x[far(min(ends, key=lambda e: e[3])) <= quality._chi2(d, quality.NEAR)], 1 - quality.NEAR)[:3]


def test_quality_estimates_by_brute_force(spark, monkeypatch):
    r = np.random.default_rng(4)
    groups = [(0, None, "s"), (0, "en", None), (1, None, None), (2, None, None), (0, "en", "one")]
    data = {g: r.normal(size=(n, 3)) * (1, 2, 0.01) + (r.random((n, 1)) < 0.1) * (9, 0, 1) for g, n in zip(groups, (300, 221, 150, 400, 1), strict=True)}
    rows = [(*g, *map(float, x)) for g, m in data.items() for x in m]
    random.Random(1).shuffle(rows)
    floors = (0.1, 0.1, 0.2)
    # so that tasks hand on their sums before they end
    monkeypatch.setattr(quality, "HELD", 2)
    df = spark.createDataFrame(rows, "level int, lang string, source string, a double, b double, c double").repartition(3)
    with quality.batch_rows(spark, 50):
        got = {(x["level"], x["lang"], x["source"]): x for x in quality.estimates(df, ("a", "b", "c"), floors, 0.75, 3).collect()}
    assert set(got) == set(groups)
    for g, m in data.items():
        n, centre, precision = mcd_by_hand(m, floors, 0.75, 3)
        assert got[g]["n"] == n
        assert np.allclose(got[g]["centre"], centre) and np.allclose(np.reshape(got[g]["precision"], (3, 3)), precision)


def test_quality_steps_are_few_jobs(spark, docs):
    jobs = spark.sparkContext._jsc.sc().dagScheduler().numTotalJobs
    before = jobs()
    quality.verdicts(docs, "doc_id").count()
    # what a driver holds of plans and stages grows with them
    assert jobs() - before <= 60


def test_chi_square_quantiles():
    assert abs(quality._chi2(2, 0.05) - 5.9915) < 1e-3 and abs(quality._chi2(5, 0.01) - 15.0863) < 1e-3


# --- 5: top-k


def test_topk_by_brute_force(spark):
    r = np.random.default_rng(2)
    m = (r.normal(size=(600, 8)) * r.choice([0.1, 1.0, 5.0], (600, 1))).round(2)
    m[100:110] = m[100]
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(m)] + [(700, None), (701, [1.0, None] + [0.0] * 6), (702, [math.nan] + [0.0] * 7), (703, [math.inf] + [0.0] * 7), (704, [0.0] * 8), (20, [float(x) for x in m[3]])]
    e = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    v = topk.quantized(e)
    old = topk.BUCKET
    topk.BUCKET = 97
    try:
        got = collections.defaultdict(list)
        for x in topk.top_k(v, v.where("id % 20 = 0").dropDuplicates(["id"]), 20).collect():
            got[x["query_id"]].append((x["rank"], x["vec_id"], x["score"]))
    finally:
        topk.BUCKET = old
    kept = [(i, np.floor(64 * np.array(x, float)).astype(int)) for i, x in rows if x is not None and None not in x and np.isfinite(np.array(x, float)).all()]
    assert set(got) == {i for i, _ in kept if i % 20 == 0}
    for i, q in kept:
        if i % 20 == 0 and i != 20:
            best = sorted((-int(q @ x), j) for j, x in kept if j != i)[:20]
            assert [(s, j) for _, j, s in sorted(got[i])] == [(-s, j) for s, j in best]


def test_topk_of_few(spark):
    e = spark.createDataFrame([(0, [1.0, 2.0]), (1, [0.5, 0.5])], "vec_id long, embedding array<double>")
    v = topk.quantized(e)
    assert [tuple(r) for r in topk.top_k(v, v.where("id = 0"), 20).collect()] == [(0, 1, 1, 64 * 32 + 128 * 32)]
    assert topk.top_k(v.limit(0), v.limit(0), 20).count() == 0


def test_topk_prunes_before_products():
    r = np.random.default_rng(8)
    v = np.floor(64 * r.normal(size=(4000, 16))).astype(np.int64)
    v = v[np.argsort(-(v**2).sum(1))]
    ids, q = np.arange(4000), v[[5, 2000, 3999]] + 1
    for floors in ([topk._NONE] * 3, [0, 40_000, 90_000], [2**40] * 3):
        seen: list[int] = []
        floors = np.array(floors)
        got = collections.defaultdict(list)
        for i, x, s in topk.best(q, ids[[5, 2000, 3999]], v, ids, floors, 20, seen):
            got[i].append((x, s))
        for i, own in enumerate((5, 2000, 3999)):
            want = sorted(((-int(s), int(j)) for j, s in enumerate(v @ q[i]) if j != own and s >= floors[i]))[:20]
            assert got[i] == [(j, -s) for s, j in want]
        assert sum(seen) <= (0 if floors[0] == 2**40 else 12000 if floors[0] == topk._NONE else 9000)


def test_topk_of_uneven_vectors_and_other_columns(spark):
    rows = [(1, [1.0, 2.0, 3.0], 5), (2, [1.0], 6), (None, [9.0, 9.0], 7), (4, [], 8), (20, [2.0, 1.0], 9), (20, [2.0, 1.0], 9)]
    e = spark.createDataFrame(rows, "vec_id long, embedding array<double>, n2 int").withColumnRenamed("n2", "score")
    v = topk.quantized(e)
    got = [tuple(x) for x in topk.top_k(v, v.where("id % 20 = 0"), 20).collect()]
    assert sorted(got) == [(20, 1, 1, 64 * 64 * 4), (20, 2, 2, 64 * 64 * 2), (20, 3, 4, 0)]


# --- 6: language model


def test_language_model(spark, docs, empty):
    got = maxent.scores(docs, top=50).collect()
    rows = awkward()
    held = lambda i: zlib.crc32(("" if i is None else str(i)).encode()) % 5 == 1
    toks = [(i, [*WORD.findall(lower(t or "")), None]) for i, t, *_ in rows]
    c = collections.Counter(x for i, w in toks if not held(i) for x in w)
    n, v = sum(c.values()), len(c)
    want = sorted((str(i), held(i), len(w), sum(c[x] > 0 for x in w), round(sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w), 4)) for i, w in toks)
    assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], round(r["base_score"], 4)) for r in got) == want
    assert {r["train_tokens"] for r in got} == {n} and all(r["score"] < 0 for r in got)
    assert maxent.scores(empty).count() == 0


def test_language_model_beats_unigrams(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    s = maxent.scores(d).where("held_out").agg(F.sum("base_score").alias("b"), F.sum("score").alias("s"), F.sum("n_tokens").alias("n")).first()
    assert s["s"] - s["b"] > 0.15 * s["n"]


def small_vocabulary(r, words=300):
    h, n = np.unique(r.integers(1, 2**63, words).astype(np.uint64)), None
    n = r.integers(1, 50, len(h))
    rest = np.full(maxent.ENDINGS, 0.5)
    rest[3] = 7.5
    return maxent.Vocabulary(h, n, r.integers(0, maxent.ENDINGS, len(h)), rest, 20, int(n.sum()) + 27, len(h) + 8, False)


def test_both_factors_are_normalised():
    r = np.random.default_rng(0)
    for words in (300, 20, 0):
        v = small_vocabulary(r, words)
        leaves = len(v.h) + maxent.ENDINGS + 1
        every, context = np.arange(leaves), np.tile(r.integers(0, 2**32, (4, 1)).astype(np.uint32), (1, leaves))
        plain = np.exp(maxent.leaf_logs(v, np.zeros(1 << 12, np.float32), context, every))
        mass = np.concatenate((v.n + 0.5, v.rest, [20.5]))
        assert np.allclose(plain, mass / mass.sum(), rtol=1e-4)  # without weights: the smoothed unigram model
        weights = r.normal(size=1 << 12).astype(np.float32)
        got = maxent.leaf_logs(v, weights, context, every)
        assert abs(np.exp(got).sum() - 1) < 1e-4
        # by hand, branch by branch
        salt = maxent._salt(v)
        for leaf in r.choice(leaves, 12):
            log = 0.0
            for at in range(v.start[leaf], v.start[leaf + 1]):
                of_class = at - v.start[leaf] < v.of_class[leaf]
                which = [((int(context[f, 0]) ^ int(salt[v.branch[at]])) * int(maxent._ODD_32) % 2**32) >> 20 for f in (maxent.OF_CLASS if of_class else maxent.OF_WORD)]
                z = float(v.bias[v.branch[at]]) + sum(float(weights[x]) for x in which)
                log += -math.log1p(math.exp(-z if v.side[at] else z))
            assert abs(log - got[leaf]) < 1e-3


def test_steps_climb_and_tell_words_of_a_class_apart():
    r = np.random.default_rng(1)
    v = small_vocabulary(r)
    own = np.flatnonzero(v.of_word[: len(v.h)] > 1)
    leaf = r.choice(own, 6000)
    context = np.stack([(maxent.mix(leaf.astype(np.uint64) % np.uint64(7) + np.uint64(i)) >> np.uint64(32)).astype(np.uint32) for i in range(4)])
    weights, seen = np.zeros(1 << 16, np.float32), np.zeros(1 << 16, np.float32)
    before = maxent.leaf_logs(v, weights, context, leaf)
    for _ in range(5):
        maxent.descend(v, maxent._salt(v), weights, seen, context, leaf, 0.5)
    after = maxent.leaf_logs(v, weights, context, leaf)
    assert after.mean() > before.mean() + 1
    # the second factor alone gains too: words of one class, told apart by what is before them
    x = own[0]
    other = next(y for y in own[1:] if v.branch[v.start[y] + v.of_class[y]] == v.branch[v.start[x] + v.of_class[x]])
    assert v.of_class[x] == v.of_class[other]
    pair = np.array([x, other])
    for w in pair:
        odds = [maxent.leaf_logs(v, weights, np.stack([(maxent.mix(np.array([w % 7 + i], np.uint64)) >> np.uint64(32)).astype(np.uint32) for i in range(4)]), np.array([y]))[0] for y in pair]
        assert w % 7 == (x if w == other else other) % 7 or odds[list(pair).index(w)] > odds[1 - list(pair).index(w)]


# --- 7: mixing


def test_targets_by_hand():
    assert np.allclose(mixing.targets([100, 100, 100]), [200, 75 + 25 / 3, 150 + 50 / 3])
    assert mixing.targets([]) == [] and mixing.targets([0, 0]) == [0, 0]
    t = mixing.targets([5, 50, 500, 7, 70, 1])
    assert abs(sum(t) - 1.5 * 633) < 1e-9 and all(x <= 2 * s + 1e-9 for x, s in zip(t, [5, 50, 500, 7, 70, 1], strict=True))


def test_rounding_keeps_the_sum():
    r = np.random.default_rng(4)
    for k in range(100):
        size, p = r.integers(1, 50, 30).astype(float), r.random(30)
        out = mixing.round_group(size, p, r.integers(0, 2**60, 30), k, last=False)
        open_ = (out > 0) & (out < 1)
        assert open_.sum() <= 1 and abs((size * out).sum() - (size * p).sum()) < 1e-6
    means = np.mean([mixing.round_group(np.ones(6), np.full(6, 0.3), np.arange(6) + k, k, last=False) for k in range(4000)], axis=0)
    assert np.abs(means - 0.3).max() < 0.03


def test_mix(spark, docs, empty):
    got = mixing.plan(docs).collect()
    rows = awkward()
    size = lambda t: len(WORD.findall(t or ""))
    by = collections.Counter()
    for _, t, _, s in rows:
        by[s] += size(t)
    names = sorted((s for s in by if s is not None)) + [None]
    want = dict(zip(names, mixing.targets([by[s] for s in names]), strict=True))
    assert len(got) == len(rows)
    taken = collections.Counter()
    for r in got:
        assert r["source_size"] == by[r["source"]] and abs(r["target"] - want[r["source"]]) < 1e-6 and 0 <= r["copies"] <= 2
        taken[r["source"]] += r["copies"] * r["size"]
    longest = {s: max(size(t) for _, t, _, x in rows if x == s) for s in names}
    assert all(abs(taken[s] - want[s]) <= longest[s] for s in names)
    again = mixing.plan(docs.repartition(7)).collect()
    key = lambda r: (str(r["doc_id"]), str(r["source"]), r["size"], r["copies"])
    assert sorted(map(key, got)) == sorted(map(key, again))
    assert mixing.plan(empty).count() == 0 and mixing.mixed(empty).columns == empty.columns
    assert mixing.mixed(docs).count() == sum(r["copies"] for r in got)


def test_mix_of_repeats_and_rows_without_id(spark):
    """Each row three times, the half without id: the mix yields just the words that the plan takes, and spreads the groups."""
    r = random.Random(6)
    rows = [(i if i % 2 else None, " ".join(f"w{r.randint(0, 99)}" for _ in range(r.randint(1, 40))), f"s{i % 3}") for i in range(400) for _ in range(3)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("size", F.lit("own")).repartition(5)
    plan = mixing.plan(d).groupBy("source").agg(F.sum(F.col("copies") * F.col("size")).alias("words"), F.first("target").alias("target")).collect()
    mixed = mixing.mixed(d)
    assert mixed.columns == d.columns
    words = {x["source"]: x["n"] for x in mixed.groupBy("source").agg(F.sum(F.size(F.split("text", " "))).alias("n")).collect()}
    assert words == {x["source"]: x["words"] for x in plan}
    assert all(abs(x["words"] - x["target"]) <= 40 for x in plan)
    most = mixed.groupBy("doc_id", "text").count().agg(F.max("count")).first()[0]
    assert most <= 6


# --- 8: preference pairs


def test_preference_pairs(spark):
    rows = [(0, "chosen", 0, "user", "hi"), (0, "chosen", 1, "assistant", "yo"), (0, "rejected", 0, "user", "hi"), (0, "rejected", 1, "assistant", "no"), (0, "rejected", 2, "user", "x"), (1, "chosen", 0, None, None), (2, "rejected", 0, "user", "a"), (3, "chosen", 0, "user", "s"), (3, "rejected", 0, "user", "s"), (None, "chosen", 0, "user", "lost"), (4, "chosen", None, "user", "b"), (4, "chosen", None, "user", "a")]
    got = {r["pair_id"]: r for r in preference.pairs(spark.createDataFrame(rows, "pair_id long, side string, turn int, role string, text string")).collect()}
    assert set(got) == {0, 1, 2, 3, 4}
    r = got[0]
    assert (r["prompt"], r["chosen"], r["n_shared"]) == ("<|user|>\nhi<|end|>\n", "<|assistant|>\nyo<|end|>\n", 1)
    a, b = map(int, r["chosen_mask"].split(":"))
    assert r["chosen"][a:b] == "yo<|end|>\n" and r["rejected"][slice(*map(int, r["rejected_mask"].split(":")))] == "no<|end|>\n"
    assert (got[3]["n_shared"], got[3]["chosen"], got[3]["rejected"]) == (1, "", "") and got[2]["chosen"] == "" and got[1]["n_chosen"] == 1
    assert got[4]["chosen"] == "<|user|>\na<|end|>\n<|user|>\nb<|end|>\n"


def test_preference_pairs_of_awkward_tables(spark):
    """No rows, columns with the names of results, a very long text and repeated turns."""
    schema = "conv_id long, turn int, role string, text string, pair_id string, side string, prompt string, n int, c string, p string"
    more = ("own", "own", "own", 1, "own", "own")
    assert preference.pairs(preference.alternate(spark.createDataFrame([], schema))).count() == 0
    long = "word " * 200_000
    rows = [(0, 0, "user", long, *more), (1, 0, "user", long, *more), (0, 1, "assistant", long + "a", *more), (1, 1, "assistant", long + "b", *more), (2, 0, "user", "x", *more), (2, 0, "user", "x", *more), (None, 0, "user", "lost", *more)]
    got = {r["pair_id"]: r for r in preference.pairs(preference.alternate(spark.createDataFrame(rows, schema))).collect()}
    assert set(got) == {0, 1} and got[0]["n_shared"] == 1 and len(got[0]["prompt"]) > 1_000_000
    a, b = map(int, got[0]["rejected_mask"].split(":"))
    assert got[0]["rejected"][a:b] == long + "b<|end|>\n"
    assert (got[1]["n_chosen"], got[1]["n_rejected"], got[1]["prompt"], got[1]["chosen"]) == (2, 0, "", "<|user|>\nx<|end|>\n" * 2)


# --- 9: personal data


def base_by_hand(t):
    out = []
    luhn = lambda s: sum(int(c) if i % 2 == 0 else 2 * int(c) - 9 * (int(c) > 4) for i, c in enumerate(reversed(s))) % 10 == 0
    digits = lambda m: re.sub("[^0-9]", "", m)
    for k, rx, ok in (
        (0, r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        (1, r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(x) <= 255 for x in m.split("."))),
        (2, r"[0-9]([\x20-]?[0-9])+", lambda m: 14 <= len(digits(m)) <= 19 and luhn(digits(m))),
        (3, r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 10 <= len(digits(m)) <= 15),
    ):
        out += [(m.start(), k, m.end()) for m in re.finditer(rx, t) if ok(m[0])]
    return sorted(out)


def test_personal_data(spark, docs, empty):
    texts = [
        None, "", "é a.b@c.de, x@y.z.w_d@e.f @ a@b", "1.2.3.4.5.6.7.8 256.1.1.1 001.2.3.004 1.2.3", "4111 1111 1111 1111 4111-1111-1111-1112 4111  1111 1111 1111", "4539578763621486 5 - 4 12 34 4111111111111111-", "+1 (415) 555-2671 +44 20 7946 0958) +1 2 +123456789012345678",
        'token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" and plain prose', "a" * 3000 + "@" + "b" * 50, "1 " * 3000, "x@a.b" * 30, "call 415-555-2671 or tel: (415) 555-2671 now", "no data here 2024-01-01 12:00", "🙂 a@b.co 🙂",
    ]
    r = random.Random(9)
    texts += ["".join(r.choice("0123456789.@+- ()ab%_") for _ in range(60)) for _ in range(300)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x["doc_id"]: x for x in personal.spans(df).collect()}
    for i, t in enumerate(texts):
        want = base_by_hand(t or "")
        have = [(s["start"], s["rank"], s["end"]) for s in got[i]["spans"] if s["base"]]
        assert have == want, (t, have, want)
        assert [got[i][f"n_{k}"] for k in personal.KINDS[:4]] == [sum(x[1] == k for x in want) for k in range(4)]
    secret = [s for s in got[7]["spans"] if s["rank"] == 4]
    assert [(s["start"], s["end"]) for s in secret] == [(9, 49)]
    assert not [s for s in got[12]["spans"] if not s["base"]]
    assert personal.spans(empty).count() == 0 and personal.spans(docs).count() == docs.count()


def test_labelers_reliabilities():
    patterns = {"11110": 90, "01100": 5, "00001": 300, "00000": 500, "00010": 20}
    share, yes, no = personal.reliabilities(patterns)
    assert 0.05 < share < 0.3 and yes[0] > 0.8 and no[0] < 0.1
    seen = {(p, "0000000" if p != "11110" else "4211022"): n for p, n in patterns.items()}
    w = personal.classifier(seen)
    z = lambda p, f="": w[0][0] + sum(x for x, v in zip(w[1], p, strict=True) if v == "1") + sum(own[int(v)] for own, v in zip(w[2:], f, strict=False))
    assert z("11110", "4211022") > 0 > z("00001", "0000000") and z("00000", "0000000") < 0
    # the span's own features count: the same votes, another shape
    assert z("01100", "4211022") > z("01100", "0000000") and [len(x) for x in w[2:]] == list(personal.VALUES)
    assert personal.classifier({})[0][0] < 0


def test_digest_of_no_spans(spark):
    from kbforge.llm.queries import op9_weak_supervision_pii

    got = op9_weak_supervision_pii(spark, SF).collect()
    assert hashlib.sha256(b"").hexdigest() in {r["base_sha256"] for r in got}


# --- 10: near duplicates


def sets_by_hand(rows, k):
    out = []
    for i, t, *_ in rows:
        w = WORD.findall(lower(t or ""))
        out.append((i, {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if w else set()))
    return out


def components_by_hand(sets, num, den):
    up = list(range(len(sets)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if (x and y and den * len(x & y) >= num * len(x | y)) or (sets[a][0] is not None and sets[a][0] == sets[b][0]):
                up[root(a)] = root(b)
    least = {}
    for a in range(len(sets)):
        if sets[a][0] is not None:
            least[root(a)] = min(least.get(root(a), 2**63), sets[a][0])
    return [least.get(root(a)) for a in range(len(sets))]


@pytest.mark.parametrize(("k", "num", "den"), [(3, 90, 100), (5, 80, 100)])
def test_jaccard_components(spark, k, num, den):
    r = random.Random(8)
    vocab = [f"v{i}" for i in range(60)]
    rows = [(i, t) for i, t in enumerate([None, "", " ", "A b", "a B", "a b c"])]
    for g in range(40):
        words = [r.choice(vocab) for _ in range(r.choice([4, 6, 9, 12, 30, 100, 300]))]
        for _ in range(r.choice([1, 2, 6])):
            own = list(words)
            for _ in range(r.choice([0, 0, 1, 1, 2, 5])):
                own[r.randrange(len(own))] = r.choice(vocab)
            if r.random() < 0.3:
                own = own[: r.randint(max(1, len(own) - 3), len(own))]
            rows.append((len(rows), " ".join(own)))
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in nearsets.joined(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), k, num, den).collect()}
    sets = sets_by_hand(rows, k)
    assert got == {i: (len(s), c) for (i, s), c in zip(sets, components_by_hand(sets, num, den), strict=True)}


def test_near_duplicates_of_awkward_rows(docs, empty):
    got = nearsets.joined(docs, 3, 90, 100).collect()
    assert len(got) == docs.count()
    by = {r["doc_id"]: r["component_id"] for r in got}
    assert by[7] == 6 and by[4] == 3 and by[0] == 0
    kept = nearsets.one_of_each(docs, 3, 90, 100)
    ids = collections.Counter(r["doc_id"] for r in kept.collect())
    assert kept.columns == docs.columns and ids[6] == 1 and ids[7] == 0 and ids[None] == 2 and ids[60] == 2
    assert nearsets.joined(empty).count() == 0 and nearsets.one_of_each(empty).count() == 0


def test_keys_meet_whenever_sets_link():
    r = np.random.default_rng(3)
    edges = nearsets.bounds(1 << 20)
    for _ in range(400):
        n = int(r.integers(4, 90))
        x = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
        y = np.unique(np.concatenate((x[r.random(len(x)) > 0.08], r.integers(0, 2**63, r.integers(0, 4)).astype(np.uint64))))
        for num, den in ((90, 100), (80, 100)):
            both, every = len(np.intersect1d(x, y)), len(np.union1d(x, y))
            if both < every and den * both >= num * every:
                met = [len(np.intersect1d(p, q)) > spare for spare, p in nearsets.keys_of(x, edges, num, den) for _, q in nearsets.keys_of(y, edges, num, den)]
                assert any(met)


def test_ranges_and_planes_of_keys():
    r = np.random.default_rng(5)
    keys = np.sort(r.integers(0, 2**48, 300).astype(np.uint64))
    assert (nearsets._unplaned(nearsets._planes(keys)) == keys).all()
    held = [(i, 0, np.unique(np.concatenate((keys[i : i + 60], keys[:2])) << np.uint64(16))) for i in range(200)]
    rows = nearsets._chunk(held, 7, 50).to_pylist()
    got = collections.Counter()
    for x in rows:
        if x["to"] >= 0 and x["key"] is None:
            own = nearsets._unplaned(x["keys"])
            assert all(int(k) * 50 >> 48 == x["to"] for k in own)
            got.update(zip(own.tolist(), np.frombuffer(x["owners"], "<u2").tolist(), strict=True))
        elif x["to"] < 0 and x["key"] is not None:
            got.update((x["key"], int(o)) for o in np.frombuffer(x["owners"], "<u2"))
    assert got == collections.Counter((int(k) >> 16, i) for i, _, ks in held for k in ks)
    assert any(x["key"] is not None for x in rows)


def test_popular_keys_and_families(spark, monkeypatch):
    """A family of near copies in many blocks, a passage that all share, and a set without id that joins two others."""
    monkeypatch.setattr(nearsets, "BLOCK_TOKENS", 900)
    monkeypatch.setattr(nearsets, "POPULAR", 4)
    r = random.Random(4)
    word = lambda: f"w{r.randint(0, 10**6)}"
    shared, family = [word() for _ in range(30)], [word() for _ in range(120)]
    rows = [(i, " ".join([*family[: i % 120], word(), *family[i % 120 + 1 :]])) for i in range(60)]
    rows += [(100 + i, " ".join([*shared, *(word() for _ in range(90))])) for i in range(60)]
    bridge = [word() for _ in range(100)]
    rows += [(300, " ".join([word() for _ in range(4)] + bridge[4:])), (None, " ".join(bridge)), (301, " ".join(bridge[:-4] + [word() for _ in range(4)]))]
    rows += [(400, "one text of this id with words enough"), (400, "and quite another text of the same id here")]
    got = collections.Counter((x["doc_id"], x["n_shingles"], x["component_id"]) for x in nearsets.joined(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), 3, 90, 100).collect())
    sets = sets_by_hand(rows, 3)
    assert got == collections.Counter((i, len(s), c) for (i, s), c in zip(sets, components_by_hand(sets, 90, 100), strict=True))
    assert got[301, 98, 300] == 1 and sum(n for (_, _, c), n in got.items() if c == 0) == 60


def test_star_contraction(spark):
    r = random.Random(2)
    pairs = [(i, i + 1) for i in range(0, 60)] + [(100, x) for x in range(101, 130)] + [(r.randint(200, 240), r.randint(200, 240)) for _ in range(25)]
    got = {x["node"]: x["component"] for x in nearsets.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    up = {}
    for a, b in pairs * 70:
        m = min(up.get(a, a), up.get(b, b))
        up[a] = up[b] = m
    assert got == {x: m for x, m in up.items() if x != m}


# --- pipeline and queries


def test_pipeline_stages(spark, docs):
    import corpus_pipeline

    now = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = corpus_pipeline.written(stage(spark, now, SF), spark)
        assert now.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    ids = collections.Counter(r["doc_id"] for r in now.collect())
    assert 7 not in ids and 0 not in ids
    packed = corpus_pipeline.best_fit(spark, now, SF)
    assert collections.Counter(r["doc_id"] for r in packed.where("piece = 0").collect()) == ids
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(F.max("n")).first()[0] <= 2048
    assert corpus_pipeline.run(spark, SF).count() > 0


def test_pipeline_of_no_rows_and_clashing_names(spark, docs, empty):
    import corpus_pipeline

    for now in (empty, docs.limit(25)):
        names = now.columns
        for name, stage in corpus_pipeline.STAGES:
            assert now.columns == names, name
            now = corpus_pipeline.written(stage(spark, now, SF), spark)
        assert set(now.columns) >= {"doc_id", "sequence_id", "offset"}


def test_queries_equal_sql(spark):
    from kbforge.llm.queries import ORACLES, QUERIES

    c = duckdb.connect()
    for t in ("documents", "pages", "conversations", "embeddings"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    for name, sql in ORACLES.items():
        df = QUERIES[name](spark, SF)
        cols = sorted(df.columns)
        cur = c.execute(sql)
        at = [[x[0] for x in cur.description].index(k) for k in cols]
        assert sorted((tuple(r[k] for k in cols) for r in df.collect()), key=repr) == sorted((tuple(r[i] for i in at) for r in cur.fetchall()), key=repr), name
