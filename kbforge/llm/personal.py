"""Personal data: fixed base patterns, and spans that weakly supervised labelers add.

The base finds e-mail addresses, IP addresses, payment cards and international phone numbers by pattern
and check. Beside these, wide patterns propose candidates: long mixed strings (secrets) and numbers laid out
like national phone numbers. Labelers vote on each candidate: its shape (regex), a word list before it
(gazetteer), and what surrounds it (context). Expectation-maximisation over the counts of vote patterns
estimates how reliable each labeler is, with no labels; a logistic classifier of the span itself (its length, signs and
neighbours) and of the votes, trained on the resulting probabilities, decides which candidates become spans. There are at most
2^VOTES patterns of votes and 14,400 of features a kind, so what comes to the driver (counts of patterns) is bounded whatever the
corpus. Everything that touches a row is a built-in function.

Positions: the pieces that a pattern leaves between its matches give the lengths before each match.

Defined cases: a null or empty text has no spans; a candidate that overlaps a base span is dropped; rows
that repeat are judged each; an empty table gives none; only doc_id and text are read. Offsets count code points.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kbforge.llm.tables import written

#: Kinds in order: those of the base, then what only the method finds.
KINDS = ("email", "ip", "card", "phone", "secret")
# Patterns of the base. \G and the look-behinds only spare starts that can't match.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"
IP = r"(?<![0-9])[0-9]++\.[0-9]+\.[0-9]+\.[0-9]+"
CARD = r"[0-9](?:[ -]?[0-9]){13,}+"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
_OCTET = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
_IP_WHOLE = rf"^{_OCTET}\.{_OCTET}\.{_OCTET}\.{_OCTET}$"
#: A separator that doesn't join two digits ends a card number.
_LOOSE = r"(?<![0-9])[ -]|[ -](?![0-9])"
# Candidates of the method.
SECRET = r"[A-Za-z0-9_+/-]{16,}+"
LOCAL = r"\(?[0-9][ ().0-9-]{8,}[0-9]"
VOTES = 5
_SECRET_WORDS = "token|secret|api[_ -]?key|access[_ -]?key|private[_ -]?key|passw(?:or)?d|pwd|credential|bearer|auth|contraseña|passwort|schlüssel|mot de passe|clave|jeton"
_PHONE_WORDS = "tel|tél|phone|téléphone|telefon|teléfono|mobile|cell|handy|móvil|fax|call|whatsapp|appel|rufen|llam"
#: Prior means of a vote given a true span and given none, and their weight in rows.
PRIOR_TRUE, PRIOR_FALSE, PRIOR = 0.8, 0.15, 4.0


def _spans(pieces: str, found: str) -> Column:
    """start, end, m (the match) and left, right (the pieces beside it) of every match."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,m:string,left:string,right:string>>").alias("out"))

    def step(a: Column, i: Column) -> Column:
        m, before = F.element_at(found, i), F.element_at(pieces, i)
        begin = a["at"] + F.length(before)
        end = begin + F.length(m)
        one = F.struct(begin.alias("start"), end.alias("end"), m.alias("m"), F.right(before, F.lit(40)).alias("left"), F.left(F.element_at(pieces, i + 1), F.lit(4)).alias("right"))
        return F.struct(end.alias("at"), F.array_append(a["out"], one).alias("out"))

    return F.when(F.size(found) > 0, F.aggregate(F.sequence(F.lit(1), F.size(found)), start, step)["out"]).otherwise(start["out"])


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _luhn(m: Column) -> Column:
    """Whether the digits of m pass the Luhn check."""
    d = F.reverse(_digits(m))
    values = F.transform(F.sequence(F.lit(1), F.length(d)), lambda i: F.struct(i.alias("i"), F.substring(d, i, F.lit(1)).cast("int").alias("v")))
    total = F.aggregate(values, F.lit(0), lambda a, x: a + F.when(x["i"] % 2 == 1, x["v"]).when(x["v"] > 4, 2 * x["v"] - 9).otherwise(2 * x["v"]))
    return total % 10 == 0


def _count_in(m: Column, low: int, high: int) -> Column:
    return F.length(_digits(m)).between(low, high)


def _base_checks() -> dict[str, object]:
    return {
        "email": lambda x: F.lit(True),
        "ip": lambda x: x["m"].rlike(_IP_WHOLE),
        "card": lambda x: F.when(_count_in(x["m"], 14, 19), _luhn(x["m"])).otherwise(False),
        "phone": lambda x: _count_in(x["m"], 10, 15),
    }


def _vote(*marks: Column) -> Column:
    return F.concat(*[F.when(F.coalesce(c, F.lit(False)), "1").otherwise("0") for c in marks])


#: How many values each feature of a span has.
VALUES = (5, 5, 2, 2, 2, 6, 6)


def _beside(c: Column) -> Column:
    """What stands beside a span: nothing, white space, a quote, an assignment or bracket, a letter or digit, or else."""
    return F.when(c == "", "0").when(c.rlike(r"^\s$"), "1").when(c.rlike("^[\"'`]$"), "2").when(c.rlike(r"^[=:(\[<]$"), "3").when(c.rlike(r"^[\p{L}\p{N}]$"), "4").otherwise("5")


def _features(x: Column) -> Column:
    """A candidate's own shape and neighbours, a digit for each: length, share of digits, lower case, upper case, other signs, left, right."""
    m, n = x["m"], F.length(x["m"])
    size = F.when(n < 16, "0").when(n < 24, "1").when(n < 32, "2").when(n < 48, "3").otherwise("4")
    digits = F.least(F.floor(4 * F.length(_digits(m)) / n), F.lit(4)).cast("string")
    return F.concat(size, digits, _vote(m.rlike("[a-z]"), m.rlike("[A-Z]"), m.rlike("[^A-Za-z0-9]")), _beside(F.right(x["left"], F.lit(1))), _beside(F.left(x["right"], F.lit(1))))


def _secret_votes(x: Column) -> Column:
    m, left = x["m"], F.lower(x["left"])
    return _vote(
        m.rlike(r"^(?:[0-9a-f]{32,}|[0-9A-F]{32,}|AKIA[0-9A-Z]{16}|(?:sk|pk|ghp|gho|xox[abp])[_-][A-Za-z0-9_-]{16,}|eyJ[A-Za-z0-9_-]{16,})$"),
        left.rlike(rf"(?:{_SECRET_WORDS})[^a-z]{{0,8}}$"),
        left.rlike(r"[=:]\s*[\"'`]?$"),
        x["right"].rlike("^[\"'`;]"),
        (F.length(_digits(m)) >= 6) & (F.length(m) >= 20),
    )


def _phone_votes(x: Column) -> Column:
    m, left = x["m"], F.lower(x["left"])
    return _vote(
        m.rlike(r"^(?:\([0-9]{2,4}\)[ -]?|[0-9]{2,4}[ .-])[0-9]{3,4}[ .-][0-9]{3,4}$|^0[0-9](?:[ .-][0-9]{2}){4}$"),
        left.rlike(rf"(?:{_PHONE_WORDS})[a-zé]*[^a-z0-9]{{0,8}}$"),
        left.rlike(r"[:(]\s*$|(?:^|\n)\s*$"),
        m.rlike("^[(0]"),
        ~x["right"].rlike("^[A-Za-z0-9]") & m.rlike("[ .)-].*[ .-]"),
    )


def found(docs: DataFrame) -> DataFrame:
    """doc_id, base (start, rank, end of the base spans) and cands (start, end, kind, votes and features of the candidates)."""
    t = docs.select(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("t"))
    has_digit, has_at, has_plus = F.col("t").rlike("[0-9]"), F.contains("t", F.lit("@")), F.contains("t", F.lit("+"))
    none = F.array().cast("array<string>")
    t = t.withColumns({"d": has_digit, "a": has_at, "p": has_plus})
    # a card number is a whole run of digits with single separators; shorter runs needn't be found
    t = t.withColumn("flat", F.when(F.col("d"), F.regexp_replace("t", _LOOSE, "\n")).otherwise(""))
    sought = {"email": ("t", EMAIL, F.col("a")), "ip": ("t", IP, F.col("d")), "card": ("flat", CARD, F.col("d")), "phone": ("t", PHONE, F.col("p")), "secret": ("t", SECRET, F.col("d")), "local": ("t", LOCAL, F.col("d"))}
    cut = t.select(
        "doc_id",
        *[F.when(on, F.regexp_extract_all(c, F.lit(rx), 0)).otherwise(none).alias(f"{k}_m") for k, (c, rx, on) in sought.items()],
        *[F.when(on, F.split(c, rx, -1)).otherwise(none).alias(f"{k}_p") for k, (c, rx, on) in sought.items()],
    )
    at = cut.select("doc_id", *[_spans(f"{k}_p", f"{k}_m").alias(k) for k in sought])
    kept = at.select("doc_id", *[F.filter(k, f).alias(k) for k, f in _base_checks().items()], "secret", "local")
    ranked = lambda k, r: F.transform(k, lambda x: F.struct(x["start"].alias("start"), F.lit(r).alias("rank"), x["end"].alias("end")))
    base = F.concat(*[ranked(k, r) for r, k in enumerate(KINDS[:4])])
    with_base = kept.select("doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS[:4]], base.alias("base"), "secret", "local")
    free = lambda x: ~F.exists("base", lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"]))
    secret = F.filter("secret", lambda x: x["m"].rlike("[0-9]") & x["m"].rlike("[A-Za-z]") & free(x))
    local = F.filter("local", lambda x: _count_in(x["m"], 10, 15) & free(x))
    shaped = lambda c, rank, votes: F.transform(c, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), F.lit(rank).alias("rank"), votes(x).alias("votes"), _features(x).alias("features")))
    return with_base.select("doc_id", *[f"n_{k}" for k in KINDS[:4]], "base", F.concat(shaped(secret, 4, _secret_votes), shaped(local, 3, _phone_votes)).alias("cands"))


def reliabilities(patterns: dict[str, int], rounds: int = 100) -> tuple[float, list[float], list[float]]:
    """Share of true spans, and each labeler's rate of votes on true and on other candidates, by expectation-maximisation."""
    share, yes, no = 0.5, [PRIOR_TRUE] * VOTES, [PRIOR_FALSE] * VOTES
    total = sum(patterns.values())
    for _ in range(rounds if total else 0):
        post = {p: posterior(p, share, yes, no) for p in patterns}
        true = sum(n * post[p] for p, n in patterns.items())
        share = (true + PRIOR) / (total + 2 * PRIOR)
        for j in range(VOTES):
            hit = sum(n * post[p] for p, n in patterns.items() if p[j] == "1")
            miss = sum(n * (1 - post[p]) for p, n in patterns.items() if p[j] == "1")
            yes[j] = (hit + PRIOR * PRIOR_TRUE) / (true + PRIOR)
            no[j] = (miss + PRIOR * PRIOR_FALSE) / (total - true + PRIOR)
    return share, yes, no


def posterior(pattern: str, share: float, yes: list[float], no: list[float]) -> float:
    """Probability that a candidate with these votes is a true span."""
    a, b = math.log(share), math.log(1 - share)
    for v, y, n in zip(pattern, yes, no, strict=True):
        a += math.log(y if v == "1" else 1 - y)
        b += math.log(n if v == "1" else 1 - n)
    return 1 / (1 + math.exp(min(700.0, b - a)))


def classifier(patterns: dict[tuple[str, str], int], rounds: int = 300, ridge: float = 1e-3) -> list[list[float]]:
    """Bias, weight of each labeler, and weights of each feature's values: logistic regression of the labelers' joint
    probability on votes and features, over the patterns (votes, features) as often as they occur.

    Vote patterns that no candidate has count as one row each, so that the labelers' weights are defined for them too."""
    by_votes: dict[str, int] = {}
    for (votes, _), n in patterns.items():
        by_votes[votes] = by_votes.get(votes, 0) + n
    share, yes, no = reliabilities(by_votes)
    starts = [1 + VOTES]
    for size in VALUES:
        starts.append(starts[-1] + size)
    every = [*patterns, *((f"{i:0{VOTES}b}", "") for i in range(2**VOTES))]
    x = np.zeros((len(every), starts[-1]))
    for row, (votes, features) in zip(x, every, strict=True):
        row[0] = 1
        row[1 : 1 + VOTES] = [v == "1" for v in votes]
        for start, value in zip(starts, features):  # noqa: B905 (a row without features has none)
            row[start + int(value)] = 1
    weight = np.array([1 + math.log1p(patterns.get(p, 0)) for p in every])
    weight /= weight.sum()
    target = np.array([posterior(votes, share, yes, no) for votes, _ in every])
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-(x @ w)))
        gradient = x.T @ (weight * (p - target)) + ridge * w
        curve = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        step = np.linalg.solve(curve, gradient)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return [[float(w[0])], [float(v) for v in w[1 : 1 + VOTES]], *([float(v) for v in w[a:b]] for a, b in zip(starts, starts[1:], strict=False))]


def spans(docs: DataFrame) -> DataFrame:
    """doc_id, the counts of the base, and spans: all of base and method (kind, start, end, base) by start and kind."""
    seen = written(found(docs))
    counted = seen.select(F.explode("cands").alias("c")).groupBy("c.rank", "c.votes", "c.features").agg(F.count(F.lit(1)).alias("n")).collect()
    weights = {rank: classifier({(r["votes"], r["features"]): r["n"] for r in counted if r["rank"] == rank}) for rank in (3, 4)}

    def score(c: Column) -> Column:
        def of(w: list[list[float]]) -> Column:
            bias, votes, *values = w
            voted = sum((F.when(F.substring(c["votes"], j + 1, 1) == "1", F.lit(v)).otherwise(0.0) for j, v in enumerate(votes)), F.lit(bias[0]))
            return sum((F.element_at(F.array(*[F.lit(v) for v in own]), F.substring(c["features"], j + 1, 1).cast("int") + 1) for j, own in enumerate(values)), voted)

        return F.when(c["rank"] == 3, of(weights[3])).otherwise(of(weights[4]))

    more = F.transform(F.filter("cands", lambda c: score(c) > 0), lambda c: F.struct(c["start"].alias("start"), c["rank"].alias("rank"), c["end"].alias("end"), F.lit(False).alias("base")))
    fixed = F.transform("base", lambda b: F.struct(b["start"].alias("start"), b["rank"].alias("rank"), b["end"].alias("end"), F.lit(True).alias("base")))
    return seen.select("doc_id", *[f"n_{k}" for k in KINDS[:4]], F.array_sort(F.concat(fixed, more)).alias("spans"))


def joined(spans_: Column) -> Column:
    """kind:start:end of each span, by commas."""
    kinds = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans_, lambda s: F.concat_ws(":", F.element_at(kinds, s["rank"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")
