"""Mixing documents to target weights of domains, by soft membership.

A classifier from a labelled table gives each document the posteriors of the domains: Gaussian naive Bayes on shares of characters that languages and
junk differ in, all counted by built-in functions. Then nonnegative rates are fitted, one a document, so that the expected tokens of the domains, the sum of rate * tokens *
posterior, meet the targets: least squares by projected gradient. The residual is measured in the metric of the posteriors' second moments, in which a
step of 1 is safe, so few steps are needed; a step's gradient is one aggregate of a narrow table to as many sums as domains, and a rate is an
expression over the steps before, so no state is written. All is DataFrame or SQL expressions.

Null and empty texts have no tokens and rate 1; without labelled documents there is one domain, and every rate is 1.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, written

#: Characters (in lower and upper case alike) whose shares tell languages and junk apart.
MARKS = ["e", "n", "t", "th", "ch", "ou", "os", "é", "è", "ü", "ä", "ñ", "í", "ó", "!", "#", "$", "%", "|", ",", "T", "E"]
MAX_LABELLED, STEPS, FLOOR = 20_000, 12, 1e-3


def features(text: Column) -> Column:
    """Shares of MARKS in the bytes of a text, as roots, and the mean length of a word on a log scale."""
    n = F.greatest(F.octet_length(text), F.lit(1))
    shares = [F.sqrt((F.octet_length(text) - F.octet_length(F.replace(text, F.lit(m), F.lit("")))) / n) for m in MARKS]
    blanks = F.octet_length(text) - F.octet_length(F.replace(text, F.lit(" "), F.lit("")))
    return F.array(*shares, F.log1p(n / (blanks + 1)) / 4)


def tokens(text: Column) -> Column:
    """Words, runs of characters other than blanks and \\x09-\\x0D."""
    return F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("double")


def fit_classifier(labelled: DataFrame) -> tuple[list[str], list[dict]]:
    """labelled: text, domain. Domains in order and, for each, its share, means and variances; a row for each domain reaches the driver."""
    rows = labelled.filter("text is not null and text <> '' and domain is not null").select("domain", features(F.col("text")).alias("x"))
    size = len(MARKS) + 1
    stats = [f(F.col("x")[i]).alias(f"{n}{i}") for i in range(size) for n, f in (("m", F.avg), ("v", F.var_pop))]
    found = sorted(rows.groupBy("domain").agg(F.count("*").alias("n"), *stats).collect(), key=lambda r: r["domain"])
    total = sum(r["n"] for r in found)
    model = [{"share": r["n"] / total, "mean": [r[f"m{i}"] for i in range(size)], "var": [r[f"v{i}"] + FLOOR for i in range(size)]} for r in found]
    return [r["domain"] for r in found], model


def with_posteriors(df: DataFrame, text: str, model: list[dict], temper: float = 0.5) -> DataFrame:
    """Adds `tokens` and `p`, the posterior of each domain; `temper` weakens the evidence of characters that aren't independent.

    Each step is a projection of its own that later ones refer to more than once, so Catalyst keeps them apart and nothing is computed twice.
    """
    own = [F.col(f"`{c}`") for c in df.columns]
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    if not model:
        return df.select(*own, tokens(body).alias("tokens"), F.array(F.lit(1.0)).alias("p"))
    logs = []
    for d in model:
        total = F.lit(math.log(d["share"]) - temper * 0.5 * sum(math.log(v) for v in d["var"]))
        for i, (m, v) in enumerate(zip(d["mean"], d["var"], strict=True)):
            total = total - (F.col("__x")[i] - F.lit(m)) * (F.col("__x")[i] - F.lit(m)) * F.lit(temper * 0.5 / v)
        logs.append(total)
    out = df.select(*own, tokens(body).alias("tokens"), features(body).alias("__x"))
    out = out.select(*own, "tokens", F.array(*logs).alias("__l")).select(*own, "tokens", "__l", F.array_max("__l").alias("__top"))
    out = out.select(*own, "tokens", F.array(*[F.exp(F.col("__l")[i] - F.col("__top")) for i in range(len(model))]).alias("__o"))
    total = sum((F.col("__o")[i] for i in range(len(model))), F.lit(0.0))
    out = out.select(*own, "tokens", "__o", total.alias("__s"))
    p = F.array(*[F.col("__o")[i] / F.col("__s") for i in range(len(model))])
    # a generator of one row: filters on what follows aren't pushed below it, where they would hold these expressions many times over
    return out.select(*own, F.inline(F.array(F.struct("tokens", p.alias("p")))))


def solve(a: list[list[float]], b: list[float]) -> list[float]:
    """Solution of a small symmetric system (Gauss with pivoting)."""
    n = len(b)
    m = [[*row, y] for row, y in zip(a, b, strict=True)]
    for i in range(n):
        p = max(range(i, n), key=lambda r: abs(m[r][i]))
        m[i], m[p] = m[p], m[i]
        for r in range(n):
            if r != i and m[i][i]:
                f = m[r][i] / m[i][i]
                m[r] = [x - f * y for x, y in zip(m[r], m[i], strict=True)]
    return [m[i][n] / m[i][i] if m[i][i] else 0.0 for i in range(n)]


def fit_rates(members: DataFrame, targets: list[float], steps: int = STEPS, tolerance: float = 1e-6) -> tuple[Column, list[float], list[float]]:
    """members: tokens, p (posteriors). The rate as an expression of p, the expected tokens of the domains that it gives, and the targets in tokens."""
    k = len(targets)
    p = [F.col("p")[i] for i in range(k)]
    moment = members.agg(F.sum("tokens").alias("all"), *[F.sum(F.col("tokens") * p[i] * p[j]).alias(f"m{i}_{j}") for i in range(k) for j in range(i, k)]).first()
    total = moment["all"] or 0.0
    goal = [t / sum(targets) * total for t in targets]
    rate = F.lit(1.0)
    if not total:
        return rate, [0.0] * k, goal
    metric = [[moment[f"m{min(i, j)}_{max(i, j)}"] + (1e-9 * total if i == j else 0.0) for j in range(k)] for i in range(k)]
    expected = goal
    for step in range(steps + 1):
        got = members.select("p", (rate * F.col("tokens")).alias("r")).agg(*[F.sum(F.col("r") * p[i]).alias(f"s{i}") for i in range(k)]).first()
        expected = [got[f"s{i}"] for i in range(k)]
        gap = [e - g for e, g in zip(expected, goal, strict=True)]
        if step == steps or max(map(abs, gap)) <= tolerance * total:
            break
        y = solve(metric, gap)
        slope = F.lit(0.0)
        for i in range(k):
            slope = slope + p[i] * F.lit(y[i])
        rate = F.greatest(F.lit(0.0), rate - slope)
    return rate, expected, goal


def mix(docs: DataFrame, labelled: DataFrame, targets: dict[str, float] | None = None, key: str = "doc_id", text: str = "text", keep_only: bool = False) -> DataFrame:
    """doc_id, n_tokens, domain (the likeliest), p, rate and copies: the rate rounded up or down by a hash of the id, so that copies have the rate on average.

    targets: shares of the domains' tokens (equal shares, if none are given); domains that they lack get none. keep_only: instead, the documents' own columns with
    rate and copies, of those with a copy.
    """
    domains, model = fit_classifier(labelled)
    domains = domains or ["all"]
    want = [float((targets or dict.fromkeys(domains, 1.0)).get(d, 0.0)) for d in domains]
    want = want if sum(want) else [1.0] * len(domains)
    seed = F.xxhash64(F.col(f"`{key}`"), F.coalesce(F.col(f"`{text}`"), F.lit("")))
    narrow = with_posteriors(docs.select(F.col(f"`{key}`").alias("doc"), F.col(f"`{text}`").alias("body"), seed.alias("h")), "body", model)
    members = written(narrow.drop("body"), "members")
    rate, _, _ = fit_rates(members, want)
    rate = F.when(F.col("tokens") > 0, rate).otherwise(1.0)
    copies = F.floor(F.col("rate") + F.pmod("h", F.lit(1 << 20)) / F.lit(float(1 << 20))).cast("int")
    if keep_only:
        wanted = [c for c in docs.columns if c not in ("rate", "copies")]
        again = with_posteriors(docs.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(wanted)], seed.alias("h")), f"c{wanted.index(text)}", model)
        out = again.select(*[f"c{i}" for i in range(len(wanted))], "h", rate.alias("rate"))
        return out.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(wanted)], "rate", copies.alias("copies")).filter("copies > 0")
    best = F.element_at(F.array(*map(F.lit, domains)), F.array_position(F.col("p"), F.array_max("p")).cast("int"))
    rated = members.select(F.col("doc").alias(key), F.col("tokens").cast("bigint").alias("n_tokens"), best.alias("domain"), "p", rate.alias("rate"), "h")
    return rated.select(key, "n_tokens", "domain", "p", "rate", copies.alias("copies"))


def labelled_domains(docs: DataFrame, labels: DataFrame, most: int = MAX_LABELLED) -> DataFrame:
    """(text, domain) of labelled documents: language and quality, as "en-1"; at most about `most` of them, chosen by a hash of the id."""
    known = labels.filter("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    n = known.count()
    chosen = known.filter(F.pmod(F.xxhash64(F.lit(3), "doc_id"), F.lit(1 << 30)) < int(min(1.0, most / max(n, 1)) * (1 << 30)))
    return docs.join(F.broadcast(chosen), "doc_id").filter("lang is not null").select("text", F.concat_ws("-", "lang", "quality").alias("domain"))


#: Shares of tokens that the query and the pipeline aim at.
TARGETS = {"en-1": 0.45, "de-1": 0.2, "fr-1": 0.2, "es-1": 0.1, "en-0": 0.02, "de-0": 0.01, "fr-0": 0.01, "es-0": 0.01}


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return mix(docs, labelled_domains(docs, labels), TARGETS)
