"""URL filter: rules on host and path, and logistic regression on hashed character n-grams for the other URLs.

Everything is a DataFrame or SQL expression: n-grams come from `sequence` and `substring`, buckets from `xxhash64`, and a
gradient step is one aggregate of the labelled table to at most BUCKETS sums, which is all that the driver gets. It learns from a small labelled table of invented URLs (urltable.py) alone, never from the pages that it judges. Null and malformed URLs have an
empty host and path, and the model judges them by the n-grams of an empty text; rows that share an id are judged each. No rows give no rows.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, written
from .urltable import rows

BUCKETS, GRAMS, STEPS, RATE, RIDGE = 4096, (3, 4), 15, 1.0, 1.0
#: Host suffix, path prefix, verdict.
RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]


def parts(url: Column) -> tuple[Column, Column]:
    """Host (after the first ://, A-Z lower-cased) and path (up to ? or #); both empty without a ://."""
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url))).otherwise("")
    host = F.translate(F.regexp_extract(rest, r"(?s)\A([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(rest, r"(?s)\A[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """The longest fitting rule, host and path written together, and its verdict; of equal length, the longer host."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for domain, start, what in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), len(r[0]))):
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith(start)
        rule, verdict = F.when(fits, domain + start).otherwise(rule), F.when(fits, what).otherwise(verdict)
    return rule, verdict


def _bucket(mark: str, text: Column, n: int, buckets: int):
    return lambda i: F.pmod(F.xxhash64(F.lit(mark), F.substring(text, i, F.lit(n))), F.lit(buckets)).cast("int")


def features(host: Column, path: Column, buckets: int = BUCKETS, sizes: tuple[int, ...] = GRAMS) -> Column:
    """Distinct buckets of the n-grams of host and path, kept apart by a mark."""
    every = []
    for mark, part in (("h", host), ("p", path)):
        text = F.concat(F.lit("^"), part, F.lit("$"))
        for n in sizes:
            at = F.when(F.length(text) >= n, F.sequence(F.lit(1), F.length(text) - n + 1)).otherwise(F.array().cast("array<int>"))
            every.append(F.transform(at, _bucket(mark, text, n, buckets)))
    return F.array_distinct(F.concat(*every))


def margin(grams: Column, weights: list[float], intercept: float) -> Column:
    """Sum of the grams' weights, divided by the root of their number."""
    w = F.from_json(F.lit(json.dumps(weights)), "array<double>")  # a constant of BUCKETS numbers
    total = F.aggregate(grams, F.lit(0.0), lambda s, g: s + F.element_at(w, g + 1))
    return total / F.sqrt(F.greatest(F.size(grams), F.lit(1))) + F.lit(intercept)


def fit(labelled: DataFrame, buckets: int = BUCKETS, steps: int = STEPS, rate: float = RATE, ridge: float = RIDGE) -> tuple[list[float], float]:
    """Weights and intercept from a small table (url, label 0 or 1), by gradient steps that are scaled by each bucket's curvature."""
    host, path = parts(F.col("url"))
    known = written(labelled.filter(F.col("label").isNotNull()).select(features(host, path, buckets).alias("grams"), F.col("label").cast("double").alias("label")).coalesce(1), "urls")
    n, share = known.agg(F.count("*"), F.avg("label")).first()
    weights, intercept = [0.0] * buckets, 0.0
    if not n:
        return weights, intercept
    for _ in range(steps):
        p = 1 / (1 + F.exp(-margin(F.col("grams"), weights, intercept)))
        scale = 1 / F.sqrt(F.greatest(F.size("grams"), F.lit(1)))
        even = F.when(F.col("label") == 1, 0.5 / max(share, 1e-9)).otherwise(0.5 / max(1 - share, 1e-9))  # both classes weigh the same
        each = known.select(F.explode(F.concat("grams", F.array(F.lit(-1)))).alias("g"), (even * (p - F.col("label"))).alias("e"), (even * (p * (1 - p) + 0.02)).alias("c"), scale.alias("x"))
        x = F.when(F.col("g") < 0, 1.0).otherwise(F.col("x"))
        sums = each.groupBy("g").agg(F.sum(F.col("e") * x).alias("slope"), F.sum("c").alias("curve")).collect()  # at most a row for each bucket
        for r in sums:
            if r["g"] < 0:
                intercept -= rate * r["slope"] / (r["curve"] + ridge)
            else:  # all buckets of a row move together: by a row's norm, its curvature bounds that of each
                weights[r["g"]] -= rate * (r["slope"] + ridge * 0.01 * weights[r["g"]]) / (r["curve"] + ridge)
    return weights, intercept


def judge(pages: DataFrame, model: tuple[list[float], float], rules=RULES, buckets: int = BUCKETS) -> DataFrame:
    """page_id, host, path, rule, verdict, probability (that the model would block; null where a rule decides)."""
    host, path = parts(F.col("url"))
    split = pages.select("page_id", host.alias("host"), path.alias("path"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    p = F.when(verdict.isNull(), 1 / (1 + F.exp(-margin(features(F.col("host"), F.col("path"), buckets), *model))))
    scored = split.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("ruled"), p.alias("probability"))
    return scored.select("page_id", "host", "path", "rule", F.coalesce("ruled", F.when(F.col("probability") >= 0.5, "block").otherwise("allow")).alias("verdict"), "probability")


def labelled(spark: SparkSession) -> DataFrame:
    """The small labelled table (url, label) of urltable.py."""
    return spark.createDataFrame(rows(), "url string, label int")


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return judge(pages, fit(labelled(spark)))
