"""Other consistency metrics over the same measured rules, for comparison."""

from __future__ import annotations

import math
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .packaging import ship
from .plans.validate import Candidate


def rule_metrics(rules: DataFrame, by: list[str] | None = None, expected: float = 1.0) -> DataFrame:
    """All metrics that need only rules and violators, one row (or one for each value of `by`):

    ratio_rule       share of rules that hold (also the valid share, and the simple ratio over rules)
    ratio_tuple      1 - violators / (records * rules)
    valid_pct        the valid share in per cent
    valid_weighted   share of holding rules among those with a weight
    valid_weight_sum weight of holding rules / number of rules
    reciprocal       1 / (1 + broken rules); reciprocal_weighted sums their weights
    probability      least p-value of the rules' satisfied records against binomial(n, expected): with expected = 1, 1 if all hold, else 0; below 1, the probability of no more of them
    probability_mean the mean of these p-values
    mean_weight, mean_weight_broken, mean_gain (raw gpdep)
    """
    r, w = F.col("holds"), F.col("omega")
    p = r.cast("double")
    if expected < 1:
        ship(rules.sparkSession)
        rules = rules.withColumn("_p", lower_tail(expected)("n", "v"))
        p = F.col("_p")
    return rules.groupBy(*(by or [])).agg(
        F.avg(r).alias("ratio_rule"), (1 - F.sum("v") / F.sum("n")).alias("ratio_tuple"), (100 * F.avg(r)).alias("valid_pct"), F.avg(F.when(w > 0, r)).alias("valid_weighted"),
        (F.sum(w * r) / F.count("*")).alias("valid_weight_sum"), (1 / (1 + F.sum(1 - r))).alias("reciprocal"), (1 / (1 + F.sum(w * (1 - r)))).alias("reciprocal_weighted"),
        F.min(p).alias("probability"), F.avg(p).alias("probability_mean"), F.avg(w).alias("mean_weight"), F.avg(F.when(r == 0, w)).alias("mean_weight_broken"), F.avg("gpdep").alias("mean_gain"),
    )


def untouched_share(df: DataFrame, rules: list[Candidate], rid: list[str]) -> DataFrame:
    """Simple ratio over records: share of records that violate no rule."""
    from .explain import records

    bad = records(df, rules, rid).select("rid").distinct().agg(F.count("*").alias("bad"))
    return df.agg(F.count("*").alias("n")).join(F.broadcast(bad), F.lit(True)).select("n", "bad", (1 - F.col("bad") / F.col("n")).alias("ratio_any"))


def record_reciprocal(df: DataFrame, rules: list[Candidate], rid: list[str]) -> DataFrame:
    """Reciprocal metric over records: the mean of 1 / (1 + rules that a record violates)."""
    from .explain import records

    per = records(df, rules, rid).groupBy("rid").agg(F.count("*").alias("broken"))
    lost = per.agg(F.coalesce(F.sum(1 - 1 / (1 + F.col("broken"))), F.lit(0.0)).alias("lost"))
    return df.agg(F.count("*").alias("n")).join(F.broadcast(lost), F.lit(True)).select("n", (1 - F.col("lost") / F.col("n")).alias("reciprocal_record"))


def at_most(n: int, s: int, p: float) -> float:
    """P(S <= s) for S of binomial(n, p), 0 < p < 1, as a regularised incomplete beta function by its continued fraction: some hundred steps, whatever n is."""
    if s >= n:
        return 1.0
    if s < 0:
        return 0.0
    a, b, x = n - s, s + 1, 1 - p
    if x > (a + 1) / (a + b + 2):
        return 1 - _beta(b, a, 1 - x)
    return _beta(a, b, x)


def _beta(a: float, b: float, x: float) -> float:
    tiny = 1e-300
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    f, c, d = 1.0, 1.0, 0.0
    for i in range(100_000):
        m = i // 2
        if not i:
            step = 1.0
        elif i % 2 == 0:
            step = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        else:
            step = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d = 1 + step * d
        d = 1 / (d if abs(d) > tiny else tiny)
        c = 1 + step / c
        c = c if abs(c) > tiny else tiny
        f *= c * d
        if abs(1 - c * d) < 1e-14:
            break
    return min(1.0, max(0.0, front * (f - 1)))


def lower_tail(p: float):
    """A column function of n and v: the probability that no more than n - v records satisfy a rule that each satisfies with probability p. For rule sets, which are small."""

    @F.pandas_udf("double")
    def tail(n: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series([at_most(int(a), int(a) - int(b), p) for a, b in zip(n, v, strict=True)], dtype="float64")

    return tail


def p_value(n: int, satisfied: int, p: float) -> float:
    """Two-sided p-value of `satisfied` among n under binomial(n, p): twice the lesser tail, at most 1."""
    if p >= 1.0:
        return 1.0 if satisfied == n else 0.0
    return min(1.0, 2 * min(at_most(n, satisfied, p), 1 - at_most(n, satisfied - 1, p)))


def p_values(rules: DataFrame, expected: dict[Candidate, float], how: str = "min") -> float | None:
    """Probability-based metric with an expected degree for each rule, aggregated by min, mean or product; the rule set is small."""
    values = [p_value(r["n"], r["n"] - r["v"], expected.get((tuple(r["lhs"]), r["rhs"]), 1.0)) for r in rules.select("lhs", "rhs", "n", "v").collect()]
    if not values:
        return None
    return {"min": min(values), "mean": math.fsum(values) / len(values), "product": reduce(lambda a, b: a * b, values)}[how]
