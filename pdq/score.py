"""Scores of a rule set: weighted shares of exactly holding rules, and of the degrees to which rules hold."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WEIGHTS = {"omega": F.col, "gpdep": F.col, "rho": F.col, "one": lambda _: F.lit(1.0)}


def weight_of(name: str) -> Column:
    if name not in WEIGHTS:
        raise ValueError(name)
    return F.greatest(WEIGHTS[name](name), F.lit(0.0))


def scores(rules: DataFrame, weight: str = "omega", by: list[str] | None = None) -> DataFrame:
    """rules, weight_sum, strict, graded and status: ok, no_weight (all weights 0) or no_rules; without weight the scores are NULL, never 0 or 1."""
    w = weight_of(weight)
    out = rules.groupBy(*(by or [])).agg(F.count("*").alias("rules"), F.coalesce(F.sum(w), F.lit(0.0)).alias("weight_sum"), F.sum(w * F.col("holds")).alias("a"), F.sum(w * F.col("rho")).alias("b"))
    some = F.col("weight_sum") > 0
    status = F.when(F.col("rules") == 0, "no_rules").when(~some, "no_weight").otherwise("ok")
    return out.select(*(by or []), "rules", "weight_sum", F.when(some, F.col("a") / F.col("weight_sum")).alias("strict"), F.when(some, F.col("b") / F.col("weight_sum")).alias("graded"), status.alias("status"))


def strict(rules: DataFrame, weight: str = "omega") -> float | None:
    return scores(rules, weight).first()["strict"]


def graded(rules: DataFrame, weight: str = "omega") -> float | None:
    return scores(rules, weight).first()["graded"]
