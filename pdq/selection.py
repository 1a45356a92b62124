"""Choosing rules among the discovered: by default the most genuine determinant of each dependent."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ordering() -> list:
    """Weight, then fewer attributes, then holding degree, then names: the choice is deterministic."""
    return [F.round("omega", 12).desc(), F.col("lhs_size").asc(), F.round("rho", 12).desc(), F.array_join("lhs", ",").asc()]


def ranked(rules: DataFrame) -> DataFrame:
    """Adds `choice`, the rank of a rule among those of its dependent; a rule set is small."""
    return rules.withColumn("choice", F.row_number().over(Window.partitionBy("rhs").orderBy(*ordering())))


def select(rules: DataFrame, mode: str = "best_per_rhs", top: int = 1, min_omega: float | None = None, min_support: int | None = None, drop_keys: bool = False) -> DataFrame:
    """mode: best_per_rhs, top_k (the `top` best of each dependent) or all; then the filters. Support counts records beyond the first of each class (n - k)."""
    if mode not in ("best_per_rhs", "top_k", "all"):
        raise ValueError(mode)
    out = rules
    if drop_keys:
        out = out.filter("k < n")
    if min_omega is not None:
        out = out.filter(F.col("omega") >= min_omega)
    if min_support is not None:
        out = out.filter(F.col("n") - F.col("k") >= min_support)
    if mode == "all":
        return out
    return ranked(out).filter(F.col("choice") <= (1 if mode == "best_per_rhs" else top)).drop("choice")


def best_per_rhs(rules: DataFrame) -> DataFrame:
    return select(rules)
