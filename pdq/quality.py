"""Measures of rule sets: coverage, genuineness, broken share, overlap and determinism."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .plans.validate import Candidate


def coverage(rules: DataFrame, columns: list[str], side: str = "both") -> DataFrame:
    """Share of the attributes in any rule (side `rhs`: as a dependent)."""
    of = F.array("rhs") if side == "rhs" else F.array_append("lhs", F.col("rhs"))
    return rules.select(F.explode(of).alias("a")).distinct().agg(F.count("*").alias("covered"), F.lit(len(columns)).cast("bigint").alias("attributes"), (F.count("*") / F.lit(len(columns))).alias("coverage"))


def genuineness(rules: DataFrame) -> DataFrame:
    """Rules, their least, mean and greatest weight, and the share that doesn't hold."""
    return rules.agg(F.count("*").alias("rules"), F.min("omega").alias("least"), F.avg("omega").alias("mean"), F.max("omega").alias("most"), F.avg(1 - F.col("holds")).alias("broken_share"))


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Common rules of two sets and their Jaccard similarity."""
    a, b = a.select("lhs", "rhs").distinct(), b.select("lhs", "rhs").distinct()
    both, either = a.intersect(b).agg(F.count("*").alias("common")), a.union(b).distinct().agg(F.count("*").alias("total"))
    return both.join(F.broadcast(either), F.lit(True)).select("common", "total", (F.col("common") / F.col("total")).alias("jaccard"))


def fingerprint(df: DataFrame) -> tuple[int, int, int]:
    """Rows and two sums of their hashes: equal for equal results whatever the order, and repeated rows count each time."""
    rounded = [F.round(c, 9) if t == "double" else F.col(c) for c, t in df.dtypes]
    empty = [F.col(c).isNull() for c in df.columns]  # hashes skip NULLs
    sums = [F.coalesce(F.sum(F.xxhash64(F.lit(s), *rounded, *empty).cast("decimal(20,0)")), F.lit(0)).alias(f"s{s}") for s in (1, 2)]
    r = df.agg(F.count("*").alias("n"), *sums).first()
    return r["n"], int(r["s1"]), int(r["s2"])


def recall(found: list[Candidate], known: list[Candidate]) -> tuple[float, float]:
    """Recall of known rules and precision of the found ones."""
    common = len(set(found) & set(known))
    return common / max(len(set(known)), 1), common / max(len(set(found)), 1)
