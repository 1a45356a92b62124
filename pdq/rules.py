"""Rule sets as DataFrames: measured partial dependencies, one row each."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import measures as M
from .plans.validate import Candidate, count

SCHEMA = "lhs array<string>, rhs string, lhs_size int, n bigint, k bigint, v bigint, rho double, pdep double, exp_pdep double, gpdep double, omega double, holds int"


def measure(df: DataFrame, rules: list[Candidate], strategy: str = "sets", nulls: str = "equal") -> DataFrame:
    """The rules (lhs, rhs) measured on df, in SCHEMA, from one counting pass; the dependents' marginals are counted beside them as rules without a determinant."""
    rules = [(tuple(sorted(lhs)), rhs) for lhs, rhs in rules]
    every = rules + [((), a) for a in sorted({a for _, a in rules})]
    got = count(df, every, strategy, nulls)
    return from_counts(got, every, len(rules))


def from_counts(counts: DataFrame, every: list[Candidate], n_rules: int, by: list[str] | None = None) -> DataFrame:
    """Rules in SCHEMA from counts by place in `every`, whose tail has each dependent without a determinant; `by`: columns that part the counts (variants, windows)."""
    by = by or []
    spark = counts.sparkSession
    names = F.broadcast(spark.createDataFrame([(i, list(lhs), rhs) for i, (lhs, rhs) in enumerate(every[:n_rules])], "id int, lhs array<string>, rhs string"))
    own = F.broadcast(spark.createDataFrame([(n_rules + i, rhs) for i, (_, rhs) in enumerate(every[n_rules:])], "id int, rhs string"))
    marginal = counts.join(own, "id").select(*by, "rhs", (1 - F.col("impurity") / F.col("n")).alias("pa"))
    out = counts.join(names, "id").join(marginal, [*by, "rhs"])
    n, k, v, h, pa = (F.col(c) for c in ("n", "k", "v", "impurity", "pa"))
    return out.select(
        *by, "lhs", "rhs", F.size("lhs").alias("lhs_size"), "n", "k", "v", M.rho(n, v).alias("rho"), M.pdep(n, h).alias("pdep"), M.expected_pdep(n, k, pa).alias("exp_pdep"),
        M.gpdep(n, k, h, pa).alias("gpdep"), M.omega(n, k, h, pa).alias("omega"), M.holds(v).alias("holds"),
    )


def names_of(rules: DataFrame) -> list[Candidate]:
    """Rules as (lhs, rhs); a rule set is small by definition."""
    return sorted((tuple(r["lhs"]), r["rhs"]) for r in rules.select("lhs", "rhs").collect())


def save(rules: DataFrame, path: str) -> None:
    rules.write.mode("overwrite").json(path)


def load(spark, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).json(path)
