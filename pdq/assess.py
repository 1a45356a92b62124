"""A relation's whole assessment, comparison of assessments, and stored rules on other data."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import explain, score, selection
from .discovery import discover
from .rules import measure, names_of
from .sources.relations import Relation


@dataclass
class Assessment:
    """Scores at once; explanations when they are asked for."""

    relation: Relation
    rules: DataFrame
    strict: float | None
    graded: float | None
    status: str

    def deficits(self) -> DataFrame:
        return explain.rules(self.rules)

    def broken(self) -> list:
        return names_of(self.rules.filter("holds = 0"))

    def classes(self) -> DataFrame:
        return explain.classes(self.relation.df, self.broken())

    def records(self) -> DataFrame:
        return explain.records(self.relation.df, self.broken(), list(self.relation.rid))


def assess(relation: Relation, rho_min=0.95, max_lhs: int | None = None, mode: str = "best_per_rhs", **options) -> Assessment:
    found = discover(relation.df, list(relation.columns), rho_min, max_lhs, rid=list(relation.rid) or None, early_stop=mode == "best_per_rhs", **options)
    rules = selection.select(found, mode)
    s = score.scores(rules).first()
    return Assessment(relation, rules, s["strict"], s["graded"], s["status"])


def evaluate(df: DataFrame, rules, strategy: str = "sets") -> DataFrame:
    """A stored rule set (a list or DataFrame) measured on new data."""
    return measure(df, names_of(rules) if isinstance(rules, DataFrame) else rules, strategy)


def compare(before: DataFrame, after: DataFrame) -> DataFrame:
    """Rules of two measured sets side by side: weights, violators and the change of delta; a rule that one lacks has NULLs there."""
    a, b = (explain.rules(r).select("lhs", "rhs", *[F.col(c).alias(f"{c}_{n}") for c in ("omega", "v", "delta")]) for r, n in ((before, "before"), (after, "after")))
    return a.join(b, ["lhs", "rhs"], "full").withColumn("delta_change", F.coalesce("delta_after", F.lit(0.0)) - F.coalesce("delta_before", F.lit(0.0)))


def rank_sources(measured: dict[str, DataFrame]) -> DataFrame:
    """Scores of several measured rule sets, the best first."""
    out = reduce(DataFrame.unionByName, [score.scores(r).withColumn("source", F.lit(n)) for n, r in sorted(measured.items())])
    return out.orderBy(F.col("strict").desc_nulls_last(), F.col("graded").desc_nulls_last(), "source")
