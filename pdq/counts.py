"""Counting: the additive contingency counts that every measure comes from."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def contingency(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """Records of each (X, A) value; partial counts are combined before the shuffle. NULLs agree with each other."""
    return df.groupBy(*lhs, rhs).agg(F.count("*").alias("c"))


def classes(cont: DataFrame, lhs: list[str]) -> DataFrame:
    """Per class of X: records, most frequent value's records, number of values, sum of squares."""
    square = F.col("c").cast("double") * F.col("c")
    return cont.groupBy(*lhs).agg(F.sum("c").alias("nx"), F.max("c").alias("mx"), F.count("*").alias("values"), F.sum(square).alias("s2"))


def summary(per_class: DataFrame) -> DataFrame:
    """One row: n, k, v, impurity."""
    pure = F.when(F.col("values") == 1, 0.0).otherwise(F.col("nx") - F.col("s2") / F.col("nx"))
    n = F.coalesce(F.sum("nx"), F.lit(0))
    return per_class.agg(n.alias("n"), F.count("*").alias("k"), (n - F.coalesce(F.sum("mx"), F.lit(0))).alias("v"), F.coalesce(F.sum(pure), F.lit(0.0)).alias("impurity"))


def merge(*counts: DataFrame) -> DataFrame:
    """Adds contingency counts of partitions, windows or signed cell changes; groups that vanish go."""
    every = counts[0]
    for more in counts[1:]:
        every = every.unionByName(more)
    keys = [c for c in every.columns if c != "c"]
    return every.groupBy(*keys).agg(F.sum("c").alias("c")).filter("c > 0")


def profile(df: DataFrame, columns: list[str], approximate: bool = False) -> DataFrame:
    """Per column: n, distinct values (NULL counts as one; approximate: by a sketch, without NULL), NULLs, records of the most frequent value (null if approximate).

    Exact: one pass of grouping sets, a set for each column, so only distinct values move.
    """
    if approximate:
        aggs = [F.struct(F.lit(c).alias("attribute"), F.count("*").alias("n"), F.approx_count_distinct(c).alias("distinct"), F.count_if(F.col(c).isNull()).alias("nulls"), F.lit(None).cast("bigint").alias("modal")) for c in columns]
        return df.agg(F.array(*aggs).alias("x")).select(F.inline("x"))
    names, columns = columns, [f"x{i}" for i in range(len(columns))]
    df = df.select(*[F.col(f"`{c}`").alias(x) for c, x in zip(names, columns, strict=True)])
    per = df.groupingSets([[F.col(c)] for c in columns], *columns).agg(F.count("*").alias("c"), F.grouping_id().alias("gid"))
    which = F.lit(None).cast("string")
    empty = F.lit(False)
    for i, c in enumerate(columns):
        mine = F.col("gid") == F.lit((1 << len(columns)) - 1 - (1 << (len(columns) - 1 - i)))
        which = F.when(mine, names[i]).otherwise(which)
        empty = empty | (mine & F.col(c).isNull())
    per = per.select(which.alias("attribute"), "c", empty.alias("empty"))
    return per.groupBy("attribute").agg(F.sum("c").alias("n"), F.count("*").alias("distinct"), F.sum(F.when(F.col("empty"), F.col("c")).otherwise(0)).alias("nulls"), F.max("c").alias("modal"))
