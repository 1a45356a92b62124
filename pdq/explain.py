"""Explanations of a score: which rules fail, how badly, and in which classes and records."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .plans.validate import Candidate

#: A class's histogram lists its most frequent values, up to so many; `values` says how many there are.
MOST_LISTED = 1000


def rules(rule_set: DataFrame, weight: str = "omega") -> DataFrame:
    """Adds delta (a rule's share of the score's deficit; all of them sum to 1 - score), rank and the running share of the deficit. NULL delta where all weights are 0."""
    every = Window.partitionBy(F.lit(0))  # a rule set is small
    w, total = F.col(weight), F.sum(weight).over(every)
    order = every.orderBy(F.col("delta").desc_nulls_last(), F.array_join("lhs", ",").asc(), F.col("rhs").asc())
    out = rule_set.withColumn("delta", F.when(total > 0, w * (1 - F.col("holds")) / total))
    return out.withColumn("rank", F.row_number().over(order)).withColumn("running", F.sum("delta").over(order.rowsBetween(Window.unboundedPreceding, 0)))


def _majority(df: DataFrame, lhs: tuple[str, ...], rhs: str, listed: bool = False) -> DataFrame:
    """Impure classes of a rule (_k0, _k1, ... their values): size, majority (of equal counts the smallest value, NULL last) and minority records; listed: the histogram of the most frequent values too."""
    keys = [f"_k{i}" for i in range(len(lhs))]
    counted = df.groupBy(*[F.col(f"`{c}`").alias(k) for c, k in zip(lhs, keys, strict=True)], F.col(f"`{rhs}`").alias("_a")).agg(F.count("*").alias("_c"))
    entry = F.struct((-F.col("_c")).alias("m"), F.col("_a").isNull().alias("none"), F.col("_a").alias("value"))
    more = []
    if listed:  # values beyond the limit are counted, but not gathered
        counted = counted.withColumn("_e", entry).withColumn("_i", F.row_number().over(Window.partitionBy(*keys).orderBy("_e")))
        more = [F.collect_list(F.when(F.col("_i") <= MOST_LISTED, F.col("_e"))).alias("all")]
    per = counted.groupBy(*keys).agg(F.sum("_c").alias("size"), F.count("*").alias("values"), F.min(entry).alias("top"), *more)
    return per.filter("values > 1").select(*keys, "size", "values", F.col("top.value").alias("majority"), (F.col("size") + F.col("top.m")).alias("minority"), *([F.array_sort("all").alias("all")] if listed else []))


def classes(df: DataFrame, rule_list: Iterable[Candidate]) -> DataFrame:
    """Impure classes of each rule: rule, class (its values), size, number of values, majority, minority and histogram, all as text."""
    out = []
    for lhs, rhs in rule_list:
        per = _majority(df, lhs, rhs, listed=True)
        text = lambda c: F.coalesce(c.cast("string"), F.lit("NULL"))
        out.append(per.select(
            F.lit(f"{','.join(lhs)}->{rhs}").alias("rule"), F.concat_ws("|", *[text(F.col(f"_k{i}")) for i in range(len(lhs))]).alias("class"), "size", "values", F.col("majority").cast("string").alias("majority"), "minority",
            F.array_join(F.transform("all", lambda e: F.concat(text(e["value"]), F.lit(":"), (-e["m"]).cast("string"))), ",").alias("histogram"),
        ))
    return reduce(DataFrame.unionByName, out)


def records(df: DataFrame, rule_list: Iterable[Candidate], rid: list[str]) -> DataFrame:
    """Violating records of each rule, those outside their class's majority: rule, the record's id, its value and the majority's (a suggestion for repair)."""
    out = []
    for lhs, rhs in rule_list:
        per = _majority(df, lhs, rhs).select(*[f"_k{i}" for i in range(len(lhs))], F.col("majority").alias("_majority"))  # AQE broadcasts them where they turn out to be few
        on = reduce(lambda a, b: a & b, [df[c].eqNullSafe(per[f"_k{i}"]) for i, c in enumerate(lhs)], F.lit(True))
        bad = df.join(per, on).filter(~F.col(rhs).eqNullSafe(F.col("_majority")))
        out.append(bad.select(F.lit(f"{','.join(lhs)}->{rhs}").alias("rule"), F.concat_ws("|", *[F.col(c).cast("string") for c in rid]).alias("rid"), F.col(rhs).cast("string").alias("value"), F.col("_majority").cast("string").alias("majority")))
    return reduce(DataFrame.unionByName, out)


def suggest(df: DataFrame, rule_list: Iterable[Candidate], rid: list[str]) -> DataFrame:
    """Repairs by majority: rule, rid, the value and what it would become."""
    return records(df, rule_list, rid).withColumnRenamed("majority", "suggested")
