"""Sampling record pairs inside classes, to estimate errors and to reject candidates before counting them."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Records for each part of a class.
CLASS_PART = 1_000_000


def pairs(df: DataFrame, lhs: list[str], columns: list[str], rid: list[str], seed: int = 0, disjoint: bool = True, order_by_key: bool = False, salts: int = 1) -> DataFrame:
    """Pairs of neighbours in each class of lhs, ordered by a hash of the record id (or the id itself), as agree masks: bit i is set where columns[i] agree.

    disjoint: records 1-2, 3-4 and so on, so that each violating pair shows a violator of its own; else 1-2, 2-3 and so on.
    salts: parts that a class is dealt into by the hash of the id, so that a class that holds most of a large table isn't sorted by one task.
    """
    order = [F.col(c) for c in rid] if order_by_key else [F.xxhash64(F.lit(seed), *rid), *map(F.col, rid)]
    part = [F.pmod(F.xxhash64(F.lit(seed + 1), *rid), F.lit(salts))] if salts > 1 else []
    w = Window.partitionBy(*lhs, *part).orderBy(*order)
    row = F.struct(*columns)
    seen = df.select(*dict.fromkeys([*lhs, *columns, *rid])).withColumn("_next", F.lead(row).over(w)).withColumn("_i", F.row_number().over(w))
    seen = seen.filter(F.col("_next").isNotNull() & ((F.col("_i") % 2 == 1) if disjoint else F.lit(True)))
    mask = F.lit(0).cast("bigint")
    for i, c in enumerate(columns):
        mask = mask.bitwiseOR(F.when(F.col(c).eqNullSafe(F.col("_next")[c]), F.lit(1 << i)).otherwise(F.lit(0)).cast("bigint"))
    return seen.select(mask.alias("agree"))


def histogram(sampled: DataFrame) -> dict[int, int]:
    """Pairs of each agree mask; at most 2 to the number of columns, and no more than the sampled pairs."""
    return {r["agree"]: r["count"] for r in sampled.groupBy("agree").count().collect()}


def histograms(df: DataFrame, attributes: list[str], columns: list[str], rid: list[str], seed: int = 0, n: int = 0) -> list[dict[int, int]]:
    """Histograms of disjoint pairs from the classes of each single attribute, in one job."""
    each = [pairs(df, [a], columns, rid, seed, salts=max(1, n // CLASS_PART)).withColumn("of", F.lit(i)) for i, a in enumerate(attributes)]
    if not each:
        return []
    out: list[dict[int, int]] = [{} for _ in each]
    for r in reduce(DataFrame.unionByName, each).groupBy("of", "agree").count().collect():
        out[r["of"]][r["agree"]] = r["count"]
    return out


def estimate(hist: dict[int, int], lhs: int, rhs: int) -> float | None:
    """Share of the pairs that agree on lhs (a mask) but not on rhs (a place); None without such pairs."""
    agree = sum(c for m, c in hist.items() if m & lhs == lhs)
    return sum(c for m, c in hist.items() if m & lhs == lhs and not m >> rhs & 1) / agree if agree else None


def degree(error: float) -> float:
    """The share of records that hold a class's most frequent value, from the share of pairs within classes that differ: exact for classes of two values, else too high by less than error / 2."""
    return max(1 - error, (1 + math.sqrt(max(0.0, 1 - 2 * error))) / 2)


def prune(candidates: set[tuple[int, int]], hist: dict[int, int], v_max: int, mode: str = "sound", tolerance: float = 0.5) -> set[tuple[int, int]]:
    """Candidates that the sample doesn't reject. sound: pairs are disjoint, and more violating ones than v_max prove it;
    estimate: the share of violating pairs exceeds the tolerance, which may be wrong."""
    if mode == "sound":
        return {(x, a) for x, a in candidates if sum(c for m, c in hist.items() if m & x == x and not m >> a & 1) <= v_max}
    return {(x, a) for x, a in candidates if (e := estimate(hist, x, a)) is None or e <= tolerance}
