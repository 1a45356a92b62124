"""A deterministic error generator: a record is dirty by its key, whatever the partitioning."""

from __future__ import annotations

import zlib
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .sources.relations import Relation
from .sources.storage import scratch


@dataclass(frozen=True)
class Spec:
    attribute: str
    error: str
    rate: float
    seed: int
    where: str | None = None


def dirty_by_key(rid: Column, rate: float, seed: int) -> Column:
    """Key arithmetic that other engines compute alike."""
    return F.pmod(rid.cast("bigint") * 7919 + F.lit(seed * 104729), F.lit(10000)) < F.lit(round(rate * 10000))


def dirty_by_hash(rid: list[str], rate: float, seed: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(seed), *rid), F.lit(1_000_000)) < F.lit(round(rate * 1_000_000))


def _edit(x: Column, h: Column, kind: str) -> Column:
    """One-character edits of a string at a place that h gives."""
    at = F.pmod(h, F.greatest(F.length(x), F.lit(1))).cast("int") + 1
    head, tail = F.substring(x, F.lit(1), at - 1), F.substring(x, at + 1, F.length(x))
    here = F.substring(x, at, F.lit(1))
    return {"typo_replace": F.concat(head, F.lit("#"), tail), "typo_delete": F.concat(head, tail), "typo_insert": F.concat(head, F.lit("#"), here, tail), "typo_swap": F.concat(head, F.substring(tail, F.lit(1), F.lit(1)), here, F.substring(tail, F.lit(2), F.length(tail)))}[kind]


#: Errors of text, of any column, of numbers, of dates; swaps take the next value of the column's ordered domain.
TEXT = ("typo", "typo_replace", "typo_delete", "typo_insert", "typo_swap", "upper", "blanks", "truncate", "extra_token", "encoding")
ANY = ("missing", "disguised", "swap", "new_label")
NUMBER = ("noise", "outlier", "sign", "unit", "rounding", "digit", "shift")
DATE = ("date_shift", "month_day")
ERRORS = TEXT + ANY + NUMBER + DATE


def changed(x: Column, error: str, kind: str, h: Column, amount: int = 1) -> Column:
    """The value after an error, with the column's type."""
    text = kind == "string"
    if error == "typo":
        return F.concat(x, F.lit("x"))
    if error.startswith("typo_"):
        return _edit(x, h, error)
    made = {
        "upper": lambda: F.upper(x), "blanks": lambda: F.concat(F.lit("  "), x, F.lit(" ")), "truncate": lambda: F.left(x, F.greatest(F.length(x) - 2, F.lit(1))), "extra_token": lambda: F.concat(x, F.lit(" extra")), "encoding": lambda: F.translate(x, "aeo", "âéö"),
        "missing": lambda: F.lit(None), "disguised": lambda: F.lit("N/A") if text else F.lit(-1), "new_label": lambda: F.lit("OTHER") if text else F.lit(999_999),
        "noise": lambda: x + F.pmod(h, F.lit(7)) - 3, "outlier": lambda: x * 1000 + 1, "sign": lambda: -x, "unit": lambda: x * 100, "rounding": lambda: F.round(x / 10) * 10, "digit": lambda: x + F.element_at(F.array(*map(F.lit, (1, 10, 100))), (F.pmod(h, F.lit(3)) + 1).cast("int")), "shift": lambda: x + amount,
        "date_shift": lambda: F.date_add(x, amount), "month_day": lambda: F.coalesce(F.try_make_timestamp(F.year(x), F.day(x), F.month(x), F.lit(0), F.lit(0), F.lit(0)).cast(kind), x),
    }
    return made[error]().cast(kind)


#: Values of a domain that one task may sort; larger ones are sorted by ranges.
ONE_SORT = 200_000


def domain(df: DataFrame, attribute: str) -> DataFrame:
    """Each value and the next one of the ordered domain, the first after the last.

    A large domain is dealt by ranges, written so that every value keeps its range; a range's last value is followed by the first of the next range, of which there is a row each.
    """
    return _domain(df, attribute)[0]


def _domain(df: DataFrame, attribute: str) -> tuple[DataFrame, bool]:
    """The domain, and whether it is small enough to be broadcast."""
    values = df.select(F.col(attribute).alias("_old")).filter("_old is not null").distinct()
    if values.limit(ONE_SORT + 1).count() <= ONE_SORT:
        w = Window.partitionBy(F.lit(0)).orderBy("_old")
        return F.broadcast(values.select("_old", F.coalesce(F.lead("_old").over(w), F.first("_old").over(w)).alias("_new"))), True
    spark, path = df.sparkSession, scratch(df.sparkSession)
    values.repartitionByRange("_old").withColumn("_range", F.spark_partition_id()).write.parquet(path)
    ranged = spark.read.parquet(path)
    every = Window.partitionBy(F.lit(0)).orderBy("_range")
    firsts = ranged.groupBy("_range").agg(F.min("_old").alias("_first"))
    after = firsts.select("_range", F.coalesce(F.lead("_first").over(every), F.first("_first").over(every)).alias("_after"))
    inside = Window.partitionBy("_range").orderBy("_old")
    return ranged.withColumn("_lead", F.lead("_old").over(inside)).join(F.broadcast(after), "_range").select("_old", F.coalesce("_lead", "_after").alias("_new")), False


def apply(df: DataFrame, spec: Spec, rid: list[str], by_key: bool = False, amount: int = 1) -> DataFrame:
    """df with the errors of one spec; by_key: the arithmetic choice by a single integer id."""
    a, kind = spec.attribute, dict(df.dtypes)[spec.attribute]
    dirty = dirty_by_key(F.col(rid[0]), spec.rate, spec.seed) if by_key else dirty_by_hash(rid, spec.rate, spec.seed)
    if spec.where:
        dirty = dirty & F.coalesce(F.expr(spec.where), F.lit(False))
    h = F.xxhash64(F.lit(spec.seed + 1), *rid)
    if spec.error == "swap":
        out = df.join(domain(df, a), df[a] == F.col("_old"), "left")
        return out.withColumn(a, F.when(dirty, F.col("_new")).otherwise(F.col(a))).drop("_old", "_new")
    return df.withColumn(a, F.when(dirty, changed(F.col(a), spec.error, kind, h, amount)).otherwise(F.col(a)))


def stages(df: DataFrame, specs: list[Spec], rid: list[str], by_key: bool = False) -> list[DataFrame]:
    """The clean table, then one more error in each."""
    out = [df]
    for s in specs:
        out.append(apply(out[-1], s, rid, by_key))
    return out


def kinds_for(kind: str) -> tuple[str, ...]:
    if kind == "string":
        return ("typo", "typo_replace", "missing", "swap", "new_label", "upper")
    if kind in ("date", "timestamp"):
        return ("missing", "date_shift", "swap")
    return ("missing", "swap", "shift", "noise", "unit", "new_label")


def grid(relation: Relation, attributes: list[str], rates=(0.0, 0.005, 0.01, 0.02, 0.03, 0.05), seeds=(1,), most: int | None = None) -> list[Spec]:
    """Specs of attribute, fitting error, rate and seed; `most`: as many, chosen by a hash of all four, so that no choice is in step with the grid."""
    kinds = dict(relation.df.dtypes)
    every = [Spec(a, e, r, s) for s in seeds for r in rates for a in attributes for e in kinds_for(kinds[a])]
    if most is None or most >= len(every):
        return every
    chosen = set(sorted(every, key=lambda s: (zlib.crc32(f"{s.attribute} {s.error} {s.rate} {s.seed}".encode()), s.attribute, s.error))[:most])
    return [s for s in every if s in chosen]


#: Seeds up to which dirty records are sought before variants are told apart.
FEW_SEEDS = 16


def deltas(df: DataFrame, specs: list[Spec], rid: list[str], by_key: bool = False) -> DataFrame:
    """Changed records only, for all variants at once: variant, old and new struct of the record's attributes.

    The specs are a small broadcast table, and the choice of a record by its id and a spec's seed and rate is the join's condition, so the plan doesn't grow with the specs and only dirty records leave
    the scan. Values to swap with are looked up for these alone.
    """
    whole, columns, kinds = df, [c for c in df.columns if c not in rid], dict(df.dtypes)
    live = [(i, s) for i, s in enumerate(specs) if s.rate > 0]
    places = sorted({s.where for _, s in live if s.where})
    rows = [(i, s.attribute, s.error, round(s.rate * (10_000 if by_key else 1_000_000)), s.seed, places.index(s.where) if s.where else -1) for i, s in live]
    plan = F.broadcast(df.sparkSession.createDataFrame(rows, "variant int, _a string, _e string, _rate int, _seed int, _where int"))
    dirty = F.pmod(F.col(rid[0]).cast("bigint") * 7919 + F.col("_seed").cast("bigint") * 104729, F.lit(10_000)) if by_key else F.pmod(F.xxhash64("_seed", *rid), F.lit(1_000_000))
    most = {x.seed: max(s.rate for _, s in live if s.seed == x.seed) for _, x in live}
    if not by_key and 0 < len(most) <= FEW_SEEDS:  # a hash for each seed instead of one for each variant
        df = df.filter(reduce(lambda a, b: a | b, [dirty_by_hash(rid, rate, seed) for seed, rate in most.items()]))
    out = df.join(plan, dirty < F.col("_rate"))
    if places:
        out = out.filter(reduce(lambda a, b: a | b, [(F.col("_where") == k) & F.coalesce(F.expr(w), F.lit(False)) for k, w in enumerate(places)], F.col("_where") < 0))
    apart = []  # records whose new value comes from a large domain, so that no others are shuffled for it
    for a in sorted({s.attribute for _, s in live if s.error == "swap"}):
        values, small = _domain(whole, a)
        nexts = values.select(F.col("_old").alias(f"_old_{a}"), F.col("_new").alias(f"_next_{a}"))
        swapped = (F.col("_a") == a) & (F.col("_e") == "swap")
        if small:
            out = out.join(nexts, swapped & (out[a] == nexts[f"_old_{a}"]), "left")
        else:
            some = out.filter(swapped)
            apart.append(some.join(nexts, some[a] == nexts[f"_old_{a}"]).drop(f"_old_{a}"))  # NULL stays NULL
            out = out.filter(~swapped).withColumn(f"_next_{a}", F.lit(None).cast(kinds[a]))
    for some in apart:
        out = out.unionByName(some, allowMissingColumns=True)
    h, new = F.xxhash64(F.col("_seed") + 1, *rid), {}
    for c in columns:
        value = F.col(c)
        for error in sorted({s.error for _, s in live if s.attribute == c}):
            value = F.when((F.col("_a") == c) & (F.col("_e") == error), F.col(f"_next_{c}") if error == "swap" else changed(F.col(c), error, kinds[c], h)).otherwise(value)
        new[c] = value.alias(c)
    out = out.select("variant", F.struct(*columns).alias("old"), F.struct(*[new[c] for c in columns]).alias("new"))
    return out.filter(F.col("old") != F.col("new"))
