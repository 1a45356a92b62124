"""Counting many candidates X -> A at once, in four physical forms that give equal numbers.

`sets`           one pass of grouping sets over the attribute sets X + A; each set serves all its candidates
`per_candidate`  two aggregates for each candidate
`copartition`    records dealt by X once, then both aggregates of every dependent without another shuffle
`explode`        each record once for each candidate with 128-bit keys, for mixtures of widths
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Candidate = tuple[tuple[str, ...], str]
#: Attribute sets that one pass of grouping sets expands a record to.
MOST_SETS = 32
STRATEGIES = ("sets", "per_candidate", "copartition", "explode")


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _class_sums(per_class: DataFrame, keys: list[Column]) -> DataFrame:
    pure = F.when(F.col("values") == 1, 0.0).otherwise(F.col("nx") - F.col("s2") / F.col("nx"))
    return per_class.groupBy(*keys).agg(F.sum("nx").alias("n"), F.sum("kx").alias("k"), (F.sum("nx") - F.sum("mx")).alias("v"), F.sum(pure).alias("impurity"), F.sum(F.when(F.col("values") > 1, F.col("nx")).otherwise(0)).alias("mixed"), F.sum("values").alias("groups"))


def _fold(counted: DataFrame, keys: list[str], x_null: Column, a_null: Column, nulls: str) -> DataFrame:
    """Counts (c) of (X, A) groups to classes. nulls: `equal`; `distinct`: a NULL in X makes a class of its own, a NULL in A a value of its own; `skip`: such records don't count."""
    c = F.col("c")
    if nulls == "skip":
        counted = counted.filter(~(x_null | a_null))
    square = c.cast("double") * c
    if nulls == "distinct":
        counted = counted.withColumn("_x", x_null).withColumn("_a", a_null)
        alone = F.col("_x")
        most = F.when(alone, c).when(F.col("_a"), 1).otherwise(c)
        square = F.when(F.col("_a"), c.cast("double")).otherwise(square)
        values = F.when(F.col("_a"), c).otherwise(1)
        out = counted.groupBy(*keys, "_x").agg(F.sum("c").alias("nx"), F.when(F.col("_x"), F.sum("c")).otherwise(F.max(most)).alias("mx"), F.when(F.col("_x"), 1).otherwise(F.sum(values)).alias("values"), F.sum(square).alias("s2"), F.when(F.col("_x"), F.sum("c")).otherwise(1).alias("kx"))
        return out.drop("_x")
    return counted.groupBy(*keys).agg(F.sum("c").alias("nx"), F.max("c").alias("mx"), F.count("*").alias("values"), F.sum(square).alias("s2"), F.lit(1).alias("kx"))


def _any_null(columns: Iterable[Column]) -> Column:
    return reduce(lambda a, b: a | b, [c.isNull() for c in columns], F.lit(False))


def _one(df: DataFrame, i: int, lhs: tuple[str, ...], rhs: str, nulls: str) -> DataFrame:
    counted = df.groupBy(*lhs, rhs).agg(F.count("*").alias("c"))
    per = _fold(counted, list(lhs), _any_null(map(F.col, lhs)), F.col(rhs).isNull(), nulls)
    return _class_sums(per, [F.lit(i).alias("id")])


def _per_candidate(df, candidates, nulls):
    return _union([_one(df, i, lhs, rhs, nulls) for i, (lhs, rhs) in enumerate(candidates)])


def _copartition(df, candidates, nulls):
    by_lhs = defaultdict(list)
    for i, (lhs, rhs) in enumerate(candidates):
        by_lhs[lhs].append((i, rhs))
    out = []
    for lhs, some in by_lhs.items():
        dealt = df.select(*dict.fromkeys([*lhs, *(a for _, a in some)])).repartition(*map(F.col, lhs)) if lhs else df
        out += [_one(dealt, i, lhs, rhs, nulls) for i, rhs in some]
    return _union(out)


def _sets(df, candidates, nulls):
    sets = sorted({tuple(sorted({*lhs, rhs})) for lhs, rhs in candidates})
    out = []
    for lo in range(0, len(sets), MOST_SETS):
        some = sets[lo : lo + MOST_SETS]
        columns = sorted({c for s in some for c in s})
        m = len(columns)
        bit = {c: 1 << (m - 1 - i) for i, c in enumerate(columns)}
        counted = df.groupingSets([[F.col(c) for c in s] for s in some], *columns).agg(F.count("*").alias("c"), F.grouping_id().alias("gid"))
        rows = [(i, (1 << m) - 1 - sum(bit[c] for c in {*lhs, rhs}), sum(bit[c] for c in lhs), bit[rhs]) for i, (lhs, rhs) in enumerate(candidates) if tuple(sorted({*lhs, rhs})) in some]
        # at most as many rows as candidates
        plan = F.broadcast(df.sparkSession.createDataFrame(rows, "id int, gid bigint, lhs bigint, rhs bigint"))
        each = counted.join(plan, "gid")
        inside = lambda c, part: F.col(part).bitwiseAND(F.lit(bit[c])) != 0
        x_null, a_null = (reduce(lambda a, b: a | b, [inside(c, part) & F.col(c).isNull() for c in columns]) for part in ("lhs", "rhs"))
        each = each.select("id", "c", x_null.alias("xn"), a_null.alias("an"), *[F.when(inside(c, "lhs"), F.col(c)).alias(c) for c in columns])
        out.append(_class_sums(_fold(each, ["id", *columns], F.col("xn"), F.col("an"), nulls), [F.col("id")]))
    return _union(out)


def _explode(df, candidates, nulls):
    def key(columns):
        flags = [F.col(c).isNull() for c in columns]  # hashes skip NULLs
        return F.struct(F.xxhash64(F.lit(1), *columns, *flags).alias("h1"), F.xxhash64(F.lit(2), *flags, *columns[::-1]).alias("h2"))

    each = F.array(*[F.struct(F.lit(i).alias("id"), key(list(lhs)).alias("x"), key([rhs]).alias("a"), _any_null(map(F.col, lhs)).alias("xn"), F.col(rhs).isNull().alias("an")) for i, (lhs, rhs) in enumerate(candidates)])
    counted = df.select(F.inline(each)).groupBy("id", "x", "a", "xn", "an").agg(F.count("*").alias("c"))
    return _class_sums(_fold(counted, ["id", "x"], F.col("xn"), F.col("an"), nulls), [F.col("id")])


_FORMS = {"sets": _sets, "per_candidate": _per_candidate, "copartition": _copartition, "explode": _explode}


def choose(candidates: list[Candidate], distinct: dict[str, int] | None = None, n: int = 0) -> str:
    """Few candidates one by one; a nearly unique X with several dependents dealt once; else shared sets."""
    if len(candidates) <= 2:
        return "per_candidate"
    lhs = {x for x, _ in candidates}
    if len(lhs) == 1 and len(candidates) >= 3 and distinct and n and max((distinct.get(c, 0) for c in next(iter(lhs))), default=0) > 0.3 * n:
        return "copartition"
    return "sets"


def count(df: DataFrame, candidates: list[Candidate], strategy: str = "sets", nulls: str = "equal") -> DataFrame:
    """(id, n, k, v, impurity, mixed, groups) of each candidate, by its place in the list; candidates without records have no row.
    mixed: records in classes of several values, groups: distinct values of X with A."""
    names = {c: f"x{i}" for i, c in enumerate(sorted({c for lhs, rhs in candidates for c in (*lhs, rhs)}))}
    df = df.select(*[F.col(f"`{c}`").alias(x) for c, x in names.items()])  # no name of theirs can clash with one of ours
    candidates = [(tuple(names[c] for c in lhs), names[rhs]) for lhs, rhs in candidates]
    if not candidates:
        return df.sparkSession.createDataFrame([], "id int, n bigint, k bigint, v bigint, impurity double, mixed bigint, groups bigint")
    out = _FORMS[strategy](df, candidates, nulls)
    return out.select(F.col("id").cast("int").alias("id"), *[F.col(c).cast("bigint").alias(c) for c in ("n", "k", "v")], "impurity", *[F.col(c).cast("bigint").alias(c) for c in ("mixed", "groups")])
