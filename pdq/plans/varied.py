"""Counts of polluted variants: those of the clean relation, and what each variant's changed records add to them and take away.

Records become one number for each value, as in dealt.py. A task adds its records' (X, A) values of each candidate and deals them by the hash of X in compressed blocks, the changed
records of all variants likewise, with signs. So a class lies in one group with all that any variant changes in it, and the sums of the groups are the counts; no row moves by itself.
A class is held whole by its task, but only the counts of its distinct values.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..packaging import ship
from .dealt import GROUP, chunks, joint, mix, number, pack, table_of, unpack
from .validate import Candidate

PIECE = "id bigint, part bigint, size bigint, block binary"
SUMS = "variant bigint, id bigint, n bigint, k bigint, v bigint, h double"
#: The variant that stands for the clean relation.
CLEAN = -1
#: Counts that are formed anew at once.
MOST_ANEW = 4_000_000


def starts(columns: list[np.ndarray]) -> np.ndarray:
    """Where a row differs from the one before it."""
    if not len(columns[0]):
        return np.zeros(0, np.int64)
    return np.flatnonzero(np.concatenate([[True], reduce(np.logical_or, [x[1:] != x[:-1] for x in columns])]))


def added(columns: list[np.ndarray], c: np.ndarray, order: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Neighbours in an order that are equal, as one with their sum; none with a sum of 0."""
    columns, c = [x[order] for x in columns], c[order]
    begin = starts(columns)
    c = np.add.reduceat(c, begin) if len(begin) else c
    left = c != 0
    return [x[begin][left] for x in columns], c[left]


def pieces(i: int, parts: int, variant: np.ndarray, x: np.ndarray, a: np.ndarray, c: np.ndarray) -> Iterator[tuple]:
    """Rows of PIECE."""
    every = [variant, x, a]
    every, c = added(every, c, np.argsort(joint(every, len(c), 3)))  # rows with equal hashes that differ stay apart
    part = (mix(every[1], 17) % np.uint64(parts)).astype(np.int64)
    order = np.lexsort((every[1], part))  # near numbers take few bytes
    ends = np.searchsorted(part[order], np.arange(parts + 1))
    for p in np.flatnonzero(np.diff(ends)):
        at = order[ends[p] : ends[p + 1]]
        yield (i, int(p), *pack([y[at] for y in (*every, c)]))


def class_sums(begin: np.ndarray, c: np.ndarray, squares: bool) -> tuple[np.ndarray, ...]:
    """Of each class: records, violators, and the impurity or the sum of squares."""
    if not len(begin):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    nx, s2 = np.add.reduceat(c, begin), np.add.reduceat(c.astype(float) ** 2, begin)
    return nx, nx - np.maximum.reduceat(c, begin), s2 if squares else np.where(np.diff(begin, append=len(c)) == 1, 0.0, nx - s2 / nx)


def differences(i: int, squares: bool, variant: np.ndarray, x: np.ndarray, a: np.ndarray, c: np.ndarray) -> Iterator[tuple]:
    """Rows of SUMS: those of the clean relation, and by how much each variant's differ; only classes that a variant touches are formed anew."""
    clean = variant == CLEAN
    (cx, ca), cc = added([x[clean], a[clean]], c[clean], np.lexsort((a[clean], x[clean])))
    begin = starts([cx])
    old = class_sums(begin, cc, squares)
    yield (CLEAN, i, int(old[0].sum()), len(begin), int(old[1].sum()), float(old[2].sum()))
    v, x, a, c = (y[~clean] for y in (variant, x, a, c))
    (v, x, a), c = added([v, x, a], c, np.lexsort((a, x, v)))
    touched = starts([v, x])
    if not len(touched):
        return
    first = np.append(touched, len(c))
    v, tx = v[touched], x[touched]
    least = np.minimum(np.searchsorted(cx[begin], tx), max(len(begin) - 1, 0))
    there = cx[begin][least] == tx if len(begin) else np.zeros(len(tx), bool)
    ends = np.append(begin, len(cx))
    size = np.where(there, ends[least + 1] - ends[least], 0) if len(begin) else np.zeros(len(tx), np.int64)
    total = np.zeros((4, int(v.max()) + 1))
    for column, of in zip(total, (old[0], np.ones(len(begin)), *old[1:]), strict=True):
        column -= np.bincount(v[there], of[least[there]], len(column))
    cost = np.cumsum(size + np.diff(first))
    edges = np.unique([0, *np.searchsorted(cost, np.arange(MOST_ANEW, cost[-1], MOST_ANEW)), len(cost)])
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        s = size[lo:hi]
        at = np.repeat(begin[least[lo:hi]] - (np.cumsum(s) - s), s) + np.arange(s.sum()) if len(begin) else np.zeros(0, np.int64)
        t = np.concatenate([np.repeat(np.arange(hi - lo), s), np.repeat(np.arange(hi - lo), np.diff(first[lo : hi + 1]))])
        values = np.concatenate([ca[at], a[first[lo] : first[hi]]])
        (t, values), now = added([t, values], np.concatenate([cc[at], c[first[lo] : first[hi]]]), np.lexsort((values, t)))
        anew = starts([t])
        sums = class_sums(anew, now, squares)
        for column, of in zip(total, (sums[0], np.ones(len(anew)), *sums[1:]), strict=True):
            column += np.bincount(v[lo:hi][t[anew]], of, len(column))
    for j in np.unique(v):
        n, k, violators = (int(round(y)) for y in total[:3, j])
        yield (int(j), i, n, k, violators, float(total[3, j]))


def blocks(df: DataFrame, changed: DataFrame, columns: list[str], every: list[Candidate], n: int) -> tuple[DataFrame, DataFrame]:
    """The clean relation's counts and those that variants change, as PIECE. changed: variant, old and new structs that differ in one attribute."""
    ship(df.sparkSession)
    kinds, place, m, parts = dict(df.dtypes), {c: i for i, c in enumerate(columns)}, len(columns), max(1, -(-n // GROUP))
    of = [([place[c] for c in lhs or (rhs,)], place[rhs]) for lhs, rhs in every]  # without a determinant, the dependent's values take the place of classes

    def key(coded: list[np.ndarray], lhs: list[int]) -> np.ndarray:
        return coded[lhs[0]] if len(lhs) == 1 else joint([coded[i] for i in lhs], len(coded[0]), 11).view(np.int64)

    def clean(batches):
        for coded in chunks(batches, m):
            one = np.ones(len(coded[0]), np.int64)
            for i, (lhs, rhs) in enumerate(of):
                yield table_of(PIECE, list(pieces(i, parts, CLEAN * one, key(coded, lhs), coded[rhs], one)))

    def moved(batches):
        for variant, which, value, *coded in chunks(batches, m + 3):
            for i, (lhs, rhs) in enumerate(of):
                at = np.flatnonzero(np.isin(which, [*lhs, rhs]))
                if not len(at):
                    continue
                before = [x[at] if j in (*lhs, rhs) else x[:0] for j, x in enumerate(coded)]
                before[0] = coded[0][at]  # its length is that of all
                after = [np.where(which[at] == j, value[at], x) if j in (*lhs, rhs) else x for j, x in enumerate(before)]
                x, a = (np.concatenate([y, z]) for y, z in ((key(before, lhs), key(after, lhs)), (before[rhs], after[rhs])))
                rows = list(pieces(i, parts, np.tile(variant[at], 2), x, a, np.repeat([-1, 1], len(at))))
                if rows:
                    yield table_of(PIECE, rows)

    def value(c: str, side: str = "") -> Column:
        return number(F.col(f"{side}`{c}`"), kinds[c])

    differs = F.coalesce(*[F.when(~F.col(f"old.`{c}`").eqNullSafe(F.col(f"new.`{c}`")), F.struct(F.lit(i).cast("bigint").alias("which"), value(c, "new.").alias("value"))) for i, c in enumerate(columns)])
    numbers = changed.select(F.col("variant").cast("bigint").alias("variant"), differs.alias("d"), *[value(c, "old.").alias(f"x{i}") for i, c in enumerate(columns)])
    numbers = numbers.filter("d IS NOT NULL").select("variant", "d.which", "d.value", *[f"x{i}" for i in range(m)])
    return df.select(*[value(c).alias(f"x{i}") for i, c in enumerate(columns)]).mapInArrow(clean, PIECE), numbers.mapInArrow(moved, PIECE)


def sums(parts: DataFrame, n: int, n_rules: int, n_every: int) -> DataFrame:
    """SUMS of all variants and candidates from blocks; candidates from n_rules on, those without a determinant, have the sum of squares as h."""

    def merged(table: pa.Table) -> pa.Table:
        i = table["id"][0].as_py()
        each = [unpack(s, b) for s, b in zip(table["size"].to_pylist(), table["block"].to_pylist(), strict=True)]
        return pa.Table.from_batches([table_of(SUMS, list(differences(i, i >= n_rules, *[np.concatenate(x) for x in zip(*each, strict=True)])))])

    groups = max(1, -(-n // GROUP))
    tasks = min(n_every * groups, 2 * max(groups, parts.sparkSession.sparkContext.defaultParallelism))
    out = parts.repartition(tasks, "id", "part").groupBy("id", "part").applyInArrow(merged, SUMS)
    return out.groupBy("variant", "id").agg(*[F.sum(c).alias(c) for c in ("n", "k", "v", "h")])
