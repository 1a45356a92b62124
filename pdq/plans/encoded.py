"""Counting on an encoded copy of a relation: candidates are dealt over the tasks instead of records.

A relation of up to MOST_CELLS values and MOST_BYTES of text, both counted first, is gathered as integer codes (a dictionary for each column), broadcast once, and every task counts
the candidates of its own determinants on all records. A larger one whose codes take no more bytes than so many cells of four, as most columns need one or two, is gathered as codes by dealt.py.
Beyond that size the records stay where they are, and dealt.py or the forms of validate.py deal them.
A class of one record can't hold a violator, so such records are dropped before dependents are counted.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..packaging import ship
from .validate import Candidate

MOST_CELLS, MOST_BYTES = 24_000_000, 512 << 20
ATOMIC = ("string", "tinyint", "smallint", "int", "bigint", "float", "double", "boolean", "date", "timestamp", "timestamp_ntz", "decimal", "binary")
#: Cells of the tables that values are numbered and counted in; larger ones are sorted.
MOST_TABLE = 1 << 23
COUNTS = ["n", "k", "v", "impurity", "mixed", "groups"]


class Refined:
    """Classes of attribute sets, each refined from those of its first attributes, which are kept for the next set. Classes of one record are only counted, so they are dropped on the way."""

    def __init__(self, codes: list[np.ndarray], sizes: list[int], n: int):
        self.codes, self.sizes, self.n, self.bits = codes, sizes, n, n.bit_length()
        # attribute, records by class, records of each class, how many classes have one record
        self.steps: list[tuple[int, np.ndarray | None, np.ndarray, int]] = [(-1, None, np.array([n]), 0) if n > 1 else (-1, np.zeros(0, np.uint32), np.zeros(0, np.int64), n)]

    def order(self, lhs) -> list[int]:
        return sorted(lhs, key=lambda i: (-self.sizes[i], i))

    def _place(self) -> np.ndarray:
        """The class of each record that is left."""
        nx = self.steps[-1][2]
        return np.repeat(np.arange(len(nx)), nx)

    def _keys(self, x: np.ndarray, a: int) -> np.ndarray:
        """A number for the class and the value of each record that is left."""
        rows = self.steps[-1][1]
        return x * self.sizes[a] + (self.codes[a] if rows is None else self.codes[a][rows])

    def _few(self, a: int, key: np.ndarray) -> bool:
        """Whether keys are counted in a table; else they are sorted."""
        return len(self.steps[-1][2]) * self.sizes[a] <= min(4 * len(key) + 1024, MOST_TABLE)

    def _refine(self, a: int) -> None:
        _, rows, nx, alone = self.steps[-1]
        key = self._keys(self._place(), a)
        if self._few(a, key) and np.count_nonzero(np.bincount(key)) == len(nx):
            self.steps.append((a, rows, nx, alone))  # the same classes
            return
        if len(nx) * self.sizes[a] << self.bits < 1 << 63:
            key = np.sort(key << self.bits | np.arange(len(key)))  # several times faster than argsort
            at, key = key & ((1 << self.bits) - 1), key >> self.bits
        else:
            at = np.argsort(key, kind="stable")
            key = key[at]
        begin = np.flatnonzero(np.diff(key, prepend=-1))
        c = np.diff(begin, append=len(key))
        several = c > 1
        if not several.all():
            at, alone, c = at[np.repeat(several, c)], alone + len(c) - int(several.sum()), c[several]
        self.steps.append((a, (at if rows is None else rows[at]).astype(np.uint32 if self.n < 1 << 32 else np.int64), c, alone))

    def tally(self, lhs: list[int], dependents: list[int]) -> Iterator[tuple]:
        """COUNTS of lhs -> a for each dependent a; mixed: records in classes of several values, groups: distinct values of lhs with a."""
        wanted = self.order(lhs)
        same = next((i for i, (step, a) in enumerate(zip(self.steps[1:], wanted, strict=False)) if step[0] != a), min(len(self.steps) - 1, len(wanted)))
        del self.steps[same + 1 :]
        for a in wanted[same:]:
            self._refine(a)
        _, _, nx, alone = self.steps[-1]
        m, x = len(nx), self._place()
        for a in dependents:
            size, key = self.sizes[a], self._keys(x, a)
            if self._few(a, key):
                c = np.bincount(key, minlength=m * size).reshape(m, size)
                most, values = c.max(1, initial=0), np.count_nonzero(c, axis=1)
                square = np.einsum("ij,ij->i", c, c, dtype=float)
            else:
                key = np.sort(key.astype(np.uint32) if m * size < 1 << 32 else key)
                begin = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
                c = np.diff(begin, append=len(key))
                at = np.flatnonzero(np.diff(key[begin].astype(np.int64) // size, prepend=-1))
                most, values = np.maximum.reduceat(c, at), np.diff(at, append=len(c))
                square = np.add.reduceat(c.astype(float) ** 2, at)
            impure = values > 1
            yield self.n, m + alone, int((nx - most).sum()), float((nx[impure] - square[impure] / nx[impure]).sum()), int(nx[impure].sum()), alone + int(values.sum())


def masks(codes: list[np.ndarray], x: np.ndarray, by: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Agree masks of disjoint pairs of neighbours in the classes x, in the order `by`, and how many pairs have each."""
    x = x[by].astype(np.int64)
    begin = np.flatnonzero(np.diff(x, prepend=-1))
    rank = np.arange(len(x)) - np.repeat(begin, np.diff(begin, append=len(x)))
    first = np.flatnonzero((rank[:-1] % 2 == 0) & (x[1:] == x[:-1])) if len(x) else np.zeros(0, np.int64)
    mask = np.zeros(len(first), np.int64)
    for i, c in enumerate(codes):
        mask |= (c[by[first]] == c[by[first + 1]]).astype(np.int64) << i
    return np.unique(mask, return_counts=True)


def width(values: int) -> int:
    """Bytes of a code."""
    return 1 if values <= 1 << 8 else 2 if values <= 1 << 16 else 4


class Encoded:
    def __init__(self, spark: SparkSession, columns: list[str], codes: list[np.ndarray], sizes: list[int], by: np.ndarray):
        """by: the records in the order of a hash of their ids, in which pairs are neighbours."""
        self.spark, self.columns, self.sizes, self.n = spark, columns, sizes, len(by)
        self.stats = {c: (self.n, sizes[i], int(np.bincount(codes[i]).max(initial=0))) for i, c in enumerate(columns)}
        narrow = [c.astype(f"u{width(k)}")[by] for c, k in zip(codes, sizes, strict=True)]
        self.sent = spark.sparkContext.broadcast((narrow, sizes, self.n))  # at most MOST_CELLS times four bytes

    @staticmethod
    def gather(work: DataFrame, columns: list[str], rid: list[str] | None, seed: int = 0) -> Encoded | None:
        """None if the relation is too large or has columns of other types."""
        kinds = dict(work.dtypes)
        if not columns or any(kinds[c].split("(")[0] not in ATOMIC for c in columns):
            return None
        text = [F.sum(F.octet_length(f"`{c}`")) for c in columns if kinds[c] in ("string", "binary")]
        n, size = work.agg(F.count("*"), sum((F.coalesce(t, F.lit(0)) for t in text), F.lit(0).cast("bigint"))).first()
        if n * len(columns) > MOST_CELLS or size > MOST_BYTES:
            return None
        own = [(F.col(f"`{c}`") + F.lit(0).cast(kinds[c]) if kinds[c] in ("float", "double") else F.col(f"`{c}`")).alias(f"x{i}") for i, c in enumerate(columns)]  # no -0.0
        got = work.select(*own, F.xxhash64(F.lit(seed), *[F.col(f"`{c}`") for c in rid or columns]).alias("h")).toArrow()
        codes, sizes = [], []
        for i in range(len(columns)):
            col = got.column(i).combine_chunks() if got.num_rows else pa.array([], pa.int64())
            coded = col.dictionary_encode(null_encoding="encode")
            codes.append(coded.indices.to_numpy(zero_copy_only=False).astype(np.int32))
            sizes.append(len(coded.dictionary))
        order = got.column("h").to_numpy().astype(np.int64) if got.num_rows else np.zeros(0, np.int64)
        return Encoded(work.sparkSession, columns, codes, sizes, np.lexsort((*codes, order)))  # equal hashes go by contents

    def _run(self, units: list, work, schema: str) -> list:
        """Rows of work(unit, codes, sizes, n) for all units, dealt over the tasks."""
        if not units:
            return []
        ship(self.spark)
        tasks, sent = min(len(units), 2 * self.spark.sparkContext.defaultParallelism), self.sent
        names = [c.split()[0] for c in schema.split(", ")]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for t in batch.column(0).to_pylist():
                    rows = [r for unit in units[t::tasks] for r in work(unit, *sent.value)]
                    yield pa.RecordBatch.from_pydict({n: [r[i] for r in rows] for i, n in enumerate(names)})

        return self.spark.range(0, tasks, 1, tasks).mapInArrow(run, schema).collect()  # a row for each candidate or agree mask

    def count(self, candidates: list[Candidate]) -> dict[int, tuple]:
        """COUNTS of each candidate, by its place in the list."""
        place = {c: i for i, c in enumerate(self.columns)}
        by_lhs = defaultdict(list)
        for i, (lhs, rhs) in enumerate(candidates):
            by_lhs[tuple(place[c] for c in lhs)].append((i, place[rhs]))
        falling = Refined([], self.sizes, self.n).order
        each = sorted(by_lhs.items(), key=lambda u: [(-self.sizes[i], i) for i in falling(u[0])])  # neighbours share their first attributes
        least = sum(1 + len(some) for _, some in each) / (8 * self.spark.sparkContext.defaultParallelism)
        units, weight = [], least
        for lhs, some in each:
            if weight >= least:
                units.append([])
                weight = 0
            units[-1].append((lhs, some))
            weight += 1 + len(some)

        def work(unit, codes, sizes, n):
            refined = Refined(codes, sizes, n)
            for lhs, some in unit:
                for (i, _), row in zip(some, refined.tally(list(lhs), [a for _, a in some]), strict=True):
                    yield i, *row

        rows = self._run(units, work, "id bigint, n bigint, k bigint, v bigint, impurity double, mixed bigint, groups bigint")
        return {r["id"]: tuple(r)[1:] for r in rows}

    def histograms(self, attributes: list[str]) -> list[dict[int, int]]:
        """Agree masks of disjoint pairs of neighbours in the classes of each attribute, in the order of a hash of the record's id."""
        place = {c: i for i, c in enumerate(self.columns)}
        units = [(k, place[a]) for k, a in enumerate(attributes)]

        def work(unit, codes, sizes, n):
            k, a = unit
            for m, c in zip(*masks(codes, codes[a], np.argsort(codes[a], kind="stable")), strict=True):
                yield k, int(m), int(c)

        out: list[dict[int, int]] = [{} for _ in attributes]
        for r in self._run(units, work, "of bigint, agree bigint, pairs bigint"):
            out[r["of"]][r["agree"]] = r["pairs"]
        return out

    def close(self) -> None:
        self.sent.destroy()
