"""Counting on relations beyond plans.encoded: records as integer codes in groups, dealt by some attributes and written once.

The relation is written as one number for each value (integers as they are, others as 64-bit hashes). Where its codes fit into the bytes of plans.encoded, they are gathered; else it is dealt by the hash of an attribute into groups of about GROUP records, a compressed
block each; further dealings are made from the first, which takes the place of what was written. A determinant with the attributes of a dealing has all records of a class in one group, so that the sums of its groups are its counts and nothing else moves. Others give the
counts of their (X, A) values in each group, which are added; they use a dealing in which these values are spread little, or a dealing of their own.
"""

from __future__ import annotations

import math
import pickle
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..packaging import ship
from ..sources.storage import discard, scratch, swept
from .encoded import ATOMIC, MOST_CELLS, Encoded, Refined, masks, width
from .validate import Candidate

#: Records from which a relation that isn't encoded is dealt, and records of a group.
LEAST, GROUP = 1_000_000, 500_000
#: Distinct values up to which a column has a dictionary.
LOW = 1 << 16
#: Dealings that lie on disk at once; beyond, the last one makes room for the next, and is made again if a later level wants it.
KEPT = 4
#: Counts of (X, A) values that one job may shuffle, if it counts more than one candidate.
MOST_ADDED = 50_000_000
#: Values of the dealing attributes for each group, so that groups are of like size.
SPREAD = 50
INTEGERS = ("tinyint", "smallint", "int", "bigint")
SUMS = "id bigint, n bigint, k bigint, v bigint, impurity double, mixed bigint, groups bigint"


def mix(x: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit hash of each number."""
    x = (x.astype(np.int64).view(np.uint64) + np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def joint(columns: list[np.ndarray], n: int, seed: int) -> np.ndarray:
    """A 64-bit hash of each row."""
    out = np.full(n, seed, np.uint64)
    for c in columns:
        out = mix(out.view(np.int64), seed) ^ mix(c, seed + 1)
    return mix(out.view(np.int64), seed + 2)


def small(x: np.ndarray) -> tuple[int, np.ndarray]:
    """Numbers as their least one and what exceeds it, in as few bytes as hold that."""
    least, most = (int(x.min()), int(x.max())) if len(x) else (0, 0)
    for kind in (np.uint8, np.uint16, np.uint32):
        if most - least <= np.iinfo(kind).max:
            return least, (x - least).astype(kind)
    return 0, x


def pack(columns: list[np.ndarray]) -> tuple[int, bytes]:
    raw = pickle.dumps([small(x) for x in columns], protocol=5)
    return len(raw), pa.compress(raw, codec="zstd", asbytes=True)


def unpack(size: int, block: bytes) -> list[np.ndarray]:
    return [x.astype(np.int64) + least for least, x in pickle.loads(pa.decompress(block, size, codec="zstd", asbytes=True))]


def chunks(batches: Iterator[pa.RecordBatch], columns: int) -> Iterator[list[np.ndarray]]:
    """Columns of up to GROUP rows and a batch."""
    held, rows = [], 0
    for batch in batches:
        held.append([batch.column(i).to_numpy(zero_copy_only=False) for i in range(columns)])
        rows += batch.num_rows
        if rows >= GROUP:
            yield [np.concatenate(x) for x in zip(*held, strict=True)]
            held, rows = [], 0
    if rows:
        yield [np.concatenate(x) for x in zip(*held, strict=True)]


def table_of(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"bigint": pa.int64(), "double": pa.float64(), "binary": pa.binary()}
    fields = [c.split() for c in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[kind]) for i, (_, kind) in enumerate(fields)], names=[name for name, _ in fields])


class Dealt:
    """The interface of Encoded: stats, histograms and count."""

    def __init__(self, base: DataFrame, columns: list[str], n: int, words: dict[int, tuple[np.ndarray, np.ndarray]], path: str):
        self.spark, self.base, self.columns, self.n = base.sparkSession, base, columns, n
        self.parts = max(1, -(-n // GROUP))
        self.dealings: dict[tuple[int, ...], tuple[DataFrame, list[int]]] = {}  # attributes: blocks, and for each column the sum over groups of its distinct values
        self.own: list[tuple] = []
        self.paths, self.paired = [path], False
        self.at: dict[tuple[int, ...], str] = {}
        self.sent = self.spark.sparkContext.broadcast([words[i][0] if i in words else None for i in range(len(columns))])  # LOW numbers a column at most
        self.distinct: list[int | None] = [len(words[i][0]) if i in words else None for i in range(len(columns))]
        own = {i: (n, 1, n - int(c.max()), n - float((c.astype(float) ** 2).sum()) / n, n if len(c) > 1 else 0, len(c)) for i, (_, c) in words.items()}
        large = [i for i in range(len(columns)) if i not in words]
        for i, row in self._counted([((), i) for i in large]).items():
            own[large[i]] = row
            self.distinct[large[i]] = row[5]
        self.own = [own[i] for i in range(len(columns))]
        self.stats = {c: (n, self.distinct[i], n - own[i][2]) for i, c in enumerate(columns)}

    @staticmethod
    def gather(df: DataFrame, columns: list[str], rid: list[str] | None, seed: int = 0, large: bool = False) -> Dealt | Encoded | None:
        """None if the relation is small enough for Encoded, or has columns of other types. large: it is known to be worth a count, whatever its files' size."""
        kinds = dict(df.dtypes)
        if not columns or any(kinds[c].split("(")[0] not in ATOMIC for c in columns) or not (large or _may_be_large(df)):
            return None
        n = df.select(*[F.col(f"`{c}`") for c in columns[:1]]).count()
        if n < LEAST or n * len(columns) <= MOST_CELLS:
            return None
        swept(df.sparkSession)  # what the count shuffled
        path = _numbers(df, columns, rid, seed, kinds)
        base = df.sparkSession.read.parquet(path)
        ship(df.sparkSession)
        words = Dealt._dictionaries(base, len(columns))
        swept(df.sparkSession)  # the shuffles of the joins that the relation comes from, which the session holds until other jobs have run
        if n * sum(width(len(words[i][0])) if i in words else 4 for i in range(len(columns))) <= 4 * MOST_CELLS:
            try:
                return _gathered(base, columns, words)
            finally:
                discard(df.sparkSession, [path])
        return Dealt(base, columns, n, words, path)

    @staticmethod
    def _dictionaries(base: DataFrame, m: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """Sorted values and their counts of each column with LOW values at most."""
        schema = "of bigint, value bigint, c bigint"

        def run(batches):
            for part in chunks(batches, m):
                for i in range(m):
                    values, c = np.unique(part[i], return_counts=True)
                    if len(values) > LOW:
                        values, c = np.zeros(1, np.int64), np.full(1, -1)  # too many
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(c), i)), pa.array(values.astype(np.int64)), pa.array(c.astype(np.int64))], names=["of", "value", "c"])

        seen = base.select(*[f"x{i}" for i in range(m)]).mapInArrow(run, schema).groupBy("of", "value").agg(F.sum("c").alias("c"), F.min("c").alias("least")).persist()
        try:
            low = [r["of"] for r in seen.groupBy("of").agg(F.count("*").alias("d"), F.min("least").alias("least")).filter((F.col("least") > 0) & (F.col("d") <= LOW)).collect()]
            got = seen.filter(F.col("of").isin(low)).select("of", "value", "c").toArrow() if low else None
        finally:
            seen.unpersist()
        out = {}
        for i in low:
            rows = got.filter(pa.array(got["of"].to_numpy() == i)).sort_by("value")
            out[i] = rows["value"].to_numpy(), rows["c"].to_numpy()
        return out

    def _deal(self, by: tuple[int, ...]) -> None:
        """Writes the records dealt by some attributes, a block for each group."""
        if len(self.dealings) >= KEPT:  # the first stays, as others come from it
            last = next(reversed(self.dealings))
            del self.dealings[last]
            self.paths.remove(self.at[last])
            discard(self.spark, [self.at.pop(last)])
        m, parts, sent, paired = len(self.columns), self.parts, self.sent, self.paired
        first, second = (*by, *sorted({i for i in range(m) if i not in by}, key=lambda i: (-(self.distinct[i] or self.n), i)))[:2] if m > 1 else (0, 0)
        piece, whole = "part bigint, size bigint, block binary", "part bigint, size bigint, block binary, spread binary"

        def written(batches):
            for part in chunks(batches, m + 1):
                yield *[np.searchsorted(words, x) if words is not None else x for words, x in zip(sent.value, part, strict=False)], part[m]

        def blocks_of(batches):
            for batch in batches:
                yield from map(unpack, batch.column(0).to_pylist(), batch.column(1).to_pylist())

        source, read = (next(iter(self.dealings.values()))[0], blocks_of) if self.dealings else (self.base, written)

        def slices(batches):
            for *coded, h in read(batches):
                if paired:
                    h = np.zeros(len(h), np.int64)  # the order of pairs has served
                group = (joint([coded[i] for i in by], len(h), 7) % np.uint64(parts)).astype(np.int64)
                order = np.lexsort((coded[second], coded[first], group))  # runs take few bytes
                ends = np.searchsorted(group[order], np.arange(parts + 1))
                for p in range(parts):
                    if ends[p] < ends[p + 1]:
                        rows = order[ends[p] : ends[p + 1]]
                        yield table_of(piece, [(p, *pack([x[rows] for x in (*coded, h)]))])

        def merged(table: pa.Table) -> pa.Table:
            every = [unpack(s, b) for s, b in zip(table["size"].to_pylist(), table["block"].to_pylist(), strict=True)]
            columns = [np.concatenate(x) for x in zip(*every, strict=True)]
            spread = np.array([len(np.unique(x)) for x in columns[:m]], np.int64).tobytes()
            order = np.lexsort((columns[second], columns[first]))
            columns = [x[order] for x in columns]
            return pa.Table.from_batches([table_of(whole, [(table["part"][0].as_py(), *pack(columns), spread)])])

        path = scratch(self.spark)
        dealt = source.mapInArrow(slices, piece).repartition(parts, "part").groupBy("part").applyInArrow(merged, whole)
        self.paths.append(path)
        dealt.write.option("compression", "none").parquet(path)
        blocks = self.spark.read.parquet(path)
        spread = sum((np.frombuffer(r["spread"], np.int64) for r in blocks.select("spread").collect()), np.zeros(m, np.int64))  # a row a group
        spent = self.paths[:-1] if not self.dealings else []  # further dealings come from the first
        self.paths = [x for x in self.paths if x not in spent]
        self.dealings[by], self.at[by] = (blocks.select("size", "block"), spread.tolist()), path
        del dealt
        discard(self.spark, spent)  # and what was shuffled

    def _run(self, by: tuple[int, ...], work, schema: str) -> DataFrame:
        """work(codes, sizes, order), arrays of the columns of schema, for each group of a dealing."""
        names, distinct, m = [c.split()[0] for c in schema.split(", ")], self.distinct, len(self.columns)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for size, block in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    *codes, order = unpack(size, block.as_py())
                    sizes = list(distinct)
                    for i in range(m):
                        if sizes[i] is None or sizes[i] > LOW:
                            values, codes[i] = np.unique(codes[i], return_inverse=True)
                            sizes[i] = len(values)
                            plain[i] = values
                    for columns in work(codes, sizes, order, plain):
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=names)
                    plain.clear()

        plain: dict[int, np.ndarray] = {}
        return self.dealings[by][0].mapInArrow(run, schema)

    def _whole(self, by: tuple[int, ...], some: list[tuple[int, tuple[int, ...], int]]) -> dict[int, tuple]:
        """Counts of candidates whose classes lie in one group each."""
        by_lhs = defaultdict(list)
        for i, lhs, rhs in some:
            by_lhs[lhs].append((i, rhs))

        def work(codes, sizes, order, plain):
            refined = Refined(codes, sizes, len(order))
            falling = sorted(by_lhs.items(), key=lambda u: [(-sizes[i], i) for i in refined.order(u[0])])  # neighbours share their first attributes
            rows = [(i, *row) for lhs, each in falling for (i, _), row in zip(each, refined.tally(list(lhs), [a for _, a in each]), strict=True)]
            yield list(zip(*rows, strict=True))

        names = [c.split()[0] for c in SUMS.split(", ")][1:]
        return {r["id"]: tuple(r)[1:] for r in self._run(by, work, SUMS).groupBy("id").agg(*[F.sum(c).alias(c) for c in names]).collect()}

    def _added(self, by: tuple[int, ...], some: list[tuple[int, tuple[int, ...], int]]) -> dict[int, tuple]:
        """Counts of candidates from those of their (X, A) values in each group, with 128-bit keys."""
        sets = defaultdict(list)
        for i, lhs, rhs in some:
            sets[lhs, rhs].append(i)

        def work(codes, sizes, order, plain):
            value = lambda i, at: plain[i][codes[i][at]] if i in plain else codes[i][at]
            for (lhs, rhs), ids in sorted(sets.items()):
                key, k = np.zeros(len(order), np.int64), 1
                for i in sorted((*lhs, rhs), key=lambda i: sizes[i]):
                    if k * sizes[i] >= 1 << 62:
                        _, key = np.unique(key, return_inverse=True)
                        k = int(key.max(initial=0)) + 1
                    key, k = key * sizes[i] + codes[i], k * sizes[i]
                _, first, c = np.unique(key, return_index=True, return_counts=True)
                x = [value(i, first) for i in lhs]
                x1, x2 = (joint(x, len(first), seed).view(np.int64) for seed in (11, 23))
                for i in ids:
                    yield np.full(len(c), i), x1, x2, value(rhs, first), c

        c = F.col("c").cast("double") * F.col("c")
        counted = self._run(by, work, "id bigint, x1 bigint, x2 bigint, a bigint, c bigint").groupBy("id", "x1", "x2", "a").agg(F.sum("c").alias("c"))
        per = counted.groupBy("id", "x1", "x2").agg(F.sum("c").alias("nx"), F.max("c").alias("mx"), F.count("*").alias("vals"), F.sum(c).alias("s2"))
        impure = F.col("vals") > 1
        out = per.groupBy("id").agg(F.sum("nx"), F.count("*"), F.sum(F.col("nx") - F.col("mx")), F.sum(F.when(impure, F.col("nx") - F.col("s2") / F.col("nx")).otherwise(0.0)), F.sum(F.when(impure, F.col("nx")).otherwise(0)), F.sum("vals"))
        return {r["id"]: tuple(r)[1:] for r in out.collect()}

    def _near(self, i: int) -> tuple[int, ...] | None:
        """A dealing in which the values of a column lie in few groups each."""
        return next((by for by, (_, spread) in self.dealings.items() if by == (i,) or (self.distinct[i] is not None and spread[i] <= 2 * self.distinct[i])), None)

    def _made(self, by: tuple[int, ...]) -> None:
        """Makes a dealing while there is room; else it is made when its candidates are counted, after those of the others."""
        if by not in self.dealings and len(self.dealings) < KEPT:
            self._deal(by)

    def _plan(self, lhs: tuple[int, ...], rhs: int, later: list[tuple[int, ...]]) -> tuple[tuple[int, ...], bool]:
        """The dealing to count a candidate on and whether its classes are whole there. later: dealings that are planned already."""
        d = lambda i: self.distinct[i] or self.n
        for by in (*self.dealings, *later):
            if set(by) <= set(lhs):
                return by, True
        many = SPREAD * self.parts
        falling = sorted(lhs, key=lambda i: (-d(i), i))
        classes = math.prod(map(d, lhs))
        anchor = falling[0] if lhs and d(falling[0]) >= many else rhs if classes < many and d(rhs) >= many else None
        if anchor is not None:
            by = self._near(anchor) or (anchor,)
        elif self.dealings and (classes < many or classes * d(rhs) * self.parts < self.n):
            by = next(iter(self.dealings))
        else:
            every, by = falling or list(range(len(self.columns))), ()
            while len(by) < len(every) and math.prod(map(d, by)) < many:
                by += (every[len(by)],)
            by = tuple(sorted(by))
        self._made(by)
        return by, set(by) <= set(lhs)

    def _counted(self, candidates: list[tuple[tuple[int, ...], int]]) -> dict[int, tuple]:
        plans, later = defaultdict(list), []
        for i, (lhs, rhs) in enumerate(candidates):
            by, whole = self._plan(lhs, rhs, later)
            plans[by, whole].append((i, lhs, rhs))
            if by not in self.dealings and by not in later:
                later.append(by)
        out, there = {}, list(self.dealings)
        for by, whole in sorted(plans, key=lambda p: (there.index(p[0]) if p[0] in there else len(there) + later.index(p[0]), p[1])):
            if by not in self.dealings:
                self._deal(by)
            if whole:
                out |= self._whole(by, plans[by, whole])
                continue
            for part in self._parts(plans[by, whole]):
                out |= self._added(by, part)
                swept(self.spark)  # what was added
        return out

    def _parts(self, some: list[tuple[int, tuple[int, ...], int]]) -> Iterator[list[tuple[int, tuple[int, ...], int]]]:
        """Candidates whose (X, A) values, as many as they may be, are counted in one job."""
        part, rows = [], 0
        for i, lhs, rhs in some:
            most = min(self.n, self.parts * math.prod(self.distinct[c] or self.n for c in (*lhs, rhs)))
            if part and rows + most > MOST_ADDED:
                yield part
                part, rows = [], 0
            part.append((i, lhs, rhs))
            rows += most
        yield part

    def count(self, candidates: list[Candidate]) -> dict[int, tuple]:
        """Counts of each candidate as Encoded gives them, by its place in the list."""
        place = {c: i for i, c in enumerate(self.columns)}
        of = [(tuple(sorted(place[c] for c in lhs)), place[rhs]) for lhs, rhs in candidates]
        todo = [i for i, (lhs, _) in enumerate(of) if lhs]
        todo.sort(key=lambda i: (-max(self.distinct[c] for c in of[i][0]), i))
        got = self._counted([of[i] for i in todo])
        return {i: self.own[rhs] for i, (lhs, rhs) in enumerate(of) if not lhs} | {todo[j]: row for j, row in got.items()}

    def histograms(self, attributes: list[str]) -> list[dict[int, int]]:
        """Agree masks of disjoint pairs of neighbours in the classes of each attribute, in the order of a hash of the record's id; a class in several groups has pairs in each."""
        place = {c: i for i, c in enumerate(self.columns)}
        units = defaultdict(list)
        for k, a in enumerate(attributes):
            i = place[a]
            if self.distinct[i] == self.n:
                continue  # no two records agree
            by = self._near(i) or ((i,) if self.distinct[i] * SPREAD >= self.n or not self.dealings else next(iter(self.dealings)))
            self._made(by)
            units[by].append((k, i))
        out: list[dict[int, int]] = [{} for _ in attributes]
        there = list(self.dealings)
        for by, some in sorted(units.items(), key=lambda u: (u[0] not in there, u[0])):
            if by not in self.dealings:
                self._deal(by)

            def work(codes, sizes, order, plain, some=some):
                first = np.argsort(order * (1 << 40) + (joint(codes, len(order), 5) >> np.uint64(24)).astype(np.int64))
                for k, i in some:
                    x = codes[i][first].astype(np.uint16 if sizes[i] <= LOW else np.int64)
                    mask, c = masks(codes, codes[i], first[np.argsort(x, kind="stable")])
                    yield np.full(len(c), k), mask, c

            for r in self._run(by, work, "of bigint, agree bigint, pairs bigint").groupBy("of", "agree").agg(F.sum("pairs").alias("pairs")).collect():
                out[r["of"]][r["agree"]] = r["pairs"]
        self.paired = True
        return out

    def close(self) -> None:
        self.sent.destroy()
        discard(self.spark, self.paths)


#: Bytes of input files from which a relation's records are counted before anything else.
FILES = 16 << 20


def _may_be_large(df: DataFrame) -> bool:
    """Whether the inputs are worth a count of the records: files by their size, anything else always."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())) >= FILES


def number(x: Column, kind: str, seed: int = 0) -> Column:
    """A number for each value: integers as they are, others as 64-bit hashes."""
    if kind in ("float", "double"):
        x = x + F.lit(0).cast(kind)  # no -0.0
    hashed = F.xxhash64(F.lit(seed), x, x.isNull())
    return F.coalesce(x.cast("bigint"), hashed) if kind in INTEGERS else hashed  # NULL is a hash, far from any integer of the data


def _numbers(df: DataFrame, columns: list[str], rid: list[str] | None, seed: int, kinds: dict[str, str]) -> str:
    """Where the relation is written as one number for each value: x0, x1 and so on, and `h`, 16 bits of a hash of the record's id."""

    path = scratch(df.sparkSession)
    h = F.pmod(F.xxhash64(F.lit(seed), *[F.col(f"`{c}`") for c in rid or columns]), F.lit(1 << 16))
    df.select(*[number(F.col(f"`{c}`"), kinds[c], seed).alias(f"x{i}") for i, c in enumerate(columns)], h.alias("h")).write.option("compression", "zstd").parquet(path)
    return path


def _gathered(base: DataFrame, columns: list[str], words: dict[int, tuple[np.ndarray, np.ndarray]]) -> Encoded:
    """The codes of all records, which the caller has found to fit. Columns without a dictionary come as numbers and are coded on the driver."""
    m, sent = len(columns), base.sparkSession.sparkContext.broadcast([words[i][0] if i in words else None for i in range(len(columns))])

    def run(batches):
        for part in chunks(batches, m + 1):
            coded = [np.searchsorted(known, x) if known is not None else x for known, x in zip(sent.value, part, strict=False)]
            yield table_of("size bigint, block binary", [pack([*coded, part[m]])])

    blocks = base.mapInArrow(run, "size bigint, block binary").toArrow()  # at most MOST_CELLS times four bytes, compressed
    sent.destroy()
    pieces = [[] for _ in range(m + 1)]
    for size, block in zip(blocks["size"].to_pylist(), blocks["block"].to_pylist(), strict=True):
        *codes, h = unpack(size, block)
        pieces[m].append((h << 40) + (joint(codes, len(h), 5) >> np.uint64(24)).astype(np.int64))
        for i, x in enumerate(codes):
            pieces[i].append(x.astype(f"u{width(len(words[i][0]))}") if i in words else x)
    codes, sizes = [], []
    for i in range(m):
        x = np.concatenate(pieces[i])
        pieces[i] = []
        if i in words:
            sizes.append(len(words[i][0]))
        else:
            values, x = np.unique(x, return_inverse=True)
            sizes.append(len(values))
        codes.append(x.astype(f"u{width(sizes[-1])}"))
    return Encoded(base.sparkSession, columns, codes, sizes, np.argsort(np.concatenate(pieces[m]), kind="stable"))
