"""Benchmark decontamination by greedy string tiling.

Tokens are runs of bytes other than white space and ASCII punctuation, lower-cased in ASCII. A document and a test item that share a seed, LEAST
consecutive tokens, are tiled: the longest common runs of tokens that are not marked yet, found by running Karp-Rabin windows of falling
length, are marked in both, so passages may come in any order. The item counts as leaked if its tiles cover enough of its tokens.
An item of fewer than LEAST tokens is one seed. Null and empty texts and items have no tokens and never match.

The seeds are joined in blocks of the benchmark of about BLOCK_BYTES of text. A benchmark of one block is broadcast to the pass over the documents. Of a larger one, the blocks go one
after another: each is broadcast, passed by all documents, its hits written by the hash of the document's text, and dropped before the next, so what is broadcast at once is bounded
whatever the benchmark's size; then the documents are joined with the hits. Ties: tiles of equal length are marked in order of their place in the item, then in the text; repeated rows of an item
count once, items of null id not at all, and columns of the input that are named like results are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .common import prepare, table, text_bytes, written

LEAST, COVERAGE = 5, 0.5
BLOCK_BYTES = 16 << 20
FOUND = pa.list_(pa.struct([("item", pa.int64()), ("covered", pa.float64())]))
RESULT = [("contaminated", "boolean"), ("coverage", "double"), ("item_id", "bigint"), ("items", "array<bigint>")]


def tokens(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash and document of each token."""
    start, end, doc = K.words(buf, offs, K.BREAK)
    return K.span(K.prefix(buf, K.BYTE_LOWER), start, end), doc


def _windows(seq: np.ndarray, free: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts and Karp-Rabin hashes of windows whose tokens are all free."""
    h = K.runs(seq, size)
    if not len(h):
        return np.zeros(0, np.int64), h
    taken = np.concatenate([[0], np.cumsum(~free)])
    at = np.flatnonzero(taken[size:] == taken[:-size])
    return at, h[at]


def tile(text: np.ndarray, item: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Greedy tiles (position in text, position in item, length) of two token sequences."""
    free_t, free_i, out = np.ones(len(text), bool), np.ones(len(item), bool), []
    size = max(least, min(len(item), len(text), 4 * least))
    while size <= min(len(item), len(text)):
        at_i, h_i = _windows(item, free_i, size)
        at_t, h_t = _windows(text, free_t, size)
        order = np.argsort(h_i, kind="stable")
        h_i, at_i = h_i[order], at_i[order]
        lo, hi = np.searchsorted(h_i, h_t, "left"), np.searchsorted(h_i, h_t, "right")
        found = []
        for k in np.flatnonzero(hi > lo):
            for m in range(lo[k], hi[k]):
                t, i, n = int(at_t[k]), int(at_i[m]), 0
                if t and i and free_t[t - 1] and free_i[i - 1] and text[t - 1] == item[i - 1]:
                    continue  # a longer match begins before
                most = min(len(text) - t, len(item) - i)
                while n < most and text[t + n] == item[i + n] and free_t[t + n] and free_i[i + n]:
                    n += 1
                if n >= size:
                    found.append((n, t, i))
        longest = max(found, default=(0,))[0]
        if longest > 2 * size:
            size = longest
            continue
        cut = 0
        for n, t, i in sorted(found, key=lambda x: (-x[0], x[2], x[1])):
            if n < cut:
                break  # what is left of a longer match goes first
            if free_t[t : t + n].all() and free_i[i : i + n].all():
                free_t[t : t + n] = free_i[i : i + n] = False
                out.append((t, i, n))
            else:
                cut = n
        if cut:
            continue
        if size == least:
            break
        size = max(least, size // 2)
    return out


class Benchmark:
    """A block of test items: their tokens, and the postings of their seeds."""

    def __init__(self, ids: list[int], texts: list[str | None], least: int = LEAST):
        self.ids, self.least = ids, least
        h, doc = tokens(*K.buffers(pa.array(texts, pa.string())))
        cut = np.searchsorted(doc, np.arange(len(ids) + 1))
        self.items = [h[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]
        self.seeds = {}
        for size in sorted({min(least, len(x)) for x in self.items if len(x)}):
            mine = [(k, x) for k, x in enumerate(self.items) if min(least, len(x)) == size]
            keys = [K.runs(x, size) for _, x in mine]
            key = np.concatenate(keys)
            item = np.repeat([k for k, _ in mine], [len(k) for k in keys])
            pos = np.concatenate([np.arange(len(k)) for k in keys])
            order = np.argsort(key, kind="stable")
            self.seeds[size] = key[order], item[order], pos[order]

    def leaks(self, h: np.ndarray, doc: np.ndarray, threshold: float) -> list[tuple[int, int, float]]:
        """(document, item, coverage) of the items whose tiles in a document reach the threshold."""
        out = []
        for size, (keys, items, at) in self.seeds.items():
            run = K.runs(h, size)
            if not len(run):
                continue
            whole = np.flatnonzero(doc[: len(run)] == doc[size - 1 :])
            lo = np.searchsorted(keys, run[whole], "left")
            hit = np.flatnonzero(keys[np.minimum(lo, len(keys) - 1)] == run[whole])
            if not len(hit):
                continue
            lo, where = lo[hit], whole[hit]
            n = np.searchsorted(keys, run[where], "right") - lo
            post = np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
            where = np.repeat(where, n)
            pair = doc[where] * len(self.items) + items[post]
            order = np.lexsort((at[post], pair))
            pair, pos, where = pair[order], at[post][order], where[order]
            begin = np.flatnonzero(np.diff(pair, prepend=-1))
            # what all seeds of a pair cover is the most that tiles can cover
            gap = np.minimum(np.diff(pos, append=1 << 40), size)
            gap[[*(begin[1:] - 1), len(gap) - 1]] = size
            most = np.add.reduceat(gap, begin)
            end = [*begin[1:], len(pair)]
            for k, (a, b) in enumerate(zip(begin, end, strict=True)):
                item = self.items[int(pair[a]) % len(self.items)]
                if most[k] < threshold * len(item):
                    continue
                spots = np.unique((where[a:b][:, None] + np.arange(size)).ravel())
                jump = np.flatnonzero(np.diff(spots) > 1) + 1
                # matches lie within runs of seeds; marks between runs keep them apart
                seq = np.insert(h[spots], jump, K.mix(np.arange(len(jump), dtype=K.U)))
                covered = sum(n for _, _, n in tile(seq, item, size)) / len(item)
                if covered >= threshold:
                    out.append((int(pair[a]) // len(self.items), self.ids[int(pair[a]) % len(self.items)], covered))
        return out


def screen(docs: DataFrame, benchmark: DataFrame, text: str = "text", carry: list[str] | None = None, threshold: float = COVERAGE, least: int = LEAST, keep_only: bool = False) -> DataFrame:
    """Columns `carry` (all, if none are named) and RESULT for each document; with keep_only, the clean documents' own columns.

    benchmark: item_id, text. item_id is the best covered leaked item (the smallest id of equals), items lists all of them.
    """
    prepare(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    names = {n for n, _ in RESULT}
    carry = [c for c in (carry or docs.columns) if keep_only or c not in names]
    items = benchmark.select("item_id", "text").filter(F.col("item_id").isNotNull()).distinct()
    n_blocks = max(1, -(-text_bytes(items) // BLOCK_BYTES))

    def hits(source: DataFrame, k: int) -> tuple[DataFrame, Broadcast]:
        """The source with __found, the items of block k that its last column, a text, holds, instead of that column."""
        block = items.filter(F.pmod(F.xxhash64("text"), F.lit(n_blocks)) == k).orderBy("item_id", "text").collect()  # about BLOCK_BYTES
        sent = sc.broadcast(Benchmark([r["item_id"] for r in block], [r["text"] for r in block], least))
        n = len(source.columns) - 1

        def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                rows: list[list] = [[] for _ in range(batch.num_rows)]
                for lo, _, b, o in K.blocks(*K.buffers(batch.column(n))):
                    for doc, item, covered in sent.value.leaks(*tokens(b, o), threshold):
                        rows[doc + lo].append({"item": item, "covered": covered})
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(rows, FOUND)], [*batch.schema.names[:-1], "__found"])

        return source.mapInArrow(search, T.StructType([*source.schema.fields[:-1], T.StructField("__found", T.DataType.fromDDL("array<struct<item:bigint,covered:double>>"))])), sent

    if n_blocks == 1:
        source, _ = hits(docs.select(*[F.col(f"`{c}`") for c in carry], F.col(text).alias("__text")), 0)
    else:
        own = [F.xxhash64(F.lit(s), text).alias(f"__t{s}") for s in (0, 1)]
        every = []
        for k in range(n_blocks):
            part, sent = hits(docs.filter(F.length(text) > 0).select(*own, F.col(text).alias("__text")), k)
            every.append(written(part.filter(F.size("__found") > 0).distinct(), "leaks"))
            sent.destroy()
        per = reduce(DataFrame.unionByName, every).groupBy("__t0", "__t1").agg(F.flatten(F.collect_list("__found")).alias("__found"))  # an item once for each text that holds it
        source = docs.select(*[F.col(f"`{c}`") for c in carry], *own).join(per, ["__t0", "__t1"], "left")
        source = source.select(*[F.col(f"`{c}`") for c in carry], F.coalesce("__found", F.array().cast("array<struct<item:bigint,covered:double>>")).alias("__found"))
    found = F.col("__found")
    if keep_only:
        return source.filter(F.size(found) == 0).select(*[F.col(f"`{c}`") for c in carry])
    best = F.array_min(F.transform(found, lambda x: F.struct((-x["covered"]).alias("minus"), x["item"].alias("item"))))
    return source.select(
        *[F.col(f"`{c}`") for c in carry], (F.size(found) > 0).alias("contaminated"), F.coalesce(-best["minus"], F.lit(0.0)).alias("coverage"),
        best["item"].alias("item_id"), F.array_sort(F.array_distinct(F.transform(found, lambda x: x["item"]))).alias("items"),
    )


def op8_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return screen(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), carry=["doc_id"])
