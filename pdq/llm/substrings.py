"""Removal of byte strings that a document with a smaller id has too, by suffix sorting of shards.

Every byte of a document goes that is covered by a string of LENGTH bytes which also starts in a document of a smaller id; strings are judged on the
input. Null ids count as larger than any, and texts of one id never remove each other. Null and empty texts have no strings.

Plan: each string has an anchor, its GRAM-byte substring of the least hash (the first of equals), so equal strings have equal anchors at equal places. Documents are
dealt into chunks by a hash; chunks send the hashes of their anchors to shards, which answer which of them other documents have too. The spans of text around
those anchors, all strings of one anchor, go to the anchor's shard, each distinct span of a chunk once with its smallest id: for the chunk's other documents
that alone decides. A shard sorts the suffixes of its distinct spans (see suffix.py), runs of a common prefix of LENGTH bytes are equal strings, and each run's smallest id
answers all its spans. So a passage of a third of all documents is a few spans of each chunk.
"""

from __future__ import annotations

import hashlib
import tempfile
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .common import chunk_count, chunk_of, prepare, struct, table, text_bytes, written
from .suffix import Induction

LENGTH, GRAM = 50, 24
#: Bytes of text whose hashes fit a core's cache.
IN_CACHE = 1 << 18
SHARD_BYTES = 8 << 20
#: Bytes that one sort may hold before its queues go to disk.
SORT_MEMORY = 128 << 20
LAST = np.iinfo(np.int64).max
U = np.uint64
HASH_BYTES = 5
LOW = U((1 << 8 * HASH_BYTES) - 1)
RESULT = [("n_bytes", "bigint"), ("n_removed", "bigint"), ("n_spans", "bigint"), ("kept_sha256", "string")]


def spans(buf: np.ndarray, offs: np.ndarray, length: int, gram: int = GRAM):
    """Strings grouped by anchor: first and last start, hash of the anchor, hash of the whole span with the anchor's place in it, document, the anchor's place in the span."""
    n = len(buf)
    z = np.zeros(0, np.int64)
    if n < length:
        return z, z, z.astype(U), z.astype(U), z, z
    sums = K.prefix(buf)
    up = K.powers(n)[0]
    bits = U(max(21, int(n).bit_length()))
    key = (sums[gram:] - sums[:-gram]) * up[: n - gram + 1]
    key = K.mix(key)
    key >>= bits
    key <<= bits
    key |= np.arange(len(key), dtype=U)
    width, w = length - gram + 1, 1
    while 2 * w <= width:
        key = np.minimum(key[:-w], key[w:])
        w *= 2
    if w < width:
        key = np.minimum(key[: len(key) - (width - w)], key[width - w :])
    anchor = (key & U((1 << int(bits)) - 1)).astype(np.int64)  # of the string that starts at each byte
    doc = np.repeat(np.arange(len(offs) - 1), np.maximum(np.diff(offs) - length + 1, 0))
    start = np.arange(len(doc)) + np.repeat(offs[:-1] - np.concatenate([[0], np.cumsum(np.maximum(np.diff(offs) - length + 1, 0))[:-1]]), np.maximum(np.diff(offs) - length + 1, 0))
    if not len(start):
        return z, z, z.astype(U), z.astype(U), z, z
    anchor = anchor[start]
    cut = np.flatnonzero((np.diff(anchor, prepend=-1) != 0) | (np.diff(doc, prepend=-1) != 0))
    first, last = start[cut], start[np.append(cut[1:], len(start)) - 1]
    at = anchor[cut]
    whole = K.mix(K.span(sums, first, last + length) + (at - first).astype(U) * U(0x9E3779B97F4A7C15))
    return first, last, K.span(sums, at, at + gram), whole, doc[cut], at - first


class Chunk:
    """A chunk's documents (text, doc) with their spans, ordered by anchor (shard, low bytes)."""

    def __init__(self, group: pa.Table, shards: int, length: int):
        self.length = length
        self.buf, self.offs = K.buffers(group.column("text"))
        ids = group.column("doc")
        self.ids = ids.fill_null(LAST).to_numpy()
        parts = [(lo, self.offs[lo], spans(b, o, length)) for lo, _, b, o in K.blocks(self.buf, self.offs, IN_CACHE)]
        join = lambda k, add=None: np.concatenate([p[k] + (0 if add is None else q[add]) for *q, p in parts]) if parts else np.zeros(0, np.int64)
        self.first, self.last, self.row, self.place = join(0, 1), join(1, 1), join(4, 0), join(5)
        h = join(2).astype(U)
        self.whole = join(3).astype(U)
        key = ((h >> U(40)) % U(shards) << U(8 * HASH_BYTES)) | (h & LOW)
        self.keys, self.index = np.unique(key, return_inverse=True)
        self.shard, self.low = (self.keys >> U(8 * HASH_BYTES)).astype(np.int64), self.keys & LOW

    def many(self) -> np.ndarray:
        """Anchors of several documents within the chunk."""
        low, high = np.full(len(self.keys), LAST), np.full(len(self.keys), np.iinfo(np.int64).min)
        np.minimum.at(low, self.index, self.ids[self.row])
        np.maximum.at(high, self.index, self.ids[self.row])
        return low < high

    def candidates(self, shared: list[dict]) -> None:
        """Keeps the spans whose anchors are shared, grouped by content and ordered by shard; sets `rep` (a span of each content) and `least` (its smallest id)."""
        flag = np.zeros(len(self.keys), bool)
        for r in shared:
            a, b = np.searchsorted(self.shard, [r["shard"], r["shard"] + 1])
            flag[a:b] = np.unpackbits(np.frombuffer(zlib.decompress(r["shared"]), np.uint8), count=b - a)
        some = np.flatnonzero(flag[self.index])
        self.first, self.last, self.row, self.place = self.first[some], self.last[some], self.row[some], self.place[some]
        key, where = self.whole[some], self.shard[self.index[some]]
        order = np.lexsort((self.ids[self.row], key, where))
        key, where = key[order], where[order]
        fresh = np.ones(len(order), bool)
        fresh[1:] = (key[1:] != key[:-1]) | (where[1:] != where[:-1])
        at = np.flatnonzero(fresh)
        self.content = np.empty(len(order), np.int64)
        self.content[order] = np.cumsum(fresh) - 1
        self.rep = order[at]
        self.least = self.ids[self.row[self.rep]] if len(at) else np.zeros(0, np.int64)
        self.home = where[at]
        size = self.last - self.first
        if len(at) and not (size == size[self.rep][self.content]).all():
            raise ValueError("two different spans of text have the same hash")

    def covered(self, masks: list[dict]) -> np.ndarray:
        """Which bytes go."""
        size = (self.last - self.first + 1)[self.rep] if len(self.rep) else np.zeros(0, np.int64)
        at = np.concatenate([[0], np.cumsum(size)])
        bits = np.zeros(at[-1], bool)
        for r in masks:
            a, b = np.searchsorted(self.home, [r["shard"], r["shard"] + 1])
            bits[at[a] : at[b]] = np.unpackbits(np.frombuffer(zlib.decompress(r["mask"]), np.uint8), count=at[b] - at[a])
        edge = np.zeros(len(self.buf) + 1, np.int32)
        own = self.ids[self.row] == self.least[self.content] if len(self.content) else np.zeros(0, bool)
        # a content's larger ids lose all of its strings
        lose = np.flatnonzero(~own)
        np.add.at(edge, self.first[lose], 1)
        np.subtract.at(edge, self.last[lose] + self.length, 1)
        keep = np.flatnonzero(own)
        for k in range(0, len(keep), 10_000):  # a few strings of each span at a time
            some = keep[k : k + 10_000]
            n = self.last[some] - self.first[some] + 1
            step = np.arange(n.sum()) - np.repeat(np.concatenate([[0], np.cumsum(n)[:-1]]), n)
            start = (np.repeat(self.first[some], n) + step)[bits[np.repeat(at[self.content[some]], n) + step]]
            np.add.at(edge, start, 1)
            np.subtract.at(edge, start + self.length, 1)
        return np.cumsum(edge[:-1]) > 0


def _low_bytes(h: np.ndarray) -> bytes:
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :HASH_BYTES]).tobytes()


def _from_low(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // HASH_BYTES, 8), np.uint8)
    out[:, :HASH_BYTES] = np.frombuffer(data, np.uint8).reshape(-1, HASH_BYTES)
    return out.view("<u8").ravel()


def shared_anchors(group: pa.Table) -> pa.Table:
    """For each chunk's anchors, whether several documents have them."""
    lows = [_from_low(x.as_py()) for x in group.column("low")]
    many = [np.unpackbits(np.frombuffer(zlib.decompress(x.as_py()), np.uint8), count=len(low)).astype(bool) for x, low in zip(group.column("many"), lows, strict=True)]
    every, flag = np.concatenate(lows), np.concatenate(many)
    order = np.argsort(every)
    every = every[order]
    begin = np.flatnonzero(np.diff(every, prepend=every[:1] + U(1)))
    n = np.diff(begin, append=len(every))
    yes = (n > 1) | np.logical_or.reduceat(flag[order], begin)
    out = np.empty(len(every), bool)
    out[order] = np.repeat(yes, n)
    cut = np.cumsum([0, *map(len, lows)])
    bits = [zlib.compress(np.packbits(out[a:b]).tobytes(), 1) for a, b in zip(cut[:-1], cut[1:], strict=True)]
    return pa.table({"chunk": group.column("chunk"), "shard": group.column("shard"), "shared": pa.array(bits, pa.binary())})


def repeated_strings(group: pa.Table, length: int, memory: int) -> pa.Table:
    """For each chunk's spans in a shard, which of their strings a smaller id has too."""
    sizes = [np.frombuffer(x.as_py(), np.uint32).astype(np.int64) for x in group.column("sizes")]
    least = np.concatenate([np.frombuffer(x.as_py(), np.int64) for x in group.column("least")])
    hashes, anchors, raw = [], [], []
    for mine, packed, places in zip(sizes, group.column("data").to_pylist(), group.column("places").to_pylist(), strict=True):
        data, at = np.frombuffer(zlib.decompress(packed), np.uint8), np.concatenate([[0], np.cumsum(mine)])
        place, sums = np.frombuffer(zlib.decompress(places), np.uint16).astype(np.int64), K.prefix(data)
        hashes.append(K.mix(K.span(sums, at[:-1], at[1:]) + place.astype(U) * U(0x9E3779B97F4A7C15)))
        anchors.append(K.span(sums, at[:-1] + place, at[:-1] + place + GRAM))
        raw.append((data, at))
    size, hashes, anchors = np.concatenate(sizes), np.concatenate(hashes), np.concatenate(anchors)
    _, rep, index = np.unique(hashes, return_index=True, return_inverse=True)
    rep, index = _same_bytes(raw, sizes, rep, index)
    first_id = np.full(len(rep), LAST)
    np.minimum.at(first_id, index, least)
    strings = size[rep] - length + 1
    first_string = np.concatenate([[0], np.cumsum(strings)])
    best = np.repeat(first_id, strings)
    # equal strings have equal anchors: only spans that share theirs with a different span can hold strings of others
    _, who, spread = np.unique(anchors[rep], return_inverse=True, return_counts=True)
    mixed = np.flatnonzero(spread[who] > 1)
    if len(mixed):
        part = np.concatenate([np.full(len(m), i) for i, m in enumerate(sizes)])[rep[mixed]]
        inner_at = rep[mixed] - np.concatenate([[0], np.cumsum([len(m) for m in sizes])])[part]
        bytes_of = [raw[i][0][raw[i][1][j] : raw[i][1][j + 1]] for i, j in zip(part, inner_at, strict=True)]
        some = np.concatenate(bytes_of)
        at = np.concatenate([[0], np.cumsum(size[rep[mixed]])])
        _least_of_strings(some, at, length, memory, first_id[mixed], strings[mixed], first_string[mixed], best)
    del raw
    out, k = [], 0
    for mine in sizes:
        n = len(mine)
        ix = index[k : k + n]
        m = strings[ix]
        flat = np.repeat(first_string[ix] - np.concatenate([[0], np.cumsum(m)[:-1]]), m) + np.arange(m.sum())
        out.append(zlib.compress(np.packbits(best[flat] < np.repeat(least[k : k + n], m)).tobytes(), 1))
        k += n
    return pa.table({"chunk": group.column("chunk"), "shard": group.column("shard"), "mask": pa.array(out, pa.binary())})


def _same_bytes(raw: list[tuple[np.ndarray, np.ndarray]], sizes: list[np.ndarray], rep: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans stand for equal ones only where their bytes are equal too; others of the same hash stand for themselves."""
    part = np.repeat(np.arange(len(sizes)), [len(m) for m in sizes])
    begin = np.concatenate([[0], np.cumsum([len(m) for m in sizes])])
    apart = [
        k for k in np.flatnonzero(rep[index] != np.arange(len(index))).tolist()
        if _span(raw, part, begin, k) != _span(raw, part, begin, int(rep[index[k]]))
    ]
    index[apart] = len(rep) + np.arange(len(apart))
    return np.append(rep, np.array(apart, rep.dtype)), index


def _span(raw: list[tuple[np.ndarray, np.ndarray]], part: np.ndarray, begin: np.ndarray, k: int) -> bytes:
    data, at = raw[part[k]]
    j = k - begin[part[k]]
    return data[at[j] : at[j + 1]].tobytes()


def _least_of_strings(data: np.ndarray, at: np.ndarray, length: int, memory: int, owner_of: np.ndarray, strings: np.ndarray, first_string: np.ndarray, best: np.ndarray) -> None:
    """Sets best[string] to the smallest owner of an equal string, from the sorted suffixes of all spans (data[at[i]:at[i + 1]])."""
    n = len(strings)
    text = np.ones(len(data) + n, np.uint16)
    inner = np.ones(len(text), bool)
    inner[at[1:] + np.arange(n)] = False
    text[inner] = data
    text[inner] += np.uint16(2)
    start = at[:-1] + np.arange(n)
    local = np.concatenate([[0], np.cumsum(strings)])
    step = np.arange(local[-1]) - np.repeat(local[:-1], strings)
    place = np.full(len(text), -1, np.int64)
    place[np.repeat(start, strings) + step] = np.repeat(first_string, strings) + step
    owner = best  # each string's own smallest id so far
    open_at, open_min = np.zeros(0, np.int64), LAST
    with tempfile.TemporaryDirectory() as folder:
        for pos, lcp in Induction(text, folder, memory, limit=length).descending():
            inside = pos < len(text)
            pos, lcp = pos[inside], lcp[inside]
            if not len(pos):
                continue
            run = np.cumsum(lcp < length)
            p = place[pos]
            real = p >= 0
            head = real & (run == 0)  # goes on with the run that is open
            open_at = np.concatenate([open_at, p[head]])
            open_min = min(open_min, owner[p[head]].min(initial=LAST))
            tail = real & (run > 0)
            if run[-1] > 0:  # the run that was open ends
                best[open_at] = open_min
                q, r = p[tail], run[tail]
                ended = r < run[-1]
                begin = np.flatnonzero(np.diff(r[ended], prepend=-1))
                if len(begin):
                    low = np.minimum.reduceat(owner[q[ended]], begin)
                    best[q[ended]] = np.repeat(low, np.diff(begin, append=ended.sum()))
                open_at, open_min = q[~ended], owner[q[~ended]].min(initial=LAST)
        best[open_at] = open_min


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", carry: list[str] | None = None, length: int = LENGTH, memory: int = SORT_MEMORY, replace: bool = False) -> DataFrame:
    """Columns `carry` (the key, if none are named) and RESULT for each document.

    replace: instead, the documents' own columns, the text without the characters all of whose bytes go; n_chars, where there is one, follows.
    """
    spark = docs.sparkSession
    prepare(spark)
    total = text_bytes(docs, text)
    shards = max(-(-total // SHARD_BYTES), 2 * spark.sparkContext.defaultParallelism)
    carry = docs.columns if replace else [c for c in (carry or [key]) if c not in {n for n, _ in RESULT}]
    n_carry = len(carry)
    own = [F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(carry)]
    dealt = docs.select(*own, F.col(f"`{key}`").cast("bigint").alias("doc"), F.col(f"`{text}`").alias("text"))
    if replace:
        dealt = dealt.drop(f"c{carry.index(text)}")
    dealt = dealt.withColumn("chunk", chunk_of(chunk_count(total, spark), "doc", "text"))

    def ask(key: tuple, group: pa.Table) -> pa.Table:
        K.trim()
        c = Chunk(group, shards, length)
        cut = np.searchsorted(c.shard, np.arange(shards + 1))
        some, many = np.flatnonzero(np.diff(cut)), c.many()
        return pa.table({
            "shard": pa.array(some, pa.int32()), "chunk": pa.array([key[0].as_py()] * len(some), pa.int32()),
            "low": pa.array([_low_bytes(c.low[cut[s] : cut[s + 1]]) for s in some], pa.binary()),
            "many": pa.array([zlib.compress(np.packbits(many[cut[s] : cut[s + 1]]).tobytes(), 1) for s in some], pa.binary()),
        })

    def answer(key: tuple, group: pa.Table) -> pa.Table:
        return shared_anchors(group)

    def send(key: tuple, group: pa.Table, shared: pa.Table) -> pa.Table:
        K.trim()
        c = Chunk(group, shards, length)
        c.candidates(shared.to_pylist())
        cut = np.searchsorted(c.home, np.arange(shards + 1))
        some = np.flatnonzero(np.diff(cut))
        first, end = c.first[c.rep], c.last[c.rep] + length
        data = [K.gather(c.buf, first[cut[s] : cut[s + 1]], end[cut[s] : cut[s + 1]])[0] for s in some]
        return pa.table({
            "shard": pa.array(some, pa.int32()), "chunk": pa.array([key[0].as_py()] * len(some), pa.int32()),
            "sizes": pa.array([(end - first)[cut[s] : cut[s + 1]].astype(np.uint32).tobytes() for s in some], pa.binary()),
            "least": pa.array([c.least[cut[s] : cut[s + 1]].tobytes() for s in some], pa.binary()),
            "places": pa.array([zlib.compress(c.place[c.rep[cut[s] : cut[s + 1]]].astype(np.uint16).tobytes(), 1) for s in some], pa.binary()),
            "data": pa.array([zlib.compress(d.tobytes(), 1) for d in data], pa.binary()),
        })

    def sort(key: tuple, group: pa.Table) -> pa.Table:
        K.trim()
        return repeated_strings(group, length, memory)

    def finish(key: tuple, group: pa.Table, replies: pa.Table) -> pa.Table:
        K.trim()
        c = Chunk(group, shards, length)
        rows = replies.to_pylist()
        c.candidates([r for r in rows if r["shared"] is not None])
        gone = c.covered([r for r in rows if r["mask"] is not None])
        if replace:
            lead = np.flatnonzero((c.buf & 0xC0) != 0x80)
            whole = np.logical_and.reduceat(gone, lead) if len(lead) else gone
            gone = np.repeat(whole, np.diff(lead, append=len(c.buf))) if len(lead) else gone
        kept = c.buf[~gone]
        left = np.concatenate([[0], np.cumsum(~gone)])[c.offs]
        if replace:
            texts = pa.StringArray.from_buffers(len(c.ids), pa.py_buffer(left.astype(np.int32).tobytes()), pa.py_buffer(kept.tobytes()))
            valid = group.column("text").is_valid().combine_chunks()
            texts = pa.compute.if_else(valid, texts, pa.scalar(None, pa.string()))
            lead = np.concatenate([[0], np.cumsum((kept & 0xC0) != 0x80)])[left]
            cols = {}
            for i, name in enumerate(carry):
                cols[f"c{i}"] = texts if name == text else pa.array(np.diff(lead)).cast(group.schema.field(f"c{i}").type) if name == "n_chars" else group.column(f"c{i}")
            return pa.table(cols)
        begins = gone.copy()
        begins[1:] &= ~gone[:-1]
        begins[c.offs[:-1][c.offs[:-1] < len(gone)]] |= gone[c.offs[:-1][c.offs[:-1] < len(gone)]]
        runs = np.concatenate([[0], np.cumsum(begins)])[c.offs]
        size = np.diff(c.offs)
        sha = [hashlib.sha256(kept[a:b]).hexdigest() for a, b in zip(left[:-1], left[1:], strict=True)]
        found = {f"c{i}": group.column(f"c{i}") for i in range(n_carry)}
        return pa.table(found | {"n_bytes": pa.array(size), "n_removed": pa.array(size - np.diff(left)), "n_spans": pa.array(np.diff(runs)), "kept_sha256": pa.array(sha, pa.string())})

    asked = dealt.select("doc", "text", "chunk") if not replace else dealt
    requests = asked.groupBy("chunk").applyInArrow(ask, "shard int, chunk int, low binary, many binary")
    shared = written(requests.groupBy("shard").applyInArrow(answer, "chunk int, shard int, shared binary"), "shared")
    sent = asked.groupBy("chunk").cogroup(shared.groupBy("chunk")).applyInArrow(send, "shard int, chunk int, sizes binary, least binary, places binary, data binary")
    masks = written(sent.groupBy("shard").applyInArrow(sort, "chunk int, shard int, mask binary"), "masks")
    both = shared.unionByName(masks, allowMissingColumns=True)
    types = {f.name: f.dataType for f in docs.schema.fields}
    schema = T.StructType([T.StructField(f"c{i}", types[c]) for i, c in enumerate(carry)] + ([] if replace else struct(RESULT).fields))
    out = dealt.groupBy("chunk").cogroup(both.groupBy("chunk")).applyInArrow(finish, schema)
    return out.withColumnsRenamed({f"c{i}": c for i, c in enumerate(carry)})


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP2_SQL = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS s FROM (SELECT doc_id, h, unnest(range(0, greatest(len(h) // 2 - 49, 0))) AS i FROM d)),
hit AS (SELECT doc_id, i FROM (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY md5(s)) AS least FROM w) WHERE least < doc_id),
b AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS p FROM hit),
r AS (SELECT doc_id, count(*) AS n, count(*) FILTER (WHERE fresh) AS runs FROM (SELECT doc_id, p, coalesce(p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) > 1, true) AS fresh FROM b) GROUP BY doc_id),
k AS (SELECT doc_id, string_agg(c, '' ORDER BY p) AS kept FROM (SELECT d.doc_id, p, substr(h, 2 * p + 1, 2) AS c FROM (SELECT doc_id, h, unnest(range(0, len(h) // 2)) AS p FROM d WHERE doc_id IN (SELECT doc_id FROM r)) d ANTI JOIN b USING (doc_id, p)) GROUP BY doc_id)
SELECT d.doc_id, (len(h) // 2)::BIGINT AS n_bytes, coalesce(r.n, 0)::BIGINT AS n_removed, coalesce(r.runs, 0)::BIGINT AS n_spans,
  sha256(CASE WHEN r.n IS NULL THEN unhex(h) ELSE unhex(coalesce(k.kept, '')) END) AS kept_sha256
FROM d LEFT JOIN r USING (doc_id) LEFT JOIN k USING (doc_id)
"""
