"""Near-duplicates by consistent weighted sampling over TF-IDF shingles, banded, and verified by weighted Jaccard similarity.

A shingle is five consecutive words (white space apart, A-Z lower-cased); shorter texts are one shingle. Its weight in a document is its count there times
1 + IDF * log(N/df) / log(N), so it lies between 1 and 1 + IDF times the count: a large group of copies doesn't fall apart by its own differences. Texts
without a word are duplicates of nothing. Rows of null id are kept, with a null class; rows that share an id share its class.

Plan: documents are dealt into chunks by a hash. Chunks send their distinct shingles to shards, which count documents over the corpus
and answer with the counts above one. Chunks then draw the samples (improved consistent weighted sampling), whose bands are
grouped; equal texts stand in by their smallest id, so no pair of copies is ever listed. A band's documents are compared with its smallest id, the
pivot: (family, salt) groups of at most about GROUP documents get the weights from the chunks. Weighted Jaccard distance is a metric, so within a
group a document needs comparing only with those whose distance from the pivot differs by at most 1 - threshold. In larger families, the links of all families
are put together to components first, so only members outside their family's main component are left: they meet a hub, the member whose shingles most documents
have, and what the hub leaves meets all members of the family whose distance from the pivot allows a link. So no pair in a family that is similar enough stays
in two components, whatever the blocks. Classes are the connected components of the verified links.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernel as K
from .common import chunk_count, chunk_of, prepare, struct, table, text_bytes, written
from .components import components

WIDTH, THRESHOLD = 5, 0.8
BANDS, ROWS, IDF = 10, 3, 0.5
GROUP = 200
#: Members of a large family are dealt by steps of their distance from the pivot (0 to 1).
STEP, STEPS = 0.05, 21
#: Up to so many documents, their ids are broadcast to the scan of the texts.
FEW = 50_000
SHARD_BYTES = 16 << 20
HASH_BYTES = 5
U = np.uint64


def _gamma_table() -> np.ndarray:
    """Quantiles of the Gamma(2, 1) distribution at 65536 even steps."""
    x = np.concatenate([np.linspace(0, 1, 20001)[1:] ** 2, np.linspace(1, 40, 80000)[1:]])
    return np.interp((np.arange(65536) + 0.5) / 65536, 1 - (1 + x) * np.exp(-x), x).astype(np.float32)


GAMMA = _gamma_table()
LOG_GAMMA = np.log(GAMMA)


def shingles(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of each document, ordered by document: document, hash, count; and two hashes of each document's words (0: none)."""
    n = len(offs) - 1
    start, end, doc = K.words(buf, offs)
    h = K.span(K.prefix(buf, K.BYTE_LOWER), start, end)
    count = K.sum_by(doc, n)
    first = np.searchsorted(doc, np.arange(n))
    run = K.runs(h, WIDTH)
    whole = np.flatnonzero(doc[: len(run)] == doc[WIDTH - 1 :])
    owner, value = doc[whole], run[whole]
    up, down = K.powers(len(h))
    sums = np.zeros(len(h) + 1, U)
    np.cumsum(h * down[: len(h)], out=sums[1:])
    text = np.stack([K.mix((sums[first + count] - sums[first]) * up[first] + U(s) * count.astype(U)) for s in (0x51, 0xA7)], 1)
    sums2 = np.zeros(len(h) + 1, U)
    np.cumsum(K.mix(h ^ U(0x5DEECE66D)) * down[: len(h)], out=sums2[1:])
    text[:, 1] = K.mix((sums2[first + count] - sums2[first]) * up[first] + count.astype(U))
    text[count == 0] = 0
    short = np.flatnonzero((count > 0) & (count < WIDTH))
    owner, value = np.concatenate([owner, short]), np.concatenate([value, text[short, 0]])
    key = K.mix(value ^ (owner.astype(U) + U(1)) * U(0xD6E8FEB86659FD93))
    order = np.argsort(key)
    at = np.flatnonzero(np.diff(key[order], prepend=~key[order[:1]]))
    seen = np.minimum.reduceat(order, at) if len(at) else order
    again = np.argsort(owner[seen] * (len(value) + 1) + seen)
    return owner[seen[again]], value[seen[again]], np.diff(at, append=len(value))[again], text


def sample(h: np.ndarray, log_weight: np.ndarray, begin: np.ndarray, draws: int) -> np.ndarray:
    """Consistent weighted samples of each document (a run of h from each of `begin`): a 64-bit hash for each draw."""
    out = np.empty((len(begin), draws), U)
    place = np.arange(len(h), dtype=U)
    for j in range(draws):
        u = h ^ U((j + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
        u *= U(0xBF58476D1CE4E5B9)
        u ^= u >> U(29)
        u *= U(0x94D049BB133111EB)
        u ^= u >> U(32)
        r = GAMMA[(u & U(0xFFFF)).astype(np.int32)]
        beta = ((u >> U(16)) & U(0xFFFF)).astype(np.float32) / np.float32(65536)
        c = LOG_GAMMA[(u >> U(40) & U(0xFFFF)).astype(np.int32)]
        t = np.floor(log_weight / r + beta)
        a = c - r * (t - beta + np.float32(1))
        bits = a.view(np.uint32)
        key = np.where(bits >> 31, ~bits, bits | np.uint32(1 << 31)).astype(U) << U(32)
        key |= place
        best = (np.minimum.reduceat(key, begin) & U(0xFFFFFFFF)).astype(np.int64) if len(begin) else np.zeros(0, np.int64)
        out[:, j] = K.mix(h[best] + t[best].astype(np.int64).astype(U) * U(0x2545F4914F6CDD1D))
    return out


def low_bytes(h: np.ndarray) -> bytes:
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :HASH_BYTES]).tobytes()


def from_low(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // HASH_BYTES, 8), np.uint8)
    out[:, :HASH_BYTES] = np.frombuffer(data, np.uint8).reshape(-1, HASH_BYTES)
    return out.view("<u8").ravel()


LOW = U((1 << 8 * HASH_BYTES) - 1)


def chunk_shingles(texts):
    """All documents' shingles (document, hash, count), and the documents' text hashes."""
    parts = [(shingles(b, o), lo) for lo, _, b, o in K.blocks(*K.buffers(texts))]
    doc = np.concatenate([p[0] + lo for p, lo in parts]) if parts else np.zeros(0, np.int64)
    h, count = (np.concatenate([p[k] for p, _ in parts]) if parts else np.zeros(0, U) for k in (1, 2))
    text = np.concatenate([p[3] for p, _ in parts]) if parts else np.zeros((0, 2), U)
    return doc, h, count, text


def request(key, group: pa.Table, shards: int) -> pa.Table:
    kinds, docs = np.unique(shingle_key(chunk_shingles(group.column("text"))[1], shards), return_counts=True)
    shard, low = (kinds >> U(8 * HASH_BYTES)).astype(np.int64), kinds & LOW
    cut = np.searchsorted(shard, np.arange(shards + 1))
    some = np.flatnonzero(np.diff(cut))
    more = [np.flatnonzero(docs[cut[s] : cut[s + 1]] > 1) for s in some]
    return pa.table({
        "shard": pa.array(some, pa.int32()), "chunk": pa.array([key[0].as_py()] * len(some), pa.int32()),
        "low": pa.array([low_bytes(low[cut[s] : cut[s + 1]]) for s in some], pa.binary()),
        "more": pa.array([zlib.compress(np.stack([m, docs[cut[s] : cut[s + 1]][m]]).astype(np.uint32).tobytes(), 1) for s, m in zip(some, more, strict=True)], pa.binary()),
    })


def reply(key, group: pa.Table) -> pa.Table:
    """For each chunk's request, the shingles of more than one document, and of how many."""
    lows = [from_low(x.as_py()) for x in group.column("low")]
    counts = []
    for low, more in zip(lows, group.column("more").to_pylist(), strict=True):
        c = np.ones(len(low), np.int64)
        at, n = np.frombuffer(zlib.decompress(more), np.uint32).reshape(2, -1)
        c[at] = n
        counts.append(c)
    every = np.concatenate(lows)
    order = np.argsort(every)
    every = every[order]
    begin = np.flatnonzero(np.diff(every, prepend=every[:1] + U(1)))
    total = np.empty(len(every), np.int64)
    total[order] = np.repeat(np.add.reduceat(np.concatenate(counts)[order], begin), np.diff(begin, append=len(every)))
    cut = np.cumsum([0, *map(len, lows)])
    lists, df = [], []
    for low, a, b in zip(lows, cut[:-1], cut[1:], strict=True):
        at = np.flatnonzero(total[a:b] > 1)
        lists.append(low_bytes(low[at]))
        df.append(zlib.compress(total[a:b][at].astype(np.uint32).tobytes(), 1))
    return pa.table({"chunk": group.column("chunk"), "shard": group.column("shard"), "low": pa.array(lists, pa.binary()), "df": pa.array(df, pa.binary())})


def shingle_key(h: np.ndarray, shards: int) -> np.ndarray:
    """A shingle's shard and low bytes, as one number."""
    return ((h >> U(40)) % U(shards) << U(8 * HASH_BYTES)) | (h & LOW)


def frequencies(h: np.ndarray, shards: int, replies: list[dict]) -> np.ndarray:
    """Documents of each shingle, over the corpus."""
    replies = sorted((r for r in replies if r["df"] is not None), key=lambda r: r["shard"])
    known = np.concatenate([from_low(r["low"]) | U(r["shard"]) << U(8 * HASH_BYTES) for r in replies]) if replies else np.zeros(0, U)
    count = np.concatenate([np.frombuffer(zlib.decompress(r["df"]), np.uint32) for r in replies]) if replies else np.zeros(0, np.uint32)
    df = np.ones(len(h), np.int64)
    if len(known):
        key = shingle_key(h, shards)
        at = np.minimum(np.searchsorted(known, key), len(known) - 1)
        hit = known[at] == key
        df[hit] = count[at[hit]]
    return df


def weights(count: np.ndarray, df: np.ndarray, n_docs: int, idf: float | None = IDF) -> np.ndarray:
    """TF-IDF weights: count times 1 + idf * log(N/df) / log(N); None: the plain form, count times log(1 + N/df)."""
    rare = n_docs / np.minimum(df, n_docs)
    return count * (np.log1p(rare) if idf is None else 1 + idf * np.log(rare) / np.log(max(n_docs, 2)))


def jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard similarity of two (sorted hashes, weights)."""
    at = np.minimum(np.searchsorted(b[0], a[0]), len(b[0]) - 1)
    hit = b[0][at] == a[0]
    low = np.minimum(a[1][hit], b[1][at[hit]]).sum()
    return float(low / max(a[1].sum() + b[1].sum() - low, 1e-300))


def root(parent: dict[int, int], x: int) -> int:
    while parent[x] != x:
        parent[x] = x = parent[parent[x]]
    return x


def verify(vec: dict[int, tuple[np.ndarray, np.ndarray]], pivot: int | None, threshold: float) -> tuple[list[tuple[int, int, float]], dict[int, float]]:
    """Links (a, b, similarity) that connect all that is similar enough within a group, and each member's distance from the pivot (the smallest id, if there is none).
    Pairs that are connected already aren't compared."""
    center = pivot if pivot in vec else min(vec)
    far = {d: 0.0 if d == center else 1 - jaccard(vec[center], v) for d, v in vec.items()}
    near = sorted(d for d, f in far.items() if 1 - f >= threshold and d != center)
    links = [(center, d, 1 - far[d]) for d in near]
    part = {d: d for d in vec} | dict.fromkeys(near, center)
    rest = sorted(vec.keys() - {center, *near})
    slack = 1 - threshold + 1e-9
    for k, x in enumerate(rest):
        for y in [*near, *rest[:k]]:
            if abs(far[x] - far[y]) <= slack and (u := root(part, x)) != (v := root(part, y)) and (s := jaccard(vec[x], vec[y])) >= threshold:
                links.append((x, y, s))
                part[max(u, v)] = min(u, v)
    return links, far


def verify_across(vec: dict[int, tuple[np.ndarray, np.ndarray]], far: dict[int, float], part: dict[int, int], left: set[int], met: set[int], threshold: float) -> list[tuple[int, int, float]]:
    """Links between the members `left` and `met` of one family; part: the component each is known to be in, far: its distance from the family's pivot.
    Members that are connected by then aren't compared."""
    links, parent, slack = [], {p: p for p in part.values()}, 1 - threshold + 1e-9
    for x in sorted(left):
        for y in sorted(met):
            if abs(far[x] - far[y]) <= slack and (u := root(parent, part[x])) != (v := root(parent, part[y])) and (s := jaccard(vec[x], vec[y])) >= threshold:
                links.append((x, y, s))
                parent[max(u, v)] = min(u, v)
    return links


class NearDuplicates:
    """Links and classes of the documents (key: an integer column, text)."""

    def __init__(self, docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, idf: float | None = IDF):
        spark = docs.sparkSession
        prepare(spark)
        self.threshold, self.bands, self.rows, self.idf = threshold, bands, rows, idf
        total = text_bytes(docs, text)
        self.n_docs = max(docs.count(), 1)
        self.shards = shards = max(-(-total // SHARD_BYTES), 2 * spark.sparkContext.defaultParallelism)
        n = chunk_count(total, spark)
        self.key = key
        self.docs = docs.select(F.col(key).cast("bigint").alias("doc"), F.col(text).alias("text")).withColumn("chunk", chunk_of(n, "doc", "text"))
        self.n_chunks = n

        def ask(key: tuple, group: pa.Table) -> pa.Table:
            K.trim()
            return request(key, group, shards)

        def answer(key: tuple, group: pa.Table) -> pa.Table:
            K.trim()
            return reply(key, group)

        asked = self.docs.groupBy("chunk").applyInArrow(ask, "shard int, chunk int, low binary, more binary")
        self.df = written(asked.groupBy("shard").applyInArrow(answer, "chunk int, shard int, low binary, df binary"), "df")

    def signatures(self) -> DataFrame:
        """doc, chunk, t1 and t2 (hashes of the words; null without words) and bands, an array of BANDS hashes."""
        shards, n_docs, bands, rows, idf = self.shards, self.n_docs, self.bands, self.rows, self.idf

        def sign(key: tuple, group: pa.Table, replies: pa.Table) -> pa.Table:
            K.trim()
            doc, h, count, text = chunk_shingles(group.column("text"))
            lw = np.log(weights(count, frequencies(h, shards, replies.to_pylist()), n_docs, idf)).astype(np.float32)
            begin = np.flatnonzero(np.diff(doc, prepend=-1))
            own = doc[begin]
            out = np.zeros((group.num_rows, bands), np.int64)
            for a in range(0, len(begin), 128):  # small enough for the caches
                b = min(a + 128, len(begin))
                lo, hi = begin[a], begin[b] if b < len(begin) else len(h)
                s = sample(h[lo:hi], lw[lo:hi], begin[a:b] - lo, bands * rows)
                for k in range(bands):
                    v = np.full(len(s), k + 1, U)
                    for j in range(rows):
                        v = K.mix(v * U(0x9E3779B97F4A7C15) + s[:, k * rows + j])
                    out[own[a:b], k] = v.view(np.int64)
            has = np.zeros(group.num_rows, bool)
            has[own] = True
            t = text.view(np.int64).reshape(-1, 2)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(has * bands)]), pa.int32()), pa.array(out[has].ravel()))
            return pa.table({"doc": group.column("doc"), "chunk": group.column("chunk"), "t1": pa.array(t[:, 0], mask=~has), "t2": pa.array(t[:, 1], mask=~has), "bands": lists})

        return self.docs.groupBy("chunk").cogroup(self.df.groupBy("chunk")).applyInArrow(sign, "doc bigint, chunk int, t1 bigint, t2 bigint, bands array<bigint>")

    def compare(self, wanted: DataFrame) -> DataFrame:
        """wanted: doc, chunk, family, pivot (null: none), salt (null: all of `salts`), salts, report, and, where members left meet the others of a family, far, part and role (1: left, 2: met).
        Within each (family, salt): links (a, b, similarity); where `report` is set, also each member (b null) with its distance from the pivot as similarity, and as `central` the mean
        logarithm of how many documents have its shingles."""
        shards, n_docs, threshold, idf = self.shards, self.n_docs, self.threshold, self.idf
        names = ["family", "pivot", "salt", "report", "far", "part", "role", "doc", "low", "w"]
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.float64(), pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary()]

        def send(key: tuple, group: pa.Table, other: pa.Table) -> pa.Table:
            K.trim()
            rows, want = [], {}
            other = other.to_pylist()
            for r in other:
                if r["doc"] is not None:
                    want.setdefault(r["doc"], []).append(r)
            if want:
                ids = group.column("doc").to_pylist()
                first = {d: i for i, d in reversed(list(enumerate(ids))) if d in want}  # of repeated ids within a chunk, the first
                some = group.take(pa.array(sorted(first.values())))
                doc, h, count, _ = chunk_shingles(some.column("text"))
                df = frequencies(h, shards, other)
                begin = np.searchsorted(doc, np.arange(some.num_rows + 1))
                for i, d in enumerate(some.column("doc").to_pylist()):
                    low, c, f = h[begin[i] : begin[i + 1]] & LOW, count[begin[i] : begin[i + 1]], df[begin[i] : begin[i + 1]]
                    order = np.argsort(low)
                    packed = low_bytes(low[order]), zlib.compress(np.stack([c[order], f[order]]).astype(np.uint32).tobytes(), 1)
                    for r in want[d]:
                        rows += [(r["family"], r["pivot"], s, r["report"], r["far"], r["part"], r["role"], d, *packed) for s in (range(r["salts"]) if r["salt"] is None else (r["salt"],))]
            return pa.table({n: pa.array([x[i] for x in rows], t) for i, (n, t) in enumerate(zip(names, kinds, strict=True))})

        def check(key: tuple, group: pa.Table) -> pa.Table:
            K.trim()
            vec, far, part, central, roles = {}, {}, {}, {}, {1: set(), 2: set()}
            for doc, low, w, f, p, role in zip(*(group.column(n).to_pylist() for n in ("doc", "low", "w", "far", "part", "role")), strict=True):
                if doc not in vec:
                    c, d = np.frombuffer(zlib.decompress(w), np.uint32).reshape(2, -1)
                    vec[doc] = from_low(low), weights(c.astype(np.int64), d, n_docs, idf)
                    central[doc] = float((c * np.log(d)).sum() / max(c.sum(), 1))
                if role is not None:
                    far[doc], part[doc] = f, p
                    roles[role].add(doc)
            family, pivot, report = (group.column(n)[0].as_py() for n in ("family", "pivot", "report"))
            if roles[1] or roles[2]:
                out = [(*x, None) for x in verify_across(vec, far, part, roles[1], roles[2], threshold)]
            else:
                links, far = verify(vec, pivot, threshold)
                out = [(*x, None) for x in links] + ([(d, None, far[d], central[d]) for d in vec] if report else [])
            kinds = [("a", pa.int64()), ("b", pa.int64()), ("similarity", pa.float64()), ("central", pa.float64())]
            return pa.table({n: pa.array([x[i] for x in out], t) for i, (n, t) in enumerate(kinds)} | {"family": pa.array([family] * len(out), pa.int64())})

        docs, wanted = self.docs, written(wanted, "wanted")
        if wanted.count() <= FEW:  # only their texts are moved
            docs = docs.join(F.broadcast(wanted.select("doc").distinct()), "doc", "left_semi").select(*self.docs.columns)
        more = [(n, t) for n, t in (("far", "double"), ("part", "bigint"), ("role", "int")) if n not in wanted.columns]
        asked = wanted.select("chunk", "doc", "family", "pivot", F.col("salt").cast("bigint").alias("salt"), "salts", "report", *[c for c in ("far", "part", "role") if c in wanted.columns], *[F.lit(None).cast(t).alias(n) for n, t in more])
        both = asked.unionByName(self.df, allowMissingColumns=True)
        sent = docs.groupBy("chunk").cogroup(both.groupBy("chunk")).applyInArrow(send, "family bigint, pivot bigint, salt bigint, report boolean, far double, part bigint, role int, doc bigint, low binary, w binary")
        return sent.groupBy("family", "salt").applyInArrow(check, "a bigint, b bigint, similarity double, central double, family bigint")

    def links(self, reps: DataFrame) -> DataFrame | None:
        """Edges (a, b) whose components are those of all representatives (rep, chunk, bands) that are similar enough and share a band."""
        banded = reps.select("rep", F.explode("bands").alias("band"))
        pivots = banded.groupBy("band").agg(F.min("rep").alias("pivot"), F.count("*").alias("n")).filter("n > 1").drop("n")
        todo = written(banded.join(pivots, "band").select(F.col("rep").alias("doc"), F.col("pivot").alias("family"), "pivot").distinct(), "pairs")
        if todo.isEmpty():
            return None
        home = reps.select(F.col("rep").alias("doc"), "chunk")
        dealt_to = lambda n: F.pmod(F.xxhash64("doc"), n).cast("bigint")
        # blocks of GROUP that all see the pivot
        blocks = F.ceil(F.col("n") / GROUP).cast("int")
        dealt = todo.join(todo.groupBy("family").agg(F.count("*").alias("n")), "family")
        salt = F.when(F.col("doc") != F.col("pivot"), dealt_to(blocks))
        found = written(self.compare(dealt.select("doc", "family", "pivot", blocks.alias("salts"), salt.alias("salt"), (blocks > 1).alias("report")).join(home, "doc")), "links")
        edges = found.filter("b is not null").select("a", "b")
        members = found.filter("b is null").select("family", F.col("a").alias("doc"), F.col("similarity").alias("far"), "central").dropDuplicates(["family", "doc"])
        if members.isEmpty():
            return edges
        edges, now = self._joined(edges, members)
        if not now.filter("part <> main").isEmpty():
            # what is left of a family meets its hub
            hubs = now.groupBy("family").agg(F.max(F.struct("central", (-F.col("doc")).alias("minus"))).alias("x")).select("family", (-F.col("x.minus")).alias("pivot"))
            left = now.filter("part <> main").select("family", "doc").join(hubs, "family").filter("doc <> pivot")
            sizes = left.groupBy("family", "pivot").agg(F.count("*").alias("n"))
            asked = left.join(sizes.drop("pivot"), "family").select("doc", "family", "pivot", blocks.alias("salts"), dealt_to(blocks).alias("salt"), F.lit(False).alias("report"))
            asked = asked.unionByName(sizes.select(F.col("pivot").alias("doc"), "family", "pivot", blocks.alias("salts"), F.lit(None).cast("bigint").alias("salt"), F.lit(False).alias("report")))
            found = written(self.compare(asked.join(home, "doc")), "links")
            edges, now = self._joined(edges.unionByName(found.select("a", "b")), members)
            left = now.filter("part <> main").withColumn("step", F.floor(F.col("far") / STEP).cast("int"))
            if not left.isEmpty():
                edges = edges.unionByName(self._across(now, left, home).select("a", "b"))
        return edges

    def _joined(self, edges: DataFrame, members: DataFrame) -> tuple[DataFrame, DataFrame]:
        """The edges as stars of their components, and the members with the component of each (`part`) and that of most members of its family (`main`), n members in all."""
        labels = components(edges, "a", "b")
        now = members.join(labels.withColumnRenamed("node", "doc"), "doc", "left").select("family", "doc", "far", "central", F.coalesce("label", "doc").alias("part"))
        sizes = now.groupBy("family", "part").agg(F.count("*").alias("n"))
        largest = sizes.groupBy("family").agg(F.max(F.struct("n", (-F.col("part")).alias("minus"))).alias("x"), F.sum("n").alias("n"), F.count("*").alias("parts")).filter("parts > 1")
        now = now.join(largest.select("family", "n", (-F.col("x.minus")).alias("main")), "family")
        return labels.select(F.col("label").alias("a"), F.col("node").alias("b")), written(now, "members")

    def _across(self, now: DataFrame, left: DataFrame, home: DataFrame) -> DataFrame:
        """Links between the members left and all others of their families, blocks of GROUP / 2 against blocks, as far as the distances from the pivot allow links."""
        dealt_to = lambda n: F.pmod(F.xxhash64("doc"), n).cast("bigint")
        counts = left.groupBy("family", "step").agg(F.count("*").alias("m"))
        ours, theirs = (F.ceil(F.col(c) / (GROUP // 2)).cast("bigint") for c in ("m", "n"))
        spot = lambda k: F.col("step") + F.lit(STEPS) * k
        one = left.join(counts, ["family", "step"]).withColumn("ours", spot(dealt_to(ours))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), theirs - 1)))
        reach = (F.col("far") >= F.col("step") * STEP - (1 - self.threshold) - 1e-6) & (F.col("far") <= (F.col("step") + 1) * STEP + (1 - self.threshold) + 1e-6)
        two = now.join(counts, "family").filter(reach).withColumn("k", F.explode(F.sequence(F.lit(0).cast("bigint"), ours - 1))).withColumn("ours", spot(F.col("k"))).withColumn("other", dealt_to(theirs))
        sides = [x.select("doc", "family", (F.col("ours") * theirs + F.col("other")).alias("salt"), "far", "part", F.lit(role).alias("role")) for role, x in ((1, one), (2, two))]
        wanted = sides[0].unionByName(sides[1]).select("*", F.lit(None).cast("bigint").alias("pivot"), F.lit(1).alias("salts"), F.lit(False).alias("report"))
        return written(self.compare(wanted.join(home, "doc")), "links")

    def classes(self) -> DataFrame:
        """doc, class_id (the smallest id of its class)."""
        sig = written(self.signatures(), "signatures")
        texts = sig.filter("t1 is not null and doc is not null").groupBy("t1", "t2").agg(F.min(F.struct("doc", "chunk", "bands")).alias("x"))
        reps = written(texts.select("t1", "t2", F.col("x.doc").alias("rep"), F.col("x.chunk").alias("chunk"), F.col("x.bands").alias("bands")), "representatives")
        links = self.links(reps)
        label = reps.select("t1", "t2", "rep")
        if links is not None:
            classes = components(links, "a", "b")
            label = label.join(classes, label["rep"] == classes["node"], "left").select("t1", "t2", F.coalesce("label", "rep").alias("rep"))
        out = sig.select("doc", "t1", "t2").join(label, ["t1", "t2"], "left")
        return out.select("doc", F.coalesce("rep", "doc").alias("class_id"))


def op9_minhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return NearDuplicates(docs.select("doc_id", "text")).classes().withColumnRenamed("doc", "doc_id")
