"""Language-model scoring by subword lattices, and a word-count base model.

The pieces come from an existing vocabulary; their probabilities start from its scores and are fitted to the training texts by EM over all
segmentations of all words. A text's probability is the product of its words' marginal probabilities and that of one end.

Plan: documents are dealt into chunks by a hash; a chunk sends each distinct word once, with its training count, to the word's shard; shards
add up counts over the corpus, run the lattice once for a distinct word and answer each chunk; chunks add up their documents. So what moves is the distinct
words of a chunk, and a common word is one entry of each chunk. Null texts count as empty: one end token. Repeated rows count each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernel as K
from .charkn import distinct
from .common import chunk_count, chunk_of, prepare, struct, table, text_bytes, written
from .lattice import Lattice, load_vocabulary

VOCABULARY = "/opt/tokenizers/piece_bpe_32k.model"
EM_STEPS, PRIOR = 2, 1000.0
#: Text bytes behind a shard of words; a chunk's distinct words are a small part of its text.
SHARD_BYTES = 16 << 20
REQUEST = [("shard", "int"), ("chunk", "int"), ("words", "binary"), ("counts", "binary")]
REPLY = [("chunk", "int"), ("shard", "int"), ("counts", "binary"), ("logp", "binary")]
RESULT = [("doc_id", "bigint"), ("held_out", "boolean"), ("n_tokens", "bigint"), ("n_known", "bigint"), ("train_tokens", "bigint"), ("base_score", "double"), ("score", "double")]


def chunk_words(texts, shards: int):
    """Distinct words of a chunk, ordered by shard and bytes: bytes, offsets, shard; and for each word of the texts which it is, and its row."""
    words, index, rows, row = [], [], [], 0
    seen = 0
    buf, offs = K.buffers(texts)
    for lo, hi, b, o in K.blocks(buf, offs, 2 * K.BLOCK):
        wb, wo, ix, doc = distinct(b, o)
        words.append((wb, wo))
        index.append(ix + seen)
        rows.append(doc + lo)
        seen += len(wo) - 1
    if not seen:
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint8), np.zeros(1, np.int64), z, z, z
    data = np.concatenate([w for w, _ in words])
    size = np.concatenate([np.diff(o) for _, o in words])
    at = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=at[1:])
    h = K.span(K.prefix(data), at[:-1], at[1:])
    shard = (h >> K.U(33)) % K.U(shards)
    order = np.lexsort((h, shard))
    fresh = np.ones(len(order), bool)
    fresh[1:] = h[order[1:]] != h[order[:-1]]
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(fresh) - 1
    first = order[fresh]
    out, offs = K.gather(data, at[first], at[first + 1])
    return out, offs, shard[first].astype(np.int64), rank[np.concatenate(index)], np.concatenate(rows)


def request(key: tuple, group: pa.Table, shards: int) -> pa.Table:
    data, offs, shard, index, row = chunk_words(group.column("text"), shards)
    train = ~group.column("held_out").to_numpy(zero_copy_only=False)
    counts = np.bincount(index, train[row], minlength=len(offs) - 1).astype(np.int64)
    cuts = np.flatnonzero(np.diff(shard, prepend=-1)) if len(shard) else np.zeros(0, int)
    ends = [*cuts[1:], len(shard)]
    return pa.table({
        "shard": pa.array(shard[cuts], pa.int32()), "chunk": pa.array([key[0].as_py()] * len(cuts), pa.int32()),
        "words": pa.array([pack(data[offs[a] : offs[b]], offs[a : b + 1] - offs[a]) for a, b in zip(cuts, ends, strict=False)], pa.binary()),
        "counts": pa.array([counts[a:b].astype(np.uint32).tobytes() for a, b in zip(cuts, ends, strict=False)], pa.binary()),
    })


def pack(data: np.ndarray, offs: np.ndarray) -> bytes:
    """Words with a line end after each; words hold no white space."""
    out = np.full(len(data) + len(offs) - 1, 10, np.uint8)
    keep = np.ones(len(out), bool)
    keep[offs[1:] + np.arange(len(offs) - 1)] = False
    out[keep] = data
    return out.tobytes()


def merged(group: pa.Table):
    """A shard's requests: distinct words, their counts over the corpus, which of them each requested word is, and where each request begins."""
    buf = np.frombuffer(b"".join(x.as_py() for x in group.column("words")), np.uint8)
    counts = np.concatenate([np.frombuffer(x.as_py(), np.uint32) for x in group.column("counts")]).astype(np.int64)
    end = np.flatnonzero(buf == 10)
    start = np.concatenate([[0], end[:-1] + 1])
    h = K.span(K.prefix(buf), start, end)
    _, first, index = np.unique(h, return_index=True, return_inverse=True)
    data, offs = K.gather(buf, start[first], end[first])
    size = np.array([len(x.as_py()) // 4 for x in group.column("counts")])
    return data, offs, np.bincount(index, counts).astype(np.int64), index, np.concatenate([[0], np.cumsum(size)])


class LatticeModel:
    """Fitted probabilities of the pieces and of the end, the counts of the base model, and the requests of the chunks."""

    def __init__(self, docs: DataFrame, vocabulary: str = VOCABULARY, em_steps: int = EM_STEPS):
        """docs: doc_id, held_out, text; those not held out are learned from."""
        spark = docs.sparkSession
        prepare(spark)
        total = text_bytes(docs)
        self.shards = shards = max(-(-total // SHARD_BYTES), 2 * spark.sparkContext.defaultParallelism)
        self.docs = docs.select("doc_id", "held_out", "text", chunk_of(chunk_count(total, spark), "doc_id", "text").alias("chunk"))

        def ask(key: tuple, group: pa.Table) -> pa.Table:
            K.trim()
            return request(key, group, shards)

        self.requests = written(self.docs.groupBy("chunk").applyInArrow(ask, struct(REQUEST)), "requests")
        self.pieces, prior = load_vocabulary(vocabulary)
        ends = docs.filter(~F.col("held_out")).count()
        logp = prior
        pieces = spark.sparkContext.broadcast(self.pieces)  # the vocabulary's size
        n = len(self.pieces)
        for _ in range(em_steps):
            now = spark.sparkContext.broadcast(logp)

            def expect(key: tuple, group: pa.Table) -> pa.Table:
                K.trim()
                data, offs, counts, _, _ = merged(group)
                used = np.flatnonzero(counts)
                some, at = K.gather(data, offs[used], offs[used + 1])
                _, e = Lattice(pieces.value, now.value).score(some, at, counts[used].astype(float))  # noqa: B023
                hit = np.flatnonzero(e)
                # pieces -1 and -2: training words and distinct training words
                return pa.table({"piece": pa.array(np.concatenate([hit, [-1, -2]]), pa.int32()), "n": pa.array(np.concatenate([e[hit], [counts.sum(), len(used)]]))})

            rows = self.requests.groupBy("shard").applyInArrow(expect, "piece int, n double").groupBy("piece").agg(F.sum("n").alias("n")).toArrow()
            got = dict(zip(rows.column("piece").to_pylist(), rows.column("n").to_pylist(), strict=True))
            e = np.array([got.get(i, 0.0) for i in range(n)]) + PRIOR * np.exp(prior)
            self.end = np.log((ends + 1) / (e.sum() + ends + 1))
            logp = np.log(e / (e.sum() + ends + 1))
        self.logp = logp
        self.ends, self.n_train, self.n_kinds = ends, int(round(got.get(-1, 0))) + ends, int(round(got.get(-2, 0))) + (ends > 0)

    def score(self) -> DataFrame:
        spark = self.docs.sparkSession
        sent = spark.sparkContext.broadcast((self.pieces, self.logp))  # the vocabulary's size
        shards, ends, n_train, end = self.shards, self.ends, self.n_train, self.end
        unit = np.log10(n_train + self.n_kinds + 1)

        def reply(key: tuple, group: pa.Table) -> pa.Table:
            K.trim()
            data, offs, counts, index, at = merged(group)
            logp, _ = Lattice(*sent.value).score(data, offs)
            return pa.table({
                "chunk": group.column("chunk"), "shard": group.column("shard"),
                "counts": pa.array([counts[index[a:b]].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary()),
                "logp": pa.array([logp[index[a:b]].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary()),
            })

        def finish(key: tuple, group: pa.Table, replies: pa.Table) -> pa.Table:
            K.trim()
            _, offs, shard, index, row = chunk_words(group.column("text"), shards)
            n = group.num_rows
            counts, logp = np.zeros(len(offs) - 1, np.int64), np.zeros(len(offs) - 1)
            for r in replies.to_pylist():
                a, b = np.searchsorted(shard, [r["shard"], r["shard"] + 1])
                counts[a:b], logp[a:b] = np.frombuffer(r["counts"], np.int64), np.frombuffer(r["logp"])
            base = np.log10(counts + 1) - unit
            found = {
                "doc_id": group.column("doc_id"), "held_out": group.column("held_out"),
                "n_tokens": K.sum_by(row, n) + 1, "n_known": K.sum_by(row, n, (counts > 0)[index]).astype(np.int64) + int(ends > 0),
                "train_tokens": np.full(n, n_train), "base_score": K.sum_by(row, n, base[index]) + np.log10(ends + 1) - unit,
                "score": (K.sum_by(row, n, logp[index]) + end) / np.log(10),
            }
            return pa.table({k: v if isinstance(v, pa.ChunkedArray) else pa.array(v) for k, v in found.items()})

        replies = self.requests.groupBy("shard").applyInArrow(reply, struct(REPLY))
        fields = [(f.name, f.dataType.simpleString()) for f in self.docs.select("doc_id").schema.fields]
        return self.docs.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInArrow(finish, struct(fields + RESULT[1:]))


def op7_lattice_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) == 2, F.lit(False))
    return LatticeModel(docs.select("doc_id", held_out.alias("held_out"), "text")).score()
