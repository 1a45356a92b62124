"""Language identification by interpolated Kneser-Ney character models, one per language, in sorted hash arrays.

The language of the lowest cross-entropy per character is chosen. A text is rejected (column `rejected`) if even that
cross-entropy lies above what MAX_SHARE of the calibration documents reach in their own language. The models are
fitted on a bounded sample: at most MAX_DOCS documents of each language, chosen by a hash of the id; a fifth of it calibrates.

Null texts and texts without a letter give `und` and score 0; so does every text if no language could be learned.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernel as K
from .charkn import CharKN, distinct, word_counts
from .common import prepare, struct, table

MAX_DOCS, MAX_SHARE = 1500, 0.995
ORDER = 5
#: Characters that a calibration document has at least.
LEAST_SIZE = 50
RESULT = [("lang_pred", "string"), ("score", "double"), ("cross_entropy", "double"), ("rejected", "boolean")]


def sample(docs: DataFrame, label: str, max_per_class: int, key: str = "doc_id") -> DataFrame:
    """(text, label, held) of at most about max_per_class documents of each label, chosen by a hash; held marks a fifth."""
    sizes = docs.filter(F.col(label).isNotNull()).groupBy(label).count().collect()
    where = F.lit(False)
    bucket = F.pmod(F.xxhash64(F.lit(17), key), F.lit(1 << 30))
    for r in sizes:
        where = where | ((F.col(label) == F.lit(r[label])) & (bucket < int(min(1.0, max_per_class / r["count"]) * (1 << 30))))
    return docs.filter(where).select("text", F.col(label).alias("label"), (F.pmod(F.xxhash64(F.lit(5), key), F.lit(5)) == 0).alias("held"))


def fit_words(rows: DataFrame, classes: list, once: bool = False) -> tuple[pa.Array, np.ndarray]:
    """Words and their counts in each class over a bounded sample."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = word_counts(batches, 1, classes, once)
        if out is not None:
            yield out

    counted = rows.select("text", "label").mapInArrow(run, "word string, n array<bigint>")
    got = counted.groupBy("word").agg(*[F.sum(F.col("n")[c]).alias(f"c{c}") for c in range(len(classes))]).orderBy("word").toArrow()
    return got.column("word").combine_chunks(), np.stack([got.column(f"c{c}").to_numpy() for c in range(len(classes))], 1) if len(classes) else np.zeros((0, 0))


def doc_scores(model: CharKN, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per document: log probability in each class and characters predicted."""
    n = len(offs) - 1
    b, words, index, doc = distinct(buf, offs)
    logp, size = model.score(b, words)
    return np.stack([K.sum_by(doc, n, logp[index, c]) for c in range(logp.shape[1])], 1), K.sum_by(doc, n, size[index])


class LanguageModel:
    def __init__(self, langs: list[str], model: CharKN | None, limits: np.ndarray):
        self.langs, self.model, self.limits = langs, model, limits

    @staticmethod
    def fit(docs: DataFrame, label: str = "lang", max_docs: int = MAX_DOCS) -> LanguageModel:
        """docs: text, the label and doc_id of the documents that may be learned from."""
        prepare(docs.sparkSession)
        rows = sample(docs, label, max_docs).persist()
        langs = sorted(r["label"] for r in rows.select("label").distinct().collect())
        if not langs:
            return LanguageModel([], None, np.zeros(0))
        model = CharKN.fit(*fit_words(rows.filter("not held"), langs), order=ORDER)
        sent = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the sample

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                own = np.array([langs.index(x) for x in batch.column(1).to_pylist()], np.int64)
                for lo, hi, b, o in K.blocks(*K.buffers(batch.column(0))):
                    ll, size = doc_scores(sent.value, b, o)
                    ce = -ll[np.arange(hi - lo), own[lo:hi]] / np.maximum(size, 1)
                    long = size >= LEAST_SIZE
                    yield pa.RecordBatch.from_arrays([pa.array(own[lo:hi][long]), pa.array(ce[long])], ["lang", "ce"])

        held = rows.filter("held").select("text", "label").mapInArrow(run, "lang bigint, ce double").toArrow()  # a number for each document of the sample, no texts
        rows.unpersist()
        limits, own, ce = np.full(len(langs), np.inf), held.column("lang").to_numpy(), held.column("ce").to_numpy()
        for c in range(len(langs)):
            if (own == c).any():
                limits[c] = np.quantile(ce[own == c], MAX_SHARE)
        return LanguageModel(langs, model, limits)

    def predict(self, docs: DataFrame, carry: list[str], text: str = "text") -> DataFrame:
        """Columns `carry` and RESULT for each document."""
        prepare(docs.sparkSession)
        source = docs.select(*carry, F.col(text).alias("__text"))
        sent = docs.sparkSession.sparkContext.broadcast(self)  # bounded by the sample that it was fitted on

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            me = sent.value
            for batch in batches:
                col = batch.column(len(carry))
                letters = pc.match_substring_regex(col, r"\p{L}").fill_null(False).to_numpy(zero_copy_only=False)
                parts = [me.predict_block(b, o) for _, _, b, o in K.blocks(*K.buffers(col), size=2 * K.BLOCK)]
                best, score, ce, rejected = (np.concatenate(x) for x in zip(*parts)) if parts else (np.zeros(0, int),) * 4
                known = letters & (best >= 0)
                names = np.array([*me.langs, "und"], object)[np.where(known, best, -1)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(i) for i in range(len(carry))] + [pa.array(names, pa.string()), pa.array(np.where(known, score, 0.0)), pa.array(np.where(known, ce, 0.0)), pa.array(~known | (rejected > 0))],
                    carry + [n for n, _ in RESULT],
                )

        return source.mapInArrow(run, struct([(f.name, f.dataType.simpleString()) for f in source.schema.fields[: len(carry)]] + RESULT))

    def predict_block(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, ...]:
        n = len(offs) - 1
        if self.model is None:
            return np.full(n, -1), np.zeros(n), np.zeros(n), np.ones(n)
        ll, size = doc_scores(self.model, buf, offs)
        ce = -ll / np.maximum(size, 1)[:, None]
        best = ce.argmin(1)
        row = np.arange(n)
        # posterior of the languages at a length of 40 characters at most, so that long texts don't all give 1
        gain = np.exp(-(ce - ce[row, best][:, None]) * np.minimum(size, 40)[:, None])
        return best, 1 / gain.sum(1), ce[row, best], ce[row, best] > self.limits[best]


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))
    model = LanguageModel.fit(docs.filter(~held_out).select("doc_id", "text", "lang"))
    return model.predict(docs.select("doc_id", held_out.alias("held_out"), "text"), ["doc_id", "held_out"])
