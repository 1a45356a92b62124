"""Quality rules by distribution divergence.

A document's histogram of character classes and of common words is compared with references, one for each language
whose documents have MIN_REFERENCE characters together, whatever its share of the corpus. The distance is the
Jensen-Shannon distance (base 2, 0 to 1), and histograms of texts under the minimum lengths are not judged. References are sums over all documents.
A document's character classes may be MAX_CHAR_DISTANCE from the nearest reference. Its common words may be as far from a reference as that language's own documents of
about its length lie: the median of their distances and SPREAD times as much again as the first tenth lies below the median, but less than a text without any common word. It
is rejected if it is beyond the limit of every reference.

Null and empty texts have no words and fail the base rules. Documents of a language without a reference aren't judged by
divergence; those of null language are compared with all references. Extra columns pass through; names of the result's columns win over equal names of the input.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel as K
from .common import prepare, struct, table

SYMBOLS = "#*$%&|<>"
#: Characters of a language's documents that make its histograms stable enough for a reference.
MIN_REFERENCE = 10_000
#: Common words of four languages, any others are given by parameter.
COMMON_WORDS = {
    "en": "the of and to in a is that for it was on with as be by this are from or",
    "de": "der die und den von zu das mit sich des auf für ist im dem nicht ein eine als auch",
    "fr": "de la le et les des en un du une que est pour qui dans par sur au pas avec",
    "es": "de la que el en y a los se del las un por con no una su para es al",
}
# lower, upper, digit, blank, line end, punctuation, symbol, other ASCII, U+0080-U+03FF, beyond; 10: continuation bytes
CLASS = np.full(256, 7, np.uint8)
CLASS[ord("a") : ord("z") + 1] = 0
CLASS[ord("A") : ord("Z") + 1] = 1
CLASS[ord("0") : ord("9") + 1] = 2
CLASS[[32, 9, 11, 12, 13]] = 3
CLASS[10] = 4
CLASS[[ord(c) for c in ".,;:!?'\"()-"]] = 5
CLASS[[ord(c) for c in SYMBOLS]] = 6
CLASS[0x80:0xC0] = 10
CLASS[0xC2:0xD0] = 8
CLASS[0xD0:] = 9
N_CLASS = 10
MAX_CHAR_DISTANCE, MIN_CHARS, MIN_WORDS = 0.28, 400, 50
#: Words from which a text belongs to a band of lengths; documents of a language that a band needs for limits of its own (else it has those of the band below).
BANDS, MIN_BAND = [50, 71, 100, 141, 200, 283, 400, 566, 800, 1600, 3200], 100
SPREAD, NO_WORDS, STEPS = 4, 0.99, 1000


def vocabulary(common: dict[str, str]) -> np.ndarray:
    """Sorted hashes of the common words of all languages."""
    every = sorted({w for line in common.values() for w in line.split()})
    buf, offs = K.buffers(pa.array(every))
    return np.sort(K.span(K.prefix(buf, K.BYTE_LOWER), offs[:-1], offs[1:]))


def histograms(buf, offs, vocab) -> tuple[np.ndarray, np.ndarray, tuple]:
    """Per document: counts of character classes, counts of each common word and of the others; and the words' spans."""
    n = len(offs) - 1
    key = np.repeat(np.arange(n, dtype=np.int32) * 11, np.diff(offs))
    key += CLASS[buf]
    chars = K.sum_by(key, n * 11).reshape(n, 11)[:, :N_CLASS]
    start, end, doc = K.words(buf, offs)
    h = K.span(K.prefix(buf, K.BYTE_LOWER), start, end)
    at = np.minimum(np.searchsorted(vocab, h), len(vocab) - 1)
    at[vocab[at] != h] = len(vocab)
    w = len(vocab) + 1
    return chars, K.sum_by(doc * w + at, n * w).reshape(n, w), (start, end, doc)


def repeats(buf, offs, spans) -> tuple[np.ndarray, np.ndarray]:
    """Per document: lines with a word that equal an earlier line; words in 8-word windows that occur twice or more."""
    n = len(offs) - 1
    start, end, doc = spans
    sums = K.prefix(buf)
    at, to, line_doc = K.lines(buf, offs)
    filled = np.searchsorted(start, to) > np.searchsorted(start, at)
    at, to, line_doc = at[filled], to[filled], line_doc[filled]
    h = K.mix(K.span(sums, at, to) + line_doc.astype(np.uint64) * K.U(0x9E3779B97F4A7C15))
    first = np.unique(h, return_index=True)[1]
    dup_lines = K.sum_by(line_doc, n) - K.sum_by(line_doc[first], n)
    win = K.runs(K.span(sums, start, end), 8)
    if not len(win):
        return dup_lines, np.zeros(n, np.int64)
    whole = np.flatnonzero(doc[: len(win)] == doc[7:])
    h = K.mix(win[whole] + doc[whole].astype(np.uint64) * K.U(0x9E3779B97F4A7C15))
    order = np.argsort(h)
    same = h[order[1:]] == h[order[:-1]]
    again = np.zeros(len(h), bool)
    again[order[1:]] = same
    again[order[:-1]] |= same
    cover = np.zeros(len(start) + 1, np.int64)
    cover[whole[again]] += 1
    np.subtract.at(cover, whole[again] + 8, 1)
    covered = np.cumsum(cover[:-1]) > 0
    return dup_lines, K.sum_by(doc[covered], n)


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance of each row of counts p from the distribution q; 0 for empty rows."""
    total = p.sum(1, keepdims=True)
    p = p / np.maximum(total, 1)
    m = (p + q) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        d = np.where(p > 0, p * np.log2(p / m), 0).sum(1) + np.where(q > 0, q * np.log2(q / m), 0).sum(1)
    return np.where(total[:, 0] > 0, np.sqrt(np.clip(d / 2, 0, 1)), 0.0)


def references(docs: DataFrame, common: dict[str, str] = COMMON_WORDS, text: str = "text", lang: str = "lang") -> list[tuple[str, np.ndarray, np.ndarray]]:
    """(language, class distribution, common-word distribution), sums over all documents; one pass, a row for each task and language."""
    prepare(docs.sparkSession)
    vocab = vocabulary(common)
    w = len(vocab) + 1

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            buf, offs = K.buffers(batch.column(0))
            codes = batch.column(1).dictionary_encode()
            code = codes.indices.fill_null(-1).to_numpy(zero_copy_only=False)
            for lo, hi, b, o in K.blocks(buf, offs):
                chars, common_words, _ = histograms(b, o, vocab)
                every = np.concatenate([chars, common_words, np.ones((hi - lo, 1), np.int64)], 1)
                for k in np.unique(code[lo:hi]):
                    if k >= 0:
                        name = codes.dictionary[int(k)].as_py()
                        total[name] = total.get(name, 0) + every[code[lo:hi] == k].sum(0)
        if total:
            yield pa.RecordBatch.from_pydict({"lang": list(total), "sums": [v.tolist() for v in total.values()]}, schema=pa.schema([("lang", pa.string()), ("sums", pa.list_(pa.int64()))]))

    size = N_CLASS + w + 1
    rows = docs.select(text, lang).mapInArrow(sums, "lang string, sums array<bigint>")
    per = rows.groupBy("lang").agg(*[F.sum(F.col("sums")[i]).alias(f"s{i}") for i in range(size)])
    per = per.filter(sum((F.col(f"s{i}") for i in range(N_CLASS)), F.lit(0)) >= MIN_REFERENCE)
    out = []
    for r in sorted(per.collect(), key=lambda r: r["lang"]):  # a row for each language
        v = np.array([r[f"s{i}"] for i in range(size)], float)
        c, cw = v[:N_CLASS], v[N_CLASS : N_CLASS + w]
        out.append((r["lang"], c / max(c.sum(), 1), cw / max(cw.sum(), 1)))
    return out


def limits(docs: DataFrame, refs: list[tuple[str, np.ndarray, np.ndarray]], common: dict[str, str] = COMMON_WORDS, text: str = "text", lang: str = "lang") -> np.ndarray:
    """The most that a text's common words may be away from each reference (row), by band of its length (column); from counts of all documents' distances in steps of 1 / STEPS."""
    out = np.zeros((len(refs), len(BANDS)))
    vocab, names = vocabulary(common), [n for n, *_ in refs]

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(refs), len(BANDS), STEPS + 1), np.int64)
        for batch in batches:
            code = np.array([names.index(x) if x in names else -1 for x in batch.column(1).to_pylist()], np.int64)
            for lo, hi, b, o in K.blocks(*K.buffers(batch.column(0))):
                _, common_words, spans = histograms(b, o, vocab)
                band = np.searchsorted(BANDS, K.sum_by(spans[2], hi - lo), "right") - 1
                for k, (_, _, w) in enumerate(refs):
                    mine = (code[lo:hi] == k) & (band >= 0)
                    np.add.at(total[k], (band[mine], np.floor(js_distance(common_words[mine], w) * STEPS).astype(np.int64)), 1)
        at = np.argwhere(total > 0)
        if len(at):
            yield pa.RecordBatch.from_arrays([pa.array(at[:, 0]), pa.array(at[:, 1]), pa.array(at[:, 2]), pa.array(total[total > 0])], ["ref", "band", "step", "n"])

    found = np.zeros((len(refs), len(BANDS), STEPS + 1), np.int64)
    if refs:
        rows = docs.select(text, lang).mapInArrow(counts, "ref bigint, band bigint, step bigint, n bigint")
        for r in rows.groupBy("ref", "band", "step").agg(F.sum("n").alias("n")).collect():  # at most STEPS rows for each band and language
            found[r["ref"], r["band"], r["step"]] = r["n"]
    none = np.zeros((1, len(vocab) + 1))
    none[0, -1] = 1
    for k, (_, _, w) in enumerate(refs):
        most = NO_WORDS * js_distance(none, w)[0]
        below = most
        for j in range(len(BANDS)):
            up = np.cumsum(found[k, j])
            if up[-1] >= MIN_BAND:
                tenth, middle = int(np.searchsorted(10 * up, up[-1])), int(np.searchsorted(2 * up, up[-1]))
                below = min(most, (middle + 1 + SPREAD * (middle - tenth)) / STEPS)
            out[k, j] = below
    return out


RESULT = [("n_words", "bigint"), ("word_chars", "bigint"), ("n_symbols", "bigint"), ("n_dup_lines", "bigint"), ("n_repeat_words", "bigint"), ("base_failed", "boolean"), ("kept", "boolean"), ("char_distance", "double"), ("word_distance", "double")]


def judge(
    docs: DataFrame,
    refs: list[tuple[str, np.ndarray, np.ndarray]],
    common: dict[str, str] = COMMON_WORDS,
    text: str = "text",
    carry: list[str] | None = None,
    word_limits: np.ndarray | None = None,
    keep_only: bool = False,
    lang: str = "lang",
) -> DataFrame:
    """Columns `carry` (all, if none are named) and RESULT for each document; with keep_only, the kept documents' own columns. word_limits: those of `limits`; without them,
    common words aren't judged. Documents whose language has no reference are judged by the base rules only. word_distance is that from the reference whose limit is passed
    least, or by least."""
    prepare(docs.sparkSession)
    vocab = vocabulary(common)
    names = {n for n, _ in RESULT}
    carry = [c for c in (carry or docs.columns) if keep_only or c not in names]
    n_carry = len(carry)
    source = docs.select(*[F.col(f"`{c}`") for c in carry], F.col(text).alias("__text"), F.coalesce(F.col(f"`{lang}`").isin([n for n, *_ in refs]), F.col(f"`{lang}`").isNull()).alias("__judged"))
    schema = T.StructType(source.schema.fields[:n_carry])
    if not keep_only:
        schema = T.StructType(schema.fields + struct(RESULT).fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, offs = K.buffers(batch.column(n_carry))
            judged = batch.column(n_carry + 1).to_numpy(zero_copy_only=False)
            for lo, hi, b, o in K.blocks(buf, offs):
                chars, common_words, spans = histograms(b, o, vocab)
                dup_lines, repeated = repeats(b, o, spans)
                n_words = K.sum_by(spans[2], hi - lo)
                base = (n_words < 20) | (100 * repeated > 30 * n_words)
                dc = np.min([js_distance(chars, c) for _, c, _ in refs], 0) if refs else np.zeros(hi - lo)
                dw, beyond = np.zeros(hi - lo), np.zeros(hi - lo)
                if refs and word_limits is not None:
                    every = np.stack([js_distance(common_words, w) for _, _, w in refs])
                    over = every - word_limits[:, np.maximum(np.searchsorted(BANDS, n_words, "right") - 1, 0)]
                    at = over.argmin(0), np.arange(hi - lo)
                    dw, beyond = every[at], over[at]
                long_c, long_w = judged[lo:hi] & (chars.sum(1) >= MIN_CHARS), judged[lo:hi] & (n_words >= MIN_WORDS)
                kept = ~base & ~(long_c & (dc > MAX_CHAR_DISTANCE)) & ~(long_w & (beyond > 0))
                mine = batch.slice(lo, hi - lo)
                own = [mine.column(i) for i in range(n_carry)]
                if keep_only:
                    yield pa.RecordBatch.from_arrays([x.filter(pa.array(kept)) for x in own], carry)
                    continue
                word_chars = chars.sum(1) - chars[:, 3] - chars[:, 4]
                found = [n_words, word_chars, chars[:, 6], dup_lines, repeated, base, kept, np.where(long_c, dc, 0), np.where(long_w, dw, 0)]
                yield pa.RecordBatch.from_arrays(own + [pa.array(x) for x in found], carry + [n for n, _ in RESULT])

    return source.mapInArrow(run, schema)


def assess(docs: DataFrame, **options) -> DataFrame:
    refs = references(docs)
    return judge(docs, refs, word_limits=limits(docs, refs), **options)


def op10_quality_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return assess(docs, carry=["doc_id"]).drop("char_distance", "word_distance")


def oracle(common: dict[str, str] = COMMON_WORDS) -> str:
    """The query in SQL."""
    kinds = ["[a-z]", "[A-Z]", "[0-9]", r"[ \t\x0B\x0C\r]", r"\n", r"[.,;:!?\x27\x22()\-]", r"[#*$%&|<>]", None, r"[\x{80}-\x{3FF}]", r"[\x{400}-\x{10FFFF}]"]
    count = lambda k: f"len(t) - len(regexp_replace(t, '{k}', '', 'g'))"
    chars = ", ".join(f"{count(k)} AS c{i}" for i, k in enumerate(kinds) if k)
    vocab = sorted({w for line in common.values() for w in line.split()})
    low = "translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    each = ", ".join(f"count(*) FILTER (x = '{w}') AS w{i}" for i, w in enumerate(vocab))
    nw, nc = len(vocab), len(kinds)
    term = lambda p, q: f"CASE WHEN {p} > 0 THEN {p} * log2({p} / (({p} + {q}) / 2)) ELSE 0 END + CASE WHEN {q} > 0 THEN {q} * log2({q} / (({p} + {q}) / 2)) ELSE 0 END"
    js = lambda x, n, total: f"CASE WHEN {total} > 0 THEN sqrt(least(greatest(({' + '.join(term(f'(f.{x}{i} / greatest({total}, 1))', f'(r.{x}{i} / r.{x}all)') for i in range(n))}) / 2, 0), 1)) ELSE 0 END"
    band = " + ".join(f"CAST({{n}} >= {b} AS INTEGER)" for b in BANDS)
    none = f"sqrt(least(greatest(({' + '.join(term('0.0' if i < nw else '1.0', f'(w{i} / wall)') for i in range(nw + 1))}) / 2, 0), 1))"
    sums = ", ".join([f"sum(c{i}) AS c{i}" for i in range(nc)] + [f"sum(w{i}) AS w{i}" for i in range(nw + 1)])
    return f"""
WITH d AS (SELECT doc_id, lang, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
c0 AS MATERIALIZED (SELECT doc_id, lang, len(w) AS n_words, len(t) AS n, len(array_to_string(w, '')) AS word_chars, {chars} FROM d),
c1 AS (SELECT *, n - ({' + '.join(f'c{i}' for i, k in enumerate(kinds) if k)}) AS c7 FROM c0),
x AS (SELECT doc_id, {each}, count(*) AS all_words FROM (SELECT doc_id, {low} AS x FROM (SELECT doc_id, unnest(w) AS x FROM d)) GROUP BY doc_id),
f AS MATERIALIZED (SELECT c1.*, {', '.join(f'coalesce(w{i}, 0) AS w{i}' for i in range(nw))}, coalesce(all_words, 0) - ({' + '.join(f'coalesce(w{i}, 0)' for i in range(nw))}) AS w{nw} FROM c1 LEFT JOIN x USING (doc_id)),
r0 AS (SELECT lang, {sums} FROM f WHERE lang IS NOT NULL GROUP BY lang HAVING sum(n) >= {MIN_REFERENCE}),
r AS MATERIALIZED (SELECT *, greatest({' + '.join(f'c{i}' for i in range(nc))}, 1) AS call, greatest({' + '.join(f'w{i}' for i in range(nw + 1))}, 1) AS wall FROM r0),
far AS MATERIALIZED (SELECT doc_id, f.lang, r.lang AS ref, {band.format(n='f.n_words')} AS band, {js('c', nc, 'f.n')} AS dc, {js('w', nw + 1, 'f.n_words')} AS dw FROM f CROSS JOIN r),
steps AS (SELECT ref, band, floor(dw * {STEPS}) AS step, count(*) AS n FROM far WHERE ref = lang AND band > 0 GROUP BY ALL),
up AS (SELECT ref, band, step, sum(n) OVER (PARTITION BY ref, band ORDER BY step) AS up, sum(n) OVER (PARTITION BY ref, band) AS every FROM steps),
own AS (SELECT ref, band, min(step) FILTER (10 * up >= every) AS tenth, min(step) FILTER (2 * up >= every) AS middle FROM up GROUP BY ref, band HAVING any_value(every) >= {MIN_BAND}),
lim AS (SELECT lang AS ref, b AS band, least(most, coalesce((SELECT (arg_max(middle, band) + 1 + {SPREAD} * (arg_max(middle, band) - arg_max(tenth, band))) / {STEPS} FROM own WHERE own.ref = g.lang AND own.band <= g.b), most)) AS lim
  FROM (SELECT lang, {NO_WORDS} * {none} AS most, unnest(range(1, {len(BANDS) + 1})) AS b FROM r) g),
js AS (SELECT doc_id, min(dc) AS dc, min(dw - coalesce(lim, 1)) AS beyond FROM far LEFT JOIN lim USING (ref, band) GROUP BY doc_id),
l AS (SELECT doc_id, count(*) - count(DISTINCT x) AS dup FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS x FROM d) WHERE regexp_matches(x, '[^\x20\x09-\x0D]') GROUP BY doc_id),
win AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, array_to_string(list_slice(w, i, i + 7), chr(10))) AS c FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 6, 1))) AS i FROM d)),
rep AS (SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest(range(i, i + 8)) AS j FROM win WHERE c > 1) GROUP BY doc_id),
b AS (SELECT f.*, coalesce(l.dup, 0) AS dup, coalesce(rep.n, 0) AS rep FROM f LEFT JOIN l USING (doc_id) LEFT JOIN rep USING (doc_id)),
v AS (SELECT *, n_words < 20 OR 100 * rep > 30 * n_words AS failed FROM b)
SELECT v.doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(c6 AS BIGINT) AS n_symbols, CAST(dup AS BIGINT) AS n_dup_lines, CAST(rep AS BIGINT) AS n_repeat_words, failed AS base_failed,
  NOT failed AND NOT (n >= {MIN_CHARS} AND coalesce(dc, 0) > {MAX_CHAR_DISTANCE}) AND NOT (n_words >= {MIN_WORDS} AND coalesce(beyond, 0) > 0) AS kept
FROM v LEFT JOIN js ON v.doc_id = js.doc_id
"""


OP10_SQL = oracle()
