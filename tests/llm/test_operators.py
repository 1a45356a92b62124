"""Edge cases, brute force and held-out accuracy of the corpus operators."""

import collections
import hashlib
import io
import math
import random
import re
import tempfile
import zipfile
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from pdq.llm import charkn, components, decontaminate, kernel, langid, lattice, lmscore, mixing, neardup, quality, substrings, suffix, toxicity, urlfilter, warc
from pdq.llm.common import shared_dir, table
from pdq.llm.queries import ORACLES, QUERIES
from tests.conftest import SF, check_query

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall((text or "").encode())


def messy_rows():
    rng = random.Random(1)
    common = "the of and to in a is that".split()
    prose = lambda n: " ".join(rng.choice(common) if rng.random() < 0.4 else "".join(rng.choice(["an", "er", "th", "on", "in"]) for _ in range(rng.randint(1, 4))) for _ in range(n))
    base = prose(80)
    texts = [base, base, base.upper(), None, "", " \n\t", "é", "a b", "a b", prose(30) + "\n" + base[:200], "x" * 3000, "# $ % & | < > *" * 30, (base + "\n") * 40, prose(5000), "no\x00nul \u3000 wide \U0001f600", "ß\nß\nß"]
    rows = [(i, t, [None, "en", "de"][i % 3] if i else "en", f"s{i % 2}", len(t or "")) for i, t in enumerate(texts)]
    return rows + [rows[0], (None, base, "en", "s0", 3), (None, None, None, None, None)]


@pytest.fixture(scope="module")
def messy(spark):
    df = spark.createDataFrame(messy_rows(), "doc_id bigint, text string, lang string, source string, n_chars bigint")
    return df.selectExpr("*", "'x' as score", "1 as kept", "2 as chunk", "'y' as h", "3 as tokens", "'z' as doc", "4 as shard", "5 as __extra").repartition(3)


@pytest.fixture(scope="module")
def empty(messy):
    return messy.filter("false")


# kernel


def test_words_and_hashes():
    texts = ["a b  the\n\nthe b", None, "", " x", "é ü THE the"]
    buf, offs = kernel.buffers(pa.array(texts))
    start, end, doc = kernel.words(buf, offs)
    assert [bytes(buf[a:b]) for a, b in zip(start, end, strict=True)] == [w for t in texts for w in words(t)]
    h = kernel.span(kernel.prefix(buf, kernel.BYTE_LOWER), start, end)
    assert h[2] == h[3] == h[-1] == h[-2] and len(set(h.tolist())) == 6
    points, at = kernel.decode(buf, offs)
    assert "".join(map(chr, points)) == "".join(t or "" for t in texts) and at[-1] == len(points)
    assert kernel.buffers(pa.array(texts).slice(3, 2))[1].tolist() == [0, 2, 15]


# 1


@pytest.mark.parametrize("zip64", [False, True])
def test_warc_round_trip(spark, zip64):
    big = "payload ü " * 200
    rows = [(1, "http://a/x y", big), (2, "b", big), (3, None, big), (3, "c", big), (4, "d", None), (5, "é", "short"), (6, "f", "short"), (None, "n", big), (7, "", ""), (8, "g", big + "!")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("digest", F.lit("clash"))
    folder = f"{shared_dir(spark)}/test-warc-{zip64}-{random.random()}"
    got = sorted(((r["page_id"] or 0, r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.read(warc.write(pages, folder, zip64), folder).collect()), key=str)
    sha = lambda t: hashlib.sha1((t or "").encode()).hexdigest()
    want = sorted(((i or 0, len((t or "").encode()), sha(t), "revisit" if t == big and i != 3 else "response", 3 if t == big and i != 3 else None) for i, _, t in rows), key=str)
    assert got == want
    assert warc.read(warc.write(pages.filter("false"), folder), folder).count() == 0
    texts = {r["page_id"]: r["html"] for r in warc.read(warc.write(pages.filter("page_id in (5, 8)"), folder), folder, payload=True).collect()}
    assert texts == {5: "short", 8: big + "!"}


def test_warc_urls_and_tasks(spark):
    urls = ["http://é.org/日本 x\n", "http://a/%20b", "http://a/\x7f\U0001f600", "plain"]
    want = ["http://%C3%A9.org/%E6%97%A5%E6%9C%AC%20x%0A", "http://a/%20b", "http://a/%7F%F0%9F%98%80", "plain"]
    pages = spark.createDataFrame([(i, u, str(random.Random(i).random()) * 200) for i, u in enumerate(urls * 50)], "page_id bigint, url string, html string")
    folder = f"{shared_dir(spark)}/test-warc-{random.random()}"
    archives = warc.write(pages, folder)
    got = warc.read(archives, folder, size=2000)
    assert {r["page_id"]: r["url"] for r in got.collect()} == dict(enumerate(want * 50))
    packed = warc.ranges(archives, folder, 2000).agg(F.sum("length"), F.sum(F.size("sizes"))).first()
    assert packed[1] == 200 and got.rdd.getNumPartitions() == -(-packed[0] // 2000) > warc.read(archives, folder, size=8000).rdd.getNumPartitions() > 1


def test_zip_directories():
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        z.comment = b"PK\x05\x06 in the comment"
        with z.open(zipfile.ZipInfo("a"), "w", force_zip64=True) as m:
            m.write(b"one")
        z.writestr("ü", b"two")
    data.seek(0)
    found = {m.name: m for m in warc.members(data, len(data.getvalue()))}
    assert {n: warc._at(data, warc.data_start(data, m), m.size) for n, m in found.items()} == {"a": b"one", "ü": b"two"}
    # a file with the ZIP64 end record: 70,000 members need it
    many = io.BytesIO()
    with zipfile.ZipFile(many, "w") as z:
        for i in range(70_000):
            z.writestr(str(i), b"")
    assert len(warc.members(many, len(many.getvalue()))) == 70_000
    with pytest.raises(ValueError):
        warc.members(io.BytesIO(b"not a zip"), 9)


# 2


def test_suffixes_against_sorting():
    rng = np.random.default_rng(1)
    for trial in range(120):
        t = rng.integers(1, int(rng.integers(2, 6)), int(rng.integers(1, 60))).astype(np.uint16)
        t = np.tile(t, 3) if trial % 5 == 0 else t
        suffixes = sorted([tuple(t[i:].tolist()) + (0,) for i in range(len(t) + 1)], reverse=True)
        with tempfile.TemporaryDirectory() as folder:
            got = list(suffix.Induction(t, folder, memory=200 if trial % 2 else 1 << 20, limit=10_000).descending())
        pos, lcp = np.concatenate([p for p, _ in got]), np.concatenate([x for _, x in got])
        assert [tuple(t[i:].tolist()) + (0,) for i in pos] == suffixes
        shared = [next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b))) for a, b in zip(suffixes, suffixes[1:], strict=False)]
        assert lcp[1:].tolist() == shared


def test_suffixes_beyond_memory():
    rng = np.random.default_rng(2)
    some = rng.integers(1, 27, 4_000).astype(np.uint16)
    t = np.concatenate([np.concatenate([some[k : k + 90], rng.integers(1, 27, 10).astype(np.uint16)]) for k in rng.integers(0, 3_900, 120)])
    depth, made = [], suffix.Induction.__init__

    def counted(self, *args, **kwargs):
        depth.append(len(args[0]))
        made(self, *args, **kwargs)

    with tempfile.TemporaryDirectory() as folder, pytest.MonkeyPatch.context() as patch:
        patch.setattr(suffix.Induction, "__init__", counted)
        got = list(suffix.Induction(t, folder, len(t) // 10, 50).descending())
    assert len(depth) > 2  # the names of names too outgrow the memory
    pos, lcp = np.concatenate([p for p, _ in got]), np.concatenate([x for _, x in got])
    heads = [t[p : p + 50].tolist() for p in pos]
    assert sorted(pos.tolist()) == list(range(len(t) + 1)) and heads == sorted(heads, reverse=True)
    assert lcp[1:].tolist() == [next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b))) for a, b in zip(heads, heads[1:], strict=False)]


def removed(rows, length):
    first = collections.defaultdict(lambda: math.inf)
    docs = [((math.inf if i is None else i), (t or "").encode()) for i, t in rows]
    for i, b in docs:
        for k in range(len(b) - length + 1):
            first[b[k : k + length]] = min(first[b[k : k + length]], i)
    out = []
    for i, b in docs:
        gone = bytearray(len(b))
        for k in range(len(b) - length + 1):
            if first[b[k : k + length]] < i:
                gone[k : k + length] = b"\1" * length
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        runs = len(re.findall(b"\1+", bytes(gone)))
        out.append((None if i == math.inf else i, len(b), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("length", [50, 90])
def test_repeated_strings_against_brute_force(spark, messy, length):
    rows = [(r[0], r[1]) for r in messy_rows()]
    got = sorted(map(tuple, substrings.remove_repeats(messy, length=length, memory=50_000).collect()), key=str)
    assert got == removed(rows, length)


def test_repeats_cut_whole_characters(spark, messy, empty):
    out = substrings.remove_repeats(messy, replace=True)
    assert out.columns == messy.columns and out.count() == messy.count()
    assert out.filter("text is not null and n_chars <> length(text)").isEmpty()
    assert substrings.remove_repeats(empty).count() == 0
    accents = spark.createDataFrame([(1, "é" * 40), (2, "a" + "é" * 40 + "ü")], "doc_id bigint, text string")
    assert {r["doc_id"]: r["text"] for r in substrings.remove_repeats(accents, replace=True).collect()} == {1: "é" * 40, 2: "aü"}


# 3


def test_mixing_reaches_targets(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    domains, model = mixing.fit_classifier(mixing.labelled_domains(docs, labels))
    members = mixing.with_posteriors(docs.select("doc_id", "text"), "text", model).persist()
    rate, got, goal = mixing.fit_rates(members, [mixing.TARGETS[d] for d in domains])
    total = sum(goal)
    assert all(abs(a - b) < 1e-3 * total for a, b in zip(got, goal, strict=True))
    assert members.select(rate.alias("r")).filter("r < 0").isEmpty()
    assert members.filter("abs(aggregate(p, 0D, (s, v) -> s + v) - 1) > 1e-9").isEmpty()
    # the same iteration in plain numpy
    rows = members.select("tokens", "p").collect()
    t, p = np.array([r["tokens"] for r in rows]), np.array([r["p"] for r in rows])
    metric = (p * t[:, None]).T @ p + 1e-9 * t.sum() * np.eye(len(domains))
    r = np.ones(len(t))
    for _ in range(mixing.STEPS):
        gap = (r * t) @ p - np.array(goal)
        if np.abs(gap).max() <= 1e-6 * total:
            break
        r = np.maximum(0, r - p @ np.linalg.solve(metric, gap))
    assert np.allclose((r * t) @ p, got, rtol=1e-5, atol=1e-3)


def test_mixing_classifier_held_out(spark):
    """Domains of labelled documents that weren't learned from, and tokens counted as words are."""
    sf = SF.replace("sf0.01", "sf0.1")
    known = mixing.labelled_domains(table(spark, sf, "documents"), table(spark, sf, "labels")).withColumn("held", F.pmod(F.crc32(F.col("text").cast("binary")), F.lit(3)) == 0)
    domains, model = mixing.fit_classifier(known.filter("not held").select("text", "domain"))
    held = mixing.with_posteriors(known.filter("held").select("text", "domain"), "text", model)
    best = F.element_at(F.array(*map(F.lit, domains)), (F.array_position("p", F.array_max("p"))).cast("int"))
    share = held.agg(F.avg((best == F.col("domain")).cast("int"))).first()[0]
    print(f"accuracy {share:.3f} over {len(domains)} domains")
    assert share > 0.9
    got = mixing.with_posteriors(spark.createDataFrame([("a  b\n\nc\td ",), ("",), (None,), (" \n",), ("é\u3000x",)], "t string"), "t", model).collect()
    assert [r["tokens"] for r in got] == [4, 0, 0, 0, 1]


def test_mixing_edges(spark, messy, empty):
    labelled = spark.createDataFrame([("aaa bb", "x"), ("zz !!", "y"), (None, "x"), ("q", None)], "text string, domain string")
    out = mixing.mix(messy, labelled).collect()
    assert len(out) == messy.count() and all(r["rate"] >= 0 for r in out) and all(r["rate"] == 1 for r in out if not r["n_tokens"])
    assert mixing.mix(empty, labelled).count() == 0
    none = mixing.mix(messy, labelled.filter("false")).collect()
    assert all(r["rate"] == 1 and r["copies"] == 1 for r in none)
    kept = mixing.mix(messy, labelled, keep_only=True)
    assert kept.columns == [*messy.columns, "rate", "copies"]


# 4 and 6


def test_kneser_ney_sums_to_one():
    model = charkn.CharKN.fit(pa.array(["ab", "abc", "ba"]), np.array([[3, 0], [1, 2], [0, 4]]), order=3)
    letters = 256 + len(model.keys[1])
    # conditional probabilities of all symbols after a context: those seen, and the rest of the alphabet at the unseen rate
    seen = len(model.keys[1])
    assert np.allclose(np.exp(model.logp[1]).sum(0) + (letters - seen) * np.exp(model.unseen), 1, atol=1e-5)


def kneser_ney(words, counts, order, d, shared, classes):
    """Log probability of a word by the formulas, over dictionaries."""
    c = [collections.defaultdict(lambda: [0.0] * classes) for _ in range(order + 1)]
    marked = lambda w: ["<", *w, ">"]
    for w, n in zip(words, counts, strict=True):
        seq = marked(w)
        for i in range(1, len(seq)):
            k = min(order, i + 1)  # contexts don't reach beyond the word's begin
            g = c[k][tuple(seq[i - k + 1 : i + 1])]
            for x in range(classes):
                g[x] += n[x]
    for k in range(order, 1, -1):
        for g, n in c[k].items():
            below = c[k - 1][g[1:]]
            for x in range(classes):
                below[x] += any(n) if shared else n[x] > 0
    letters = 256 + len(c[1])

    def p(g, x):
        if not g:
            return 1 / letters
        k = len(g)
        same = [n[x] for h, n in c[k].items() if h[:-1] == g[:-1]]
        total, lower = sum(same), p(g[1:], x)
        if not total:
            return lower
        n = c[k][g][x] if g in c[k] else 0.0
        return max(n - d, 0) / total + d * sum(v > 0 for v in same) / total * lower

    def score(w, x):
        seq = marked(w)
        return sum(math.log(p(tuple(seq[max(0, i - order + 1) : i + 1]), x)) for i in range(1, len(seq)))

    return score


@pytest.mark.parametrize("order", [1, 2, 3, 5, 7])
@pytest.mark.parametrize("shared", [False, True])
def test_kneser_ney_against_formulas(order, shared):
    rng = random.Random(order)
    words = sorted({"".join(rng.choice("abc") for _ in range(rng.randint(1, 7))) for _ in range(25)})
    counts = [[rng.choice([0, 1, 2, 5]) for _ in range(2)] for _ in words]
    counts = [n if any(n) else [1, 0] for n in counts]
    model = charkn.CharKN.fit(pa.array(words), np.array(counts), order=order, shared=shared)
    score = kneser_ney(words, counts, order, 0.75, shared, 2)
    tried = words + ["z", "az", "abcabcabc", "cab", "bbbbb", "azb"]
    logp, size = model.score(*kernel.buffers(pa.array(tried)))
    assert size.tolist() == [len(w) + 1 for w in tried]
    assert np.allclose(logp, [[score(w, x) for x in range(2)] for w in tried], rtol=1e-4)


def test_language_held_out(spark):
    docs = table(spark, SF, "documents").select("doc_id", "lang").join(QUERIES["op6_language_id"](spark, SF), "doc_id")
    assert docs.filter("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.98
    assert docs.filter("score < 0 or score > 1").isEmpty()


def test_language_edges(spark, messy, empty):
    model = langid.LanguageModel.fit(messy.filter("lang is not null"))
    got = {(r["doc_id"], r["text"]): r for r in model.predict(messy.select("doc_id", "text", F.col("text").alias("t2")), ["doc_id", "text"]).collect()}
    assert all((r["lang_pred"] == "und") == (not any(c.isalpha() for c in k[1] or "")) for k, r in got.items())
    assert model.predict(empty, ["doc_id"]).count() == 0
    nothing = langid.LanguageModel.fit(empty)
    assert {r["lang_pred"] for r in nothing.predict(messy, ["doc_id"]).collect()} == {"und"}


def test_all_languages_are_learned(spark):
    docs = spark.createDataFrame([(i, f"text {i}", f"l{i % 70}") for i in range(210)], "doc_id bigint, text string, lang string")
    assert langid.sample(docs, "lang", 10).select("label").distinct().count() == 70


def test_toxicity_held_out(spark):
    got = QUERIES["op4_toxicity"](spark, SF.replace("sf0.01", "sf0.1")).join(table(spark, SF.replace("sf0.01", "sf0.1"), "labels"), "doc_id").filter("held_out")
    hit = {(r["toxic"], r["predicted"]): r["count"] for r in got.groupBy("toxic", "predicted").count().collect()}
    assert hit.get((1, 1), 0) / (hit.get((1, 1), 0) + hit.get((1, 0), 0)) > 0.6
    assert hit.get((0, 1), 0) / (hit.get((0, 1), 0) + hit.get((0, 0), 0)) < 0.01


def test_toxicity_edges(spark, messy, empty):
    labels = messy.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic"))
    model = toxicity.ToxicityModel.fit(messy, labels)
    rows = model.predict(messy, ["doc_id"]).collect()
    assert len(rows) == messy.count() and all(0 <= r["score"] <= 1 for r in rows)
    assert toxicity.ToxicityModel.fit(messy, labels.filter("toxic = 1")).predict(messy, ["doc_id"]).filter("score <> 0").isEmpty()
    assert model.predict(empty, ["doc_id"]).count() == 0


# 5


def test_url_parts_and_rules(spark):
    rows = [(1, None, "", "", None), (2, "foo", "", "", None), (3, "http://", "", "", None), (4, "http://A.Org?x", "a.org", "", None), (5, "https://x.EXAMPLE.org/es/?a#b", "x.example.org", "/es/", "example.org/es/"), (6, "x://com/fr/", "com", "/fr/", "com/fr/"),
            (7, "http://notcom/de/", "notcom", "/de/", None), (8, "a://b.com/de/é#://", "b.com", "/de/é", "com/de/"), (9, "http://example.org/en/12", "example.org", "/en/12", "example.org/en/1"), (10, "http://Ü.org/q?", "Ü.org", "/q", "org/"), (5, "https://x.EXAMPLE.org/es/?a#b", "x.example.org", "/es/", "example.org/es/")]
    pages = spark.createDataFrame([r[:2] for r in rows], "page_id bigint, url string")
    got = urlfilter.judge(pages, ([0.0] * urlfilter.BUCKETS, 1.0)).collect()
    want = {i: (h, p, u) for i, _, h, p, u in rows}
    assert len(got) == len(rows)
    for r in got:
        assert (r["host"], r["path"], r["rule"]) == want[r["page_id"]], r
    assert {r["verdict"] for r in got if r["rule"] is None} == {"block"}


def test_url_model_learns(spark):
    labelled = spark.createDataFrame([(f"http://bad{i}.net/x", 1) for i in range(30)] + [(f"http://fine{i}.net/x", 0) for i in range(60)] + [(None, 0), ("http://q", None)], "url string, label int")
    model = urlfilter.fit(labelled)
    pages = spark.createDataFrame([(1, "http://bad99.net/y"), (2, "http://fine99.net/y")], "page_id bigint, url string")
    assert {r["page_id"]: r["verdict"] for r in urlfilter.judge(pages, model, rules=[]).collect()} == {1: "block", 2: "allow"}
    assert urlfilter.fit(labelled.filter("false"))[1] == 0.0


def test_url_verdicts_held_out(spark):
    """Four folds of the labelled table, each judged by a model of the others: precision and recall of unwanted URLs."""
    every = urlfilter.labelled(spark).withColumn("fold", F.pmod(F.crc32(F.col("url").cast("binary")), F.lit(4)))
    hit = collections.Counter()
    for fold in range(4):
        model = urlfilter.fit(every.filter(F.col("fold") != fold).select("url", "label"))
        held = every.filter(F.col("fold") == fold).select(F.col("label").alias("page_id"), "url")
        hit += collections.Counter((r["page_id"], r["verdict"]) for r in urlfilter.judge(held, model, rules=[]).collect())
    precision, recall = hit[1, "block"] / (hit[1, "block"] + hit[0, "block"]), hit[1, "block"] / (hit[1, "block"] + hit[1, "allow"])
    print(f"precision {precision:.3f}, recall {recall:.3f}")
    assert precision > 0.75 and recall > 0.65
    none = urlfilter.judge(every.select(F.lit(1).alias("page_id"), "url").filter("false"), model)
    assert none.count() == 0 and none.columns == ["page_id", "host", "path", "rule", "verdict", "probability"]


def test_url_model_by_plain_arithmetic(spark):
    """The native margin equals the same sums in Python, over buckets that Spark hashes."""
    rng = random.Random(4)
    weights = [rng.uniform(-1, 1) for _ in range(urlfilter.BUCKETS)]
    pages = urlfilter.labelled(spark).select(F.lit(1).alias("page_id"), "url")
    host, path = urlfilter.parts(F.col("url"))
    grams = {r["url"]: r["g"] for r in pages.select("url", urlfilter.features(host, path).alias("g")).collect()}
    parts = {r["url"]: (r["h"], r["p"]) for r in pages.select("url", host.alias("h"), path.alias("p")).collect()}
    texts = {(m, f"^{t}$"[i : i + n]) for h, p in parts.values() for m, t in (("h", h), ("p", p)) for n in urlfilter.GRAMS for i in range(len(t) + 3 - n)}
    bucket = {(r["m"], r["t"]): r["b"] for r in spark.createDataFrame(list(texts), "m string, t string").select("m", "t", F.pmod(F.xxhash64("m", "t"), F.lit(urlfilter.BUCKETS)).alias("b")).collect()}
    for u, (h, p) in parts.items():
        want = {bucket[m, f"^{t}$"[i : i + n]] for m, t in (("h", h), ("p", p)) for n in urlfilter.GRAMS for i in range(len(t) + 3 - n)}
        assert set(grams[u]) == want and len(grams[u]) == len(want)
    got = {r["host"] + r["path"]: r["probability"] for r in urlfilter.judge(pages, (weights, 0.3), rules=[]).collect()}
    for u, (h, p) in parts.items():
        z = sum(weights[g] for g in grams[u]) / math.sqrt(len(grams[u])) + 0.3
        assert abs(got[h + p] - 1 / (1 + math.exp(-z))) < 1e-9


# 7


def brute_lattice(pieces, word):
    alpha = [0.0] + [0.0] * (len(word))
    for j in range(1, len(word) + 1):
        alpha[j] = sum(alpha[i] * pieces.get(word[i:j], 0.0) if i else pieces.get(word[:j], 0.0) for i in range(j))
    return alpha[-1]


def test_lattice_against_enumeration():
    rng = random.Random(3)
    pieces = [bytes([b]) for b in range(256)] + [b" a", b" ab", b"ab", b"bc", b"abc", b" b", "é".encode()]
    p = np.array([rng.random() for _ in pieces])
    p /= p.sum()
    model = lattice.Lattice(pieces, np.log(p))
    some = ["a", "abcab", "bbb", "é", "aébc" * 30, "x" * 300]
    logp, expected = model.score(*kernel.buffers(pa.array(some)), np.ones(len(some)))
    want = [brute_lattice(dict(zip(pieces, p, strict=True)), b" " + w.encode()) for w in some[:5]]
    assert np.allclose(logp[:5], np.log(want))
    assert np.isclose(sum(len(x) * e for x, e in zip(pieces, expected, strict=True)), sum(len(w.encode()) + 1 for w in some))


def test_language_model_base_scores(spark, messy):
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) == 2, F.lit(False))
    got = lmscore.LatticeModel(messy.select("doc_id", held.alias("held_out"), "text")).score().collect()
    tokens = lambda t: [w.lower() for w in words(t)] + [None]
    out = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    c = collections.Counter(w for i, t, *_ in messy_rows() if not out(i) for w in tokens(t))
    n, v = sum(c.values()), len(c)
    want = sorted((str(i), out(i), len(tokens(t)), sum(c[w] > 0 for w in tokens(t)), n, round(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in tokens(t)), 6)) for i, t, *_ in messy_rows())
    assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got) == want
    assert all(r["score"] < 0 for r in got)


# 8


def test_tiles():
    a = np.arange(1, 30, dtype=np.uint64)
    moved = np.concatenate([a[15:], np.array([99], np.uint64), a[:15]])
    assert sorted(n for _, _, n in decontaminate.tile(moved, a, 5)) == [14, 15]
    assert decontaminate.tile(a[:4], a, 5) == [] and sum(n for *_, n in decontaminate.tile(np.ones(12, np.uint64), np.ones(20, np.uint64), 5)) == 12


def greedy(text, item, least):
    """Tiles by their definition: the longest common free run, in order of place in the item and the text, until none of `least` is left."""
    free_t, free_i, out = [True] * len(text), [True] * len(item), []
    while True:
        longest, found = least - 1, []
        for i in range(len(item)):
            for t in range(len(text)):
                n = 0
                while i + n < len(item) and t + n < len(text) and item[i + n] == text[t + n] and free_i[i + n] and free_t[t + n]:
                    n += 1
                if n > longest:
                    longest, found = n, []
                if n == longest >= least:
                    found.append((i, t))
        if not found:
            return out
        for i, t in found:
            if all(free_i[i : i + longest]) and all(free_t[t : t + longest]):
                free_i[i : i + longest] = free_t[t : t + longest] = [False] * longest
                out.append((t, i, longest))


def test_tiles_against_brute_force():
    rng = random.Random(11)
    for trial in range(300):
        letters = rng.choice([2, 3, 8])
        item = [rng.randrange(letters) + 1 for _ in range(rng.randint(3, 30))]
        text = [rng.randrange(letters) + 1 for _ in range(rng.randint(0, 20))]
        for _ in range(rng.randint(0, 3)):
            a = rng.randrange(len(item))
            text += item[a : a + rng.randint(3, 20)] + [99] * rng.randint(0, 1)
        least = rng.randint(2, 5)
        assert sorted(decontaminate.tile(np.array(text, np.uint64), np.array(item, np.uint64), least)) == sorted(greedy(text, item, least)), trial


def test_benchmark_of_several_blocks(spark, messy, monkeypatch):
    docs = table(spark, SF, "documents").select("doc_id", "text", "lang").unionByName(messy.select("doc_id", "text", "lang"))
    items = table(spark, SF, "benchmark")
    rows = lambda: sorted(map(str, decontaminate.screen(docs, items, carry=["doc_id"]).collect()))
    clean = lambda: sorted(map(str, decontaminate.screen(docs, items, keep_only=True).collect()))
    one = rows(), clean()
    monkeypatch.setattr(decontaminate, "BLOCK_BYTES", 3000)
    assert (rows(), clean()) == one and len(one[1]) < len(one[0])


def test_decontamination(spark, messy, empty):
    item = "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu"
    w = item.split()
    benchmark = spark.createDataFrame([(1, item), (2, "rare words"), (3, None), (4, ""), (1, item), (None, "a b")], "item_id bigint, text string")
    texts = [f"so {item.upper()}!", " ".join(w[6:] + ["and"] + w[:6]), " ".join(w[:5]), "the rare, WORDS", None, "", " ".join(x + " q" for x in w)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").withColumn("coverage", F.lit("clash"))
    got = {r["doc_id"]: r for r in decontaminate.screen(docs, benchmark, carry=["doc_id"]).collect()}
    assert {i: r["items"] for i, r in got.items()} == {0: [1], 1: [1], 2: [], 3: [2], 4: [], 5: [], 6: []}
    assert got[0]["coverage"] == 1.0 and got[1]["coverage"] == 1.0 and got[2]["item_id"] is None
    assert decontaminate.screen(docs, benchmark, keep_only=True).columns == docs.columns
    assert decontaminate.screen(messy, benchmark.filter("false")).filter("contaminated").isEmpty() and decontaminate.screen(empty, benchmark).count() == 0


# 9


def shingled(text):
    w = [x.lower() for x in words(text)]
    return collections.Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else collections.Counter()


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(2)
    rows = []
    for g in range(25):
        base = [f"w{rng.randint(0, 400)}" for _ in range(rng.randint(3, 160))]
        for _ in range(rng.randint(1, 5)):
            copy = list(base)
            for _ in range(rng.choice([0, 0, 1, 1, 2])):
                copy[rng.randrange(len(copy))] = f"x{rng.random()}"
            rows.append((len(rows), " ".join(copy)))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc"]: r["class_id"] for r in neardup.NearDuplicates(docs).classes().collect()}
    grams = {i: shingled(t) for i, t in rows}
    df = collections.Counter(k for c in grams.values() for k in c)
    weight = {k: 1 + neardup.IDF * math.log(len(rows) / n) / math.log(len(rows)) for k, n in df.items()}
    parent = {i: i for i in grams}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in grams:
        for b in range(a):
            keys = grams[a].keys() | grams[b].keys()
            s = sum(min(grams[a][k], grams[b][k]) * weight[k] for k in keys) / sum(max(grams[a][k], grams[b][k]) * weight[k] for k in keys)
            if s >= 0.8:
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    assert got == {i: root(i) for i in grams}


def test_large_family_of_mutually_distant_copies(spark, monkeypatch):
    """Copies of one text that are near it but not near each other are one class, whatever the pivot."""
    monkeypatch.setattr(neardup, "GROUP", 20)
    rng = random.Random(3)
    base = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(120):
        w = list(base)
        for k in rng.sample(range(300), 3) if i != 60 else []:
            w[k] = f"x{rng.random()}"
        rows.append((i, " ".join(w)))
    rows += [(400, None), (401, ""), (402, "a b"), (403, "A b"), (None, "zzz"), (404, rows[3][1]), (405, " \n")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc"]: r["class_id"] for r in neardup.NearDuplicates(docs).classes().collect()}
    assert {got[i] for i in range(120)} == {0} and got[404] == 0
    assert (got[400], got[401], got[402], got[403], got[405], got[None]) == (400, 401, 402, 402, 405, None)


@pytest.mark.parametrize("shape", ["star", "chain"])
def test_links_between_blocks_of_a_family(spark, monkeypatch, shape):
    """Members far from the pivot are linked to those near it in other blocks: leaves of a star of over 10 blocks, and the end of a chain pivot - y - x."""
    monkeypatch.setattr(neardup, "GROUP", 8)
    rng = random.Random(5)
    base = [f"w{i}" for i in range(300)]

    def edited(at):
        return [f"x{rng.random()}" if i in at else w for i, w in enumerate(base)]

    if shape == "star":
        texts = [edited(rng.sample(range(0, 300, 10), 4)) for _ in range(100)]
        texts[57] = base
    else:
        texts = [base] + [edited(rng.sample(range(0, 300, 10), 2)) for _ in range(99)]
        block = {r["id"]: r["b"] for r in spark.range(100).selectExpr("id", "pmod(xxhash64(id), 13) as b").collect()}
        y, x = 1, next(i for i in range(2, 100) if block[i] != block[1])
        texts[y] = edited(range(100, 116))
        texts[x] = [f"z{i}" if 200 <= i < 216 else w for i, w in enumerate(texts[y])]
    near = neardup.NearDuplicates(spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id bigint, text string"))
    reps = neardup.written(near.docs.select(F.col("doc").alias("rep"), "chunk", F.array(F.lit(7).cast("bigint")).alias("bands")), "representatives")
    got = components.components(near.links(reps), "a", "b").collect()
    assert len(got) == 100 and {r["label"] for r in got} == {0}


def test_second_copies_keep_their_links(spark):
    """A text, 400 near copies of it, and a near copy of each of those that only its own original is near to: no link is lost at the usual size of a block."""
    rng = random.Random(8)
    base = [f"w{i}" for i in range(300)]
    first = []
    for _ in range(400):
        w = list(base)
        for k in rng.sample(range(0, 300, 10), 4):
            w[k] = f"x{rng.random()}"
        first.append(w)
    second = []
    for w in first:
        w = list(w)
        for k in rng.sample(range(5, 300, 10), 5):
            w[k] = f"y{rng.random()}"
        second.append(w)
    texts = [base, *first, *second]
    got = {r["doc"]: r["class_id"] for r in neardup.NearDuplicates(spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id bigint, text string")).classes().collect()}
    assert len(got) == 801 and set(got.values()) == {0}


def test_full_idf_is_a_parameter():
    df = np.array([1, 10, 100])
    assert np.allclose(neardup.weights(np.array([2, 1, 1]), df, 100, None), [2 * math.log(101), math.log(11), math.log(2)])
    assert np.allclose(neardup.weights(np.array([2, 1, 1]), df, 100), [3, 1.25, 1])


def test_sampling_is_consistent_and_estimates_similarity():
    rng = np.random.default_rng(4)
    h = rng.integers(1, 1 << 63, 400).astype(np.uint64)
    w = rng.uniform(0.5, 3, 400)
    a, b = np.arange(300), np.arange(100, 400)
    s = neardup.sample(np.concatenate([h[a], h[b]]), np.log(np.concatenate([w[a], w[b]])).astype(np.float32), np.array([0, 300]), 600)
    true = w[100:300].sum() / w.sum()
    assert abs((s[0] == s[1]).mean() - true) < 0.08


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (102, 101), (7, 7), (200, 200)], "a bigint, b bigint")
    got = {r["node"]: r["label"] for r in components.components(edges, "a", "b").collect()}
    assert {got[i] for i in range(41)} == {0} and got[102] == 100 and got[200] == 200
    assert components.components(edges.filter("false"), "a", "b").count() == 0


# 10


def base_rules(text):
    w = words(text)
    lines = [x for x in (text or "").encode().split(b"\n") if WORD.search(x)]
    seen = collections.Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    covered = set()
    for i in range(len(w) - 7):
        if seen[tuple(w[i : i + 8])] > 1:
            covered.update(range(i, i + 8))
    symbols = sum((text or "").count(c) for c in "#*$%&|<>")
    return len(w), sum(len(x.decode()) for x in w), symbols, len(lines) - len(set(lines)), len(covered), len(w) < 20 or 100 * len(covered) > 30 * len(w)


def test_quality_base_columns(spark, messy, empty):
    got = quality.assess(messy, carry=["doc_id"]).collect()
    want = sorted((str(i), *base_rules(t)) for i, t, *_ in messy_rows())
    assert sorted((str(r["doc_id"]), r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) for r in got) == want
    assert not any(r["kept"] and r["base_failed"] for r in got)
    assert quality.assess(empty).count() == 0
    assert quality.judge(messy, [], keep_only=True).columns == messy.columns


def test_quality_keeps_the_good(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    good = quality.assess(docs, carry=["doc_id"]).join(labels, "doc_id").filter("quality = 1 and not base_failed")
    assert good.agg(F.avg(F.col("kept").cast("int"))).first()[0] > 0.995
    assert quality.js_distance(np.array([[1, 0], [1, 1], [0, 0]]), np.array([0.5, 0.5])) == pytest.approx([math.sqrt(0.311278), 0, 0], abs=1e-4)


def test_quality_without_common_words(spark):
    """Texts of invented words that look like words are rejected, ordinary ones of any length are kept."""
    rng = random.Random(9)
    listed = quality.COMMON_WORDS["en"].split()

    def prose(n, share):
        return " ".join(rng.choice(listed) if rng.random() < share else "".join(rng.choice("aeinorstlh") for _ in range(rng.randint(3, 8))) for _ in range(n))

    sizes = [60, 90, 130, 180, 250, 350, 500, 700]
    rows = [(i, prose(sizes[i % 8], 0.25), "en") for i in range(960)] + [(2000 + i, prose(n, 0), "en") for i, n in enumerate(sizes)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    kept = {r["doc_id"]: r["kept"] for r in quality.assess(docs, carry=["doc_id"]).collect()}
    assert sum(kept[i] for i in range(960)) >= 955 and not any(kept[2000 + i] for i in range(8))


def test_quality_of_rare_languages(spark):
    """Prose of a language with under 1% of the documents is kept, with a reference of its own or without one."""
    rng = random.Random(6)

    def prose(letters, n):
        return " ".join("".join(rng.choice(letters) for _ in range(rng.randint(2, 8))) for _ in range(n))

    rows = [(i, prose("abcdefghij", 120), "en") for i in range(600)] + [(1000 + i, prose("абвгдежз", 1000), "ru") for i in range(3)] + [(2000, prose("αβγδεζ", 200), "el")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    assert [n for n, *_ in quality.references(docs)] == ["en", "ru"]
    assert quality.assess(docs, carry=["doc_id"]).filter("doc_id >= 1000 and kept").count() == 4


# pipeline and queries


def test_pipeline(spark, messy):
    docs = table(spark, SF, "documents")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        assert set(docs.columns) <= set(out.columns), name
        docs = out
    assert 0 < docs.count() < 1000
    for _, stage in corpus_pipeline.STAGES[:4]:
        assert stage(spark, messy, SF).columns == messy.columns and stage(spark, messy.filter("false"), SF).count() == 0


def test_texts_of_one_id_stay_apart(spark):
    a, b = "one two three four five six seven", "quite another text with other words in it"
    rows = [(1, a, "x"), (1, b, "x"), (2, "c", "x"), (3, a, "x"), (4, b.upper(), "y"), (5, "d", "z"), (5, "d", "y"), (6, None, "x"), (None, a, "x"), (7, "é", "x"), (7, "ü", "x"), (7, None, "x")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    kept = corpus_pipeline.near_duplicates(spark, docs, SF)
    got = sorted(((r["doc_id"], r["text"]) for r in kept.collect()), key=str)
    # a and b both have a plain id beside 1; of the repeats of 5, one stays
    assert got == sorted([(3, a), (4, b.upper()), (2, "c"), (5, "d"), (6, None), (None, a), (7, "é"), (7, "ü"), (7, None)], key=str)
    assert kept.columns == docs.columns
    alone = spark.createDataFrame([(1, a), (1, b), (2, "c")], "doc_id bigint, text string")
    assert corpus_pipeline.near_duplicates(spark, alone, SF).count() == 3


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query(spark, duck, name):
    check_query(spark, duck, name, QUERIES, ORACLES)
