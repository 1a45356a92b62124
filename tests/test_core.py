"""Worked examples, brute force and invariants of the reference methods."""

import math
import os
import random
from fractions import Fraction
from itertools import combinations, permutations
from math import comb

import pytest
from pyspark.sql import functions as F

from pdq import baselines, discovery, experiments, explain, lattice, measures, pollute, quality, requirements, sampling, score, selection
from pdq.assess import assess, compare, rank_sources
from pdq.plans import encoded
from pdq.plans.validate import STRATEGIES, count
from pdq.rules import measure, names_of
from pdq.sources.relations import Relation, content_rid, load
from tests.conftest import SF

T1 = [(x, a) for x, a in zip("aaabbc", (1, 1, 2, 3, 3, 4), strict=True)]


def xa(spark, rows):
    return spark.createDataFrame(rows, "X string, A int")


def one(spark, rows, **options):
    return measure(xa(spark, rows), [(("X",), "A")], **options).first()


def test_minimal_violators(spark):
    assert one(spark, [("a", 1), ("a", 2), ("a", 2)])["v"] == 1


def test_hand_values(spark):
    r = one(spark, T1)
    assert (r["n"], r["k"], r["v"]) == (6, 3, 1)
    for name, want in (("rho", Fraction(5, 6)), ("pdep", Fraction(7, 9)), ("exp_pdep", Fraction(17, 30)), ("omega", Fraction(19, 39))):
        assert r[name] == pytest.approx(float(want))
    twice = one(spark, T1 * 2)
    assert twice["rho"] == pytest.approx(5 / 6) and twice["pdep"] == pytest.approx(7 / 9) and twice["exp_pdep"] != pytest.approx(17 / 30)


def test_extremes(spark):
    assert one(spark, [(c, i) for i, c in enumerate("abcd")])["omega"] == 0
    assert one(spark, [("a", 1), ("a", 1), ("b", 1)])["omega"] == 0
    assert one(spark, [("a", 1), ("a", 1), ("b", 2), ("b", 2)])["omega"] == pytest.approx(1)
    assert one(spark, [("a", 1), ("a", 2), ("b", 1), ("b", 2)])["omega"] == 0
    single = one(spark, [("a", 1)])
    assert (single["v"], single["holds"], single["omega"]) == (0, 1, 0)


def test_expectation_is_the_mean_over_all_permutations(spark):
    xs, values = [x for x, _ in T1], [a for _, a in T1]

    def pdep(a):
        total = Fraction(0)
        for x in set(xs):
            mine = [b for y, b in zip(xs, a, strict=True) if y == x]
            total += sum(Fraction(mine.count(b) ** 2, len(mine)) for b in set(mine))
        return total / len(xs)

    every = [pdep(p) for p in permutations(values)]
    assert sum(every) / len(every) == Fraction(17, 30)


def test_budget():
    assert measures.budget(20, 0.95) == 1 and measures.is_valid(1, 20, "0.95") and not measures.is_valid(2, 20, "0.95")
    assert measures.budget(20, 1) == 0 and measures.is_valid(0, 20, 1)
    for bad in (0, 1.01, -1):
        with pytest.raises(ValueError):
            measures.budget(5, bad)


def test_null_modes(spark):
    rows = [(None, 1), (None, 2), ("a", 3)]
    assert one(spark, rows)["v"] == 1
    assert one(spark, rows, nulls="distinct")["v"] == 0
    skipped = one(spark, rows, nulls="skip")
    assert (skipped["n"], skipped["v"]) == (1, 0)


def test_scores(spark):
    schema = "lhs array<string>, rhs string, omega double, rho double, holds int, gpdep double, v bigint"
    f1 = spark.createDataFrame([(["a"], "b", 0.73, 1.0, 1, 0.1, 0), (["b"], "c", 0.27, 0.9, 0, 0.1, 3)], schema)
    assert score.strict(f1) == pytest.approx(0.73) and score.graded(f1) == pytest.approx(0.73 + 0.27 * 0.9)
    delta = {r["rhs"]: r["delta"] for r in explain.rules(f1).collect()}
    assert delta == {"b": 0.0, "c": pytest.approx(0.27)}
    none = score.scores(f1.withColumn("omega", F.lit(0.0))).first()
    assert none["strict"] is None and none["status"] == "no_weight"
    assert score.scores(f1.filter("false")).count() == 0 or score.scores(f1.filter("false")).first()["status"] == "no_rules"


def brute(rows, lhs, rhs):
    groups = {}
    for r in rows:
        groups.setdefault(tuple(r[i] for i in lhs), []).append(r[rhs])
    v = sum(len(g) - max(g.count(x) for x in g) for g in groups.values())
    return len(rows), len(groups), v


def test_discovery_against_brute_force(spark):
    rng = random.Random(5)
    for trial in range(4):
        m, n = 4, rng.randint(8, 30)
        rows = [tuple(rng.choice([None, 0, 1, 2]) if i else rng.randint(0, 9) for i in range(m)) for _ in range(n)]
        df = spark.createDataFrame(rows, "a int, b int, c int, d int")
        rho = ("0.8", "0.9", "1")[trial % 3]
        v_max, valid = measures.budget(n, rho), set()
        for size in range(1, m):
            for rhs in range(m):
                for lhs in combinations([i for i in range(m) if i != rhs], size):
                    if brute(rows, lhs, rhs)[2] <= v_max and not any(set(x) < set(lhs) and a == rhs for x, a in valid):
                        valid.add((lhs, rhs))
        want = sorted((tuple("abcd"[i] for i in x), "abcd"[a]) for x, a in valid)
        for mode in ("hybrid", "exhaustive"):
            for strategy in ("encoded", "sets"):
                assert names_of(discovery.discover(df, rho_min=rho, mode=mode, strategy=strategy)) == want, (trial, mode, strategy)


def every_candidate(df, columns, v_max, most):
    """Minimal valid candidates by counting all, with plain dictionaries."""
    rows = [tuple(r) for r in df.select(*columns).collect()]
    valid = {}
    for size in range(1, most + 1):
        for a in range(len(columns)):
            for x in combinations([i for i in range(len(columns)) if i != a], size):
                if not any(set(y) < set(x) and b == a for y, b in valid) and (got := brute(rows, x, a))[2] <= v_max:
                    valid[x, a] = got
    return sorted((tuple(sorted(columns[i] for i in x)), columns[a], *got) for (x, a), got in valid.items())


def shown(rules):
    return sorted((tuple(r["lhs"]), r["rhs"], r["n"], r["k"], r["v"]) for r in rules.collect())


@pytest.mark.parametrize("name", ["R3", "R6", "R8"])
def test_unbounded_discovery_against_brute_force(spark, name):
    rel = load(spark, "/root/testdata/sf0.001", name)
    columns = list(rel.columns)[:8]
    want = every_candidate(rel.df, columns, measures.budget(rel.df.count(), "0.95"), len(columns))
    trace = discovery.Trace()
    assert shown(discovery.discover(rel.df, columns, "0.95", rid=list(rel.rid), trace=trace)) == want
    settled = trace.counted + trace.keys + trace.copied + trace.rejected_by_profile + trace.rejected_by_rules + trace.rejected_by_gap + trace.rejected_by_sample
    exhaustive = discovery.Trace()
    assert shown(discovery.discover(rel.df, columns, "0.95", mode="exhaustive", trace=exhaustive)) == want
    assert trace.counted < exhaustive.counted == settled


def test_violators_are_carried_over_on_large_tables(spark, monkeypatch):
    """On tables that are not encoded, wider candidates are counted on what their parents leave impure."""
    for name in ("R6", "R8"):
        rel = load(spark, SF, name)
        rules = discovery.discover(rel.df, list(rel.columns), "0.95", 3, rid=list(rel.rid))
        want, weights = shown(rules), sorted(round(r["omega"], 9) for r in rules.collect())
        monkeypatch.setattr(discovery, "LARGE", 1)
        monkeypatch.setattr(discovery, "CARRY", 0.9)
        monkeypatch.setattr(encoded, "MOST_CELLS", 1)
        trace = discovery.Trace()
        rules = discovery.discover(rel.df, list(rel.columns), "0.95", 3, rid=list(rel.rid), trace=trace)
        assert shown(rules) == want and sorted(round(r["omega"], 9) for r in rules.collect()) == weights
        assert trace.carried > 0 and not trace.encoded
        with pytest.raises(ValueError):
            discovery.discover(rel.df, list(rel.columns), strategy="encoded")
        monkeypatch.undo()


def test_sample_only_counts_nothing(spark):
    rel = load(spark, SF, "R3")
    trace = discovery.Trace()
    got = discovery.discover(rel.df, list(rel.columns), "0.95", 1, mode="sample", rid=["o_orderkey"], trace=trace)
    true = discovery.discover(rel.df, list(rel.columns), "0.95", 1)
    precision, recall = quality.recall(names_of(true), names_of(got))
    assert trace.counted == 0 and trace.sampled_pairs > 0 and recall == 1 and precision > 0.8
    assert got.filter("k is not null or omega is not null").isEmpty()
    assert sampling.degree(0.0) == 1 and sampling.degree(0.5) == 0.5 and sampling.degree(0.18) == pytest.approx(0.9)


def test_planted_rules_are_recalled(spark):
    """The schema's known hierarchy is found, on clean data and with 2% of errors in one of its columns."""
    rel = load(spark, SF, "R1")
    known = [(("c_nationkey",), "n_name"), (("n_name",), "c_nationkey"), (("c_nationkey",), "n_regionkey"), (("n_regionkey",), "r_name"), (("r_name",), "n_regionkey")]
    found = names_of(discovery.discover(rel.df, list(rel.columns), "0.95", rid=["c_custkey"]))
    assert quality.recall(found, known)[0] == 1.0
    dirty = pollute.apply(rel.df, pollute.Spec("n_name", "typo", 0.02, 1), ["c_custkey"])
    assert quality.recall(names_of(discovery.discover(dirty, list(rel.columns), "0.95")), known)[0] == 1.0


def test_strategies_agree(spark):
    rng = random.Random(7)
    df = spark.createDataFrame([tuple(rng.choice([None, 1, 2, 3]) for _ in range(4)) for _ in range(60)], "a int, b int, c int, d int")
    some = [(("a",), "b"), (("a", "c"), "b"), (("b", "c", "d"), "a"), ((), "d")]
    for nulls in ("equal", "distinct", "skip"):
        got = [sorted((r["id"], r["n"], r["k"], r["v"], round(r["impurity"], 9)) for r in count(df, some, s, nulls).collect()) for s in STRATEGIES]
        assert all(g == got[0] for g in got)
    coded = encoded.Encoded.gather(df, ["a", "b", "c", "d"], None).count(some)
    forms = {r["id"]: tuple(r)[1:] for r in count(df, some).collect()}
    assert {i: (*r[:3], round(r[3], 9), *r[4:]) for i, r in coded.items()} == {i: (*r[:3], round(r[3], 9), *r[4:]) for i, r in forms.items()}


def test_encoded_values_compare_as_groups_do(spark):
    """NaN, -0.0, NULL, dates, decimals, binary and booleans."""
    rows = "select * from values (double('nan'), date'2024-01-01', 1.10bd, x'01', true), (-0.0d, null, 1.1bd, x'01', null), (0.0d, null, null, null, null), (double('nan'), date'2024-01-02', 1.2bd, x'', false), (null, null, 1.2bd, x'', false) as t(a, b, c, d, e)"
    df = spark.sql(rows)
    some = [((x,), y) for x in df.columns for y in df.columns if x != y]
    coded = encoded.Encoded.gather(df, df.columns, None).count(some)
    assert {i: (r[:3], r[4:]) for i, r in coded.items()} == {r["id"]: (tuple(r)[1:4], tuple(r)[5:]) for r in count(df, some).collect()}
    assert encoded.Encoded.gather(spark.sql("select array(1) as a"), ["a"], None) is None


def test_lattice_and_bounds():
    assert lattice.first_level(3) == {(2, 0), (4, 0), (1, 1), (4, 1), (1, 2), (2, 2)}
    assert lattice.specialise({(2, 0), (4, 0)}, 3) == {(6, 0)}
    assert lattice.specialise({(2, 0)}, 3) == set()
    assert lattice.certain(95, 100, 5) and not lattice.certain(94, 100, 5) and lattice.gap_rejects(20, 10, 9)


def test_sound_sample_rejects_no_valid_candidate(spark):
    rel = load(spark, SF, "R3")
    cols, n = list(rel.columns), rel.df.count()
    found = {(sum(1 << cols.index(c) for c in lhs), cols.index(a)) for lhs, a in names_of(discovery.discover(rel.df, cols, "0.95", 1, mode="exhaustive"))}
    hist = sampling.histogram(sampling.pairs(rel.df, ["o_custkey"], cols, ["o_orderkey"]))
    assert sampling.prune(found, hist, measures.budget(n, "0.95")) == found
    assert sampling.estimate(hist, 1, cols.index("c_name")) == 0


GOLDEN = {("R1", "0.95"): (13, 5, 4.0, 1.0, 1.0), ("R4", "0.95"): (17, 6, 0.138402, 0.0, 0.990045), ("R6", "0.95"): (16, 6, 4.044056, 0.494553, 0.998204), ("R7", "0.95"): (8, 5, 3.188312, 0.940937, 0.999055), ("R8", "0.75"): (9, 5, 1.543596, 0.647838, 0.973481)}


@pytest.mark.parametrize(("name", "rho"), GOLDEN)
def test_golden_values(spark, name, rho):
    rel = load(spark, SF, name)
    rules = discovery.discover(rel.df, list(rel.columns), rho, 2, rid=list(rel.rid))
    best = selection.select(rules)
    s = score.scores(best).first()
    assert (rules.count(), s["rules"], round(s["weight_sum"], 6), round(s["strict"], 6), round(s["graded"], 6)) == GOLDEN[name, rho]


def test_determinism_and_metamorphic(spark):
    rel = load(spark, SF, "R7")
    prints = {quality.fingerprint(discovery.discover(df, list(rel.columns), "0.95", 2, rid=["page_id"])) for df in (rel.df, rel.df.repartition(7), rel.df.orderBy(F.rand(3)).coalesce(1))}
    assert len(prints) == 1
    recoded = rel.df.withColumn("host", F.md5("host"))
    rules = [(("host",), "tld"), (("path_lang",), "host"), (("path_lang", "scheme"), "host")]
    a, b = (measure(d, rules).collect() for d in (rel.df, recoded))
    assert sorted(map(tuple, [r[1:] for r in a])) == sorted(map(tuple, [r[1:] for r in b]))
    v = {tuple(r["lhs"]): r["v"] for r in a}
    assert v["path_lang", "scheme"] <= v["path_lang",]


def test_fingerprints(spark):
    of = lambda values: quality.fingerprint(spark.createDataFrame([(v,) for v in values], "a int"))
    assert of([1, 1, 2, 2]) != of([3, 3, 4, 4]) and of([1, 2]) == of([2, 1]) and of([1]) != of([1, 1, 1]) and of([None]) != of([]) and of([None, 1]) != of([1])


def test_explanations(spark):
    rel = load(spark, SF, "R8")
    rules = measure(rel.df, [(("turn",), "role"), (("turn",), "parity")])
    d = explain.rules(rules)
    assert d.agg(F.sum("delta")).first()[0] == pytest.approx(1 - score.strict(rules))
    v = {r["rhs"]: r["v"] for r in rules.collect()}
    assert explain.records(rel.df, [(("turn",), "role")], ["conv_id", "turn"]).count() == v["role"]
    tie = explain.records(xa(spark, [("a", 1), ("a", 2)]).withColumn("id", F.col("A")), [(("X",), "A")], ["id"]).collect()
    assert [(r["value"], r["majority"]) for r in tie] == [("2", "1")]
    mended = measure(xa(spark, [("a", 1)]), [(("X",), "A")])
    assert score.strict(mended) is None


def test_assessment(spark):
    a = assess(load(spark, SF, "R6"), max_lhs=1)
    assert a.status == "ok" and a.deficits().count() == a.rules.count() and 0 <= a.strict <= a.graded <= 1
    assert compare(a.rules, a.rules).filter("abs(delta_change) > 1e-12").isEmpty()
    assert [r["source"] for r in rank_sources({"x": a.rules, "y": a.rules.withColumn("holds", F.lit(1))}).collect()] == ["y", "x"]
    empty = Relation("none", spark.createDataFrame([], "a int, b int"), ("a", "b"), ())
    assert discovery.discover(empty.df).count() == 0


def test_requirements(spark):
    rel = load(spark, SF, "R6")
    rules = measure(rel.df, [(("quality",), "toxic"), (("text_fp",), "lang"), (("n_chars",), "lang")])
    assert requirements.check_bounds(rules) and requirements.check_interval(rules) and requirements.check_monotone(rules) and requirements.check_economy(rules)
    assert requirements.check_parameters(load(spark, SF, "R7"))
    none = rules.withColumn("omega", F.lit(0.0))
    assert requirements.check_bounds(none) and requirements.check_interval(none) and requirements.check_monotone(none)


def test_baselines(spark):
    assert baselines.p_value(10, 10, 1.0) == 1 and baselines.p_value(10, 9, 1.0) == 0
    assert baselines.p_value(4, 2, 0.5) == 1.0 and baselines.p_value(10, 0, 0.5) == pytest.approx(2 / 1024)
    rules = measure(load(spark, SF, "R8").df, [(("turn",), "role"), (("turn",), "parity")])
    assert baselines.p_values(rules, {}) == 0.0 and baselines.p_values(rules, {}, "mean") == 0.5 and baselines.p_values(rules, {}, "product") == 0.0


def test_probability_with_expected_degrees(spark):
    exact = lambda n, s, p: sum(comb(n, k) * p**k * (1 - p) ** (n - k) for k in range(s + 1))
    for n, s, p in ((10, 9, 0.99), (200, 190, 0.95), (60, 0, 0.01), (150, 75, 0.5), (7, 7, 0.3), (5, -1, 0.3)):
        assert baselines.at_most(n, s, p) == pytest.approx(exact(n, s, p), abs=1e-10)
    assert baselines.at_most(10**9, 990_000_000 - 3147, 0.99) == pytest.approx(0.15866, abs=1e-3)  # one standard deviation below the mean
    rules = measure(load(spark, SF, "R8").df, [(("turn",), "role"), (("turn",), "parity")])
    got = baselines.rule_metrics(rules, expected=0.7).first()
    want = [baselines.at_most(r["n"], r["n"] - r["v"], 0.7) for r in rules.collect()]
    assert got["probability"] == pytest.approx(min(want)) and got["probability_mean"] == pytest.approx(sum(want) / 2)


def test_wide_stages_show_the_weights(spark):
    """Scores fall by steps, not at once; where only broken rules get more errors, the valid share stays and the strict score rises."""
    rows = sorted(experiments.stage_profile(spark, SF, "R3").collect(), key=lambda r: r["stage"])
    s, valid = [r["strict"] for r in rows], [r["ratio_rule"] for r in rows]
    assert len({round(x, 3) for x in s}) >= 7 and all(0 < x for x in s[:7])
    assert valid[3] == valid[4] and s[4] > s[3] and valid[5] == valid[6] and s[6] > s[5]


def test_late_stream_is_the_same_twice(spark):
    from pdq.streaming.queries import late

    once, again = (quality.fingerprint(late(spark, SF)) for _ in range(2))
    assert once == again and once[0] > 0


def test_large_domains_are_sorted_by_ranges(spark, monkeypatch):
    df = spark.range(500).selectExpr("concat('v', id % 250) as a").union(spark.sql("select null"))
    small = {r["_old"]: r["_new"] for r in pollute.domain(df, "a").collect()}
    monkeypatch.setattr(pollute, "ONE_SORT", 10)
    assert {r["_old"]: r["_new"] for r in pollute.domain(df, "a").collect()} == small and len(small) == 250


def test_targeted_errors(spark):
    rel = load(spark, SF, "R1")
    dirty = pollute.apply(rel.df, pollute.Spec("n_name", "typo", 0.5, 1, where="r_name = 'ASIA'"), ["c_custkey"])
    both = rel.df.join(dirty.select("c_custkey", F.col("n_name").alias("new")), "c_custkey")
    assert both.filter("n_name <> new and r_name <> 'ASIA'").isEmpty() and 0 < both.filter("n_name <> new").count() < both.filter("r_name = 'ASIA'").count()
    specs = pollute.grid(rel, ["n_name", "r_name", "c_nationkey"], seeds=(1, 2), most=30)
    assert len(specs) == 30 and len({s.error for s in specs}) >= 8 and len({s.attribute for s in specs}) == 3 and len({s.rate for s in specs}) >= 5


def test_histograms_are_bounded(spark, monkeypatch):
    monkeypatch.setattr(explain, "MOST_LISTED", 2)
    df = spark.createDataFrame([("x", v) for v in "aaabbcde"], "X string, A string")
    r = explain.classes(df, [(("X",), "A")]).first()
    assert (r["values"], r["histogram"], r["majority"], r["minority"]) == (5, "a:3,b:2", "a", 5)


STAGES = [1.0, 1.0, 0.606004, 0.408346, 0, 0, 0, 0, 0]
GRADED = [1.0, 1.0, 0.996060, 0.991884, 0.984044, 0.976284, 0.951588, 0.942377, 0.862860]


def test_stage_profile_golden(spark):
    rows = sorted(experiments.stage_profile(spark, SF).collect(), key=lambda r: r["stage"])
    assert [round(r["strict"], 6) for r in rows] == STAGES and [round(r["graded"], 6) for r in rows] == GRADED
    assert [r["probability"] for r in rows] == [1, 1, 0, 0, 0, 0, 0, 0, 0] and round(rows[3]["reciprocal"], 4) == 0.25


def test_variants_by_deltas_equal_recounts(spark):
    rel = load(spark, SF, "R7")
    rules = [(("path_lang",), "html_lang"), (("host",), "tld")]
    specs = [pollute.Spec("html_lang", "typo", 0.1, 1), pollute.Spec("tld", "swap", 0.05, 2), pollute.Spec("host", "missing", 0.2, 3), pollute.Spec("host", "typo", 0.0, 3)]
    got = {r["variant"]: r for r in experiments.variant_metrics(rel, rules, specs).collect()}
    for i, spec in enumerate(specs):
        dirty = measure(pollute.apply(rel.df, spec, ["page_id"]), rules)
        s, m = score.scores(dirty).first(), baselines.rule_metrics(dirty).first()
        assert got[i]["graded"] == pytest.approx(s["graded"]) and got[i]["mean_weight"] == pytest.approx(m["mean_weight"])


@pytest.mark.parametrize("error", pollute.ERRORS)
def test_every_error_changes_some_values(spark, error):
    kind = "string" if error in pollute.TEXT + ("disguised", "new_label", "missing", "swap") else "int" if error in pollute.NUMBER else "timestamp"
    value = {"string": "'value ' || id", "int": "cast(id * 13 + 7 as int)", "timestamp": "timestamp'2024-03-05' + make_interval(0, 0, 0, id)"}[kind]
    df = spark.range(60).selectExpr("id", f"cast({value} as {kind}) as a")
    dirty = pollute.apply(df, pollute.Spec("a", error, 0.5, 1), ["id"])
    changed = df.join(dirty.withColumnRenamed("a", "b"), "id").filter("not a <=> b").count()
    assert dirty.count() == 60 and dict(dirty.dtypes)["a"] == kind and 5 < changed < 55


def test_robustness_and_content_ids(spark):
    rel = load(spark, SF, "R7")
    assert experiments.robustness(rel, [(("host",), "tld")], pollute.Spec("tld", "swap", 0.02, 4), max_lhs=1) == 1.0
    line = load(spark, SF, "R9c")
    ids = content_rid(line.df, list(line.columns))
    assert ids.select("_rid").distinct().count() == line.df.count()


def test_dealt_relations_find_and_count_alike(spark, monkeypatch):
    """Relations too large to be encoded are dealt in groups: few shuffled bytes, the same rules and counts, in both modes."""
    from pdq.plans import dealt

    for name, low, modes in (("R3", 500, ["hybrid"]), ("R6", 20, ["hybrid", "exhaustive"])):
        rel, most = load(spark, "/root/testdata/sf0.001", name), 2
        for mode in modes:
            wanted = discovery.discover(rel.df, list(rel.columns), "0.95", most, mode, rid=list(rel.rid) or None)
            want, weights = shown(wanted), sorted(round(r["omega"], 9) for r in wanted.collect())
            for key, value in (("LEAST", 1), ("GROUP", 700 if name != "R6" else 60), ("SPREAD", 5), ("LOW", low), ("MOST_CELLS", 1), ("FILES", 0)):
                monkeypatch.setattr(dealt, key, value)
            trace = discovery.Trace()
            got = discovery.discover(rel.df, list(rel.columns), "0.95", most, mode, rid=list(rel.rid) or None, trace=trace)
            assert shown(got) == want and sorted(round(r["omega"], 9) for r in got.collect()) == weights
            assert trace.counted > 0 and not trace.encoded
            monkeypatch.undo()


def test_many_records_of_few_bytes_are_encoded(spark, monkeypatch):
    """More cells than are gathered with four bytes each, but no more bytes: whole lattices are counted on codes; their folders are freed."""
    from pdq.plans import dealt

    rel = load(spark, "/root/testdata/sf0.001", "R3")
    run = lambda **options: discovery.discover(rel.df, list(rel.columns), "0.95", rid=list(rel.rid), **options)
    want = shown(run())
    paths, made = [], dealt.scratch
    monkeypatch.setattr(dealt, "scratch", lambda s: paths.append(made(s)) or paths[-1])
    for key, value in (("LEAST", 1), ("GROUP", 700), ("LOW", 100), ("MOST_CELLS", 10_000), ("FILES", 0)):
        monkeypatch.setattr(dealt, key, value)
    trace = discovery.Trace()
    assert shown(run(trace=trace)) == want and trace.encoded and trace.levels > 3
    monkeypatch.setattr(dealt, "MOST_CELLS", 1)
    trace = discovery.Trace()
    assert shown(run(max_lhs=2, trace=trace)) == shown(run(max_lhs=2, strategy="encoded")) and not trace.encoded
    assert len(paths) > 2 and not any(os.path.exists(p.removeprefix("file:")) for p in paths)


def test_rule_quality_counts_all_sets_on_one_copy(spark, monkeypatch):
    """The owner's and the expert's rules are measured on the copy that discovery counts on, dealt or encoded, and equal a count of their own."""
    from pdq import manual_rules
    from pdq.plans import dealt

    rel = load(spark, "/root/testdata/sf0.001", "R3")
    sets = {"owner": manual_rules.owner("R3"), "expert": manual_rules.expert("R3"), "none": []}
    for large in (False, True):
        if large:
            for key, value in (("LEAST", 1), ("GROUP", 700), ("SPREAD", 5), ("LOW", 100), ("MOST_CELLS", 1), ("FILES", 0)):
                monkeypatch.setattr(dealt, key, value)
        trace = discovery.Trace()
        discovery.discover(rel.df, list(rel.columns), "0.95", 1, rid=list(rel.rid), trace=trace, beside=sets)
        assert trace.encoded is not large and trace.beside["none"].count() == 0
        for name in ("owner", "expert"):
            assert quality.fingerprint(trace.beside[name]) == quality.fingerprint(measure(rel.df, sets[name]))
    trace = discovery.Trace()
    assert discovery.discover(rel.df.filter("false"), list(rel.columns), trace=trace, beside=sets).count() == trace.beside["owner"].count() == 0


def test_dealt_groups_take_the_place_of_what_they_come_from(spark, monkeypatch):
    """Once dealt, a relation lies in groups alone; further dealings are made from these."""
    from pdq.plans import dealt

    rel = load(spark, "/root/testdata/sf0.001", "R3")
    paths, made = [], dealt.scratch
    monkeypatch.setattr(dealt, "scratch", lambda s: paths.append(made(s)) or paths[-1])
    for key, value in (("LEAST", 1), ("GROUP", 700), ("SPREAD", 5), ("LOW", 100), ("MOST_CELLS", 1), ("FILES", 0)):
        monkeypatch.setattr(dealt, key, value)
    coded = dealt.Dealt.gather(rel.df, list(rel.columns), list(rel.rid))
    some = [(("order_month", "o_orderpriority"), "n_name"), (("o_custkey",), "n_name"), (("c_name",), "o_custkey")]
    got = coded.count(some)
    there = [os.path.exists(p.removeprefix("file:")) for p in paths]
    coded.close()
    assert len(there) > 2 and there == [False] + [True] * (len(there) - 1)
    assert {i: r[:3] for i, r in got.items()} == {r["id"]: tuple(r)[1:4] for r in count(rel.df, some).collect()}


def test_exhaustive_dealt_discovery_keeps_few_dealings(spark, monkeypatch):
    """runtime_table's exhaustive mode beyond encoded sizes: every level wants other dealings, few lie on disk at once, and jobs that add counts are bounded; the same rules and weights."""
    from pdq.plans import dealt

    rel = load(spark, "/root/testdata/sf0.001", "R6")
    run = lambda **options: discovery.discover(rel.df, list(rel.columns), "0.95", 3, "exhaustive", rid=list(rel.rid), **options)
    wanted = run()
    want, weights = shown(wanted), sorted(round(r["omega"], 9) for r in wanted.collect())
    paths, most, jobs, made, added = [], [], [], dealt.scratch, dealt.Dealt._added
    there = lambda: sum(os.path.exists(p.removeprefix("file:")) for p in paths)
    monkeypatch.setattr(dealt, "scratch", lambda s: most.append(there()) or paths.append(made(s)) or paths[-1])
    monkeypatch.setattr(dealt.Dealt, "_added", lambda self, by, some: jobs.append(sum(min(self.n, self.parts * math.prod(self.distinct[c] or self.n for c in (*x, a))) for _, x, a in some) if len(some) > 1 else 0) or added(self, by, some))
    for key, value in (("LEAST", 1), ("GROUP", 60), ("SPREAD", 5), ("LOW", 20), ("MOST_CELLS", 1), ("FILES", 0), ("KEPT", 2), ("MOST_ADDED", 500)):
        monkeypatch.setattr(dealt, key, value, raising=False)
    trace = discovery.Trace()
    got = run(trace=trace)
    assert shown(got) == want and sorted(round(r["omega"], 9) for r in got.collect()) == weights and not trace.encoded
    assert len(paths) > 3 and max(most) <= 2 and max(jobs) <= 500 and there() == 0


def test_classes_are_refined_from_those_before(spark):
    """Sets in any order give what counting them alone gives; columns that split nothing, unique ones and single records among them."""
    import numpy as np
    from pdq.plans.encoded import Refined

    rng = np.random.default_rng(3)
    for n in (1, 2, 400):
        codes = [rng.integers(0, k, n) for k in (2, 3, 7)]
        codes += [codes[1] * 2, np.arange(n), np.zeros(n, np.int64)]
        sizes, refined = [int(c.max()) + 1 for c in codes], Refined(codes, [int(c.max()) + 1 for c in codes], n)
        for lhs in [x for s in range(5) for x in combinations(range(6), s)] + [(4, 2), (0,), ()]:
            rest = [a for a in range(6) if a not in lhs]
            for a, row in zip(rest, refined.tally(list(lhs), rest), strict=True):
                by = {}
                for r in range(n):
                    one = by.setdefault(tuple(codes[i][r] for i in lhs), {})
                    one[codes[a][r]] = one.get(codes[a][r], 0) + 1
                each = [list(c.values()) for c in by.values()]
                impure = [c for c in each if len(c) > 1]
                want = (n, len(each), n - sum(map(max, each)), sum(sum(c) - sum(x * x for x in c) / sum(c) for c in impure), sum(map(sum, impure)), sum(map(len, each)))
                assert row[:3] + row[4:] == want[:3] + want[4:] and abs(row[3] - want[3]) < 1e-6
        assert len(sizes) == 6


def test_dealt_values_compare_as_groups_do(spark, monkeypatch):
    """NaN, -0.0, NULL, dates, decimals, binary and booleans, as candidates whose classes are whole in a group and as others."""
    from pdq.plans import dealt

    rows = "select * from values (double('nan'), date'2024-01-01', 1.10bd, x'01', true, 1), (-0.0d, null, 1.1bd, x'01', null, null), (0.0d, null, null, null, null, -1), (double('nan'), date'2024-01-02', 1.2bd, x'', false, 1), (null, null, 1.2bd, x'', false, null) as t(a, b, c, d, e, f)"
    df = spark.sql(rows)
    some = [((x,), y) for x in df.columns for y in df.columns if x != y] + [((), y) for y in df.columns] + [(("a", "c"), "e"), (("f", "b"), "d")]
    want = {r["id"]: (tuple(r)[1:4], round(r["impurity"], 9), tuple(r)[5:]) for r in count(df, some).collect()}
    for group, spread, low in ((2, 1, 1 << 16), (2, 100, 1 << 16), (1, 1, 2)):
        for key, value in (("LEAST", 1), ("GROUP", group), ("SPREAD", spread), ("LOW", low), ("MOST_CELLS", 1), ("FILES", 0)):
            monkeypatch.setattr(dealt, key, value)
        got = dealt.Dealt.gather(df, df.columns, None)
        assert {i: (r[:3], round(r[3], 9), r[4:]) for i, r in got.count(some).items()} == want, (group, spread, low)
        got.close()
        assert dealt.Dealt.gather(spark.sql("select array(1) as a"), ["a"], None) is None


def test_pruning_sorts_no_large_table_by_windows(spark, monkeypatch):
    """Large relations give as many pairs dealt as in windows."""
    from pdq import queries
    from pdq.plans import dealt

    rel = load(spark, "/root/testdata/sf0.001", "R3")
    cols, rid = list(rel.columns), list(rel.rid)
    want = [sum(h.values()) for h in sampling.histograms(rel.df, cols, cols, rid, 0, 1)]
    for key, value in (("LEAST", 1), ("MOST_CELLS", 1), ("FILES", 0)):
        monkeypatch.setattr(dealt, key, value)
    coded = dealt.Dealt.gather(rel.df, cols, rid)
    assert [sum(h.values()) for h in coded.histograms(cols)] == want
    monkeypatch.setattr(queries, "MAIN", ["R3"])
    monkeypatch.setattr(sampling, "histograms", None)
    row = queries.pruned(spark, "/root/testdata/sf0.001").first()
    assert row["candidates"] == 110 and 0 < row["rejected"] <= row["rejected_by_estimate"]


def test_early_stop_and_large_tables_choose_alike(spark, monkeypatch):
    for name in ("R1", "R3"):
        rel = load(spark, SF, name)
        plain, early = (selection.select(discovery.discover(rel.df, list(rel.columns), "0.95", 2, rid=list(rel.rid), early_stop=e)) for e in (False, True))
        assert quality.fingerprint(plain) == quality.fingerprint(early)
    rel = load(spark, SF, "R7")
    small = quality.fingerprint(discovery.discover(rel.df, list(rel.columns), "0.95", 2))
    monkeypatch.setattr(discovery, "LARGE", 1)
    monkeypatch.setattr(encoded, "MOST_CELLS", 1)
    assert quality.fingerprint(discovery.discover(rel.df, list(rel.columns), "0.95", 2)) == small


def test_variants_are_counted_once(spark):
    """What the metrics read several times is held, and their plan has no exchange below it that counts variants again; NULLs that come or go are changes."""
    rel = load(spark, "/root/testdata/sf0.001", "R1")
    specs = [pollute.Spec("n_name", "missing", 0.05, 1), pollute.Spec("c_nationkey", "shift", 0.02, 2), pollute.Spec("r_name", "swap", 0.0, 3)]
    rules, held = [(("n_name",), "c_nationkey"), (("c_nationkey",), "r_name")], []
    got = experiments.variant_metrics(rel, rules, specs, held=held)
    assert len(held) == 5 and all(x.is_cached for x in held)
    strict = {r["variant"]: r["strict"] for r in got.collect()}
    for i, s in enumerate(specs):
        want = score.scores(measure(pollute.apply(rel.df, s, list(rel.rid)), rules)).first()["strict"]
        assert abs(strict[i] - want) < 1e-9
    for x in held:
        x.unpersist()


def test_variants_in_blocks_of_many_groups(spark, monkeypatch):
    """correlation_table at size: classes are dealt over groups, formed anew in steps, and swapped values of large domains looked up for their own records; the same as recounts."""
    from pdq.plans import varied

    rel = load(spark, "/root/testdata/sf0.001", "R3")
    rules = [(("c_nationkey", "order_month"), "n_name"), (("o_custkey",), "c_name"), (("c_name",), "c_mktsegment"), (("order_month",), "order_quarter")]
    specs = [pollute.Spec(a, e, r, 1) for a, e, r in (("c_name", "swap", 0.05), ("c_nationkey", "swap", 0.03), ("order_month", "missing", 0.05), ("o_custkey", "shift", 0.02), ("c_name", "typo", 0.05), ("c_mktsegment", "upper", 0.05))]
    for module, name, value in ((varied, "GROUP", 100), (varied, "MOST_ANEW", 7), (pollute, "ONE_SORT", 20)):
        monkeypatch.setattr(module, name, value)
    copy, path = experiments.stored(rel)
    held = []
    got = {r["variant"]: r for r in experiments.variant_metrics(copy, rules, specs, held=held, stored=True).collect()}
    assert len(held) == 2  # neither the relation nor a copy of changed records is persisted
    for i, s in enumerate(specs):
        dirty = measure(pollute.apply(rel.df, s, list(rel.rid)), rules)
        want, m = score.scores(dirty).first(), baselines.rule_metrics(dirty).first()
        assert got[i]["strict"] == pytest.approx(want["strict"]) and got[i]["graded"] == pytest.approx(want["graded"]) and got[i]["mean_weight"] == pytest.approx(m["mean_weight"])
    for x in held:
        x.unpersist()


def test_correlation_study_forms_a_relation_once(spark, monkeypatch):
    """Joins and ids of contents are formed once, in files, from which discovery and variants read."""
    seen = []
    plain = experiments.discover
    monkeypatch.setattr(experiments, "discover", lambda df, *a, **k: seen.append(df.inputFiles()) or plain(df, *a, **k))
    rows = experiments.correlation_study(spark, "/root/testdata/sf0.001", ["R1"], 12).collect()
    assert {r["variants"] for r in rows} == {12} and seen and all("/pdq-" in x for x in seen[0])
