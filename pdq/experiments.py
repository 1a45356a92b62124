"""The experiments: runtimes, rule quality, pollution stages, variant grids with correlations, monitoring and ablations."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import manual_rules, pollute, quality, selection
from .baselines import rule_metrics
from .discovery import Trace, discover
from .plans import varied
from .plans.validate import Candidate
from .rules import from_counts, names_of
from .score import scores
from .sources.relations import LOADERS, Relation, load
from .sources.storage import discard, scratch, swept

METRICS = ["strict", "graded", "ratio_rule", "ratio_tuple", "valid_weighted", "reciprocal", "reciprocal_weighted", "probability", "mean_weight", "mean_weight_broken"]
#: The degree to which the probability-based metric of the studies expects a rule to hold.
EXPECTED = 0.99

# The eight cumulative pollution stages of R1, as (attribute, error, rate, seed).
R1_STAGES = [
    [("c_mktsegment", "typo", 0.01, 1)], [("r_name", "swap", 0.01, 2)], [("n_regionkey", "mod5+1", 0.01, 3)], [("n_name", "next_nation", 0.02, 4)], [("r_name", "missing", 0.02, 5)],
    [("c_nationkey", "mod25+1", 0.03, 6)], [("n_name", "typo", 0.05, 7)], [("c_mktsegment", "y", 0.05, 8), ("r_name", "x", 0.05, 9), ("n_regionkey", "mod5+2", 0.05, 10), ("c_nationkey", "mod25+2", 0.05, 11)],
]
#: Shares of dirty records in the correlation study.
RATES = (0.0, 0.005, 0.01, 0.02, 0.03, 0.05)
R1_RULES: list[Candidate] = [(("c_custkey",), "c_mktsegment"), (("n_name",), "c_nationkey"), (("c_nationkey",), "n_name"), (("c_nationkey",), "n_regionkey"), (("c_nationkey",), "r_name"), (("n_regionkey",), "r_name")]


#: Eight cumulative stages of R3, whose rules are largely independent: in S4 and S6 only broken rules get more errors.
R3_STAGES = [
    [("order_quarter", "mod4+1", 0.01, 1)], [("r_name", "x", 0.01, 2)], [("c_mktsegment", "x", 0.01, 3)], [("r_name", "y", 0.05, 4), ("c_mktsegment", "y", 0.05, 5)], [("c_name", "x", 0.02, 6)],
    [("order_quarter", "mod4+2", 0.05, 7), ("r_name", "z", 0.05, 8)], [("n_name", "x", 0.02, 9)], [("c_nationkey", "mod25+1", 0.03, 10)],
]
R3_RULES: list[Candidate] = [
    (("o_custkey",), "c_name"), (("c_name",), "o_custkey"), (("o_custkey",), "c_mktsegment"), (("o_custkey",), "c_nationkey"), (("c_nationkey",), "n_name"), (("n_name",), "r_name"), (("order_month",), "order_quarter"),
    (("o_custkey", "order_year"), "order_quarter"), (("r_name",), "n_name"),
]


def runtime(relation: Relation, rho_min=0.95, max_lhs: int | None = None, **options) -> dict:
    """Seconds of discovery and weighting together, and what they did: jobs, bytes that were shuffled, and candidates by how they were settled."""
    trace, before, began = Trace(), engine_counters(relation.df.sparkSession), time.perf_counter()
    rules = discover(relation.df, list(relation.columns), rho_min, max_lhs, rid=list(relation.rid) or None, trace=trace, **options).count()
    seconds, after = time.perf_counter() - began, engine_counters(relation.df.sparkSession)
    settled = {k: v for k, v in vars(trace).items() if k not in ("found", "beside")}
    return {"relation": relation.name, "rho_min": float(str(rho_min)), "seconds": seconds, "rules": rules, "jobs": after[0] - before[0], "shuffled": after[1] - before[1], **settled}


def engine_counters(spark: SparkSession) -> tuple[int, int]:
    """Jobs that the application has started, and bytes that its executors have written to shuffles."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    executors = sc.statusStore().executorList(False)
    return sc.dagScheduler().numTotalJobs(), sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


RUNTIME = "relation string, mode string, rho_min double, seconds double, ratio double, rules bigint, levels bigint, counted bigint, keys bigint, copied bigint, by_profile bigint, by_rules bigint, by_gap bigint, by_sample bigint, sampled_pairs bigint, jobs bigint, shuffled bigint"


def runtimes(spark: SparkSession, sf_dir: str, relations: list[str], max_lhs: int | None = None) -> DataFrame:
    """Partial discovery, hybrid and exhaustive, and exact discovery of each relation; ratio: seconds of the exact one over those of this row."""
    rows = []
    for r in relations:
        rel = load(spark, sf_dir, r)
        each = [(mode, runtime(rel, rho, max_lhs, mode=mode)) for mode, rho in (("hybrid", 1), ("hybrid", "0.95"), ("exhaustive", "0.95"))]
        for mode, t in each:
            rows.append((r, mode, t["rho_min"], t["seconds"], each[0][1]["seconds"] / t["seconds"], t["rules"], t["levels"], t["counted"], t["keys"], t["copied"], t["rejected_by_profile"], t["rejected_by_rules"], t["rejected_by_gap"], t["rejected_by_sample"], t["sampled_pairs"], t["jobs"], t["shuffled"]))
    return spark.createDataFrame(rows, RUNTIME)


def rule_quality(spark: SparkSession, sf_dir: str, relations: list[str]) -> DataFrame:
    """Coverage, weights and broken share of discovered, owner's and expert's rules."""
    out = []
    for r in relations:
        rel = load(spark, sf_dir, r)
        trace = Trace()
        found = discover(rel.df, list(rel.columns), 0.95, 2, rid=list(rel.rid) or None, trace=trace, beside={"owner": manual_rules.owner(r), "expert": manual_rules.expert(r)})
        sets = {"discovered": selection.select(found), **trace.beside}
        for name, rules in sets.items():
            one = quality.genuineness(rules).join(F.broadcast(quality.coverage(rules, list(rel.columns))), F.lit(True))
            out.append(one.select(F.lit(r).alias("relation"), F.lit(name).alias("rule_set"), "*"))
    return reduce(DataFrame.unionByName, out)


def stage(df: DataFrame, edits: list[tuple[str, str, float, int]], key: str) -> DataFrame:
    for a, error, rate, seed in edits:
        dirty = pollute.dirty_by_key(F.col(key), rate, seed)
        x = F.col(a)
        if error.startswith("mod"):
            m, add = error[3:].split("+")
            new = ((x + int(add)) % int(m)).cast(dict(df.dtypes)[a])
        elif error == "next_nation":
            new = F.concat(F.lit("NATION_"), ((F.regexp_extract(x, "([0-9]+)$", 1).cast("int") + 1) % 25).cast("string"))
        elif error == "swap":
            df = pollute.apply(df, pollute.Spec(a, "swap", rate, seed), [key], by_key=True)
            continue
        else:
            new = F.lit(None) if error == "missing" else F.concat(F.coalesce(x, F.lit("")), F.lit({"typo": "x"}.get(error, error)))
        df = df.withColumn(a, F.when(dirty, new).otherwise(x))
    return df


STAGED = {"R1": (R1_STAGES, R1_RULES), "R3": (R3_STAGES, R3_RULES)}


def stage_profile(spark: SparkSession, sf_dir: str, relation: str = "R1", expected: float = 1.0) -> DataFrame:
    """All metrics of a relation's rules at each cumulative stage, S0 to S8. A record is read once and makes a row for each stage, of the attributes of the rules alone; one counting job covers all stages."""
    stages, rules = STAGED[relation]
    rel = load(spark, sf_dir, relation)
    key = rel.rid[0]
    attributes = sorted({c for lhs, rhs in rules for c in (*lhs, rhs)} | {e[0] for edits in stages for e in edits})
    now, kept = rel.df.select(*dict.fromkeys([key, *attributes])), []
    for i, edits in enumerate([[], *stages]):
        now = stage(now, edits, key)
        kept.append(F.struct(F.lit(i).alias("stage"), *[F.col(f"_s{i}.{c}").alias(c) for c in attributes]))
        now = now.withColumn(f"_s{i}", F.struct(*attributes))
    every = now.select(F.inline(F.array(*kept)))
    return metrics(variant_rules(every, "stage", rules), ["stage"], expected)


def _keys(every: list[Candidate]) -> list:
    """For each candidate, by its place, 128-bit keys of its class (x1, x2) and of its dependent's value (a1, a2); without a determinant, the dependent's values take the place of classes."""

    def hashes(columns, names):
        empty = [c.isNull() for c in columns]  # hashes skip NULLs
        return [F.xxhash64(F.lit(1), *columns, *empty).alias(names[0]), F.xxhash64(F.lit(2), *empty, *columns[::-1]).alias(names[1])]

    return [F.struct(F.lit(i).alias("id"), *hashes([F.col(c) for c in lhs or (rhs,)], ("x1", "x2")), *hashes([F.col(rhs)], ("a1", "a2"))) for i, (lhs, rhs) in enumerate(every)]


X, A = ["id", "x1", "x2"], ["a1", "a2"]


def _class_sums(counted: DataFrame, by: list[str], n_rules: int) -> DataFrame:
    """n, k, v and h for each candidate from counts of (x, a): the impurity, or the sum of squares where there is no determinant."""
    square = F.col("c").cast("double") * F.col("c")
    per = counted.groupBy(*by, *X).agg(F.sum("c").alias("nx"), F.max("c").alias("mx"), F.count("*").alias("vals"), F.sum(square).alias("s2"))
    pure = F.when(F.col("id") >= n_rules, F.col("s2")).when(F.col("vals") == 1, 0.0).otherwise(F.col("nx") - F.col("s2") / F.col("nx"))
    return per.groupBy(*by, "id").agg(F.sum("nx").alias("n"), F.count("*").alias("k"), (F.sum("nx") - F.sum("mx")).alias("v"), F.sum(pure).alias("h"))


def _impurity(n_rules: int):
    return F.when(F.col("id") >= n_rules, F.col("n") - F.col("h") / F.col("n")).otherwise(F.col("h")).alias("impurity")


def variant_rules(df: DataFrame, variant: str, rules: list[Candidate]) -> DataFrame:
    """The rules measured on every variant at once: the variant and the rule are part of the groups, so there is no loop over either."""
    rules = [(tuple(sorted(lhs)), rhs) for lhs, rhs in rules]
    every = rules + [((), a) for a in sorted({a for _, a in rules})]
    counted = df.select(variant, F.inline(F.array(*_keys(every)))).groupBy(variant, *X, *A).agg(F.count("*").alias("c"))
    sums = _class_sums(counted, [variant], len(rules)).select("id", variant, "n", "k", "v", _impurity(len(rules)))
    return from_counts(sums, every, len(rules), [variant])


def metrics(rules: DataFrame, by: list[str], expected: float = 1.0) -> DataFrame:
    return scores(rules, by=by).select(*by, "strict", "graded").join(rule_metrics(rules, by, expected), by)


def variant_metrics(relation: Relation, rules: list[Candidate], specs: list[pollute.Spec], by_key: bool = False, expected: float = 1.0, held: list[DataFrame] | None = None, stored: bool = False) -> DataFrame:
    """All metrics for each polluted variant (spec) of a relation, by cell deltas: clean counts once, plus the changed records of every variant with signs.

    A variant touches the classes that a changed record leaves or joins, and only their counts are formed anew; the sums over all other classes are the clean ones. So a
    variant costs its changed records and the values in the classes that these touch, never another scan or copy of the table (plans.varied). held: gets what is persisted, for the caller to free.
    stored: the relation lies in files that are read as often as needed, and neither it nor its counts are persisted.
    """
    spark = relation.df.sparkSession
    rid = list(relation.rid)
    attributes = sorted({c for lhs, rhs in rules for c in (*lhs, rhs)} | {s.attribute for s in specs})
    df = relation.df.select(*dict.fromkeys([*rid, *attributes]))
    copies = [c for c in rid if c in attributes]  # an id that is an attribute too is carried under another name
    for c in copies:
        df = df.withColumn(f"_id_{c}", F.col(c))
    ids = [f"_id_{c}" if c in copies else c for c in rid]
    if not stored:
        df = df.persist()  # an id from a record's contents is costly
    changed = pollute.deltas(df, specs, ids, by_key)
    rules = [(tuple(sorted(lhs)), rhs) for lhs, rhs in rules]
    every = rules + [((), a) for a in sorted({a for _, a in rules})]
    grid = spark.range(len(specs) * len(every)).select((F.col("id") / len(every)).cast("int").alias("variant"), (F.col("id") % len(every)).cast("int").alias("id"))
    n = df.count()
    clean, moved = varied.blocks(df, changed, attributes, every, n)
    if not stored:
        clean, moved = clean.persist(), moved.persist()
    counted = varied.sums(clean.unionByName(moved), n, len(rules), len(every)).persist()  # a row for each variant and candidate
    sums = ["n", "k", "v", "h"]
    total, differ = counted.filter(F.col("variant") == varied.CLEAN).drop("variant"), counted.filter(F.col("variant") != varied.CLEAN)
    out = grid.join(F.broadcast(total), "id").join(differ.withColumnsRenamed({c: f"more_{c}" for c in sums}), ["variant", "id"], "left")
    out = out.select("variant", "id", *[(F.col(c) + F.coalesce(f"more_{c}", F.lit(0))).alias(c) for c in sums])
    out = out.select("id", "variant", "n", "k", "v", _impurity(len(rules))).persist()  # the metrics read it several times
    if held is not None:
        held += [*([] if stored else [df, clean, moved]), counted, out]
    return metrics(from_counts(out, every, len(rules), ["variant"]), ["variant"], expected)


def correlations(table: DataFrame, metric_columns: list[str] | None = None) -> DataFrame:
    """Pearson correlation of the strict score with each metric over all variants."""
    names = metric_columns or [m for m in METRICS if m != "strict"]
    return table.agg(*[correlation("strict", m).alias(m) for m in names]).unpivot([], names, "metric", "correlation")


def correlation(a: str, b: str):
    """Pearson correlation over the rows that have both; NULL where either is constant."""
    x, y = F.when(F.col(b).isNotNull(), F.col(a)), F.when(F.col(a).isNotNull(), F.col(b))
    return F.try_divide(F.covar_pop(x, y), F.stddev_pop(x) * F.stddev_pop(y))


def stored(relation: Relation) -> tuple[Relation, str]:
    """The relation in files of its own, so that its joins and ids are formed once, and where it lies."""
    spark, path = relation.df.sparkSession, scratch(relation.df.sparkSession)
    relation.df.select(*dict.fromkeys([*relation.columns, *relation.rid])).write.option("compression", "zstd").parquet(path)
    swept(spark)  # what the joins shuffled
    return Relation(relation.name, spark.read.parquet(path), relation.columns, relation.rid), path


def correlation_study(spark: SparkSession, sf_dir: str, relations: list[str], variants: int = 40, max_lhs: int | None = 2) -> DataFrame:
    """Metrics of `variants` polluted variants of each relation, with the rules of its clean table, and their correlations with the strict score, over all and for each relation (relation `all` or its name).

    Rates lie between 0 and 5%; the probability-based metric expects a degree of EXPECTED. The driver gets a row a variant.
    """
    names = [m for m in METRICS if m != "strict"]
    rows = []
    for r in relations:
        rel = load(spark, sf_dir, r)
        if not rel.rid:
            rel = LOADERS[r](spark, sf_dir, with_rid=True)
        rel, path = stored(rel)
        rules = names_of(selection.select(discover(rel.df, list(rel.columns), 0.95, max_lhs, rid=list(rel.rid), early_stop=True)))
        attributes = sorted({c for lhs, rhs in rules for c in (*lhs, rhs)} - set(rel.rid))
        per_seed = len(pollute.grid(rel, attributes, rates=RATES))
        specs = pollute.grid(rel, attributes, rates=RATES, seeds=tuple(range(1, 2 + variants // per_seed)), most=variants)
        held: list[DataFrame] = []
        got = variant_metrics(rel, rules, specs, expected=EXPECTED, held=held, stored=True).select(F.lit(r).alias("relation"), *METRICS).collect()
        rows += [tuple(x) for x in got]
        for x in held:
            x.unpersist()
        discard(spark, [path])
    table = spark.createDataFrame(rows, "relation string, " + ", ".join(f"{m} double" for m in METRICS))
    each = table.unionByName(table.withColumn("relation", F.lit("all")))
    out = each.groupBy("relation").agg(F.count("*").alias("variants"), *[correlation("strict", m).alias(m) for m in names])
    return out.unpivot(["relation", "variants"], names, "metric", "correlation")


def rho_sweep(relation: Relation, values=("0.80", "0.90", "0.95", "0.99", "1.00"), max_lhs: int = 2) -> DataFrame:
    out = []
    for rho in values:
        rules = selection.select(discover(relation.df, list(relation.columns), rho, max_lhs, rid=list(relation.rid) or None))
        out.append(scores(rules).select(F.lit(rho).alias("rho_min"), "*"))
    return reduce(DataFrame.unionByName, out)


def robustness(relation: Relation, rules: list[Candidate], spec: pollute.Spec, rho_min=0.95, max_lhs: int = 2) -> float:
    """Share of the clean table's rules that are found again, as themselves or narrower, on the polluted one."""
    dirty = pollute.apply(relation.df, spec, list(relation.rid))
    found = names_of(discover(dirty, list(relation.columns), rho_min, max_lhs))
    return sum(any(a == b and set(x) <= set(y) for x, a in found) for y, b in rules) / max(len(rules), 1)
