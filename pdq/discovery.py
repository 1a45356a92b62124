"""Discovery of minimal partial dependencies: a hybrid of sampled pruning and exact counting, level by level."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import lattice, sampling
from .counts import profile
from .measures import budget
from .plans.dealt import Dealt
from .plans.encoded import Encoded
from .plans.validate import Candidate, choose, count
from .rules import SCHEMA, from_counts


@dataclass
class Trace:
    """What a discovery did: candidates by how they were settled, pairs sampled."""

    levels: int = 0
    counted: int = 0
    keys: int = 0
    copied: int = 0
    rejected_by_profile: int = 0
    rejected_by_rules: int = 0
    rejected_by_gap: int = 0
    rejected_by_sample: int = 0
    carried: int = 0
    sampled_pairs: int = 0
    encoded: bool = False
    found: list = field(default_factory=list)
    beside: dict[str, DataFrame] = field(default_factory=dict)


def residual(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """Records of the classes of lhs that have more than one value of rhs: only these can violate a wider candidate."""
    impure = df.groupBy(*lhs, rhs).agg(F.lit(1).alias("_")).groupBy(*lhs).agg(F.count("*").alias("_values")).filter("_values > 1")
    impure = impure.select(*[F.col(c).alias(f"_{c}") for c in lhs])
    on = F.lit(True)
    for c in lhs:
        on = on & df[c].eqNullSafe(impure[f"_{c}"])
    return df.join(impure, on, "left_semi")


#: Records from which nearly unique determinants are dealt out once for all their dependents instead of being expanded, and from which violators are carried over.
LARGE = 5_000_000
#: Share of records in impure classes up to which wider candidates are counted on these alone.
CARRY = 0.2


def _by_spark(work: DataFrame, batch: list[Candidate], strategy: str | None, nulls: str, distinct: dict[str, int], n: int) -> dict[int, tuple]:
    """Counts of each candidate, by its place. Partial aggregates don't shrink sets with nearly unique determinants, so on large tables these go by themselves."""
    wide: dict[tuple[str, ...], list[int]] = {}
    if strategy is None and n >= LARGE:
        for i, (lhs, _) in enumerate(batch):
            if max((distinct[c] for c in lhs), default=0) > 0.3 * n:
                wide.setdefault(lhs, []).append(i)
    apart = [i for ids in wide.values() if len(ids) >= 3 for i in ids]
    rest = [i for i in range(len(batch)) if i not in set(apart)]
    out = {}
    for ids, form in ((rest, strategy or choose([batch[i] for i in rest], distinct, n)), (apart, "copartition")):
        if ids:
            out |= {ids[r["id"]]: tuple(r)[1:] for r in count(work, [batch[i] for i in ids], form, nulls).collect()}
    return out


def _carried(work: DataFrame, parents: dict[tuple[Candidate, int], list[tuple[int, Candidate]]], strategy: str | None, distinct: dict[str, int], n: int) -> dict[int, tuple]:
    """Counts of candidates on the records that their parent, a narrower candidate, leaves impure. Classes come from elsewhere: the other records are pure in wider candidates too."""
    out = {}
    for ((lhs, rhs), k), some in parents.items():
        left = residual(work, list(lhs), rhs)
        got = _by_spark(left, [c for _, c in some], strategy, "equal", distinct, n)
        for j, (i, _) in enumerate(some):
            _, _, v, impurity, mixed, _ = got.get(j, (0, 0, 0, 0.0, 0, 0))
            out[i] = (n, k, v, impurity, mixed, None)
    return out


def discover(
    df: DataFrame,
    columns: list[str] | None = None,
    rho_min=0.95,
    max_lhs: int | None = None,
    mode: str = "hybrid",
    nulls: str = "equal",
    min_lhs: int = 1,
    rid: list[str] | None = None,
    seed: int = 0,
    strategy: str | None = None,
    max_candidates: int = 100_000,
    trace: Trace | None = None,
    early_stop: bool = False,
    beside: dict[str, list[Candidate]] | None = None,
) -> DataFrame:
    """All minimal X -> A with at most the budget of violators, measured, in rules.SCHEMA.

    mode: `hybrid` counts what no proof has settled, `exhaustive` every candidate, `sample` none. Proofs: bounds by distinct and most frequent values; classes without a
    repeat; a determinant that holds an attribute which the others determine exactly has the classes of a narrower one; attributes that determine each other stand for
    each other; distinct values of X with A beyond those of X; sampled disjoint pairs. `sample` gives estimates by the pairs alone: v and rho as in classes of two values, no k and no weight.
    Unbounded max_lhs walks the whole lattice; more candidates in a level than max_candidates raise an error, never a silent cut. early_stop: once a level has a rule of
    weight 1 for a dependent, its wider candidates aren't sought, as none can be chosen over it; only for a selection of the best rule of each dependent.
    strategy: a form of plans.validate, or `encoded`; by default, relations that fit are counted encoded (plans.encoded), larger ones in dealt groups (plans.dealt), and those with columns
    of other types by forms that are chosen for each level, where candidates whose parent leaves few records impure are counted on these alone.
    beside: rule sets by name that are measured on the same copy of the relation; trace.beside gets them. The driver holds candidates, profiles and agree masks only.
    """
    columns = columns or df.columns
    trace = trace if trace is not None else Trace()
    m = len(columns)
    work = df.select(*dict.fromkeys([*columns, *(rid or [])]))
    spark = df.sparkSession
    coded = Dealt.gather(work, columns, rid, seed) if nulls == "equal" and strategy is None else None
    if coded is None:
        work = work.persist(StorageLevel.MEMORY_AND_DISK)
    try:
        if coded is None and nulls == "equal" and strategy in (None, "encoded"):
            coded = Encoded.gather(work, columns, rid, seed)
            if coded is None and strategy is None:
                coded = Dealt.gather(work, columns, rid, seed, large=True)  # large in few bytes of files
            if coded is None and strategy:
                raise ValueError("the relation is too large, or has columns of other types, to be encoded")
        if coded is not None:
            stats = coded.stats
        else:
            stats = {r["attribute"]: (r["n"], r["distinct"], r["modal"]) for r in profile(work, columns).collect()}
        n = stats[columns[0]][0] if stats else 0
        if not n:
            trace.beside = {name: spark.createDataFrame([], SCHEMA) for name in beside or {}}
            return spark.createDataFrame([], SCHEMA)
        trace.encoded = isinstance(coded, Encoded)
        distinct, modal = [stats[c][1] for c in columns], [stats[c][2] for c in columns]
        by_name = dict(zip(columns, distinct, strict=True))
        v_max = budget(n, rho_min)
        proofs = mode == "hybrid" and nulls == "equal"
        hists: list[dict[int, int]] = []
        if mode == "sample" or (proofs and m > 2):  # pairs from the classes of one attribute serve all wider determinants
            some = [c for c, k in zip(columns, distinct, strict=True) if 1 < k < n]
            hists = coded.histograms(some) if coded is not None else sampling.histograms(work, some, columns, rid or columns, seed, n)
            trace.sampled_pairs = sum(sum(h.values()) for h in hists)
        names = lambda x, a: (tuple(sorted(columns[i] for i in lattice.bits(x))), columns[a])
        if mode == "sample":
            return _estimated(spark, hists, names, lattice.first_level(m, min_lhs), min_lhs, max_lhs, m, n, v_max, max_candidates, trace)

        def counts(batch: list[Candidate]) -> dict[int, tuple]:
            return coded.count(batch) if coded is not None else _by_spark(work, batch, strategy, nulls, by_name, n)

        trace.beside = _measured(spark, counts, beside or {})
        todo, known = lattice.first_level(m, min_lhs), lattice.Known(n, distinct)
        found: list[tuple] = []
        rows: dict[tuple[int, int], tuple] = {}  # counts of the last level, for those wider
        marginals: dict[str, tuple] = {}
        size = min_lhs
        while todo and (max_lhs is None or size <= max_lhs):
            if len(todo) > max_candidates:
                raise ValueError(f"{len(todo)} candidates of {size} attributes; bound max_lhs or raise max_candidates")
            trace.levels += 1
            now: dict[tuple[int, int], tuple] = {}
            unknown, stand = set(todo), {c: c for c in todo}
            if proofs:
                narrow = {c for c in unknown if size > 1 and known.redundant(c[0])}
                unknown -= narrow
                trace.rejected_by_rules += len(narrow)
                stand = {c: known.canonical(*c) if size > 1 else c for c in unknown}
                trace.copied += len(unknown) - len(set(stand.values()))
                unknown = set(stand.values())
                keys = {c for c in unknown if known.least(c[0]) == n}
                for c in keys:
                    now[c] = (n, n, 0, 0.0, 0, n)
                trace.keys += len(keys)
                unknown -= keys
                poor = {c for c in unknown if lattice.impossible(known.most(c[0]), c[1], n, v_max, modal)}
                unknown -= poor
                trace.rejected_by_profile += len(poor)
                wide = {(x, a) for x, a in unknown if x in known.groups and lattice.gap_rejects(known.least(x | 1 << a), known.groups[x], v_max)}
                unknown -= wide
                trace.rejected_by_gap += len(wide)
                sure = {c for c in unknown if c[0] in known.groups and lattice.certain(known.groups[c[0]], n, v_max)}
                tried = unknown - sure
                for hist in hists:
                    tried = sampling.prune(tried, hist, v_max)
                trace.rejected_by_sample += len(unknown) - len(tried) - len(sure)
                unknown = tried | sure
            some = sorted(unknown)
            parents = defaultdict(list)
            if proofs and coded is None and n >= LARGE:
                for c in some:
                    narrower = [(x & ~(1 << i), a) for x, a in (c,) for i in lattice.bits(x)]
                    least = min((p for p in narrower if p in rows), key=lambda p: (rows[p][4], p), default=None)
                    if least is not None and c[0] in known.groups and rows[least][4] <= CARRY * n:
                        parents[names(*least), known.groups[c[0]]].append((c, names(*c)))
            carried = {c for part in parents.values() for c, _ in part}
            trace.carried += len(carried)
            plain = [c for c in some if c not in carried]
            wanted = sorted({names(*c)[1] for c in todo} - marginals.keys())
            got = counts([names(*c) for c in plain] + [((), a) for a in wanted]) if plain or wanted else {}
            trace.counted += len(some)
            for i, a in enumerate(wanted):
                marginals[a] = got.get(len(plain) + i, (0, 0, 0, 0.0, 0, 0))
            now |= {c: got[i] for i, c in enumerate(plain) if i in got} | _carried(work, parents, strategy, by_name, n)
            valid, invalid = set(), set(todo)
            for c in sorted(todo):
                row = now.get(stand.get(c))
                if row is not None and row[2] <= (v_max if nulls != "skip" else budget(row[0], rho_min)):
                    valid.add(c)
                    found.append((names(*c), row[:4], c[1]))
            if nulls == "equal":
                for (x, a), row in now.items():
                    known.learn(x, a, row[1], row[2], row[5])
                if size == 1:
                    known.pair_up()
            invalid -= valid
            rows = now
            todo = lattice.specialise(invalid, m)
            if early_stop:  # no violators, and a weight that isn't 0: the weight is 1
                settled = {a for _, (total, k, v, _), a in found if v == 0 and k < total and modal[a] < n}
                todo = {c for c in todo if c[1] not in settled}
            size += 1
        trace.found = [c for c, *_ in found]
        every = [c for c, *_ in found] + [((), a) for a in sorted({c[1] for c, *_ in found})]
        listed = [(i, *r) for i, (_, r, _) in enumerate(found)] + [(len(found) + i, *marginals[a][:4]) for i, (_, a) in enumerate(every[len(found) :])]
        return from_counts(spark.createDataFrame(listed, "id int, n bigint, k bigint, v bigint, impurity double"), every, len(found))
    finally:
        work.unpersist()
        if coded is not None:
            coded.close()


def _measured(spark, counts, sets: dict[str, list[Candidate]]) -> dict[str, DataFrame]:
    """Rule sets measured by one call of counts."""
    sets = {name: [(tuple(sorted(lhs)), rhs) for lhs, rhs in rules] for name, rules in sets.items()}
    every = sorted({c for rules in sets.values() for lhs, rhs in rules for c in ((lhs, rhs), ((), rhs))})
    got = counts(every) if every else {}
    rows, out = {c: got[i][:4] for i, c in enumerate(every) if i in got}, {}
    for name, rules in sets.items():
        some = rules + [((), a) for a in sorted({a for _, a in rules})]
        listed = [(i, *rows[c]) for i, c in enumerate(some) if c in rows]
        out[name] = from_counts(spark.createDataFrame(listed, "id int, n bigint, k bigint, v bigint, impurity double"), some, len(rules))
    return out


def _estimated(spark, hists, names, todo, size, max_lhs, m, n, v_max, max_candidates, trace) -> DataFrame:
    """Minimal candidates that the sampled pairs allow, without a count. Of pairs that agree on X, those of the attribute that gives most are taken; a determinant on which none agree holds."""
    out = []
    while todo and (max_lhs is None or size <= max_lhs):
        if len(todo) > max_candidates:
            raise ValueError(f"{len(todo)} candidates of {size} attributes; bound max_lhs or raise max_candidates")
        trace.levels += 1
        valid = {}
        for x, a in sorted(todo):
            pairs = max((sum(c for mask, c in h.items() if mask & x == x), i) for i, h in enumerate(hists))[1] if hists else None
            e = sampling.estimate(hists[pairs], x, a) if pairs is not None else None
            rho = sampling.degree(e or 0.0)
            v = round((1 - rho) * n)
            if v <= v_max:
                valid[x, a] = (*names(x, a), x.bit_count(), n, None, v, 1 - v / n, None if e is None else 1 - e, None, None, None, int(v == 0))
        out += valid.values()
        todo = lattice.specialise(todo - valid.keys(), m)
        size += 1
    trace.found = [r[:2] for r in out]
    return spark.createDataFrame([(list(r[0]), *r[1:]) for r in out], SCHEMA)
