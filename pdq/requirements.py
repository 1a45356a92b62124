"""Checks of the five requirements for quality metrics on a concrete rule set or relation."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame

from .discovery import discover
from .quality import fingerprint
from .score import scores
from .selection import select
from .sources.relations import Relation


def _with_holds(rules: DataFrame, sets: list[list[int]]) -> tuple[list, list[float | None]]:
    """The rules in order, and the score for each list of which of them hold, in one job."""
    rows = [r.asDict() for r in rules.orderBy("rhs", "lhs").collect()]  # a rule set is small
    every = [(i, float(r["omega"]), float(r["rho"]), h) for i, holds in enumerate(sets or [[r["holds"] for r in rows]]) for r, h in zip(rows, holds, strict=True)]
    if not every:
        return rows, []
    got = scores(rules.sparkSession.createDataFrame(every, "i int, omega double, rho double, holds int"), by=["i"])
    return rows, [s for _, s in sorted((r["i"], r["strict"]) for r in got.collect())]


def check_bounds(rules: DataFrame) -> bool:
    """The score lies in [0, 1]: 1 if all weighted rules hold, 0 if none does."""
    rows, base = _with_holds(rules, [])
    _, ends = _with_holds(rules, [[x] * len(rows) for x in (0, 1)])
    return all(s is None for s in base) or (0 <= base[0] <= 1 and ends == [0.0, 1.0])


def check_interval(rules: DataFrame) -> bool:
    """Breaking a rule lowers the score by that rule's share of the weight."""
    rows, base = _with_holds(rules, [])
    total = sum(r["omega"] for r in rows)
    held = [r["holds"] for r in rows]
    some = [i for i, h in enumerate(held) if h]
    if not total or not some:
        return True
    _, got = _with_holds(rules, [[0 if i == j else h for j, h in enumerate(held)] for i in some])
    return all(abs(base[0] - s - rows[i]["omega"] / total) < 1e-9 for i, s in zip(some, got, strict=True))


def check_parameters(relation: Relation, rho_min="0.95", max_lhs: int | None = 2) -> bool:
    """The holding threshold is the only parameter that changes what is assessed: mode, form of counting, seed, limit of candidates, early stop, record ids, the order
    of columns and of records all give the same rules and weights."""

    def found(columns=None, df=None, rid=True, **options):
        rules = discover(df or relation.df, columns or list(relation.columns), rho_min, max_lhs, rid=list(relation.rid) or None if rid else None, **options)
        return fingerprint(select(rules))

    base = found()
    tries = [{"mode": "exhaustive"}, {"seed": 7}, {"strategy": "sets"}, {"max_candidates": 50_000}, {"early_stop": True}, {"rid": False}, {"columns": list(relation.columns)[::-1]}, {"df": relation.df.repartition(5)}]
    return all(found(**options) == base for options in tries)


def check_monotone(rules: DataFrame) -> bool:
    """With fixed rules and weights, mending a rule, or two at once, never lowers the score."""
    rows, base = _with_holds(rules, [])
    held = [r["holds"] for r in rows]
    broken = [i for i, h in enumerate(held) if not h]
    some = [*combinations(broken, 1), *combinations(broken, 2)]
    if base and base[0] is None or not some:
        return True
    _, got = _with_holds(rules, [[1 if j in mended else h for j, h in enumerate(held)] for mended in some])
    one = dict(zip(some, got, strict=True))
    return all(s >= base[0] for s in got) and all(s >= max(one[i,], one[j,]) - 1e-12 for (i, j), s in ((m, one[m]) for m in some if len(m) == 2))


def check_economy(rules: DataFrame) -> bool:
    """The score is one aggregate over the rules: no join, no sort."""
    local = rules.sparkSession.createDataFrame(rules.collect(), rules.schema)
    plan = scores(local)._jdf.queryExecution().optimizedPlan().toString()
    return "Join" not in plan and "Sort" not in plan and plan.count("Aggregate") <= 1
