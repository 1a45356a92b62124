"""The same measures as functions of other kinds: Arrow UDFs, grouped pandas functions, a table function and SQL functions. For the edge, not for hot paths."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import manual_rules, oracles
from ..packaging import ship
from ..rules import measure
from ..sources.relations import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def op(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"op_{name}"] = f
        if sql is not None:
            ORACLES[f"op_{name}"] = sql
        return f

    return keep


RULES = manual_rules.expert("R6")
BASE = f"WITH r AS MATERIALIZED ({oracles.RELATIONS['R6']}), f AS ({oracles.measured(RULES)}) SELECT "


def sql_functions(spark: SparkSession) -> None:
    """pd_omega and pd_budget for SQL users of this session."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pd_omega(n BIGINT, k BIGINT, p DOUBLE, e DOUBLE) RETURNS DOUBLE RETURN CASE WHEN e < 1 AND n > k THEN greatest(0.0D, (p - e) / (1 - e)) ELSE 0.0D END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pd_budget(n BIGINT, rho DECIMAL(9,6)) RETURNS BIGINT RETURN n - CAST(ceil(rho * n) AS BIGINT)")


@op("sql_function", BASE + "rhs, lhs, round(omega, 6) AS omega, n - CAST(ceil(CAST('0.95' AS DECIMAL(9,6)) * n) AS BIGINT) AS budget FROM f")
def by_sql(s, d):
    sql_functions(s)
    return measure(load(s, d, "R6").df, RULES).select("rhs", F.array_join("lhs", ",").alias("lhs"), F.expr("round(pd_omega(n, k, pdep, exp_pdep), 6)").alias("omega"), F.expr("pd_budget(n, 0.95BD)").alias("budget"))


@op("udf_pandas", BASE + "rhs, lhs, round(omega, 6) AS omega FROM f")
def by_pandas(s, d):
    ship(s)

    @F.pandas_udf("double")
    def omega(n: pd.Series, k: pd.Series, p: pd.Series, e: pd.Series) -> pd.Series:
        return ((p - e) / (1 - e).where(e < 1, 1.0)).clip(lower=0.0).where((e < 1) & (n > k), 0.0)

    return measure(load(s, d, "R6").df, RULES).select("rhs", F.array_join("lhs", ",").alias("lhs"), F.round(omega("n", "k", "pdep", "exp_pdep"), 6).alias("omega"))


@op("udf_scalar")
def by_udf(s, d):
    """Two-sided p-values of the rules against a degree of 0.95."""
    ship(s)
    from ..baselines import p_value

    p = F.udf(lambda n, v: p_value(n, n - v, 0.95), "double", useArrow=True)
    return measure(load(s, d, "R6").df, RULES).select("rhs", F.array_join("lhs", ",").alias("lhs"), p("n", "v").alias("p"))


@op("udaf_pandas", "SELECT turn, round(sum(c * c) / (sum(c) * sum(c)), 6) AS agree FROM (SELECT turn, role, CAST(count(*) AS DOUBLE) AS c FROM conversations GROUP BY turn, role) GROUP BY turn")
def by_udaf(s, d):
    """Chance that two records of a class agree, over pre-aggregated counts, so that no group is large."""
    ship(s)

    @F.pandas_udf("double")
    def agree(c: pd.Series) -> float:
        return float((c.astype(float) ** 2).sum() / c.sum() ** 2)

    counts = load(s, d, "R8").df.groupBy("turn", "role").agg(F.count("*").alias("c"))
    return counts.groupBy("turn").agg(F.round(agree("c"), 6).alias("agree"))


@op("apply_in_pandas", "SELECT turn, first(role ORDER BY c DESC, role) AS majority, CAST(sum(c) - max(c) AS BIGINT) AS v FROM (SELECT turn, role, count(*) AS c FROM conversations GROUP BY turn, role) GROUP BY turn")
def by_group(s, d):
    ship(s)

    def majority(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["c", "role"], ascending=[False, True])
        return pd.DataFrame({"turn": rows["turn"].iloc[:1], "majority": rows["role"].iloc[:1], "v": [int(rows["c"].sum() - rows["c"].max())]})

    counts = load(s, d, "R8").df.groupBy("turn", "role").agg(F.count("*").alias("c"))
    return counts.groupBy("turn").applyInPandas(majority, "turn bigint, majority string, v bigint")


@op("udtf", "SELECT turn, role, count(*) AS minority FROM conversations c WHERE role <> (SELECT first(role ORDER BY n DESC, role) FROM (SELECT turn, role, count(*) AS n FROM conversations GROUP BY turn, role) m WHERE m.turn = c.turn) GROUP BY turn, role")
def by_udtf(s, d):
    """Minority values of each class by a table function over a partitioned table argument of counts."""
    ship(s)

    class Minority:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["turn"], row["role"], row["c"]))

        def terminate(self):
            for turn, role, c in sorted(self.rows, key=lambda r: (-r[2], r[1]))[1:]:
                yield turn, role, c

    s.udtf.register("pd_minority", F.udtf(Minority, returnType="turn bigint, role string, minority bigint"))
    load(s, d, "R8").df.groupBy("turn", "role").agg(F.count("*").alias("c")).createOrReplaceTempView("pd_counts")
    return s.sql("SELECT * FROM pd_minority(TABLE(SELECT CAST(turn AS BIGINT) AS turn, role, c FROM pd_counts) PARTITION BY turn)")


def registered(spark: SparkSession) -> DataFrame:
    sql_functions(spark)
    return spark.sql("SHOW USER FUNCTIONS")
