"""SQL for DuckDB that restates relations, measures, brute-force discovery, selection and scores."""

from __future__ import annotations

from itertools import combinations

from .plans.validate import Candidate

GEO = "JOIN nation ON {key} = n_nationkey JOIN region ON n_regionkey = r_regionkey"
RELATIONS = {
    "R1": f"SELECT c_custkey, c_mktsegment, c_nationkey, n_name, n_regionkey, r_name FROM customer {GEO.format(key='c_nationkey')}",
    "R2": "SELECT l_partkey, l_suppkey, l_linenumber, l_returnflag, l_linestatus, s_name, s_nationkey, n_name, r_name, p_name, p_brand, p_type FROM lineitem "
    f"JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey {GEO.format(key='s_nationkey')}",
    "R3": "SELECT o_orderkey, o_custkey, o_orderstatus, o_orderpriority, year(o_orderdate) AS order_year, quarter(o_orderdate) AS order_quarter, month(o_orderdate) AS order_month, c_name, c_mktsegment, c_nationkey, n_name, r_name "
    f"FROM orders JOIN customer ON o_custkey = c_custkey {GEO.format(key='c_nationkey')}",
    "R4": "SELECT p_partkey, p_name, p_brand, p_type, p_size, p_retailprice FROM part",
    "R5": "SELECT event_id, user_id, event_type, CAST(json_extract(props, '$.k') AS INTEGER) AS k, CAST(ts AS DATE) AS event_date, hour(ts) AS event_hour, dayofweek(ts) + 1 AS event_dow FROM events",
    "R6": "SELECT d.doc_id, md5(text) AS text_fp, lang, source, n_chars, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
    "R7": "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, '[.]([a-z]+)/', 1) AS tld, "
    "regexp_extract(url, '://[^/]+/([a-z]+)/', 1) AS path_lang, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS html_lang, length(html) AS html_len FROM pages",
    "R8": "SELECT conv_id, turn, role, turn % 2 AS parity, length(text) AS text_len FROM conversations",
    "R9a": "SELECT vec_id, embedding, label FROM embeddings",
    "R9b": "SELECT item_id, length(text) AS text_len, split_part(text, ' ', 1) AS first_token FROM benchmark",
    "R9c": "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_returnflag, l_linestatus FROM lineitem",
    "R9d": f"SELECT c_custkey, c_mktsegment, c_nationkey, n_name, n_regionkey, r_name, c_name, c_acctbal, CAST(c_acctbal AS DECIMAL(12,2)) AS acctbal_dec FROM customer {GEO.format(key='c_nationkey')}",
}
COLUMNS = {
    "R1": "c_custkey c_mktsegment c_nationkey n_name n_regionkey r_name", "R2": "l_partkey l_suppkey l_linenumber l_returnflag l_linestatus s_name s_nationkey n_name r_name p_name p_brand p_type",
    "R3": "o_custkey o_orderstatus o_orderpriority order_year order_quarter order_month c_name c_mktsegment c_nationkey n_name r_name", "R4": "p_partkey p_name p_brand p_type p_size p_retailprice",
    "R5": "user_id event_type k event_date event_hour event_dow", "R6": "text_fp lang source n_chars quality toxic", "R7": "scheme host tld path_lang html_lang html_len", "R8": "conv_id turn role parity text_len",
    "R9a": "embedding label", "R9b": "item_id text_len first_token", "R9c": "l_orderkey l_linenumber l_partkey l_suppkey l_returnflag l_linestatus", "R9d": "c_custkey c_mktsegment c_nationkey n_name n_regionkey r_name c_name c_acctbal acctbal_dec",
}


def counted(lhs: tuple[str, ...], rhs: str, source: str = "r", nulls: str = "equal") -> str:
    """n, k, v and impurity of one candidate."""
    x, where = ", ".join(lhs), ""
    if nulls == "skip":
        where = " WHERE " + " AND ".join(f"{c} IS NOT NULL" for c in (*lhs, rhs))
    if nulls == "distinct":  # NULLs become values of their own
        alone = lambda c, m: f"CASE WHEN {c} IS NULL THEN '{m}' || row_number() OVER () ELSE CAST({c} AS VARCHAR) END AS {c}"
        xs = [f"CASE WHEN {' OR '.join(f'{y} IS NULL' for y in lhs)} THEN 'x' || row_number() OVER () ELSE CAST({c} AS VARCHAR) END AS {c}" for c in lhs]
        source = f"(SELECT {', '.join([*xs, alone(rhs, 'a')])} FROM {source})"
    group, by = (f"{x}, " if x else ""), (f" GROUP BY {x}" if x else "")
    return (
        "SELECT CAST(sum(nx) AS BIGINT) AS n, count(*) AS k, CAST(sum(nx) - sum(mx) AS BIGINT) AS v, sum(CASE WHEN vals = 1 THEN 0.0 ELSE nx - s2 / nx END) AS h "
        f"FROM (SELECT {group}sum(c) AS nx, max(c) AS mx, count(*) AS vals, sum(CAST(c AS DOUBLE) * c) AS s2 FROM (SELECT {group}{rhs}, count(*) AS c FROM {source}{where} GROUP BY {group}{rhs}){by})"
    )


def measured(rules: list[Candidate], source: str = "r", nulls: str = "equal") -> str:
    """A query of the rules' measures: lhs (joined by commas), rhs, lhs_size, n, k, v, rho, pdep, exp_pdep, gpdep, omega, holds; unrounded."""
    each = " UNION ALL ".join(f"SELECT '{','.join(sorted(lhs))}' AS lhs, '{rhs}' AS rhs, {len(lhs)} AS lhs_size, * FROM ({counted(lhs, rhs, source, nulls)})" for lhs, rhs in rules)
    own = " UNION ALL ".join(f"SELECT '{a}' AS rhs, 1 - h / n AS pa FROM ({counted((), a, source, nulls)})" for a in sorted({a for _, a in rules}))
    return (
        f"SELECT c.lhs, c.rhs, c.lhs_size, n, k, v, 1 - v / n AS rho, 1 - h / n AS pdep, CASE WHEN n > 1 THEN pa + (k - 1) / (n - 1) * (1 - pa) ELSE 1.0 END AS exp_pdep, "
        "CASE WHEN n > k AND pa < 1 THEN greatest(0.0, 1 - (n - 1) * (h / n) / ((n - k) * (1 - pa))) ELSE 0.0 END AS omega, CAST(v = 0 AS INTEGER) AS holds "
        f"FROM ({each}) c JOIN ({own}) m ON c.rhs = m.rhs"
    )


SHOWN = (
    "lhs, rhs, CAST(lhs_size AS INTEGER) AS lhs_size, n, k, v, round(rho, 6) AS rho, round(pdep, 6) AS pdep, round(exp_pdep, 6) AS exp_pdep, round(pdep - exp_pdep, 6) + 0.0 AS gpdep, round(omega, 6) AS omega, holds"
)


def evaluate(relation: str, rules: list[Candidate], nulls: str = "equal") -> str:
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}), f AS ({measured(rules, nulls=nulls)}) SELECT {SHOWN} FROM f"


def _lattice(relation: str, most: int) -> list[Candidate]:
    cols = COLUMNS[relation].split()
    return [(x, a) for k in range(1, most + 1) for a in cols for x in combinations(sorted(c for c in cols if c != a), k)]


def _found(relation: str, most: int, num: int = 95, den: int = 100) -> str:
    """CTEs r, f and found: minimal valid candidates by brute force."""
    ok = f"v <= n - (n * {num} + {den - 1}) // {den}"
    minimal = "NOT EXISTS (SELECT 1 FROM valid b WHERE b.rhs = a.rhs AND b.lhs_size < a.lhs_size AND list_has_all(string_split(a.lhs, ','), string_split(b.lhs, ',')))"
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}), f AS ({measured(_lattice(relation, most))}), valid AS (SELECT * FROM f WHERE {ok}), found AS (SELECT * FROM valid a WHERE {minimal})"


BEST = "(SELECT * EXCLUDE (i) FROM (SELECT *, row_number() OVER (PARTITION BY rhs ORDER BY round(omega, 12) DESC, lhs_size, round(rho, 12) DESC, lhs) AS i FROM found) WHERE i <= {top})"


def discover(relation: str, most: int, num: int = 95, den: int = 100) -> str:
    return f"{_found(relation, most, num, den)} SELECT {SHOWN} FROM found"


def select(relation: str, most: int = 2, num: int = 95, den: int = 100, top: int = 1) -> str:
    return f"{_found(relation, most, num, den)} SELECT {SHOWN} FROM {BEST.format(top=top)}"


SCORED = (
    "SELECT count(*) AS rules, round(coalesce(sum({w}), 0.0), 6) AS weight_sum, round(CASE WHEN sum({w}) > 0 THEN sum({w} * holds) / sum({w}) END, 6) AS strict, round(CASE WHEN sum({w}) > 0 THEN sum({w} * rho) / sum({w}) END, 6) AS graded, "
    "CASE WHEN count(*) = 0 THEN 'no_rules' WHEN sum({w}) > 0 THEN 'ok' ELSE 'no_weight' END AS status FROM {f}"
)


def scores(relation: str, most: int = 2, num: int = 95, den: int = 100, weight: str = "omega") -> str:
    return f"{_found(relation, most, num, den)} {SCORED.format(w=weight, f=BEST.format(top=1))}"


def scored_rules(relation: str, rules: list[Candidate], weight: str = "omega") -> str:
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}), f AS ({measured(rules)}) {SCORED.format(w=weight, f='f')}"


EXPLAINED = (
    "SELECT lhs, rhs, v, holds, round(omega, 6) AS omega, round(delta, 6) AS delta, CAST(row_number() OVER o AS INTEGER) AS rank, round(sum(delta) OVER (ORDER BY delta DESC NULLS LAST, lhs, rhs ROWS UNBOUNDED PRECEDING), 6) AS running "
    "FROM (SELECT *, CASE WHEN sum(omega) OVER () > 0 THEN omega * (1 - holds) / sum(omega) OVER () END AS delta FROM {f}) WINDOW o AS (ORDER BY delta DESC NULLS LAST, lhs, rhs)"
)


def explained(relation: str, rules: list[Candidate]) -> str:
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}), f AS ({measured(rules)}) {EXPLAINED.format(f='f')}"


def _class_parts(lhs: tuple[str, ...], rhs: str, source: str) -> str:
    x = ", ".join(lhs)
    return (
        f"SELECT {x}, CAST(sum(c) AS BIGINT) AS size, count(*) AS vals, first({rhs} ORDER BY c DESC, {rhs} NULLS LAST) AS majority, CAST(sum(c) - max(c) AS BIGINT) AS minority, "
        f"string_agg(coalesce(CAST({rhs} AS VARCHAR), 'NULL') || ':' || c, ',' ORDER BY c DESC, {rhs} NULLS LAST) AS histogram FROM (SELECT {x}, {rhs}, count(*) AS c FROM {source} GROUP BY {x}, {rhs}) GROUP BY {x} HAVING count(*) > 1"
    )


def classes(relation: str, rules: list[Candidate]) -> str:
    each = " UNION ALL ".join(
        f"SELECT '{','.join(lhs)}->{rhs}' AS rule, concat_ws('|', {', '.join(f'coalesce(CAST({c} AS VARCHAR), chr(78) || chr(85) || chr(76) || chr(76))' for c in lhs)}) AS class, size, vals AS values, CAST(majority AS VARCHAR) AS majority, minority, histogram FROM ({_class_parts(lhs, rhs, 'r')})"
        for lhs, rhs in rules
    )
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}) {each}"


def records(relation: str, rules: list[Candidate], rid: tuple[str, ...], name: str = "majority") -> str:
    each = " UNION ALL ".join(
        f"SELECT '{','.join(lhs)}->{rhs}' AS rule, concat_ws('|', {', '.join(f'CAST(r.{c} AS VARCHAR)' for c in rid)}) AS rid, CAST(r.{rhs} AS VARCHAR) AS value, CAST(m.majority AS VARCHAR) AS {name} "
        f"FROM r JOIN ({_class_parts(lhs, rhs, 'r')}) m ON {' AND '.join(f'r.{c} IS NOT DISTINCT FROM m.{c}' for c in lhs)} WHERE r.{rhs} IS DISTINCT FROM m.majority"
        for lhs, rhs in rules
    )
    return f"WITH r AS MATERIALIZED ({RELATIONS[relation]}) {each}"
