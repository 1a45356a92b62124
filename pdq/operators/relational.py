"""Operators that a user needs around the assessment, each a query with its SQL: scans, projections, joins, aggregates, windows, sets, functions and subqueries."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.relations import LOADERS, load, table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Sides of a join are broadcast only up to so many rows, by their real count.
MOST_BROADCAST = 1_000_000


def op(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"op_{name}"] = f
        if sql is not None:
            ORACLES[f"op_{name}"] = sql
        return f

    return keep


def bounded(df: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """Broadcast if small, else left to a shuffle."""
    return F.broadcast(df) if df.count() <= most else df


def t(name):
    return lambda s, d: table(s, d, name)


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


@op("scan_parquet", " UNION ALL ".join(f"SELECT '{x}' AS table_name, (SELECT count(*) FROM {x}) AS n_rows, (SELECT count(*) FROM (DESCRIBE {x})) AS n_columns" for x in TABLES))
def scan(s, d):
    return union([table(s, d, x).agg(F.count("*").alias("n_rows")).select(F.lit(x).alias("table_name"), "n_rows", F.lit(len(table(s, d, x).columns)).cast("bigint").alias("n_columns")) for x in TABLES])


@op("sql_view", "SELECT o_orderstatus, count(*) AS n, round(avg(o_totalprice), 4) AS mean_price FROM orders GROUP BY o_orderstatus")
def sql_view(s, d):
    return s.sql("SELECT o_orderstatus, count(*) AS n, round(avg(o_totalprice), 4) AS mean_price FROM {o} GROUP BY o_orderstatus", o=table(s, d, "orders"))


@op("project_derive", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, '[.]([a-z]+)/', 1) AS tld, regexp_extract(url, '://[^/]+/([a-z]+)/', 1) AS path_lang FROM pages")
def project(s, d):
    return load(s, d, "R7").df.select("page_id", "host", "tld", "path_lang")


@op("filter_predicates", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 50000 AND o_orderstatus IN ('O', 'F') AND o_orderpriority LIKE '%U%' AND regexp_matches(o_orderpriority, '^[0-9]') AND o_custkey IS NOT DISTINCT FROM o_custkey")
def filters(s, d):
    c = F.col
    return table(s, d, "orders").filter(c("o_totalprice").between(1000, 50000) & c("o_orderstatus").isin("O", "F") & c("o_orderpriority").like("%U%") & c("o_orderpriority").rlike("^[0-9]") & c("o_custkey").eqNullSafe(c("o_custkey"))).select("o_orderkey")


@op("join_broadcast", "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def join_broadcast(s, d):
    return load(s, d, "R1").df.groupBy("r_name", "n_name").agg(F.count("*").alias("customers"))


@op("join_sortmerge", "SELECT o_orderstatus, count(*) AS line_items FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus")
def join_sortmerge(s, d):
    o = table(s, d, "orders").select("o_orderkey", "o_orderstatus")
    return table(s, d, "lineitem").select("l_orderkey").join(o.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("line_items"))


@op("join_shuffle_hash", "SELECT p_type, count(*) AS line_items FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type")
def join_shuffle_hash(s, d):
    p = table(s, d, "part").select("p_partkey", "p_type").hint("shuffle_hash")
    return table(s, d, "lineitem").select("l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("line_items"))


@op("join_left", "SELECT lang, count(*) AS docs, count(quality) AS labelled FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY lang")
def join_left(s, d):
    return table(s, d, "documents").select("doc_id", "lang").join(table(s, d, "labels"), "doc_id", "left").groupBy("lang").agg(F.count("*").alias("docs"), F.count("quality").alias("labelled"))


@op("join_semi", "SELECT conv_id, turn FROM conversations WHERE turn IN (SELECT turn FROM conversations GROUP BY turn HAVING count(DISTINCT role) > 1)")
def join_semi(s, d):
    from ..discovery import residual

    return residual(load(s, d, "R8").df, ["turn"], "role").select("conv_id", "turn")


@op("join_anti", "SELECT DISTINCT l_orderkey FROM lineitem WHERE l_orderkey NOT IN (SELECT o_orderkey FROM orders)")
def join_anti(s, d):
    return table(s, d, "lineitem").select("l_orderkey").distinct().join(table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_anti")


@op("join_theta_pairs", "SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON md5(a.text) = md5(b.text) AND a.source <> b.source AND a.doc_id < b.doc_id")
def theta(s, d):
    """Violating pairs of text -> source, with an equality key, so no nested loop."""
    r = load(s, d, "R6").df
    a, b = (r.select(F.col("text_fp"), F.col("doc_id").alias(x), F.col("source").alias(f"s{x}")) for x in ("a", "b"))
    return a.join(b, "text_fp").filter("sa <> sb and a < b").select("a", "b")


@op("join_range", "SELECT band, count(*) AS parts FROM part JOIN (SELECT i AS band, 900 + i * 50 AS lo, 950 + i * 50 AS hi FROM (SELECT unnest(range(0, 25)) AS i)) ON p_retailprice >= lo AND p_retailprice < hi GROUP BY band")
def range_join(s, d):
    """Bands of equal width are met by a bucket number, so the range join is an equality join with a check."""
    bands = s.range(0, 25).select(F.col("id").alias("band"), (F.col("id") * 50 + 900).alias("lo"), (F.col("id") * 50 + 950).alias("hi"))
    p = table(s, d, "part").select("p_retailprice", F.floor((F.col("p_retailprice") - 900) / 50).alias("band"))
    return p.join(F.broadcast(bands), "band").filter((F.col("p_retailprice") >= F.col("lo")) & (F.col("p_retailprice") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("parts"))


@op("join_asof", "SELECT e.event_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts) IS NOT NULL AS bought_before FROM events e WHERE e.event_type = 'error'")
def asof(s, d):
    """The latest earlier purchase of the same user, by one window instead of an inequality join."""
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    e = table(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("ts"))
    last = e.withColumn("last", F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(w))
    return last.filter("event_type = 'error'").select("event_id", F.col("last").isNotNull().alias("bought_before"))


@op("join_interval", "SELECT a.event_type AS first_type, b.event_type AS next_type, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE GROUP BY a.event_type, b.event_type")
def interval(s, d):
    """Buckets of ten minutes make the bounded inequality an equality on (user, bucket) with two buckets a row."""
    e = table(s, d, "events").select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("ts"))
    bucket = F.floor(F.col("ts") / 600_000_000)
    a = e.select("user_id", F.col("event_type").alias("first_type"), F.col("ts").alias("t0"), F.explode(F.array(bucket, bucket + 1)).alias("b"))
    b = e.select("user_id", F.col("event_type").alias("next_type"), F.col("ts").alias("t1"), bucket.alias("b"))
    near = a.join(b, ["user_id", "b"]).filter("t1 > t0 and t1 <= t0 + 600000000")
    return near.groupBy("first_type", "next_type").agg(F.count("*").alias("pairs"))


@op("join_lateral", "SELECT r_name, n_name, customers FROM (SELECT r_name, n_name, count(*) AS customers, row_number() OVER (PARTITION BY r_name ORDER BY count(*) DESC, n_name) AS i FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name) WHERE i <= 3")
def lateral(s, d):
    return s.sql("SELECT r.r_name, x.n_name, x.customers FROM (SELECT DISTINCT r_name FROM {g}) r, LATERAL (SELECT n_name, count(*) AS customers FROM {g} g WHERE g.r_name = r.r_name GROUP BY n_name ORDER BY customers DESC, n_name LIMIT 3) x", g=load(s, d, "R1").df)


@op("cross_grid", "SELECT v AS value, e AS error, CAST(r AS DOUBLE) AS rate FROM (SELECT DISTINCT o_orderpriority AS v FROM orders), (SELECT unnest(['typo', 'missing']) AS e), (SELECT unnest([0.0, 0.01, 0.05]) AS r)")
def cross_grid(s, d):
    """The only cross join: of the few values of a column with literal dimensions."""
    dims = [s.createDataFrame([(v,) for v in vs], f"{n} {k}") for n, k, vs in (("error", "string", ["typo", "missing"]), ("rate", "double", [0.0, 0.01, 0.05]))]
    return table(s, d, "orders").select(F.col("o_orderpriority").alias("value")).distinct().crossJoin(dims[0]).crossJoin(dims[1])


@op("agg_hash", "SELECT lang, source, count(*) AS c FROM documents GROUP BY lang, source")
def agg_hash(s, d):
    return table(s, d, "documents").groupBy("lang", "source").agg(F.count("*").alias("c"))


@op("agg_sort", "SELECT p_brand, min(p_name) AS first_name, max(p_name) AS last_name FROM part GROUP BY p_brand")
def agg_sort(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(F.min("p_name").alias("first_name"), F.max("p_name").alias("last_name"))


@op("agg_distinct", "SELECT count(DISTINCT c_nationkey) AS k_x, count(DISTINCT c_nationkey || '|' || n_name) AS k_xa, CAST(count(DISTINCT c_nationkey) = count(DISTINCT c_nationkey || '|' || n_name) AS INTEGER) AS holds FROM customer JOIN nation ON c_nationkey = n_nationkey")
def agg_distinct(s, d):
    x, xa = F.count_distinct("c_nationkey"), F.count_distinct("c_nationkey", "n_name")
    return load(s, d, "R1").df.agg(x.alias("k_x"), xa.alias("k_xa"), (x == xa).cast("int").alias("holds"))


@op("agg_mode", "SELECT turn, first(role ORDER BY c DESC, role) AS majority FROM (SELECT turn, role, count(*) AS c FROM conversations GROUP BY turn, role) GROUP BY turn")
def agg_mode(s, d):
    c = table(s, d, "conversations").groupBy("turn", "role").agg(F.count("*").alias("c"))
    return c.groupBy("turn").agg(F.min_by("role", F.struct(-F.col("c"), F.col("role"))).alias("majority"))


@op("agg_grouping_sets", "SELECT event_type, hour(ts) AS event_hour, count(*) AS c, CAST(grouping(event_type, hour(ts)) AS BIGINT) AS gid FROM events GROUP BY GROUPING SETS ((event_type), (hour(ts)), (event_type, hour(ts)))")
def agg_grouping_sets(s, d):
    e = load(s, d, "R5").df
    return e.groupingSets([[F.col("event_type")], [F.col("event_hour")], [F.col("event_type"), F.col("event_hour")]], "event_type", "event_hour").agg(F.count("*").alias("c"), F.grouping_id().alias("gid"))


@op("agg_rollup", "SELECT r_name, n_name, count(*) AS c FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(s, d):
    return load(s, d, "R1").df.rollup("r_name", "n_name").agg(F.count("*").alias("c"))


@op("agg_cube", "SELECT lang, source, count(*) AS c FROM documents GROUP BY CUBE (lang, source)")
def agg_cube(s, d):
    return table(s, d, "documents").cube("lang", "source").agg(F.count("*").alias("c"))


@op("agg_pivot", "SELECT c_mktsegment, " + ", ".join(f"count(*) FILTER (c_nationkey % 3 = {i}) AS n{i}" for i in range(3)) + " FROM customer GROUP BY c_mktsegment")
def agg_pivot(s, d):
    c = table(s, d, "customer").withColumn("part", F.concat(F.lit("n"), (F.col("c_nationkey") % 3).cast("string")))
    return c.groupBy("c_mktsegment").pivot("part", ["n0", "n1", "n2"]).agg(F.count(F.lit(1))).na.fill(0)


@op("unpivot", "SELECT o_orderkey, 'price' AS measure, o_totalprice AS value FROM orders WHERE o_orderkey < 100 UNION ALL SELECT o_orderkey, 'cust', CAST(o_custkey AS DOUBLE) FROM orders WHERE o_orderkey < 100")
def unpivot(s, d):
    o = table(s, d, "orders").filter("o_orderkey < 100").select("o_orderkey", F.col("o_totalprice").alias("price"), F.col("o_custkey").cast("double").alias("cust"))
    return o.unpivot("o_orderkey", ["price", "cust"], "measure", "value")


@op("agg_conditional", "SELECT l_returnflag, CAST(sum(CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END) AS BIGINT) AS discounted, count(*) FILTER (l_tax = 0) AS untaxed FROM lineitem GROUP BY l_returnflag")
def agg_conditional(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.when(F.col("l_discount") > 0.05, 1).otherwise(0)).alias("discounted"), F.count_if(F.col("l_tax") == 0).alias("untaxed"))


@op("agg_statistics", "SELECT round(corr(l_quantity, l_extendedprice), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd, round(quantile_cont(l_quantity, 0.5), 6) AS median FROM lineitem")
def agg_statistics(s, d):
    return table(s, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.percentile("l_quantity", F.lit(0.5)), 6).alias("median"))


@op("agg_approx")
def agg_approx(s, d):
    return table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_extendedprice", 0.5, 10000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders"), F.count_distinct("l_partkey").alias("parts_exact"))


@op("agg_collect", "SELECT text_fp, string_agg(source || ':' || c, ',' ORDER BY c DESC, source) AS histogram FROM (SELECT md5(text) AS text_fp, source, count(*) AS c FROM documents GROUP BY 1, 2) GROUP BY text_fp HAVING count(*) > 1")
def agg_collect(s, d):
    from ..explain import classes

    return classes(load(s, d, "R6").df, [(("text_fp",), "source")]).select(F.col("class").alias("text_fp"), "histogram")


@op("win_rank", "SELECT c_custkey, row_number() OVER w AS i, rank() OVER v AS r, dense_rank() OVER v AS dr FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_nationkey, c_custkey), v AS (PARTITION BY c_mktsegment ORDER BY c_nationkey)")
def win_rank(s, d):
    w = Window.partitionBy("c_mktsegment")
    v = w.orderBy("c_nationkey")
    return table(s, d, "customer").select("c_custkey", F.row_number().over(w.orderBy("c_nationkey", "c_custkey")).alias("i"), F.rank().over(v).alias("r"), F.dense_rank().over(v).alias("dr"))


@op("win_ntile", "SELECT o_custkey, c, ntile(4) OVER (PARTITION BY c % 7 ORDER BY c, o_custkey) AS quartile FROM (SELECT o_custkey, count(*) AS c FROM orders GROUP BY o_custkey)")
def win_ntile(s, d):
    c = table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("c"))
    return c.withColumn("quartile", F.ntile(4).over(Window.partitionBy(F.col("c") % 7).orderBy("c", "o_custkey")))


@op("win_percent", "SELECT s_suppkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
def win_percent(s, d):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    return table(s, d, "supplier").select("s_suppkey", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@op("win_lag_lead", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@op("win_running", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS nth, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS top3 FROM orders")
def win_running(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(s, d, "orders").select("o_orderkey", F.count("*").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("nth"), F.max("o_totalprice").over(w.rowsBetween(-2, 0)).alias("top3"))


@op("win_range", "SELECT event_type, day, c, CAST(sum(c) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT event_type, day(ts) AS day, count(*) AS c FROM events GROUP BY 1, 2)")
def win_range(s, d):
    e = table(s, d, "events").groupBy("event_type", F.dayofmonth("ts").cast("bigint").alias("day")).agg(F.count("*").alias("c"))
    return e.withColumn("week", F.sum("c").over(Window.partitionBy("event_type").orderBy("day").rangeBetween(-6, 0)))


@op("win_first_last", "SELECT DISTINCT conv_id, first_value(role) OVER w AS first_role, last_value(role) OVER w AS last_role, nth_value(role, 2) OVER w AS second_role FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "conversations").select("conv_id", F.first_value("role").over(w).alias("first_role"), F.last_value("role").over(w).alias("last_role"), F.nth_value("role", 2).over(w).alias("second_role")).distinct()


@op("sort", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id")
def sort(s, d):
    return table(s, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id")


@op("topk", "SELECT host, count(*) AS pages FROM (SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages) GROUP BY host ORDER BY pages DESC, host LIMIT 10")
def topk(s, d):
    return load(s, d, "R7").df.groupBy("host").agg(F.count("*").alias("pages")).orderBy(F.desc("pages"), "host").limit(10)


@op("distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
def distinct(s, d):
    return table(s, d, "lineitem").select("l_returnflag", "l_linestatus").distinct()


@op("dedup", "SELECT md5(text) AS fp, min(doc_id) AS doc_id FROM documents GROUP BY 1")
def dedup(s, d):
    return load(s, d, "R6").df.groupBy(F.col("text_fp").alias("fp")).agg(F.min("doc_id").alias("doc_id"))


def _sets(name: str, spark_op, sql_op: str):
    a, b = "SELECT c_nationkey AS k FROM customer WHERE c_custkey % 3 = 0", "SELECT s_nationkey AS k FROM supplier WHERE s_suppkey % 4 = 0"

    @op(name, f"({a}) {sql_op} ({b})")
    def run(s, d):
        x, y = table(s, d, "customer").filter("c_custkey % 3 = 0").select(F.col("c_nationkey").alias("k")), table(s, d, "supplier").filter("s_suppkey % 4 = 0").select(F.col("s_nationkey").alias("k"))
        return spark_op(x, y)


_sets("set_union", lambda x, y: x.union(y).distinct(), "UNION")
_sets("set_union_all", lambda x, y: x.unionAll(y), "UNION ALL")
_sets("set_intersect", lambda x, y: x.intersect(y), "INTERSECT")
_sets("set_intersect_all", lambda x, y: x.intersectAll(y), "INTERSECT ALL")
_sets("set_except", lambda x, y: x.subtract(y), "EXCEPT")
_sets("set_except_all", lambda x, y: x.exceptAll(y), "EXCEPT ALL")


@op("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer WHERE c_nationkey < 15 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier WHERE s_nationkey > 8 GROUP BY 1) b ON a.k = b.k")
def join_full(s, d):
    a = table(s, d, "customer").filter("c_nationkey < 15").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = table(s, d, "supplier").filter("s_nationkey > 8").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").select("k", "customers", "suppliers")


@op("fn_string", "SELECT n_nationkey, lower(trim(n_name)) AS a, replace(n_name, 'A', '') AS b, split_part(n_name, '_', 2) AS c, levenshtein(n_name, 'NATION_1') AS lev, translate(n_name, 'AEIO', '1234') AS tr, substr(n_name, 2, 3) AS sub, n_name || '-' || CAST(n_regionkey AS VARCHAR) AS cat FROM nation")
def fn_string(s, d):
    n = F.col("n_name")
    return table(s, d, "nation").select("n_nationkey", F.lower(F.trim(n)).alias("a"), F.replace(n, F.lit("A"), F.lit("")).alias("b"), F.split_part(n, F.lit("_"), F.lit(2)).alias("c"), F.levenshtein(n, F.lit("NATION_1")).cast("bigint").alias("lev"), F.translate(n, "AEIO", "1234").alias("tr"), F.substring(n, 2, 3).alias("sub"), F.concat_ws("-", n, F.col("n_regionkey").cast("string")).alias("cat"))


@op("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, dayofweek(o_orderdate) + 1 AS dow, CAST(date_trunc('month', o_orderdate) AS DATE) AS mon, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + 30 AS DATE) AS due FROM orders")
def fn_date(s, d):
    o = F.col("o_orderdate")
    big = lambda c: c.cast("bigint")
    return table(s, d, "orders").select("o_orderkey", big(F.year(o)).alias("y"), big(F.quarter(o)).alias("q"), big(F.month(o)).alias("m"), big(F.dayofweek(o)).alias("dow"), F.date_trunc("month", o).cast("date").alias("mon"), big(F.datediff(F.to_date(o), F.lit("1992-01-01").cast("date"))).alias("days"), F.date_add(F.to_date(o), 30).alias("due"))


@op("fn_math", "SELECT l_orderkey, l_linenumber, CAST(ceil(l_extendedprice) AS BIGINT) AS up, CAST(floor(l_extendedprice) AS BIGINT) AS down, round(greatest(l_discount, l_tax), 6) AS g, round(least(l_discount, l_tax), 6) AS l, round(ln(1 + l_quantity), 6) AS lg, round(sqrt(l_quantity), 6) AS sq, CAST(l_quantity AS BIGINT) % 7 AS m FROM lineitem")
def fn_math(s, d):
    c = F.col
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.ceil("l_extendedprice").alias("up"), F.floor("l_extendedprice").alias("down"), F.round(F.greatest("l_discount", "l_tax"), 6).alias("g"), F.round(F.least("l_discount", "l_tax"), 6).alias("l"), F.round(F.log1p("l_quantity"), 6).alias("lg"), F.round(F.sqrt("l_quantity"), 6).alias("sq"), (c("l_quantity").cast("bigint") % 7).alias("m"))


@op("fn_array", "SELECT vec_id, len(embedding) AS size, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, list_contains(list_transform(embedding, lambda x: x > 0.2), true) AS any_large, round(CAST(embedding[1] AS DOUBLE), 5) AS head FROM embeddings")
def fn_array(s, d):
    e = F.col("embedding")
    return table(s, d, "embeddings").select("vec_id", F.size(e).cast("bigint").alias("size"), F.size(F.filter(e, lambda x: x > 0)).cast("bigint").alias("positive"), F.exists(e, lambda x: x > F.lit(0.2).cast("double")).alias("any_large"), F.round(F.element_at(e, 1).cast("double"), 5).alias("head"))


@op("fn_map", "SELECT event_id, 'k' AS name, CAST(json_extract(props, '$.k') AS INTEGER) AS value FROM events")
def fn_map(s, d):
    m = F.from_json("props", "map<string,int>")
    return table(s, d, "events").select("event_id", F.explode(F.map_from_entries(F.array_sort(F.map_entries(m)))).alias("name", "value"))


@op("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, '{\"k\":' || CAST(CAST(json_extract(props, '$.k') AS INTEGER) AS VARCHAR) || '}' AS again FROM events")
def fn_json(s, d):
    j = F.from_json("props", "k int")
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_json(j).alias("again"))


@op("fn_null", "SELECT d.doc_id, coalesce(quality, -1) AS q, nullif(lang, 'en') AS other_lang, quality IS NULL AS missing, (quality IS NOT DISTINCT FROM toxic) AS same FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def fn_null(s, d):
    r = load(s, d, "R6").df
    return r.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("lang", F.lit("en")).alias("other_lang"), F.col("quality").isNull().alias("missing"), F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


@op("fn_hash", "SELECT doc_id, md5(text) AS md5, sha256(text) AS sha FROM documents")
def fn_hash(s, d):
    return table(s, d, "documents").select("doc_id", F.md5("text").alias("md5"), F.sha2("text", 256).alias("sha"))


@op("fn_decimal_interval", "SELECT c_custkey, CAST(CAST(c_acctbal AS DECIMAL(12,2)) * 2 AS DOUBLE) AS twice FROM customer")
def fn_decimal(s, d):
    return table(s, d, "customer").select("c_custkey", (F.col("c_acctbal").cast("decimal(12,2)") * 2).cast("double").alias("twice"))


MAJORITY = "SELECT turn, role FROM (SELECT turn, role, row_number() OVER (PARTITION BY turn ORDER BY count(*) DESC, role) AS i FROM conversations GROUP BY turn, role) WHERE i = 1"
SUBQUERY = {
    "scalar": "SELECT conv_id, turn FROM {c} c WHERE role <> (SELECT m.role FROM ({m}) m WHERE m.turn = c.turn)",
    "exists": "SELECT conv_id, turn FROM {c} c WHERE EXISTS (SELECT 1 FROM ({m}) m WHERE m.turn = c.turn AND m.role <> c.role)",
    "in": "SELECT conv_id, turn FROM {c} c WHERE concat(turn, '|', role) NOT IN (SELECT concat(m.turn, '|', m.role) FROM ({m}) m)",
    "correlated": "SELECT conv_id, turn FROM {c} c WHERE (SELECT count(*) FROM ({m}) m WHERE m.turn = c.turn AND m.role = c.role) = 0",
}


def _subquery(kind: str, text: str):
    sql = text.replace("{m}", MAJORITY).replace("{c}", "conversations")

    @op(f"subquery_{kind}", sql)
    def run(s, d):
        table(s, d, "conversations").createOrReplaceTempView("conversations")
        if kind == "scalar":  # a scalar subquery must show that it gives one row
            return s.sql(text.replace("SELECT m.role", "SELECT max(m.role)").replace("{m}", MAJORITY).replace("{c}", "conversations"))
        return s.sql(sql)


for _kind, _text in SUBQUERY.items():
    _subquery(_kind, _text)


@op("sample_hash", "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919) % 100 < 5")
def sample_hash(s, d):
    return table(s, d, "orders").filter((F.col("o_orderkey") * 7919) % 100 < 5).select("o_orderkey")


def _round_trip(fmt: str):
    @op(f"source_{fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def run(s, d):
        """Written and read again with an explicit schema, in the session's shared folder."""
        from ..sources.storage import round_trip

        return round_trip(table(s, d, "nation"), fmt)


for _fmt in ("parquet", "xml"):
    _round_trip(_fmt)


def _round_trips(fmt: str):
    @op(f"source_{fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation UNION ALL BY NAME SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM customer")
    def run(s, d):
        """Both relations written and read again, each with its schema; a row of either, without values in the columns of the other."""
        from ..sources.storage import round_trip

        nation, customer = (round_trip(table(s, d, name), fmt) for name in ("nation", "customer"))
        return nation.unionByName(customer, allowMissingColumns=True)


for _fmt in ("csv", "json", "orc"):
    _round_trips(_fmt)


@op("sink_partitioned", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY o_orderstatus")
def sink_partitioned(s, d):
    from ..sources.storage import partitioned

    return partitioned(table(s, d, "orders").select("o_orderkey", "o_orderstatus"), ["o_orderstatus"]).filter("o_orderstatus = 'F'").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


assert LOADERS
