"""The relations that rules are sought in: a DataFrame, its attributes, and the columns that identify a record."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Relation:
    name: str
    df: DataFrame
    columns: tuple[str, ...]
    rid: tuple[str, ...]

    def validate(self) -> Relation:
        """Raises unless all attributes and record ids are columns, each once."""
        missing = [c for c in (*self.columns, *self.rid) if c not in self.df.columns]
        if missing or len(set(self.columns)) != len(self.columns):
            raise ValueError(f"{self.name}: missing or repeated columns {missing or self.columns}")
        return self

    def projected(self) -> DataFrame:
        """Attributes only, so that the scan reads nothing else."""
        return self.df.select(*self.columns)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows up to which a side of a join is broadcast, by their real count.
MOST_BROADCAST = 200_000


def bounded(df: DataFrame, n: int) -> DataFrame:
    return F.broadcast(df) if n <= MOST_BROADCAST else df


def content_rid(df: DataFrame, columns: list[str]) -> DataFrame:
    """Adds `_rid` from a record's contents: a hash and the occurrence among equal records, stable under any partitioning."""
    h = F.xxhash64(*columns)
    same = Window.partitionBy("_h", *columns).orderBy(F.lit(1))
    return df.withColumn("_h", h).withColumn("_occ", F.row_number().over(same)).withColumn("_rid", F.concat_ws("-", F.col("_h").cast("string"), F.col("_occ").cast("string"))).drop("_h", "_occ")


def _geo(spark, d, on):
    """nation and region: 25 and 5 rows by definition, so they are broadcast."""
    n, r = table(spark, d, "nation"), table(spark, d, "region")
    small = n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select("n_nationkey", "n_name", "n_regionkey", "r_name")
    return F.broadcast(small), on


def customer_geo(spark, d):
    c = table(spark, d, "customer")
    small, _ = _geo(spark, d, None)
    df = c.join(small, c["c_nationkey"] == small["n_nationkey"])
    cols = ("c_custkey", "c_mktsegment", "c_nationkey", "n_name", "n_regionkey", "r_name")
    return Relation("R1", df.select(*cols), cols, ("c_custkey",))


def supply_line(spark, d, with_rid: bool = False):
    line, s, p = table(spark, d, "lineitem"), table(spark, d, "supplier"), table(spark, d, "part")
    small, _ = _geo(spark, d, None)
    supplied = bounded(s.join(small, s["s_nationkey"] == small["n_nationkey"]).select("s_suppkey", "s_name", "s_nationkey", "n_name", "r_name"), s.count())
    line = line.select("l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus")
    # what is broadcast is joined last, so that records are shuffled by parts while they are narrow
    df = line.join(p, line["l_partkey"] == p["p_partkey"]).join(supplied, line["l_suppkey"] == supplied["s_suppkey"])
    cols = ("l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "s_name", "s_nationkey", "n_name", "r_name", "p_name", "p_brand", "p_type")
    df = df.select(*cols)
    return Relation("R2", content_rid(df, list(cols)) if with_rid else df, cols, ("_rid",) if with_rid else ())


def order_cust(spark, d):
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    small, _ = _geo(spark, d, None)
    df = o.join(c.join(small, c["c_nationkey"] == small["n_nationkey"]), o["o_custkey"] == c["c_custkey"])
    part = lambda f, n: f("o_orderdate").cast("bigint").alias(n)
    cols = ("o_custkey", "o_orderstatus", "o_orderpriority", "order_year", "order_quarter", "order_month", "c_name", "c_mktsegment", "c_nationkey", "n_name", "r_name")
    df = df.select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", part(F.year, "order_year"), part(F.quarter, "order_quarter"), part(F.month, "order_month"), "c_name", "c_mktsegment", "c_nationkey", "n_name", "r_name")
    return Relation("R3", df, cols, ("o_orderkey",))


def part_catalog(spark, d):
    cols = ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
    return Relation("R4", table(spark, d, "part").select(*cols), cols, ("p_partkey",))


def event_log(spark, d):
    e = table(spark, d, "events")
    df = e.select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_date("ts").alias("event_date"), F.hour("ts").alias("event_hour"), F.dayofweek("ts").alias("event_dow"))
    return Relation("R5", df, ("user_id", "event_type", "k", "event_date", "event_hour", "event_dow"), ("event_id",))


def doc_meta(spark, d):
    docs, labels = table(spark, d, "documents"), table(spark, d, "labels")
    df = docs.select("doc_id", F.md5("text").alias("text_fp"), "lang", "source", "n_chars").join(labels, "doc_id", "left")
    cols = ("text_fp", "lang", "source", "n_chars", "quality", "toxic")
    return Relation("R6", df.select("doc_id", *cols), cols, ("doc_id",))


def page_meta(spark, d):
    p = table(spark, d, "pages")
    host = F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)
    df = p.select(
        "page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), host.alias("host"), F.regexp_extract("url", "[.]([a-z]+)/", 1).alias("tld"),
        F.regexp_extract("url", "://[^/]+/([a-z]+)/", 1).alias("path_lang"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("html_lang"), F.length("html").cast("bigint").alias("html_len"),
    )
    return Relation("R7", df, ("scheme", "host", "tld", "path_lang", "html_lang", "html_len"), ("page_id",))


def chat_turns(spark, d):
    df = table(spark, d, "conversations").select("conv_id", "turn", "role", (F.col("turn") % 2).alias("parity"), F.length("text").cast("bigint").alias("text_len"))
    return Relation("R8", df, ("conv_id", "turn", "role", "parity", "text_len"), ("conv_id", "turn"))


def vec_label(spark, d):
    """Arrays are compared by two independent 64-bit hashes, which are small to shuffle."""
    e = table(spark, d, "embeddings")
    return Relation("R9a", e.select("vec_id", F.concat_ws("-", F.xxhash64("embedding"), F.hash("embedding")).alias("embedding"), "label"), ("embedding", "label"), ("vec_id",))


def bench_items(spark, d):
    b = table(spark, d, "benchmark")
    return Relation("R9b", b.select("item_id", F.length("text").cast("bigint").alias("text_len"), F.split_part("text", F.lit(" "), F.lit(1)).alias("first_token")), ("item_id", "text_len", "first_token"), ("item_id",))


def line_raw(spark, d):
    cols = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus")
    return Relation("R9c", table(spark, d, "lineitem").select(*cols), cols, ())


def wide_customer(spark, d):
    c = table(spark, d, "customer")
    small, _ = _geo(spark, d, None)
    cols = ("c_custkey", "c_mktsegment", "c_nationkey", "n_name", "n_regionkey", "r_name", "c_name", "c_acctbal", "acctbal_dec")
    df = c.join(small, c["c_nationkey"] == small["n_nationkey"]).withColumn("acctbal_dec", F.col("c_acctbal").cast("decimal(12,2)"))
    return Relation("R9d", df.select(*cols), cols, ("c_custkey",))


LOADERS = {
    "R1": customer_geo, "R2": supply_line, "R3": order_cust, "R4": part_catalog, "R5": event_log, "R6": doc_meta, "R7": page_meta, "R8": chat_turns,
    "R9a": vec_label, "R9b": bench_items, "R9c": line_raw, "R9d": wide_customer,
}


def load(spark: SparkSession, sf_dir: str, rid: str) -> Relation:
    return LOADERS[rid](spark, sf_dir).validate()
