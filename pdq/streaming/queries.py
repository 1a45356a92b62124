"""Streams over the event log, run to the end of what there is (availableNow) and read back from the shared folder.

Windows emit contingency counts; scores are formed from merged counts in batch, since counts add up over batches and windows.
"""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracles
from ..packaging import ship
from ..sources.relations import table
from ..sources.storage import scratch

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def op(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[f"stream_{name}"] = f
        if sql is not None:
            ORACLES[f"stream_{name}"] = sql
        return f

    return keep


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log as a stream of files."""
    found = dict(table(spark, sf_dir, "events").dtypes)
    schema = ", ".join(f"{n} {found[n]}" for n in found)
    stream = spark.readStream.schema(schema).parquet(f"{sf_dir}/events*.parquet")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def split(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The event log in order of time as several files, one a micro-batch."""
    path = scratch(spark)
    table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")).repartitionByRange(files, "ts").sortWithinPartitions("ts").write.parquet(path)
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def finished(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream to its end; `complete` keeps the last batch's whole result, `append` and `update` all batches' rows."""
    spark, out = stream.sparkSession, scratch(stream.sparkSession)

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{'all' if mode == 'complete' else f'batch={i}'}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", scratch(spark)).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/*")


@op("tumbling", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS c FROM events GROUP BY 1, 2")
def tumbling(s, d):
    counts = events(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("c"))
    return finished(counts.select(F.col("w.start").alias("start"), "event_type", "c"), "complete")


@op("sliding", "SELECT CAST(date_trunc('day', ts) - to_days(back) AS TIMESTAMP) AS start, event_type, count(*) AS c FROM events, (SELECT unnest([0, 1]) AS back) GROUP BY 1, 2")
def sliding(s, d):
    counts = events(s, d).groupBy(F.window("ts", "2 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("c"))
    return finished(counts.select(F.col("w.start").alias("start"), "event_type", "c"), "complete")


@op("session", "SELECT user_id, min(ts) AS start, count(*) AS c FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g")
def session(s, d):
    counts = events(s, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("c"))
    return finished(counts.select("user_id", F.col("w.start").alias("start"), "c"), "complete")


#: Records of the first of the quarters whose id ends in 3 come with the last.
LATE_SQL = """
WITH b AS (SELECT min(epoch_us(ts)) AS lo, max(epoch_us(ts)) AS hi, max(ts) AS last FROM events),
q AS (SELECT event_id, ts, event_type, last, (4 * (epoch_us(ts) - lo)) // (hi - lo + 1) AS quarter FROM events, b)
SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS c FROM q
WHERE NOT (quarter = 0 AND event_id % 10 = 3) AND date_trunc('day', ts) + INTERVAL 1 DAY <= last - INTERVAL 1 HOUR GROUP BY 1, 2
"""


@op("watermark_late", LATE_SQL)
def late(s, d):
    """Counts by day in append mode: windows that the watermark has closed, without the records that came after that. The log comes in four quarters of its span, a tenth of
    the first with the last; each quarter is written and run through the stream, from its checkpoint, before the next is there, so which records are late doesn't depend on files or tasks."""
    log = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    lo, hi = log.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    path, out, state = scratch(s), scratch(s), scratch(s)
    if lo is None:
        return log.select(F.col("ts").alias("start"), "event_type", F.lit(0).cast("bigint").alias("c")).filter(F.lit(False))
    quarter = F.floor((F.unix_micros("ts") - lo) * 4 / (hi - lo + 1))
    comes = F.when((quarter == 0) & (F.col("event_id") % 10 == 3), 3).otherwise(quarter)
    for k in range(4):
        log.filter(comes == k).write.mode("append").parquet(path)
        stream = s.readStream.schema(log.schema).parquet(path)
        counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("c"))
        closed = counts.select(F.col("w.start").alias("start"), "event_type", "c")
        closed.writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return s.read.schema(closed.schema).parquet(out)


@op("dedup", "SELECT event_id, event_type FROM events")
def dedup(s, d):
    twice = events(s, d).withColumn("copy", F.explode(F.when(F.col("event_id") % 10 == 7, F.array(F.lit(1), F.lit(2))).otherwise(F.array(F.lit(1)))))
    return finished(twice.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "append")


@op("static_join", "SELECT c_mktsegment, event_type, count(*) AS c FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2")
def static_join(s, d):
    c = table(s, d, "customer").select("c_custkey", "c_mktsegment")
    joined = events(s, d).join(c, F.col("user_id") == F.col("c_custkey"))
    return finished(joined.groupBy("c_mktsegment", "event_type").agg(F.count("*").alias("c")), "complete")


@op("stream_join", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_join(s, d):
    """Clicks followed by a purchase of the same user within an hour."""
    a = events(s, d).filter("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("t0")).withWatermark("t0", "1 hour")
    b = events(s, d).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    return finished(a.join(b, F.expr("u = user_id AND t1 > t0 AND t1 <= t0 + INTERVAL 1 HOUR")).select("click", "purchase"), "append")


@op("state_counts", "SELECT user_id, event_type, count(*) AS c FROM events GROUP BY 1, 2")
def state_counts(s, d):
    """Contingency counts kept over micro-batches: each batch's counts are merged into the last version of the table, so a record is counted once however often the score is asked for."""
    from ..counts import merge

    out, state = scratch(s), {"version": -1}

    def add(batch: DataFrame, i: int) -> None:
        new = batch.groupBy("user_id", "event_type").agg(F.count("*").alias("c"))
        if i:  # versions are named by batch, so a batch that runs again writes the same
            new = merge(s.read.parquet(f"{out}/v{i - 1}"), new)
        new.write.mode("overwrite").parquet(f"{out}/v{i}")
        state["version"] = i

    split(s, d).writeStream.option("checkpointLocation", scratch(s)).trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return s.read.parquet(f"{out}/v{state['version']}")


@op("state_score", f"WITH r AS (SELECT * FROM events), f AS ({oracles.measured([(('user_id',), 'event_type')])}) SELECT {oracles.SHOWN} FROM f")
def state_score(s, d):
    """The rule user_id -> event_type measured on the counts that the stream has kept: classes, degree and weight follow from them without a look at a record."""
    from .. import counts, rules

    kept = state_counts(s, d)
    whole = counts.classes(kept, ["user_id"])
    square = F.sum(F.col("c").cast("double") * F.col("c"))
    own = kept.groupBy("event_type").agg(F.sum("c").alias("c")).agg(F.sum("c").alias("n"), F.lit(1).cast("bigint").alias("k"), (F.sum("c") - F.max("c")).alias("v"), (F.sum("c") - square / F.sum("c")).alias("impurity"))
    every = [(("user_id",), "event_type"), ((), "event_type")]
    measured = rules.from_counts(counts.summary(whole).select(F.lit(0).alias("id"), "*").unionByName(own.select(F.lit(1).alias("id"), "*")), every, 1)
    six = [(F.round(c, 6) + 0.0).alias(c) for c in ("rho", "pdep", "exp_pdep", "gpdep", "omega")]
    return measured.select(F.array_join("lhs", ",").alias("lhs"), "rhs", "lhs_size", "n", "k", "v", *six, "holds")


@op("stateful")
def stateful(s, d):
    """Per user: counts of each event type in arbitrary state, the majority and the violators so far; the stream also tells at which record the class became impure, in order of arrival."""
    ship(s)

    def update(key, batches, state):
        counts, n = (json.loads(state.get[0]), state.get[1]) if state.exists else ({}, 0)
        impure = state.get[2] if state.exists else -1
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for kind in rows["event_type"]:
            counts[kind] = counts.get(kind, 0) + 1
            n += 1
            if impure < 0 and len(counts) > 1:
                impure = n
        state.update((json.dumps(counts), n, impure))
        top = min(counts, key=lambda k: (-counts[k], k))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "majority": [top], "v": [n - counts[top]], "impure_at": [impure]})

    out = split(s, d).groupBy("user_id").applyInPandasWithState(update, "user_id bigint, n bigint, majority string, v bigint, impure_at bigint", "counts string, n bigint, impure bigint", "update", "NoTimeout")
    every = finished(out, "update")
    return every.groupBy("user_id").agg(F.max_by(F.struct("n", "majority", "v", "impure_at"), "n").alias("x")).select("user_id", "x.n", "x.majority", "x.v")


ORACLES["stream_stateful"] = "SELECT user_id, CAST(sum(c) AS BIGINT) AS n, first(event_type ORDER BY c DESC, event_type) AS majority, CAST(sum(c) - max(c) AS BIGINT) AS v FROM (SELECT user_id, event_type, count(*) AS c FROM events GROUP BY 1, 2) GROUP BY user_id"
