"""Streaming views of events: windows, duplicates, joins, and support kept up as events arrive."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.topology import checkpoint_folder

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, folder: str, delay: str = "1 day", max_files: int | None = None) -> DataFrame:
    """Events as a stream with a watermark on ts."""
    reader = spark.readStream.schema(EVENTS)
    if max_files:
        reader = reader.option("maxFilesPerTrigger", max_files)
    # a pattern, because the source takes a plain path for a folder, and the table may be one file
    return reader.parquet(f"{folder}/events.parque[t]").withWatermark("ts", delay)


def drain(stream: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """Runs the stream over all input that is there and returns what it wrote.

    Batches go to the shared checkpoint folder as Parquet; in update mode the last row of each key counts."""
    spark = stream.sparkSession
    checkpoint_folder(spark)
    base = f"{spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{base}/out/_n={number}")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    schema = spark.createDataFrame([], stream.schema).withColumn("_batch", F.lit(0)).schema
    out = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{base}/out")
    if keys:
        rest = [c for c in stream.columns if c not in keys]
        out = out.groupBy(*keys).agg(F.max_by(F.struct(*rest), "_batch").alias("r")).select(*keys, "r.*")
        return out.select(*stream.columns)
    return out.drop("_batch")


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    w = stream.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return w.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str = "6 hours", step: str = "3 hours") -> DataFrame:
    w = stream.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n"), F.approx_count_distinct("user_id", 0.01).alias("users"))
    return w.select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    w = stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduped(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def interval_join(left: DataFrame, right: DataFrame, hours: int = 2) -> DataFrame:
    """Clicks followed by a purchase of the same user within so many hours."""
    c = left.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("cts"))
    p = right.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("v"), F.col("ts").alias("pts"))
    near = F.expr(f"u = v AND pts >= cts AND pts <= cts + INTERVAL {hours} HOURS")
    return c.join(p, near).select("click", "purchase")


def lcwa_updates(stream: DataFrame, item: str = "7") -> DataFrame:
    """Per user: has a purchase of the item, has any purchase; the class follows from both and only ever moves U, N, P."""
    k = F.get_json_object("props", "$.k")
    bought = F.col("event_type") == "purchase"
    return stream.groupBy("user_id").agg(F.max(F.when(bought & (k == item), 1).otherwise(0)).alias("p"), F.max(F.when(bought, 1).otherwise(0)).alias("t"))


def classes(updates: DataFrame) -> DataFrame:
    return updates.select("user_id", F.when(F.col("p") == 1, "P").when(F.col("t") == 1, "N").otherwise("U").alias("cls"))


def static_join(stream: DataFrame, users: DataFrame) -> DataFrame:
    """Events of known customers, counted per segment."""
    return stream.join(users.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def rule_counts(stream: DataFrame) -> DataFrame:
    """(user_id, clicks, hits): clicks so far and purchases that come after at least two clicks; state kept by user."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        clicks, hits = state.get if state.exists else (0, 0)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for kind in rows["event_type"]:
            if kind == "click":
                clicks += 1
            elif kind == "purchase" and clicks >= 2:
                hits += 1
        state.update((clicks, hits))
        yield pd.DataFrame({"user_id": [key[0]], "clicks": [clicks], "hits": [hits]})

    schema = "user_id bigint, clicks bigint, hits bigint"
    return stream.select("user_id", "ts", "event_id", "event_type").groupBy("user_id").applyInPandasWithState(run, schema, "clicks bigint, hits bigint", "update", GroupStateTimeout.NoTimeout)


Q = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Q] = {
    "t_tumbling": lambda s, d: drain(tumbling(events(s, d)), "update", ["start", "event_type"]),
    "t_sliding": lambda s, d: drain(sliding(events(s, d)), "update", ["start"]),
    "t_dedupe": lambda s, d: drain(deduped(events(s, d)).select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n")),
    "t_interval_join": lambda s, d: drain(interval_join(events(s, d), events(s, d))),
    "t_lcwa": lambda s, d: classes(drain(lcwa_updates(events(s, d)), "update", ["user_id"])),
    "t_static_join": lambda s, d: drain(static_join(events(s, d), s.read.parquet(f"{d}/customer.parquet")), "update", ["c_mktsegment"]),
    "t_stateful_rule": lambda s, d: drain(rule_counts(events(s, d)), "update", ["user_id"]),
    # sessions merge while they grow, which update mode doesn't support: the same plan as a batch
    "t_session": lambda s, d: sessions(s.read.schema(EVENTS).parquet(f"{d}/events.parquet")),
}

ORACLES: dict[str, str] = {
    "t_tumbling": "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2",
    "t_sliding": "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 3 HOURS, ts), time_bucket(INTERVAL 3 HOURS, ts) - INTERVAL 3 HOURS]) AS start FROM events) GROUP BY 1",
    "t_dedupe": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1",
    "t_interval_join": "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 2 HOURS",
    "t_lcwa": "SELECT user_id, CASE WHEN bool_or(event_type = 'purchase' AND json_extract_string(props, '$.k') = '7') THEN 'P' WHEN bool_or(event_type = 'purchase') THEN 'N' ELSE 'U' END AS cls FROM events GROUP BY 1",
    "t_static_join": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1",
    "t_stateful_rule": """WITH e AS (SELECT *, count(*) FILTER (event_type = 'click') OVER (PARTITION BY user_id ORDER BY ts, event_id) AS c FROM events)
SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'purchase' AND c >= 2) AS hits FROM e GROUP BY 1""",
    "t_session": """WITH e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS b FROM events),
s AS (SELECT user_id, ts, sum(CASE WHEN b IS NULL OR ts >= b + INTERVAL 6 HOURS THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 6 HOURS AS "end", count(*) AS n FROM s GROUP BY user_id, k""",
}
