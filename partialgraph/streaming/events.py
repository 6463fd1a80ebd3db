"""Structured Streaming over the event table: windows, deduplication, joins, state, graph deltas.

Every function drains the files that are there (available-now) and leaves Parquet in the shared
folder, which the returned frame reads.  State is bounded: windows, sessions, duplicates and both
sides of a stream join go once the watermark has passed them, per-user state after a day without
events.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.frames import scratch
from ..plans.partitions import Cut, tag

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream; event time becomes a timestamp, which watermarks need."""
    raw = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """What the stream has put out: all rows, the last complete result, or the last update of each key."""
    spark = stream.sparkSession
    out, state = scratch(spark, "stream-out"), scratch(spark, "stream-state")
    if mode == "append":
        run = stream.writeStream.format("parquet").option("path", out).outputMode("append")
    else:
        run = stream.writeStream.outputMode(mode).foreachBatch(lambda df, epoch: df.write.mode("overwrite").parquet(f"{out}/epoch={epoch}"))
    run.option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(out)
    if mode == "complete":
        rows = rows.where(F.col("epoch") == rows.agg(F.max("epoch")).first()[0])
    if mode == "update":
        last = rows.groupBy(keys).agg(F.max("epoch").alias("epoch"))
        rows = rows.join(last, [*keys, "epoch"], "left_semi")
    return rows.select(stream.columns)


def tumbling(spark, sf_dir):
    hours = feed(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drain(hours.select(F.col("window.start").alias("start"), "event_type", "n"), "complete")


def sliding(spark, sf_dir):
    hours = feed(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "error").alias("errors"))
    return drain(hours.select(F.col("window.start").alias("start"), "n", "errors"), "complete")


def session(spark, sf_dir):
    users = feed(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return drain(users.select("user_id", F.col("session_window.start").alias("start"), "n"), "complete")


def dedupe(spark, sf_dir):
    """The first event of each user and type within a watermark longer than the feed; older keys are forgotten."""
    once = feed(spark, sf_dir).withWatermark("ts", "400 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return drain(once.select("user_id", "event_type"))


def stream_join(spark, sf_dir):
    """Each user's purchases after a click, within two hours: two streams, both with a watermark."""
    clicks = feed(spark, sf_dir).where("event_type = 'click'").withWatermark("ts", "1 hour").select(F.col("user_id").alias("clicker"), F.col("event_id").alias("click"), F.col("ts").alias("clicked"))
    buys = feed(spark, sf_dir).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("bought"))
    near = (F.col("user_id") == F.col("clicker")) & (F.col("bought") > F.col("clicked")) & (F.col("bought") <= F.col("clicked") + F.expr("interval 2 hours"))
    return drain(clicks.join(buys, near).select("user_id", "click", "purchase"))


def static_join(spark, sf_dir):
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(feed(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


def stateful(spark, sf_dir):
    """Events and distinct types of each user, kept in operator state across batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        n, kinds = state.get if state.exists else (0, "")
        seen, latest = set(filter(None, kinds.split(","))), 0
        for frame in frames:
            n += len(frame)
            latest = max(latest, int(frame.ts.max().timestamp() * 1000))
            seen |= set(frame.event_type)
        state.update((n, ",".join(sorted(seen))))
        state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + 24 * 3600 * 1000)
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "kinds": [len(seen)]})

    users = feed(spark, sf_dir).withWatermark("ts", "1 hour").select("user_id", "event_type", "ts").groupBy("user_id")
    return drain(users.applyInPandasWithState(step, "user_id long, n long, kinds long", "n long, kinds string", "update", GroupStateTimeout.EventTimeTimeout), "update", ["user_id"])


def ag_delta(spark, sf_dir, n: int = 1000, parts: int = 10, per_partition: int = 5):
    """Abstract edges of user -> type edges, kept up by merging counts and extremes of each batch."""
    cut = Cut.even(n, parts, per_partition)
    kind = F.array_position(F.array(*map(F.lit, ("click", "error", "purchase", "signup", "view"))), F.col("event_type"))
    edges = feed(spark, sf_dir).select((F.col("user_id") + 1).alias("src"), F.greatest(kind, F.lit(1)).cast("long").alias("dst"), F.floor("value").alias("w"))
    tagged = tag(edges, cut)
    merged = tagged.groupBy("src_av", "dst_av", "src_part", "dst_part").agg(F.count("*").alias("n_edges"), F.min("w").alias("w_min"), F.max("w").alias("w_max"))
    return drain(merged, "complete")


_STAMP = "make_timestamp(epoch_us(ts) // 3600000000 * 3600000000)"
_AV = Cut.even(1000, 10, 5)
ORACLES = {
    "op_stream_tumbling": f"SELECT {_STAMP} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "op_stream_sliding": f"SELECT start, count(*) AS n, count(*) FILTER (event_type = 'error') AS errors FROM (SELECT {_STAMP} - to_hours(h) AS start, event_type FROM events, (SELECT unnest([0, 1]) AS h)) GROUP BY 1",
    "op_stream_session": """SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""",
    "op_stream_dedupe": "SELECT DISTINCT user_id, event_type FROM events",
    "op_stream_stream_join": "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON b.user_id = a.user_id AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click'",
    "op_stream_static_join": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1",
    "op_stream_stateful": "SELECT user_id, count(*) AS n, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1",
    "op_stream_ag_delta": f"""SELECT {_AV.alpha_sql('src')} AS src_av, {_AV.alpha_sql('dst')} AS dst_av, {_AV.part_sql('src')} AS src_part, {_AV.part_sql('dst')} AS dst_part, count(*) AS n_edges, min(w) AS w_min, max(w) AS w_max
FROM (SELECT user_id + 1 AS src, greatest(coalesce(list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type), 0), 1)::BIGINT AS dst, floor(value)::BIGINT AS w FROM events) GROUP BY ALL""",
}
QUERIES = {f"op_stream_{f.__name__}": f for f in (tumbling, sliding, session, dedupe, stream_join, static_join, stateful, ag_delta)}
