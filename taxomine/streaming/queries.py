"""Baskets and supports from an event stream.

The events table is read as a file stream; every query drains it into Parquet sinks with checkpoints in the
shared folder, so a run that is stopped goes on where it was. Windows are written once, when the watermark has passed
them, and their state is freed then; an empty event far ahead, as a source sends at its end, closes the last of them. Supports of
g-items add up over time; maximal sets do not, so they are mined again from the counts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxomine.oracle import ROWS, mining_sql
from taxomine.session import scratch_path
from taxomine.sources.tables import table

#: Time of the event that ends a stream.
END = "2200-01-01 00:00:00"


def _ending(spark: SparkSession, sf: str) -> DataFrame:
    """One event without content at END."""
    events = table(spark, sf, "events")
    return spark.range(1).select(*[(F.lit(END) if f.name == "ts" else F.lit(None)).cast(f.dataType).alias(f.name) for f in events.schema])


def _stream(spark: SparkSession, schema, path: str, **options) -> DataFrame:
    return spark.readStream.schema(schema).options(pathGlobFilter="*.parquet", **options).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def event_stream(spark: SparkSession, sf: str, ends: bool = True) -> DataFrame:
    """The events file as a stream of rows, with ``ends`` also the event that closes it."""
    schema = table(spark, sf, "events").schema
    rows = _stream(spark, schema, f"{sf}/events.parquet*")
    if not ends:
        return rows
    _ending(spark, sf).write.parquet(path := scratch_path(spark, "stream-end"))
    return rows.unionByName(_stream(spark, schema, path))


def drained(stream: DataFrame, name: str) -> DataFrame:
    """Run the stream over all that is there and return what it wrote."""
    spark = stream.sparkSession
    out, mark = scratch_path(spark, name), scratch_path(spark, f"{name}-mark")
    writer = stream.writeStream.option("checkpointLocation", mark).trigger(availableNow=True)
    writer.format("parquet").outputMode("append").option("path", out).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def _counted(stream: DataFrame, *keys) -> DataFrame:
    return stream.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))


def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    """Events by type and day."""
    s = _counted(event_stream(spark, sf).withWatermark("ts", "1 day"), F.window("ts", "1 day"), "event_type")
    return drained(s, "tumbling").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf: str) -> DataFrame:
    """Events by type in two days, every day."""
    s = _counted(event_stream(spark, sf).withWatermark("ts", "1 day"), F.window("ts", "2 days", "1 day"), "event_type")
    return drained(s, "sliding").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def session(spark: SparkSession, sf: str) -> DataFrame:
    """Baskets of a user's events with gaps under six hours: number of baskets and of their items."""
    s = event_stream(spark, sf).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.size(F.collect_set("event_type")).alias("items"))
    return drained(s, "session").groupBy("user_id").agg(F.count(F.lit(1)).alias("baskets"), F.sum("n").alias("events"), F.sum("items").alias("items"))


def support(spark: SparkSession, sf: str) -> DataFrame:
    """Support of every g-item over baskets of a user's day: baskets of a day are counted when it is over, and days add up."""
    bucket = F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")
    items = F.array(F.concat(F.lit("event:"), "event_type"), F.concat(F.lit("bucket:"), bucket, F.lit("@"), "event_type"))
    rows = event_stream(spark, sf).withWatermark("ts", "1 day").select("ts", "user_id", F.explode(items).alias("item")).where("item is not null")
    days = rows.groupBy(F.window("ts", "1 day"), "item").agg(F.size(F.collect_set("user_id")).cast("long").alias("baskets"))
    return drained(days, "support").groupBy("item").agg(F.sum("baskets").alias("support_count"))


def dedupe(spark: SparkSession, sf: str) -> DataFrame:
    """One row of each event id, though the stream is sent twice."""
    e, again = (event_stream(spark, sf, ends=False).select("event_id", "ts", "event_type") for _ in range(2))
    rows = drained(e.unionByName(again).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]), "dedupe")
    return rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def late(spark: SparkSession, sf: str) -> DataFrame:
    """Events by day where every tenth event comes last: it counts only in days that the watermark has not closed.

    A batch drops what is late by the watermark of the batch before the last, so another tenth comes in between and counts whole.
    """
    events, folder, tenth = table(spark, sf, "events"), scratch_path(spark, "late-events"), F.col("event_id") % 10
    for part in (events.where(~tenth.isin(3, 4)), events.where(tenth == 4), events.where(tenth == 3), _ending(spark, sf)):
        part.coalesce(1).write.mode("append").parquet(folder)  # a file a batch, in order of writing
    s = _stream(spark, events.schema, folder, maxFilesPerTrigger="1").withWatermark("ts", "1 hour")
    return drained(_counted(s, F.window("ts", "1 day")), "late").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def user_items(spark: SparkSession, sf: str) -> DataFrame:
    """What each user has done so far, held in state of our own: number of events and of different types."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, types = (state.get[0], set(state.get[1])) if state.exists else (0, set())
        for rows in batches:
            n, types = n + len(rows), types | set(rows["event_type"].dropna())
        state.update((n, sorted(types)))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "types": [len(types)]})

    s = event_stream(spark, sf, ends=False).select("user_id", "event_type").groupBy("user_id")
    s = s.applyInPandasWithState(step, "user_id bigint, n bigint, types bigint", "n bigint, types array<string>", "update", "NoTimeout")
    out, mark = scratch_path(spark, "users"), scratch_path(spark, "users-mark")
    s.writeStream.option("checkpointLocation", mark).trigger(availableNow=True).outputMode("update").foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{out}/batch={i}")).start().awaitTermination()
    return spark.read.parquet(out).groupBy("user_id").agg(F.max("n").alias("n"), F.max("types").alias("types"))  # both only grow


def remine(spark: SparkSession, sf: str) -> DataFrame:
    """Maximal sets mined again from all baskets that a stream has brought, at its last batch."""
    from taxomine.operators.partition_miner import mine_maximal
    from taxomine.workloads import Workload

    out, mark = scratch_path(spark, "remine"), scratch_path(spark, "remine-mark")
    store = scratch_path(spark, "remine-baskets")

    def each(df: DataFrame, batch: int) -> None:
        s = df.sparkSession
        bucket = F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")
        rows = df.select(F.concat_ws("/", F.col("user_id").cast("string"), F.to_date("ts").cast("string")).alias("tid"), F.concat(F.lit("event:"), "event_type").alias("l1"), F.concat(F.lit("bucket:"), bucket, F.lit("@"), "event_type").alias("l2"))
        rows.write.mode("overwrite").parquet(f"{store}/batch={batch}")
        b = Workload(s.read.parquet(store).select("tid", "l1", "l2"), ["l1", "l2"]).baskets()
        mine_maximal(b, "0.05").to_df(s).write.mode("overwrite").parquet(out)

    event_stream(spark, sf, ends=False).writeStream.option("checkpointLocation", mark).trigger(availableNow=True).foreachBatch(each).start().awaitTermination()
    return spark.read.parquet(out)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "stream_tumbling": tumbling, "stream_sliding": sliding, "stream_session": session, "stream_support": support,
    "stream_dedupe": dedupe, "stream_late": late, "stream_user_items": user_items, "stream_remine": remine,
}
SQL = {
    "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT strftime(d, '%Y-%m-%d') AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS d FROM events) GROUP BY 1, 2",
    "stream_session": "WITH e AS (SELECT user_id, event_type, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM e), b AS (SELECT user_id, sid, count(*) AS n, count(DISTINCT event_type) AS items FROM s GROUP BY 1, 2) SELECT user_id, CAST(count(*) AS BIGINT) AS baskets, CAST(sum(n) AS BIGINT) AS events, CAST(sum(items) AS BIGINT) AS items FROM b GROUP BY user_id",
    "stream_support": f"SELECT item, CAST(count(DISTINCT tid) AS BIGINT) AS support_count FROM (SELECT tid, unnest([l1, l2]) AS item FROM ({ROWS['events_userday']})) WHERE item IS NOT NULL GROUP BY item",
    "stream_late": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(count(*) AS BIGINT) AS n FROM events WHERE event_id % 10 <> 3 OR date_trunc('day', ts) + INTERVAL 1 DAY > (SELECT max(ts) - INTERVAL 1 HOUR FROM events WHERE event_id % 10 NOT IN (3, 4)) GROUP BY 1",
    "stream_user_items": "SELECT CAST(user_id AS BIGINT) AS user_id, CAST(count(*) AS BIGINT) AS n, CAST(count(DISTINCT event_type) AS BIGINT) AS types FROM events GROUP BY 1",
    "stream_dedupe": "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1",
    "stream_remine": mining_sql("events_userday", "0.05"),
}
