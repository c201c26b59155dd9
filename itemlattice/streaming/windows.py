"""Supports and closed itemsets over event streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.operators.miner import mine_closed
from itemlattice.plans.context import Context
from itemlattice.plans.storage import new_path


def read_events(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    """A stream of the Parquet files that ``path``, a folder or a pattern, names."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(path)


def _marked(events: DataFrame, delay: str | None) -> DataFrame:
    """With a watermark, which needs a time with a zone: times without one are taken in the session's."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay) if delay else events


def window_supports(events: DataFrame, width: str = "1 day", slide: str | None = None, delay: str | None = None) -> DataFrame:
    """(start, event_type, n, users): events and distinct users of each item and window, for batch and stream alike.

    On a stream give the watermark ``delay``; rows later than it are left out, and the users are estimated.
    """
    rows = _marked(events, delay)
    users = F.approx_count_distinct("user_id") if events.isStreaming else F.count_distinct("user_id")
    return rows.groupBy(F.window("ts", width, slide or width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), users.alias("users")).select(F.col("w.start").alias("start"), "event_type", "n", "users")


def session_baskets(events: DataFrame, gap: str = "30 minutes", delay: str | None = None) -> DataFrame:
    """(user_id, start, items): the event types of each user's session."""
    rows = _marked(events, delay)
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items")).select("user_id", F.col("w.start").alias("start"), "items")


def user_baskets(events: DataFrame, width: str = "1 day", delay: str | None = None) -> DataFrame:
    """(start, user_id, items): the event types of each user and window."""
    rows = _marked(events, delay)
    return rows.groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items")).select(F.col("w.start").alias("start"), "user_id", "items")


def distinct_events(events: DataFrame, delay: str) -> DataFrame:
    """The stream without repeated event_ids, remembered for the watermark's delay."""
    return _marked(events, delay).dropDuplicatesWithinWatermark(["event_id"])


def collect_stream(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now and returns all it has put out (in complete mode, the last state), written to the shared folder batch by batch."""
    spark, out, last = stream.sparkSession, new_path(stream.sparkSession, "stream-out"), []

    def put(batch: DataFrame, number: int) -> None:
        # a batch that is run again after a failure replaces itself
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        last[:] = [number]

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", new_path(spark, "stream-state")).foreachBatch(put).trigger(availableNow=True).start()
    query.awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{out}/batch={last[0] if mode == 'complete' else '*'}").select(stream.columns)


def _exists(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def closed_per_window(baskets: DataFrame, minsup: float) -> DataFrame:
    """(start, itemset, size, support): frequent closed itemsets of the finished windows of a stream or table of baskets."""
    spark = baskets.sparkSession
    if not baskets.isStreaming:
        return mine_windows(baskets, minsup)
    out = new_path(spark, "stream-closed")

    def put(batch: DataFrame, number: int) -> None:
        mine_windows(batch, minsup).write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = baskets.writeStream.outputMode("append").option("checkpointLocation", new_path(spark, "stream-state")).foreachBatch(put).trigger(availableNow=True).start()
    query.awaitTermination()
    schema = "start timestamp, itemset string, size long, support long"
    return spark.read.schema(schema).parquet(f"{out}/batch=*").select("start", "itemset", "size", "support") if _exists(spark, out) else spark.createDataFrame([], schema)


def mine_windows(baskets: DataFrame, minsup: float) -> DataFrame:
    """Each window mined by itself.  The windows of a batch are few: they're listed on the driver."""
    spark = baskets.sparkSession
    kept = new_path(spark, f"baskets-{uuid.uuid4().hex[:8]}")
    baskets.select(F.col("start").cast("timestamp").alias("start"), F.col("user_id").cast("long").alias("oid"), "items").write.parquet(kept)
    rows = spark.read.parquet(kept)
    out = spark.createDataFrame([], "start timestamp, itemset string, size long, support long")
    for (start,) in rows.select("start").distinct().orderBy("start").collect():
        own = rows.filter(F.col("start") == F.lit(start))
        mined = mine_closed(Context(own.select("oid", F.explode("items").alias("item")), "window"), minsup)
        out = out.unionByName(mined.itemsets().select(F.lit(start).cast("timestamp").alias("start"), "itemset", "size", "support"))
    return out


def running_baskets(events: DataFrame, idle: str = "30 minutes") -> DataFrame:
    """(user_id, items, events): each user's basket when the user has been idle, kept as custom state in Python."""
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    from itemlattice.functions.shipping import ship

    ship(events.sparkSession)
    amount, unit = idle.split()
    millis = int(amount) * {"minutes": 60_000, "hours": 3_600_000, "seconds": 1000}[unit]

    class Basket(StatefulProcessor):
        def init(self, handle) -> None:
            self.handle = handle
            self.state = handle.getValueState("basket", "items string, n long, last long")

        def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
            items, n, last = ("", 0, 0) if not self.state.exists() else self.state.get()
            have = {x for x in items.split(",") if x}
            new = pd.concat(list(rows)).sort_values("ts")
            for ts, kind in zip(new["ts"], new["event_type"], strict=True):
                now = int(ts.timestamp() * 1000)
                if n and now > last + millis:  # idle in between, though the timer hasn't been due
                    yield pd.DataFrame({"user_id": [key[0]], "items": [",".join(sorted(have))], "events": [n]})
                    have, n = set(), 0
                have |= {kind} if isinstance(kind, str) else set()
                n, last = n + 1, max(last, now)
            self.state.update((",".join(sorted(have)), n, last))
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            self.handle.registerTimer(last + millis)

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):  # noqa: N802, N803
            items, n, _ = self.state.get()
            self.state.clear()
            yield pd.DataFrame({"user_id": [key[0]], "items": [items], "events": [n]})

        def close(self) -> None:
            pass

    return events.groupBy("user_id").transformWithStateInPandas(Basket(), "user_id long, items string, events long", "append", "EventTime")
