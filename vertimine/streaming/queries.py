"""Streaming queries: the events replayed as a stream, compared with SQL over the table."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from vertimine.operators.frequent import mine_frequent
from vertimine.plans.oracles import family_sql
from vertimine.plans.lineage import shared_folder
from vertimine.streaming import baskets as S


def _folder(spark) -> str:
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def _stored(spark, sf_dir, **window):
    at = _folder(spark)
    S.store_baskets(S.stream_baskets(_closing(spark, sf_dir), **window), f"{at}/table", f"{at}/state")
    return f"{at}/table"


def _closing(spark, sf_dir):
    """The events and one more long after them, of no user, whose watermark closes every window."""
    path = f"{sf_dir}/events.parquet"
    events = spark.read.parquet(path)
    last = events.agg(F.max("ts").alias("ts")).select(*[(F.col("ts") + F.expr("INTERVAL 30 DAYS")).cast(f.dataType).alias(f.name) if f.name == "ts" else F.lit(None).cast(f.dataType).alias(f.name) for f in events.schema])
    at = f"{_folder(spark)}/last"
    last.coalesce(1).write.parquet(at)
    end = spark.readStream.schema(events.schema).parquet(at).withColumn("ts", F.col("ts").cast("timestamp"))
    return S.read_events(spark, path).unionByName(end)


def stream_mine(spark, sf_dir: str):
    """Frequent event types of user-days, mined from the windows that the stream has closed: all of them."""
    return S.mine_stored(spark, _stored(spark, sf_dir), "0.05", mine_frequent)


def stream_sessions(spark, sf_dir: str):
    """Event types by the number of sessions that hold them."""
    return spark.read.parquet(_stored(spark, sf_dir, gap="6 hours")).groupBy("item").agg(F.count("*").alias("support"))


def batch_item_counts(spark, sf_dir: str):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.stream_item_counts(S.stream_baskets(events))


def batch_sliding_counts(spark, sf_dir: str):
    """Event types of two-day windows that slide by a day, in user baskets."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.stream_item_counts(S.stream_baskets(events, "2 days", "1 day"))


def stream_running_sets(spark, sf_dir: str):
    """Each user's events and event types so far after the whole replay, from custom state."""
    at = _folder(spark)
    stream = S.running_sets(S.read_events(spark, f"{sf_dir}/events.parquet")).writeStream.outputMode("update").option("checkpointLocation", f"{at}/state")
    stream.foreachBatch(lambda batch, k: batch.write.mode("overwrite").parquet(f"{at}/table/batch={k}")).trigger(availableNow=True).start().awaitTermination()
    updates = spark.read.parquet(f"{at}/table")
    return updates.groupBy("user_id").agg(F.max_by(F.struct("n_events", "items"), "n_events").alias("r")).select("user_id", "r.n_events", "r.items")


def batch_pair_counts(spark, sf_dir: str):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.pair_counts(S.stream_baskets(events))


DAYS = "SELECT DISTINCT user_id, CAST(ts AS DATE) AS day, event_type AS item FROM events"


def queries() -> dict:
    return {"stream_mine_W10": stream_mine, "stream_sessions": stream_sessions, "window_item_counts": batch_item_counts, "sliding_item_counts": batch_sliding_counts, "stream_running_sets": stream_running_sets, "window_pair_counts": batch_pair_counts}


def oracle_sql() -> dict[str, str]:
    marked = "SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts > lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)"
    return {
        "stream_mine_W10": family_sql("W10", "0.05", levels=5),
        "stream_sessions": f"SELECT event_type AS item, count(*) AS support FROM (SELECT DISTINCT user_id, session, event_type FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM ({marked}) m) q) z GROUP BY event_type",
        "window_item_counts": f"SELECT item, count(*) AS support FROM ({DAYS}) q GROUP BY item",
        "sliding_item_counts": f"SELECT item, count(*) AS support FROM (SELECT DISTINCT user_id, day - o AS start, item FROM ({DAYS}) q, (VALUES (0), (1)) z(o)) w GROUP BY item",
        "stream_running_sets": "SELECT user_id, count(*) AS n_events, string_agg(DISTINCT event_type, '|' ORDER BY event_type) AS items FROM events GROUP BY user_id",
        "window_pair_counts": f"SELECT x.item AS a, y.item AS b, count(*) AS support FROM ({DAYS}) x JOIN ({DAYS}) y ON x.user_id = y.user_id AND x.day = y.day AND x.item < y.item GROUP BY 1, 2",
    }
