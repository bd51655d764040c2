"""Baskets from event streams: windows, late data, duplicates, and mining of closed windows."""

from __future__ import annotations

import threading

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener


class LateRows(StreamingQueryListener):
    """Counts what the queries of a session drop behind their watermarks, over all batches (a query itself only keeps its latest progress)."""

    def __init__(self):
        self.late: dict[str, int] = {}
        self._ended = threading.Condition()
        self._over: set[str] = set()

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        run = str(event.progress.runId)
        self.late[run] = self.late.get(run, 0) + sum(op.numRowsDroppedByWatermark for op in event.progress.stateOperators)

    def onQueryTerminated(self, event) -> None:
        with self._ended:
            self._over.add(str(event.runId))
            self._ended.notify_all()

    def of(self, query, wait: float = 60) -> int:
        """Rows that an ended query dropped; waits for its last events."""
        run = str(query.runId)
        with self._ended:
            if not self._ended.wait_for(lambda: run in self._over, wait):
                raise TimeoutError("the query's last progress was not reported")
        return self.late.get(run, 0)


def read_events(spark, path: str, files_per_batch: int = 1000) -> DataFrame:
    """A file stream of event Parquet files; ts as a timestamp in the session's zone."""
    schema = spark.read.parquet(path).schema
    folder, name = path.rsplit("/", 1)
    return spark.readStream.schema(schema).option("pathGlobFilter", name).option("maxFilesPerTrigger", files_per_batch).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def stream_baskets(events: DataFrame, window: str = "1 day", slide: str | None = None, gap: str | None = None, lateness: str = "2 hours") -> DataFrame:
    """(user_id, start, items) of tumbling, sliding or (with gap) session windows; later events are dropped and duplicates removed under the watermark."""
    kept = events.withWatermark("ts", lateness)
    kept = kept.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else kept.dropDuplicates(["event_id"])
    span = F.session_window("ts", gap) if gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    return kept.groupBy("user_id", span.alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items")).select("user_id", F.col("w.start").alias("start"), "items")


def stream_item_counts(baskets: DataFrame) -> DataFrame:
    return baskets.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("support"))


def pair_counts(baskets: DataFrame) -> DataFrame:
    pairs = F.explode(F.flatten(F.transform("items", lambda x, k: F.transform(F.slice("items", k + 2, F.size("items")), lambda y: F.struct(x.alias("a"), y.alias("b"))))))
    return baskets.select(pairs.alias("p")).groupBy("p.a", "p.b").agg(F.count("*").alias("support"))


def store_baskets(baskets: DataFrame, table: str, checkpoint: str) -> int:
    """Appends closed windows as new blocks of (tid, item); a batch that is run again replaces its own block. Returns the number of late rows."""

    def write(batch: DataFrame, batch_id: int) -> None:
        rows = batch.select(F.xxhash64("user_id", "start").alias("tid"), F.explode("items").alias("item"))
        rows.write.mode("overwrite").parquet(f"{table}/batch={batch_id}")

    listener = LateRows()
    baskets.sparkSession.streams.addListener(listener)
    try:
        query = baskets.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
        return listener.of(query)
    finally:
        baskets.sparkSession.streams.removeListener(listener)


def mine_stored(spark, table: str, minsup, mine) -> DataFrame:
    """Mines all closed windows so far: supports add up over blocks, so stored blocks are read as one table."""
    return mine(spark.read.parquet(table).select("tid", "item"), minsup)


def running_sets(events: DataFrame) -> DataFrame:
    """(user_id, n_events, items) so far for each user, by a custom state: the items a user has had."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key, pdfs, state: GroupState):
        n, items = state.get if state.exists else (0, "")
        held = set(filter(None, items.split("|")))
        for pdf in pdfs:
            n += len(pdf)
            held |= set(pdf.event_type)
        state.update((n, "|".join(sorted(held))))
        yield pd.DataFrame({"user_id": [key[0]], "n_events": [n], "items": ["|".join(sorted(held))]})

    return events.select("user_id", "event_type").groupBy("user_id").applyInPandasWithState(update, "user_id long, n_events long, items string", "n long, items string", "update", GroupStateTimeout.NoTimeout)
