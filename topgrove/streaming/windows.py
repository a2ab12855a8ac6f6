"""Baskets from an event stream: every closed window is a new semantic partition.

Windows close by watermark; each is mined on its own, its local result is appended to a table, and supports over all closed
windows are resolved on demand like those of any other parts.  Events later than the watermark are dropped by Spark.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.model import scoped, settle
from topgrove.operators.distributed import effective_thresholds, guard, local_topn, miss_bound, resolve
from topgrove.operators.mining import encode, encode_patterns
from topgrove.operators.ranking import topn_with_ties


def windowed_rows(events: DataFrame, ts: str, tid: str, item: str, length: str, late: str, slide: str | None = None) -> DataFrame:
    """Distinct (part_id, tid, item) of tumbling or sliding windows, emitted as windows close."""
    frame = F.window(ts, length, slide) if slide else F.window(ts, length)
    rows = events.withWatermark(ts, late).groupBy(frame.alias("w"), F.col(tid).cast("long").alias("tid")).agg(F.collect_set(F.col(item).cast("string")).alias("items"))
    return rows.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("part_id"), "tid", F.explode("items").alias("item"))


def session_baskets(events: DataFrame, ts: str, user: str, item: str, gap: str, late: str) -> DataFrame:
    """part_id (day of the session's start), tid (user), items: one basket a session."""
    rows = events.withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("w"), F.col(user).cast("long").alias("user")).agg(F.array_sort(F.collect_set(F.col(item).cast("string"))).alias("items"))
    return rows.select(F.date_format("w.start", "yyyy-MM-dd").alias("part_id"), F.xxhash64("w", "user").alias("tid"), "items")


class WindowedMiner:
    """Appends closed windows to `path`/rows and their local top n to `path`/local; a batch that is run again replaces itself."""

    def __init__(self, spark: SparkSession, path: str, n: int, min_len: int = 2, floor: int = 1):
        self.spark, self.path, self.n, self.min_len, self.floor = spark, path, n, min_len, floor

    def take(self, batch: DataFrame, batch_id: int) -> None:
        batch.distinct().write.mode("overwrite").parquet(f"{self.path}/rows/batch={batch_id}")
        rows = self.spark.read.schema(batch.schema).parquet(f"{self.path}/rows/batch={batch_id}")
        if not rows.isEmpty():
            local_topn(rows, self.n, self.min_len, self.floor).write.mode("overwrite").parquet(f"{self.path}/local/batch={batch_id}")

    def start(self, rows: DataFrame, checkpoint: str, **trigger: object):
        writer = rows.writeStream.outputMode("append").foreachBatch(self.take).option("checkpointLocation", checkpoint)
        return writer.trigger(**(trigger or {"availableNow": True})).start()

    def rows(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/rows").drop("batch").distinct()

    def result(self) -> DataFrame:
        """Guarded top n over all closed windows."""
        return _closed_windows(self.rows(), self.spark.read.parquet(f"{self.path}/local").drop("batch"), self.n, self.min_len, self.floor)


@scoped
def _closed_windows(tx: DataFrame, local: DataFrame, n: int, min_len: int, floor: int) -> DataFrame:
    coded = encode(tx)
    known = encode_patterns(local, coded).select("part_id", "ids", F.size("ids").cast("int").alias("pattern_len"), "support")
    known = settle(known)
    bound = miss_bound(effective_thresholds(coded, known, n, min_len, floor, 0))
    return guard(coded, topn_with_ties(settle(resolve(coded, known)), n, min_len), bound)
