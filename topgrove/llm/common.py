"""Plumbing shared by the corpus operators: tables, shared intermediate results, word memo."""

from __future__ import annotations

import gc
import tempfile
import threading
import time
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.textkit import Words


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame) -> DataFrame:
    """doc_id and text alone, whatever other columns `docs` has."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def fold_of(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's decimal text, modulo `folds`; a null id is in fold 0."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds, F.lit(0))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only for a local master whose session names none."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        had = spark.sparkContext._jsc.sc().getCheckpointDir()
        if had.isEmpty():
            if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
                raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="topgrove-"))
            had = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = had.get()
    return base.rstrip("/")


_SCRATCH = threading.local()


@contextmanager
def scratch(spark: SparkSession) -> Iterator[list[DataFrame]]:
    """Deletes the tables settled inside it, but for those put into the list that it gives."""
    outer, kept = getattr(_SCRATCH, "tables", None), []
    _SCRATCH.tables = []
    try:
        yield kept
    finally:
        mine, _SCRATCH.tables = _SCRATCH.tables, outer
        paths = {df.settled_at for df in kept}
        for df in mine:
            if df.settled_at not in paths:
                discard(df)
        release(spark)


def settle(df: DataFrame) -> DataFrame:
    """Write `df` to the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/settled-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.settled_at = path
    if getattr(_SCRATCH, "tables", None) is not None:
        _SCRATCH.tables.append(out)
    return out


def discard(df: DataFrame) -> None:
    """Delete a settled table that nothing reads any more."""
    jvm = df.sparkSession.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(df.settled_at)
    path.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def only(rows: DataFrame, ids: DataFrame, key: str = "doc_id", most: int = 1_000_000, how: str = "left_semi") -> DataFrame:
    """The rows whose key is among `ids` (`how` "left_anti": is not; "inner": with the other columns of `ids`).

    Up to `most` ids are broadcast, so the texts need not move; more are joined by shuffle.
    """
    few = ids.limit(most + 1).count() <= most
    return rows.join(F.broadcast(ids) if few else ids.hint("merge"), key, how)


def shares(rows: DataFrame, *key: str, most: int = 1_000_000) -> Iterator[DataFrame]:
    """The rows, by a hash of their key, in shares of `most` at most (or about: hashes do not deal evenly)."""
    n = rows.count()
    k = 1 if n <= most else -(-5 * n // (4 * most))
    for i in range(k):
        yield rows if k == 1 else rows.where(F.pmod(F.xxhash64(*key), F.lit(k)) == i)


#: Input bytes that one task of a packed shuffle answers for.
BUCKET_BYTES = 4 << 20


def buckets_for(df: DataFrame) -> int:
    """Tasks of a packed shuffle: the session's number, more if Spark's size of the input asks for more."""
    least = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return least if size > 1 << 60 else max(least, min(100_000, -(-size // BUCKET_BYTES)))  # a size that Spark doesn't know is huge


@contextmanager
def small_batches(spark: SparkSession, rows: int = 400) -> Iterator[None]:
    """Fewer rows an Arrow batch while a result with wide rows (pairs of whole sets) is written."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner delete shuffle files of finished phases now rather than at the next driver collection.

    The bridge to the JVM tells it up to a second later which plans Python has let go; collecting before that frees none of them.
    """
    gc.collect()
    time.sleep(1.5)
    spark.sparkContext._jvm.System.gc()


class WordMemo:
    """word bytes -> value by `fill(list of words)`, remembered for at most 2 * `limit` distinct words per worker.

    Two generations: when the young one is full it becomes the old one, and
    words still in use move back, so frequent words are never computed anew.
    """

    def __init__(self, fill: Callable[[list[bytes]], list], limit: int = 120_000):
        self.fill, self.limit, self.young, self.old = fill, limit, {}, {}

    def of(self, words: Words) -> tuple[list, np.ndarray]:
        """Values of the distinct words of a chunk, and for each word the index of its value."""
        distinct, first, where = np.unique(words.hashes, return_index=True, return_inverse=True)
        keys = distinct.tolist()
        if len(self.young) > self.limit:
            self.young, self.old = {}, self.young
        young, old = self.young, self.old
        new = []
        for i, k in enumerate(keys):
            if k not in young:
                if k in old:
                    young[k] = old[k]
                else:
                    new.append(i)
        if new:
            values = self.fill([words.word_bytes(j) for j in first[new].tolist()])
            young.update(zip((keys[i] for i in new), values, strict=True))
        return [young[k] for k in keys], where
