"""Shapes of the tables that pass between operators, settled rounds, and checks made before any job runs."""

from __future__ import annotations

import math
import tempfile
import threading
import uuid
from collections.abc import Callable
from decimal import ROUND_CEILING, Decimal
from functools import wraps
from typing import Any

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: A transaction table has one row for each item of a transaction; part_id names the semantic partition it must stay in.
#: tid may be of any type that can be grouped by.  Miners also take one row a transaction, with its distinct `items`.
TRANSACTION = "part_id string, tid long, item string"
#: Patterns: items joined by SEPARATOR in binary string order; a SEPARATOR inside an item is written %7C, a per cent sign %25.
PATTERN = "pattern string, pattern_len int, support long"
SEPARATOR = "|"
#: Tables with a counted number of rows up to this are broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 500_000


def pattern_of(names: Column) -> Column:
    """The pattern string of an array of item names."""
    written = F.transform(F.array_sort(names), lambda x: F.replace(F.replace(x, F.lit("%"), F.lit("%25")), F.lit(SEPARATOR), F.lit("%7C")))
    return F.array_join(written, SEPARATOR)


def items_of(pattern: Column | str) -> Column:
    """The item names of a pattern string."""
    return F.transform(F.split(pattern, r"\|"), lambda x: F.replace(F.replace(x, F.lit("%7C"), F.lit(SEPARATOR)), F.lit("%25"), F.lit("%")))


def check_mining(n: int | None = None, min_len: int = 1, start: int = 1, alpha: float | Decimal = 1, floor: int = 1) -> None:
    if n is not None and n < 1:
        raise ValueError("n must be 1 or more")
    if min_len < 1:
        raise ValueError("min_len must be 1 or more")
    if start < 1 or floor < 1:
        raise ValueError("support thresholds must be 1 or more")
    if Decimal(str(alpha)) < 1:
        raise ValueError("alpha must be 1 or more")


def check_transactions(tx: DataFrame) -> None:
    missing = {"part_id", "tid", "items" if "items" in tx.columns else "item"} - set(tx.columns)
    if missing:
        raise ValueError(f"a transaction table lacks {sorted(missing)}")


def ceil_share(share: Decimal | str, rows: int) -> int:
    """Smallest count that reaches a decimal share of `rows`; decimals, since binary fractions round up wrongly."""
    return int((Decimal(str(share)) * rows).to_integral_value(ROUND_CEILING))


def ceil_share_column(share: Decimal | str, rows: Column) -> Column:
    return F.ceil(F.lit(Decimal(str(share))).cast("decimal(20,10)") * rows.cast("decimal(18,0)")).cast("long")


def over_fetch(n: int, alpha: Decimal | float | str) -> int:
    return int((Decimal(str(alpha)) * n).to_integral_value(ROUND_CEILING))


def combinations_upto(items: int, length: int) -> int:
    return sum(math.comb(items, k) for k in range(1, length + 1))


def hinted(df: DataFrame, rows: int | None) -> DataFrame:
    """Asks for a broadcast only if the number of rows is known to be small."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors; a temporary one only for a local master whose session names none."""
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


_SCOPES = threading.local()


def _write(df: DataFrame) -> DataFrame:
    path = f"{shared_dir(df.sparkSession)}/round-{uuid.uuid4().hex}"
    df.write.parquet(path)
    scopes = getattr(_SCOPES, "open", [])
    if scopes:
        scopes[-1].append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settle(df: DataFrame) -> DataFrame:
    """Write a round's result to the shared folder and read it back: cuts lineage, survives lost executors."""
    return _write(df)


def settle_counted(df: DataFrame, **figures: Column) -> tuple[DataFrame, dict[str, Any]]:
    """`settle`, with aggregates (`rows` always) observed by the writing job itself."""
    seen = Observation()
    out = _write(df.observe(seen, F.count(F.lit(1)).alias("rows"), *(x.alias(c) for c, x in figures.items())))
    return out, {c: x or 0 for c, x in seen.get.items()} if seen.get else {"rows": 0, **dict.fromkeys(figures, 0)}


def scoped(method: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """Settles the method's result, then deletes the rounds that led to it; an error deletes them as well."""

    @wraps(method)
    def run(*args: Any, **options: Any) -> DataFrame:
        scopes = _SCOPES.__dict__.setdefault("open", [])
        scopes.append([])
        spark, mine = None, scopes[-1]
        try:
            out = method(*args, **options)
            spark = out.sparkSession
            scopes.pop()
            return settle(out)
        finally:
            if scopes and scopes[-1] is mine:
                scopes.pop()
            _delete(spark or SparkSession.getActiveSession(), mine)

    return run


def _delete(spark: SparkSession | None, paths: list[str]) -> None:
    if spark is None or not paths:
        return
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for p in paths:
        path = jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(conf).delete(path, True)
