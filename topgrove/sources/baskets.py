"""Transaction tables from files and from the given star schema, and the ways to split them into semantic partitions."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: What makes a view of rows: `transactions` or `grouped`.
Finish = Callable[..., DataFrame]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _cells(rows: DataFrame, tid: Column | str, item: Column | str, part: Column | None = None) -> DataFrame:
    """(part_id, tid, item) without null or empty items and null ids."""
    as_column = lambda x: F.col(x) if isinstance(x, str) else x
    item_ = as_column(item).cast("string")
    tid_ = as_column(tid)
    if rows.select(tid_).schema[0].dataType.simpleString() in ("tinyint", "smallint", "int"):
        tid_ = tid_.cast("long")
    out = rows.select((F.lit("") if part is None else part.cast("string")).alias("part_id"), tid_.alias("tid"), item_.alias("item"))
    return out.where("tid is not null and item is not null and item <> '' and part_id is not null")


def transactions(rows: DataFrame, tid: Column | str, item: Column | str, part: Column | None = None) -> DataFrame:
    """Distinct (part_id, tid, item); null or empty items and null ids drop out.  tid keeps its type; numbers become long."""
    return _cells(rows, tid, item, part).distinct()


def grouped(rows: DataFrame, tid: Column | str, item: Column | str, part: Column | None = None) -> DataFrame:
    """The same with one row a transaction (part_id, tid, items), through one shuffle."""
    return _cells(rows, tid, item, part).groupBy("part_id", "tid").agg(F.collect_set("item").alias("items"))


def read_baskets(spark: SparkSession, path: str, fmt: str = "parquet", tid: str = "tid", item: str | None = "item", items: str | None = None, sep: str | None = None, part: str | None = None, tid_type: str = "long", **options: str) -> DataFrame:
    """Transactions from parquet, orc, csv or json: one item a row, or a list of items a row (an array, or a string cut at `sep`).
    Transaction ids are read as `tid_type`, files of text having no numbers."""
    rows = spark.read.format(fmt).options(**options).load(path).withColumn(tid, F.col(tid).cast(tid_type))
    if items:
        column = F.split(F.col(items), "\\Q" + sep.replace("\\E", "\\E\\\\E\\Q") + "\\E", -1) if sep else F.col(items)
        rows = rows.withColumn("__item", F.explode(column))
        item = "__item"
    return transactions(rows, tid, item, F.col(part) if part else None)


def to_baskets(tx: DataFrame) -> DataFrame:
    """One row a transaction: part_id, tid, items (sorted)."""
    return tx.groupBy("part_id", "tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def to_rows(baskets: DataFrame) -> DataFrame:
    return baskets.select("part_id", "tid", F.explode("items").alias("item")).distinct()


def to_vertical(tx: DataFrame) -> DataFrame:
    """One row an item: part_id, item, tids (sorted)."""
    return tx.groupBy("part_id", "item").agg(F.array_sort(F.collect_set("tid")).alias("tids"))


def write_patterns(patterns: DataFrame, path: str, by_part: bool = False) -> None:
    """A resumable round output; partitioned by part_id where the table has one."""
    writer = patterns.write.mode("overwrite")
    (writer.partitionBy("part_id") if by_part else writer).parquet(path)


# -- views over the given tables ------------------------------------------------------------------------------------


def _lines(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem")


def _with_part(spark: SparkSession, d: str) -> DataFrame:
    part = table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand", "p_type")
    return _lines(spark, d).select("l_orderkey", "l_linenumber", "l_partkey", "l_returnflag", "l_linestatus", "l_quantity" if "l_quantity" in _lines(spark, d).columns else "quantity").join(part, "l_partkey")


def order_part(spark: SparkSession, d: str, finish: Finish = transactions) -> DataFrame:
    return finish(_lines(spark, d), "l_orderkey", "l_partkey")


def order_supp(spark: SparkSession, d: str, finish: Finish = transactions) -> DataFrame:
    return finish(_lines(spark, d), "l_orderkey", "l_suppkey")


def order_brand(spark: SparkSession, d: str, finish: Finish = transactions) -> DataFrame:
    return finish(_with_part(spark, d), "l_orderkey", "p_brand")


def order_type(spark: SparkSession, d: str, finish: Finish = transactions) -> DataFrame:
    return finish(_with_part(spark, d), "l_orderkey", "p_type")


def cust_brand(spark: SparkSession, d: str, finish: Finish = transactions) -> DataFrame:
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return finish(_with_part(spark, d).join(orders, "l_orderkey"), "o_custkey", "p_brand")


def _both(first: str, second: str | Column) -> Column:
    """One id for a pair: no two pairs share it, whatever their range."""
    return F.concat(F.col(first).cast("string"), F.lit("/"), (F.col(second) if isinstance(second, str) else second).cast("string"))


def _tagged_lines(spark: SparkSession, d: str) -> DataFrame:
    rows = _with_part(spark, d)
    quantity = "l_quantity" if "l_quantity" in rows.columns else "quantity"
    tags = F.array(
        F.concat(F.lit("b="), "p_brand"), F.concat(F.lit("t="), "p_type"), F.concat(F.lit("f="), "l_returnflag"),
        F.concat(F.lit("s="), "l_linestatus"), F.concat(F.lit("q="), F.col(quantity).cast("int").cast("string")),
    )
    return rows.select("l_orderkey", "l_linenumber", tags.alias("tags"))


def line_attr(spark: SparkSession, d: str) -> DataFrame:
    rows = _tagged_lines(spark, d).select(_both("l_orderkey", "l_linenumber").alias("tid"), F.explode("tags").alias("item"))
    return transactions(rows, "tid", "item")


def line_attr_baskets(spark: SparkSession, d: str) -> DataFrame:
    """`line_attr` with one row a transaction: lists of tags are grouped, not single tags."""
    rows = _tagged_lines(spark, d).where("l_orderkey is not null and l_linenumber is not null").groupBy("l_orderkey", "l_linenumber")
    lists = rows.agg(F.flatten(F.collect_list("tags")).alias("tags"))
    lists = lists.select(F.lit("").alias("part_id"), _both("l_orderkey", "l_linenumber").alias("tid"), _distinct_items("tags").alias("items"))
    return lists.where("size(items) > 0")


def _distinct_items(items: Column | str) -> Column:
    return F.filter(F.array_distinct(items), lambda x: x.isNotNull() & (x != ""))


def _words() -> Column:
    return F.split(F.lower("line"), "[ \\t-\\r]+")


def _tokens(rows: DataFrame, tid: Column) -> DataFrame:
    return transactions(rows.select(tid.alias("tid"), F.explode(_words()).alias("item")), "tid", "item")


def doc_line(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("place", "line"))
    return _tokens(lines, _both("doc_id", "place"))


def doc_line_baskets(spark: SparkSession, d: str) -> DataFrame:
    """`doc_line` with one row a transaction, without a shuffle where no two documents share an id."""
    documents = table(spark, d, "documents").where("doc_id is not null")
    if not documents.groupBy("doc_id").count().where("count > 1").isEmpty():
        return to_baskets(doc_line(spark, d))
    lines = documents.select("doc_id", F.posexplode(F.split("text", "\n")).alias("place", "line"))
    lists = lines.select(F.lit("").alias("part_id"), _both("doc_id", "place").alias("tid"), _distinct_items(_words()).alias("items"))
    return lists.where("size(items) > 0")


def conv_turn(spark: SparkSession, d: str) -> DataFrame:
    turns = table(spark, d, "conversations").select("conv_id", "turn", F.col("text").alias("line"))
    return _tokens(turns, _both("conv_id", "turn"))


def user_day(spark: SparkSession, d: str) -> DataFrame:
    return transactions(table(spark, d, "events"), _both("user_id", F.to_date("ts")), "event_type")


def page_tag(spark: SparkSession, d: str) -> DataFrame:
    tags = F.explode(F.expr(r"regexp_extract_all(html, '<([a-zA-Z0-9]+)', 1)"))
    return transactions(table(spark, d, "pages").select("page_id", F.lower(tags).alias("item")), "page_id", "item")


VIEWS = {f.__name__: f for f in (order_part, order_supp, order_brand, order_type, cust_brand, line_attr, doc_line, conv_turn, user_day, page_tag)}
#: The views in the layout that miners read with the least moved: one row a transaction.
BASKETS = {f.__name__: partial(f, finish=grouped) for f in (order_part, order_supp, order_brand, order_type, cust_brand)} | {"line_attr": line_attr_baskets, "doc_line": doc_line_baskets}


# -- semantic partitions --------------------------------------------------------------------------------------------


def split_mod(tx: DataFrame, parts: int) -> DataFrame:
    number = F.col("tid") if tx.schema["tid"].dataType.simpleString() == "bigint" else F.pmod(F.xxhash64("tid"), F.lit(2**31))
    return tx.withColumn("part_id", (number % parts).cast("string"))


def split_by_order(spark: SparkSession, d: str, tx: DataFrame, how: str) -> DataFrame:
    """Orders by year, nation, region, segment, or the two uneven date splits (many tiny days beside large halves)."""
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("tid"), "o_orderdate", "o_custkey")
    day = F.to_date("o_orderdate")
    halves = F.when(day < F.lit("1998-07-01").cast("date"), F.lit("A")).otherwise(F.lit("B"))
    if how == "year":
        keys = orders.select("tid", F.year("o_orderdate").cast("string").alias("part_id"))
    elif how in ("skew22", "skew5"):
        since = {"skew22": "2001-07-13", "skew5": "2001-07-30"}[how]
        keys = orders.select("tid", F.when(day >= F.lit(since).cast("date"), F.date_format(day, "yyyy-MM-dd")).otherwise(halves).alias("part_id"))
    else:
        customer = table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey", "c_mktsegment")
        rows = orders.join(customer, "o_custkey")
        if how == "segment":
            keys = rows.select("tid", F.col("c_mktsegment").alias("part_id"))
        else:
            nation = table(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name", F.col("n_regionkey").alias("r_regionkey"))
            rows = rows.join(F.broadcast(nation), "c_nationkey")
            if how == "nation":
                keys = rows.select("tid", F.col("n_name").alias("part_id"))
            elif how == "region":
                keys = rows.join(F.broadcast(table(spark, d, "region").select("r_regionkey", "r_name")), "r_regionkey").select("tid", F.col("r_name").alias("part_id"))
            else:
                raise ValueError(f"no split named {how}")
    return tx.drop("part_id").join(keys, "tid").select("part_id", *(c for c in tx.columns if c != "part_id"))


def split_length(spark: SparkSession, d: str, tx: DataFrame, short: int = 4) -> DataFrame:
    """Short and long orders, by their distinct parts."""
    size = order_part(spark, d).groupBy("tid").agg(F.count("*").alias("n"))
    keys = size.select("tid", F.when(F.col("n") <= short, F.lit("short")).otherwise(F.lit("long")).alias("part_id"))
    return tx.drop("part_id").join(keys, "tid").select("part_id", *(c for c in tx.columns if c != "part_id"))


def split(spark: SparkSession, d: str, tx: DataFrame, how: str) -> DataFrame:
    if how.startswith("mod"):
        return split_mod(tx, int(how[3:]))
    return split_length(spark, d, tx) if how == "len2" else split_by_order(spark, d, tx, how)
