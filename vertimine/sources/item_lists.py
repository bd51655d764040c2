"""Baskets from text, CSV, JSON and other files, and a Python data source for item-list files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read_item_lists(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """(tid, item) of text files with one basket a line; a line's place (split and number in it) is its tid, so no two lines share one and blocks stay contiguous."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), "value")
    return lines.select("tid", F.explode(F.array_distinct(F.split(F.trim("value"), separator))).alias("item")).where("item <> ''")


def read_baskets(spark: SparkSession, path: str, fmt: str, tid: str, item: str | None = None, items: str | None = None, **options) -> DataFrame:
    """(tid, item) from Parquet, ORC, JSON or CSV, of a column with one item a row or of an array (in CSV: space-separated) of items."""
    df = spark.read.options(**({"header": "true"} if fmt == "csv" else {}), **options).format(fmt).load(path)
    if items is not None:
        many = F.split(items, " +") if dict(df.dtypes)[items] == "string" else F.col(items)
        df, item = df.select(tid, F.explode(many).alias("one_item")), "one_item"
    return from_long(df, tid, item)


def from_long(df: DataFrame, tid: str, item: str) -> DataFrame:
    """Distinct (tid, item) of any table with a key and an item column."""
    return df.select(F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item")).where("tid is not null and item is not null").distinct()


def attribute_items(df: DataFrame, tid: str, columns: list[str]) -> DataFrame:
    """attribute=value items of fixed-length records."""
    values = F.explode(F.array(*[F.concat(F.lit(f"{c}="), F.col(c).cast("string")) for c in columns])).alias("item")
    return from_long(df.select(F.col(tid), values), tid, "item")


class ItemListSource(DataSource):
    """spark.read.format("item_lists").option("lines", "a b;c d"): baskets given in an option, for examples and tests."""

    @classmethod
    def name(cls) -> str:
        return "item_lists"

    def schema(self) -> str:
        return "tid long, item string"

    def reader(self, schema):
        return _Reader(self.options.get("lines", ""))


class _Reader(DataSourceReader):
    def __init__(self, lines: str):
        self.lines = lines

    def partitions(self):
        return [InputPartition(0)]

    def read(self, partition):
        for k, line in enumerate(filter(None, self.lines.split(";")), 1):
            for item in dict.fromkeys(line.split()):
                yield k, item


def write_result(result: DataFrame, path: str) -> None:
    """Itemsets by length, so that a level can be written again alone."""
    result.write.mode("overwrite").partitionBy("k").parquet(path)


def write_vertical(lists: DataFrame, path: str) -> None:
    """Lists (item, block, tids) by item within files, so that a reader of few items skips row groups."""
    lists.repartition("item").sortWithinPartitions("item", "block").write.mode("overwrite").parquet(path)


def export_result(result: DataFrame, path: str, fmt: str = "json") -> None:
    """Itemsets as JSON, CSV or ORC for other tools."""
    result.write.mode("overwrite").options(**({"header": "true"} if fmt == "csv" else {})).format(fmt).save(path)
