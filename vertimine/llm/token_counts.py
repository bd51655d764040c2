"""Exact token totals for every context limit, from a histogram of encoded lengths.

Documents are counted by encoded length (partial counts in each task, so a length that a third of
all rows share costs one row for each task). With the histogram, suffix sums give for every length L: documents of at least L,
their tokens, the total of min(length, L), and the share of documents up to L.
The sums are taken in two steps, within ranges of ``RANGE`` lengths and over the ranges, so that no task sorts
all lengths.

Defined results: null and empty texts have length 0; an empty table gives no rows; repeated rows are
counted each; further columns are ignored.
"""

from __future__ import annotations

import base64
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from vertimine.llm.textkit import ship, slices, written

RANKS = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: the pre-tokenisation pattern of the vocabulary (fixed value)
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
RANGE = 1024


def encoding(ranks: bytes):
    import tiktoken

    table = {base64.b64decode(a): int(b) for a, b in (line.split() for line in ranks.splitlines() if line)}
    return tiktoken.Encoding("lengths", pat_str=PATTERN, mergeable_ranks=table, special_tokens={})


def _lengths(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoding(shared.value)
        total: Counter = Counter()
        for batch in batches:
            for part in slices(batch):
                total.update(len(coder.encode_ordinary(t)) if t else 0 for t in part.column("text").to_pylist())
        yield pa.record_batch({"length": pa.array(list(total), pa.int64()), "n": pa.array(list(total.values()), pa.int64())})

    return run


def length_histogram(docs: DataFrame, ranks_path: str = RANKS) -> DataFrame:
    """(length, n_docs) over whole texts; the vocabulary file is read on the driver and broadcast (under a megabyte)."""
    spark = docs.sparkSession
    ship(spark)
    with open(ranks_path, "rb") as f:
        shared = spark.sparkContext.broadcast(f.read())
    counts = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(_lengths(shared), "length long, n long")
    return counts.groupBy("length").agg(F.sum("n").alias("n_docs"))


def limits(histogram: DataFrame) -> DataFrame:
    """For each length L as a context limit: counts, suffix sums, truncated total and quantile. The histogram is written once, as three aggregates read it."""
    h = written(histogram.sparkSession, histogram, "lengths")
    h = h.withColumn("part", F.floor(F.col("length") / F.lit(RANGE))).withColumn("tokens", F.col("length") * F.col("n_docs"))
    over = Window.orderBy(F.desc("part")).rowsBetween(Window.unboundedPreceding, -1)  # one row for each RANGE lengths
    ranges = h.groupBy("part").agg(F.sum("n_docs").alias("d"), F.sum("tokens").alias("t"))
    above = ranges.select("part", F.coalesce(F.sum("d").over(over), F.lit(0)).alias("docs_above"), F.coalesce(F.sum("t").over(over), F.lit(0)).alias("tokens_above"))
    all_ = h.agg(F.sum("n_docs").alias("all_docs"), F.sum("tokens").alias("all_tokens"))
    within = Window.partitionBy("part").orderBy(F.desc("length")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = h.join(above, "part").withColumn("docs_from", F.sum("n_docs").over(within) + F.col("docs_above")).withColumn("tokens_from", F.sum("tokens").over(within) + F.col("tokens_above")).crossJoin(F.broadcast(all_))
    return out.select(
        F.col("length").alias("context_limit"), "n_docs", "docs_from", "tokens_from", F.col("all_docs").alias("total_docs"), F.col("all_tokens").alias("total_tokens"),
        (F.col("all_tokens") - F.col("tokens_from") + F.col("docs_from") * F.col("length")).alias("truncated_total"),
        ((F.col("all_docs") - F.col("docs_from") + F.col("n_docs")) / F.col("all_docs")).alias("quantile"),
    )


def at_limit(table: DataFrame, limit: int) -> DataFrame:
    """(context_limit, total, truncated_total) for any limit, one of the lengths or not: taken from the next longer length."""
    next_ = table.where(F.col("context_limit") >= limit).orderBy("context_limit").limit(1)
    some = next_.select(F.lit(limit).alias("context_limit"), "total_tokens", (F.col("total_tokens") - F.col("tokens_from") + F.col("docs_from") * F.lit(limit)).alias("truncated_total"))
    none = table.agg(F.max("context_limit").alias("m"), F.max("total_tokens").alias("total_tokens")).where(F.col("m") < limit).select(F.lit(limit).alias("context_limit"), "total_tokens", F.col("total_tokens").alias("truncated_total"))
    return some.unionByName(none)


def op6_token_counts(spark, sf_dir: str) -> DataFrame:
    return limits(length_histogram(spark.read.parquet(f"{sf_dir}/documents.parquet")))
