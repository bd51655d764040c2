"""Corpus pipeline: quality, near duplicates, repeated passages, benchmark leaks, token ids.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; ``run``
writes each stage's rows as Parquet in the shared folder and reads them again.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm import decontaminate, jaccard_join, quality, sentencepiece, substring_dedup
from vertimine.llm.textkit import checkpoint_folder, drop, temporary, written

SHINGLE_WORDS, SIMILARITY, PASSAGE_WORDS, WINDOW_WORDS = 5, "0.8", 50, 10


def quality_classifier(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the pairwise ranking doesn't reject.

    Null and empty texts are scored as empty ones; repeated rows share their fate; without labels of both classes all stay;
    a column of any name, ``score`` too, comes out as it went in; an empty table stays empty."""
    ranking = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    name = "score" + "_" * (1 + max(map(len, docs.columns)))
    return quality.score_documents(docs, ranking, name).where(F.col(name) >= quality.CUT).select(*docs.columns)


def near_duplicates(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group linked by shingle similarity: that with the smallest doc_id (null is largest), of equal ones the first read.

    Rows are told apart by a number of their own, so rows that repeat a doc_id with other texts stay and whole copies go, null ids or not.
    Null and empty texts and texts without words link with nothing and stay; further columns are kept; an empty table stays empty."""
    row = "row" + "_" * (1 + max(map(len, docs.columns)))
    numbered = written(spark, docs.withColumn(row, F.monotonically_increasing_id()), "rows")  # numbers are fixed once they are written
    found = jaccard_join.similar_components(numbered.select(F.col(row).alias("doc_id"), "text"), SHINGLE_WORDS, SIMILARITY)
    members = found.withColumnRenamed("doc_id", row).join(numbered.select(row, "doc_id"), row)
    members = written(spark, members.select(row, "component_id", F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", row).alias("place")), "members")
    kept = members.groupBy("component_id").agg(F.min("place").alias("place")).select(F.col(f"place.{row}").alias(row))
    gone = members.select(row).join(kept, row, "left_anti")
    return numbered.join(gone.hint("shuffle_hash"), row, "left_anti").select(*docs.columns)


def substring_dedup_stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages that a document with a smaller doc_id has; those with nothing left go, untouched texts stay as they are.

    Null texts have no words and stay; null doc_ids count as largest; rows that repeat a doc_id are not held against each other;
    what is left of a cut text is its words joined by blanks, with n_chars counted anew; further columns are kept; an empty table stays empty."""
    rest = tuple(c for c in docs.columns if c not in ("doc_id", "text"))
    cut = substring_dedup.remove_repeats(docs, PASSAGE_WORDS, rest).where("n_removed = 0 or n_removed < n_words")
    text = F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text"))
    made = {"doc_id": F.col("doc_id"), "text": text, "n_chars": F.when(F.col("n_removed") > 0, F.char_length(text)).otherwise(F.col("rest.n_chars") if "n_chars" in rest else F.lit(None))}
    return cut.select(*[made.get(c, F.col(f"rest.{c}")).cast(docs.schema[c].dataType).alias(c) for c in docs.columns])


def benchmark_decontamination(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of a benchmark item.

    Null and empty texts hold none and stay; repeated rows share their fate; an empty benchmark leaves all; further columns are kept."""
    rest = tuple(c for c in docs.columns if c not in ("doc_id", "text"))
    found = decontaminate.find_contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), WINDOW_WORDS, carry=rest)
    return found.where("n_hit = 0").select(*[c if c in ("doc_id", "text") else F.col(f"rest.{c}").alias(c) for c in docs.columns])


def sentencepiece_coding(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document that is left, and its text decoded from them: doc_id, n_tokens, n_bytes_pieces, ids, decoded, digests, exact.

    Null texts count as empty, which have no ids; rows that repeat a doc_id are coded each; further columns are dropped; an empty table stays empty."""
    return sentencepiece.code_documents(docs)


STAGES = [
    ("quality classifier", quality_classifier),
    ("n-gram Jaccard join", near_duplicates),
    ("substring dedup", substring_dedup_stage),
    ("benchmark decontamination", benchmark_decontamination),
    ("SentencePiece encoding and decoding", sentencepiece_coding),
]

#: stages with a trained ranking and a tokenizer can't be said in SQL; tests hold run() against a brute-force version
ORACLE_SQL = None


def run(spark, sf_dir: str) -> DataFrame:
    """Rows of the last stage over ``documents``."""
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for _, stage in STAGES:
        with temporary():  # a stage's own tables go once its rows are written
            made = stage(spark, docs, sf_dir)
            made.write.parquet(where := f"{checkpoint_folder(spark)}/pipeline-{uuid.uuid4().hex}")
        docs = spark.read.schema(made.schema).parquet(where)
        docs.written_at = where
        if before is not None:
            drop(before)
        before = docs
    return docs
