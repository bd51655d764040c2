"""Text quality by Bradley-Terry pairwise ranking.

A document's strength is linear in counts taken from its bytes, words and lines. Weights come
from preference pairs (a document labelled 1 is preferred to one labelled 0) by logistic
loss on the difference of their features. The cut is a quantile of the training strengths, the one
with the best balanced accuracy there, and the score maps strength to 0..1 so that the cut
lands on ``CUT``.

At most ``sample_rows`` labelled rows (those with the smallest hash) are learned from, one text for each label; every document is
scored from its whole text. Labels, language, source and id are never features.

Defined results: null text counts as empty; null or conflicting labels are used as they are or
dropped if null; of texts that repeat a labelled doc_id the one with the smallest features is learned from;
without both classes every score is 0.5; repeated rows get equal scores; null
doc_id is not held out; further columns are kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import NON_BLANK, U, Words, at_most, lean, ship, slices, sort_rows, windows

CUT = 0.3
KINDS = 8
_KIND = np.full(256, 0, np.uint8)
_KIND[0x61:0x7B] = 1  # lower case
_KIND[0x41:0x5B] = 2  # upper case
_KIND[0x30:0x3A] = 3  # digits
_KIND[0x80:] = 4  # beyond ASCII
_KIND[[0x20, *range(0x09, 0x0E)]] = 5
_KIND[[0x21]] = 6  # exclamation marks
_KIND[[0x2E, 0x2C, 0x3B, 0x3A, 0x3F, 0x27, 0x22, 0x28, 0x29, 0x2D]] = 7  # punctuation of prose; 0: other symbols
NOT_NEWLINE = np.ones(256, bool)
NOT_NEWLINE[0x0A] = False


def _ratio(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return a / np.maximum(b, 1)


def _distinct(values: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
    """Different values of each row; row numbers ascend."""
    v = sort_rows(values, np.searchsorted(row, np.arange(rows + 1)))
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (row[1:] != row[:-1])
    return np.bincount(row[new], minlength=rows).astype(float)


def features(column: pa.Array) -> np.ndarray:
    """One row of features for each text."""
    words = Words(column, NON_BLANK)
    n = words.rows
    size = np.diff(words.byte_offsets)
    kinds = np.bincount(np.repeat(np.arange(n), size) * KINDS + _KIND[words.raw], minlength=n * KINDS).reshape(n, KINDS).astype(float)
    row, hashes, count = words.row_of_word(), words.hashes(), words.count.astype(float)
    same = np.zeros(len(words), bool)
    if len(words) > 1:
        same[1:] = (hashes[1:] == hashes[:-1]) & (row[1:] == row[:-1])
    repeats = np.bincount(row[same], minlength=n)
    length = (words.end - words.start).astype(float)
    short = np.bincount(row[length <= 1], minlength=n)
    long = np.bincount(row[length > 20], minlength=n)
    whole = np.flatnonzero(words.room() >= 3)
    grams = windows(hashes, 3)[whole] if len(whole) else np.zeros(0, U)
    n_grams = np.bincount(row[whole], minlength=n).astype(float)
    lines = Words(column, NOT_NEWLINE)
    line_rows = lines.row_of_word()
    line_len = np.bincount(line_rows, weights=(lines.end - lines.start).astype(float), minlength=n)
    last = words.data[words.end - 1] if len(words) else np.zeros(0, np.uint8)
    symbol_end = np.bincount(row[(_KIND[last] == 0) | (_KIND[last] == 6)] if len(words) else row, minlength=n)
    ratios = [_ratio(kinds[:, k], size) for k in range(KINDS)] + [
        _ratio(repeats, count), _ratio(short, count), _ratio(long, count), _ratio(symbol_end, count), 1 - _ratio(_distinct(hashes, row, n), count),
        1 - _ratio(_distinct(grams, row[whole], n), n_grams), 1 - _ratio(_distinct(lines.hashes(), line_rows, n), lines.count),
    ]
    x = np.stack(ratios, axis=1)
    scale = np.stack([np.log1p(size), np.log1p(count), _ratio(size, count) / 10, np.log1p(_ratio(line_len, lines.count)), (count == 0).astype(float)], axis=1)
    return np.concatenate([x, np.sqrt(np.abs(x)), np.minimum(1, 10 * np.abs(x)), scale], axis=1)


N_FEATURES = 3 * (KINDS + 7) + 5


@lean
def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch):
            yield pa.record_batch({"doc_id": part.column("doc_id"), "x": pa.array([x.tobytes() for x in features(part.column("text"))], pa.binary())})


class Ranking:
    """Weights over standardised features, the cut and the scale of scores."""

    def __init__(self, x: np.ndarray, y: np.ndarray, pairs: int = 30_000, steps: int = 300, penalty: float = 1e-3, seed: int = 5):
        self.mean = x.mean(axis=0) if len(x) else np.zeros(N_FEATURES)
        self.std = x.std(axis=0) + 1e-6 if len(x) else np.ones(N_FEATURES)
        self.weights, self.cut, self.scale = np.zeros(N_FEATURES), 0.0, 1.0
        good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
        self.fitted = bool(len(good) and len(bad))
        if not self.fitted:
            return
        z = self._standard(x)
        r = np.random.default_rng(seed)
        d = z[r.choice(good, pairs)] - z[r.choice(bad, pairs)]
        w, m, v = self.weights, np.zeros(N_FEATURES), np.zeros(N_FEATURES)
        for t in range(1, steps + 1):
            lost = 1 / (1 + np.exp(np.clip(d @ w, -30, 30)))  # chance the model gives to the wrong order
            g = -(lost @ d) / pairs + penalty * w
            m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
            w = w - 0.05 * (m / (1 - 0.9 ** t)) / (np.sqrt(v / (1 - 0.99 ** t)) + 1e-9)
        self.weights = w
        s = z @ w
        cuts = np.unique(np.quantile(s, np.linspace(0, 1, 801)))
        low, high = np.sort(s[bad]), np.sort(s[good])
        balance = np.searchsorted(low, cuts) / len(low) + 1 - np.searchsorted(high, cuts) / len(high)
        best = np.flatnonzero(balance >= balance.max() - 1e-12)
        self.cut = float((cuts[best[0]] + cuts[max(best[0] - 1, 0)]) / 2) if len(cuts) > 1 else float(cuts[0])
        weight = np.where(y == 1, 0.5 / len(good), 0.5 / len(bad))
        loss = lambda k: -(weight * np.log(np.clip(np.where(y == 1, p := self._squash(s, k), 1 - p), 1e-9, 1))).sum()
        self.scale = min((float(k) for k in np.geomspace(0.1, 20, 40)), key=loss)

    def _standard(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.std, -6, 6)

    def _squash(self, s: np.ndarray, scale: float) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip((s - self.cut) / scale + np.log(CUT / (1 - CUT)), -30, 30)))

    def score(self, x: np.ndarray) -> np.ndarray:
        return self._squash(self._standard(x) @ self.weights, self.scale) if self.fitted else np.full(len(x), 0.5)


def _score(shared, name: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                got = shared.value.score(features(part.column("text")))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(got)], [*part.schema.names, name])

    return run


def is_held_out(column: str = "doc_id"):
    return F.coalesce(F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 20_000) -> Ranking:
    """Learns from at most ``sample_rows`` labelled rows that aren't held out."""
    ship(docs.sparkSession)
    chosen = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~is_held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"))
    chosen = at_most(chosen.distinct(), F.lit(0), F.xxhash64("doc_id", "quality"), sample_rows)  # what is broadcast has this bound
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen.select("doc_id").distinct()), "doc_id", "left_semi")
    rows = texts.mapInArrow(_measure, "doc_id long, x binary").join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "quality").agg(F.min("x").alias("x")).orderBy("doc_id", "quality").collect()
    x = np.frombuffer(b"".join(bytes(r.x) for r in rows)).reshape(-1, N_FEATURES)
    return Ranking(x, np.array([r.quality for r in rows], int))


def score_documents(docs: DataFrame, ranking: Ranking, name: str = "score") -> DataFrame:
    """The rows of docs with a column ``name`` appended (replaced, if there was one)."""
    docs = docs.drop(name).withColumn("text", F.col("text").cast("string"))
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(_score(docs.sparkSession.sparkContext.broadcast(ranking), name), f"{fields}, `{name}` double")


def _score_only(shared):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                yield pa.record_batch({"doc_id": part.column("doc_id"), "score": shared.value.score(features(part.column("text")))})

    return run


def op7_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    ranking = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = docs.mapInArrow(_score_only(spark.sparkContext.broadcast(ranking)), "doc_id long, score double")
    return scored.select("doc_id", is_held_out().alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
