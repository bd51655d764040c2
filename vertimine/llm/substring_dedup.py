"""Removal of repeated passages, found through difference-cover anchors.

A passage counts as repeated when ``window`` consecutive words also start in a
document with a smaller doc_id. Comparing every window of a corpus would move one
row for each word, so only sampled anchors are compared first:

* an anchor is a run of ``window - period + 1`` words that begins at a position whose
  residue modulo ``period`` is in a perfect difference set;
* two equal windows at any two positions share an anchor at the same shift, since some
  shift below the period takes both residues into the set. So a window without a shared
  anchor is unique, and only windows around shared anchors are extended and compared
  whole, under 96 bits (10**13 windows then leave one chance in a thousand of any false match).

Each map task first settles what it can by itself: of the equal anchors or windows it
saw, one row (that of the smallest document) stays open for the shuffle, the others are
already decided. A passage that a third of all rows holds costs one row for each
task, and no task reads more than that of it.

Defined results: null text has no words; null doc_id sorts after all others and is never
smaller than another; rows that repeat a doc_id are judged apart and never against
each other; repeated rows get equal results; empty tables give empty results; further
columns are ignored. Positions must stay under 2**30 words a document.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import Words, group_starts, lean, mix, ship, slices, text_tag, whole_groups, windows

U = np.uint64
LAST = (1 << 63) - 1
#: perfect difference sets: every residue modulo the period is a difference of two members (fixed values)
COVERS = {7: (1, 2, 4), 13: (0, 1, 3, 9), 21: (3, 6, 7, 12, 14), 31: (1, 5, 11, 24, 25, 27)}
FLUSH_ROWS = 4_000_000


def cover_for(window: int) -> int:
    """The largest period that leaves anchors of at least 20 words, or two fifths of a short window."""
    return max([p for p in COVERS if window - p + 1 >= min(20, max(2, window * 2 // 5))], default=0)


def _shape(window: int) -> tuple[int, int, np.ndarray]:
    period = cover_for(window)
    if not period:
        return 1, window, np.ones(1, bool)
    mask = np.zeros(period, bool)
    mask[list(COVERS[period])] = True
    return period, window - period + 1, mask


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def _loc(pos: np.ndarray, tag: np.ndarray, shared: np.ndarray | int) -> np.ndarray:
    return (pos.astype(np.int64) << 33) | (tag << 1) | shared


def _as_read(order: np.ndarray, keep: np.ndarray) -> np.ndarray:
    """Indices of the kept sorted rows in the order they were read: rows of a document stay together, so a shuffle's compression finds its id again."""
    kept = np.flatnonzero(keep)
    return kept[np.argsort(order[kept])]


def _anchors(words: Words, hashes: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Word indices of the anchors in rows of at least ``window`` words, and their hashes."""
    period, size, mask = _shape(window)
    at = np.flatnonzero(mask[words.position() % period] & (words.room() >= size) & np.repeat(words.count >= window, words.count))
    return at, windows(hashes, size)[at] if len(at) else np.zeros(0, U)


def _emit_anchors(window: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def flush() -> pa.RecordBatch:
            h, doc, loc = (np.concatenate(x) for x in zip(*held))
            held.clear()
            order = np.lexsort((loc, doc, h))
            h, doc, loc = h[order], doc[order], loc[order]
            first = group_starts({"h": h}, ["h"])
            size = np.diff(first, append=len(h))
            lead = np.repeat(doc[first], size)
            several = np.repeat(np.maximum.reduceat(doc, first) > doc[first], size)
            open_ = np.zeros(len(h), bool)
            open_[first] = True
            open_[1:] |= (doc[1:] == lead[1:]) & ((loc[1:] ^ loc[:-1]) & 0x1FFFFFFFF != 0)  # another text under the smallest id
            keep = open_ | (doc > lead)
            once = np.ones(len(h), bool)  # one place of an anchor in a document is enough: its other places are found again from the text
            once[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1]) | ((loc[1:] ^ loc[:-1]) & 0x1FFFFFFFF != 0)
            keep &= once
            key = np.where(open_, h, mix(h ^ mix(doc.view(U))))
            keep = _as_read(order, keep)
            address = np.where(doc == LAST, -1 - ((loc >> 1) & 0xFFFFFFFF), doc)
            return pa.record_batch({"doc": address[keep], "k": _signed(key[keep]), "loc": (loc[keep] >> 33 << 1) | several[keep]})

        n = 0
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"))
                if not (words.count >= window).any():
                    continue
                at, h = _anchors(words, words.hashes(), window)
                row = words.row_of_word()[at]
                doc = part.column("doc").to_numpy()[row]
                held.append((h, doc, _loc(words.position()[at], text_tag(words)[row], 0)))
                n += len(h)
                if n >= FLUSH_ROWS:
                    yield flush()
                    n = 0
        if n:
            yield flush()

    return run


@lean
def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for got in whole_groups(batches, ["k"]):
        first = group_starts(got, ["k"])
        size = np.repeat(np.diff(first, append=len(got["k"])), np.diff(first, append=len(got["k"])))
        take = (size > 1) | (got["loc"] & 1 == 1)
        yield pa.record_batch({"doc": got["doc"][take], "loc": got["loc"][take]})


def _lists(part: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray]:
    """The flat values of a list column and their rows."""
    col = part.column(name)
    flat = col.flatten()
    size = np.diff(col.offsets.to_numpy()) if col.null_count == 0 else np.array([len(x) if x is not None else 0 for x in col.to_pylist()], np.int64)
    return flat, np.repeat(np.arange(len(col)), size)


def _places(part: pa.RecordBatch, words: Words, tags: np.ndarray, loc: np.ndarray, row: np.ndarray) -> np.ndarray:
    """Word indices of locations that belong to the text at hand (not to another text with this doc_id)."""
    pos, tag = loc >> 33, (loc >> 1) & 0xFFFFFFFF
    ours = (tag == tags[row]) & (pos < words.count[row])
    return (words.first[:-1][row] + pos)[ours]


def _same_in_row(hashes: np.ndarray, row: np.ndarray, picked: np.ndarray) -> np.ndarray:
    """Which entries have the hash of a picked entry of their row."""
    if not picked.any():
        return picked
    both = mix(hashes) ^ mix(row.astype(U) + U(0x51ED))
    return np.isin(both, both[picked])


def _emit_windows(window: int):
    period, size, _ = _shape(window)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []

        def flush() -> pa.RecordBatch:
            a, b, doc, loc = (np.concatenate(x) for x in zip(*held))
            held.clear()
            read = np.lexsort((loc, doc, b, a))
            a, b, doc, loc = a[read], b[read], doc[read], loc[read]
            first = group_starts({"a": a, "b": b}, ["a", "b"])
            lead = np.repeat(doc[first], np.diff(first, append=len(a)))
            open_ = np.zeros(len(a), bool)
            open_[first] = True
            open_[1:] |= (doc[1:] == lead[1:]) & ((loc[1:] ^ loc[:-1]) & 0x1FFFFFFFF != 0)
            done = doc > lead
            order = np.lexsort((loc[done] >> 33, loc[done] & 0x1FFFFFFFF, doc[done]))
            d, l = doc[done][order], loc[done][order]
            new = np.ones(len(d), bool)
            new[1:] = (d[1:] != d[:-1]) | (l[1:] - l[:-1] != 1 << 33)
            runs = np.flatnonzero(new)
            length = np.diff([*runs, len(d)]).astype(np.int32)
            d, l = d[runs], l[runs] | 1
            k = mix(d.view(U) ^ mix(l.view(U)))
            open_ = _as_read(read, open_)
            return pa.record_batch({
                "n": np.concatenate([np.ones(len(open_), np.int32), length]), "doc": np.concatenate([doc[open_], d]), "loc": np.concatenate([loc[open_], l]),
                "k": _signed(np.concatenate([a[open_], k])), "k2": np.concatenate([b[open_], (k >> U(32)).astype(np.uint32)]).view(np.int32),
            })

        n = 0
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"))
                if not (words.count >= window).any():
                    continue
                hashes, tags = words.hashes(), text_tag(words)
                at, h = _anchors(words, hashes, window)
                loc, row = _lists(part, "locs")
                pos = loc.to_numpy(zero_copy_only=False) >> 1
                inside = pos < words.count[row]  # places of another text with this doc_id only add windows to compare
                picked = np.isin(at, (words.first[:-1][row] + pos)[inside])
                at = at[_same_in_row(h, words.row_of_word()[at], picked)]
                edge = np.zeros(len(words) + 1, np.int32)  # a window with this anchor starts at most period - 1 words before it
                np.add.at(edge, np.maximum(at - (period - 1), words.first[:-1][words.row_of_word()[at]]), 1)
                np.add.at(edge, at + 1, -1)
                start = np.flatnonzero((np.cumsum(edge[:-1]) > 0) & (words.room() >= window))
                if not len(start):
                    continue
                row = words.row_of_word()[start]
                held.append((windows(hashes, window)[start], (windows(words.hashes(1), window, 1)[start] >> U(32)).astype(np.uint32), part.column("doc").to_numpy()[row], _loc(words.position()[start], tags[row], 0)))
                n += len(start)
                if n >= FLUSH_ROWS:
                    yield flush()
                    n = 0
        if n:
            yield flush()

    return run


@lean
def _later(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for got in whole_groups(batches, ["k", "k2"]):
        first = group_starts(got, ["k", "k2"])
        lead = np.repeat(got["doc"][first], np.diff(first, append=len(got["k"])))
        take = (got["doc"] > lead) | (got["loc"] & 1 == 1)
        yield pa.record_batch({"doc": got["doc"][take], "loc": got["loc"][take], "n": got["n"][take]})


def _cut(window: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"))
                gone = np.zeros(len(words), bool)
                flat, row = _lists(part, "runs")
                if len(row):
                    loc, length = (flat.field(k).to_numpy(zero_copy_only=False) for k in ("loc", "n"))
                    tags = text_tag(words)
                    loc, row = np.repeat(loc, length), np.repeat(row, length)
                    loc = loc + ((np.arange(len(loc)) - np.repeat(np.cumsum(length) - length, length)) << 33)
                    at = _places(part, words, tags, loc, row)
                    hit = np.zeros(len(words), bool)
                    hit[at] = True
                    whole = np.flatnonzero(words.room() >= window)
                    hashes = windows(words.hashes(), window)[whole] if len(whole) else np.zeros(0, U)
                    again = whole[_same_in_row(hashes, words.row_of_word()[whole], hit[whole])]
                    edge = np.zeros(len(words) + 1, np.int32)
                    np.add.at(edge, again, 1)
                    np.add.at(edge, again + window, -1)
                    gone = np.cumsum(edge[:-1]) > 0
                removed = np.add.reduceat(np.append(gone, False).astype(np.int64), words.first[:-1]) * (words.count > 0) if words.rows else np.zeros(0, np.int64)
                kept = []
                for r, text in enumerate(part.column("text").to_pylist()):
                    own = (text or "").encode().split()
                    if removed[r]:
                        own = list(compress(own, ~gone[words.first[r]:words.first[r + 1]]))
                    kept.append(b" ".join(own))
                yield pa.record_batch({
                    "doc": part.column("doc"), "n_words": words.count.astype(np.int64), "n_removed": removed,
                    "kept": pa.array(kept, pa.binary()).cast(pa.string()), "text": part.column("text"), "rest": part.column("rest"),
                })

    return run


@lean
def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        kept = [hashlib.sha256(x.encode()).hexdigest() for x in b.column("kept").to_pylist()]
        yield pa.record_batch({"doc": b.column("doc"), "n_words": b.column("n_words"), "n_removed": b.column("n_removed"), "kept_sha256": pa.array(kept, pa.string())})


def repeated_runs(docs: DataFrame, window: int = 50, carry: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """(keyed texts, their runs of repeated windows as doc, loc, n); see ``remove_repeats``.

    Texts are joined by ``address``: the doc_id, or for null ones a number made of the text's tag, so that they don't meet in one task.
    Both joins of the plan read the same exchange of texts by address, which Spark reuses; so the first carries
    the columns of the second."""
    ship(docs.sparkSession)
    rest = F.struct(*carry) if carry else F.lit(True)
    text, doc = F.col("text").cast("string"), F.col("doc_id").cast("long")
    tag = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    keyed = docs.select(F.coalesce(doc, F.lit(LAST)).alias("doc"), F.coalesce(doc, -1 - tag).alias("address"), text.alias("text"), rest.alias("rest"))
    anchors = keyed.select("doc", "text").mapInArrow(_emit_anchors(window), "doc long, k long, loc long")
    shared = anchors.repartition("k").sortWithinPartitions("k", "doc").mapInArrow(_shared, "doc long, loc long")
    places = shared.groupBy(F.col("doc").alias("address")).agg(F.collect_list("loc").alias("locs"))  # places of another text only add windows to compare
    around = keyed.join(places.hint("shuffle_hash"), "address").select("doc", "text", "locs", "rest")
    spans = around.mapInArrow(_emit_windows(window), "n int, doc long, loc long, k long, k2 int")
    runs = spans.repartition("k").sortWithinPartitions("k", "k2", "doc").mapInArrow(_later, "doc long, loc long, n int")
    return keyed, runs


def _joined(docs: DataFrame, window: int, carry: tuple[str, ...] = ()) -> DataFrame:
    keyed, runs = repeated_runs(docs, window, carry)
    unknown = F.col("doc") == F.lit(LAST)
    address = F.when(unknown, -1 - F.shiftright("loc", 1).bitwiseAND(F.lit(0xFFFFFFFF))).otherwise(F.col("doc"))
    run = F.struct("loc", "n")
    gathered = runs.groupBy(address.alias("address")).agg(F.collect_list(F.when(~unknown, run)).alias("known"), F.collect_list(F.when(unknown, run)).alias("unknown"))
    joined = keyed.join(gathered.hint("shuffle_hash"), "address", "left")
    return joined.select("doc", "text", F.when(unknown, F.col("unknown")).otherwise(F.col("known")).alias("runs"), "rest")


def remove_repeats(docs: DataFrame, window: int = 50, carry: tuple[str, ...] = ()) -> DataFrame:
    """Every document with what is left of it: doc_id, text, n_words, n_removed, kept (words joined by one blank), and carried columns as a struct ``rest``."""
    joined = _joined(docs, window, carry)
    out = joined.mapInArrow(_cut(window), f"doc long, n_words long, n_removed long, kept string, text string, rest {joined.schema['rest'].dataType.simpleString()}")
    return out.select(F.nullif("doc", F.lit(LAST)).alias("doc_id"), "text", "n_words", "n_removed", "kept", "rest")


def digests(docs: DataFrame, window: int = 50) -> DataFrame:
    """doc_id, n_words, n_removed and the SHA-256 of the kept words."""
    cut = _cut(window)
    out = _joined(docs, window).mapInArrow(lambda batches: _digest(cut(batches)), "doc long, n_words long, n_removed long, kept_sha256 string")
    return out.select(F.nullif("doc", F.lit(LAST)).alias("doc_id"), "n_words", "n_removed", "kept_sha256")


def op4_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))
