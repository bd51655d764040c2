"""Benchmark decontamination by a prefix-filtered containment join.

Every benchmark item gives windows of ``window`` consecutive words (an item of fewer words
is one window). A document contains a window only if it holds all of the window's
shingles, so one necessary shingle is enough to find candidates: shingles are ordered by
rarity over the whole corpus (ties by their hash), and each window is listed under the
rarest it has. A document's shingle that is so listed gives a candidate window at a known
place; the positional bound (the window must begin and end inside the document) and the
length bound drop candidates, and the rest is compared word by word.

Equal benchmark texts are one text with several ids. A benchmark of at most ``broadcast_bytes`` is broadcast and
met in one more look at each batch of documents. A larger one never leaves its tables (``_by_shuffles``): documents send
only places of shingles that pass a bitmap of fixed size, with the words around them, and a join on the shingle does the rest.
Both ways give equal rows.

Defined results: null texts and null items have no words; a null item_id is listed as an
empty string; an item_id is listed once, however many rows have it; repeated documents get equal results;
an empty benchmark leaves every document clean, an empty table stays empty; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import ALNUM, U, Words, lean, ship, slices, windows, written

SHINGLE = 3
SIEVE_BITS = 27
FLUSH = 500_000


@dataclass
class Block:
    """Windows of some texts, listed under their rarest shingle."""

    ids: list[tuple[str, ...]]  # of each text
    data: np.ndarray  # all texts, lower case
    start: np.ndarray  # of each word
    end: np.ndarray
    text: np.ndarray  # of each window
    first: np.ndarray  # its first word
    size: np.ndarray
    check: np.ndarray  # hash of the whole window
    by_size: dict = field(default_factory=dict)  # shingle size -> (sorted hashes, first entry, entries' windows, entries' offsets, filter)

    def word(self, i: int) -> bytes:
        return self.data[self.start[i]:self.end[i]].tobytes()


def _words(texts: list[str | None]) -> Words:
    return Words(pa.array(texts, pa.large_string()), ALNUM, lower=True)


def _places(words: Words, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, first word, size) of every window."""
    size = np.minimum(words.count, window)
    many = np.where(size > 0, words.count - size + 1, 0)
    text = np.repeat(np.arange(words.rows), many)
    inside = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
    return text, words.first[:-1][text] + inside, size[text]


def _shingles_of(hashes: np.ndarray, first: np.ndarray, size: int) -> tuple[int, np.ndarray]:
    """(shingle size, shingles of windows of one size as rows)."""
    k = min(SHINGLE, size)
    return k, windows(hashes, k)[first[:, None] + np.arange(size - k + 1)]


def _rank(rarity: tuple[np.ndarray, np.ndarray] | None, shingles: np.ndarray) -> np.ndarray:
    if rarity is None or not len(rarity[0]):
        return np.zeros(shingles.shape, np.int64)
    at = np.minimum(np.searchsorted(rarity[0], shingles), len(rarity[0]) - 1)
    return np.where(rarity[0][at] == shingles, rarity[1][at], 0)


def build_block(texts: list[tuple[tuple[str, ...], str | None]], window: int, rarity: tuple[np.ndarray, np.ndarray] | None) -> Block:
    words = _words([t for _, t in texts])
    hashes = words.hashes()
    text, first, size = _places(words, window)
    check, listed = np.zeros(len(first), U), {}
    for n in np.unique(size).tolist():
        own = np.flatnonzero(size == n)
        check[own] = windows(hashes, n)[first[own]]
        k, shingles = _shingles_of(hashes, first[own], n)
        order = np.lexsort((shingles, _rank(rarity, shingles)))
        rarest = order[:, 0]  # of equal shingles the first
        listed.setdefault(k, []).append((shingles[np.arange(len(own)), rarest], own, rarest))
    out = Block([ids for ids, _ in texts], words.data, words.start, words.end, text, first, size, check)
    for k, parts in listed.items():
        h, w, offset = (np.concatenate(x) for x in zip(*parts))
        order = np.lexsort((offset, w, h))
        distinct, begin = np.unique(h[order], return_index=True)
        out.by_size[k] = (distinct, np.append(begin, len(h)), w[order], offset[order], _filter(distinct))
    return out


def _filter(hashes: np.ndarray) -> np.ndarray:
    out = np.zeros(1 << 20, bool)
    out[hashes & U(0xFFFFF)] = True
    return out


def _listed(hashes: np.ndarray, table: np.ndarray, sieve: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(indices of hashes that are in the sorted table, their places there)."""
    maybe = np.flatnonzero(sieve[hashes & U(0xFFFFF)])
    place = np.minimum(np.searchsorted(table, hashes[maybe]), len(table) - 1)
    found = table[place] == hashes[maybe]
    return maybe[found], place[found]


def probe(words: Words, hashes: np.ndarray, block: Block) -> tuple[np.ndarray, np.ndarray]:
    """(first words of verified windows, their windows)."""
    where, which = [], []
    room = words.room()
    row = words.row_of_word()
    for k, (table, first, window, offset, sieve) in block.by_size.items():
        shingles = windows(hashes, k)
        at, place = _listed(shingles, table, sieve)
        fits = room[at] >= k
        at, place = at[fits], place[fits]
        many = first[place + 1] - first[place]
        entry = np.repeat(first[place] - np.cumsum(many) + many, many) + np.arange(int(many.sum()))
        at = np.repeat(at, many)
        w, begin = window[entry], at - offset[entry]
        inside = begin >= words.first[:-1][row[at]]
        w, begin = w[inside], begin[inside]
        inside = block.size[w] <= room[begin]
        w, begin = w[inside], begin[inside]
        for n in np.unique(block.size[w]):
            own = block.size[w] == n
            b, v = begin[own], w[own]
            same = windows(hashes, int(n))[b] == block.check[v] if len(b) else np.zeros(0, bool)
            where.append(b[same])
            which.append(v[same])
    if not where:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    begin, w = np.concatenate(where), np.concatenate(which)
    exact = np.fromiter((_equal(words, int(b), block, int(v)) for b, v in zip(begin, w)), bool, len(begin))
    return begin[exact], w[exact]


def _equal(words: Words, begin: int, block: Block, w: int) -> bool:
    s = block.first[w]
    return all(words.word(begin + j) == block.word(s + j) for j in range(block.size[w]))


def _judge(shared, with_text: bool):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = shared.value
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"), ALNUM, lower=True)
                edge = np.zeros(len(words) + 1, np.int32)
                begin, w = probe(words, words.hashes(), block)
                np.add.at(edge, begin, 1)
                np.add.at(edge, begin + block.size[w], -1)
                found: dict[int, set[str]] = {}
                for r, t in set(zip(words.row_of_word()[begin].tolist(), block.text[w].tolist())):
                    found.setdefault(r, set()).update(block.ids[t])
                hit = np.cumsum(edge[:-1]) > 0
                n_hit = np.diff(np.concatenate([[0], np.cumsum(hit)])[words.first]) if words.rows else np.zeros(0, np.int64)
                yield pa.record_batch({
                    "doc_id": part.column("doc_id"), **({"text": part.column("text")} if with_text else {}), "n_words": words.count.astype(np.int64), "n_hit": n_hit.astype(np.int64),
                    "items": pa.array([sorted(found.get(r, ())) for r in range(words.rows)], pa.list_(pa.string())), **({"rest": part.column("rest")} if "rest" in part.schema.names else {}),
                })

    return run


def _count(tables: dict[int, np.ndarray]):
    """Occurrences of the shingles of a broadcast benchmark."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {k: np.zeros(len(t), np.int64) for k, t in tables.items()}
        sieve = {k: _filter(t) for k, t in tables.items()}
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"), ALNUM, lower=True)
                hashes = words.hashes()
                for k, table in tables.items():
                    at, place = _listed(windows(hashes, k), table, sieve[k])
                    total[k] += np.bincount(place[words.room()[at] >= k], minlength=len(table))
        for k, t in tables.items():
            some = np.flatnonzero(total[k])
            yield pa.record_batch({"shingle": t[some].view(np.int64), "n": total[k][some]})

    return run


def shingle_rarity(docs: DataFrame, texts: list[str | None], window: int) -> tuple[np.ndarray, np.ndarray]:
    """How often each of the texts' shingles occurs in the whole corpus: (sorted hashes, counts)."""
    words = _words(texts)
    hashes = words.hashes()
    _, first, size = _places(words, window)
    tables: dict[int, np.ndarray] = {}
    for n in np.unique(size).tolist():
        k, shingles = _shingles_of(hashes, first[size == n], n)
        tables[k] = np.union1d(tables.get(k, np.zeros(0, U)), shingles)
    if not tables:
        return np.zeros(0, U), np.zeros(0, np.int64)
    counts = docs.select("text").mapInArrow(_count(tables), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    got = counts.toArrow()  # at most one row for each shingle of a benchmark that may be broadcast
    h = got.column("shingle").to_numpy().view(U)
    order = np.argsort(h)
    return h[order], got.column("n").to_numpy()[order]


def find_contamination(docs: DataFrame, benchmark: DataFrame, window: int = 10, broadcast_bytes: int = 4 << 20, with_text: bool = True, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text (if asked for), n_words, n_hit, the sorted ids of the items with a window in the document, and carried columns as a struct ``rest``."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select("doc_id", F.col("text").cast("string").alias("text"), *([F.struct(*carry).alias("rest")] if carry else []))
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = items.agg(F.coalesce(F.sum(F.octet_length("text") + F.octet_length("item_id") + 32), F.lit(0)).alias("n")).first().n
    if size > broadcast_bytes:
        return _by_shuffles(docs, items, window, with_text)
    ids: dict[str, set[str]] = {}
    for r in items.collect():  # of a checked size
        ids.setdefault(r.text, set()).add(r.item_id)
    texts = [(tuple(sorted(ids[t])), t) for t in sorted(ids)]
    rarity = shingle_rarity(docs, [t for _, t in texts], window)
    form = _schema(docs)
    return docs.mapInArrow(_judge(spark.sparkContext.broadcast(build_block(texts, window, rarity)), with_text), form if with_text else form.replace(" text string,", ""))


def _schema(docs: DataFrame) -> str:
    return f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, text string, n_words long, n_hit long, items array<string>" + (f", rest {docs.schema['rest'].dataType.simpleString()}" if "rest" in docs.columns else "")


# ---------------------------------------------------------------- benchmarks beyond the broadcast

def _joined(words: Words, a: int, b: int) -> str:
    return "\n".join(words.word(i).decode("utf-8", "replace") for i in range(a, b))


def _window_rows(window: int):
    """The shingles of each window of a text, with the window's words (no word holds a line break)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, limit=1 << 20):
                words = Words(part.column("text"), ALNUM, lower=True)
                hashes = words.hashes()
                text, first, size = _places(words, window)
                for n in np.unique(size).tolist():
                    own = np.flatnonzero(size == n)
                    k, shingles = _shingles_of(hashes, first[own], n)
                    m = shingles.shape[1]
                    yield pa.record_batch({
                        "source": part.column("source").take(pa.array(np.repeat(text[own], m))), "k": pa.array(np.full(len(own) * m, k, np.int32)), "shingle": shingles.ravel().view(np.int64),
                        "offset": pa.array(np.tile(np.arange(m, dtype=np.int32), len(own))), "size": pa.array(np.full(len(own) * m, n, np.int32)),
                        "words": pa.array([w for f in first[own].tolist() for w in [_joined(words, f, f + n)] * m], pa.string()),
                    })

    return run


def _sieve(spark, shingles: DataFrame):
    """A broadcast bitmap of shingles, 2**SIEVE_BITS bits whatever their number."""
    low = F.col("shingle").bitwiseAND(F.lit((1 << SIEVE_BITS) - 1)) + 1  # buckets start at 1
    rows = shingles.select(low.alias("v")).groupBy(F.bitmap_bucket_number("v").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("v")).alias("bits")).collect()  # at most 2**12 buckets of 4 KB
    bits = np.zeros(1 << (SIEVE_BITS - 3), np.uint8)
    for r in rows:
        own = np.frombuffer(bytes(r.bits), np.uint8)
        bits[(r.bucket - 1) << 12:r.bucket << 12] = own[:1 << 12]
    return spark.sparkContext.broadcast(bits)


def _passes(bits: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    v = (hashes & U((1 << SIEVE_BITS) - 1)).astype(np.int64)
    return np.flatnonzero((bits[v >> 3] >> (v & 7).astype(np.uint8)) & 1)


def _counts_through(sieve):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        n = 0

        def flush():
            h, c = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            return pa.record_batch({"shingle": h.view(np.int64), "n": c.astype(np.int64)})

        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"), ALNUM, lower=True)
                hashes, room = words.hashes(), words.room()
                for k in range(1, SHINGLE + 1):
                    h = windows(hashes, k)
                    at = _passes(sieve.value, h)
                    held.append(h[at[room[at] >= k]])
                    n += len(held[-1])
            if n > FLUSH:
                yield flush()
                n = 0
        if held:
            yield flush()

    return run


def _contexts(sieve, window: int):
    """Places of shingles that pass the bitmap, with the words that any window over them could have."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                words = Words(part.column("text"), ALNUM, lower=True)
                hashes, room, place, row = words.hashes(), words.room(), words.position(), words.row_of_word()
                for k in range(1, SHINGLE + 1):
                    h = windows(hashes, k)
                    at = _passes(sieve.value, h)
                    at = at[room[at] >= k]
                    lead, ahead = np.minimum(place[at], window - k), np.minimum(room[at], window)
                    yield pa.record_batch({
                        "digest": part.column("digest").take(pa.array(row[at])), "k": pa.array(np.full(len(at), k, np.int32)), "shingle": h[at].view(np.int64), "at": place[at].astype(np.int64),
                        "lead": lead.astype(np.int32), "around": pa.array([_joined(words, i - l, i + r) for i, l, r in zip(at.tolist(), lead.tolist(), ahead.tolist())], pa.string()),
                    })

    return run


def _by_shuffles(docs: DataFrame, items: DataFrame, window: int, with_text: bool) -> DataFrame:
    """The way for a benchmark beyond the broadcast limit: two looks at the documents whatever its size."""
    spark = docs.sparkSession
    items = items.withColumn("source", F.sha2("text", 256))
    texts = items.groupBy("source").agg(F.first("text").alias("text"))
    rows = written(spark, texts.select("source", "text").mapInArrow(_window_rows(window), "source string, k int, shingle long, offset int, size int, words string"), "windows")
    rows = rows.groupBy("k", "shingle", "offset", "size", "words").agg(F.collect_set("source").alias("sources"))  # equal windows are one
    counts = docs.select("text").mapInArrow(_counts_through(_sieve(spark, rows)), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    ranked = rows.join(counts, "shingle", "left").groupBy("words").agg(F.min(F.struct(F.coalesce("n", F.lit(0)), "shingle", "offset")).alias("best"), F.max(F.struct("k", "size", "sources")).alias("w"))
    listed = written(spark, ranked.select("w.k", "best.shingle", "best.offset", "w.size", "words", "w.sources"), "listed")
    keyed = docs.withColumn("digest", F.sha2(F.coalesce("text", F.lit("")), 256))
    near = keyed.select("digest", "text").mapInArrow(_contexts(_sieve(spark, listed), window), "digest string, k int, shingle long, at long, lead int, around string")
    own = F.array_join(F.slice(F.split("around", "\n"), F.col("lead") - F.col("offset") + 1, F.col("size")), "\n")
    spans = near.join(listed, ["k", "shingle"]).where("lead >= offset").where(own == F.col("words")).select("digest", (F.col("at") - F.col("offset")).alias("at"), F.col("size").alias("n"), "sources").distinct()
    spans = written(spark, spans, "spans")
    hits = spans.select("digest", F.explode(F.sequence("at", F.col("at") + F.col("n") - 1)).alias("word")).groupBy("digest").agg(F.count_distinct("word").alias("n_hit"))
    ids = spans.select("digest", F.explode("sources").alias("source")).distinct().join(items.select("source", "item_id").distinct(), "source")
    found = ids.groupBy("digest").agg(F.array_sort(F.collect_set("item_id")).alias("items")).join(hits, "digest")
    more = ["rest"] if "rest" in docs.columns else []
    form = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, text string, digest string, n_words long" + "".join(f", rest {docs.schema['rest'].dataType.simpleString()}" for _ in more)
    out = keyed.mapInArrow(_word_counts, form).join(found, "digest", "left")
    return out.select("doc_id", *(["text"] if with_text else []), "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"), *more)


@lean
def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch):
            yield pa.record_batch({"doc_id": part.column("doc_id"), "text": part.column("text"), "digest": part.column("digest"), "n_words": Words(part.column("text"), ALNUM, lower=True).count.astype(np.int64), **({"rest": part.column("rest")} if "rest" in part.schema.names else {})})


def without_text(found: DataFrame) -> DataFrame:
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op10_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    return without_text(find_contamination(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), with_text=False))
