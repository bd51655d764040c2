"""Set-similarity join of documents on word n-grams, with a prefix tree for each block.

A document is the set of its distinct n-word shingles as 64-bit hashes, in one global
(ascending) order. Two documents link when ``Q * |x & y| >= P * |x | y|``.

Blocking loses no link. Sizes are put in classes; in a class whose largest size is H, linked
sets differ in at most d = (Q-P) * 2H / (Q+P) hashes. The hash range is cut in d + s equal
segments, so linked sets agree on at least s whole segments. Segments are ranked by what
they hold (most hashes first), a rank on which agreeing segments agree too; so the s - 1
lowest of each set can be left out, and each set is sent under its d + 1 best segments,
whose equality says far more than one common shingle. A set is also sent to the next
class if a larger partner could be there.

Equal segments give candidate stars (smallest id to the others; each map task sends
one row of a segment and turns the others into edges itself), the components of the
candidate graph are the blocks, and a block's sets meet in one task, where a trie for each
known cluster is searched: partial overlaps are shared along the path, subtrees
are left when the hashes that remain on either side cannot reach the bound, and a set is not
compared with members of its own cluster again.

Equal sets of a block are one set with many members, linked to the smallest of them, before any set is dealt.

Chance agreements can chain many sets into one block. A block of over ``block_rows`` sets is
first taken apart by parity bitmaps of about one bit a hash: the bits in which two bitmaps
differ never outnumber the hashes in which their sets differ, so pairs over the bound are
no links, and the components of what remains replace the block. Only sets of the same or
adjacent size bins meet there.

A crowded bin, and a block that stays large, is met in two steps (``_meet``). First its sets are dealt in chunks, and some of
them, the leaders, go to every chunk: copies of one text are joined through them. What is left outside the largest
cluster then meets every chunk. For groups of near copies this is linear in their number; sets of different
clusters are always compared, so all of this is exact.

Defined results: null text or no words: an empty set that links with nothing; fewer words
than n: the whole sequence is the one shingle; rows that repeat a doc_id are one node with
the links of each; null doc_id links with nothing and gets a null component; further
columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.graph import components, spanning_stars
from vertimine.llm.textkit import U, Words, drop, group_starts, lean, mix, ship, slices, sort_rows, whole_groups, windows, written

FLUSH_ROWS = 2_000_000


def shingle_sets(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(distinct shingle hashes of all rows, ascending in each row; first index of each row)."""
    hashes = words.hashes()
    row = words.row_of_word()
    parts, rows = [], []
    if len(words) >= n:
        h = windows(hashes, n)
        at = np.flatnonzero(words.room()[:len(h)] >= n)
        parts.append(h[at])
        rows.append(row[at])
    for k in range(1, n):
        at = words.first[:-1][words.count == k]
        if len(at):
            h = windows(hashes, k)[at]
            parts.append(mix(h + U(k)))
            rows.append(row[at])
    if not parts:
        return np.zeros(0, U), np.zeros(words.rows + 1, np.int64)
    h, r = np.concatenate(parts), np.concatenate(rows)
    order = np.argsort(r, kind="stable")
    h, r = h[order], r[order]
    h = sort_rows(h, np.searchsorted(r, np.arange(words.rows + 1)))
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
    h, r = h[new], r[new]
    return h, np.searchsorted(r, np.arange(words.rows + 1))


class Scheme:
    """Size classes and segment counts for a similarity of at least P/Q."""

    def __init__(self, similarity: float | str | Fraction):
        f = Fraction(str(similarity))
        self.p, self.q = f.numerator, f.denominator
        self.tops = [0]

    def top(self, size: int) -> None:
        while self.tops[-1] < size:
            low = self.tops[-1] + 1
            self.tops.append(max(low, low * 14 // 10))

    def class_of(self, size: np.ndarray) -> np.ndarray:
        self.top(int(size.max(initial=1)))
        return np.searchsorted(np.array(self.tops), size)

    def partner_class(self, size: np.ndarray) -> np.ndarray:
        """Class of the largest set that can link with one of this size."""
        return self.class_of(size * self.q // self.p)

    def segments(self, c: int) -> tuple[int, int]:
        """(segments in class c, those that are sent)."""
        d = (self.q - self.p) * 2 * self.tops[c] // (self.q + self.p)
        return d + max(1, -(-d // 3)), d + 1

    def bin_of(self, size: np.ndarray) -> np.ndarray:
        """Bins so wide that linked sizes are in the same or in adjacent ones."""
        return np.floor(np.log(np.maximum(size, 1)) / np.log(self.q / self.p * (1 + 1e-9))).astype(np.int32)

    def needed(self, a: int, b: int) -> int:
        return -(-self.p * (a + b) // (self.p + self.q))


def segment_keys(scheme: Scheme, h: np.ndarray, first: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, their keys as a matrix) for each class."""
    size = np.diff(first)
    total = np.empty(len(h) + 1, U)
    total[0] = 0
    np.cumsum(mix(h ^ U(0x5851F42D4C957F2D)), out=total[1:])
    own, last = scheme.class_of(size), scheme.partner_class(size)
    for c in range(1, int(last.max(initial=0)) + 1):
        rows = np.flatnonzero((own <= c) & (last >= c) & (size > 0))
        m, sent = scheme.segments(c)
        for some in np.array_split(rows, max(1, len(rows) * m >> 18)):
            if not len(some):
                continue
            length = size[some]
            index = np.repeat(first[some] - np.cumsum(length) + length, length) + np.arange(int(length.sum()))
            segment = ((h[index] >> U(32)) * U(m)) >> U(32)
            cell = np.repeat(np.arange(len(some)), length) * m + segment.astype(np.int64)
            count = np.bincount(cell, minlength=len(some) * m).reshape(len(some), m)
            end = first[some][:, None] + np.cumsum(count, axis=1)
            digest = mix((total[end] - total[end - count]) + (np.arange(m, dtype=U) * U(0x9E3779B97F4A7C15))[None, :] + mix(np.array([c], U)))
            if sent < m:  # more hashes first, then a fixed order of contents
                rank = (np.minimum(count, 0x7FFF).astype(U) << U(48)) | (digest >> U(16))
                take = np.argpartition(rank, m - sent, axis=1)[:, m - sent:]
                digest = np.take_along_axis(digest, take, axis=1)
            yield some, digest


def _emit(n: int, similarity: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scheme = Scheme(similarity)
        keys, docs, held = [], [], 0

        def flush() -> pa.RecordBatch:
            k, doc = np.concatenate(keys), np.concatenate(docs)
            keys.clear()
            docs.clear()
            order = np.argsort(k)
            k = k[order]
            doc = doc[order]
            del order  # arrays of a whole flush go as soon as they have served
            first = group_starts({"k": k}, ["k"])
            least = np.minimum.reduceat(doc, first)
            lead = np.repeat(least, np.diff(first, append=len(k)))
            later = doc > lead
            pairs = np.unique(np.stack([lead[later], doc[later]], axis=1), axis=0)
            del doc, lead, later
            spread = mix(pairs[:, 0].astype(U) * U(3) ^ mix(pairs[:, 1].astype(U)))
            return pa.record_batch({"k": np.concatenate([k[first], spread]).view(np.int64), "a": np.concatenate([least, pairs[:, 0]]), "b": np.concatenate([least, pairs[:, 1]])})

        for batch in batches:
            for part in slices(batch):
                h, first = shingle_sets(Words(part.column("text"), lower=True), n)
                ids = part.column("doc_id").to_numpy(zero_copy_only=False)
                for rows, k in segment_keys(scheme, h, first):
                    keys.append(k.ravel())
                    docs.append(np.repeat(ids[rows], k.shape[1]))
                    held += k.size
                if held >= FLUSH_ROWS:
                    yield flush()
                    held = 0
        if held:
            yield flush()

    return run


@lean
def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges from the smallest id under a key to the others, and those that map tasks had found, as stars that join as much in each flush."""
    for got in whole_groups(batches, ["k"]):
        first = group_starts(got, ["k"])
        lead = np.repeat(got["a"][first], np.diff(first, append=len(got["k"])))
        ready = got["a"] != got["b"]
        star = ~ready & (got["a"] != lead)
        pairs = np.stack([np.concatenate([got["a"][ready], lead[star]]), np.concatenate([got["b"][ready], got["b"][star]])], axis=1)
        if len(pairs):
            b, a = spanning_stars(pairs)
            yield pa.record_batch({"a": a[a != b], "b": b[a != b]})


class Trie:
    """Path-compressed prefix tree of ascending hash arrays. ``under`` has a bit for each set below a node."""

    __slots__ = ("run", "below", "leaf", "least", "most", "under")

    def __init__(self, run: np.ndarray, size: int):
        self.run, self.below, self.leaf, self.least, self.most, self.under = run, {}, False, size, size, 0

    def insert(self, x: np.ndarray, size: int, bit: int) -> None:
        node = self
        while True:
            before = node.least, node.most, node.under
            node.under |= bit
            node.least, node.most = min(node.least, size), max(node.most, size)
            n = min(len(node.run), len(x))
            other = np.flatnonzero(node.run[:n] != x[:n])
            same = int(other[0]) if len(other) else n
            if same < len(node.run):  # split: what the node held moves below the common part
                rest = Trie(node.run[same:], size)
                rest.below, rest.leaf, (rest.least, rest.most, rest.under) = node.below, node.leaf, before
                node.run, node.below, node.leaf = node.run[:same], {int(rest.run[0]): rest}, False
            x = x[same:]
            if not len(x):
                node.leaf = True
                return
            child = node.below.get(int(x[0]))
            if child is None:
                leaf = Trie(x, size)
                leaf.leaf, leaf.under = True, bit
                node.below[int(x[0])] = leaf
                return
            node = child

    def finds(self, x: np.ndarray, scheme: Scheme, wanted: int) -> bool:
        """Whether one of the wanted sets links with x."""
        a = len(x)
        stack = [(self, 0, 0)]
        while stack:
            node, depth, common = stack.pop()
            if not node.under & wanted or node.most * scheme.q < a * scheme.p or a * scheme.q < node.least * scheme.p:
                continue
            need = scheme.needed(a, node.least)
            if len(node.run):
                place = np.searchsorted(x, node.run)
                place[place == a] = a - 1
                common += int((x[place] == node.run).sum())
                depth += len(node.run)
                at = int(np.searchsorted(x, node.run[-1], side="right"))
            else:
                at = 0
            if common + min(a - at, node.most - depth) < need:
                continue
            if node.leaf and common >= scheme.needed(a, depth):
                return True
            stack.extend((child, depth, common) for child in node.below.values())
        return False


def bitmaps(h: np.ndarray, size: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(parity bitmaps of consecutive sets, packed one after another; first bit of each)."""
    start = np.concatenate([[0], np.cumsum(bits)])
    row = np.repeat(np.arange(len(size)), size)
    cell = start[:-1][row] + (h & (bits[row] - 1).astype(U)).astype(np.int64)
    return np.packbits((np.bincount(cell, minlength=int(start[-1])) & 1).astype(np.uint8)), start


def link_block(sets: list[np.ndarray], owners: list[int], scheme: Scheme, labels: list[int] | None = None) -> list[tuple[int, int]]:
    """Owner pairs that join the clusters of linked sets (enough links for the components, not all).

    Each cluster has a trie. The bitmap bound tells which clusters a set has to be looked up in. Sets of equal
    label are known to be joined and are not compared."""
    out: list[tuple[int, int]] = []
    seen: dict[bytes, int] = {}
    kept: list[int] = []
    for i in sorted(range(len(sets)), key=lambda i: (owners[i], len(sets[i]))):
        same = seen.setdefault(sets[i].tobytes(), i)
        if same == i:
            kept.append(i)
        elif owners[same] != owners[i]:
            out.append((owners[same], owners[i]))
    size = np.array([len(sets[i]) for i in kept], np.int64)
    width = 1 << max(8, int(np.ceil(np.log2(max(1, size.max(initial=1))))))
    step = max(1, (1 << 26) // width)  # bitmaps are made for some sets at a time
    maps = np.concatenate([bitmaps(np.concatenate([sets[i] for i in kept[k:k + step]]), size[k:k + step], np.full(len(kept[k:k + step]), width))[0].reshape(-1, width // 8).view(U) for k in range(0, len(kept), step)])
    cluster = np.arange(len(kept))
    tries: dict[int, Trie] = {}
    members: dict[int, list[int]] = {}
    labelled: dict[int, int] = {}  # label -> first set that has it
    for i, own in enumerate(kept):
        x, n = sets[own], size[i]
        first = labelled.setdefault(labels[own], i) if labels else i
        known = -1 if first == i else int(cluster[first])
        fit = np.flatnonzero((size[:i] * scheme.q >= n * scheme.p) & (n * scheme.q >= size[:i] * scheme.p) & (cluster[:i] != known))
        near: dict[int, int] = {}
        for some in np.array_split(fit, len(fit) // 4096 + 1):
            differ = np.bitwise_count(maps[some] ^ maps[i]).sum(axis=1, dtype=np.int64)
            some = some[differ * (scheme.q + scheme.p) <= (scheme.q - scheme.p) * (size[some] + n)]
            for c in np.unique(cluster[some]).tolist():
                flags = np.zeros(i, bool)
                flags[some[cluster[some] == c]] = True
                near[c] = near.get(c, 0) | int.from_bytes(np.packbits(flags, bitorder="little").tobytes(), "little")
        linked = [c for c, wanted in near.items() if tries[c].finds(x, scheme, wanted)]
        out += [(owners[kept[members[c][0]]], owners[own]) for c in linked]
        if known >= 0:
            linked.append(known)
        if not linked:
            tries[i], members[i] = Trie(np.zeros(0, U), int(n)), []
            linked = [i]
        home = max(linked, key=lambda c: len(members[c]))
        for c in linked:
            if c != home:
                for j in members[c]:
                    tries[home].insert(sets[kept[j]], int(size[j]), 1 << j)
                members[home] += members.pop(c)
                del tries[c]
                cluster[cluster == c] = home
        tries[home].insert(x, int(n), 1 << i)
        members[home].append(i)
        cluster[i] = home
    return [(a, b) for a, b in out if a != b]


def _sets(n: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                h, first = shingle_sets(Words(part.column("text"), lower=True), n)
                yield pa.record_batch({
                    "block": part.column("block"), "doc": part.column("doc_id"),
                    "tokens": pa.array([h[a:b].tobytes() for a, b in zip(first[:-1], first[1:])], pa.binary()),
                })

    return run


def _verify(similarity: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scheme = Scheme(similarity)
        for got in whole_groups(batches, ["block", "pair"]):
            first = group_starts(got, ["block", "pair"])
            found: list[tuple[int, int]] = []
            for s, e in zip(first, [*first[1:], len(got["doc"])]):
                sets = [np.frombuffer(x, U) for x in got["tokens"][s:e]]
                found += link_block(sets, got["doc"][s:e].tolist(), scheme, got["label"][s:e].tolist())
            if found:
                a, b = zip(*found)
                yield pa.record_batch({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def candidate_edges(docs: DataFrame, n: int, similarity: str) -> DataFrame:
    rows = docs.where("doc_id is not null").select("doc_id", "text").mapInArrow(_emit(n, similarity), "k long, a long, b long")
    return rows.repartition("k").sortWithinPartitions("k", "a").mapInArrow(_stars, "a long, b long")


def _profile(n: int):
    """Set size, digest of the set, and parity bitmap of each row."""
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                h, first = shingle_sets(Words(part.column("text"), lower=True), n)
                size = np.diff(first)
                bits = np.left_shift(1, np.maximum(np.ceil(np.log2(np.maximum(size, 1))), 8).astype(np.int64)) * (size > 0)
                packed, start = bitmaps(h, size, bits)
                yield pa.record_batch({
                    "doc_id": part.column("doc_id"), "n_shingles": size.astype(np.int64),
                    "digest": pa.array([hashlib.blake2b(h[a:b], digest_size=16).digest() for a, b in zip(first[:-1], first[1:])], pa.binary()),
                    "bitmap": pa.array([packed[a // 8:b // 8].tobytes() for a, b in zip(start[:-1], start[1:])], pa.binary()),
                })

    return run


def _bins(similarity: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scheme = Scheme(similarity)
        for b in batches:
            home = scheme.bin_of(b.column("n_shingles").to_numpy())
            for up in (0, 1):
                yield pa.record_batch({"block": b.column("block"), "bin": home + np.int32(up), "guest": pa.array(np.full(b.num_rows, bool(up))), "doc": b.column("doc_id"), "n": b.column("n_shingles"), "bitmap": b.column("bitmap")})

    return run


def _fold(maps: list[bytes]) -> np.ndarray:
    """Bitmaps of powers of two as rows of equal width."""
    least = min(len(x) for x in maps)
    out = np.zeros((len(maps), least), np.uint8)
    for i, x in enumerate(maps):
        out[i] = np.bitwise_xor.reduce(np.frombuffer(x, np.uint8).reshape(-1, least), axis=0)
    return out.view(U)


def _close(similarity: str):
    """Edges that join sets whose bitmaps allow a link, enough of them for the components."""
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scheme = Scheme(similarity)
        keys = ["block", "bin", "pair"]
        for got in whole_groups(batches, keys):
            first = group_starts(got, keys)
            out: list[tuple[int, int]] = []
            for s, e in zip(first, [*first[1:], len(got["doc"])]):
                doc, n, guest = got["doc"][s:e], got["n"][s:e], got["guest"][s:e]
                if guest.all():
                    continue
                maps = _fold(list(got["bitmap"][s:e]))
                root = np.unique(got["label"][s:e], return_inverse=True)[1]
                for i in np.flatnonzero(~guest):
                    other = np.flatnonzero(root != root[i])
                    other = other[(guest[other] | (other < i)) & (n[other] * scheme.q >= n[i] * scheme.p) & (n[i] * scheme.q >= n[other] * scheme.p)]
                    for some in np.array_split(other, len(other) // 4096 + 1):
                        differ = np.bitwise_count(maps[some] ^ maps[i]).sum(axis=1, dtype=np.int64)
                        for j in some[differ * (scheme.q + scheme.p) <= (scheme.q - scheme.p) * (n[some] + n[i])]:
                            if root[j] != root[i]:
                                out.append((int(doc[j]), int(doc[i])))
                                root[root == root[j]] = root[i]
            if out:
                a, b = zip(*out)
                yield pa.record_batch({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def tasks(spark) -> int:
    """A fixed number of partitions, for work whose cost isn't in its bytes: adaptive execution would join them."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


LEADERS = 64


def _meet(rows: DataFrame, keys: list[str], block_rows: int, compare) -> DataFrame:
    """(a, b) that join all rows of a group of equal ``keys`` whose sets ``compare`` finds close; rows (a written table) have ``doc``.

    compare gets rows with ``pair`` (rows of equal keys and pair meet in one task) and ``label`` (equal ones are joined already)."""
    spark = rows.sparkSession
    sizes = written(spark, rows.groupBy(*keys).count(), "sizes")
    most = sizes.agg(F.max("count")).first()[0] or 0
    own = F.col("doc").alias("label")
    if most <= block_rows:
        return compare(rows.select("*", F.lit(0).cast("long").alias("pair"), own))
    chunks = F.ceil(F.col("count") / F.lit(block_rows))
    held = rows.join(sizes, keys).withColumn("n_chunks", chunks).withColumn("chunk", F.pmod(F.xxhash64("doc"), F.col("n_chunks")))
    leads = (F.col("n_chunks") > 1) & (F.pmod(F.xxhash64("doc", F.lit("leader")), F.greatest(F.lit(1), F.floor(F.col("count") / F.lit(LEADERS)))) == 0)
    everywhere = F.when(leads, F.sequence(F.lit(0).cast("long"), F.col("n_chunks") - 1)).otherwise(F.array("chunk"))
    names = rows.columns
    first = written(spark, compare(held.select(*names, F.explode(everywhere).alias("pair"), own)), "links")
    joined = written(spark, components(first).select(F.col("node").alias("doc"), "component"), "labels")
    stars = joined.select(F.col("doc").alias("a"), F.col("component").alias("b"))  # joins what first joins, and needs no more rounds
    large = held.where("n_chunks > 1").join(joined, "doc", "left").withColumn("label", F.coalesce("component", "doc")).select(*names, "n_chunks", "chunk", "label")
    of = large.groupBy(*keys, "label").agg(F.count("*").alias("n")).groupBy(*keys).agg(F.max_by("label", "n").alias("main"), F.sum("n").alias("all"), F.max("n").alias("n"))
    left = written(spark, of.where("n < all").select(*keys, "main", F.ceil((F.col("all") - F.col("n")) / F.lit(block_rows)).alias("n_rest")), "clusters")
    if left.isEmpty():
        return stars
    # pair r * (n_chunks + n_rest) + c: chunk r of what is outside the largest cluster meets chunk c of that cluster, or chunk c - n_chunks of its own kind
    apart = large.join(left, keys).withColumn("rest", F.col("label") != F.col("main")).withColumn("r", F.pmod(F.xxhash64("doc"), F.col("n_rest")))
    width = F.col("n_chunks") + F.col("n_rest")
    in_main = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_rest") - 1), lambda r: r * width + F.col("chunk"))
    beside = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_chunks") - 1), lambda c: F.col("r") * width + c)
    among = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_rest") - 1), lambda q: F.least(q, F.col("r")) * width + F.col("n_chunks") + F.greatest(q, F.col("r")))
    dealt = apart.select(*names, F.explode(F.when(F.col("rest"), F.concat(beside, among)).otherwise(in_main)).alias("pair"), "label")
    return stars.unionByName(compare(dealt))


def _take_apart(reps: DataFrame, profile: DataFrame, similarity: str, block_rows: int) -> DataFrame:
    """(doc, block) with the large blocks replaced by components under the bitmap bound."""
    spark = reps.sparkSession
    rows = reps.where(F.col("n_members") > block_rows).join(profile.select(F.col("doc_id").alias("doc"), "digest", "n_shingles", "bitmap"), ["doc", "digest"]).select(F.col("doc").alias("doc_id"), "block", "n_shingles", "bitmap").dropDuplicates(["doc_id", "block", "n_shingles", "bitmap"])
    binned = written(spark, rows.mapInArrow(_bins(similarity), "block long, bin int, guest boolean, doc long, n long, bitmap binary"), "bins")

    def close(dealt):
        return dealt.repartition(tasks(spark), "block", "bin", "pair").sortWithinPartitions("block", "bin", "pair", "guest", "doc").mapInArrow(_close(similarity), "a long, b long")

    smaller = components(_meet(binned, ["block", "bin"], block_rows, close)).select(F.col("node").alias("doc"), F.col("component").alias("block"))
    out = written(spark, reps.where(F.col("n_members") <= block_rows).select("doc", "block").unionByName(smaller).distinct(), "blocks")
    drop(binned)
    return out


def similar_components(docs: DataFrame, n: int = 3, similarity: str = "0.9", block_rows: int = 2000, profile: DataFrame | None = None) -> DataFrame:
    """(doc_id, component_id) of the documents that link with another."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    profile = set_profile(docs, n) if profile is None else profile
    found = components(candidate_edges(docs, n, similarity)).select(F.col("node").alias("doc"), F.col("component").alias("block"))
    sets = profile.where("n_shingles > 0").select(F.col("doc_id").alias("doc"), "digest")
    placed = written(spark, found.join(sets, "doc"), "placed")
    reps = written(spark, placed.groupBy("block", "digest").agg(F.min("doc").alias("doc")), "sets")
    copies = placed.join(reps.withColumnRenamed("doc", "a"), ["block", "digest"]).where("a != doc").select("a", F.col("doc").alias("b"))
    sizes = written(spark, reps.groupBy("block").agg(F.count("*").alias("n_members")), "sizes")
    reps = reps.join(sizes.where("n_members > 1"), "block")  # a block of one set is done
    most = sizes.agg(F.max("n_members")).first()[0] or 0
    alone = _take_apart(reps, profile, similarity, block_rows) if most > block_rows else reps.select("doc", "block").distinct()
    rows = docs.join(alone.withColumnRenamed("doc", "doc_id").hint("shuffle_hash"), "doc_id").select("doc_id", "text", "block").mapInArrow(_sets(n), "block long, doc long, tokens binary")

    def verify(dealt):
        return dealt.repartition(tasks(spark), "block", "pair").sortWithinPartitions("block", "pair", "doc").mapInArrow(_verify(similarity), "a long, b long")

    if most > block_rows:
        rows = written(spark, rows, "tokens")
        links = _meet(rows, ["block"], block_rows, verify)
    else:
        links = verify(rows.select("*", F.lit(0).cast("long").alias("pair"), F.col("doc").alias("label")))
    linked = components(links.unionByName(copies))
    if most > block_rows:
        drop(rows)
    return linked.select(F.col("node").alias("doc_id"), F.col("component").alias("component_id"))


def set_profile(docs: DataFrame, n: int) -> DataFrame:
    """doc_id, n_shingles, digest and bitmap of every row, as a written table."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return written(docs.sparkSession, rows.mapInArrow(_profile(n), "doc_id long, n_shingles long, digest binary, bitmap binary"), "profile")


def join_documents(docs: DataFrame, n: int = 3, similarity: str = "0.9") -> DataFrame:
    """doc_id, n_shingles and component_id (the smallest doc_id reachable by links) of every row."""
    ship(docs.sparkSession)
    profile = set_profile(docs, n)
    found = similar_components(docs, n, similarity, profile=profile)
    return profile.select("doc_id", "n_shingles").join(found, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def op9_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return join_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
