"""Document log-likelihood under a gated recurrent language model.

Vocabulary and counts come from all training documents. The end of a document and the most
frequent words (``HEAD``, or the vocabulary's size to the power ``GROWTH`` if that is more) are put in classes of equal
size. All other words seen at least twice fall in bands by their count (2**b <= c < 2**(b+1)); words seen
once share one pool with whatever was never seen. A gated recurrent unit with a
class-factored output softmax predicts the class, band or pool of the next token and, in a
class, the word; in a band and in the pool words have their relative frequency, and the
pool keeps the share for unseen words that the number of words seen once suggests. So the
probabilities over the vocabulary and one unseen event add up to one.

Training is truncated backpropagation through time in numpy: documents are laid end
to end in parallel lanes, gradients stop at window borders, the state is carried over them and
reset at a document's end. All training documents are dealt to shards of about ``SHARD_TOKENS`` tokens;
a longer document is cut in pieces, which start from the state that the text before them leaves. A first
model is fitted on one shard; then every shard is trained in its own task from there, and the weights are
averaged by tokens in a tree, ``ROUNDS`` times. Tokens are counted: a round that missed one is an error.

Before that, documents become token ids. The ``KNOWN`` most frequent words are broadcast to save shuffles; each
other word's count, which alone decides its band, comes from a join on the word, one row for each such word
of a document, so results do not depend on what is broadcast. A word that is frequent in training is in the
broadcast, and both sides of the join are plain exchanges, so that adaptive execution can split a word that
only held-out documents repeat.

Scoring keeps one state for each lane and carries it across windows until the document ends,
so the likelihood is that of the complete text.

Defined results: null text is empty (its one token is the end); null doc_id counts as a training
document (its remainder is unknown); repeated rows get equal scores; with no training
documents N is 0 and all scores are those of a model that knows no word; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import math
from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import NON_BLANK, Words, at_most, drop, ship, slices, written

HEAD, GROWTH, CLASS_SIZE, HIDDEN = 1023, 0.4, 32, 16
BANDS = 48
RARE = (1 << 16) - 1  # in place of an id: a word to be joined with its count
KNOWN = 150_000
HELD = 1_000_000  # counts of words that a counting task holds
FOUND = {"word": pa.array([], pa.binary()), "c": pa.array([], pa.int64())}
SHARD_TOKENS, ROUNDS, FAN = 1_000_000, 1, 32
LANES, WINDOW, TRAIN_LANES, TRAIN_WINDOW, TRAIN_STEPS = 384, 48, 256, 20, 300
END = " end"  # no word holds a blank
f32 = np.float32
LOG10 = math.log(10)


def _is_held_out(column: str = "doc_id"):
    return F.coalesce(F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(10)) == 0, F.lit(False))


# ---------------------------------------------------------------- counts

def _words(column: pa.Array) -> tuple[Words, np.ndarray, pa.Array]:
    """The tokens of a text column without ends: spans, each token's place in the array of different words, that array."""
    words = Words(column, lower=True)
    border = np.zeros(len(words) + 1, np.int32)
    np.cumsum(words.end - words.start, out=border[1:])
    bytes_ = pa.py_buffer(words.data[NON_BLANK[words.data]])
    found = pa.Array.from_buffers(pa.binary(), len(words), [None, pa.py_buffer(border), bytes_]).dictionary_encode()
    return words, found.indices.to_numpy(), found.dictionary


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[pa.Table] = []
    ends = 0

    def united():
        return pa.concat_tables(held).group_by("word").aggregate([("c", "sum")]).rename_columns(["word", "c"]) if held else pa.table(FOUND)

    for batch in batches:
        for part in slices(batch):
            _, place, distinct = _words(part.column("text"))
            held.append(pa.table({"word": distinct, "c": np.bincount(place, minlength=len(distinct))}))
            ends += part.num_rows
            if sum(map(len, held)) > HELD:
                held = [united()]
                if len(held[0]) > HELD // 2:
                    yield from held.pop().to_batches()
    if ends:
        held.append(pa.table({"word": pa.array([END.encode()], pa.binary()), "c": pa.array([ends], pa.int64())}))
    yield from united().to_batches()


def word_counts(docs: DataFrame) -> DataFrame:
    """(word: binary, c) over the training documents, ends of documents included."""
    return docs.where(~_is_held_out()).select("text").mapInArrow(_count, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


# ---------------------------------------------------------------- model

class Vocabulary:
    """What is broadcast of the counts: ids below ``n_head`` are head words, then the pool, then the bands.
    ``bands`` has each band's sum over all words seen at least twice, the head's too; without it ``top`` has all of them."""

    def __init__(self, top: list[tuple[bytes, int]], total: int, types: int, once: int, bands: dict[int, int] | None = None):
        end = END.encode()
        ends = next((c for w, c in top if w == end), 0)
        rest = [(w, c) for w, c in top if w != end]
        size = head_size(types)
        head, tail = [(end, ends), *rest[:size]], rest[size:]
        self.head_counts = [max(1, c) for _, c in head]
        self.n_head, self.total, self.types = len(head), total, types
        self.n_class = -(-self.n_head // CLASS_SIZE)
        self.kind = np.uint16 if self.n_head + BANDS < RARE else np.uint32
        if bands is None:
            bands = Counter()
            for _, c in tail:
                bands[band_of(c)] += c
        else:
            bands = Counter(bands)
            for _, c in head:
                if c > 1:
                    bands[band_of(c)] -= c
        self.pool = total - sum(c for _, c in head) - sum(bands.values())
        self.unseen = once / (self.pool + once) if once else 1.0
        self.bands = {0: max(1, self.pool), **{b: c for b, c in bands.items() if c}}
        self.n_bands = 1 + max(self.bands)
        self.n_out = self.n_class + self.n_bands
        self.index = {w: i for i, (w, _) in enumerate(head + tail)}
        count = np.array([c for _, c in head + tail], np.float64)
        self.ids = np.array([*range(self.n_head), *(self.n_head + band_of(c) for _, c in tail)], np.int32)
        self.log_count = np.log10(count + 0.1)
        self.inner = np.array([0.0] * self.n_head + [math.log10(c / bands[band_of(c)]) for _, c in tail])
        self.ends, self.denominator = ends, math.log10(total + 0.1 * (types + 1))

    def ids_of(self, words: list[bytes]) -> np.ndarray:
        at = self.places(words)
        return np.append(np.where(at < 0, self.n_head, self.ids[at]), 0)

    def places(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.index.get, words, repeat(-1)), np.int64, len(words))

    def rare(self, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and log10 shares, inside their band or the pool, of words outside the head by their counts."""
        band = np.where(counts > 1, np.frexp(counts.astype(np.float64))[1] - 1, 0)
        size = np.array([float(self.bands.get(b, 1)) for b in range(BANDS)])
        part = np.where(counts > 1, counts / size[band], np.where(counts > 0, (1 - self.unseen) / max(1, self.pool), self.unseen))
        return self.n_head + band, np.log10(part)


def head_size(types: int) -> int:
    return max(HEAD, round(types ** GROWTH))


def band_of(c: int) -> int:
    return c.bit_length() - 1


class Gru:
    """Weights and the forward step; inputs are token ids, so the input product is a row lookup."""

    NAMES = ("embed", "u", "bias", "out", "out_bias", "word", "word_bias")

    def __init__(self, n_in: int, n_out: int, n_class: int, seed: int = 7):
        r = np.random.default_rng(seed)
        h = HIDDEN
        self.n_in, self.n_out, self.n_class = n_in, n_out, n_class
        self.embed = (r.normal(size=(n_in, 3 * h)) * 0.1).astype(f32)
        self.u = (r.normal(size=(h, 3 * h)) / math.sqrt(h)).astype(f32)
        self.bias = np.zeros(3 * h, f32)
        self.out = (r.normal(size=(h, n_out)) * 0.1).astype(f32)
        self.out_bias = np.zeros(n_out, f32)
        self.word = (r.normal(size=(n_class, h, CLASS_SIZE)) * 0.1).astype(f32)
        self.word_bias = np.zeros((n_class, CLASS_SIZE), f32)

    def flat(self) -> np.ndarray:
        return np.concatenate([getattr(self, n).ravel() for n in self.NAMES])

    def load(self, flat: np.ndarray) -> Gru:
        at = 0
        for n in self.NAMES:
            a = getattr(self, n)
            setattr(self, n, flat[at:at + a.size].reshape(a.shape).astype(f32))
            at += a.size
        return self

    def view(self, flat: np.ndarray) -> Gru:
        """Weights that share the memory of ``flat``."""
        at = 0
        for n in self.NAMES:
            a = getattr(self, n)
            setattr(self, n, flat[at:at + a.size].reshape(a.shape))
            at += a.size
        return self

    def step(self, h: np.ndarray, x: np.ndarray):
        """Next state from state and input rows."""
        k = HIDDEN
        g = self.embed[x]
        g += self.bias
        hu = h @ self.u
        g[:, :2 * k] += hu[:, :2 * k]
        zr = g[:, :2 * k]
        zr *= f32(0.5)
        np.tanh(zr, out=zr)
        zr *= f32(0.5)
        zr += f32(0.5)
        z, r = zr[:, :k], zr[:, k:]
        n = np.tanh(g[:, 2 * k:] + r * hu[:, 2 * k:])
        return n + z * (h - n)

    def stepper(self):
        """``step`` for many calls: gates and candidate in arrays of their own; bias and halves are in the weights."""
        k, half, one = HIDDEN, f32(0.5), f32(1)
        rows = self.embed + self.bias
        rows_g, rows_n = rows[:, :2 * k] * half, rows[:, 2 * k:].copy()
        u_g, u_n = self.u[:, :2 * k] * half, self.u[:, 2 * k:] * half

        def step(h: np.ndarray, x: np.ndarray) -> np.ndarray:
            g = h @ u_g
            g += rows_g.take(x, axis=0)
            np.tanh(g, out=g)
            g += one  # twice the gates
            n = h @ u_n
            n *= g[:, k:]
            n += rows_n.take(x, axis=0)
            np.tanh(n, out=n)
            out = h - n
            out *= g[:, :k]
            out *= half
            out += n
            return out

        return step


def prior(vocabulary: Vocabulary, model: Gru) -> Gru:
    """Output biases at the corpus's class, band and word frequencies; unused outputs are shut."""
    total = max(1, vocabulary.total)
    out = np.full(vocabulary.n_out, -30.0)
    word = np.full((vocabulary.n_class, CLASS_SIZE), -30.0)
    for i, c in enumerate(vocabulary.head_counts):
        word[i // CLASS_SIZE, i % CLASS_SIZE] = math.log(c)
    for k in range(vocabulary.n_class):
        mine = sum(vocabulary.head_counts[k * CLASS_SIZE:(k + 1) * CLASS_SIZE])
        out[k] = math.log(mine / total)
        word[k] -= math.log(mine)
    for b, c in vocabulary.bands.items():
        out[vocabulary.n_class + b] = math.log(c / total)
    model.out_bias, model.word_bias = out.astype(f32), word.astype(f32)
    return model


def _sums_of_exp(x: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
    """exp in place and the sum of each row; moves rows by their largest value where one is near the end of the floats' range."""
    moved = None
    if x.size and (x.max() > 60 or x.min() < -80):
        moved = x.max(axis=1)
        x -= moved[:, None]
    np.exp(x, out=x)
    total = x @ np.ones(x.shape[1], f32)
    return total, moved


def _softmax(x: np.ndarray) -> np.ndarray:
    """In place."""
    x *= (f32(1) / _sums_of_exp(x)[0])[:, None]
    return x


def _log_sums(x: np.ndarray) -> np.ndarray:
    """log of the sum of exp of each row; x is overwritten."""
    total, moved = _sums_of_exp(x)
    return np.log(total) if moved is None else np.log(total) + moved


def _sorted_order(x: np.ndarray) -> np.ndarray:
    """Stable; numbers of two bytes are sorted by their digits."""
    return np.argsort(x.astype(np.uint16) if x.max(initial=0) < 1 << 16 else x, kind="stable")


def likelihood(model: Gru, states: np.ndarray, target: np.ndarray, n_head: int) -> np.ndarray:
    """log probability of class or band and, for head words, of the word in its class."""
    group = np.where(target < n_head, target // CLASS_SIZE, model.n_class + target - n_head)
    logits = states @ model.out
    logits += model.out_bias
    logp = logits[np.arange(len(target)), group]
    logp -= _log_sums(logits)
    logp = logp.astype(np.float64)
    inner = np.flatnonzero(target < n_head)
    order = inner[_sorted_order(group[inner])]
    cuts = np.searchsorted(group[order], np.arange(model.n_class + 1))
    own, x = states[order], np.empty((len(order), CLASS_SIZE), f32)
    for c, (p, q) in enumerate(zip(cuts, cuts[1:])):
        if q > p:
            np.add(own[p:q] @ model.word[c], model.word_bias[c], out=x[p:q])
    got = x[np.arange(len(order)), target[order] % CLASS_SIZE]
    logp[order] += got - _log_sums(x)
    return logp


def train(model: Gru, ids: np.ndarray, end_id: int, n_head: int, rate: float = 0.02, starts: dict[int, tuple[int, np.ndarray]] | None = None) -> Gru:
    """One pass of truncated backpropagation over a token stream in parallel lanes (Adam). ``starts`` has, by place in
    the stream, the token and the state before a piece that does not begin its document."""
    if not len(ids):
        return model
    lanes = min(TRAIN_LANES, max(1, len(ids) // (TRAIN_WINDOW * TRAIN_STEPS)))
    length = -(-len(ids) // lanes)
    before = np.concatenate([[end_id], ids[:-1]])
    carried = {}
    for place, (token, state) in (starts or {}).items():
        before[place] = token
        carried.setdefault(place % length, []).append((place // length, state))
    fill = np.full(lanes * length - len(ids), end_id)
    grid, source = (np.concatenate([x, fill]).reshape(lanes, length).T for x in (ids, before))
    live = (np.arange(lanes * length) < len(ids)).reshape(lanes, length).T
    k = HIDDEN
    weights = model.flat()
    model.view(weights)
    gradient, m, v, change = (np.zeros_like(weights) for _ in range(4))
    shadow = Gru.__new__(Gru)
    for name in model.NAMES:
        setattr(shadow, name, getattr(model, name))
    shadow.view(gradient)
    h = np.zeros((lanes, k), f32)
    for t, at in enumerate(range(0, length, TRAIN_WINDOW), 1):
        target, x, real = grid[at:at + TRAIN_WINDOW], source[at:at + TRAIN_WINDOW], live[at:at + TRAIN_WINDOW].ravel()
        span = len(x)
        keep = (x != end_id).astype(f32)[:, :, None]
        rows, half = model.embed + model.bias, f32(0.5)
        in_g, in_n = (rows[:, :2 * k] * half).take(x, axis=0), rows[:, 2 * k:].take(x, axis=0)  # gates and candidate lie apart
        u_g, u_n = model.u[:, :2 * k].copy(), model.u[:, 2 * k:].copy()
        half_g = u_g * half
        b, z_r, n, hu = np.empty((span, lanes, k), f32), np.empty((span, lanes, 2 * k), f32), np.empty((span, lanes, k), f32), np.empty((span, lanes, k), f32)
        states = np.empty((span, lanes, k), f32)
        for s in range(span):
            np.multiply(h, keep[s], out=b[s])  # a document's first token follows an end and an empty state
            for lane, state in carried.get(at + s, ()):
                b[s, lane] = state
            zr = np.matmul(b[s], half_g, out=z_r[s])
            zr += in_g[s]
            np.tanh(zr, out=zr)
            zr *= half
            zr += half
            own = np.multiply(zr[:, k:], np.matmul(b[s], u_n, out=hu[s]), out=n[s])
            own += in_n[s]
            np.tanh(own, out=own)
            h = np.subtract(b[s], own, out=states[s])
            h *= zr[:, :k]
            h += own
        y, flat = target.ravel(), states.reshape(-1, k)
        n_all = int(real.sum())
        group = np.where(y < n_head, y // CLASS_SIZE, model.n_class + y - n_head)
        d = flat @ model.out
        d += model.out_bias
        d = _softmax(d)
        d[np.arange(len(y)), group] -= 1
        if n_all < len(y):
            d[~real] = 0
        gradient[:] = 0
        ones = np.ones(len(y), f32)
        shadow.out[...], shadow.out_bias[...] = flat.T @ d, ones @ d
        ds = d @ model.out.T
        inner = np.flatnonzero((y < n_head) & real)
        inner = inner[_sorted_order(group[inner])]
        cuts = np.searchsorted(group[inner], np.arange(model.n_class + 1)).tolist()
        own, e = flat[inner], np.empty((len(inner), CLASS_SIZE), f32)
        used = [(c, p, q) for c, (p, q) in enumerate(zip(cuts, cuts[1:])) if q > p]
        for c, p, q in used:
            np.add(own[p:q] @ model.word[c], model.word_bias[c], out=e[p:q])
        e = _softmax(e)
        e[np.arange(len(inner)), y[inner] % CLASS_SIZE] -= 1
        back = np.empty_like(own)
        for c, p, q in used:
            shadow.word[c], shadow.word_bias[c] = own[p:q].T @ e[p:q], ones[:q - p] @ e[p:q]
            np.matmul(e[p:q], model.word[c].T, out=back[p:q])
        ds[inner] += back
        ds = ds.reshape(span, lanes, k)
        z, r = z_r[:, :, :k].copy(), z_r[:, :, k:].copy()
        to_n, to_z, to_r = (1 - z) * (1 - n * n), (b - n) * z * (1 - z), hu * r * (1 - r)
        d_g, d_n, d_u = np.empty((span, lanes, 2 * k), f32), np.empty((span, lanes, k), f32), np.empty((span, lanes, k), f32)
        carry, back_g, back_n = np.zeros((lanes, k), f32), u_g.T.copy(), u_n.T.copy()
        for s in range(span - 1, -1, -1):
            dh = carry
            dh += ds[s]
            dn = np.multiply(dh, to_n[s], out=d_n[s])
            np.multiply(dh, to_z[s], out=d_g[s, :, :k])
            np.multiply(dn, to_r[s], out=d_g[s, :, k:])
            np.multiply(dn, r[s], out=d_u[s])
            carry = d_g[s] @ back_g
            carry += d_u[s] @ back_n
            dh *= z[s]
            carry += dh
            carry *= keep[s]
            for lane, _ in carried.get(at + s, ()):
                carry[lane] = 0
        d_g, d_n, d_u, places = d_g.reshape(-1, 2 * k), d_n.reshape(-1, k), d_u.reshape(-1, k), x.ravel()
        order = _sorted_order(places)
        first = np.flatnonzero(np.diff(places[order], prepend=-1))
        met = places[order[first]]
        for part, to in ((d_g, slice(0, 2 * k)), (d_n, slice(2 * k, None))):
            shadow.embed[met, to] = np.add.reduceat(part.take(order, axis=0), first, axis=0)
            shadow.bias[to] = ones @ part
        b_rows = b.reshape(-1, k).T
        shadow.u[:, :2 * k], shadow.u[:, 2 * k:] = b_rows @ d_g, b_rows @ d_u
        gradient /= f32(n_all or 1)
        m += np.multiply(np.subtract(gradient, m, out=change), f32(0.1), out=change)
        v += np.multiply(np.subtract(np.multiply(gradient, gradient, out=change), v, out=change), f32(0.005), out=change)
        np.sqrt(np.divide(v, f32(1 - 0.995 ** t), out=change), out=change)
        change += f32(1e-6)
        np.divide(m, change, out=change)
        change *= f32(rate / (1 - 0.9 ** t))
        weights -= change
    return model


# ---------------------------------------------------------------- token ids

def _binary(values: np.ndarray, border: np.ndarray) -> pa.Array:
    """The bytes of the values between borders."""
    return pa.Array.from_buffers(pa.binary(), len(border) - 1, [None, pa.py_buffer((border * values.itemsize).astype(np.int32)), pa.py_buffer(values)])


def _encode(vocabulary):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        listed = pa.array(list(voc.index), pa.binary())  # in the order of their places
        for batch in batches:
            for part in slices(batch):
                words, place, distinct = _words(part.column("text"))
                at = pc.fill_null(pc.index_in(distinct, value_set=listed), -1).to_numpy()
                known = at >= 0  # of each different word, as what follows
                code, log_count, share = np.where(known, voc.ids[at], RARE).astype(voc.kind), np.where(known, voc.log_count[at], 0.0), np.where(known, voc.inner[at], 0.0)
                row, rows, missing = words.row_of_word(), words.rows, np.flatnonzero(~known[place])
                ids = np.insert(code[place], words.first[1:], 0)
                # each rare word of a document once, and for each of its rare tokens the place of its word
                each, which = np.unique(row[missing] * len(distinct) + place[missing], return_inverse=True)
                own = np.searchsorted(each, np.arange(rows + 1) * len(distinct))
                rare = pa.ListArray.from_arrays(pa.array(own, pa.int32()), distinct.take(pa.array(each % max(1, len(distinct)))))
                n_rare = np.bincount(row[missing], minlength=rows)
                rare_at = (which - own[row[missing]]).astype(np.int32)
                key = [hashlib.blake2b(f"{doc} ".encode() + words.raw[a:b].tobytes(), digest_size=16).digest() for doc, a, b in zip(part.column("doc_id").to_pylist(), words.byte_offsets, words.byte_offsets[1:])]
                base, inner = (np.bincount(row, weights=of[place], minlength=rows).astype(np.float64) for of in (log_count, share))
                columns = {
                    "doc_id": part.column("doc_id"), "document": pa.array(key, pa.binary()), "ids": _binary(ids, words.first + np.arange(rows + 1)), "rare_at": _binary(rare_at, np.append(0, np.cumsum(n_rare))), "rare": rare,
                    "n_known": words.count - n_rare + int(voc.ends > 0), "base": base + math.log10(voc.ends + 0.1), "inner": inner,
                }
                yield pa.record_batch(columns)

    return run


def _resolve(vocabulary):
    """Ids, known words and sums of the words that were joined."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        for batch in batches:
            found = batch.column("found")
            border = found.offsets.to_numpy().tolist()
            place, count = (found.values.field(f).to_numpy(zero_copy_only=False) for f in ("pos", "c"))
            old = [batch.column(c).to_pylist() for c in ("ids", "rare_at", "n_rare", "n_known", "base", "inner")]
            new = ids_, known_, base_, inner_ = [[] for _ in range(4)]
            for r, (ids, rare_at, n, known, base, inner) in enumerate(zip(*old)):
                if n:
                    c = np.zeros(n, np.int64)
                    c[place[border[r]:border[r + 1]]] = count[border[r]:border[r + 1]]
                    c = c[np.frombuffer(rare_at, np.int32)]
                    ids = np.frombuffer(ids, voc.kind).copy()
                    of, share = voc.rare(c)
                    ids[ids == RARE] = of
                    ids, known, base, inner = ids.tobytes(), known + int((c > 0).sum()), base + float(np.log10(c + 0.1).sum()), inner + float(share.sum())
                for column, value in zip(new, (ids, known, base, inner)):
                    column.append(value)
            kinds = (pa.binary(), pa.int64(), pa.float64(), pa.float64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("document"), *(pa.array(c, t) for c, t in zip(new, kinds))], ["doc_id", "document", "ids", "n_known", "base", "inner"])

    return run


def encode_documents(docs: DataFrame, counts: DataFrame, shared) -> DataFrame:
    """doc_id, document, ids of all tokens, known words, and log10 sums over counts and over shares in bands (written)."""
    spark = docs.sparkSession
    sums = "n_known long, base double, inner double"
    first = docs.select("doc_id", "text").mapInArrow(_encode(shared), f"doc_id long, document binary, ids binary, rare_at binary, rare array<binary>, {sums}")
    first = written(spark, first.withColumn("row", F.monotonically_increasing_id()), "encoded")  # fixed once it is written
    words = first.select("row", F.posexplode("rare").alias("pos", "word"))
    found = words.join(counts, "word").groupBy("row").agg(F.collect_list(F.struct("pos", "c")).alias("found"))
    whole = first.select("row", "doc_id", "document", "ids", "rare_at", F.size("rare").alias("n_rare"), "n_known", "base", "inner").join(found, "row", "left")
    whole = whole.withColumn("found", F.coalesce("found", F.array().cast("array<struct<pos:int,c:bigint>>")))
    out = written(spark, whole.mapInArrow(_resolve(shared), f"doc_id long, document binary, ids binary, {sums}"), "resolved")
    drop(first)
    return out


# ---------------------------------------------------------------- training

PIECES = "shard long, document binary, parts int, part int, before int, ids binary"
TRAINED = "shard long, n long, weights array<float>"


def _cut(vocabulary, shards: int):
    """Encoded documents in pieces of at most ``SHARD_TOKENS``; the pieces of a document go to shards one after the other."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        for batch in batches:
            for part in slices(batch, "ids"):
                out = []
                for key, ids in zip(part.column("document").to_pylist(), part.column("ids").to_pylist()):
                    ids = np.frombuffer(ids, voc.kind)
                    for k, at in enumerate(range(0, len(ids), SHARD_TOKENS)):
                        out.append(((int.from_bytes(key[:6], "little") + k) % shards, key, -(-len(ids) // SHARD_TOKENS), k, int(ids[at - 1]) if k else 0, ids[at:at + SHARD_TOKENS].tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.int32(), pa.binary()))], ["shard", "document", "parts", "part", "before", "ids"])

    return run


def _states(weights, vocabulary):
    """Pieces of long documents with the state before them, from one walk over each document's pieces in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        model = Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class).load(weights.value)
        last, h, start = (None, 0), np.zeros((1, HIDDEN), f32), None
        for batch in batches:
            states = []
            for document, part, before, ids in zip(*(batch.column(c).to_pylist() for c in ("document", "part", "before", "ids"))):
                if (document, part) != last:  # else a repeated row, which has the same state
                    last, start = (document, part), h[0] if part else np.zeros(HIDDEN, f32)
                    h = start[None, :]
                    for x in np.append(before, np.frombuffer(ids, voc.kind)[:-1].astype(np.int64)):
                        h = model.step(h * f32(x != 0), np.array([x]))
                states.append(start)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(states, pa.list_(pa.float32()))], [*batch.schema.names, "state"])

    return run


def _train_shard(weights, vocabulary):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        shard, ids, size, starts = None, [], 0, {}

        def done():
            model = Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class).load(weights.value)
            flat = train(model, np.concatenate(ids), 0, voc.n_head, starts=starts).flat()
            return pa.record_batch({"shard": pa.array([shard], pa.int64()), "n": pa.array([size], pa.int64()), "weights": pa.array([flat], pa.list_(pa.float32()))})

        for batch in batches:
            for s, part, before, piece, state in zip(*(batch.column(c).to_pylist() for c in ("shard", "part", "before", "ids", "state"))):
                piece = np.frombuffer(piece, voc.kind).astype(np.int32)
                if ids and (s != shard or size + len(piece) > 2 * SHARD_TOKENS):  # a shard that got too much is trained in parts
                    yield done()
                    ids, size, starts = [], 0, {}
                shard = s
                if part:
                    starts[size] = before, np.array(state, f32)
                ids.append(piece)
                size += len(piece)
        if ids:
            yield done()

    return run


def _mean(rows: list[tuple[int, np.ndarray]]) -> tuple[int, np.ndarray]:
    n = sum(k for k, _ in rows)
    return n, sum(w.astype(np.float64) * (k / n) for k, w in rows)


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    shard, n, total = None, 0, 0.0
    for batch in batches:
        for s, k, w in zip(batch.column("shard").to_pylist(), batch.column("n").to_pylist(), batch.column("weights")):
            shard = s if shard is None else shard
            n += k
            total = total + w.values.to_numpy().astype(np.float64) * k
    if n:
        yield pa.record_batch({"shard": pa.array([shard], pa.int64()), "n": pa.array([n], pa.int64()), "weights": pa.array([(total / n).astype(f32)], pa.list_(pa.float32()))})


def _average(trained: DataFrame, parts: int) -> tuple[int, np.ndarray]:
    """Tokens trained on, and weights averaged by tokens: ``FAN`` models to a task, level by level, so what returns has the size of a few models."""
    while parts > FAN:
        parts = -(-parts // FAN)
        trained = trained.repartition(parts, "shard").sortWithinPartitions("shard").mapInArrow(_merge, TRAINED)
    rows = [(int(r.n), np.array(r.weights, f32)) for r in trained.sort("shard").toLocalIterator()]
    return _mean(rows) if rows else (0, np.zeros(0))


def vocabulary_of(counts: DataFrame) -> Vocabulary:
    """counts must be a written table. The driver gets at most ``KNOWN`` words (or the head, if that is more)."""
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v"), F.count(F.when(F.col("c") == 1, 1)).alias("once")).first()
    often, end = F.col("c") > 1, F.col("word") == F.lit(END.encode())
    bands = {r.band: int(r.c) for r in counts.where(often).groupBy((F.length(F.bin("c")) - 1).alias("band")).agg(F.sum("c").alias("c")).collect()}
    step = F.floor(F.log2(F.col("c").cast("double")) * 64)  # about one in a hundred: a few thousand ranks
    top = at_most(counts.where(often & ~end), step, F.xxhash64("word"), max(KNOWN, head_size(int(total.v)))).collect()
    ends = counts.where(end).collect()
    top = sorted(((bytes(r.word), int(r.c)) for r in top), key=lambda r: (-r[1], r[0]))
    return Vocabulary([(END.encode(), int(r.c)) for r in ends] + top, int(total.n), int(total.v), int(total.once), bands)


def fit(encoded: DataFrame, voc: Vocabulary, shared) -> Gru:
    """Model; encoded must be a written table."""
    spark = encoded.sparkSession
    model = prior(voc, Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class))
    if not voc.total:
        return model
    shards = max(1, round(voc.total / SHARD_TOKENS))
    own, most = encoded.where(~_is_held_out()).select("document", "ids"), SHARD_TOKENS * np.dtype(voc.kind).itemsize
    whole, cut = (own.where(w).mapInArrow(_cut(shared, shards), PIECES) for w in (F.length("ids") <= most, F.length("ids") > most))
    return model.load(learn(spark, whole, cut, shared, model.flat(), shards))


def learn(spark, whole: DataFrame, cut: DataFrame, shared, flat: np.ndarray, shards: int) -> np.ndarray:
    """A first model from one shard, then ``ROUNDS`` over all shards (whole documents and pieces of cut ones); weights."""
    total = shared.value.total

    def once(weights, tasks, where="true"):
        sent = spark.sparkContext.broadcast(weights)
        walk = cut.repartition("document").sortWithinPartitions("document", "part").mapInArrow(_states(sent, shared), f"{PIECES}, state array<float>")
        rows = whole.withColumn("state", F.lit(None).cast("array<float>")).unionByName(walk).where(where)
        dealt = rows.repartition(tasks, "shard").sortWithinPartitions("shard", "document", "part")
        return _average(dealt.mapInArrow(_train_shard(sent, shared), TRAINED), tasks)

    if shards > 1:
        n, first = once(flat, 1, "shard = 0")
        flat = first if n else flat
    for _ in range(ROUNDS):
        n, flat = once(flat, shards)
        if n != total:
            raise RuntimeError(f"trained on {n} of {total} tokens")
    return flat


# ---------------------------------------------------------------- scores

def score_lanes(model: Gru, documents: list[np.ndarray], end_id: int, n_head: int) -> np.ndarray:
    """Natural-log probability of each document's ids (without the shares inside bands). Long documents start first;
    a lane takes the next document when it has ended one, and its state goes from window to window until then."""
    order = sorted(range(len(documents)), key=lambda i: -len(documents[i]))
    lanes = min(LANES, len(order))
    queue: list[list[int]] = [[] for _ in range(lanes)]
    load = [(0, k) for k in range(lanes)]
    for i in order:
        n, k = heapq.heappop(load)
        queue[k].append(i)
        heapq.heappush(load, (n + len(documents[i]), k))
    queue.sort(key=lambda q: -sum(len(documents[i]) for i in q))
    streams = [np.concatenate([documents[i] for i in q]) for q in queue]
    owners = [np.repeat(np.array(q, np.int32), [len(documents[i]) for i in q]) for q in queue]
    lengths = np.array([len(s) for s in streams])
    out = np.zeros(len(documents))
    h, step = np.zeros((lanes, HIDDEN), f32), model.stepper()
    x = np.full(lanes, end_id)
    for at in range(0, int(lengths.max(initial=0)), WINDOW):
        span = min(WINDOW, int(lengths[0]) - at)
        live = (lengths[None, :] > at + np.arange(span)[:, None])
        grid, owner = np.full((span, lanes), end_id, np.int32), np.zeros((span, lanes), np.int32)
        for k in range(int(live[0].sum())):
            piece = streams[k][at:at + span]
            grid[:len(piece), k] = piece
            owner[:len(piece), k] = owners[k][at:at + span]
        states = np.empty((int(live.sum()), HIDDEN), f32)
        done = 0
        for t, n in enumerate(live.sum(axis=1).tolist()):
            h, x = h[:n], x[:n]
            inside = x != end_id
            h = step(h if inside.all() else h * inside[:, None], x)  # a document's first token follows an end and an empty state
            states[done:done + n] = h
            done += n
            x = grid[t, :n]
        out += np.bincount(owner[live], weights=likelihood(model, states, grid[live], n_head), minlength=len(documents))
    return out


def _score(weights, vocabulary):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voc = vocabulary.value
        model = Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class).load(weights.value)
        for batch in batches:
            for part in slices(batch, "ids", limit=(9 << 19) * np.dtype(voc.kind).itemsize):
                ids = [np.frombuffer(x, voc.kind).astype(np.int32) for x in part.column("ids").to_pylist()]
                n = np.array([len(x) for x in ids])
                base, inner = (part.column(c).to_numpy() for c in ("base", "inner"))
                yield pa.record_batch({
                    "doc_id": part.column("doc_id"), "n_tokens": n, "n_known": part.column("n_known"),
                    "base_score": base - n * voc.denominator, "score": score_lanes(model, ids, 0, voc.n_head) / LOG10 + inner,
                })

    return run


def score_documents(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score (log10 probabilities of the whole text)."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    counts = written(spark, word_counts(docs), "words")
    voc = vocabulary_of(counts)
    shared = spark.sparkContext.broadcast(voc)
    encoded = encode_documents(docs, counts, shared)
    drop(counts)
    model = fit(encoded, voc, shared)
    rows = encoded.drop("document").mapInArrow(_score(spark.sparkContext.broadcast(model.flat()), shared), "doc_id long, n_tokens long, n_known long, base_score double, score double")
    return rows.select("doc_id", _is_held_out().alias("held_out"), "n_tokens", "n_known", F.lit(voc.total).cast("long").alias("train_tokens"), "base_score", "score")


def op1_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return score_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
