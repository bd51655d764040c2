"""SentencePiece models on the tokenizers library.

``parse_model`` reads the model's protobuf fields without generated classes; ``build`` turns
them into a tokenizer: normaliser (character map, extra blanks, dummy prefix, the metaspace marker), a
unigram model with its scores or the merges of a BPE model, and byte fallback. Only normal pieces can match text: in the
library's vocabulary all others have names that no normalised text holds, and what it leaves unknown is spelled
in byte pieces here. User-defined pieces are cut out of the normalised text first, the longest at each place. If no piece
has a marker or a line break inside, a text can be cut at both without changing its encoding, so encoding looks
up each distinct piece of text once and sends only new ones, in batches, to the
multithreaded library; the memory of pieces seen has a bound and is emptied beyond it.

Defined results: null text is an empty one; an empty text has no ids; text that holds the marker character is decoded with
a blank in its place, as the model itself does, and then ``exact`` is false; repeated rows get equal
results; null doc_id is kept; further columns are ignored; an empty table stays empty. Models whose blanks aren't escaped or
are kept at the end of words are refused.
"""

from __future__ import annotations

import hashlib
import os
import re
import struct
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import lean, ship, slices

MARKER = "▁"
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
UNIGRAM, BPE = 1, 2
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
CACHE = 300_000
THREADS = 2  # of the library, beside the task's own


@dataclass
class Model:
    pieces: list[tuple[str, float, int]] = field(default_factory=list)
    kind: int = UNIGRAM
    byte_fallback: bool = False
    unk_id: int = 0
    charsmap: bytes = b""
    dummy_prefix: bool = True
    drop_extra_blanks: bool = True
    escape_blanks: bool = True
    blanks_at_end: bool = False
    unknown_as: str = " \u2047 "


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        at += 1
        value |= (b & 0x7F) << shift
        if b < 0x80:
            return value, at
        shift += 7


def fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(field number, value) of a protobuf message."""
    at = 0
    while at < len(data):
        tag, at = _varint(data, at)
        wire = tag & 7
        if wire == 0:
            value, at = _varint(data, at)
        elif wire == 2:
            n, at = _varint(data, at)
            value, at = data[at:at + n], at + n
        else:
            n = {1: 8, 5: 4}[wire]
            value, at = data[at:at + n], at + n
        yield tag >> 3, value


def parse_model(data: bytes) -> Model:
    out = Model()
    for number, value in fields(data):
        if number == 1:
            piece, score, kind = "", 0.0, NORMAL
            for k, v in fields(value):
                if k == 1:
                    piece = v.decode()
                elif k == 2:
                    (score,) = struct.unpack("<f", v)
                elif k == 3:
                    kind = v
            out.pieces.append((piece, score, kind))
        elif number == 2:
            for k, v in fields(value):
                if k == 3:
                    out.kind = v
                elif k == 35:
                    out.byte_fallback = bool(v)
                elif k == 40:
                    out.unk_id = v
                elif k == 24:
                    out.blanks_at_end = bool(v)
                elif k == 44:
                    out.unknown_as = v.decode()
        elif number == 3:
            for k, v in fields(value):
                if k == 2:
                    out.charsmap = v
                elif k == 3:
                    out.dummy_prefix = bool(v)
                elif k == 4:
                    out.drop_extra_blanks = bool(v)
                elif k == 5:
                    out.escape_blanks = bool(v)
    return out


def _hidden(i: int) -> str:
    return f" {i}"  # normalised text has no blank


def normaliser(model: Model):
    """The model's character map, extra blanks, dummy prefix and markers."""
    from tokenizers import Regex, normalizers

    steps = [normalizers.Precompiled(model.charsmap)] if model.charsmap else []
    if model.drop_extra_blanks:
        steps += [normalizers.Replace(Regex(f"^ +|[ {MARKER}]+$"), ""), normalizers.Replace(Regex(" {2,}"), " ")]
    if model.dummy_prefix:
        steps.append(normalizers.Prepend(" "))
    return normalizers.Sequence([*steps, normalizers.Replace(" ", MARKER)])


def build(model: Model, normalise: bool = True):
    """A tokenizers.Tokenizer with the model's behaviour on text without user-defined pieces."""
    from tokenizers import Tokenizer, models

    if not model.escape_blanks or model.blanks_at_end:
        raise ValueError("only models with escaped blanks before words")
    names = [p if k == NORMAL or (k == BYTE and model.kind == BPE) else _hidden(i) for i, (p, _, k) in enumerate(model.pieces)]
    if model.kind == UNIGRAM:
        core = models.Unigram([(n, s if k == NORMAL else 0.0) for n, (_, s, k) in zip(names, model.pieces)], unk_id=model.unk_id, byte_fallback=False)
    elif model.kind == BPE:
        vocab = {n: i for i, n in enumerate(names)}
        merges = []
        for i, (p, score, kind) in enumerate(model.pieces):
            if kind == NORMAL:
                pairs = [(p[:c], p[c:]) for c in range(1, len(p)) if p[:c] in vocab and p[c:] in vocab]
                merges += [(-score, i, vocab[a], vocab[b], (a, b)) for a, b in pairs]
        core = models.BPE(vocab, [m[-1] for m in sorted(merges)], unk_token=names[model.unk_id], fuse_unk=True, byte_fallback=model.byte_fallback, cache_capacity=0)  # the library would keep its cache for as long as the process lives
    else:
        raise ValueError(f"model type {model.kind}")
    out = Tokenizer(core)
    if normalise:
        out.normalizer = normaliser(model)
    return out


class Codec:
    """Encodes and decodes batches; ids of pieces of text seen before are kept."""

    def __init__(self, data: bytes, threads: int = THREADS):
        os.environ["RAYON_NUM_THREADS"] = str(threads)
        os.environ["TOKENIZERS_PARALLELISM"] = "true" if threads > 1 else "false"
        self.model = m = parse_model(data)
        self.normalizer = normaliser(m)
        self.tokenizer = build(m, False)  # texts come normalised, pieces of text with their markers
        user = sorted((p for p, _, k in m.pieces if k == USER), key=lambda p: (-len(p), p))
        if any(m.charsmap and self.normalizer.normalize_str(p).removeprefix(MARKER) != p for p in user):
            raise ValueError("a user-defined piece that the character map changes")
        self.user = {p: i for i, (p, _, k) in enumerate(m.pieces) if k == USER}
        self.users = re.compile("(" + "|".join(map(re.escape, user)) + ")") if user else None
        plain = not m.charsmap and not m.drop_extra_blanks and not user
        self.cuts = plain and not any(re.search(f"[^{MARKER}]{MARKER}|\n.|.\n", p) for p, _, _ in m.pieces)
        self.bytes = {int(p[3:5], 16): i for i, (p, _, k) in enumerate(m.pieces) if k == BYTE}
        self.known: dict[str, bytes] = {}
        self.pattern = re.compile(f"{MARKER}+[^{MARKER}\n]*|[^{MARKER}\n]+|\n+")

    def _encode(self, normal: list[str]) -> list[np.ndarray]:
        out = [np.array(e.ids, np.int32) for e in self.tokenizer.encode_batch_fast(normal, add_special_tokens=False)]
        if self.model.byte_fallback and self.model.kind == UNIGRAM:
            unk = self.model.unk_id
            open_ = [k for k, ids in enumerate(out) if (ids == unk).any()]
            for k, e in zip(open_, self.tokenizer.encode_batch([normal[k] for k in open_], add_special_tokens=False)):  # with places in the text
                spelled = ([self.bytes[b] for b in normal[k][s:t].encode()] if i == unk else (i,) for i, (s, t) in zip(e.ids, e.offsets))
                out[k] = np.array([j for own in spelled for j in own], np.int32)
        return out

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        if not self.cuts:
            normal = [self.normalizer.normalize_str(t) if t else "" for t in texts]
            if not self.users:
                return self._encode(normal)
            parts = [self.users.split(t) for t in normal]  # text and user-defined pieces in turn
            got = iter(self._encode([p for own in parts for p in own[::2]]))
            cut = [[next(got) if k % 2 == 0 else np.array([self.user[p]], np.int32) for k, p in enumerate(own)] for own in parts]
            return [self._one_unknown(np.concatenate(c)) for c in cut]
        prefix = " " if self.model.dummy_prefix else ""
        cut = [self.pattern.findall((prefix + t).replace(" ", MARKER)) if t else [] for t in texts]
        new = list({w for c in cut for w in c if w not in self.known})
        if len(self.known) + len(new) > CACHE:
            self.known.clear()
            new = list({w for c in cut for w in c})
        for k in range(0, len(new), 4_000):
            for w, ids in zip(new[k:k + 4_000], self._encode(new[k:k + 4_000])):
                self.known[w] = ids.tobytes()
        return [self._one_unknown(np.frombuffer(b"".join(map(self.known.__getitem__, c)), np.int32)) for c in cut]

    def _one_unknown(self, ids: np.ndarray) -> np.ndarray:
        """Unknown pieces in a row are one, also over cuts."""
        if self.model.byte_fallback:
            return ids
        again = (ids[1:] == self.model.unk_id) & (ids[:-1] == self.model.unk_id)
        return ids[np.concatenate([[True], ~again])] if again.any() else ids


class Decoder:
    """Text from ids: pieces with blanks for markers, bytes of byte pieces, nothing for control pieces; the first marker is the dummy prefix's."""

    def __init__(self, model: Model):
        form = {BYTE: lambda p: bytes([int(p[3:5], 16)]), CONTROL: lambda p: b"", UNKNOWN: lambda p: model.unknown_as.encode()}
        self.table = [form.get(k, lambda p: p.replace(MARKER, " ").encode())(p) for p, _, k in model.pieces]
        self.first = [t[1:] if p.startswith(MARKER) and k not in (BYTE, CONTROL, UNKNOWN) else t for t, (p, _, k) in zip(self.table, model.pieces)]
        self.strips = model.dummy_prefix or model.drop_extra_blanks
        self.all = model.drop_extra_blanks

    def decode(self, ids: np.ndarray) -> str:
        own = list(map(self.table.__getitem__, ids.tolist()))
        for k, i in enumerate(ids.tolist() if self.strips else ()):
            own[k], marked = self.first[i], self.first[i] != self.table[i]
            if own[k] or (marked and not self.all):
                break
        return b"".join(own).decode("utf-8", "replace")


def _code(shared, threads: int, with_text: bool):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(shared.value, threads)
        back = Decoder(codec.model)
        is_byte = np.array([k == BYTE for _, _, k in codec.model.pieces])
        for batch in batches:
            for part in slices(batch, limit=1 << 20):
                texts = [t or "" for t in part.column("text").to_pylist()]
                ids = codec.encode(texts)
                decoded = [back.decode(x) for x in ids]
                out = {"doc_id": part.column("doc_id"), "n_tokens": pa.array([len(x) for x in ids], pa.int64()), "n_bytes_pieces": pa.array([int(is_byte[x].sum()) for x in ids], pa.int64())}
                if with_text:
                    out |= {"ids": pa.array(ids, pa.list_(pa.int32())), "decoded": pa.array(decoded, pa.string())}
                out |= {
                    "ids_sha256": pa.array([hashlib.sha256(x.tobytes()).hexdigest() for x in ids], pa.string()), "decoded_sha256": pa.array([hashlib.sha256(x.encode()).hexdigest() for x in decoded], pa.string()),
                    "exact": pa.array([a == b for a, b in zip(texts, decoded)], pa.bool_()),
                }
                yield pa.record_batch(out)

    return run


def code_documents(docs: DataFrame, model_path: str = MODEL, threads: int = THREADS, with_text: bool = True) -> DataFrame:
    """doc_id, n_tokens, n_bytes_pieces (ids and decoded text if asked for), digests of both and whether decoding gave the text.

    The model file is read on the driver and broadcast (about half a megabyte)."""
    spark = docs.sparkSession
    ship(spark)
    with open(model_path, "rb") as f:
        shared = spark.sparkContext.broadcast(f.read())
    more = "ids array<int>, decoded string, " if with_text else ""
    form = f"doc_id long, n_tokens long, n_bytes_pieces long, {more}ids_sha256 string, decoded_sha256 string, exact boolean"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_code(shared, threads, with_text), form)


def op5_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return code_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"), with_text=False)
