"""Run-group codec of bit vectors: full groups of W0 zeros or W1 ones take one bit each, then a separator and the rest of the run."""

from __future__ import annotations

import math

import numpy as np

#: group sizes of zeros and ones (fixed values)
W0, W1 = 256, 1


def runs_of(bits: list[int]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for b in bits:
        if out and out[-1][0] == b:
            out[-1] = (b, out[-1][1] + 1)
        else:
            out.append((b, 1))
    return out


def _rest_bits(w: int) -> int:
    return int(math.log2(w))


def encode(bits: list[int], w0: int = W0, w1: int = W1) -> str:
    """The code as a string of 0 and 1; it starts with the value of the first run."""
    runs = runs_of(bits)
    out = str(runs[0][0]) if runs else ""
    for b, n in runs:
        w = w1 if b else w0
        out += "1" * (n // w) + "0"
        if _rest_bits(w):
            out += format(n % w, f"0{_rest_bits(w)}b")
    return out


def decode(code: str, w0: int = W0, w1: int = W1) -> list[int]:
    if not code:
        return []
    b, at, out = int(code[0]), 1, []
    while at < len(code):
        w, n = (w1 if b else w0), 0
        while code[at] == "1":
            n += w
            at += 1
        at += 1
        if k := _rest_bits(w):
            n += int(code[at:at + k], 2)
            at += k
        out += [b] * n
        b = 1 - b
    return out


def bits_of_runs(runs: list[tuple[int, int]], w0: int = W0, w1: int = W1) -> int:
    """Length of the code without its first bit."""
    return sum(n // (w1 if b else w0) + 1 + _rest_bits(w1 if b else w0) for b, n in runs)


def worst_ratio(share: float, w0: int = W0) -> float:
    """Tid bits over code bits if every one is followed by a zero and the rest are zeros at the end: 2 + (1 + log2 w0) - 2/w0 bits for a one, and 1/w0 for each basket. share: a number or a column."""
    return 32 / (2 + 1 + math.log2(w0) - 2 / w0 + 1 / (w0 * share))


def best_ratio(share: float, w0: int = W0) -> float:
    """The same if all ones come first: one bit each, and a bit for w0 zeros."""
    return 32 / (1 - 1 / w0 + 1 / (w0 * share))


def pack(bits: np.ndarray, w0: int = W0, w1: int = W1) -> bytes:
    """The code of a bit vector in bytes, after four bytes of length and one of the first value."""
    if not len(bits):
        return bytes(5)
    first = np.flatnonzero(np.diff(bits, prepend=not bits[0]))
    run, one = np.diff([*first, len(bits)]), bits[first].astype(bool)
    size = np.where(one, w1, w0)
    rest = np.where(one, _rest_bits(w1), _rest_bits(w0))
    whole = run // size
    end = np.cumsum(whole + 1 + rest)
    out = np.ones(int(end[-1]), bool)
    stop = end - rest - 1
    out[stop] = False
    for value in (True, False):
        some = np.flatnonzero(one == value)
        n = _rest_bits(w1 if value else w0)
        for k in range(n):
            out[stop[some] + 1 + k] = (run[some] % size[some] >> (n - 1 - k)) & 1
    return len(bits).to_bytes(4, "little") + bytes([int(bits[0])]) + np.packbits(out).tobytes()


def unpack(code: bytes, w0: int = W0, w1: int = W1) -> np.ndarray:
    n, one = int.from_bytes(code[:4], "little"), bool(code[4])
    packed = np.unpackbits(np.frombuffer(code[5:], np.uint8))
    place_of = np.arange(len(packed))
    stop = np.minimum.accumulate(np.where(packed == 0, place_of, len(packed))[::-1])[::-1].tolist()  # the next zero from each place
    rest = {}
    for b in {_rest_bits(w0), _rest_bits(w1)} - {0}:  # the number in the b bits from each place
        padded, value = np.concatenate([packed, np.zeros(b, np.uint8)]).astype(np.int64), np.zeros(len(packed) + 1, np.int64)
        for k in range(b):
            value[:-1] = (value[:-1] << 1) + padded[k:k + len(packed)]
        rest[b] = value.tolist()
    bits = {True: (w1, _rest_bits(w1)), False: (w0, _rest_bits(w0))}
    first, runs, at, place = one, [], 0, 0
    while place < n:
        w, b = bits[one]
        run = (stop[at] - at) * w
        at = stop[at] + 1
        if b:
            run += rest[b][at]
            at += b
        runs.append(run)
        place, one = place + run, not one
    return np.repeat((np.arange(len(runs)) % 2 == 0) == first, runs)
