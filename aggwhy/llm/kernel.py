"""Vectorised text kernels shared by the operators: they work on the UTF-8 buffer of an Arrow
column as one byte array with offsets, so that no Python object is made for a word."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 2 << 20  # texts are handled in blocks of about this many bytes (one text at least)
np.seterr(over="ignore")
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_U = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the word."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


BYTE_CODE = mix(np.arange(1, 257, dtype=np.uint64) * _BASE)


class Texts:
    """Some texts as one byte array: text i is data[offs[i]:offs[i + 1]]; a null is an empty text."""

    def __init__(self, data: np.ndarray, offs: np.ndarray):
        self.data, self.offs = data, offs
        self.n = len(offs) - 1

    def raw(self, i: int) -> bytes:
        return self.data[self.offs[i] : self.offs[i + 1]].tobytes()

    @staticmethod
    def of(strings: list[str | bytes | None]) -> Texts:
        parts = [(s.encode() if isinstance(s, str) else s or b"") for s in strings]
        offs = np.zeros(len(parts) + 1, np.int64)
        np.cumsum([len(p) for p in parts], out=offs[1:])
        return Texts(np.frombuffer(b"".join(parts), np.uint8), offs)


def _buffer(col: pa.Array) -> Texts:
    if not (pa.types.is_string(col.type) or pa.types.is_binary(col.type)):
        col = col.cast(pa.binary() if "binary" in str(col.type) else pa.string())
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) else b"")
    _, offsets, data = col.buffers()
    offs = np.frombuffer(offsets, np.int32, len(col) + 1, col.offset * 4).astype(np.int64) if len(col) else np.zeros(1, np.int64)
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return Texts(whole[offs[0] : offs[-1]], offs - offs[0])


def blocks(col: pa.Array | pa.ChunkedArray, most: int = CHUNK_BYTES) -> Iterator[tuple[slice, Texts]]:
    """Consecutive rows of a column of texts, about `most` bytes at a time."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
        if isinstance(col, pa.ChunkedArray):
            col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], pa.string())
    t = _buffer(col)
    at = 0
    while at < t.n:
        to = max(at + 1, int(np.searchsorted(t.offs, t.offs[at] + most, "right")) - 1)
        yield slice(at, to), Texts(t.data[t.offs[at] : t.offs[to]], t.offs[at : to + 1] - t.offs[at])
        at = to


class Words:
    """The maximal runs of bytes outside [\\x20\\x09-\\x0D] of each text, in order."""

    def __init__(self, t: Texts, lower: bool = False):
        self.texts = t
        data = LOWER[t.data] if lower else t.data
        keep = ~SPACE[data]
        before = np.zeros(len(data) + 1, bool)
        before[1:] = keep
        before[t.offs[:-1]] = False
        after = np.zeros(len(data) + 1, bool)
        after[:-1] = keep
        after[t.offs] = False
        self.starts = np.flatnonzero(keep & ~before[:-1])
        self.ends = np.flatnonzero(keep & ~after[1:]) + 1
        self.doc = np.searchsorted(t.offs, self.starts, "right") - 1
        self.first = np.searchsorted(self.starts, t.offs)  # words of text i: first[i] .. first[i + 1]
        self.data = data

    def __len__(self) -> int:
        return len(self.starts)

    def hashes(self) -> np.ndarray:
        return span_hash(self.data, self.starts, self.ends)

    def index(self) -> np.ndarray:
        """Position of each word in its text."""
        return np.arange(len(self.starts)) - self.first[self.doc]


_LANES = np.array([(1 << (8 * k)) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)  # the first k bytes of a number
LONG = 512  # bytes from which a span is hashed by its own call


def span_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span: eight bytes at a time, each mixed in before the next. No arithmetic law of the bytes
    carries over to the hash, as it does to a polynomial modulo a power of two."""
    lens = ends - starts
    wide = np.concatenate([data, np.zeros(8, np.uint8)])
    eight = np.ndarray((len(data) + 1,), "<u8", wide, strides=(1,))  # the number that starts at each byte
    out = mix(lens.astype(np.uint64) + _BASE)
    long = np.flatnonzero(lens >= LONG)
    live = np.flatnonzero(lens < LONG) if len(long) else np.arange(len(lens))
    at = 0
    while True:
        live = live[lens[live] > at] if at or len(long) else live[lens[live] > 0]
        if not len(live):
            break
        word = eight[starts[live] + at] & _LANES[np.minimum(lens[live] - at, 8)]
        out[live] = mix(out[live] * _BASE ^ word)
        at += 8
    for i in long.tolist():
        raw = data[starts[i] : ends[i]].tobytes()
        out[i] = int.from_bytes(hashlib.blake2b(raw, digest_size=8).digest(), "little")
    return out


def gram_hash(codes: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hash of each k consecutive codes (len(codes) - k + 1 of them)."""
    n = len(codes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    b = int(_BASE) * (2 * seed + 3) & (2**64 - 1) | 1
    # doubling: hashes of 2**j codes joined as the bits of k ask for
    out, got, power, size, start = None, 0, codes, 1, 0
    while True:
        if k & size:
            part = power[start : start + n]
            out = part.copy() if out is None else out * _U(pow(b, size, 1 << 64)) + part
            start += size
        if size * 2 > k:
            break
        power = power[:-size] * _U(pow(b, size, 1 << 64)) + power[size:]
        size *= 2
    return mix(out + _U(seed + 1))


def sliding_argmin(values: np.ndarray, w: int) -> np.ndarray:
    """Position of the smallest of each w consecutive values, the last one among equals (by the upper 32 bits)."""
    n = len(values)
    if n < w:
        return np.zeros(0, np.int64)
    low = (values >> _U(32) << _U(32)) | (_U(0xFFFFFFFF) - np.arange(n, dtype=np.uint64))
    size = 1
    while size * 2 <= w:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if size < w:
        low = np.minimum(low[: n - w + 1], low[w - size :])
    return (_U(0xFFFFFFFF) - (low & _U(0xFFFFFFFF))).astype(np.int64)


class Anchors:
    """Windows of `span` units, each assigned to the smallest k-gram in it (winnowing). Equal windows get equal
    k-grams at equal offsets, so two equal windows meet under one fingerprint. Units of text i are
    first[i] .. first[i + 1]; a window lies in one text. For each anchor: fp, doc, and the first and last start
    of its windows (lo, hi, in units of the whole block)."""

    def __init__(self, codes: np.ndarray, first: np.ndarray, span: int, k: int):
        grams = gram_hash(codes, k)
        at = sliding_argmin(grams, span - k + 1)
        ok = np.zeros(len(at) + 1, np.int32)
        long = np.flatnonzero(np.diff(first) >= span)
        ok[first[long]] += 1
        ok[first[long + 1] - span + 1] -= 1
        starts = np.flatnonzero(np.cumsum(ok[:-1]))
        picked = at[starts]
        head = np.ones(len(starts), bool)
        head[1:] = picked[1:] != picked[:-1]
        begin = np.flatnonzero(head)
        self.lo = starts[begin]
        self.hi = starts[np.append(begin[1:], len(starts))[: len(begin)] - 1] if len(begin) else begin
        self.fp = grams[picked[begin]]
        self.doc = np.searchsorted(first, self.lo, "right") - 1


def runs_of(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of True."""
    edge = np.diff(np.concatenate([[0], mask.view(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def cover(n: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Mask of the positions inside any [start, end)."""
    step = np.zeros(n + 1, np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, ends, -1)
    return np.cumsum(step[:n]) > 0
