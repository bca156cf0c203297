"""Byte codecs of integer streams, for blocks of rows: each column takes the one that is smallest.

``constant``; ``runs`` (values and lengths of runs); ``entropy`` (static order-0 asymmetric numeral
system, many lanes in step, all columns of a block at once); ``plain`` (narrow integers, deflated).
Values of many different sizes are split into a class (sign and bit length), which is entropy coded,
and low bits, which are stored as they are.
"""

from __future__ import annotations

import zlib

import numpy as np

CONSTANT, RUNS, ENTROPY, PLAIN, SPLIT = range(5)
PRECISION = 14
#: Different values up to which they are symbols themselves.
MOST_SYMBOLS = 1024
_LOW = np.uint64(1 << 16)


def put_varints(values) -> bytes:
    out = bytearray()
    for n in values:
        while n >= 128:
            out.append(n & 127 | 128)
            n >>= 7
        out.append(n)
    return bytes(out)


def get_varints(blob: bytes, at: int, count: int) -> tuple[list[int], int]:
    out = []
    for _ in range(count):
        n = shift = 0
        while True:
            b = blob[at]
            at += 1
            n |= (b & 127) << shift
            shift += 7
            if b < 128:
                break
        out.append(n)
    return out, at


def zigzag(n: int) -> int:
    return 2 * n if n >= 0 else -2 * n - 1


def unzigzag(n: int) -> int:
    return n >> 1 if not n & 1 else -(n + 1) // 2


def lanes_of(n: int) -> int:
    """Lanes in step: more for long streams, as each costs four bytes."""
    return int(min(128, max(1, n // 512)))


def _frequencies(counts: np.ndarray) -> np.ndarray:
    """Counts scaled to a sum of 2 ** PRECISION, none below one."""
    total = 1 << PRECISION
    f = np.maximum(1, np.floor(counts * (total / counts.sum())).astype(np.int64))
    over = int(f.sum()) - total
    while over > 0:  # too many rare symbols were lifted to one
        k = int(np.argmax(f))
        cut = min(over, int(f[k]) // 2)
        f[k] -= cut
        over -= cut
    f[int(np.argmax(f))] -= over
    return f


def _ans_encode(symbols: np.ndarray, freqs: list[np.ndarray]) -> list[bytes]:
    """Streams of the columns (C x n symbols) under their frequencies."""
    c, n = symbols.shape
    lanes = lanes_of(n)
    steps = -(-n // lanes)
    grid = np.zeros((c, steps * lanes), np.int64)
    grid[:, :n] = symbols
    grid = grid.reshape(c, steps, lanes)
    most = max(len(f) for f in freqs)
    f = np.ones((c, most), np.uint64)
    start = np.zeros((c, most), np.uint64)
    for i, x in enumerate(freqs):
        f[i, : len(x)] = x
        start[i, : len(x)] = np.cumsum(x) - x
    col = np.arange(c)[:, None]
    state = np.full((c, lanes), _LOW, np.uint64)
    words, masks = np.zeros((steps, c, lanes), np.uint16), np.zeros((steps, c, lanes), bool)
    shift, up = np.uint64(32 - PRECISION), np.uint64(PRECISION)
    for t in range(steps - 1, -1, -1):
        s = grid[:, t]
        fs = f[col, s]
        full = state >= fs << shift
        masks[t] = full
        words[t] = state & np.uint64(0xFFFF)
        state = np.where(full, state >> np.uint64(16), state)
        q = state // fs
        state = (q << up) + (state - q * fs) + start[col, s]
    out = []
    for i in range(c):
        out.append(state[i].astype("<u4").tobytes() + words[:, i][masks[:, i]].astype("<u2").tobytes())
    return out


def _ans_decode(blobs: list[bytes], freqs: list[np.ndarray], n: int) -> np.ndarray:
    """C x n symbols."""
    c, lanes = len(blobs), lanes_of(n)
    steps = -(-n // lanes)
    most = max(len(f) for f in freqs)
    f = np.ones((c, most), np.uint64)
    start = np.zeros((c, most), np.uint64)
    lookup = np.zeros((c, 1 << PRECISION), np.int64)
    for i, x in enumerate(freqs):
        f[i, : len(x)] = x
        start[i, : len(x)] = np.cumsum(x) - x
        lookup[i] = np.repeat(np.arange(len(x)), x)
    state = np.stack([np.frombuffer(b, "<u4", lanes) for b in blobs]).astype(np.uint64)
    size = [(len(b) - 4 * lanes) // 2 for b in blobs]
    words = np.zeros((c, max(size) + 1), np.uint64)
    for i, b in enumerate(blobs):
        words[i, : size[i]] = np.frombuffer(b, "<u2", size[i], 4 * lanes)
    col, at = np.arange(c)[:, None], np.zeros(c, np.int64)
    out = np.zeros((c, steps, lanes), np.int64)
    low, up = np.uint64((1 << PRECISION) - 1), np.uint64(PRECISION)
    for t in range(steps):
        slot = state & low
        s = lookup[col, slot.astype(np.int64)]
        out[:, t] = s
        state = f[col, s] * (state >> up) + slot - start[col, s]
        need = state < _LOW
        rank = np.cumsum(need, 1)
        word = words[col, np.minimum(at[:, None] + rank - 1, words.shape[1] - 1)]
        state = np.where(need, state << np.uint64(16) | word, state)
        at += rank[:, -1]
    return out.reshape(c, -1)[:, :n]


def _narrow(v: np.ndarray) -> bytes:
    for kind in ("<i1", "<i2", "<i4", "<i8"):
        if not len(v) or np.iinfo(kind).min <= v.min() and v.max() <= np.iinfo(kind).max:
            return bytes([int(kind[2])]) + zlib.compress(v.astype(kind).tobytes(), 6)
    raise AssertionError


def _classes(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sign and bit length, magnitude) of each value."""
    magnitude = np.where(v < 0, -(v + 1), v).astype(np.uint64)
    bits = np.where(magnitude > 0, np.frexp(magnitude.astype(np.float64))[1], 0)
    over = (bits > 0) & (magnitude >> np.maximum(bits - 1, 0).astype(np.uint64) == 0)  # rounding to a power of two
    bits = bits - over
    return bits * 2 + (v < 0), magnitude


def _pack_low(magnitude: np.ndarray, bits: np.ndarray) -> bytes:
    """The bits below the leading one of each magnitude."""
    n = np.maximum(bits - 1, 0)
    at = np.repeat(np.cumsum(n) - n, n)
    j = np.arange(int(n.sum())) - at
    flat = (np.repeat(magnitude, n) >> j.astype(np.uint64) & np.uint64(1)).astype(np.uint8)
    return np.packbits(flat, bitorder="little").tobytes()


def _unpack_low(blob: bytes, bits: np.ndarray) -> np.ndarray:
    n = np.maximum(bits - 1, 0)
    total = int(n.sum())
    flat = np.unpackbits(np.frombuffer(blob, np.uint8), bitorder="little")[:total].astype(np.uint64)
    first = np.cumsum(n) - n
    j = np.arange(total) - np.repeat(first, n)
    low = np.zeros(len(bits), np.uint64)
    some = n > 0
    if total:
        low[some] = np.add.reduceat(flat << j.astype(np.uint64), first[some])
    return low + np.where(bits > 0, np.uint64(1) << np.maximum(bits - 1, 0).astype(np.uint64), np.uint64(0))


def pack(columns: list[np.ndarray]) -> list[bytes]:
    """One byte string for each column of integers; all columns are equally long."""
    out: list[bytes | None] = [None] * len(columns)
    coded = []  # (column, head, frequencies, symbols, tail)
    for i, v in enumerate(columns):
        v = np.asarray(v, np.int64)
        if not len(v) or v[0] == v[-1] and (v == v[0]).all():
            out[i] = bytes([CONSTANT]) + put_varints([zigzag(int(v[0])) if len(v) else 0])
            continue
        flips = np.flatnonzero(v[1:] != v[:-1]) + 1
        if len(flips) < len(v) // 16:
            edge = np.concatenate(([0], flips, [len(v)]))
            body = put_varints([len(flips) + 1, *(x for a, z in zip(edge, edge[1:]) for x in (zigzag(int(v[a])), int(z - a)))])
            out[i] = bytes([RUNS]) + body
        lo, hi = int(v.min()), int(v.max())
        if hi - lo < 1 << 16:
            counts = np.bincount(v - lo, minlength=hi - lo + 1)
            values = np.flatnonzero(counts)
            counts, few = counts[values], len(values) <= MOST_SYMBOLS
            values = values + lo
        else:
            few = False
        if few:
            rank = np.zeros(hi - lo + 1, np.int64)
            rank[values - lo] = np.arange(len(values))
            freq = _frequencies(counts)
            gaps = np.diff(values, prepend=values[0])
            head = bytes([ENTROPY]) + put_varints([len(values), zigzag(int(values[0])), *gaps[1:].tolist(), *freq.tolist()])
            coded.append((i, head, freq, rank[v - lo], b""))
        else:
            kind, magnitude = _classes(v)
            counts = np.bincount(kind)
            some = np.flatnonzero(counts)
            rank = np.zeros(len(counts), np.int64)
            rank[some] = np.arange(len(some))
            freq = _frequencies(counts[some])
            tail = _pack_low(magnitude, kind >> 1)
            head = bytes([SPLIT]) + put_varints([len(tail), len(some), *some.tolist(), *freq.tolist()])
            coded.append((i, head, freq, rank[kind], tail))
    if coded:
        streams = _ans_encode(np.stack([s for *_, s, _ in coded]), [f for _, _, f, _, _ in coded])
        for (i, head, _, _, tail), stream in zip(coded, streams):
            found = head + tail + stream
            plain = bytes([PLAIN]) + _narrow(np.asarray(columns[i], np.int64)) if len(columns[i]) < 4096 or head[0] == SPLIT else None
            out[i] = min([x for x in (out[i], found, plain) if x is not None], key=len)
    return out


def unpack(blobs: list[bytes], n: int) -> list[np.ndarray]:
    """The columns behind byte strings of ``pack``."""
    out: list[np.ndarray | None] = [None] * len(blobs)
    coded = []
    for i, b in enumerate(blobs):
        kind = b[0]
        if kind == CONSTANT:
            out[i] = np.full(n, unzigzag(get_varints(b, 1, 1)[0][0]), np.int64)
        elif kind == RUNS:
            (m,), at = get_varints(b, 1, 1)
            flat, _ = get_varints(b, at, 2 * m)
            out[i] = np.repeat(np.array([unzigzag(x) for x in flat[::2]], np.int64), flat[1::2])
        elif kind == PLAIN:
            out[i] = np.frombuffer(zlib.decompress(b[2:]), f"<i{b[1]}").astype(np.int64)
        elif kind == ENTROPY:
            (m, first), at = get_varints(b, 1, 2)
            rest, at = get_varints(b, at, 2 * m - 1)
            values = np.cumsum(np.array([unzigzag(first), *rest[: m - 1]], np.int64))
            coded.append((i, values, None, np.array(rest[m - 1 :], np.int64), b[at:]))
        else:
            (size, m), at = get_varints(b, 1, 2)
            rest, at = get_varints(b, at, 2 * m)
            coded.append((i, np.array(rest[:m], np.int64), b[at : at + size], np.array(rest[m:], np.int64), b[at + size :]))
    if coded:
        symbols = _ans_decode([c[4] for c in coded], [c[3] for c in coded], n)
        for (i, values, tail, _, _), s in zip(coded, symbols):
            got = values[s]
            if tail is not None:
                magnitude = _unpack_low(tail, got >> 1).astype(np.int64)
                got = np.where(got & 1, -magnitude - 1, magnitude)
            out[i] = got
    return out
