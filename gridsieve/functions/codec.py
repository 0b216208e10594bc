"""Codecs for the ones of a segment, on whole arrays of segments at once (numpy).

Input everywhere: ``local`` (places within their segments, ascending, repeats allowed) and ``sizes`` (ones of each segment).
Each segment's code begins at a byte, so that it decodes alone.
"""

from __future__ import annotations

import math

import numpy as np


def first_of(sizes: np.ndarray) -> np.ndarray:
    return np.cumsum(sizes) - sizes


def deltas(local: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The first place, then the steps between neighbours."""
    d = np.diff(local, prepend=0)
    head = first_of(sizes)[sizes > 0]
    d[head] = local[head]
    return d


def remainder_bits(r: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray]:
    """Code and width of remainders: fixed width for powers of two, truncated binary else."""
    b = max(0, math.ceil(math.log2(m)))
    short = (1 << b) - m
    if not short:
        return r, np.full(len(r), b)
    low = r < short
    return np.where(low, r, r + short), np.where(low, b - 1, b)


def pack(bits: np.ndarray, nbits: np.ndarray) -> list[bytes]:
    """Byte strings of segments whose bits stand at byte bounds."""
    data = np.packbits(bits).tobytes()
    width = (nbits + 7) // 8
    at = first_of(width)
    return [data[a : a + w] for a, w in zip(at.tolist(), width.tolist(), strict=True)]


def golomb_encode(local: np.ndarray, sizes: np.ndarray, m: int) -> tuple[list[bytes], np.ndarray]:
    """Unary quotients and (truncated) binary remainders of the deltas; payloads and numbers of bits."""
    d = deltas(local, sizes)
    q, (code, width) = d // m, remainder_bits(d % m, m)
    length = q + 1 + width
    seg = np.repeat(np.arange(len(sizes)), sizes)
    nbits = np.bincount(seg, length, len(sizes)).astype(np.int64)
    base = first_of((nbits + 7) // 8 * 8)
    total = np.cumsum(length) - length
    at = total - np.repeat(first_of(nbits), sizes) + base[seg]
    bits = np.zeros(int(((nbits + 7) // 8 * 8).sum()), np.uint8)
    bits[np.repeat(at - (np.cumsum(q) - q), q) + np.arange(q.sum())] = 1
    for k in range(int(width.max(initial=0))):
        has = width > k
        bits[(at + q + 1 + k)[has]] = (code[has] >> (width[has] - 1 - k)) & 1
    return pack(bits, nbits), nbits


def golomb_decode(payloads: list[bytes], sizes: np.ndarray, m: int) -> np.ndarray:
    """The places of all segments in a row: the i-th codes of all segments are read together."""
    raw = np.frombuffer(b"".join(payloads), np.uint8)
    bits = np.unpackbits(raw)
    n = len(bits)
    zero = np.where(bits == 0, np.arange(n), n)
    next_zero = np.minimum.accumulate(zero[::-1])[::-1] if n else zero
    padded = np.concatenate([bits, np.zeros(64, np.uint8)]).astype(np.int64)
    b = max(0, math.ceil(math.log2(m)))
    short = (1 << b) - m
    at = first_of(np.array([len(p) for p in payloads], np.int64)) * 8
    out = np.zeros(int(sizes.sum()), np.int64)
    head, last = first_of(sizes), np.zeros(len(sizes), np.int64)
    for i in range(int(sizes.max(initial=0))):
        live = np.flatnonzero(sizes > i)
        p = at[live]
        stop = next_zero[p]
        q = stop - p
        p = stop + 1
        r = np.zeros(len(live), np.int64)
        fixed = b - 1 if short else b
        for k in range(fixed):
            r = 2 * r + padded[p + k]
        p = p + fixed
        if short:
            more = r >= short
            r = np.where(more, 2 * r + padded[p] - short, r)
            p = p + more
        last[live] += q * m + r
        out[head[live] + i] = last[live]
        at[live] = p
    return out


def elias_fano_shape(grid: int, beta: int) -> tuple[int, int]:
    """Low bits, and buckets of the high part."""
    low = int(math.floor(math.log2(grid)))
    return low, -(-grid * beta >> low)


def elias_fano_encode(local: np.ndarray, sizes: np.ndarray, grid: int, beta: int) -> tuple[list[bytes], np.ndarray]:
    """Low bits verbatim, then bucket counts in unary with stop bits."""
    low, buckets = elias_fano_shape(grid, beta)
    nbits = sizes * low + sizes + buckets
    base = first_of((nbits + 7) // 8 * 8)
    seg = np.repeat(np.arange(len(sizes)), sizes)
    nth = np.arange(len(local)) - np.repeat(first_of(sizes), sizes)
    bits = np.zeros(int(((nbits + 7) // 8 * 8).sum()), np.uint8)
    for k in range(low):
        bits[base[seg] + nth * low + k] = (local >> (low - 1 - k)) & 1
    bits[base[seg] + sizes[seg] * low + (local >> low) + nth] = 1
    return pack(bits, nbits), nbits


def elias_fano_decode(payloads: list[bytes], sizes: np.ndarray, grid: int, beta: int) -> np.ndarray:
    low, buckets = elias_fano_shape(grid, beta)
    bits = np.unpackbits(np.frombuffer(b"".join(payloads), np.uint8))
    base = first_of(np.array([len(p) for p in payloads], np.int64)) * 8
    seg = np.repeat(np.arange(len(sizes)), sizes)
    nth = np.arange(len(seg)) - np.repeat(first_of(sizes), sizes)
    # The unary parts of all segments in a row: a segment has as many set bits as ones.
    length = sizes + buckets
    place = np.repeat(base + sizes * low - first_of(length), length) + np.arange(length.sum())
    high = np.flatnonzero(bits[place]) - first_of(length)[seg] - nth
    lows = np.zeros(len(seg), np.int64)
    for k in range(low):
        lows = 2 * lows + bits[base[seg] + nth * low + k]
    return (high << low) + lows


def bitmap_encode(local: np.ndarray, sizes: np.ndarray, grid: int, beta: int) -> tuple[list[bytes], np.ndarray]:
    """One bit a cell; repeats are lost."""
    width = -(-grid * beta // 8) * 8
    bits = np.zeros(width * len(sizes), np.uint8)
    bits[np.repeat(np.arange(len(sizes)), sizes) * width + local] = 1
    nbits = np.full(len(sizes), grid * beta)
    return pack(bits, np.full(len(sizes), width)), nbits


def bitmap_decode(payloads: list[bytes], sizes: np.ndarray, grid: int, beta: int) -> np.ndarray:
    width = -(-grid * beta // 8) * 8
    return np.flatnonzero(np.unpackbits(np.frombuffer(b"".join(payloads), np.uint8))) % width


def encode(codec: str, local: np.ndarray, sizes: np.ndarray, grid: int, beta: int) -> tuple[list[bytes], np.ndarray]:
    if codec in ("golomb", "rice"):
        return golomb_encode(local, sizes, grid)
    return {"elias_fano": elias_fano_encode, "bitmap": bitmap_encode}[codec](local, sizes, grid, beta)


#: Bytes of code that are decoded at once: a few arrays of 64 bits for each of their bits are held meanwhile.
AT_ONCE = 1 << 18


def decode(codec: str, payloads: list[bytes], sizes: np.ndarray, grid: int, beta: int) -> np.ndarray:
    """The places of all segments in a row, some segments at a time."""
    part = np.cumsum([len(p) for p in payloads], dtype=np.int64) // AT_ONCE
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(payloads)]
    if len(cuts) == 2:
        return decode_once(codec, payloads, sizes, grid, beta)
    return np.concatenate([decode_once(codec, payloads[a:b], sizes[a:b], grid, beta) for a, b in zip(cuts, cuts[1:])])


def decode_once(codec: str, payloads: list[bytes], sizes: np.ndarray, grid: int, beta: int) -> np.ndarray:
    if codec in ("golomb", "rice"):
        return golomb_decode(payloads, sizes, grid)
    return {"elias_fano": elias_fano_decode, "bitmap": bitmap_decode}[codec](payloads, sizes, grid, beta)


def exact_cells(x: np.ndarray, x0: np.ndarray, x1: np.ndarray, c0: np.ndarray, c1: np.ndarray, grid: int) -> np.ndarray:
    """c0 * grid + (x - x0) * (c1 - c0) * grid div (x1 - x0), exact; in 64 bits where the product is split, else in big integers.

    Differences are taken as unsigned numbers: knots may be more than 2^63 apart.
    """
    if not len(x):
        return np.zeros(0, np.int64)
    x, x0, x1 = (np.asarray(v, np.int64).view(np.uint64) for v in (x, x0, x1))
    length, rise, run = np.maximum(x1 - x0, np.uint64(1)), (c1 - c0) * grid, x - x0
    wide = int(length.max()).bit_length()
    low = max(0, wide + int(rise.max()).bit_length() - 64)  # bits of the rise that are multiplied apart
    if not low and (run <= length).all():
        return c0 * grid + (run * rise.astype(np.uint64) // length).astype(np.int64)
    if wide + low < 64 and (run <= length).all():
        rise = rise.astype(np.uint64)
        half = np.uint64(low)
        t = run * (rise >> half)
        rest = ((t % length) << half) + run * (rise & np.uint64((1 << low) - 1))
        return c0 * grid + (((t // length) << half) + rest // length).astype(np.int64)
    return np.array([a * grid + (b * r) // n for a, b, r, n in zip(c0.tolist(), run.tolist(), rise.tolist(), length.tolist(), strict=True)], np.int64)
