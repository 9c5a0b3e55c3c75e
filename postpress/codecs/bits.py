"""Whole-array bit work: magnitudes, bit fields, ragged ranges, 7-bit byte chains."""

from __future__ import annotations

import numpy as np

U = np.uint64
ONE = U(1)


def magnitudes(values: np.ndarray) -> np.ndarray:
    """Bits that hold value - 1 (0 for 1), exactly for all 64-bit values."""
    v = values.astype(np.uint64) - ONE
    out = np.zeros(len(v), np.int64)
    for step in (32, 16, 8, 4, 2, 1):
        big = v >= (ONE << U(step))
        out[big] += step
        v = np.where(big, v >> U(step), v)
    return out + (v > 0)


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """starts[k], starts[k] + 1, ... for lengths[k] steps, for all k in turn."""
    lengths = np.asarray(lengths, np.int64)
    ends = np.cumsum(lengths)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(np.asarray(starts, np.int64) - (ends - lengths), lengths)


def pack(values: np.ndarray, widths: np.ndarray, owner: np.ndarray, owners: int) -> list[bytes]:
    """Bit fields, low bit first, in order; one byte string for each owner, byte-aligned. owner: rising."""
    widths = widths.astype(np.int64)
    bits = np.bincount(owner, weights=widths, minlength=owners).astype(np.int64)
    size = (bits + 7) // 8
    at = np.concatenate([[0], np.cumsum(size)])
    upto = np.concatenate([[0], np.cumsum(widths)])
    first = np.concatenate([[0], np.cumsum(bits)])
    place = upto[:-1] - first[owner] + 8 * at[owner]
    field = np.zeros(8 * int(at[-1]), np.uint8)
    v = values.astype(np.uint64)
    for k in range(int(widths.max()) if len(widths) else 0):
        live = np.flatnonzero(widths > k)
        field[place[live] + k] = (v[live] >> U(k)).astype(np.uint8) & 1
    data = np.packbits(field, bitorder="little").tobytes()
    return [data[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def unpack(field: np.ndarray, place: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """Bit fields at given bit places of an array of bits."""
    out = np.zeros(len(place), np.uint64)
    for k in range(int(widths.max()) if len(widths) else 0):
        live = np.flatnonzero(widths > k)
        out[live] |= field[place[live] + k].astype(np.uint64) << U(k)
    return out


def joined_bits(data: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bits of all byte strings in a row, and the bit at which each begins."""
    at = np.concatenate([[0], np.cumsum([len(d) for d in data])]).astype(np.int64)
    return np.unpackbits(np.frombuffer(b"".join(data), np.uint8), bitorder="little"), at[:-1] * 8


def chain_lengths(values: np.ndarray) -> np.ndarray:
    return np.maximum(1, (magnitudes(values) + 6) // 7)


def chain_encode(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all values (value - 1 by 7 bits, low piece first, 128 where more follow) and how many each has."""
    n = chain_lengths(values)
    v = np.repeat(values.astype(np.uint64) - ONE, n)
    j = ragged(np.zeros(len(n)), n)
    more = j < np.repeat(n - 1, n)
    return ((v >> (U(7) * j.astype(np.uint64))).astype(np.uint8) & 127) | (more.astype(np.uint8) << 7), n


def chain_decode(raw: np.ndarray) -> np.ndarray:
    if not len(raw):
        return np.zeros(0, np.uint64)
    last = np.flatnonzero(raw < 128)
    starts = np.concatenate([[0], last[:-1] + 1])
    n = last - starts + 1
    j = ragged(np.zeros(len(n)), n).astype(np.uint64)
    pieces = (raw[: last[-1] + 1].astype(np.uint64) & U(127)) << (U(7) * j)
    return np.bitwise_or.reduceat(pieces, starts) + ONE
