"""Codecs without an entropy coder: byte chains, packed words, packed blocks, patched blocks, lanes, interpolation."""

from __future__ import annotations

import numpy as np

from .base import Codec, Coded, checked, coded, owners
from .bits import ONE, U, chain_decode, chain_encode, chain_lengths, joined_bits, magnitudes, pack, ragged, unpack
from ..functions.columns import S16, S26


def by_owner(raw: np.ndarray, counts: np.ndarray) -> list[bytes]:
    """Consecutive stretches of raw with the given byte counts."""
    data, at = raw.tobytes(), np.concatenate([[0], np.cumsum(counts)]).tolist()
    return [data[a:b] for a, b in zip(at, at[1:], strict=False)]


def sums(x: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(x)])
    return total[offsets[1:]] - total[offsets[:-1]]


class ByteChain(Codec):
    """7 bits a byte, low piece first; a value's bytes but the last carry 128."""

    name = "bytechain"

    def encode(self, values, offsets):
        raw, n = chain_encode(checked(values))
        return coded(by_owner(raw, sums(n, offsets)))

    def decode(self, data, n):
        return chain_decode(np.frombuffer(b"".join(data), np.uint8))


# --- words ------------------------------------------------------------------------------------------------------

#: Layouts of 28 payload bits as (count, width) runs, and those of 60 bits.
UNIFORM28 = [((28, 1),), ((14, 2),), ((9, 3),), ((7, 4),), ((5, 5),), ((4, 7),), ((3, 9),), ((2, 14),), ((1, 28),)]
MIXED28 = [
    ((28, 1),),
    ((7, 2), (14, 1)),
    ((7, 1), (7, 2), (7, 1)),
    ((14, 1), (7, 2)),
    ((14, 2),),
    ((1, 4), (8, 3)),
    ((1, 3), (4, 4), (3, 3)),
    ((7, 4),),
    ((4, 5), (2, 4)),
    ((2, 4), (4, 5)),
    ((3, 6), (2, 5)),
    ((2, 5), (3, 6)),
    ((4, 7),),
    ((1, 10), (2, 9)),
    ((2, 14),),
    ((1, 28),),
]
UNIFORM60 = [((60, 1),), ((30, 2),), ((20, 3),), ((15, 4),), ((12, 5),), ((10, 6),), ((8, 7),), ((7, 8),), ((6, 10),), ((5, 12),), ((4, 15),), ((3, 20),), ((2, 30),), ((1, 60),)]


class WordPack(Codec):
    """Words of a 4-bit selector and 28 or 60 payload bits; the packing is greedy from the left, or optimal."""

    def __init__(self, layout: str = "9", parse: str = "greedy"):
        self.layout, self.parse = layout, parse
        self.name = {"9": "wordpack9", "16": "wordpack16", "28r": "wordpack28r", "64": "wordpack64"}[layout] + ("_optimal" if parse == "optimal" else "")
        self.layouts = {"9": UNIFORM28, "16": MIXED28, "28r": UNIFORM28, "64": UNIFORM60}[layout]
        self.payload = 60 if layout == "64" else 28
        self.word = np.dtype("<u8") if layout == "64" else np.dtype("<u4")
        #: Longest runs of ones that run selectors hold; their selectors follow those of the layouts.
        self.runs = {"28r": [(1 << 28) - 1], "64": [120, 240]}.get(layout, [])

    def _spans(self, mag: np.ndarray, end: np.ndarray, ones_end: np.ndarray) -> np.ndarray:
        """layouts x places: values that a word from here holds, 0 if the layout doesn't fit."""
        n = len(mag)
        at = np.arange(n)
        # first place from here on whose magnitude is over a width
        over: dict[int, np.ndarray] = {}
        for w in sorted({w for lay in self.layouts for _, w in lay}):
            stop = np.flatnonzero(mag > w)
            over[w] = np.append(np.append(stop, n)[np.searchsorted(stop, at)], n)
        rows = []
        for lay in self.layouts:
            fits, place = np.ones(n, bool), at.copy()
            for count, w in lay:
                to = np.minimum(place + count, end)
                fits &= (over[w][np.minimum(place, n)] >= to) | (place >= end)
                place = to
            rows.append(np.where(fits, place - at, 0))
        for k, most in enumerate(self.runs):
            run = np.minimum(ones_end - at, most)
            # a run shorter than a plain word of ones gains nothing; fixed runs must be full
            rows.append(np.where(run == most, run, 0) if self.layout == "64" else run)
            del k
        return np.stack(rows)

    def encode(self, values, offsets):
        values = checked(values)
        n = len(values)
        lane = owners(offsets)
        mag = magnitudes(values)
        if n and mag.max() > self.payload:
            raise ValueError(f"a value has more than {self.payload} bits")
        end = offsets[1:][lane]
        stop = np.flatnonzero(values != 1)
        ones_end = np.minimum(np.append(stop, n)[np.searchsorted(stop, np.arange(n))], end)
        spans = self._spans(mag, end, ones_end)
        if self.parse == "optimal":
            choice = self._best(spans, end)
        else:
            choice = spans.argmax(0)
        span = spans[choice, np.arange(n)] if n else np.zeros(0, np.int64)
        # which places begin words: all lists step on together
        begins = []
        here = offsets[:-1][np.diff(offsets) > 0]
        while len(here):
            begins.append(here)
            nxt = here + span[here]
            here = nxt[nxt < end[here]]
        at = np.sort(np.concatenate(begins)) if begins else np.zeros(0, np.int64)
        sel, took = choice[at], span[at]
        widths, shifts = self._tables()
        word_of = np.repeat(np.arange(len(at)), took)
        inner = ragged(np.zeros(len(at)), took)
        plain = sel[word_of] < len(self.layouts)
        col = np.where(plain, inner, 0)
        shift = np.where(plain, shifts[np.where(plain, sel[word_of], 0), col], 0).astype(np.uint64)
        part = np.where(plain, (values[ragged(at, took)] - ONE) << shift, U(0))
        payload = np.bitwise_or.reduceat(part, np.concatenate([[0], np.cumsum(took)[:-1]]).astype(np.int64)) if len(at) else np.zeros(0, np.uint64)
        run = sel >= len(self.layouts)
        payload[run] = took[run].astype(np.uint64)
        words = (payload << U(4)) | sel.astype(np.uint64)
        counts = np.bincount(lane[at], minlength=len(offsets) - 1) if n else np.zeros(len(offsets) - 1, np.int64)
        used = np.array([sum(c * w for c, w in lay) for lay in self.layouts] + [self.payload] * len(self.runs))
        size = self.word.itemsize
        waste = np.bincount(lane[at], weights=(8 * size - 4 - used[sel]), minlength=len(offsets) - 1) if n else 0
        del widths
        return coded(by_owner(np.frombuffer(words.astype(self.word).tobytes(), np.uint8), counts * size), selector=4 * counts, waste=waste, words=counts, selectors=sel)

    def _best(self, spans: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Fewest words: dynamic programming from the end."""
        n = spans.shape[1]
        cost = np.zeros(n + 1, np.int64)
        choice = np.zeros(n, np.int64)
        for i in range(n - 1, -1, -1):
            live = spans[:, i] > 0
            to = i + spans[:, i]
            price = np.where(live, np.where(to < end[i], cost[np.minimum(to, n)], 0) + 1, 1 << 60)
            choice[i] = int(price.argmin())
            cost[i] = price[choice[i]]
        return choice

    def _tables(self) -> tuple[np.ndarray, np.ndarray]:
        widths = np.zeros((len(self.layouts), 64), np.int64)
        for k, lay in enumerate(self.layouts):
            flat = [w for c, w in lay for _ in range(c)]
            widths[k, : len(flat)] = flat
        return widths, np.cumsum(widths, 1) - widths

    def decode(self, data, n):
        words = np.frombuffer(b"".join(data), self.word).astype(np.uint64)
        per = np.array([len(d) // self.word.itemsize for d in data])
        lane = np.repeat(np.arange(len(data)), per)
        sel, payload = (words & U(15)).astype(np.int64), words >> U(4)
        widths, shifts = self._tables()
        sizes = np.array([sum(c for c, _ in lay) for lay in self.layouts] + self.runs, np.int64)
        count = sizes[sel]
        if self.layout == "28r":
            count = np.where(sel >= len(self.layouts), payload.astype(np.int64), count)
        # the last word of a list may be part full
        upto = np.concatenate([[0], np.cumsum(count)])
        begin = upto[:-1] - upto[np.concatenate([[0], np.cumsum(per)])[:-1]][lane]
        count = np.minimum(count, n[lane] - begin)
        word_of, inner = np.repeat(np.arange(len(words)), count), ragged(np.zeros(len(words)), count)
        plain = sel[word_of] < len(self.layouts)
        k, col = np.where(plain, sel[word_of], 0), np.where(plain, inner, 0)
        got = (payload[word_of] >> shifts[k, col].astype(np.uint64)) & ((ONE << widths[k, col].astype(np.uint64)) - ONE)
        return np.where(plain, got, U(0)) + ONE


# --- blocks -----------------------------------------------------------------------------------------------------


def blocks_of(offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First place, length and list of each block; a list's last block may be short."""
    n = np.diff(offsets)
    per = -(-n // size)
    lane = np.repeat(np.arange(len(n)), per)
    k = ragged(np.zeros(len(n)), per)
    first = offsets[:-1][lane] + k * size
    return first, np.minimum(size, offsets[1:][lane] - first), lane


def block_max(x: np.ndarray, first: np.ndarray) -> np.ndarray:
    return np.maximum.reduceat(x, first) if len(first) else np.zeros(0, np.int64)


class BlockPack(Codec):
    """Blocks of `size` values in equal widths from s; selectors in front of the list, or eight to a group in front of its payloads."""

    def __init__(self, s=S16, size: int = 8, sel_bits: int | None = None, selectors: str = "front"):
        self.s, self.size = np.array(s), size
        self.sel_bits = sel_bits or (4 if len(s) <= 16 else 8)
        self.selectors = selectors
        self.name = f"blockpack{len(s)}_{size}" + ("_grouped" if selectors == "grouped" else "")

    def _split(self, values, offsets):
        first, length, lane = blocks_of(offsets, self.size)
        top = block_max(magnitudes(values), first)
        sel = np.searchsorted(self.s, top)
        if len(sel) and sel.max() >= len(self.s):
            raise ValueError(f"a value has more than {self.s[-1]} bits")
        return first, length, lane, sel

    def encode(self, values, offsets):
        values = checked(values)
        first, length, lane, sel = self._split(values, offsets)
        lists = len(offsets) - 1
        width = np.repeat(self.s[sel], length)
        blocks = np.bincount(lane, minlength=lists)
        if self.selectors == "grouped":
            # one stream: the eight selectors of a group, then its payloads
            g = ragged(np.zeros(lists), blocks) // 8
            key_sel = np.stack([lane, g, np.zeros(len(sel), int)])
            of = np.repeat(np.arange(len(sel)), length)
            key_val = np.stack([lane[of], g[of], np.ones(len(of), int)])
            keys = np.concatenate([key_sel, key_val], axis=1)
            order = np.lexsort(keys[::-1])
            v = np.concatenate([sel.astype(np.uint64), values - ONE])[order]
            w = np.concatenate([np.full(len(sel), self.sel_bits), width])[order]
            data = pack(v, w, keys[0][order], lists)
            bits = np.bincount(lane, weights=length * self.s[sel] + self.sel_bits, minlength=lists).astype(np.int64)
            return coded(data, selector=self.sel_bits * blocks, framing=-bits % 8, selectors=sel)
        head = pack(sel.astype(np.uint64), np.full(len(sel), self.sel_bits), lane, lists)
        body = pack(values - ONE, width, owners(offsets), lists)
        bits = np.bincount(lane, weights=length * self.s[sel], minlength=lists).astype(np.int64)
        framing = (-(self.sel_bits * blocks) % 8) + (-bits % 8)
        return coded([a + b for a, b in zip(head, body, strict=True)], selector=self.sel_bits * blocks, framing=framing, selectors=sel)

    def decode(self, data, n):
        offsets = np.concatenate([[0], np.cumsum(n)])
        first, length, lane = blocks_of(offsets, self.size)
        blocks = np.bincount(lane, minlength=len(n))
        field, begin = joined_bits(data)
        inner = ragged(np.zeros(len(n)), blocks)
        if self.selectors == "grouped":
            return self._decode_grouped(field, begin, first, length, lane, inner, n)
        sel = unpack(field, begin[lane] + inner * self.sel_bits, np.full(len(lane), self.sel_bits)).astype(np.int64)
        width = np.repeat(self.s[sel], length)
        start = begin + 8 * (-(-(blocks * self.sel_bits) // 8))
        upto = np.cumsum(width) - width
        place = upto - np.append(upto, 0)[np.minimum(offsets[:-1], len(upto))][owners(offsets)] + start[owners(offsets)]
        return unpack(field, place, width) + ONE

    def _decode_grouped(self, field, begin, first, length, lane, inner, n):
        out = np.zeros(int(n.sum()), np.uint64)
        at = begin.copy()
        for g in range(int(inner.max()) // 8 + 1 if len(inner) else 0):
            mine = np.flatnonzero(inner // 8 == g)
            of = lane[mine]
            sel = unpack(field, at[of] + (inner[mine] % 8) * self.sel_bits, np.full(len(mine), self.sel_bits)).astype(np.int64)
            lists, count = np.unique(of, return_counts=True)
            at[lists] += count * self.sel_bits
            width = np.repeat(self.s[sel], length[mine])
            where = ragged(first[mine], length[mine])
            owner = np.repeat(of, length[mine])
            upto = np.cumsum(width) - width
            heads = np.searchsorted(owner, lists)
            out[where] = unpack(field, upto - np.repeat(upto[heads], np.diff(np.append(heads, len(owner)))) + at[owner], width)
            at[lists] += np.bincount(owner, weights=width, minlength=len(n)).astype(np.int64)[lists]
        return out + ONE


def split_chains(data: list[bytes], counts: np.ndarray) -> tuple[np.ndarray, list[bytes]]:
    """The first counts[k] chained numbers of each byte string, and what is behind them."""
    raw = np.frombuffer(b"".join(data), np.uint8)
    at = np.concatenate([[0], np.cumsum([len(d) for d in data])]).astype(np.int64)
    ends = np.flatnonzero(raw < 128)
    first = np.searchsorted(ends, at[:-1])
    stop = np.where(counts > 0, np.append(ends, 0)[np.minimum(first + counts - 1, len(ends))] + 1, at[:-1])
    numbers = chain_decode(raw[ragged(at[:-1], stop - at[:-1])]).astype(np.int64) - 1
    return numbers, [raw[a:b].tobytes() for a, b in zip(stop.tolist(), at[1:].tolist(), strict=True)]


class PatchPack(Codec):
    """Blocks in a width that covers most values; the high parts of the others, with their places, are patched in.

    width "quantile": the least width that covers nine in ten values. "best": the width of least total cost, tried for all.
    The others' place gaps and high parts are byte chains ("quantile") or 28-bit mixed words ("best").
    """

    def __init__(self, size: int = 128, width: str = "best"):
        self.size, self.width = size, width
        self.name = "patchpack_opt" if width == "best" else "patchpack"
        self.inner: Codec = WordPack("16") if width == "best" else ByteChain()

    def _cost(self, mag: np.ndarray, first: np.ndarray, length: np.ndarray) -> np.ndarray:
        if self.width == "quantile":
            out = np.zeros(len(first), np.int64)
            left = np.ones(len(first), bool)
            for w in range(int(mag.max()) + 1 if len(mag) else 0):
                over = np.add.reduceat((mag > w).astype(np.int64), first)
                done = left & (over * 10 <= length)
                out[done], left = w, left & ~done
            return out
        best, out = np.full(len(first), 1 << 60), np.zeros(len(first), np.int64)
        for w in range(int(mag.max()) + 1 if len(mag) else 0):
            over = mag > w
            # a place gap takes about 8 bits with its share of a word, a high part its magnitude rounded up
            price = np.add.reduceat(np.where(over, 8 + (mag - w) * 1.15, 0.0), first) + w * length
            better = price < best
            best, out = np.where(better, price, best), np.where(better, w, out)
        return out

    def encode(self, values, offsets):
        values = checked(values)
        lists = len(offsets) - 1
        first, length, lane = blocks_of(offsets, self.size)
        mag = magnitudes(values)
        width = self._cost(mag, first, length)
        block_of = np.repeat(np.arange(len(first)), length)
        w = width[block_of]
        low = (values - ONE) & ((ONE << w.astype(np.uint64)) - ONE)
        out = np.flatnonzero(mag > w)
        count = np.bincount(block_of[out], minlength=len(first))
        head = pack(np.stack([width, count], 1).reshape(-1).astype(np.uint64), np.tile([6, 8], len(first)), np.repeat(lane, 2), lists)
        body = pack(low, w, owners(offsets), lists)
        place = out - first[block_of[out]]
        heads = np.concatenate([[True], block_of[out][1:] != block_of[out][:-1]]) if len(out) else np.zeros(0, bool)
        gap = np.where(heads, place + 1, place - np.concatenate([[0], place[:-1]]) if len(out) else place)
        high = (values[out] - ONE) >> w[out].astype(np.uint64)
        # two streams a list: place gaps (from 1) and high parts (1 or more)
        per = np.bincount(lane[block_of[out]], minlength=lists)
        cut = np.concatenate([[0], np.cumsum(per)])
        gaps, highs = self.inner.encode(gap.astype(np.uint64), cut), self.inner.encode(high, cut)
        raw, size = chain_encode(np.array([len(g) + 1 for g in gaps.data], np.uint64))
        data = [b"".join(x) for x in zip(head, body, by_owner(raw, size), gaps.data, highs.data, strict=True)]
        blocks = np.bincount(lane, minlength=lists)
        return coded(data, selector=14 * blocks, framing=8 * size + (-14 * blocks % 8), exceptions=per)

    def decode(self, data, n):
        offsets = np.concatenate([[0], np.cumsum(n)])
        first, length, lane = blocks_of(offsets, self.size)
        blocks = np.bincount(lane, minlength=len(n))
        field, begin = joined_bits(data)
        inner = ragged(np.zeros(len(n)), blocks)
        at = begin[lane] + 14 * inner
        width = unpack(field, at, np.full(len(at), 6)).astype(np.int64)
        count = unpack(field, at + 6, np.full(len(at), 8)).astype(np.int64)
        w = np.repeat(width, length)
        start = begin + 8 * (-(-14 * blocks // 8))
        upto = np.cumsum(w) - w
        lead = np.append(upto, 0)[np.minimum(offsets[:-1], len(upto))]
        out = unpack(field, upto - lead[owners(offsets)] + start[owners(offsets)], w)
        size = (np.bincount(lane, weights=width * length, minlength=len(n)).astype(np.int64) + 7) // 8
        tails = [d[(s - b) // 8 + z :] for d, s, b, z in zip(data, start.tolist(), begin.tolist(), size.tolist(), strict=True)]
        per = np.bincount(lane, weights=count, minlength=len(n)).astype(np.int64)
        cut, tails = split_chains(tails, np.ones(len(tails), np.int64))
        gaps, highs = [t[:k] for t, k in zip(tails, cut.tolist(), strict=True)], [t[k:] for t, k in zip(tails, cut.tolist(), strict=True)]
        gap, high = self.inner.decode(gaps, per).astype(np.int64), self.inner.decode(highs, per)
        upto = np.cumsum(gap)
        heads = np.cumsum(count) - count
        base = np.where(heads > 0, np.append(0, upto)[heads], 0)
        place = upto - np.repeat(base, count) - 1 + np.repeat(first, count)
        out[place] |= high << w[place].astype(np.uint64)
        return out + ONE


# --- lanes ------------------------------------------------------------------------------------------------------

#: Values and bits of a group by width code (two codes take 256 bits).
LANE_GROUPS = [(256, 0, 0), (128, 1, 128), (64, 2, 128), (40, 3, 128), (32, 4, 128), (24, 5, 128), (20, 6, 128), (36, 7, 256), (16, 8, 128), (12, 9, 128), (12, 10, 128), (20, 12, 256), (8, 16, 128), (12, 21, 256), (4, 32, 128)]


class LanePack(Codec):
    """Groups of equal widths in 128 or 256 bits; a selector byte tells the width and how often it repeats (to 16)."""

    name = "lanepack"

    def encode(self, values, offsets):
        values = checked(values)
        n, lists = len(values), len(offsets) - 1
        mag, lane = magnitudes(values), owners(offsets)
        if n and mag.max() > 32:
            raise ValueError("a value has more than 32 bits")
        end, at = offsets[1:][lane], np.arange(n)
        rows = []
        for count, w, bits in LANE_GROUPS:
            stop = np.flatnonzero(mag > w)
            over = np.append(stop, n)[np.searchsorted(stop, at)]
            to = np.minimum(at + count, end)
            full = (over >= to) & (bits > 0) | (over >= at + count) & (at + count <= end)
            rows.append(np.where(full, to - at, 0))
        spans = np.stack(rows) if n else np.zeros((len(LANE_GROUPS), 0), np.int64)
        bits = np.array([b for _, _, b in LANE_GROUPS])
        # most values for the bits; a group without payload always wins
        rate = spans / np.maximum(bits[:, None], 1)
        choice = np.where(spans[0] > 0, 0, rate.argmax(0)) if n else np.zeros(0, np.int64)
        span = spans[choice, at] if n else np.zeros(0, np.int64)
        begins, here = [], offsets[:-1][np.diff(offsets) > 0]
        while len(here):
            begins.append(here)
            nxt = here + span[here]
            here = nxt[nxt < end[here]]
        first = np.sort(np.concatenate(begins)) if begins else np.zeros(0, np.int64)
        sel, took, who = choice[first], span[first], lane[first] if n else np.zeros(0, np.int64)
        # selectors: equal neighbours of a list share a byte, up to 16 of them
        new = np.ones(len(sel), bool)
        new[1:] = (sel[1:] != sel[:-1]) | (who[1:] != who[:-1])
        rank = np.arange(len(sel)) - np.maximum.accumulate(np.where(new, np.arange(len(sel)), 0))
        lead = np.flatnonzero(rank % 16 == 0)
        repeat = np.diff(np.append(lead, len(sel)))
        head = by_owner((sel[lead] | (repeat - 1) << 4).astype(np.uint8), np.bincount(who[lead], minlength=lists)) if len(sel) else [b""] * lists
        widths = np.array([w for _, w, _ in LANE_GROUPS])[np.repeat(sel, took)]
        # each group fills its 128 or 256 bits: pad the last field of the group
        group_bits = bits[sel]
        used = took * np.array([w for _, w, _ in LANE_GROUPS])[sel]
        order_val = np.concatenate([values[ragged(first, took)] - ONE, np.zeros(8 * len(sel), np.uint64)])
        pad = group_bits - used
        pads = np.stack([np.clip(pad - 32 * j, 0, 32) for j in range(8)], 1)
        key = np.concatenate([np.repeat(np.arange(len(sel)), took) * 2, np.repeat(np.arange(len(sel)) * 2 + 1, 8)])
        order = np.argsort(key, kind="stable")
        body = pack(order_val[order], np.concatenate([widths, pads.reshape(-1)])[order], who[key[order] // 2] if len(sel) else key[order], lists)
        chains = np.bincount(who[lead], minlength=lists) if len(sel) else np.zeros(lists, np.int64)
        waste = np.bincount(who, weights=pad, minlength=lists) if len(sel) else 0
        raw, size = chain_encode(np.array([len(h) + 1 for h in head], np.uint64))
        data = [b"".join(x) for x in zip(by_owner(raw, size), head, body, strict=True)]
        return coded(data, selector=8 * chains, framing=8 * size, waste=waste)

    def decode(self, data, n):
        out = np.zeros(int(n.sum()), np.uint64)
        if not len(data):
            return out
        size, rest = split_chains(data, np.ones(len(data), np.int64))
        begin = np.cumsum([len(d) for d in rest]) - [len(d) for d in rest]
        head = np.frombuffer(b"".join(rest), np.uint8)[ragged(begin, size)]
        times = (head >> 4).astype(np.int64) + 1
        sel, lane = np.repeat((head & 15).astype(np.int64), times), np.repeat(np.repeat(np.arange(len(data)), size), times)
        tails = [d[k:] for d, k in zip(rest, size.tolist(), strict=True)]
        groups = np.array(LANE_GROUPS)
        field, begin = joined_bits(tails)
        count, width, bits = groups[sel, 0], groups[sel, 1], groups[sel, 2]
        upto, per = np.cumsum(count) - count, np.bincount(lane, minlength=len(data))
        lead = np.concatenate([[0], np.cumsum(per)])[:-1]
        inner = upto - np.append(upto, 0)[np.minimum(lead, len(upto))][lane]
        count = np.minimum(count, n[lane] - inner)
        bit = np.cumsum(bits) - bits
        at = bit - np.append(bit, 0)[np.minimum(lead, len(bit))][lane] + begin[lane]
        j = ragged(np.zeros(len(sel)), count)
        g = np.repeat(np.arange(len(sel)), count)
        return unpack(field, at[g] + j * width[g], width[g]) + ONE


# --- interpolation ----------------------------------------------------------------------------------------------


def centred(y: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rank y of r choices: width of the fixed part, fixed part, and whether one more bit follows (-1 none, else the bit).

    2^w - r codes are a bit shorter than the others; they go to the middle of the range.
    """
    w = magnitudes(r.astype(np.uint64))
    short = (1 << w) - r
    left = (r - short) // 2
    mid = (y >= left) & (y < left + short)
    z = np.where(y < left, y, y - short)
    fixed = np.where(mid, y - left, short + (z >> 1))
    return np.maximum(w - 1, 0), fixed, np.where(mid | (w == 0), -1, z & 1)


class Interpolative(Codec):
    """Running sums coded middle first in the range that what is known leaves; a range without choice costs nothing.

    All ranges of one depth stand together: their fixed bits, then the extra bits. bound "last": the list's last sum is
    stored as a byte chain; a number: the sums' common upper bound, known to both sides.
    """

    def __init__(self, bound: str | int = "last"):
        self.bound, self.name = bound, "interpolative"

    def encode(self, values, offsets):
        values = checked(values)
        lists, n = len(offsets) - 1, np.diff(offsets)
        full = np.flatnonzero(n)
        total = np.cumsum(values.astype(np.int64))
        sums_ = total - np.append(0, total)[offsets[:-1]][owners(offsets)]
        if self.bound == "last":
            i, j = np.zeros(len(full), np.int64), n[full] - 2
            lo, hi = np.zeros(len(full), np.int64), sums_[offsets[full + 1] - 1] if len(full) else np.zeros(0, np.int64)
        else:
            i, j = np.zeros(len(full), np.int64), n[full] - 1
            lo, hi = np.zeros(len(full), np.int64), np.full(len(full), int(self.bound) + 1)
        lane, who, what, width = full, [], [], []
        while len(lane):
            keep = i <= j
            lane, i, j, lo, hi = lane[keep], i[keep], j[keep], lo[keep], hi[keep]
            m = (i + j) // 2
            x = sums_[offsets[lane] + m]
            r = (hi - lo) - (j - i + 1)
            w, fixed, more = centred(x - lo - 1 - (m - i), r)
            extra = more >= 0
            who += [lane, lane[extra]]
            what += [fixed.astype(np.uint64), more[extra].astype(np.uint64)]
            width += [w, np.ones(int(extra.sum()), np.int64)]
            lane, i, j, lo, hi = (np.stack(p, 1).reshape(-1) for p in ((lane, lane), (i, m + 1), (m - 1, j), (lo, x), (x, hi)))
        if who:
            w, v, k = (np.concatenate(p) for p in (who, what, width))
            order = np.argsort(w, kind="stable")
            body = pack(v[order], k[order], w[order], lists)
            bits = np.bincount(w, weights=k, minlength=lists).astype(np.int64)
        else:
            body, bits = [b""] * lists, np.zeros(lists, np.int64)
        framing = -bits % 8
        if self.bound == "last":
            last = np.where(n > 0, np.append(sums_, 0)[np.minimum(offsets[1:] - 1, len(sums_))], 0)
            heads = [chain_encode(np.array([v], np.uint64))[0].tobytes() if v else b"" for v in last.tolist()]
            body = [a + b for a, b in zip(heads, body, strict=True)]
            framing = framing + np.array([8 * len(h) for h in heads], np.int64)
        return coded(body, framing=framing, code_bits=bits)

    def decode(self, data, n):
        offsets = np.concatenate([[0], np.cumsum(n)])
        sums_ = np.zeros(int(offsets[-1]), np.int64)
        full = np.flatnonzero(n)
        last = np.zeros(len(n), np.int64)
        if self.bound == "last":
            tails = []
            for k, d in enumerate(data):
                m = next((i for i, b in enumerate(d) if b < 128), -1) + 1
                if m:
                    last[k] = int(chain_decode(np.frombuffer(d[:m], np.uint8))[0])
                tails.append(d[m:])
            sums_[offsets[full + 1] - 1] = last[full]
            i, j, lo, hi = np.zeros(len(full), np.int64), n[full] - 2, np.zeros(len(full), np.int64), last[full]
        else:
            tails = data
            i, j, lo, hi = np.zeros(len(full), np.int64), n[full] - 1, np.zeros(len(full), np.int64), np.full(len(full), int(self.bound) + 1)
        field, at = joined_bits(tails)
        at, lane = at.copy(), full

        def place(of, w):
            upto = np.cumsum(w) - w
            heads = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1]])) if len(of) else np.zeros(0, np.int64)
            size = np.diff(np.append(heads, len(of)))
            got = upto - np.repeat(upto[heads], size) + at[of]
            at[of[heads]] += np.add.reduceat(w, heads) if len(heads) else 0
            return got

        while len(lane):
            keep = i <= j
            lane, i, j, lo, hi = lane[keep], i[keep], j[keep], lo[keep], hi[keep]
            m = (i + j) // 2
            r = (hi - lo) - (j - i + 1)
            w = magnitudes(r.astype(np.uint64))
            short = (1 << w) - r
            left = (r - short) // 2
            fixed = unpack(field, place(lane, np.maximum(w - 1, 0)), np.maximum(w - 1, 0)).astype(np.int64)
            longer = (fixed >= short) & (w > 0)
            bit = np.zeros(len(lane), np.int64)
            bit[longer] = unpack(field, place(lane[longer], np.ones(int(longer.sum()), np.int64)), np.ones(int(longer.sum()), np.int64)).astype(np.int64)
            z = 2 * (fixed - short) + bit
            y = np.where(longer, np.where(z < left, z, z + short), fixed + left)
            x = lo + 1 + (m - i) + np.where(w == 0, 0, y)
            sums_[offsets[lane] + m] = x
            lane, i, j, lo, hi = (np.stack(p, 1).reshape(-1) for p in ((lane, lane), (i, m + 1), (m - 1, j), (lo, x), (x, hi)))
        before = np.concatenate([[0], sums_[:-1]])
        before[offsets[full]] = 0
        return (sums_ - before).astype(np.uint64)


class Raw(Codec):
    """64-bit numbers as they are: what the codecs are measured against."""

    name = "raw64"

    def encode(self, values, offsets):
        return coded(by_owner(np.frombuffer(checked(values).astype("<u8").tobytes(), np.uint8), 8 * np.diff(offsets)))

    def decode(self, data, n):
        return np.frombuffer(b"".join(data), "<u8").astype(np.uint64)


__all__ = ["ByteChain", "WordPack", "BlockPack", "PatchPack", "LanePack", "Interpolative", "Raw", "Coded", "S26", "chain_lengths"]
