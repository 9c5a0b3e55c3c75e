"""Codecs whose layouts carry entropy-coded payloads under whole-index models."""

from __future__ import annotations

import numpy as np

from . import ans
from .base import Codec, checked, coded, owners
from .bits import ONE, U, chain_decode, chain_encode, joined_bits, magnitudes, pack, ragged, unpack
from .classic import ByteChain, Interpolative, block_max, blocks_of, by_owner, split_chains, sums
from .frames import Buckets, ByteFrame, Model, normalise_bytes
from ..functions.columns import S16


def _chained(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Byte chains of counts from 0 on, and the bytes of each."""
    return chain_encode(counts.astype(np.uint64) + ONE)


def lanes_of(n: np.ndarray, lane: int) -> tuple[np.ndarray, np.ndarray]:
    """Lanes of lists of n symbols (one at least), and the symbols of each lane: equal shares, none over `lane` (0: no bound)."""
    parts = np.maximum(1, -(-n // lane)) if lane else np.ones(len(n), np.int64)
    share = -(-n // parts)
    inner = ragged(np.zeros(len(n)), parts)
    return parts, np.clip(np.repeat(n, parts) - inner * np.repeat(share, parts), 0, np.repeat(share, parts))


class AnsByteChain(Codec):
    """Byte chains of a list, then one stream under the global byte frame; with split, later bytes have their own frame.

    lane: streams of more symbols are cut into lanes with a state each, which step on side by side.
    """

    trains = "bytes"

    def __init__(self, frames: list[ByteFrame], unit: int = 1, lane: int = 0):
        self.frames, self.unit, self.lane = frames, unit, lane
        self.name = "ans_bytechain" + ("_split" if len(frames) > 1 else "") + ("" if frames[0].layout == "range" else f"_{frames[0].layout}") + (f"_lanes{lane}" if lane else "")

    @classmethod
    def fit(cls, histogram: np.ndarray, m_bits: int = 12, layout: str = "range", split: bool = False, unit: int = 1, lane: int = 0):
        """histogram: 2 x 256 counts of first and later bytes."""
        rows = histogram if split else histogram.sum(0, keepdims=True)
        return cls([ByteFrame(normalise_bytes(r.tolist(), m_bits), layout) for r in rows], unit, lane)

    def _streams(self, values, offsets):
        raw, n = chain_encode(checked(values))
        per = sums(n, offsets)
        if len(self.frames) == 1:
            return [(raw.astype(np.int64), per)]
        first = ragged(np.zeros(len(n)), n) == 0
        return [(raw[first].astype(np.int64), np.diff(offsets)), (raw[~first].astype(np.int64), per - np.diff(offsets))]

    def encode(self, values, offsets):
        streams = self._streams(values, offsets)
        lists = len(offsets) - 1
        payload, owner = [], []
        for (x, n), f in zip(streams, self.frames, strict=True):
            parts, length = lanes_of(n, self.lane)
            payload += ans.bytes_encode(x, np.concatenate([[0], np.cumsum(length)]), f, self.unit)
            owner.append(np.repeat(np.arange(lists), parts))
        # the number of later bytes, then the bytes of all lanes but the last, stand in front of the lanes, stream by stream
        owner = np.concatenate(owner)
        order = np.argsort(owner, kind="stable")
        sizes, owner = np.array([len(p) for p in payload], np.int64)[order], owner[order]
        final = np.append(owner[1:] != owner[:-1], True) if len(owner) else np.zeros(0, bool)
        later = streams[0][1] - np.diff(offsets) if len(streams) == 1 else streams[1][1]
        numbers, of = np.concatenate([later, sizes[~final]]), np.concatenate([np.arange(lists), owner[~final]])
        place = np.argsort(of, kind="stable")
        raw, size = _chained(numbers[place])
        framing = np.bincount(of[place], weights=size, minlength=lists).astype(np.int64)
        heads = by_owner(raw, framing)
        bodies = by_owner(np.frombuffer(b"".join(payload[k] for k in order.tolist()), np.uint8), np.bincount(owner, weights=sizes, minlength=lists).astype(np.int64))
        return coded([h + d for h, d in zip(heads, bodies, strict=True)], framing=8 * framing)

    def decode(self, data, n):
        later, rest = split_chains(data, np.ones(len(data), np.int64))
        lengths = [n + later] if len(self.frames) == 1 else [n, later]
        lanes = [lanes_of(x, self.lane) for x in lengths]
        total = sum(parts for parts, _ in lanes)
        known, rest = split_chains(rest, total - 1)
        sizes = np.zeros(int(total.sum()), np.int64)
        final = np.cumsum(total) - 1
        sizes[np.delete(np.arange(len(sizes)), final)] = known
        sizes[final] = np.array([len(d) for d in rest], np.int64) - np.bincount(np.repeat(np.arange(len(data)), total - 1), weights=known, minlength=len(data)).astype(np.int64)
        payload = by_owner(np.frombuffer(b"".join(rest), np.uint8), sizes)
        out, skip = [], np.zeros(len(data), np.int64)
        for (parts, length), f in zip(lanes, self.frames, strict=True):
            at = ragged(np.cumsum(total) - total + skip, parts)
            out.append(ans.bytes_decode([payload[k] for k in at.tolist()], length, f, self.unit).astype(np.uint8))
            skip = skip + parts
        if len(out) == 1:
            return chain_decode(out[0])
        first, later = out
        # a list's first bytes take later ones until a byte without the mark; both streams are in list order
        out, at = bytearray(), 0
        for b in first.tolist():
            out.append(b)
            while b >= 128:
                b = int(later[at])
                out.append(b)
                at += 1
        return chain_decode(np.frombuffer(bytes(out), np.uint8))


class AnsBlockPack(Codec):
    """Blocks of `size` values; the block's largest magnitude names the frame; each block is a payload of its own.

    ans_selectors: the 4-bit selectors become one stream under their own frame. exceptions: values over the frame of a
    lower context, if few, are taken out of the block first.
    """

    trains = "bands"

    def __init__(self, model: Model, size: int = 256, unit: int = 1, selector_frame: ByteFrame | None = None):
        self.model, self.size, self.unit, self.selector_frame = model, size, unit, selector_frame
        self.sel_bits = 4 if len(model.s) <= 16 else 5
        self.name = f"ans_blockpack_{size}" + ("" if model.buckets.kind == "pow2" else f"_{model.buckets.kind}") + ("_sel" if selector_frame else "") + ("" if len(model.s) == 16 else f"_{len(model.s)}ctx")

    def split(self, values, offsets):
        first, length, lane = blocks_of(offsets, self.size)
        band = self.model.buckets.band(values)
        return first, length, lane, band, self.model.select(block_max(band, first))

    def encode(self, values, offsets):
        values = checked(values)
        first, length, lane, band, ctx = self.split(values, offsets)
        m, lists = self.model, len(offsets) - 1
        of = np.repeat(np.arange(len(first)), length)
        c = ctx[of]
        slots = m.slots[c, band]
        start = m.first[c, band] + (values - m.low[band]) * slots
        flat = np.concatenate([[0], np.cumsum(length)])
        live = m.bits[ctx] > 0  # a block of ones under a frame of one place has no payload
        keep = np.repeat(live, length)
        part = np.concatenate([[0], np.cumsum(np.where(live, length, 0))])
        payload = ans.stream_encode(slots[keep], start[keep], m.bits[c][keep], part, self.unit)
        del flat
        sizes = np.array([len(p) for p in payload], np.int64)
        blocks = np.bincount(lane, minlength=lists)
        head, sel_bits, extra = self._heads(ctx, lane, blocks, lists)
        raw, n = _chained(sizes[live])
        frame = np.bincount(lane[live], weights=n, minlength=lists).astype(np.int64)
        lengths = by_owner(raw, frame)
        body = np.bincount(lane, weights=sizes, minlength=lists).astype(np.int64)
        bodies = by_owner(np.frombuffer(b"".join(payload), np.uint8), body)
        data = [a + b + d for a, b, d in zip(head, lengths, bodies, strict=True)]
        return coded(data, selector=sel_bits, framing=8 * frame + extra, selectors=ctx)

    def _heads(self, ctx, lane, blocks, lists):
        if self.selector_frame is None:
            return pack(ctx.astype(np.uint64), np.full(len(ctx), self.sel_bits), lane, lists), self.sel_bits * blocks, -(self.sel_bits * blocks) % 8
        got = ans.bytes_encode(ctx, np.concatenate([[0], np.cumsum(blocks)]), self.selector_frame)
        raw, n = _chained(np.array([len(g) for g in got], np.int64))
        return [a + b for a, b in zip(by_owner(raw, n), got, strict=True)], np.array([8 * len(g) for g in got], np.int64), 8 * n

    def decode(self, data, n):
        offsets = np.concatenate([[0], np.cumsum(n)])
        first, length, lane = blocks_of(offsets, self.size)
        blocks = np.bincount(lane, minlength=len(n))
        if self.selector_frame is None:
            field, begin = joined_bits(data)
            ctx = unpack(field, begin[lane] + self.sel_bits * ragged(np.zeros(len(n)), blocks), np.full(len(lane), self.sel_bits)).astype(np.int64)
            skip = -(-(self.sel_bits * blocks) // 8)
            rest = [d[k:] for d, k in zip(data, skip.tolist(), strict=True)]
        else:
            sizes, rest = split_chains(data, np.ones(len(data), np.int64))
            ctx = ans.bytes_decode([d[:k] for d, k in zip(rest, sizes.tolist(), strict=True)], blocks, self.selector_frame)
            rest = [d[k:] for d, k in zip(rest, sizes.tolist(), strict=True)]
        live = self.model.bits[ctx] > 0
        sizes, rest = split_chains(rest, np.bincount(lane[live], minlength=len(n)))
        full = np.zeros(len(ctx), np.int64)
        full[live] = sizes
        payload = by_owner(np.frombuffer(b"".join(rest), np.uint8), full)
        out = np.ones(int(offsets[-1]), np.uint64)
        k = np.flatnonzero(live)
        if len(k):
            out[ragged(first[k], length[k])] = ans.stream_decode([payload[i] for i in k.tolist()], length[k], ctx[k], self.model, self.unit)
        return out


class AnsWordPack(Codec):
    """Words that hold a state each, under the context that spans most values; selectors apart, or inside the word."""

    trains = "windows"

    def __init__(self, model: Model, k_bits: int = 64, inline: bool = False, selector_frame: ByteFrame | None = None):
        self.model, self.k_bits, self.inline, self.selector_frame = model, k_bits, inline, selector_frame
        self.sel_bits = 4 if len(model.s) <= 16 else 5
        if inline and k_bits + self.sel_bits > 64:
            raise ValueError("selector and payload must share 64 bits")
        self.name = f"ans_wordpack_{k_bits}" + ("_inline" if inline else "") + ("" if model.buckets.kind == "pow2" else f"_{model.buckets.kind}") + ("_sel" if selector_frame else "") + ("" if len(model.s) in (10, 16) else f"_{len(model.s)}ctx")

    def encode(self, values, offsets):
        lane, sel, span, state = ans.word_encode(checked(values), offsets, self.model, self.k_bits)
        lists = len(offsets) - 1
        words = np.bincount(lane, minlength=lists)
        size = -(-self.k_bits // 8)
        used = magnitudes(state + ONE) if state.dtype != object else np.array([x.bit_length() for x in state.tolist()], np.int64)
        unused = self.k_bits - used
        waste = np.bincount(lane, weights=unused, minlength=lists).astype(np.int64)
        more = dict(words=words, selectors=sel, spans=span, unused=unused, lanes=lane)
        if self.inline:
            data = by_owner(np.frombuffer((state << U(self.sel_bits) | sel.astype(np.uint64)).astype("<u8").tobytes(), np.uint8), 8 * words)
            return coded(data, selector=self.sel_bits * words, waste=waste, **more)
        raw = b"".join(x.to_bytes(size, "little") for x in state.tolist())
        bodies = by_owner(np.frombuffer(raw, np.uint8), size * words)
        if self.selector_frame is not None:
            got = ans.bytes_encode(sel, np.concatenate([[0], np.cumsum(words)]), self.selector_frame)
            r, n = _chained(np.stack([words, np.array([len(g) for g in got], np.int64)], 1).reshape(-1))
            framing = n.reshape(-1, 2).sum(1)
            return coded([a + g + b for a, g, b in zip(by_owner(r, framing), got, bodies, strict=True)], selector=[8 * len(g) for g in got], framing=8 * framing, waste=waste, **more)
        # one 64-bit word of selectors ahead of each group of words
        per = 64 // self.sel_bits
        groups = -(-words // per)
        g = ragged(np.zeros(lists), words)
        field = np.zeros(int(groups.sum()), np.uint64)
        at = (np.cumsum(groups) - groups)[lane] + g // per
        np.bitwise_or.at(field, at, sel.astype(np.uint64) << (self.sel_bits * (g % per)).astype(np.uint64))
        heads = by_owner(np.frombuffer(field.astype("<u8").tobytes(), np.uint8), 8 * groups)
        data = [b"".join(h[8 * k : 8 * k + 8] + b[size * per * k : size * per * (k + 1)] for k in range(len(h) // 8)) for h, b in zip(heads, bodies, strict=True)]
        return coded(data, selector=self.sel_bits * words, framing=64 * groups - self.sel_bits * words, waste=waste, **more)

    def decode(self, data, n):
        size, mask = -(-self.k_bits // 8), (1 << self.sel_bits) - 1
        if self.inline:
            x = np.frombuffer(b"".join(data), "<u8").astype(np.uint64)
            return ans.word_decode(x >> U(self.sel_bits), (x & U(mask)).astype(np.int64), self.model)[0]
        sels, bodies = [], []
        if self.selector_frame is not None:
            numbers, rest = split_chains(data, np.full(len(data), 2, np.int64))
            words, sizes = numbers.reshape(-1, 2).T
            sel = ans.bytes_decode([d[:k] for d, k in zip(rest, sizes.tolist(), strict=True)], words, self.selector_frame)
            bodies = [d[k:] for d, k in zip(rest, sizes.tolist(), strict=True)]
        else:
            per = 64 // self.sel_bits
            for d in data:
                at = 0
                while at < len(d):
                    head, part = int.from_bytes(d[at : at + 8], "little"), d[at + 8 : at + 8 + size * per]
                    sels += [head >> self.sel_bits * k & mask for k in range(len(part) // size)]
                    bodies.append(part)
                    at += 8 + len(part)
            sel = np.array(sels, np.int64)
        raw = b"".join(bodies)
        if self.k_bits > 64:
            state = np.array([int.from_bytes(raw[k : k + size], "little") for k in range(0, len(raw), size)], object)
        else:
            wide = np.zeros((len(raw) // size, 8), np.uint8)
            wide[:, :size] = np.frombuffer(raw, np.uint8).reshape(-1, size)
            state = wide.reshape(-1).view("<u8").astype(np.uint64)
        return ans.word_decode(state, sel, self.model)[0]


class ByteFirst(Codec):
    """The bytes of the values' byte chains, plus 1, as the values of another codec; bounds its frames."""

    def __init__(self, inner: Codec):
        self.inner, self.trains, self.name = inner, inner.trains, f"bytefirst_{inner.name}"

    @staticmethod
    def bytes_of(values, offsets):
        raw, n = chain_encode(checked(values))
        return raw.astype(np.uint64) + ONE, np.concatenate([[0], np.cumsum(sums(n, offsets))])

    def encode(self, values, offsets):
        raw, inner = self.bytes_of(values, offsets)
        got = self.inner.encode(raw, inner)
        more, n = _chained(np.diff(inner) - np.diff(offsets))
        heads = by_owner(more, n)
        return coded([h + d for h, d in zip(heads, got.data, strict=True)], selector=got.selector_bits, framing=got.framing_bits + 8 * n, waste=got.waste_bits)

    def decode(self, data, n):
        later, rest = split_chains(data, np.ones(len(data), np.int64))
        return chain_decode((self.inner.decode(rest, n + later) - ONE).astype(np.uint8))


class Exceptions(Codec):
    """Values over 2^width - 1, at most one in twenty, are taken out and stored apart; the rest goes to another codec."""

    def __init__(self, inner: Codec, share: int = 20):
        self.inner, self.share, self.trains, self.name = inner, share, inner.trains, f"exceptions_{inner.name}"
        self.chain = ByteChain()

    @staticmethod
    def cut(values, offsets, share: int = 20):
        """The width of each list and the values with their high parts removed."""
        mag = magnitudes(values)
        n = np.diff(offsets)
        width, left = np.zeros(len(n), np.int64), n > 0
        heads = offsets[:-1][n > 0]
        for w in range(int(mag.max()) + 1 if len(mag) else 0):
            over = np.zeros(len(n), np.int64)
            over[n > 0] = np.add.reduceat((mag > w).astype(np.int64), heads)
            done = left & (over * share <= n)
            width[done], left = w, left & ~done
        w = width[owners(offsets)].astype(np.uint64)
        return width, ((checked(values) - ONE) & ((ONE << w) - ONE)) + ONE, np.flatnonzero(mag > w.astype(np.int64))

    def encode(self, values, offsets):
        width, low, out = self.cut(values, offsets, self.share)
        lane = owners(offsets)
        got = self.inner.encode(low, offsets)
        per = np.bincount(lane[out], minlength=len(width))
        place = out - offsets[:-1][lane[out]]
        heads = np.concatenate([[True], lane[out][1:] != lane[out][:-1]]) if len(out) else np.zeros(0, bool)
        gap = np.where(heads, place, place - np.concatenate([[0], place[:-1]]) - 1 if len(out) else place)
        high = ((values[out] - ONE) >> width[lane[out]].astype(np.uint64)).astype(np.int64)
        raw, n = _chained(np.concatenate([np.stack([width, per], 1).reshape(-1), np.stack([gap, high], 1).reshape(-1)]))
        owner = np.concatenate([np.repeat(np.arange(len(width)), 2), np.repeat(lane[out], 2)])
        byte_owner = np.repeat(owner, n)
        order = np.argsort(byte_owner, kind="stable")
        size = np.bincount(byte_owner, minlength=len(width))
        heads_ = by_owner(raw[order], size)
        return coded([h + d for h, d in zip(heads_, got.data, strict=True)], selector=got.selector_bits, framing=got.framing_bits + 8 * size, waste=got.waste_bits, exceptions=per)

    def decode(self, data, n):
        two, rest = split_chains(data, np.full(len(data), 2, np.int64))
        width, per = two.reshape(-1, 2).T
        more, rest = split_chains(rest, 2 * per)
        gap, high = more.reshape(-1, 2).T
        out = self.inner.decode(rest, n) - ONE
        offsets = np.concatenate([[0], np.cumsum(n)])
        lane = np.repeat(np.arange(len(n)), per)
        upto = np.cumsum(gap + 1)
        heads = np.cumsum(per) - per
        place = upto - np.append(0, upto)[heads][lane] - 1 + offsets[:-1][lane]
        out[place] |= high.astype(np.uint64) << width[lane].astype(np.uint64)
        return out + ONE


class Auto(Codec):
    """The shortest of several codecs for each list, named by a byte in front: short lists suit plain codecs better."""

    def __init__(self, choices: list[Codec]):
        self.choices, self.name = choices, "auto_" + "_".join(c.name for c in choices)

    def encode(self, values, offsets):
        made = [c.encode(values, offsets) for c in self.choices]
        size = np.array([[len(d) for d in m.data] for m in made]).reshape(len(made), -1)
        best = size.argmin(0)
        pick = lambda rows: np.array([getattr(made[b], rows)[k] for k, b in enumerate(best.tolist())], np.int64)
        return coded([bytes([b]) + made[b].data[k] for k, b in enumerate(best.tolist())], selector=pick("selector_bits"), framing=pick("framing_bits") + 8, waste=pick("waste_bits"), choice=best)

    def decode(self, data, n):
        offsets = np.concatenate([[0], np.cumsum(n)])
        out = np.zeros(int(offsets[-1]), np.uint64)
        which = np.array([d[0] for d in data], np.int64)
        for b, codec in enumerate(self.choices):
            k = np.flatnonzero(which == b)
            if len(k):
                out[ragged(offsets[:-1][k], n[k])] = codec.decode([data[i][1:] for i in k.tolist()], n[k])
        return out


class AnsPerList(Codec):
    """A byte frame for each list, stored with it: what whole-index models are measured against."""

    name = "ans_perlist"

    def __init__(self, m_bits: int = 10):
        self.m_bits = m_bits

    def encode(self, values, offsets):
        raw, n = chain_encode(checked(values))
        at = np.concatenate([[0], np.cumsum(sums(n, offsets))])
        data, framing = [], []
        for k in range(len(offsets) - 1):
            part = raw[at[k] : at[k + 1]].astype(np.int64)
            slots = np.array(normalise_bytes(np.bincount(part, minlength=256).tolist(), self.m_bits))
            used = np.flatnonzero(slots)
            steps = np.diff(np.concatenate([[-1], used]))
            table = _chained(np.concatenate([[len(used), len(part)], np.stack([steps, slots[used]], 1).reshape(-1)]))[0].tobytes()
            data.append(table + ans.bytes_encode(part, np.array([0, len(part)]), ByteFrame(slots.tolist()))[0] if len(part) else table)
            framing.append(8 * len(table))
        return coded(data, framing=framing)

    def decode(self, data, n):
        out = []
        for d in data:
            (used, size), rest = split_chains([d], np.array([2]))
            rows, rest = split_chains(rest, np.array([2 * used]))
            steps, mine = rows.reshape(-1, 2).T
            slots = np.zeros(256, np.int64)
            slots[np.cumsum(steps) - 1] = mine
            if size:
                out.append(chain_decode(ans.bytes_decode(rest, np.array([size]), ByteFrame(slots.tolist())).astype(np.uint8)))
        return np.concatenate(out) if out else np.zeros(0, np.uint64)


class AnsInterpolative(Codec):
    """Experimental: the distance from the middle of each range of the interpolative code, under a frame by the range's magnitude."""

    trains = "ranges"

    def __init__(self, model: Model):
        self.model, self.name = model, "ans_interpolative"

    @staticmethod
    def symbols(values, offsets):
        """(list, context band, symbol) of all ranges with a choice, depth by depth; and each list's last sum."""
        lists, n = len(offsets) - 1, np.diff(offsets)
        total = np.cumsum(values.astype(np.int64))
        sums_ = total - np.append(0, total)[offsets[:-1]][owners(offsets)]
        lane = np.flatnonzero(n)
        last = np.zeros(lists, np.int64)
        last[lane] = sums_[offsets[lane + 1] - 1]
        i, j, lo, hi = np.zeros(len(lane), np.int64), n[lane] - 2, np.zeros(len(lane), np.int64), last[lane]
        out = []
        while len(lane):
            keep = i <= j
            lane, i, j, lo, hi = lane[keep], i[keep], j[keep], lo[keep], hi[keep]
            m = (i + j) // 2
            x = sums_[offsets[lane] + m]
            r = (hi - lo) - (j - i + 1)
            y = x - lo - 1 - (m - i)
            d = y - (r - 1) // 2
            z = np.where(d > 0, 2 * d - 1, -2 * d)
            choice = r > 1
            out.append((lane[choice], magnitudes(r[choice].astype(np.uint64)), z[choice] + 1))
            lane, i, j, lo, hi = (np.stack(p, 1).reshape(-1) for p in ((lane, lane), (i, m + 1), (m - 1, j), (lo, x), (x, hi)))
        cat = lambda k: np.concatenate([o[k] for o in out]) if out else np.zeros(0, np.int64)
        order = np.argsort(cat(0), kind="stable")
        return cat(0)[order], cat(1)[order], cat(2)[order], last

    def encode(self, values, offsets):
        lane, ctx, z, last = self.symbols(checked(values), offsets)
        lists = len(offsets) - 1
        at = np.concatenate([[0], np.cumsum(np.bincount(lane, minlength=lists))])
        # the reader takes the last pushed first: push each list's symbols backwards
        back = np.lexsort((-np.arange(len(lane)), lane))
        c, v = ctx[back], z[back].astype(np.uint64)
        band = magnitudes(v)
        slots = self.model.slots[c, band]
        start = self.model.first[c, band] + (v - self.model.low[band]) * slots
        body = ans.stream_encode(slots, start, self.model.bits[c], at)
        raw, n = _chained(last)
        return coded([h + b for h, b in zip(by_owner(raw, n), body, strict=True)], framing=8 * n)

    def decode(self, data, n):
        last, rest = split_chains(data, np.ones(len(data), np.int64))
        m = self.model
        out = []
        for total, payload, size in zip(last.tolist(), rest, n.tolist(), strict=True):
            got = [0] * size
            if size:
                got[-1] = total
            r = ans.StreamReader([payload])
            lane = np.zeros(1, np.int64)
            layer = [(0, size - 2, 0, total)]
            while layer:
                below = []
                for i, j, lo, hi in layer:
                    if i > j:
                        continue
                    mid, wide = (i + j) // 2, (hi - lo) - (j - i + 1)
                    y = 0
                    if wide > 1:
                        c = (wide - 1).bit_length()
                        bits = m.bits[c : c + 1]
                        r.fill(lane, ONE << (bits + ans._headroom(bits, 1)))  # 2^55, whatever the frame
                        x = int(r.state[0])
                        place = x & ((1 << m.m_bits[c]) - 1)
                        band = int((m.first[c] <= U(place)).sum()) - 1
                        s, first = int(m.slots[c, band]), int(m.first[c, band])
                        z = int(m.low[band]) + (place - first) // s - 1
                        r.state[0] = (x >> m.m_bits[c]) * s + (place - first) % s
                        y = (wide - 1) // 2 + ((z + 1) // 2 if z % 2 else -(z // 2))
                    x = lo + 1 + (mid - i) + y
                    got[mid] = x
                    below += [(i, mid - 1, lo, x), (mid + 1, j, x, hi)]
                layer = below
            r.check()
            out.append(np.diff(np.array([0, *got], np.int64)))
        return np.concatenate(out).astype(np.uint64) if out else np.zeros(0, np.uint64)


__all__ = ["AnsByteChain", "AnsBlockPack", "AnsWordPack", "ByteFirst", "Exceptions", "AnsPerList", "AnsInterpolative", "Auto", "Interpolative", "Buckets", "S16"]
