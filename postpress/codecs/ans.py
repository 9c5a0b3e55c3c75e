"""Asymmetric numeral systems: pure states, streams with byte spill, words, and table-driven bytes.

Streams and words run many lanes at once: each step takes one value of every lane that is still live.
"""

from __future__ import annotations

import bisect
from collections.abc import Sequence

import numpy as np

from .bits import ONE, U, magnitudes, pack, ragged
from .frames import ByteFrame, Model

# --- pure states (unbounded; places in frames count from 1) -----------------------------------------------------


class PureFrame:
    """Frames over any alphabet; states are whole numbers without bound.

    lookup: how a place's owner is found: "linear" or "search" in the first places, or a full "table" of the frame.
    """

    def __init__(self, slots: dict, lookup: str = "search"):
        self.slots, self.base, at = dict(slots), {}, 1
        for k, n in slots.items():
            self.base[k], at = at, at + n
        self.m, self.lookup = at - 1, lookup
        self.keys, self.firsts = list(self.base), list(self.base.values())
        self.table = [k for k, n in slots.items() for _ in range(n)] if lookup == "table" else None

    def push(self, state: int, symbol) -> int:
        frame, copy = divmod(state, self.slots[symbol])
        return frame * self.m + self.base[symbol] + copy

    def owner(self, place: int):
        if self.table is not None:
            return self.table[place - 1]
        if self.lookup == "search":
            return self.keys[bisect.bisect_right(self.firsts, place) - 1]
        return next(k for k, b in self.base.items() if b <= place < b + self.slots[k])

    def pop(self, state: int):
        frame, place = divmod(state - 1, self.m)
        symbol = self.owner(place + 1)
        return frame * self.slots[symbol] + place + 1 - self.base[symbol], symbol

    def encode(self, symbols) -> int:
        state = 0
        for x in symbols:
            state = self.push(state, x)
        return state

    def decode(self, state: int) -> list:
        out = []
        while state:
            state, x = self.pop(state)
            out.append(x)
        return out[::-1]


# --- streams ----------------------------------------------------------------------------------------------------


class _Spill:
    """Bytes of lanes, gathered step by step."""

    def __init__(self, lanes: int):
        self.lanes, self.who, self.what = lanes, [], []

    def put(self, lane: np.ndarray, byte: np.ndarray) -> None:
        self.who.append(lane.copy())
        self.what.append(byte.astype(np.uint8))

    def done(self) -> list[bytes]:
        if not self.who:
            return [b""] * self.lanes
        who, what = np.concatenate(self.who), np.concatenate(self.what)
        order = np.argsort(who, kind="stable")
        data = what[order].tobytes()
        at = np.searchsorted(who[order], np.arange(self.lanes + 1)).tolist()
        return [data[a:b] for a, b in zip(at, at[1:], strict=False)]


def _finish(spill: _Spill, lane: np.ndarray, state: np.ndarray, unit: int) -> None:
    while True:
        live = state > 0
        lane, state = lane[live], state[live]
        if not len(lane):
            return
        for k in range(unit):
            spill.put(lane, (state >> U(8 * k)) & U(255))
        state = state >> U(8 * unit)


def _headroom(m_bits: np.ndarray, unit: int) -> np.ndarray:
    """k: live states lie in 2^(63 - 8 unit) = M 2^k .. M 2^(k + 8 unit) = 2^63, whatever the frame."""
    room = 63 - 8 * unit - m_bits.astype(np.int64)
    if len(room) and room.min() < 0:
        raise ValueError(f"a frame of 2^{int(np.max(m_bits))} places is too large to spill {unit} bytes at once")
    return room.astype(np.uint64)


def stream_encode(slots: np.ndarray, start: np.ndarray, m_bits: np.ndarray, offsets: np.ndarray, unit: int = 1) -> list[bytes]:
    """One payload for each lane. slots, start (first place of the symbol, from 0) and m_bits: by value; offsets: lanes.

    The state begins at 0, so that short lanes pay for no more than their values. Before a push would leave the live
    range, the low `unit` bytes are spilled.
    """
    n = np.diff(offsets)
    order = np.argsort(-n, kind="stable")
    state = np.zeros(len(n), np.uint64)
    spill = _Spill(len(n))
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    shift = U(8 * unit)
    limits = slots << (_headroom(m_bits, unit) + shift)
    begin = offsets[:-1][order]
    for i in range(longest):
        lane, at = order[: counts[i]], begin[: counts[i]] + i
        s, x, limit = slots[at], state[lane], limits[at]
        big = np.flatnonzero(x >= limit)
        while len(big):
            for k in range(unit):
                spill.put(lane[big], (x[big] >> U(8 * k)) & U(255))
            x[big] >>= shift
            big = big[x[big] >= limit[big]]
        frame = x // s
        state[lane] = (frame << m_bits[at]) + start[at] + (x - frame * s)
    _finish(spill, np.arange(len(n)), state, unit)
    return spill.done()


class StreamReader:
    """States of lanes whose payloads are read from their ends."""

    def __init__(self, data: list[bytes], unit: int = 1):
        sizes = np.array([len(d) for d in data], np.int64)
        self.low = np.concatenate([[0], np.cumsum(sizes)])
        self.at = self.low[1:].copy()
        self.raw = np.frombuffer(b"".join(data), np.uint8)
        self.state = np.zeros(len(data), np.uint64)
        self.unit = unit

    def fill(self, lane: np.ndarray, floor: np.ndarray) -> None:
        low = self.state[lane] < floor
        who = lane[low]
        floor = floor[low] if len(floor) > 1 else floor
        while len(who):
            more = self.at[who] > self.low[who]
            who, floor = who[more], floor[more] if len(floor) > 1 else floor
            if not len(who):
                return
            x = self.state[who]
            for k in range(self.unit):
                x = (x << U(8)) | self.raw[self.at[who] - 1 - k]
            self.state[who] = x
            self.at[who] -= self.unit
            low = x < floor
            who, floor = who[low], floor[low] if len(floor) > 1 else floor

    def check(self) -> None:
        if (self.state != 0).any() or (self.at != self.low[:-1]).any():
            raise ValueError("a payload is damaged: the state doesn't return to 0")


def stream_decode(data: list[bytes], n: np.ndarray, ctx: np.ndarray, model: Model, unit: int = 1) -> np.ndarray:
    """Values of lanes in order; n: values of each lane, ctx: its context."""
    r = StreamReader(data, unit)
    offsets = np.concatenate([[0], np.cumsum(n)])
    out = np.zeros(int(offsets[-1]), np.uint64)
    order = np.argsort(-n, kind="stable")
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    last = offsets[:-1] + n - 1
    _headroom(model.bits[ctx], unit)  # refuses frames that are too large
    floor = np.array([ONE << U(63 - 8 * unit)])
    for i in range(longest):
        lane = order[: counts[i]]
        c = ctx[lane]
        bits = model.bits[c]
        r.fill(lane, floor)
        x = r.state[lane]
        place = x & ((ONE << bits) - ONE)
        band = model.owner(c, place)
        s, inner = model.slots[c, band], place - model.first[c, band]
        rank = inner // s
        out[last[lane] - i] = model.low[band] + rank
        r.state[lane] = (x >> bits) * s + (inner - rank * s)
    r.check()
    return out


def bytes_encode(symbols: np.ndarray, offsets: np.ndarray, frame: ByteFrame, unit: int = 1) -> list[bytes]:
    if frame.layout == "table":
        return table_encode(symbols, offsets, frame)
    n = np.diff(offsets)
    order = np.argsort(-n, kind="stable")
    state = np.zeros(len(n), np.uint64)
    spill, m = _Spill(len(n)), U(frame.m_bits)
    room = _headroom(np.array([frame.m_bits]), unit)[0]
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    for i in range(longest):
        lane = order[: counts[i]]
        sym = symbols[offsets[lane] + i]
        s, x = frame.slots[sym], state[lane]
        limit = s << (room + U(8 * unit))
        while True:
            big = np.flatnonzero(x >= limit)
            if not len(big):
                break
            for k in range(unit):
                spill.put(lane[big], (x[big] >> U(8 * k)) & U(255))
            x[big] >>= U(8 * unit)
        q = x // s
        state[lane] = (q << m) + frame.place[(frame.first[sym] + (x - q * s)).astype(np.int64)].astype(np.uint64)
    _finish(spill, np.arange(len(n)), state, unit)
    return spill.done()


def bytes_decode(data: list[bytes], n: np.ndarray, frame: ByteFrame, unit: int = 1, until: np.ndarray | None = None) -> np.ndarray:
    """Symbols of lanes; n: symbols of each lane."""
    if frame.layout == "table":
        return table_decode(data, n, frame)
    r, m = StreamReader(data, unit), U(frame.m_bits)
    offsets = np.concatenate([[0], np.cumsum(n)])
    out = np.zeros(int(offsets[-1]), np.int64)
    order = np.argsort(-n, kind="stable")
    floor = np.array([ONE << (m + _headroom(np.array([frame.m_bits]), unit)[0])])
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    for i in range(longest):
        lane = order[: counts[i]]
        r.fill(lane, floor)
        x = r.state[lane]
        place = (x & ((ONE << m) - ONE)).astype(np.int64)
        sym = frame.owner[place]
        out[offsets[lane] + n[lane] - 1 - i] = sym
        r.state[lane] = (x >> m) * frame.slots[sym] + frame.copy[place]
    r.check()
    return out


def table_encode(symbols: np.ndarray, offsets: np.ndarray, frame: ByteFrame) -> list[bytes]:
    """States in M .. 2M, bits instead of bytes; the last state stands in front as m bits."""
    n, m = np.diff(offsets), frame.m_bits
    order = np.argsort(-n, kind="stable")
    state = np.full(len(n), 1 << m, np.int64)
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    who, what, width = [], [], []
    slots = frame.slots.astype(np.int64)
    for i in range(longest):
        lane = order[: counts[i]]
        sym = symbols[offsets[lane] + i]
        s, x = slots[sym], state[lane]
        # bits to drop until the state lies in slots .. 2 slots
        k = np.maximum(0, magnitudes((x + 1).astype(np.uint64)) - magnitudes((s + 1).astype(np.uint64)))
        k = np.where(x >> k >= 2 * s, k + 1, np.where(x >> k < s, k - 1, k))
        who.append(lane.copy())
        what.append((x & ((1 << k) - 1)).astype(np.uint64))
        width.append(k)
        state[lane] = (1 << m) + frame.place[frame.first[sym].astype(np.int64) + (x >> k) - s]
    # the reader goes backwards: the state first, then each lane's fields from its last to its first
    lanes = np.arange(len(n))
    parts = [(lanes, (state - (1 << m)).astype(np.uint64), np.full(len(n), m))] + [(a, b, c) for a, b, c in zip(who[::-1], what[::-1], width[::-1], strict=True)]
    w, v, k = (np.concatenate([p[j] for p in parts]) for j in range(3))
    order = np.argsort(w, kind="stable")
    return pack(v[order], k[order], w[order], len(n))


def table_decode(data: list[bytes], n: np.ndarray, frame: ByteFrame) -> np.ndarray:
    """Every transition comes from one table: place to symbol, bits to read and the state before them."""
    m, size = frame.m_bits, 1 << frame.m_bits
    before = frame.slots.astype(np.int64)[frame.owner] + frame.copy.astype(np.int64)
    need = m - (magnitudes((before + 1).astype(np.uint64)) - 1)
    need = np.where((before << need) >= 2 * size, need - 1, need)
    ready = (before << need) - size
    sizes = np.array([len(d) for d in data], np.int64)
    field = np.unpackbits(np.frombuffer(b"".join(data), np.uint8), bitorder="little")
    field = np.concatenate([field, np.zeros(64, np.uint8)])
    at = np.concatenate([[0], np.cumsum(sizes)[:-1]]) * 8
    offsets = np.concatenate([[0], np.cumsum(n)])
    out = np.zeros(int(offsets[-1]), np.int64)

    def read(lane, width):
        got = np.zeros(len(lane), np.int64)
        for b in range(int(width.max()) if len(width) else 0):
            live = width > b
            got[live] |= field[at[lane[live]] + b].astype(np.int64) << b
        at[lane] += width
        return got

    lanes = np.arange(len(n))
    state = read(lanes, np.full(len(n), m))
    order = np.argsort(-n, kind="stable")
    longest = int(n.max()) if len(n) else 0
    counts = np.searchsorted(-n[order], -np.arange(longest), side="left")
    for i in range(longest):
        lane = order[: counts[i]]
        place = state[lane]
        out[offsets[lane] + n[lane] - 1 - i] = frame.owner[place]
        state[lane] = ready[place] + read(lane, need[place])
    if (state[n > 0] != 0).any():
        raise ValueError("a payload is damaged: the state doesn't return to its beginning")
    return out


# --- words ------------------------------------------------------------------------------------------------------


def word_encode(values: np.ndarray, offsets: np.ndarray, model: Model, k_bits: int = 64):
    """Greedy words: (list, selector, span, state) of each, in list order.

    All contexts of a list step on together, each with its own state, until none can take the next value; the longest
    span wins, of equal ones the lowest selector. A run of ones is taken by the one-symbol context in one step.
    """
    if k_bits > 64:
        return _word_encode_wide(values, offsets, model, k_bits)
    band = model.buckets.band(values)
    if len(band) and band.max() > model.s[-1]:
        raise ValueError(f"a value of band {int(band.max())} is beyond the model's {model.s[-1]}")
    contexts = len(model.s)
    most = ~U(0) if k_bits == 64 else (ONE << U(k_bits)) - ONE
    limit_run = min(int(most), 1 << 62)
    # ones in a row from each place
    stop = np.flatnonzero(values != 1)
    nxt = np.append(stop, len(values))[np.searchsorted(stop, np.arange(len(values)))]
    lists = np.flatnonzero(np.diff(offsets) > 0)
    begin, end = offsets[lists].copy(), offsets[lists + 1]
    here = begin.copy()
    state = np.zeros((len(lists), contexts), np.uint64)
    span = np.zeros((len(lists), contexts), np.int64)
    alive = np.ones((len(lists), contexts), bool)
    active = np.arange(len(lists))
    out_list, out_sel, out_span, out_state, out_pos = [], [], [], [], []
    has_run = model.s[0] == 0 and model.m_bits[0] == 0
    ctx = np.arange(contexts)
    while len(active):
        go = active[here[active] < end[active]]
        if len(go):
            at = here[go]
            b = band[at]
            ok = alive[go] & (model.reach[None, :] >= b[:, None])
            bb = np.minimum(b[:, None], model.reach[None, :])
            s = model.slots[ctx[None, :], bb]
            base = model.first[ctx[None, :], bb] + (values[at] - model.low[b])[:, None] * s + ONE
            x = state[go]
            j, r = x // s, x % s
            room = np.where(base + r <= most, most - base - r, U(0))
            ok &= (base + r <= most) & (j <= room >> model.bits[None, :])
            state[go] = np.where(ok, (j << model.bits[None, :]) + base + r, x)
            span[go] += ok
            alive[go] = ok
            here[go] += 1
            if has_run:
                only = go[ok[:, 0] & (ok.sum(1) == 1)]
                if len(only):
                    run = np.minimum(np.minimum(nxt[begin[only]], end[only]) - begin[only], limit_run)
                    span[only, 0], state[only, 0], alive[only] = run, run.astype(np.uint64), False
        over = active[~alive[active].any(1) | (here[active] >= end[active])]
        if len(over):
            best = span[over].argmax(1)
            took = span[over, best]
            if (took == 0).any():
                raise ValueError(f"a value doesn't fit into {k_bits} bits")
            out_list.append(lists[over])
            out_sel.append(best)
            out_span.append(took)
            out_state.append(state[over, best])
            out_pos.append(begin[over].copy())
            begin[over] += took
            here[over] = begin[over]
            state[over], span[over], alive[over] = 0, 0, True
            active = active[begin[active] < end[active]]
    if not out_list:
        z = np.zeros(0, np.int64)
        return z, z, z, z.astype(np.uint64)
    who, sel, took, st, pos = (np.concatenate(x) for x in (out_list, out_sel, out_span, out_state, out_pos))
    order = np.argsort(pos, kind="stable")
    return who[order], sel[order], took[order], st[order]


def _word_encode_wide(values, offsets, model: Model, k_bits: int):
    """Words over 64 bits: whole numbers of any size, one value at a time."""
    band = model.buckets.band(values)
    out, most = [], (1 << k_bits) - 1
    first, slots, low = model.first.tolist(), model.slots.tolist(), model.low.tolist()
    for k in range(len(offsets) - 1):
        at, end = int(offsets[k]), int(offsets[k + 1])
        while at < end:
            best = (0, 0, 0)
            for c, reach in enumerate(model.s):
                x, i = 0, at
                while i < end and band[i] <= reach:
                    b = int(band[i])
                    s = slots[c][b]
                    y = (x // s << model.m_bits[c]) + first[c][b] + (int(values[i]) - low[b]) * s + 1 + x % s
                    if y > most:
                        break
                    x, i = y, i + 1
                if i - at > best[0]:
                    best = (i - at, c, x)
            if not best[0]:
                raise ValueError(f"a value doesn't fit into {k_bits} bits")
            out.append((k, best[1], best[0], best[2]))
            at += best[0]
    cols = list(zip(*out, strict=True)) or [[]] * 4
    return np.array(cols[0], np.int64), np.array(cols[1], np.int64), np.array(cols[2], np.int64), np.array(cols[3], object)


def word_decode(states: np.ndarray, sel: np.ndarray, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """Values of words in order, and how many each holds: a state of 0 ends a word."""
    if states.dtype == object:
        values, spans = [], []
        for x, c in zip(states.tolist(), sel.tolist(), strict=True):
            word = []
            first, m = model.first[c].tolist(), model.m_bits[c]
            while x:
                place, frame = (x - 1) % (1 << m), (x - 1) >> m
                b = max(j for j in range(model.s[c] + 1) if first[j] <= place)
                s = int(model.slots[c, b])
                word.append(int(model.low[b]) + (place - first[b]) // s)
                x = frame * s + (place - first[b]) % s
            values += word[::-1]
            spans.append(len(word))
        return np.array(values, np.uint64), np.array(spans, np.int64)
    run = (model.bits[sel] == 0) & (model.reach[sel] == 0)
    spans = np.zeros(len(states), np.int64)
    spans[run] = states[run].astype(np.int64)
    live = np.flatnonzero(~run & (states > 0))
    x = states.copy()
    who, what = [], []
    while len(live):
        c, y = sel[live], x[live] - ONE
        bits = model.bits[c]
        place = y & ((ONE << bits) - ONE)
        band = model.owner(c, place)
        s, inner = model.slots[c, band], place - model.first[c, band]
        rank_ = inner // s
        who.append(live)
        what.append(model.low[band] + rank_)
        x[live] = (y >> bits) * s + (inner - rank_ * s)
        spans[live] += 1
        live = live[x[live] > 0]
    offsets = np.concatenate([[0], np.cumsum(spans)])
    out = np.ones(int(offsets[-1]), np.uint64)
    for i, (w, v) in enumerate(zip(who, what, strict=True)):
        out[offsets[w + 1] - 1 - i] = v
    return out, spans


def estimate_contexts(band: np.ndarray, offsets: np.ndarray, s: Sequence[int], k_bits: int = 64, w: int = 64) -> np.ndarray:
    """Likely context of each place: of the longest groups that could share a word and end, begin or centre there,
    the median of their largest magnitudes. Groups stop at list ends and at w places on each side."""
    n = len(band)
    lane = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    at = np.arange(n)
    low, high = offsets[lane], offsets[lane + 1] - 1
    found = []
    for left, right in ((1, 0), (0, 1), (1, 1)):
        most, live = band.copy(), np.ones(n, bool)
        for h in range(1, w + 1):
            if not live.any():
                break
            a, b = at - left * h, at + right * h
            inside = (a >= low) & (b <= high)
            k = np.flatnonzero(live & inside)
            live &= inside
            new = np.maximum(np.maximum(band[a[k]], band[b[k]]), most[k])
            fits = new * ((left + right) * h + 1) <= k_bits
            most[k[fits]] = new[fits]
            live[k[~fits]] = False
        found.append(most)
    return np.searchsorted(np.array(s), np.median(np.stack(found), axis=0).astype(np.int64))


__all__ = ["PureFrame", "stream_encode", "stream_decode", "bytes_encode", "bytes_decode", "word_encode", "word_decode", "estimate_contexts", "ragged"]
