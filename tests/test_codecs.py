import math

import numpy as np
import pytest

from postpress.codecs import ans, classic, entropy
from postpress.codecs.bits import chain_encode, chain_lengths, magnitudes, ragged
from postpress.codecs.frames import FIB16, Buckets, ByteFrame, Model, normalise, normalise_bytes
from postpress.functions.columns import S10, S16, S26


def counted(ctx, band):
    rows, n = np.unique(np.stack([ctx, band], 1), axis=0, return_counts=True)
    return {(int(a), int(b)): int(k) for (a, b), k in zip(rows, n, strict=True)}


def block_model(v, off, s=S16, size=256, buckets=Buckets()):
    first, length, _ = classic.blocks_of(off, size)
    band = buckets.band(v)
    ctx = np.searchsorted(np.array(s), classic.block_max(band, first))
    return Model.fit(counted(np.repeat(ctx, length), band), s, buckets)


def word_model(v, off, s=S16, k=64, w=64, buckets=Buckets()):
    band = buckets.band(v)
    return Model.fit(counted(ans.estimate_contexts(band, off, s, k, w), band), s, buckets, min(40, k - 2))


KINDS = {
    "skew": lambda r, n: r.geometric(0.6, n),
    "ones": lambda r, n: np.ones(n),
    "uniform": lambda r, n: r.integers(1, 1001, n),
    "spikes": lambda r, n: np.where(np.arange(n) % 100 == 0, 1 << 20, 1),
    "wide": lambda r, n: np.minimum(r.pareto(0.7, n) * 2 + 1, 2**24),
}


def lists(kind, seed=42):
    r = np.random.default_rng(seed)
    n = np.array([0, 1, 2, 127, 128, 129, 256, 257, 384, 1500, *r.integers(1, 400, 12)])
    off = np.concatenate([[0], np.cumsum(n)])
    return KINDS[kind](r, int(off[-1])).astype(np.uint64), off


def all_codecs(v, off):
    raw, n = chain_encode(v)
    first = ragged(np.zeros(len(n)), n) == 0
    hist = np.stack([np.bincount(raw[first], minlength=256), np.bincount(raw[~first], minlength=256)])
    bm, wm = block_model(v, off), word_model(v, off)
    fib = Buckets("fib", 64)
    raw_values, raw_off = entropy.ByteFirst.bytes_of(v, off)
    low = entropy.Exceptions.cut(v, off)[1]
    lane, ctx, z, _ = entropy.AnsInterpolative.symbols(v, off)
    most = int(ctx.max()) if len(ctx) else 0
    selectors = ByteFrame(normalise_bytes([1] * 16, 8))
    yield from (classic.ByteChain(), classic.Raw(), classic.LanePack(), classic.PatchPack(), classic.PatchPack(width="quantile"), classic.Interpolative(), classic.Interpolative(int(v.sum()) + 5))
    yield from (classic.WordPack(x) for x in ("9", "16", "28r", "64"))
    yield from (classic.BlockPack(), classic.BlockPack(S26, 16), classic.BlockPack(selectors="grouped"))
    fit = entropy.AnsByteChain.fit
    yield from (fit(hist), fit(hist, split=True), fit(hist, layout="spread"), fit(hist, layout="table"), fit(hist, unit=4), fit(hist, lane=64), fit(hist, split=True, lane=50), fit(hist, layout="table", lane=300))
    yield from (entropy.AnsBlockPack(bm), entropy.AnsBlockPack(bm, 16), entropy.AnsBlockPack(bm, unit=2), entropy.AnsBlockPack(bm, selector_frame=selectors), entropy.AnsBlockPack(block_model(v, off, FIB16, buckets=fib)))
    yield from (entropy.AnsWordPack(wm), entropy.AnsWordPack(wm, 60, True), entropy.AnsWordPack(wm, selector_frame=selectors), entropy.AnsWordPack(word_model(v, off, FIB16, buckets=fib)), entropy.AnsWordPack(wm, 128))
    yield from (entropy.ByteFirst(entropy.AnsBlockPack(block_model(raw_values, raw_off))), entropy.ByteFirst(entropy.AnsWordPack(word_model(raw_values, raw_off))), entropy.Exceptions(entropy.AnsBlockPack(block_model(low, off))))
    yield from (entropy.AnsPerList(), entropy.AnsInterpolative(Model.fit(counted(ctx, magnitudes(z.astype(np.uint64))) if len(ctx) else {}, tuple(range(most + 1)))))
    assert len(lane) == len(ctx)


@pytest.mark.parametrize("kind", KINDS)
def test_round_trips(kind):
    v, off = lists(kind)
    for codec in all_codecs(v, off):
        got = codec.encode(v, off)
        assert len(got.data) == len(off) - 1
        assert (got.payload_bits >= 0).all() and (got.waste_bits >= 0).all(), codec.name
        back = codec.decode(got.data, np.diff(off))
        assert (back == v).all() and len(back) == len(v), codec.name


def test_worked_states():
    f = ans.PureFrame({"a": 7, "b": 1, "c": 1, "d": 1})
    assert [f.encode(x) for x in ("aaaada", "baaaca", "bddcab")] == [72, 342, 130138]
    assert [math.ceil(math.log2(f.encode(x))) for x in ("aaaada", "baaaca", "bddcab")] == [7, 9, 17]
    assert "".join(f.decode(130138)) == "bddcab"
    g = ans.PureFrame({1: 5, 2: 3, 3: 2, 4: 2, 5: 1, 6: 1, 7: 1, 8: 1})
    prefixes = [g.encode([1, 2, 2, 1, 8, 2, 1, 2, 1][:k]) for k in range(10)]
    assert prefixes[-1] == 550004 and 7 in prefixes and prefixes == sorted(prefixes)
    assert ans.PureFrame({1: 1}).encode([1] * 1000) == 1000


def test_worked_normalisation():
    assert normalise([74, 33, 52, 38, 52], [1, 1, 2, 4, 8]) == ([10, 4, 3, 1, 1], 5)
    assert normalise([7, 1], [1, 1])[0][0] > normalise([7, 1], [1, 1])[0][1] == 1


def test_normalisation_properties():
    r = np.random.default_rng(3)
    sizes = Buckets().sizes
    for _ in range(300):
        k = int(r.integers(1, 26))
        counts = [int(x) for x in r.integers(0, 10 ** int(r.integers(1, 10)), k)]
        slots, bits = normalise(counts, sizes[:k])
        assert min(slots) >= 1 and sum(n * s for n, s in zip(slots, sizes, strict=False)) == 1 << bits
    for _ in range(100):
        h = [int(x) for x in r.integers(0, 1000, 256)]
        slots = normalise_bytes(h, 12)
        assert sum(slots) == 4096 and all((s > 0) == (c > 0) for s, c in zip(slots, h, strict=True))


def test_pure_states_grow():
    r = np.random.default_rng(5)
    for _ in range(200):
        slots = {k: int(r.integers(1, 9)) for k in range(int(r.integers(1, 7)))}
        f, state, word = ans.PureFrame(slots), 0, []
        for x in r.choice(list(slots), 20).tolist():
            new = f.push(state, x)
            assert new > state
            state = new
            word.append(x)
        assert f.decode(state) == word


def test_owner_lookups_agree():
    r = np.random.default_rng(6)
    slots = {k: int(r.integers(1, 9)) for k in range(12)}
    frames = [ans.PureFrame(slots, how) for how in ("linear", "search", "table")]
    word = r.choice(list(slots), 40).tolist()
    assert len({f.encode(word) for f in frames}) == 1
    assert all(f.decode(f.encode(word)) == word for f in frames)
    v, off = lists("wide")
    m = block_model(v, off)
    for c in range(len(S16)):
        place = r.integers(0, 1 << min(m.m_bits[c], 62), 500, dtype=np.uint64) if m.m_bits[c] else np.zeros(3, np.uint64)
        ctx = np.full(len(place), c)
        assert (m.owner(ctx, place) == (m.first[ctx] <= place[:, None]).sum(1) - 1).all()


def test_auto_takes_the_shortest():
    v, off = lists("wide")
    choices = [classic.ByteChain(), classic.Interpolative(), entropy.AnsBlockPack(block_model(v, off))]
    auto = entropy.Auto(choices)
    got = auto.encode(v, off)
    assert (auto.decode(got.data, np.diff(off)) == v).all()
    sizes = np.array([[len(d) for d in c.encode(v, off).data] for c in choices]).min(0)
    assert [len(d) - 1 for d in got.data] == sizes.tolist()


def test_runs_take_one_word_and_no_payload():
    v, off = np.ones(1_000_000, np.uint64), np.array([0, 1_000_000])
    word = entropy.AnsWordPack(word_model(v[:1000], np.array([0, 1000]))).encode(v, off)
    assert word.extra["words"].tolist() == [1] and word.extra["spans"].tolist() == [1_000_000]
    block = entropy.AnsBlockPack(block_model(v[:1000], np.array([0, 1000]))).encode(v, off)
    assert len(block.data[0]) == -(-1_000_000 // 256) // 2 + 1


def test_large_value_in_one_word():
    v, off = np.array([1, 2, 2, 1, 8000], np.uint64), np.array([0, 5])
    fixed = classic.WordPack("64").encode(v, off)
    assert fixed.extra["words"][0] == 2
    counts = {(c, b): 60 >> b for c in range(16) for b in range(min(S16[c], 4) + 1)} | {(11, 13): 20}
    assert entropy.AnsWordPack(Model.fit(counts, S16)).encode(v, off).extra["words"][0] == 1


def test_magnitudes_and_chains():
    v = np.array([1, 2, 3, 4, 5, 8, 9, 128, 129, 16384, 16385, 2**25, 2**25 + 1], np.uint64)
    assert magnitudes(v).tolist() == [0, 1, 2, 2, 3, 3, 4, 7, 8, 14, 15, 25, 26]
    assert chain_lengths(v).tolist() == [1] * 8 + [2, 2, 3, 4, 4]
    assert magnitudes(np.array([2**63], np.uint64)).tolist() == [63]


def test_selection():
    m = Model.fit({}, S16)
    assert m.select(np.array([0, 8, 9, 10, 11, 17, 25])).tolist() == [0, 8, 9, 9, 10, 13, 15]
    with pytest.raises(ValueError):
        m.select(np.array([26]))


def test_layouts_fill_their_words():
    assert all(sum(c * w for c, w in x) <= 28 for x in classic.UNIFORM28) and all(sum(c * w for c, w in x) == 28 for x in classic.MIXED28)
    assert [28 - sum(c * w for c, w in x) for x in classic.UNIFORM28] == [0, 0, 1, 0, 3, 0, 1, 0, 0]
    assert all(sum(c * w for c, w in x) <= 60 for x in classic.UNIFORM60)


@pytest.mark.parametrize("bad", [0, -1])
def test_values_under_one_are_refused(bad):
    v = np.array([1, bad], np.int64).astype(np.uint64)
    for codec in (classic.ByteChain(), classic.WordPack("9"), classic.BlockPack(), classic.Interpolative()):
        with pytest.raises(ValueError):
            codec.encode(v, np.array([0, 2]))


def test_values_beyond_the_frame_are_refused():
    v, off = np.array([1, 2**26 + 1], np.uint64), np.array([0, 2])
    small = np.array([1, 2], np.uint64)
    for codec in (classic.BlockPack(), entropy.AnsBlockPack(block_model(small, off)), entropy.AnsWordPack(word_model(small, off))):
        with pytest.raises(ValueError):
            codec.encode(v, off)


def test_damage_is_noticed():
    v, off = lists("wide")
    codec = entropy.AnsBlockPack(block_model(v, off))
    data = codec.encode(v, off).data
    k = max(range(len(data)), key=lambda i: len(data[i]))
    broken = bytearray(data[k])
    for at in range(len(broken) - 40, len(broken)):
        broken[at] ^= 0x5A
    with pytest.raises((ValueError, IndexError)):
        codec.decode([*data[:k], bytes(broken), *data[k + 1 :]], np.diff(off))


def test_estimates_bound_magnitudes():
    v, off = lists("wide")
    band = magnitudes(v)
    for k, s in ((64, S16), (28, S10)):
        ctx = ans.estimate_contexts(np.minimum(band, s[-1]), off, s, k, 8)
        assert (np.array(s)[ctx] >= np.minimum(band, s[-1])).all()


def test_entropy_coding_pays_on_skewed_values():
    bits = {}
    v, off = lists("skew")
    for codec in all_codecs(v, off):
        bits.setdefault(codec.name, 8 * sum(map(len, codec.encode(v, off).data)) / len(v))
    assert bits["ans_blockpack_256"] < bits["blockpack16_8"]
    assert bits["ans_wordpack_64"] < bits["wordpack28r"]
    assert bits["ans_bytechain"] < bits["bytechain"] and bits["bytechain"] >= 8


def test_spikes_hurt_plain_blocks_only():
    v, off = lists("spikes")
    size = lambda c: sum(map(len, c.encode(v, off).data)) * 8 / len(v)
    plain = [size(classic.BlockPack(S16, b)) for b in (8, 256)]
    coded = [size(entropy.AnsBlockPack(block_model(v, off, size=b), b)) for b in (64, 256)]
    assert plain[1] > 3 * plain[0] and coded[1] < 1.3 * coded[0]
    assert size(classic.PatchPack()) < size(classic.BlockPack(S16, 128))


# --- sizes by value-at-a-time versions of the same methods, on unbounded whole numbers ------------------------------


def pushed(state, model, ctx, band, value):
    """The state after one more value, by the definition over a whole frame."""
    n, m = model.slot_rows[ctx][band], 1 << model.m_bits[ctx]
    first = int(model.first[ctx, band]) + (value - int(model.low[band])) * n + 1
    return state // n * m + first + state % n


@pytest.mark.parametrize("kind", list(KINDS))
def test_words_are_the_greedy_parse(kind):
    """ans_wordpack: at each place the context that spans most values in a state under 2^64; how many words, which contexts."""
    v, off = lists(kind)
    model = word_model(v, off)
    got = entropy.AnsWordPack(model).encode(v, off)
    band, values = model.buckets.band(v).tolist(), [int(x) for x in v]
    spans, selectors = [], []
    for a, b in zip(off, off[1:]):
        at = int(a)
        while at < b:
            best = (0, 0)
            for c, reach in enumerate(model.s):
                state, k = 0, at
                if model.m_bits[c] == 0:  # a run of ones: its length is the word
                    while k < b and band[k] == 0:
                        k += 1
                else:
                    while k < b and band[k] <= reach and (new := pushed(state, model, c, band[k], values[k])) < 1 << 64:
                        state, k = new, k + 1
                if k - at > best[0]:
                    best = (k - at, c)
            spans.append(best[0])
            selectors.append(best[1])
            at += best[0]
    assert got.extra["spans"].tolist() == spans
    assert got.extra["selectors"].tolist() == selectors
    assert sum(map(len, got.data)) * 8 == sum(got.payload_bits) + sum(got.selector_bits) + sum(got.framing_bits)


@pytest.mark.parametrize("kind", list(KINDS))
def test_block_payloads_are_as_long_as_their_states(kind):
    """ans_blockpack: a payload has the bytes of its block's unbounded state, or one more for what spilling costs."""
    v, off = lists(kind)
    model = block_model(v, off)
    got = entropy.AnsBlockPack(model).encode(v, off)
    first, length, lane = classic.blocks_of(off, 256)
    band = model.buckets.band(v)
    ctx = np.searchsorted(np.array(model.s), classic.block_max(band, first))
    least = np.zeros(len(off) - 1)
    for f, n, k, c in zip(first, length, lane, ctx, strict=True):
        state = 0
        for j in range(f, f + n):
            if model.m_bits[c]:
                state = pushed(state, model, c, int(band[j]), int(v[j]))
        least[k] += 8 * -(-state.bit_length() // 8)
    blocks = np.bincount(lane, minlength=len(off) - 1)
    slack = got.payload_bits - least
    assert (slack >= -8 * blocks).all() and (slack <= 16 * blocks).all(), (slack / np.maximum(blocks, 1)).max()
    ideal = model.ideal_bits(counted(np.repeat(ctx, length), band))
    assert sum(got.payload_bits) <= ideal + 16 * len(first) + 0.001 * ideal


def test_production_estimates_by_groups():
    """Windows of 64 and payloads of 64 bits: contexts from the largest feasible group on each side and around, group by group."""
    r = np.random.default_rng(5)
    n = np.array([1, 2, 40, 200, 333])
    off = np.concatenate([[0], np.cumsum(n)])
    v = np.where(r.random(off[-1]) < 0.7, 1, r.geometric(0.05, off[-1])).astype(np.uint64)
    band = magnitudes(v)
    got = ans.estimate_contexts(band, off, S16, 64, 64)
    for a, b in zip(off, off[1:]):
        for k in range(a, b):
            sides = []
            for kind in ("last", "first", "centre"):
                top = int(band[k])
                for h in range(1, 65):
                    lo, hi = {"last": (k - h, k), "first": (k, k + h), "centre": (k - h, k + h)}[kind]
                    if lo >= a and hi < b and int(band[lo : hi + 1].max()) * (hi - lo + 1) <= 64:
                        top = max(top, int(band[lo : hi + 1].max()))
                sides.append(top)
            assert got[k] == np.searchsorted(S16, sorted(sides)[1]), (k - a, b - a, sides)


def test_lots_in_turn():
    from postpress.codecs.frames import hand_out

    assert hand_out(7, [1] * 5, [1] * 5) == [1, 1, 1, 2, 2]
    assert hand_out(2, [1] * 5, [1] * 5) == [0, 0, 0, 1, 1]
    assert hand_out(7, [8, 4, 4, 3, 6], [8, 4, 2, 1, 1][:5])[-1] >= 0
    assert normalise((74, 33, 52, 38, 52), (1, 1, 2, 4, 8))[0] == [10, 4, 3, 1, 1]
    assert normalise_bytes([5, 1, 0, 2], 3) == [5, 1, 0, 2]
    assert normalise_bytes([1, 1, 1], 3) == [3, 3, 2]
