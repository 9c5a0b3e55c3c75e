"""Training, encoding, decoding and costs of codecs over lists, as DataFrames.

Two passes over the written lists and one driver round trip for each stream and codec: the first pass counts (partial
histograms of batches, then sums: a few hundred rows reach the driver), the driver makes frames from the counts, and the second
pass codes list by list without any exchange.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..codecs import ans
from ..codecs.base import Codec
from ..codecs.bits import chain_encode, magnitudes, ragged
from ..codecs.classic import BlockPack, ByteChain, Interpolative, LanePack, PatchPack, Raw, WordPack, block_max, blocks_of
from ..codecs.entropy import AnsBlockPack, AnsByteChain, AnsInterpolative, AnsPerList, AnsWordPack, Auto, ByteFirst, Exceptions
from ..codecs.frames import FIB16, Buckets, ByteFrame, Model, normalise_bytes
from ..functions.columns import S10, S16, S26, extended

STREAMS = {"gap": "gaps", "freq": "freqs"}
#: Values that a kernel works on at once.
BATCH_VALUES = 1 << 20


def _flat(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    n = col.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    return col.flatten().to_numpy(zero_copy_only=False).astype(np.uint64), np.concatenate([[0], np.cumsum(n)])


def pieces(batches: Iterator[pa.RecordBatch], col: str) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of batches with about BATCH_VALUES values each."""
    for batch in batches:
        values, offsets = _flat(batch.column(batch.schema.get_field_index(col)))
        start = 0
        while start < batch.num_rows:
            stop = max(start + 1, int(np.searchsorted(offsets, offsets[start] + BATCH_VALUES, side="right")) - 1)
            yield batch.slice(start, stop - start), values[offsets[start] : offsets[stop]], offsets[start : stop + 1] - offsets[start]
            start = stop


@dataclass
class Plan:
    """A codec by name with its options; what it trains on follows from these."""

    kind: str
    options: dict = field(default_factory=dict)

    @property
    def s(self):
        return self.options.get("s", S10 if self.options.get("k_bits") == 28 else S16)

    @property
    def buckets(self) -> Buckets:
        return Buckets("fib", 64) if self.options.get("bucket") == "fib" else Buckets()

    @property
    def trains(self) -> str:
        return {"ans_bytechain": "bytes", "ans_blockpack": "bands", "ans_wordpack": "windows", "ans_interpolative": "ranges"}.get(self.kind, "")


def _prepared(plan: Plan, values: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if plan.options.get("pre") == "bytechain":
        return ByteFirst.bytes_of(values, offsets)
    if plan.options.get("exceptions"):
        return Exceptions.cut(values, offsets)[1], offsets
    return values, offsets


def count_rows(plan: Plan, s, values: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(context, band) of all values, for the first pass."""
    values, offsets = _prepared(plan, values, offsets)
    o = plan.options
    if plan.trains == "bytes":
        raw, n = chain_encode(values)
        return np.minimum(ragged(np.zeros(len(n)), n), 1), raw.astype(np.int64)
    if plan.trains == "ranges":
        _, ctx, z, _ = AnsInterpolative.symbols(values, offsets)
        return ctx, magnitudes(z.astype(np.uint64))
    band = plan.buckets.band(values)
    if plan.trains == "windows":
        return ans.estimate_contexts(band, offsets, s, o.get("k_bits", 64), o.get("w", 64)), band
    first, length, _ = blocks_of(offsets, o.get("size", 256))
    return np.repeat(np.searchsorted(np.array(s), block_max(band, first)), length), band


def counts(lists: DataFrame, stream: str, plan: Plan, s, sample: float | None = None) -> dict[tuple[int, int], int]:
    """Joint counts of contexts and bands (or byte places and bytes) over all lists, or over a share of the lists by hash."""
    rows = lists.select(STREAMS[stream])
    if sample:
        rows = lists.where(F.pmod(F.xxhash64("term", "seg"), F.lit(1_000_000)) < F.lit(round(sample * 1_000_000))).select(STREAMS[stream])
    col = STREAMS[stream]

    def run(batches):
        total: dict[tuple[int, int], int] = {}
        for _, values, offsets in pieces(batches, col):
            if len(values):
                ctx, band = count_rows(plan, s, values, offsets)
                key, n = np.unique(ctx * 1024 + band, return_counts=True)
                for k, c in zip(key.tolist(), n.tolist(), strict=True):
                    total[k] = total.get(k, 0) + c
        yield pa.RecordBatch.from_arrays([pa.array([k // 1024 for k in total], pa.int32()), pa.array([k % 1024 for k in total], pa.int32()), pa.array(list(total.values()), pa.int64())], ["ctx", "band", "n"])

    found = rows.mapInArrow(run, "ctx int, band int, n long").groupBy("ctx", "band").agg(F.sum("n").alias("n")).collect()
    return {(r.ctx, r.band): r.n for r in found}


def reach(lists: DataFrame, stream: str, plan: Plan) -> tuple[int, ...]:
    """The plan's magnitudes, the last raised if values lie beyond it."""
    if plan.options.get("pre") == "bytechain":
        return tuple(range(9)) if plan.kind == "ans_blockpack" and len(plan.s) == 16 else plan.s
    top = lists.agg(F.max(F.array_max(STREAMS[stream]))).first()[0] or 1
    return extended(plan.s, int(plan.buckets.band(np.array([top], np.uint64))[0]))


def train(lists: DataFrame, stream: str, kind: str, sample: float | None = None, **options) -> Codec:
    """The codec, with frames fitted to the lists where it has some."""
    plan, o = Plan(kind, options), options
    simple = {
        "bytechain": ByteChain,
        "raw64": Raw,
        "lanepack": LanePack,
        "ans_perlist": AnsPerList,
        "patchpack": lambda: PatchPack(width="quantile"),
        "patchpack_opt": PatchPack,
        "interpolative": lambda: Interpolative(o.get("bound", "last")),
        "blockpack": lambda: BlockPack(o.get("s", S16), o.get("size", 8), o.get("sel_bits"), o.get("selectors", "front")),
        "blockpack26": lambda: BlockPack(S26, 16),
    }
    if kind == "auto":
        return Auto([train(lists, stream, k, sample, **options) for k in o.get("choices", ("bytechain", "interpolative", "ans_blockpack"))])
    if kind.startswith("wordpack"):
        return WordPack(kind.removeprefix("wordpack"), o.get("parse", "greedy"))
    if kind in simple:
        return simple[kind]()
    if plan.trains == "bytes":
        got = counts(lists, stream, plan, (), sample)
        hist = np.zeros((2, 256), np.int64)
        for (c, b), n in got.items():
            hist[c, b] = n
        if sample:
            hist += 1  # bytes that the sample lacks stay codable
        return AnsByteChain.fit(hist, o.get("m_bits", 12), o.get("layout", "range"), o.get("split", False), o.get("unit", 1), o.get("lane", 0))
    s = tuple(range(64)) if plan.trains == "ranges" else reach(lists, stream, plan)
    got = counts(lists, stream, plan, s, sample)
    if plan.trains == "ranges":
        most = max((c for c, _ in got), default=0)
        return AnsInterpolative(Model.fit(got, tuple(min(c, most) for c in range(most + 1))))
    cap = min(40, o.get("k_bits", 64) - 2) if plan.trains == "windows" else 40
    model = Model.fit(got, s, plan.buckets, cap)
    wrap = (lambda c: ByteFirst(c)) if o.get("pre") == "bytechain" else (lambda c: Exceptions(c)) if o.get("exceptions") else (lambda c: c)
    make = (lambda f=None: AnsBlockPack(model, o.get("size", 256), o.get("unit", 1), f)) if plan.trains == "bands" else (lambda f=None: AnsWordPack(model, o.get("k_bits", 64), o.get("inline", False), f))
    if o.get("ans_selectors"):
        used = {r.sel: r.n for r in selector_counts(lists, stream, make()).groupBy("sel").agg(F.sum("words").alias("n")).collect()}
        return wrap(make(ByteFrame(normalise_bytes([used.get(k, 0) + 1 for k in range(len(s))], 10))))
    return wrap(make())


ENCODED = "term string, seg int, n long, stream string, codec string, data binary, payload_bits long, selector_bits long, framing_bits long, waste_bits long"


def encode(lists: DataFrame, stream: str, codec: Codec) -> DataFrame:
    col = STREAMS[stream]

    def run(batches):
        for piece, values, offsets in pieces(batches, col):
            got = codec.encode(values, offsets)
            n = np.diff(offsets)
            yield pa.RecordBatch.from_arrays(
                [piece.column(0), piece.column(1), pa.array(n), pa.array([stream] * len(n)), pa.array([codec.name] * len(n)), pa.array(got.data, pa.binary()), *(pa.array(x.astype(np.int64)) for x in (got.payload_bits, got.selector_bits, got.framing_bits, got.waste_bits))],
                ["term", "seg", "n", "stream", "codec", "data", "payload_bits", "selector_bits", "framing_bits", "waste_bits"],
            )

    return lists.select("term", "seg", col).mapInArrow(run, ENCODED)


def decode(encoded: DataFrame, codec: Codec) -> DataFrame:
    """(term, seg, n, values) of encoded lists."""

    def run(batches):
        for batch in batches:
            upto = np.concatenate([[0], np.cumsum(batch.column(2).to_numpy(zero_copy_only=False).astype(np.int64))])
            start = 0
            while start < batch.num_rows:
                stop = max(start + 1, int(np.searchsorted(upto, upto[start] + BATCH_VALUES, side="right")) - 1)
                piece, start = batch.slice(start, stop - start), stop
                n = piece.column(2).to_numpy(zero_copy_only=False).astype(np.int64)
                values = codec.decode(piece.column(3).to_pylist(), n)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(values.astype(np.int64)))
                yield pa.RecordBatch.from_arrays([piece.column(0), piece.column(1), piece.column(2), lists], ["term", "seg", "n", "values"])

    return encoded.select("term", "seg", "n", "data").mapInArrow(run, "term string, seg int, n long, values array<long>")


CODED = "term string, seg int, base long, n long, gap_data binary, freq_data binary"


def encode_both(lists: DataFrame, codecs: dict[str, Codec]) -> DataFrame:
    """Both streams of each list, coded in one pass."""

    def run(batches):
        for piece, gaps, offsets in pieces(batches, "gaps"):
            freqs, _ = _flat(piece.column(piece.schema.get_field_index("freqs")))
            data = [pa.array(codecs[s].encode(v, offsets).data, pa.binary()) for s, v in (("gap", gaps), ("freq", freqs))]
            yield pa.RecordBatch.from_arrays([*(piece.column(k) for k in range(3)), pa.array(np.diff(offsets)), *data], ["term", "seg", "base", "n", "gap_data", "freq_data"])

    return lists.select("term", "seg", "base", "gaps", "freqs").mapInArrow(run, CODED)


def decode_both(coded: DataFrame, codecs: dict[str, Codec]) -> DataFrame:
    """(term, docid, freq) of coded lists: gaps are summed up where they are decoded, list by list; nothing is joined or moved."""

    def run(batches):
        for batch in batches:
            size = batch.column(2).to_numpy(zero_copy_only=False).astype(np.int64)
            upto = np.concatenate([[0], np.cumsum(size)])
            start = 0
            while start < batch.num_rows:
                stop = max(start + 1, int(np.searchsorted(upto, upto[start] + BATCH_VALUES, side="right")) - 1)
                piece, n, start = batch.slice(start, stop - start), size[start:stop], stop
                gaps = codecs["gap"].decode(piece.column(3).to_pylist(), n).astype(np.int64)
                freqs = codecs["freq"].decode(piece.column(4).to_pylist(), n).astype(np.int64)
                total = np.concatenate([[0], np.cumsum(gaps)])
                before = total[np.cumsum(n) - n] - piece.column(1).to_numpy()
                owner = pa.array(np.repeat(np.arange(len(n)), n))
                yield pa.RecordBatch.from_arrays([piece.column(0).take(owner), pa.array(total[1:] - np.repeat(before, n)), pa.array(freqs)], ["term", "docid", "freq"])

    return coded.select("term", "base", "n", "gap_data", "freq_data").mapInArrow(run, "term string, docid long, freq long")


def round_trip(lists: DataFrame, kind: str, **options) -> DataFrame:
    """(term, docid, freq) after both streams were encoded and decoded."""
    codecs = {s: train(lists, s, kind, **options) for s in STREAMS}
    return decode_both(encode_both(lists, codecs), codecs)


def selector_counts(lists: DataFrame, stream: str, codec) -> DataFrame:
    """(sel, words, values, unused) of each batch: selectors of words or blocks."""
    col = STREAMS[stream]

    def run(batches):
        for _, values, offsets in pieces(batches, col):
            got = codec.encode(values, offsets)
            sel = got.extra["selectors"].astype(np.int64)
            if "spans" in got.extra:
                span, unused = got.extra["spans"], got.extra["unused"]
            else:
                _, span, _ = blocks_of(offsets, codec.size)
                unused = np.zeros(len(sel), np.int64)
            m = int(sel.max()) + 1 if len(sel) else 0
            w, v, u = np.bincount(sel, minlength=m), np.bincount(sel, weights=span, minlength=m), np.bincount(sel, weights=unused, minlength=m)
            k = np.flatnonzero(w)
            yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(w[k].astype(np.int64)), pa.array(v[k].astype(np.int64)), pa.array(u[k].astype(np.int64))], ["sel", "words", "values", "unused"])

    return lists.select(col).mapInArrow(run, "sel int, words long, values long, unused long")


def context_confusion(lists: DataFrame, stream: str, codec: AnsWordPack, w: int = 64) -> DataFrame:
    """(est_ctx, used_ctx, n): the estimate's contexts against those of the words, by value."""
    col = STREAMS[stream]

    def run(batches):
        for _, values, offsets in pieces(batches, col):
            if not len(values):
                continue
            est = ans.estimate_contexts(codec.model.buckets.band(values), offsets, codec.model.s, codec.k_bits, w)
            got = codec.encode(values, offsets)
            used = np.repeat(got.extra["selectors"].astype(np.int64), got.extra["spans"])
            key, n = np.unique(est * 64 + used, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array((key // 64).astype(np.int32)), pa.array((key % 64).astype(np.int32)), pa.array(n)], ["est_ctx", "used_ctx", "n"])

    return lists.select(col).mapInArrow(run, "est_ctx int, used_ctx int, n long").groupBy("est_ctx", "used_ctx").agg(F.sum("n").alias("n"))


# --- measures ---------------------------------------------------------------------------------------------------


def bpp(encoded: DataFrame) -> DataFrame:
    """Bits per posting of each stream and codec: all bytes of the lists over all values; metadata is not charged."""
    return encoded.groupBy("stream", "codec").agg(
        F.sum("n").alias("postings"),
        F.sum(F.octet_length("data") * 8).alias("bits"),
        F.sum("payload_bits").alias("payload_bits"),
        F.sum("selector_bits").alias("selector_bits"),
        F.sum("framing_bits").alias("framing_bits"),
        F.sum("waste_bits").alias("waste_bits"),
    ).withColumn("bpp", F.round(F.col("bits") / F.col("postings"), 6))


def whole_index_bpp(main: float, secondary: float, kept: int, total: int) -> float:
    """Main and secondary rate (both per kept posting), spread over the whole index."""
    return (main + secondary) * kept / total


def saving(new: float, old: float) -> float:
    return 1 - new / old


def model_bits(codec) -> float:
    """What the codec's frames cost to describe, beside the lists."""
    inner = getattr(codec, "inner", codec)
    if hasattr(inner, "frames"):
        return sum(f.description_bits() for f in inner.frames)
    return inner.model.description_bits() if hasattr(inner, "model") else 0.0


def entropy(n: list[int]) -> float:
    total = sum(n)
    return -sum(c / total * math.log2(c / total) for c in n if c) if total else 0.0


def huffman_bits(n: list[int]) -> int:
    """Bits of an optimal prefix code over the counts."""
    import heapq

    heap = [c for c in n if c]
    if len(heap) == 1:
        return heap[0]
    heapq.heapify(heap)
    total = 0
    while len(heap) > 1:
        x = heapq.heappop(heap) + heapq.heappop(heap)
        total += x
        heapq.heappush(heap, x)
    return total
