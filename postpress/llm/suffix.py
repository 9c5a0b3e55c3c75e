"""Removal of byte strings that occur elsewhere, by suffix arrays.

Every string of SPAN bytes that starts at two or more places of the corpus (overlaps and one text's own places
included) is removed wherever it stands. All places of one string choose the same anchor, the smallest hashed
GRAM-byte piece in it, so that strings with different anchors can't be equal. A text falls into segments, the runs
of places with one anchor; segments of an anchor that many texts share meet in one group, equal segments once. Of a periodic
stretch (a run of one letter, a line again and again) one period is kept in segments: the others are known to repeat it.

Groups with different segments are joined with end marks and sorted by a suffix array, whose neighbours with a
common prefix of SPAN bytes are the repeated strings. The array is built by linear grouping: suffixes are put into groups by
their longest Lyndon prefix, working down from the highest group with pointers to the previous smaller group; then
the groups are emitted upwards, each member placed when the suffix behind its Lyndon prefix is reached. Nothing is
renamed and nothing recurs. Many groups are built at once, one lane each, by whole-array steps.

Null texts are empty. Results depend on the text alone: equal rows, null ids and ties get equal results; texts
under SPAN bytes lose nothing; an empty table gives an empty result and extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bit_filter, chunks, column, materialise, may_hold, ragged_index, trim
from .ordermin import _powers, mix64

SPAN, GRAM = 200, 40
#: Text bytes that are cut into segments at once.
STRIPE = 1 << 20
#: Bytes whose suffix arrays are built at once.
LANE_BYTES = 1 << 20
#: Different segments of an anchor beyond which their strings are compared by digests, spread over all tasks.
HOT_KINDS = 1000
#: Parts that the rows of one digest are dealt into.
SALTS = 16

_U = np.uint64

# --- suffix arrays --------------------------------------------------------------------------------------------


def suffix_arrays(text: np.ndarray, lanes: np.ndarray) -> np.ndarray:
    """Suffix arrays of many texts, one behind the other.

    text: symbols; lanes: offsets of the texts (n + 1). Each text must end with its own least symbol, which occurs
    nowhere else in it. The result holds, in each text's range, its places in suffix order.
    """
    n = len(text)
    kind = np.int64  # the width that indexing works with
    lanes = np.asarray(lanes, kind)
    lane = np.repeat(np.arange(len(lanes) - 1, dtype=kind), np.diff(lanes))
    # places are counted from 1 in each lane; a guard in front of each lane is smaller than all
    guard = np.arange(len(lanes) - 1, dtype=kind)
    at = np.arange(n, dtype=kind) + lane + kind(1)  # place with guards
    size_all = n + len(lanes) - 1
    base = lanes[:-1]

    # by first symbol; slot numbers are those of the result
    slots = np.argsort(lane.astype(np.int64) << 16 | text, kind="stable").astype(kind)
    ranked, owner = text[slots], lane[slots]
    new = np.ones(n, bool)
    new[1:] = (ranked[1:] != ranked[:-1]) | (owner[1:] != owner[:-1])
    starts = np.flatnonzero(new).astype(kind)
    group = np.full(size_all, -1, kind)
    group[at[slots]] = np.repeat(starts, np.diff(np.append(starts, n)))
    size = np.zeros(n, kind)
    size[starts] = np.diff(np.append(starts, n))
    held = at[slots]  # place in each slot
    where = np.empty(size_all, kind)
    where[held] = np.arange(n, dtype=kind)
    prev = np.arange(size_all, dtype=kind) - kind(1)
    moving = np.zeros(size_all, bool)

    high = lanes[1:].copy()
    live = np.flatnonzero(high > base)
    while len(live):
        top = high[live]
        first = group[held[top - 1]]
        width = top - first
        members = held[_ragged(first, width, kind)]
        mine = np.repeat(first, width)
        # previous smaller group: all places passed over belong to this group or to a higher one
        back = prev[members]
        todo = np.flatnonzero(group[back] >= mine)
        while len(todo):
            back[todo] = prev[back[todo]]
            prev[members[todo]] = back[todo]
            todo = todo[group[back[todo]] >= mine[todo]]
        high[live] = first
        live = live[first > base[live]]
        seen = np.sort(back[group[back] >= 0])
        if not len(seen):
            continue
        head = np.ones(len(seen), bool)
        head[1:] = seen[1:] != seen[:-1]
        cut = np.flatnonzero(head)
        movers, times = seen[cut], np.diff(np.append(cut, len(seen))).astype(kind)
        # a place that is followed more often by the group's prefix comes later in its own group
        order = np.argsort(group[movers].astype(np.int64) << 31 | times, kind="stable")
        movers, times = movers[order], times[order]
        old = group[movers]
        fresh = np.ones(len(movers), bool)
        fresh[1:] = (old[1:] != old[:-1]) | (times[1:] != times[:-1])
        lead = np.ones(len(movers), bool)
        lead[1:] = old[1:] != old[:-1]
        heads = np.flatnonzero(lead).astype(kind)
        number = np.diff(np.append(heads, len(movers))).astype(kind)
        parents = old[heads]
        stay = parents + size[parents] - number  # first slot of the moved part
        spot = np.repeat(stay - heads, number) + np.arange(len(movers), dtype=kind)
        # swap movers into the end of their group's range
        moving[movers] = True
        inside = _ragged(stay, number, kind)
        moved_out = movers[where[movers] < np.repeat(stay, number)]
        if len(moved_out):
            kept = held[inside]
            kept = kept[~moving[kept]]
            free = where[moved_out]
            held[free], where[kept] = kept, free
        moving[movers] = False
        held[spot], where[movers] = movers, spot
        begins = spot[fresh]
        sizes = np.diff(np.append(np.flatnonzero(fresh), len(movers))).astype(kind)
        size[parents] -= number
        size[begins] = sizes
        group[movers] = np.repeat(begins, sizes)

    # emit: slots of a group are filled from its first on, in the order in which the suffixes behind are reached
    free = np.arange(n, dtype=kind)
    out = np.full(n, -1, kind)
    placed = np.zeros(size_all, bool)
    placed[guard + lanes[:-1]] = True
    ends = at[lanes[1:][np.diff(lanes) > 0] - 1]
    out[group[ends]] = ends
    placed[ends] = True
    free[group[ends]] += 1
    done = base.copy()
    live = np.flatnonzero(lanes[1:] > done)
    while len(live):
        begin = done[live]
        stop = free[group[out[begin]]]
        source = out[_ragged(begin, stop - begin, kind)]
        rank = np.arange(len(source), dtype=kind)
        found_place, found_rank = [], []
        walk = source - 1
        alive = np.flatnonzero(~placed[walk])
        while len(alive):
            here = walk[alive]
            placed[here] = True
            found_place.append(here)
            found_rank.append(rank[alive])
            walk[alive] = prev[here]
            alive = alive[~placed[walk[alive]]]
        done[live] = stop
        live = live[stop < lanes[1:][live]]
        if found_place:
            places, ranks = np.concatenate(found_place), np.concatenate(found_rank)
            target = group[places]
            order = np.argsort(target.astype(np.int64) << 31 | ranks, kind="stable")
            places, target = places[order], target[order]
            lead = np.ones(len(target), bool)
            lead[1:] = target[1:] != target[:-1]
            heads = np.flatnonzero(lead)
            number = np.diff(np.append(heads, len(target))).astype(kind)
            out[np.repeat(free[target[heads]] - heads.astype(kind), number) + np.arange(len(target), dtype=kind)] = places
            free[target[heads]] += number
    return out - lane - kind(1)


def _ragged(starts: np.ndarray, lengths: np.ndarray, kind) -> np.ndarray:
    ends = np.cumsum(lengths, dtype=kind)
    return np.arange(ends[-1] if len(ends) else 0, dtype=kind) + np.repeat(starts - (ends - lengths), lengths)


def repeated_starts(segments: list[bytes], bounds: np.ndarray, span: int = SPAN) -> list[np.ndarray]:
    """For groups of segments (bounds: n + 1 offsets into the list), the starts in each segment of strings of `span`
    bytes that stand in another segment of the group, too."""
    lengths = np.array([len(s) for s in segments], np.int64)
    raw = np.frombuffer(b"\x00".join(segments) + b"\x00", np.uint8)
    first = np.concatenate([[0], np.cumsum(lengths + 1)])
    text = raw.astype(np.uint16) + 2
    text[first[1:] - 1] = 1
    lanes = first[bounds]
    text[lanes[1:] - 1] = 0
    order = suffix_arrays(text, lanes)
    # neighbours among the places where a whole string begins
    whole = np.zeros(len(text), bool)
    whole[ragged_index(first[:-1], np.maximum(lengths - span + 1, 0))] = True
    order = order[whole[order]]
    windows = np.lib.stride_tricks.sliding_window_view(raw, span)
    lane = np.searchsorted(lanes, order, side="right")
    same = np.zeros(len(order) + 1, bool)
    step = 1 << 15
    for a in range(1, len(order), step):
        x, y = order[a - 1 : min(a - 1 + step, len(order) - 1)], order[a : a + step]
        near = lane[a : a + len(y)] == lane[a - 1 : a - 1 + len(y)]
        near &= (raw[x] == raw[y]) & (raw[x + span - 1] == raw[y + span - 1])
        k = np.flatnonzero(near)
        same[a + k] = (windows[x[k]] == windows[y[k]]).all(1)
    hit = np.sort(order[same[:-1] | same[1:]])
    cuts = np.searchsorted(hit, first)
    return [hit[a:b] - f for a, b, f in zip(cuts, cuts[1:], first, strict=False)]


# --- anchors --------------------------------------------------------------------------------------------------


def window_least(v: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w values in a row."""
    n = len(v)
    pad = np.full(-n % w, ~_U(0), np.uint64)
    blocks = np.concatenate([v, pad]).reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])


def _twins(raw: np.ndarray, off: np.ndarray, anchor: np.ndarray, grams: np.ndarray, starts: np.ndarray, stops: np.ndarray, span: int, hashed) -> tuple[np.ndarray, np.ndarray]:
    """Starts whose string stands in the same text one period before, too, and that period. hashed: hashes of strings by start.

    A period shows where an anchor gives way to an equal one behind it; strings of equal hash are compared byte by byte.
    """
    place = anchor[starts]
    again = np.flatnonzero((starts[1:] == stops[:-1]) & (grams[place[1:]] == grams[place[:-1]])) + 1
    number = stops[again] - starts[again]
    at, by = ragged_index(starts[again], number), np.repeat(place[again] - place[again - 1], number)
    inside = at - by >= off[np.searchsorted(off, at, side="right") - 1]
    at, by = at[inside], by[inside]
    same = hashed(at) == hashed(at - by)
    at, by = at[same], by[same]
    windows = np.lib.stride_tricks.sliding_window_view(raw, span)
    step = 1 << 13
    same = [(windows[x] == windows[x - y]).all(1) for x, y in ((at[k : k + step], by[k : k + step]) for k in range(0, len(at), step))]
    same = np.concatenate([np.zeros(0, bool), *same])
    return at[same], by[same]


def _runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last place of each run of set flags."""
    edge = np.diff(np.concatenate([[False], flags, [False]]).astype(np.int8))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1


def segments_of(raw: np.ndarray, off: np.ndarray, span: int = SPAN, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Segments of all texts: anchor hash, first start (in raw), number of starts, hash of the segment's bytes; and runs (first and
    last start) of strings that are known to stand in their own text twice.

    Of a periodic stretch one period's starts are left in segments; the others repeat these.
    """
    n = len(raw)
    empty = np.zeros(0, np.int64)
    if n < span:
        return empty.astype(np.uint64), empty, empty, empty.astype(np.uint64), empty, empty
    up, down = _powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + _U(1)) * up[:-1], out=total[1:])
    grams = mix64((total[gram:] - total[:-gram]) * down[: n - gram + 1])
    # the hash's upper half decides, of equal ones the first place does: nothing depends on how texts are batched
    packed = (grams >> _U(32) << _U(32)) | np.arange(len(grams), dtype=np.uint64)
    anchor = (window_least(packed, span - gram + 1) & _U(0xFFFFFFFF)).astype(np.int64)
    inside = np.zeros(len(anchor) + 1, np.int32)  # starts whose string ends in its own text
    long = np.flatnonzero(np.diff(off) >= span)
    np.add.at(inside, off[long], 1)
    np.add.at(inside, off[long + 1] - span + 1, -1)
    valid = np.cumsum(inside[:-1]) > 0

    def cut() -> tuple[np.ndarray, np.ndarray]:
        change = np.ones(len(anchor), bool)
        change[1:] = (anchor[1:] != anchor[:-1]) | ~valid[:-1]
        change[off[long]] = True
        change &= valid
        return np.flatnonzero(change), np.flatnonzero(valid & np.append(change[1:] | ~valid[1:], True)) + 1

    starts, stops = cut()
    at, by = _twins(raw, off, anchor, grams, starts, stops, span, lambda i: (total[i + span] - total[i]) * down[i])
    known = np.zeros(len(anchor), bool)
    if len(at):
        known[at] = known[at - by] = True
        valid[at] = False
        starts, stops = cut()
    number = stops - starts
    ends = stops + span - 1
    whole = mix64((total[ends] - total[starts]) * down[starts] + number.astype(np.uint64))
    return mix64(grams[anchor[starts]]), starts, number, whole, *_runs(known)


def striped_segments(raw: np.ndarray, off: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, ...]:
    """The same; a text that stands alone is worked on stripe by stripe, so that memory doesn't grow with it."""
    if len(off) > 2 or len(raw) <= STRIPE + span:
        return segments_of(raw, off, span)
    parts = []
    for a in range(0, len(raw) - span + 1, STRIPE):
        part = raw[a : a + STRIPE + span - 1]
        h, starts, number, whole, first, last = segments_of(part, np.array([0, len(part)]), span)
        parts.append((h, starts + a, number, whole, first + a, last + a))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


# --- plans ----------------------------------------------------------------------------------------------------


SEGMENT = "h long, s long, digest binary, first int, number int"


def segment_tables(docs: DataFrame, span: int = SPAN, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """A row per document with its segments; a row per text with its copies; digests of texts that go as a whole."""
    own = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sha = own.withColumn("sha", F.sha2(F.col("text").cast("binary"), 256))
    kind = own.schema["doc_id"].dataType.simpleString()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece, raw, off in chunks(batch, "text", STRIPE):
                h, start, number, s, first, last = striped_segments(raw, off, span)
                place = lambda x: (np.searchsorted(x, off), x - off[np.searchsorted(off, x, side="right") - 1])  # noqa: B023,E731
                (cut, inner), (cut_known, inner_known) = place(start), place(first)
                lists = [pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(v)) for v in (h.view(np.int64), s.view(np.int64), inner.astype(np.int32), number.astype(np.int32))]
                lists += [pa.ListArray.from_arrays(pa.array(cut_known.astype(np.int32)), pa.array(v.astype(np.int32))) for v in (inner_known, inner_known + last - first)]
                yield pa.RecordBatch.from_arrays([column(piece, "doc_id"), column(piece, "sha"), pa.array(np.diff(off)), *lists], ["doc_id", "sha", "n_bytes", "h", "s", "first", "number", "known_first", "known_last"])
            trim()

    scanned = sha.mapInArrow(scan, f"doc_id {kind}, sha string, n_bytes long, h array<long>, s array<long>, first array<int>, number array<int>, known_first array<int>, known_last array<int>")
    table = materialise(scanned.withColumn("digest", F.substring(F.unhex("sha"), 1, 16)), "segments")
    facts = table.select("doc_id", "digest", "n_bytes", F.col("sha").alias("whole_sha256"))

    # the row with the least id stands for equal texts, so that no list is aggregated
    copies = materialise(facts.groupBy("digest", "n_bytes").agg(F.count("*").alias("copies"), F.min("doc_id").alias("rep")), "texts")
    whole = copies.where((F.col("copies") > 1) & (F.col("n_bytes") >= span)).select("digest")
    return table, copies, whole


def _occurrences(table: DataFrame, data: bytes, bits: int) -> DataFrame:
    """Segments, a row each, of anchors that may be shared."""
    shared = table.sparkSession.sparkContext.broadcast(data)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = column(batch, "h")
            n = h.value_lengths().to_numpy(zero_copy_only=False)
            flat = {c: column(batch, c).flatten() for c in ("h", "s", "first", "number")}
            keep = np.flatnonzero(may_hold(shared.value, bits, flat["h"].to_numpy()))
            owner = np.repeat(np.arange(batch.num_rows), n)[keep]
            take = pa.array(keep)
            yield pa.RecordBatch.from_arrays([flat["h"].take(take), flat["s"].take(take), column(batch, "digest").take(pa.array(owner)), flat["first"].take(take), flat["number"].take(take)], ["h", "s", "digest", "first", "number"])

    return table.select("h", "s", "digest", "first", "number").mapInArrow(run, SEGMENT)


def _bytes_of(texts: DataFrame, wanted: DataFrame, span: int) -> DataFrame:
    """(h, s, hot, data) of wanted (h, s, hot, digest, first, number) segments."""
    lists = wanted.groupBy("digest").agg(F.collect_list(F.struct("first", "number", "h", "s", "hot")).alias("w"))  # segments of one text
    met = texts.join(lists, "digest")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, size = [], 0
            for text, want in zip(column(batch, "text"), column(batch, "w").to_pylist(), strict=True):
                data = text.as_buffer().to_pybytes()
                for x in want:
                    rows.append((x["h"], x["s"], x["hot"], data[x["first"] : x["first"] + x["number"] + span - 1]))
                    size += len(rows[-1][3])
                if size > 4 << 20:
                    yield _rows(rows)
                    rows, size = [], 0
            if rows:
                yield _rows(rows)

    def _rows(rows):
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.bool_(), pa.binary()), strict=True)], ["h", "s", "hot", "data"])

    return met.select("text", "w").mapInArrow(run, "h long, s long, hot boolean, data binary")


RUNS = "h long, s long, inner_first int, inner_last int"


def _compare(rows: DataFrame, span: int) -> DataFrame:
    """(h, s, inner_first, inner_last): runs of repeated starts inside segments that differ from others of their anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # groups of like size are sorted together: lanes step on until the longest of them is done
        waiting: dict[int, list[list]] = {}
        sizes: dict[int, int] = {}
        group: list[tuple[int, int, bytes]] = []

        def work(groups):
            flat = [x for g in groups for x in g]
            bounds = np.concatenate([[0], np.cumsum([len(g) for g in groups])])
            out = []
            for (h, s, _), starts in zip(flat, repeated_starts([x[2] for x in flat], bounds, span), strict=True):
                if len(starts):
                    breaks = np.flatnonzero(np.diff(starts) > 1)
                    out += [(h, s, int(a), int(b)) for a, b in zip(starts[np.concatenate([[0], breaks + 1])], starts[np.append(breaks, len(starts) - 1)], strict=True)]
            cols = zip(*out, strict=True) if out else ([], [], [], [])
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)], ["h", "s", "inner_first", "inner_last"])

        def close():
            size = sum(len(x[2]) for x in group)
            level = size.bit_length()
            waiting.setdefault(level, []).append(list(group))
            sizes[level] = sizes.get(level, 0) + size
            if sizes[level] >= LANE_BYTES:
                sizes[level] = 0
                yield work(waiting.pop(level))

        for batch in batches:
            for x in zip(column(batch, "h").to_pylist(), column(batch, "s").to_pylist(), column(batch, "data").to_pylist(), strict=True):
                if group and group[-1][:2] == x[:2]:
                    continue  # rows of equal id and text
                if group and group[-1][0] != x[0]:
                    yield from close()
                    group.clear()
                group.append(x)
        if group:
            yield from close()
        for groups in waiting.values():
            yield work(groups)

    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.select("h", "s", "data").repartition(n, "h").sortWithinPartitions("h", "s").mapInArrow(run, RUNS)


#: Starts that are judged together in hot groups.
HOT_BLOCK = 16


def hot_blocks(data: bytes, span: int, gram: int = GRAM) -> list[tuple[int, bytes, bytes, list[bytes]]]:
    """Blocks of a segment's starts: first start, digest of all bytes of the block's strings, of the bytes that all of them
    share, and of each string. Blocks lie at multiples of HOT_BLOCK from the anchor, so that those of equal strings match; a block that
    the segment cuts shares the bytes of the whole one."""
    digest = lambda x: hashlib.blake2b(x, digest_size=16).digest()
    n = len(data) - span + 1
    raw = np.frombuffer(data[:span], np.uint8)
    up, down = _powers(span + 1)
    total = np.zeros(span + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + _U(1)) * up[:-1], out=total[1:])
    grams = mix64((total[gram:] - total[:-gram]) * down[: span - gram + 1])
    anchor = int((grams >> _U(32)).argmin())
    out = []
    for left in range(anchor % HOT_BLOCK - HOT_BLOCK, n, HOT_BLOCK):  # where the block would begin if it weren't cut
        a, b = max(0, left), min(n, left + HOT_BLOCK)
        if a < b:
            out.append((a, digest(data[a : b - 1 + span]), digest(data[left + HOT_BLOCK - 1 : left + span]), [digest(data[i : i + span]) for i in range(a, b)]))
    return out


def _compare_hot(rows: DataFrame, span: int) -> DataFrame:
    """The same for anchors with over HOT_KINDS different segments, whose group must not meet in one task.

    Strings are compared by 128-bit digests. A block of starts whose bytes all stand elsewhere is repeated as a whole; one whose shared
    bytes stand nowhere else isn't at all; only what is left, about a block for each end of a match, is looked at by start.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [(h, s, *x) for h, s, data in zip(column(batch, "h").to_pylist(), column(batch, "s").to_pylist(), column(batch, "data").to_pylist(), strict=True) for x in hot_blocks(data, span)]
            cols = zip(*out, strict=True) if out else [[]] * 6
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.list_(pa.binary()))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["h", "s", "start", "all", "core", "marks"])

    blocks = rows.select("h", "s", "data").mapInArrow(run, "h long, s long, start int, all binary, core binary, marks array<binary>")
    blocks = blocks.dropDuplicates(["h", "s", "start"])
    seen = lambda c: F.count("*").over(Window.partitionBy("h", c, F.size("marks")))
    judged = materialise(blocks.withColumn("n_all", seen("all")).withColumn("n_core", F.count("*").over(Window.partitionBy("h", "core"))), "hot-blocks")
    whole = judged.where("n_all > 1").select("h", "s", F.col("start").alias("inner_first"), (F.col("start") + F.size("marks") - 1).alias("inner_last"))
    open_ = judged.where("n_all = 1 AND n_core > 1").select("h", "s", "start", "marks")
    # what is left may also meet strings of repeated blocks: of equal ones, one speaks
    known = judged.where("n_all > 1").dropDuplicates(["h", "all"]).select("h", F.lit(None).cast("long").alias("s"), "start", "marks")
    each = open_.unionByName(known).select("h", "s", F.posexplode("marks").alias("i", "mark"), "start")
    found = each.withColumn("n", F.count("*").over(Window.partitionBy("h", "mark"))).where("n > 1 AND s IS NOT NULL")
    return whole.unionByName(found.select("h", "s", (F.col("start") + F.col("i")).alias("inner_first"), (F.col("start") + F.col("i")).alias("inner_last")))


def remove_repeats(docs: DataFrame, span: int = SPAN, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """Per document: bytes, removed bytes, removed runs, digest of the rest (and the rest)."""
    table, copies, whole = segment_tables(docs, span, id_col, text_col)
    # a text's segments once: of equal texts the row with the least id speaks
    reps = table.join(copies.select("digest", F.col("rep").alias("_r")), "digest").where(F.col("doc_id").eqNullSafe(F.col("_r")))
    single = materialise(reps.select("digest", "h", "s", "first", "number", "known_first", "known_last"), "text-segments")
    if single.count() > copies.count():  # rows of equal id and text
        single = materialise(single.dropDuplicates(["digest"]), "text-segments")
    anchors = single.select(F.explode("h").alias("h")).groupBy("h").count().where("count > 1").select("h")
    anchors = materialise(anchors, "anchors")
    data, bits = bit_filter(anchors, "h", anchors.count())
    places = materialise(_occurrences(single, data, bits), "places")
    kinds = places.groupBy("h", "s").agg(F.count("*").alias("c"), F.min(F.struct("digest", "first", "number")).alias("rep"))
    per = kinds.groupBy("h").agg(F.sum("c").alias("all"), F.count("*").alias("kinds")).where("all > 1")
    kinds = materialise(kinds.join(per, "h"), "kinds")
    equal = kinds.where("c > 1").select("h", "s", F.lit(None).cast("int").alias("inner_first"), F.lit(None).cast("int").alias("inner_last"))
    wanted = kinds.where("kinds > 1").select("h", "s", (F.col("kinds") > HOT_KINDS).alias("hot"), "rep.*")
    own = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = _bytes_of(_texts(own, copies, wanted.select("digest")), wanted, span)
    if wanted.where("hot").limit(1).count():
        rows = materialise(rows, "segment-bytes")
        apart = _compare(rows.where("not hot"), span).unionByName(_compare_hot(rows.where("hot"), span))
    else:
        apart = _compare(rows, span)
    found = apart.join(kinds.where("c = 1").select("h", "s"), ["h", "s"], "left_semi")
    marks = equal.unionByName(found)
    last = F.coalesce(F.col("inner_last"), F.col("number") - 1)
    cuts = places.join(marks, ["h", "s"]).select("digest", (F.col("first") + F.coalesce("inner_first", F.lit(0))).alias("a"), (F.col("first") + last + span).alias("b"))
    inner = single.where(F.size("known_first") > 0).select("digest", F.explode(F.arrays_zip("known_first", "known_last")).alias("k"))
    cuts = cuts.unionByName(inner.select("digest", F.col("k.known_first").alias("a"), (F.col("k.known_last") + span).alias("b")))
    merged = cuts.groupBy("digest").agg(F.sort_array(F.collect_list(F.struct("a", "b"))).alias("cuts"))  # stretches of one text
    merged = materialise(merged.join(whole, "digest", "left_anti"), "cuts")
    partial = _cut(_texts(own, copies, merged.select("digest")).join(merged, "digest"), with_text).dropDuplicates(["digest"])
    empty = hashlib.sha256(b"").hexdigest()
    gone = whole.join(copies.select("digest", "n_bytes"), "digest").select("digest", F.col("n_bytes").alias("n_removed"), F.lit(1).cast("long").alias("n_spans"), F.lit(empty).alias("kept_sha256"), *([F.lit(b"").alias("kept")] if with_text else []))
    changed = partial.unionByName(gone).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    facts = table.select("doc_id", "digest", "n_bytes", F.col("sha").alias("whole_sha256")).withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    out = facts.join(changed, ["digest", "salt"], "left")
    return out.select("doc_id", "n_bytes", F.coalesce("n_removed", F.lit(0).cast("long")).alias("n_removed"), F.coalesce("n_spans", F.lit(0).cast("long")).alias("n_spans"), F.coalesce("kept_sha256", "whole_sha256").alias("kept_sha256"), *(["kept"] if with_text else []))


def _texts(own: DataFrame, copies: DataFrame, digests: DataFrame) -> DataFrame:
    """(digest, text) of the wanted texts; rows whose id isn't wanted are left out before they move."""
    reps = copies.join(digests.distinct(), "digest", "left_semi").select("digest", F.col("rep").alias("_r"))
    keys = reps.select(F.xxhash64("_r").alias("k"))
    data, bits = bit_filter(keys, "k", keys.count())
    shared = own.sparkSession.sparkContext.broadcast(data)
    kind = own.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(may_hold(shared.value, bits, column(batch, "k").to_numpy())))

    kept = own.withColumn("k", F.xxhash64("doc_id")).mapInArrow(run, f"doc_id {kind}, text string, k long")
    kept = kept.withColumn("digest", F.substring(F.unhex(F.sha2(F.col("text").cast("binary"), 256)), 1, 16))
    return kept.join(reps, "digest").where(F.col("doc_id").eqNullSafe(F.col("_r"))).select("digest", "text")


def _cut(rows: DataFrame, with_text: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for digest, text, cuts in zip(column(batch, "digest").to_pylist(), column(batch, "text"), column(batch, "cuts").to_pylist(), strict=True):
                data, kept, at, runs, end = text.as_buffer().to_pybytes(), [], 0, 0, -1
                for c in cuts:
                    if c["a"] > end:
                        kept.append(data[max(at, 0) : c["a"]])
                        runs += 1
                    end = max(end, c["b"])
                    at = end
                kept.append(data[at:])
                rest = b"".join(kept)
                out.append((digest, len(data) - len(rest), runs, hashlib.sha256(rest).hexdigest(), rest))
            names = ["digest", "n_removed", "n_spans", "kept_sha256", "kept"][: 4 + with_text]
            kinds = [pa.binary(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
            cols = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols[: len(names)], kinds, strict=False)], names)

    return rows.select("digest", "text", "cuts").mapInArrow(run, "digest binary, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_text else ""))
