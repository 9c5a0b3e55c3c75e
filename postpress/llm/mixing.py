"""Mixing sources to target weights.

Documents may belong to several sources. They are aggregated by membership pattern; a min-cost flow routes each
pattern's token capacity to the sources' quotas, with a cost that rises with every further repetition of a
pattern (convex); then documents are selected by a seeded order so that each pattern gives what the flow takes.

Only pattern and bin sums reach the driver: at most MOST_PATTERNS patterns (more are an error) and BINS sums for each of them at a
time, whatever the documents. Sizes are words ([^\\x20\\x09-\\x0D]+). Null texts have size 0; a null source (or no membership) is a
source of its own that sorts last. Equal rows are separate documents. Empty tables and sources without words
give targets of 0. The order depends on the seed, document id and text only: reruns and partitions don't matter.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from dataclasses import dataclass, field
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise

#: Most copies of a document; the cost of one more copy is the number of copies there are.
MOST_COPIES = 3
#: Bins that a pattern's seeded order is cut into, and each bin in which a quota ends again, until it has about BIN_DOCS documents.
BINS, BIN_DOCS = 1024, 500
#: Membership patterns that the driver's flow takes.
MOST_PATTERNS = 100_000


def n_words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def solve_targets(sizes: list[int], weights: list[int], total: int, most: int = MOST_COPIES) -> list[Fraction]:
    """Shares of total by weight; a target stops at `most` times its source's size, and what is over goes to the others by weight."""
    target: list[Fraction] = [Fraction(0)] * len(sizes)
    free, left = [k for k, s in enumerate(sizes) if s > 0], Fraction(total)
    while free:
        below = sum(weights[k] for k in free)
        over = [k for k in free if left * weights[k] / below > most * sizes[k]]
        if not over:
            for k in free:
                target[k] = left * weights[k] / below
            break
        for k in over:
            target[k] = Fraction(most * sizes[k])
            left -= target[k]
        free = [k for k in free if k not in over]
    return target


class Flow:
    """Min-cost flow by successive shortest paths with potentials, on whole numbers."""

    def __init__(self):
        self.graph: list[list[int]] = []
        self.to: list[int] = []
        self.room: list[int] = []
        self.cost: list[int] = []

    def node(self) -> int:
        self.graph.append([])
        return len(self.graph) - 1

    def edge(self, a: int, b: int, room: int, cost: int) -> int:
        for x, y, r, c in ((a, b, room, cost), (b, a, 0, -cost)):
            self.graph[x].append(len(self.to))
            self.to.append(y)
            self.room.append(r)
            self.cost.append(c)
        return len(self.to) - 2

    def run(self, a: int, b: int) -> int:
        """Largest flow from a to b of least cost (all first costs are 0 or more)."""
        done, height = 0, [0] * len(self.graph)
        while True:
            far: dict[int, int] = {a: 0}
            via: dict[int, int] = {}
            heap, settled = [(0, a)], set()
            while heap:
                d, x = heapq.heappop(heap)
                if x in settled:
                    continue
                settled.add(x)
                for e in self.graph[x]:
                    y = self.to[e]
                    if self.room[e] > 0 and y not in settled and (z := d + self.cost[e] + height[x] - height[y]) < far.get(y, 1 << 62):
                        far[y], via[y] = z, e
                        heapq.heappush(heap, (z, y))
            if b not in far:
                return done
            for x in range(len(height)):
                height[x] += min(far.get(x, far[b]), far[b])
            push, x = 1 << 62, b
            while x != a:
                push, x = min(push, self.room[via[x]]), self.to[via[x] ^ 1]
            x = b
            while x != a:
                self.room[via[x]] -= push
                self.room[via[x] ^ 1] += push
                x = self.to[via[x] ^ 1]
            done += push


def route(patterns: dict[tuple, int], quotas: dict, most: int = MOST_COPIES) -> dict[tuple, dict]:
    """Words that each membership pattern gives to each of its sources: {pattern: {source: words}}."""
    flow = Flow()
    begin, end = flow.node(), flow.node()
    source = {s: flow.node() for s in quotas}
    for s, q in quotas.items():
        flow.edge(source[s], end, q, 0)
    edges = {}
    for p, size in patterns.items():
        x = flow.node()
        for copies in range(most):  # the first copy is free, each further one dearer
            flow.edge(begin, x, size, copies)
        edges[p] = [(s, flow.edge(x, source[s], most * size, 0)) for s in p]
    flow.run(begin, end)
    return {p: {s: flow.room[e ^ 1] for s, e in es} for p, es in edges.items()}


@dataclass
class Mix:
    documents: DataFrame  # d (a struct of the columns asked for), _size, _pattern, _copies
    sizes: dict
    targets: dict
    routed: dict


def by_code_point(name: str | None) -> tuple:
    return (name is None, [ord(c) for c in name or ""])


#: Patterns up to which the plan of all patterns is broadcast; a larger plan is joined by shuffle.
SMALL_PLAN = 50_000


def mix(docs: DataFrame, keep: list[str], text_col: str = "text", member_col: str = "source", id_col: str = "doc_id", weights=None, total: int | None = None, seed: int = 7, most: int = MOST_COPIES) -> Mix:
    """Targets, flow and copies of each document, with the columns `keep` in a struct, so that no name of theirs can clash.

    member_col: a string column (one source) or an array of sources. weights: {source: weight}; without it, sources
    in code point order weigh 1, 2, 3 in turn. total: words to take; without it, the words of all documents.
    """
    member = F.col(member_col)
    member = member if docs.schema[member_col].dataType.typeName() == "array" else F.array(member)
    member = F.array_sort(F.array_distinct(F.when(F.coalesce(F.size(member), F.lit(0)) > 0, member).otherwise(F.array(F.lit(None).cast("string")))))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in keep)).alias("d"), n_words(F.col(text_col)).alias("_size"), member.alias("_pattern"), F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)).alias("_draw"))
    heavy = text_col in keep
    # sums need narrow rows; these are written once, so that texts are counted once
    facts = materialise(rows.drop("d") if heavy else rows, "mix-facts")
    rows = rows if heavy else facts

    sums = facts.groupBy("_pattern").agg(F.sum("_size").alias("words"), F.count("*").alias("docs")).limit(MOST_PATTERNS + 1).collect()
    if len(sums) > MOST_PATTERNS:
        raise ValueError(f"over {MOST_PATTERNS} membership patterns: join rare sources first")
    patterns = {tuple(r._pattern): (r.words, r.docs) for r in sums}
    sizes: dict = defaultdict(int)
    for p, (words, _) in patterns.items():
        for s in p:
            sizes[s] += words
    order = sorted(sizes, key=by_code_point)
    weigh = weights or {s: k % 3 + 1 for k, s in enumerate(order)}
    goal = sum(w for w, _ in patterns.values()) if total is None else total
    exact = solve_targets([sizes[s] for s in order], [weigh.get(s, 0) for s in order], goal, most)
    targets = dict(zip(order, exact, strict=True))
    routed = route({p: w for p, (w, _) in patterns.items()}, {s: int(t + Fraction(1, 2)) for s, t in targets.items()}, most)

    # a quota is some whole copies of the pattern and a part of one more; the seeded order's bins find where it ends
    plans = {}
    for p, (words, _) in patterns.items():
        whole, part = divmod(sum(routed[p].values()), words) if words else (0, 0)
        plans[p] = _Plan(whole, part)
    _find_ends(facts, plans, patterns)
    side = [(list(p), x.whole, x.part > 0, x.path, x.left) for p, x in plans.items()]
    placed = _planned(rows, side, "_whole long, _parted boolean, _path array<long>, _left long", "left")
    # -1: in a bin before the one in which the quota ends, 0: in that one, 1: behind it
    side_of = F.aggregate(F.zip_with("_path", F.sequence(F.lit(0), F.size("_path") - 1), lambda last, k: F.signum(_bin(F.col("_draw"), k) - last).cast("int")), F.lit(0), lambda s, x: F.when(s == 0, x).otherwise(s))
    placed = placed.withColumn("_side", F.when(~F.col("_parted"), F.lit(1)).when(F.size("_path") == 0, F.lit(0)).otherwise(side_of))
    names = ["d", "_size", "_pattern", "_copies"]
    sure = placed.where("_side <> 0").withColumn("_copies", F.col("_whole") + (F.col("_side") < 0).cast("long"))
    return Mix(sure.select(*names).unionByName(_fill(placed.where("_side = 0")).select(*names)), dict(sizes), targets, routed)


@dataclass
class _Plan:
    whole: int  # copies of every document
    part: int  # words of one copy more
    path: list[int] = field(default_factory=list)  # the bin in which the part ends, bins of bins
    left: int = 0  # words that this bin has to give


def _bin(draw: Column, level) -> Column:
    """A document's bin at a level: equal draws stay together, different ones part sooner or later."""
    return F.pmod(F.xxhash64(draw, level), F.lit(BINS))


def _find_ends(facts: DataFrame, plans: dict[tuple, _Plan], patterns: dict[tuple, tuple[int, int]]) -> None:
    """Bins in which parts end, level by level; a pattern's bin is cut again while it has over BIN_DOCS documents of different draws."""
    for p, x in plans.items():
        x.left = x.part
    open_ = {p for p, x in plans.items() if x.part and patterns[p][1] > BIN_DOCS}
    level = 0
    while open_:
        side = [(list(p), plans[p].path) for p in open_]
        rows = _planned(facts, side, "_path array<long>", "inner")
        inside = F.forall(F.zip_with("_path", F.sequence(F.lit(0), F.lit(max(level - 1, 0))), lambda last, k: last == _bin(F.col("_draw"), k)), lambda x: x) if level else F.lit(True)
        sums = rows.where(inside).groupBy("_pattern", _bin(F.col("_draw"), F.lit(level)).alias("bin")).agg(F.sum("_size").alias("words"), F.count("*").alias("docs"), F.min("_draw").alias("low"), F.max("_draw").alias("high")).collect()
        bins: dict[tuple, list] = defaultdict(list)
        for r in sums:
            bins[tuple(r._pattern)].append(r)
        for p in list(open_):
            x = plans[p]
            for r in sorted(bins[p], key=lambda r: r.bin):
                last = r
                if x.left < r.words:
                    break
                x.left -= r.words
            else:  # all are taken: the last bin gives all it has
                x.left += last.words
            x.path.append(last.bin)
            if last.docs <= BIN_DOCS or last.low == last.high:
                open_.remove(p)
        level += 1


def _planned(rows: DataFrame, plan: list[tuple], fields: str, how: str) -> DataFrame:
    """rows with their pattern's fields."""
    side = rows.sparkSession.createDataFrame(plan, f"_p array<string>, {fields}")
    side = F.broadcast(side) if len(plan) <= SMALL_PLAN else side
    return rows.join(side, rows["_pattern"].eqNullSafe(side["_p"]), how).drop("_p")


#: Work (documents times words) of the search for the best subset.
SUBSET_WORK = 1 << 30


def nearest(sizes: list[int], left: int) -> list[bool]:
    """Documents whose sizes come near to `left` from below.

    Those first in order are taken until only as many are open as a search among all subsets allows: the documents on both
    sides of the place where the order alone would end, as many as SUBSET_WORK lets in (one at least). Of the open ones the
    subset is taken that comes nearest; sums are bits of whole numbers, and the first in order are preferred.
    """
    end, total = 0, 0
    while end < len(sizes) and total + sizes[end] <= left:
        total += sizes[end]
        end += 1
    wide = len(sizes)
    while True:
        low, high = max(0, end - wide), min(len(sizes), end + wide + 1)
        free = left - sum(sizes[:low])
        if (high - low) * free <= SUBSET_WORK or not wide:
            break
        wide //= 2
    out = [True] * low + [False] * (len(sizes) - low)
    if (high - low) * free > SUBSET_WORK:
        return out
    reach, full = [1], (1 << (free + 1)) - 1
    for s in sizes[low:high]:
        reach.append((reach[-1] | reach[-1] << s if s <= free else reach[-1]) & full)
    at = reach[-1].bit_length() - 1
    for k in range(high - low - 1, -1, -1):
        if not reach[k] >> at & 1:
            out[low + k], at = True, at - sizes[low + k]
    return out


def _fill(rows: DataFrame) -> DataFrame:
    """The bins in which quotas end, one for each pattern, of about BIN_DOCS documents."""

    def fill(got):
        got = got.sort_by([("_draw", "ascending"), ("_size", "ascending")])
        taken = nearest(got["_size"].to_pylist(), got["_left"][0].as_py())
        copies = [w + t for w, t in zip(got["_whole"].to_pylist(), taken, strict=True)]
        return got.select(["d", "_size", "_pattern"]).append_column("_copies", pa.array(copies, pa.int64()))

    kinds = {f.name: f.dataType for f in rows.schema}
    schema = T.StructType([*(T.StructField(k, kinds[k]) for k in ("d", "_size", "_pattern")), T.StructField("_copies", T.LongType())])
    return rows.groupBy("_pattern").applyInArrow(fill, schema)


def repeated(docs: DataFrame, text_col: str = "text", source_col: str = "source", id_col: str = "doc_id", seed: int = 7) -> DataFrame:
    """docs with each row as many times as the mix takes it; columns as they were."""
    made = mix(docs, docs.columns, text_col, source_col, id_col, seed=seed).documents
    return made.select("d", F.explode(F.array_repeat(F.lit(0), F.col("_copies").cast("int")))).select("d.*")
