"""Nearest neighbours by a forest of hash prefixes.

Each tree gives a vector a long string of symbols and keeps the strings of its rows sorted. A symbol is the axis, with its
sign, that is nearest to the vector after a random projection to AXES dimensions. A query descends in every tree to the rows that
share its whole string; then all trees ascend together, one symbol at a time, and tree by tree within a step, until
the different rows that were gathered are as many as the budget asks for, and at least k. Only these candidates are
scored, exactly. Inner products become distances by one more dimension that fills all rows to the largest norm (queries are
scaled to that norm); vectors are taken from the mean of a sample before they are projected.

Rows are dealt into shards of about SHARD_ROWS rows. A task builds a shard's forest once and then reads the queries block by
block, so that neither side is ever whole anywhere and no row is sent twice. Queries, a stated set, visit all shards. The budget
is fitted on a bounded sample (SAMPLE_ROWS rows, SAMPLE_QUERIES queries) against brute force; the index holds every row.

Vectors that are null, zero, or hold null or non-finite components take no part, nor do rows without an id or with a
dimension other than the most frequent one (the smaller, if two are as frequent). Rows of equal id are all candidates
(not of their own id's query); an id asks once, with the smallest of its vectors. Ties go to the smaller id. Empty
tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import column, materialise, ragged_index, trim

TREES, SYMBOLS, AXES = 384, 4, 16
#: Bits of a symbol.
SYMBOL_BITS = 5
SHARD_ROWS, BLOCK_QUERIES = 8192, 512
SAMPLE_ROWS, SAMPLE_QUERIES = 8192, 256
#: Recall that the budget must reach on the sample.
AIM = 0.95
#: Share of a shard up to which a budget is looked for; beyond it the budget is the whole shard.
MOST_SHARE = 0.6


class Strings:
    """The hash strings of all trees: whole numbers of SYMBOLS symbols each."""

    def __init__(self, mean: np.ndarray, norm: float, seed: int = 5):
        self.mean, self.norm = mean, norm
        self.turns = np.random.default_rng(seed).standard_normal((TREES, len(mean), SYMBOLS * AXES)).astype(np.float32)

    def rows(self, x: np.ndarray) -> np.ndarray:
        """trees x rows, of rows with one more dimension that fills them to the norm."""
        return self._of(filled(x, self.norm))

    def queries(self, q: np.ndarray) -> np.ndarray:
        long = np.sqrt(np.einsum("ij,ij->i", q, q))
        return self._of(np.concatenate([q * (self.norm / long)[:, None], np.zeros((len(q), 1))], axis=1))

    def _of(self, x: np.ndarray) -> np.ndarray:
        x = (x - self.mean).astype(np.float32)
        out = np.zeros((TREES, len(x)), np.uint32)
        place = np.arange(len(x))[:, None], np.arange(SYMBOLS)[None, :]
        shift = (SYMBOL_BITS * np.arange(SYMBOLS - 1, -1, -1)).astype(np.uint32)
        for t in range(TREES):
            y = (x @ self.turns[t]).reshape(-1, SYMBOLS, AXES)
            axis = np.abs(y).argmax(2)
            symbol = (2 * axis + (y[*place, axis] >= 0)).astype(np.uint32)
            out[t] = np.bitwise_or.reduce(symbol << shift, axis=1)
        return out


def filled(x: np.ndarray, norm: float) -> np.ndarray:
    room = np.maximum(0.0, norm * norm - np.einsum("ij,ij->i", x, x))
    return np.concatenate([x, np.sqrt(room)[:, None]], axis=1)


class Forest:
    """Sorted strings of some rows, one array a tree."""

    def __init__(self, x: np.ndarray, ids: np.ndarray, strings: Strings):
        self.x, self.ids, self.strings = x, ids, strings
        keys = strings.rows(x)
        self.order = np.argsort(keys, axis=1, kind="stable").astype(np.int32)
        self.keys = np.take_along_axis(keys, self.order, axis=1)

    def candidates(self, queries: np.ndarray, query_ids: np.ndarray, budget: int, when: np.ndarray | None = None) -> np.ndarray:
        """queries x rows: which rows the ascent gathers, until each query has `budget` that aren't of its own id (or all).

        when: filled with how many different rows a query had before each row came.
        """
        n, m = len(self.x), len(queries)
        found, count = np.zeros((m, n), bool), np.zeros(m, np.int64)
        own = np.searchsorted(np.sort(self.ids), query_ids, side="right") - np.searchsorted(np.sort(self.ids), query_ids)
        goal = np.minimum(budget, n - own)
        q = self.strings.queries(queries)
        low, high = np.zeros((TREES, m), np.int64), np.zeros((TREES, m), np.int64)
        active = np.flatnonzero(count < goal)
        for depth in range(SYMBOLS, -1, -1):
            shift = np.uint32(SYMBOL_BITS * (SYMBOLS - depth))
            for t in range(TREES):
                if not len(active):
                    return found
                head = q[t, active] >> shift
                keys = self.keys[t] >> shift
                a, b = np.searchsorted(keys, head), np.searchsorted(keys, head, side="right")
                # the rows of a deeper prefix are inside: only what is new on both sides is looked at
                was_a, was_b = low[t, active], high[t, active]
                empty = was_a == was_b
                sizes = np.stack([np.where(empty, b - a, was_a - a), np.where(empty, 0, b - was_b)])
                low[t, active], high[t, active] = a, b
                who = np.concatenate([np.repeat(active, s) for s in sizes])
                rows = self.order[t][np.concatenate([ragged_index(a, sizes[0]), ragged_index(was_b, sizes[1])])]
                fresh = ~found[who, rows]
                who, rows = who[fresh], rows[fresh]
                found[who, rows] = True
                if when is not None:
                    when[who, rows] = count[who]
                count += np.bincount(who[self.ids[rows] != query_ids[who]], minlength=m)
                active = active[count[active] < goal[active]]
        return found

    def nearest(self, queries: np.ndarray, query_ids: np.ndarray, budget: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
        """(query id, row id, score) of each query's k best candidates, and the rows scored."""
        found = self.candidates(queries, query_ids, max(budget, k))
        out, scored = [], 0
        for j in range(len(queries)):
            at = np.flatnonzero(found[j])
            at = at[self.ids[at] != query_ids[j]]
            scored += len(at)
            out.append(best(self.x[at], self.ids[at], queries[j], query_ids[j], k))
        return *(np.concatenate([*c, np.zeros(0, t)]) for c, t in zip(zip(*out, strict=True) if out else ([], [], []), (np.int64, np.int64, float), strict=True)), scored


def best(x: np.ndarray, ids: np.ndarray, query: np.ndarray, query_id: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k rows of largest inner product; ties to the smaller id."""
    rough = x @ query
    if len(rough) > k:
        kth = np.partition(rough, -k)[-k]
        near = np.flatnonzero(rough >= kth - 1e-9 * (1 + abs(kth)))
        x, ids = x[near], ids[near]
    score = (x * query).sum(1)  # one order of additions, however the rows were dealt
    order = np.lexsort((ids, -score))[:k]
    return np.full(len(order), query_id), ids[order], score[order]


def fit_budget(x: np.ndarray, ids: np.ndarray, queries: np.ndarray, query_ids: np.ndarray, strings: Strings, k: int, rows: int) -> float:
    """Candidates, as a share of a shard's rows, that reach AIM on the sample x of a table of `rows` rows.

    The k nearest of the table are about the k * len(x) / rows nearest of the sample.
    """
    if len(x) <= k or not len(queries):
        return 1.0
    forest, n = Forest(x, ids, strings), len(x)
    want = max(1, round(k * n / max(rows, n)))
    exact = queries @ x.T
    exact[query_ids[:, None] == ids[None, :]] = -np.inf
    top = np.argpartition(-exact, want - 1, axis=1)[:, :want]
    when = np.full(exact.shape, n, np.int32)
    forest.candidates(queries, query_ids, int(MOST_SHARE * n), when)
    share = (np.quantile(np.take_along_axis(when, top, 1), AIM, method="higher") + 1) / n
    return float(share) if share <= MOST_SHARE else 1.0


def usable(vector: Column) -> Column:
    """Neither null nor zero, no null or non-finite component."""
    fine = F.forall(vector, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return vector.isNotNull() & F.coalesce(fine, F.lit(False)) & F.exists(vector, lambda v: v != 0)


def _matrix(col: pa.Array | pa.ChunkedArray, dim: int) -> np.ndarray:
    flat = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    return np.ascontiguousarray(flat.flatten().to_numpy(zero_copy_only=False), dtype=np.float64).reshape(-1, dim)


FOUND = "query_id long, vec_id long, score double"


def search(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", every: int = 20, k: int = 20, seed: int = 5) -> DataFrame:
    """Each query's k nearest rows by inner product; queries are the rows whose id is divisible by `every`."""
    v = F.col(vector_col).cast("array<double>")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("x")).where(F.col("vec_id").isNotNull() & usable(F.col("x")))
    sizes = sorted(rows.groupBy(F.size("x").alias("d")).agg(F.count("*").alias("n"), F.max(F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, e: s + e * e))).alias("norm")).collect(), key=lambda r: (-r.n, r.d))
    if not sizes:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim, n, norm = sizes[0].d, sizes[0].n, sizes[0].norm
    shards = -(-n // SHARD_ROWS)
    # a row's shard is written with it: rows of equal id and vector are dealt, too
    own = F.xxhash64(F.lit(seed), "vec_id", F.monotonically_increasing_id())
    rows = materialise(rows.where(F.size("x") == dim).withColumn("shard", F.pmod(own, F.lit(shards)).cast("int")), "vectors")

    draw = lambda s: F.xxhash64(F.lit(s), "vec_id", "x")
    sample = rows.orderBy(draw(seed), "vec_id").limit(SAMPLE_ROWS).toArrow()
    asked = rows.where(F.col("vec_id") % every == 0).orderBy(draw(seed + 1), "vec_id").limit(SAMPLE_QUERIES).toArrow()
    x = _matrix(sample["x"], dim)
    mean = filled(x, norm).mean(0)
    share = fit_budget(x, sample["vec_id"].to_numpy(), _matrix(asked["x"], dim), asked["vec_id"].to_numpy(), Strings(mean, norm, seed), k, n)

    queries = rows.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("x").alias("x"))
    asks = queries.select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(1).alias("kind"), "vec_id", "x")
    both = rows.select("shard", F.lit(0).alias("kind"), "vec_id", "x").unionByName(asks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        strings, here, forest = None, None, None
        held: list[tuple[np.ndarray, np.ndarray]] = []
        for batch in batches:
            shard, kind = column(batch, "shard").to_numpy(), column(batch, "kind").to_numpy()
            ids = column(batch, "vec_id").to_numpy()
            x = _matrix(column(batch, "x"), dim)
            cuts = np.flatnonzero(np.diff(shard * 2 + kind)) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(ids)], strict=True):
                if a == b:
                    continue
                if shard[a] != here:
                    here, forest, held = shard[a], None, []
                if not kind[a]:
                    held.append((x[a:b], ids[a:b]))
                    continue
                if forest is None:
                    if not held:
                        continue  # a shard without rows
                    strings = strings or Strings(mean, norm, seed)
                    forest = Forest(np.concatenate([p for p, _ in held]), np.concatenate([i for _, i in held]), strings)
                for at in range(a, b, BLOCK_QUERIES):
                    stop = min(at + BLOCK_QUERIES, b)
                    q, i, s, _ = forest.nearest(x[at:stop], ids[at:stop], int(np.ceil(share * len(forest.x))), k)
                    yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(i, pa.int64()), pa.array(s, pa.float64())], ["query_id", "vec_id", "score"])
        trim()

    met = both.repartition(shards, "shard").sortWithinPartitions("shard", "kind").mapInArrow(run, FOUND)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc("vec_id"))
    return met.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
