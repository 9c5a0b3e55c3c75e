"""Near duplicates by order-sensitive minimum sketches over word k-mers, verified by banded alignment.

A text's k-mers (five words in lower case) are labelled with their occurrence number. Each of SKETCHES hash
functions samples the LEAST smallest labelled k-mers and keeps them in text order: two texts share a sketch with a
chance that falls with their edit distance, order included. Texts that share a sketch are candidates; a candidate pair is
a link if its edit similarity, 1 - distance / longer length in words, is at least 0.8, found by alignment in a band.

Texts under SHORT_WORDS words have sketches over pairs of words, because few edits change all of their five-word k-mers;
lengths near that bound have both kinds, so that any two similar texts have one kind in common.

Equal texts are grouped by digest first, so that only different texts are compared. A bucket holds the texts of one sketch.
Any two of a bucket that could be similar by their lengths are compared unless a class holds both already, and groups of
near copies become classes before their pairs would be made: first each text meets its bucket's leader, then another
leader if it isn't of the leader's class, and only then meet all pairs of a bucket that still lie in different classes.
Of these, a pair goes to the alignment if the counts of its words (in BAG counters each) allow so few edits, and that once for all
buckets that hold both. Large buckets are cut in blocks; a task takes two blocks at once, never a whole bucket. No bucket,
partner or candidate is capped. What remains quadratic is the comparison of counters inside a bucket whose texts share
their least k-mers without being similar: boilerplate that makes up much of many texts.

Classes are the connected components of the links; the class id is its smallest document id. Null texts are empty;
empty texts are copies of each other, texts without words are similar to none. Rows with a null id stay alone with a
null class. Equal rows get equal classes; rows of one id with different texts are texts of their own, and keep_one keeps the
least by id, then digest of the text. An empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bit_filter, chunks, column, materialise, may_hold, ragged_index, trim
from .license import normalise

K, SKETCHES, LEAST = 5, 80, 2
SIMILARITY = 0.8
#: Texts of fewer words have sketches over pairs of words.
SHORT_WORDS, SHORT_K, SHORT_SKETCHES = 64, 2, 40
#: Counters of a text's words, of four bits; sums of some of them are compared first.
BAG, SUMS = 1024, 256
#: Texts of a bucket that are one block: a task compares one or two blocks of a bucket at once.
TILE = 4096
#: Rows of a bucket that meet their leader in one task, about.
SALT_ROWS = 1000
#: Parts that the rows of one digest are dealt into when classes go back to documents.
SALTS = 16

_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15)
_BASE_INVERSE = _U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


#: Powers that a worker keeps; those of a longer stretch are made for it alone.
KEPT_POWERS = 5 << 18
_POWERS: list[tuple[np.ndarray, np.ndarray]] = []


def _made_powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    found = np.full(n, _BASE, np.uint64), np.full(n, _BASE_INVERSE, np.uint64)
    for p in found:
        p[0] = 1
        np.cumprod(p, out=p)
    return found


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0 to n - 1 of the base and of its inverse."""
    if n > KEPT_POWERS:
        return _made_powers(n)
    if not _POWERS:
        _POWERS.append(_made_powers(KEPT_POWERS))
    return _POWERS[0][0][:n], _POWERS[0][1][:n]


def word_hashes(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of lower-cased texts, and the first word of each text (n + 1 entries)."""
    data, at, counts = normalise(raw, off)
    solid = (data != 32) & (data != 10)
    edge = np.diff(np.concatenate([[False], solid, [False]]).astype(np.int8))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    up, down = _powers(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + _U(1)) * up[:-1], out=total[1:])
    return mix64((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64)), np.concatenate([[0], np.cumsum(counts)])


def labelled_kmers(words: np.ndarray, first: np.ndarray, k: int = K) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of k-mers with their occurrence number, in text order, and the first k-mer of each text (n + 1 entries)."""
    n = np.diff(first)
    each = np.where(n >= k, n - k + 1, (n > 0).astype(np.int64))
    begin = np.concatenate([[0], np.cumsum(each)])
    at = np.arange(begin[-1]) + np.repeat(first[:-1] - begin[:-1], each)
    padded = np.concatenate([words, np.zeros(k, np.uint64)])
    total = np.zeros(len(at), np.uint64)
    left = np.repeat(first[1:], each) - at
    for j in range(k):
        factor = _U(((2 * j + 3) * 0xD1342543DE82EF95) & (1 << 64) - 1)
        total += np.where(left > j, padded[at + j], _U(0)) * factor
    kmer = mix64(total)
    owner = np.repeat(np.arange(len(n), dtype=np.uint64), each)
    key = kmer ^ mix64(owner + _U(1))
    order = np.argsort(key, kind="stable")
    ranked = key[order]
    new = np.ones(len(ranked), bool)
    new[1:] = ranked[1:] != ranked[:-1]
    place = np.arange(len(ranked))
    occurrence = np.empty(len(ranked), np.uint64)
    occurrence[order] = (place - np.maximum.accumulate(np.where(new, place, 0))).astype(np.uint64)
    return mix64(kmer + occurrence * _BASE), begin


def sketches(labelled: np.ndarray, begin: np.ndarray, number: int = SKETCHES, seed: int = 1) -> np.ndarray:
    """texts x sketches: each the hash of the LEAST smallest labelled k-mers in text order; texts without words: 0."""
    rng = np.random.default_rng(seed)
    odd = rng.integers(0, 1 << 63, number, dtype=np.uint64) * _U(2) + _U(1)
    turn = rng.integers(0, 1 << 63, number, dtype=np.uint64)
    n = np.diff(begin)
    full = np.flatnonzero(n)
    out = np.zeros((len(n), number), np.uint64)
    if not len(full):
        return out
    starts, owner = begin[full], np.repeat(np.arange(len(full)), n[full])
    for s in range(number):
        v = (labelled ^ turn[s]) * odd[s]
        chosen = []
        for _ in range(LEAST):
            least = np.minimum.reduceat(v, starts)
            hit = np.flatnonzero(v == least[owner])
            # labelled k-mers of a text differ, so that each text is hit once, or with ~0 once it has no more
            where = hit[np.searchsorted(hit, starts)]
            chosen.append(where)
            v[where] = ~_U(0)
        order = np.sort(np.stack(chosen), axis=0)
        got = np.full(len(full), _U(s), np.uint64)
        for place in order:
            got = mix64(got * _BASE + labelled[place])
        out[full, s] = got
    return out


# --- alignment ------------------------------------------------------------------------------------------------


#: Words that a match is followed over at once.
STRIDE = 16
#: Diagonals of all pairs that are aligned at once.
MOST_CELLS = 1 << 18


def _flat(texts: list[np.ndarray], pad: int) -> tuple[np.ndarray, np.ndarray]:
    """All words in a row with a pad behind each text (words are odd, pads even), and where each begins."""
    size = np.array([len(t) + STRIDE + 1 for t in texts])
    at = np.cumsum(size) - size
    out = np.full(int(size.sum()), pad, np.uint32)
    for t, k in zip(texts, at.tolist(), strict=True):
        out[k : k + len(t)] = t
    return out, at


def _band(a: list[np.ndarray], b: list[np.ndarray], limits: np.ndarray) -> np.ndarray:
    """Edit distances of many pairs at once, -1 over the limits.

    The band is walked by diagonals: after e edits, each of the 2 e + 1 diagonals around the first knows the
    farthest place it can reach; a step adds an edit and follows the match behind it.
    """
    p, most = len(a), int(limits.max())
    la, lb = np.array([len(x) for x in a]), np.array([len(x) for x in b])
    left, left_at = _flat(a, 0)
    right, right_at = _flat(b, 2)
    goal, mid, none = lb - la, most + 1, np.int64(-(1 << 40))
    far = np.full((p, 2 * most + 3), none, np.int64)
    out = np.full(p, -1, np.int64)
    steps = np.arange(STRIDE)

    def follow(pair: np.ndarray, i: np.ndarray, k: np.ndarray) -> np.ndarray:
        x, y = left_at[pair] + i, right_at[pair] + i + k
        live = np.flatnonzero(left[x] == right[y])
        run = np.zeros(len(i), np.int64)
        while len(live):
            same = left[(x[live] + run[live])[:, None] + steps] == right[(y[live] + run[live])[:, None] + steps]
            stop = np.where(same.all(1), STRIDE, same.argmin(1))
            run[live] += stop
            live = live[stop == STRIDE]
        return i + run

    active = np.arange(p)
    far[:, mid] = follow(active, np.zeros(p, np.int64), np.zeros(p, np.int64))
    out[(goal == 0) & (far[:, mid] >= la)] = 0
    for e in range(1, most + 1):
        active = active[(out[active] < 0) & (limits[active] >= e)]
        if not len(active):
            break
        old = far[active, mid - e - 1 : mid + e + 2]
        k = np.arange(-e, e + 1)
        new = np.maximum(np.maximum(old[:, 1:-1] + 1, old[:, :-2]), old[:, 2:] + 1)
        new = np.minimum(new, np.minimum(la[active, None], lb[active, None] - k))
        # diagonals from which the edits left don't lead to the end are given up
        useful = (new >= 0) & (new + k >= 0) & (np.abs(k - goal[active, None]) <= limits[active, None] - e)
        who, col = np.nonzero(useful)
        new[~useful] = none
        new[who, col] = follow(active[who], new[who, col], k[col])
        far[active, mid - e : mid + e + 1] = new
        near = np.flatnonzero(np.abs(goal[active]) <= e)
        there = new[near, goal[active[near]] + e] >= la[active[near]]
        out[active[near[there]]] = e
    return out


def distances(pairs: list[tuple[np.ndarray, np.ndarray]], similarity: float = SIMILARITY) -> np.ndarray:
    """Edit distances in words of pairs that may reach the similarity, -1 for the others."""
    out = np.full(len(pairs), -1, np.int64)
    limits, rest = np.zeros(len(pairs), np.int64), []
    for k, (a, b) in enumerate(pairs):
        longer = max(len(a), len(b))
        limits[k] = limit = int((1 - similarity) * longer + 1e-9)
        if abs(len(a) - len(b)) > limit:
            continue
        m = min(len(a), len(b))
        differ = np.flatnonzero(a[:m] != b[:m])
        head = int(differ[0]) if len(differ) else m
        a, b = a[head:], b[head:]
        m = min(len(a), len(b))
        if m:
            differ = np.flatnonzero(a[::-1][:m] != b[::-1][:m])
            tail = int(differ[0]) if len(differ) else m
            a, b = a[: len(a) - tail], b[: len(b) - tail]
        if not len(a) or not len(b):
            out[k] = max(len(a), len(b))
            continue
        # words that the other text doesn't have need an edit each
        low = max(len(a) - int(np.isin(a, b).sum()), len(b) - int(np.isin(b, a).sum()), abs(len(a) - len(b)))
        if low <= limit:
            rest.append((k, low, a, b))
    rest.sort(key=lambda x: limits[x[0]])
    start = 0
    while start < len(rest):
        stop = start + 1
        while stop < len(rest) and (stop + 1 - start) * (2 * limits[rest[stop][0]] + 3) < MOST_CELLS:
            stop += 1
        part = rest[start:stop]
        at = np.array([x[0] for x in part])
        out[at] = _band([x[2] for x in part], [x[3] for x in part], limits[at])
        start = stop
    return out


# --- plans ----------------------------------------------------------------------------------------------------


def keys_of(words: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sketches of all texts, and the first of each text (n + 1 entries): of pairs of words, of k-mers, or both."""
    n = np.diff(first)
    parts = []
    for kind, (k, number, some) in enumerate(((K, SKETCHES, n >= SIMILARITY * SHORT_WORDS), (SHORT_K, SHORT_SKETCHES, (n > 0) & (n < SHORT_WORDS)))):
        at = np.flatnonzero(some)
        inner = ragged_index(first[at], n[at])
        parts.append((at, sketches(*labelled_kmers(words[inner], np.concatenate([[0], np.cumsum(n[at])]), k), number, seed=kind + 1)))
    size = np.zeros(len(n), np.int64)
    for at, found in parts:
        size[at] += found.shape[1]
    begin = np.concatenate([[0], np.cumsum(size)])
    out, done = np.zeros(begin[-1], np.uint64), begin[:-1].copy()
    for at, found in parts:
        out[ragged_index(done[at], np.full(len(at), found.shape[1]))] = found.reshape(-1)
        done[at] += found.shape[1]
    return out, begin


def bags(words: np.ndarray, first: np.ndarray) -> np.ndarray:
    """texts x BAG / 2: counts of the words by hash, up to 15, two to a byte."""
    n = np.diff(first)
    out = np.empty((len(n), BAG // 2), np.uint8)
    for a in range(0, len(n), 512):
        b = min(a + 512, len(n))
        owner = np.repeat(np.arange(b - a), n[a:b])
        place = (words[first[a] : first[b]] >> _U(32)).astype(np.int64) % BAG
        got = np.minimum(np.bincount(owner * BAG + place, minlength=(b - a) * BAG), 15).astype(np.uint8).reshape(-1, BAG)
        out[a:b] = got[:, : BAG // 2] | got[:, BAG // 2 :] << 4
    return out


def counters(bag: np.ndarray) -> np.ndarray:
    return np.concatenate([bag & 15, bag >> 4], axis=1)


def least_edits(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Edits that two texts must differ by at least, from their counters or sums of these: an edit takes a word, brings a word, or both."""
    differ = x.astype(np.int16) - y
    more = np.maximum(differ, 0).sum(1, dtype=np.int64)
    return np.maximum(more, more - differ.sum(1, dtype=np.int64))


def sketch_table(docs: DataFrame) -> DataFrame:
    """(doc_id, digest, n_words, keys, bag) of (doc_id, text) rows."""
    rows = docs.withColumn("digest", F.unhex(F.md5(F.col("text").cast("binary"))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece, raw, off in chunks(batch, "text", 1 << 20):
                words, first = word_hashes(raw, off)
                keys, begin = keys_of(words, first)
                lists = pa.ListArray.from_arrays(pa.array(begin.astype(np.int32)), pa.array(keys.view(np.int64)))
                n = len(off) - 1
                packed = pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.arange(n + 1, dtype=np.int32) * (BAG // 2)), pa.py_buffer(bags(words, first))])
                yield pa.RecordBatch.from_arrays([column(piece, "doc_id"), column(piece, "digest"), pa.array(np.diff(first)), lists, packed], ["doc_id", "digest", "n_words", "keys", "bag"])
            trim()

    return rows.mapInArrow(run, "doc_id long, digest binary, n_words long, keys array<long>, bag binary")


def shared_sketches(texts: DataFrame) -> DataFrame:
    """(key, doc_id, n, m) of sketches that m > 1 texts have. Other sketches, by far the most, move once, without their text."""
    keys = texts.select(F.explode("keys").alias("key")).groupBy("key").agg(F.count("*").alias("m")).where("m > 1")
    keys = materialise(keys, "shared-keys")
    shared = texts.sparkSession.sparkContext.broadcast(bit_filter(keys, "key", keys.count()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = column(batch, "keys")
            flat = lists.flatten()
            keep = np.flatnonzero(may_hold(*shared.value, flat.to_numpy()))
            owner = pa.array(np.repeat(np.arange(batch.num_rows), lists.value_lengths().to_numpy(zero_copy_only=False))[keep])
            yield pa.RecordBatch.from_arrays([flat.take(pa.array(keep)), column(batch, "doc_id").take(owner), column(batch, "n_words").take(owner)], ["key", "doc_id", "n"])

    return texts.select("doc_id", "n_words", "keys").mapInArrow(run, "key long, doc_id long, n long").join(keys, "key")


def _close(p, q):
    """Lengths that allow the similarity."""
    return F.least(p, q) >= F.lit(SIMILARITY) * F.greatest(p, q) - F.lit(1e-6)


def _salts(m):
    return F.floor((m - 1) / SALT_ROWS).cast("int") + 1


def leader_pairs(shared: DataFrame, seed: int, same: bool) -> DataFrame:
    """Distinct pairs (a, b), a under b, of texts and the leaders of their buckets, if they are of different classes (root).

    The leader is the text of least hash: the same for all buckets that hold it, or another one in each.
    """
    h = F.xxhash64(F.lit(seed), "doc_id") if same else F.xxhash64(F.lit(seed), "doc_id", "key")
    lead = shared.withColumn("h", h).groupBy("key").agg(F.min_by("doc_id", "h").alias("lead"), F.min_by("n", "h").alias("lead_n"), F.min_by("root", "h").alias("lead_root"), F.max("m").alias("most"))
    lead = lead.select("key", "lead", "lead_n", "lead_root", F.explode(F.sequence(F.lit(0), _salts(F.col("most")) - 1)).alias("salt"))
    met = shared.withColumn("salt", F.pmod(F.xxhash64("doc_id"), _salts(F.col("m"))).cast("int")).join(lead, ["key", "salt"])
    met = met.where((F.col("root") != F.col("lead_root")) & _close(F.col("n"), F.col("lead_n")))
    return met.select(F.least("doc_id", "lead").alias("a"), F.greatest("doc_id", "lead").alias("b")).distinct()


def meeting(group: np.ndarray, n: np.ndarray, root: np.ndarray, block: np.ndarray, cross: np.ndarray, bag: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of all pairs of a group (rows of a group stand together) that lie in different classes and could be similar by
    their lengths and counters. cross: a group of two blocks, of which only pairs of both blocks are meant."""
    order = np.lexsort((n, group))
    group, n, root, block, cross, bag = (x[order] for x in (group, n, root, block, cross, bag))
    sums = counters(bag).reshape(-1, BAG // SUMS, SUMS).sum(1, dtype=np.uint8)
    fits = lambda of, x, y: least_edits(of(x), of(y)) <= ((1 - SIMILARITY) * n[y] + 1e-9).astype(np.int64)
    live, step = np.arange(len(group)), 0
    while len(live):
        step += 1
        live = live[live < len(group) - step]
        other = live + step
        # lengths grow within a group: whoever is too short for this one is too short for all behind it
        live = live[(group[live] == group[other]) & (n[live] >= SIMILARITY * n[other] - 1e-6)]
        apart = live[(root[live] != root[live + step]) & ((block[live] != block[live + step]) | ~cross[live])]
        for at in range(0, len(apart), 1 << 14):
            x = apart[at : at + (1 << 14)]
            x = x[fits(lambda k: sums[k], x, x + step)]
            if len(x) and len(x := x[fits(lambda k: counters(bag[k]), x, x + step)]):
                yield order[x], order[x + step]


def bucket_pairs(shared: DataFrame, texts: DataFrame) -> DataFrame:
    """Distinct pairs (a, b), a under b, of all texts of a bucket that lie in different classes (root) and could be similar.

    A pair is made in the least of the open buckets that hold both. A bucket of two has nobody but the leader's pair.
    """
    rows = shared.where("m > 2")
    open_ = rows.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.max("m").alias("most")).where("low <> high")
    open_ = open_.select("key", F.explode(F.sequence(F.lit(0), _salts(F.col("most")) - 1)).alias("salt"))
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("doc_id"), _salts(F.col("m"))).cast("int")).join(open_, ["key", "salt"], "left_semi")
    mine = rows.groupBy("doc_id").agg(F.max("n").alias("n"), F.max("root").alias("root"), F.sort_array(F.collect_list(F.struct("key", "m"))).alias("held"))  # at most one entry for each sketch of a text
    mine = mine.join(texts.select("doc_id", "bag"), "doc_id").withColumn("keys", F.col("held.key"))
    each = mine.select("doc_id", "n", "root", "bag", "keys", F.explode("held").alias("x")).select("*", "x.key", F.ceil(F.col("x.m") / TILE).cast("int").alias("blocks")).drop("x")
    each = each.withColumn("block", F.pmod(F.xxhash64(F.lit(3), "doc_id"), F.col("blocks")).cast("int"))
    each = each.withColumn("y", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    each = each.select("key", F.least("block", "y").alias("i"), F.greatest("block", "y").alias("j"), "block", "doc_id", "n", "root", "bag", "keys")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("key", "i", "j", "block", "doc_id", "n", "root")
        held: list[pa.RecordBatch] = []

        def work(rows: pa.Table) -> pa.RecordBatch:
            key, i, j, block, doc, n, root = (rows[x].to_numpy() for x in names)
            bag = np.frombuffer(b"".join(rows["bag"].to_pylist()), np.uint8).reshape(-1, BAG // 2)
            new = np.ones(len(key), bool)
            new[1:] = (key[1:] != key[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])
            sets: dict[int, set] = {}

            def keys_of_row(k: int) -> set:
                if k not in sets:
                    sets[k] = set(rows["keys"][k].as_py())
                return sets[k]

            a, b = [], []
            for x, y in meeting(np.cumsum(new), n, root, block, i != j, bag):
                for p, q in zip(x.tolist(), y.tolist(), strict=True):
                    if min(keys_of_row(p) & keys_of_row(q)) == key[p]:
                        a.append(min(doc[p], doc[q]))
                        b.append(max(doc[p], doc[q]))
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

        size = 0
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size < 2 * TILE:
                continue
            rows = pa.Table.from_batches(held).combine_chunks()
            same = np.ones(size, bool)  # the last group may go on in the next batch
            for x in ("key", "i", "j"):
                v = rows[x].to_numpy()
                same &= v == v[-1]
            cut = size - int(same.sum())
            if cut:
                yield work(rows.slice(0, cut))
            held, size = rows.slice(cut).to_batches(), size - cut
        if held:
            yield work(pa.Table.from_batches(held).combine_chunks())
        trim()

    n = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return each.repartition(n, "key", "i", "j").sortWithinPartitions("key", "i", "j").mapInArrow(run, "a long, b long")


def word_table(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """(doc_id, words) of the documents of pairs (and some others, if they are many): words as 32-bit hashes, never 0."""
    ids = materialise(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "pair-ids")
    n = ids.count()
    if n <= SMALL_LIST:
        docs, shared = docs.join(F.broadcast(ids), "doc_id", "left_semi"), None
    else:
        shared = docs.sparkSession.sparkContext.broadcast(bit_filter(ids.select(F.xxhash64("doc_id").alias("k")), "k", n))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if shared is not None:
                batch = batch.filter(pa.array(may_hold(*shared.value, column(batch, "k").to_numpy())))
            for piece, raw, off in chunks(batch, "text", 1 << 20):
                words, first = word_hashes(raw, off)
                data = ((words >> _U(32)).astype(np.uint32) | np.uint32(1)).astype("<u4").tobytes()
                yield pa.RecordBatch.from_arrays([column(piece, "doc_id"), pa.array([data[4 * a : 4 * b] for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)], pa.binary())], ["doc_id", "words"])
            trim()

    return docs.withColumn("k", F.xxhash64("doc_id")).mapInArrow(run, "doc_id long, words binary")


def verify(pairs: DataFrame, words: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """Links (a, b, distance) among the pairs."""
    left = words.select(F.col("doc_id").alias("a"), F.col("words").alias("wa"))
    right = words.select(F.col("doc_id").alias("b"), F.col("words").alias("wb"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            step = 1000
            for at in range(0, batch.num_rows, step):
                piece = batch.slice(at, step)
                got = [(np.frombuffer(x, "<u4"), np.frombuffer(y, "<u4")) for x, y in zip(column(piece, "wa").to_pylist(), column(piece, "wb").to_pylist(), strict=True)]
                d = distances(got, similarity)
                keep = pa.array(d >= 0)
                yield pa.RecordBatch.from_arrays([column(piece, "a").filter(keep), column(piece, "b").filter(keep), pa.array(d[d >= 0])], ["a", "b", "distance"])
            trim()

    return pairs.join(left, "a").join(right, "b").mapInArrow(run, "a long, b long, distance long")


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) of all nodes in links (a, b): stars are widened and narrowed until nothing changes.

    Rounds grow with the logarithm of the longest chain; a graph that needs more than `rounds` is an error, never a guess.
    """
    edges = materialise(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    last = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lows = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        wide = both.join(lows, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        lows = wide.groupBy("u").agg(F.min("v").alias("m"))
        narrow = wide.join(lows, "u")
        narrow = narrow.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(lows.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        edges = materialise(narrow, "edges")
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == last:
            return edges.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root"))
        last = now
    raise RuntimeError(f"components: not done after {rounds} rounds")


#: Ids up to which lists of documents are broadcast (some 30 MB); a longer one is joined by shuffle or sifted by bits.
SMALL_LIST = 1_000_000


def similar(own: DataFrame, texts: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) that hold the classes of different texts together, and (node, root) of the texts that have some."""
    shared = materialise(shared_sketches(texts), "shared-sketches")
    spark = own.sparkSession
    checked = spark.createDataFrame([], "a long, b long")
    links, roots = checked, spark.createDataFrame([], "node long, root long")
    for step in range(3):
        rooted = shared.join(roots, shared["doc_id"] == roots["node"], "left").select("key", "doc_id", "n", "m", F.coalesce("root", "doc_id").alias("root"))
        # in a bucket of two, the first leader's pair is all
        pairs = bucket_pairs(rooted, texts) if step == 2 else leader_pairs(rooted.where("m > 2") if step else rooted, step, not step)
        pairs = materialise(pairs.join(checked, ["a", "b"], "left_anti") if step else pairs, "pairs")
        found = materialise(verify(pairs, word_table(own, pairs)).select("a", "b"), "links")
        checked = pairs if not step else checked.unionByName(pairs)
        if found.limit(1).count():
            roots = components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(found))
            links = links.unionByName(found)
    return links, roots


def _by_digest(rows: DataFrame, side: DataFrame) -> DataFrame:
    """rows with what the side knows of their digest. A large side is joined by shuffle, a digest's rows dealt over SALTS tasks."""
    if side.count() <= SMALL_LIST:
        return rows.join(F.broadcast(side), "digest", "left")
    side = side.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(side, ["digest", "_salt"], "left").drop("_salt")


def _classes(own: DataFrame) -> DataFrame:
    """(doc_id, class_id, n_links) of (doc_id, text) rows with different ids."""
    table = materialise(sketch_table(own), "sketches")
    reps = materialise(table.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "representatives")
    texts = _by_digest(table.where("n_words > 0"), reps.where("copies > 1").select("digest", "rep"))
    texts = texts.where("rep IS NULL OR rep = doc_id").select("doc_id", "n_words", "keys", "bag")
    links, roots = similar(own, texts)
    degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count("*").alias("n_links"))
    # class by digest: only texts that have copies or links need it
    found = reps.join(roots.join(degree, "node"), reps["rep"] == roots["node"], "left").select("digest", F.coalesce("root", "rep").alias("class_id"), "n_links", "copies")
    found = materialise(found.where("copies > 1 OR n_links IS NOT NULL").select("digest", "class_id", "n_links"), "classes")
    return _by_digest(table.select("doc_id", "digest"), found).select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"))


def _repeat(own: DataFrame) -> bool:
    return own.groupBy("doc_id").count().where("count > 1").limit(1).count() > 0


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, class_id, n_links) of all documents; n_links: links of the text that were found on the way to its class."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    nulls = own.where("doc_id IS NULL").select("doc_id", F.lit(None).cast("long").alias("class_id"), F.lit(0).cast("long").alias("n_links"))
    own = own.where("doc_id IS NOT NULL")
    if not _repeat(own):
        return _classes(own).unionByName(nulls)
    rows = materialise(own.withColumn("_row", F.monotonically_increasing_id()), "numbered")
    found = _classes(rows.select(F.col("_row").alias("doc_id"), "text")).withColumnRenamed("doc_id", "_row")
    found = rows.select("_row", "doc_id").join(found, "_row")
    least = found.groupBy("class_id").agg(F.min("doc_id").alias("least"))
    return found.join(least, "class_id").select("doc_id", F.col("least").alias("class_id"), "n_links").unionByName(nulls)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without all but one document of each class; columns as they were. Rows with a null id stay."""
    key = F.col(id_col).cast("long")
    own = docs.select(key.alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).where("doc_id IS NOT NULL")
    if not _repeat(own):
        gone = materialise(_classes(own).where("doc_id <> class_id").select(F.col("doc_id").alias("_gone")), "dropped-ids")
        gone = F.broadcast(gone) if gone.count() <= SMALL_LIST else gone
        return docs.join(gone, docs[id_col].cast("long") == gone["_gone"], "left_anti")
    rows = materialise(docs.where(F.col(id_col).isNotNull()).select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("d"), F.monotonically_increasing_id().alias("r")), "numbered")
    inner = rows.select("r", F.col("d").getField(id_col).cast("long").alias("doc_id"), F.coalesce(F.col("d").getField(text_col), F.lit("")).alias("text"))
    found = inner.select("r", "doc_id", F.md5(F.col("text").cast("binary")).alias("digest")).join(_classes(inner.select(F.col("r").alias("doc_id"), "text")).select(F.col("doc_id").alias("r"), "class_id"), "r")
    stays = found.groupBy("class_id").agg(F.min(F.struct("doc_id", "digest", "r")).alias("x")).select(F.col("x.r").alias("r"))
    return rows.join(stays, "r", "left_semi").select("d.*").unionByName(docs.where(F.col(id_col).isNull()))
