import numpy as np
from pyspark.sql import types as T

from postpress.llm import ann

SCHEMA = T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType())), T.StructField("label", T.IntegerType())])


def as_rows(df):
    got = {}
    for r in df.collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    return {q: [x[1:] for x in sorted(v)] for q, v in got.items()}


def brute(rows, every=20, k=20):
    out = {}
    for q, x in sorted(rows, key=lambda r: r[0]):
        if q % every == 0 and q not in out:
            scores = sorted(((-float((np.float64(y) * np.float64(x)).sum()), d) for d, y in rows if d != q))[:k]
            out[q] = [(d, -s) for s, d in scores]
    return out


def test_recall(spark, sf):
    for d in (sf, sf.replace("0.001", "0.1")):
        table = spark.read.parquet(f"{d}/embeddings.parquet")
        rows = [(r.vec_id, np.float32(r.embedding)) for r in table.collect()]
        got, want = as_rows(ann.search(table)), brute(rows)
        assert set(got) == set(want)
        hits = sum(len({d for d, _ in got[q]} & {d for d, _ in want[q]}) for q in want)
        assert hits >= 0.93 * sum(map(len, want.values())), hits / sum(map(len, want.values()))
        by_id = dict(rows)
        for q, found in list(got.items())[:20]:
            for d, s in found:
                assert abs(s - float((np.float64(by_id[d]) * np.float64(by_id[q])).sum())) < 1e-12


def forest_of(x, ids, seed=5):
    norm = float(np.linalg.norm(x, axis=1).max())
    return ann.Forest(x, ids, ann.Strings(ann.filled(x, norm).mean(0), norm, seed))


def test_candidates_are_longest_prefixes():
    """The ascent, by comparing all strings: whole symbols first, then one less, tree by tree."""
    r = np.random.default_rng(2)
    x, q = r.standard_normal((300, 8)), r.standard_normal((5, 8))
    ids, query_ids = np.arange(300), np.array([3, 1000, 1001, 1002, 1003])
    f = forest_of(x, ids)
    strings, own = f.strings.rows(x), f.strings.queries(q)
    for budget in (1, 20, 60, 290, 300):
        found = f.candidates(q, query_ids, budget)
        for j in range(5):
            want = set()
            for depth in range(ann.SYMBOLS, -1, -1):
                for t in range(ann.TREES):
                    if len(want - {query_ids[j]}) < min(budget, 300 - (query_ids[j] < 300)):
                        shift = np.uint32(ann.SYMBOL_BITS * (ann.SYMBOLS - depth))
                        want |= set(np.flatnonzero(strings[t] >> shift == own[t, j] >> shift).tolist())
            assert set(np.flatnonzero(found[j]).tolist()) == want


def test_only_a_share_is_scored(spark, sf):
    """Random directions in 64 dimensions: the hardest table for any hash."""
    rows = spark.read.parquet(f"{sf.replace('0.001', '0.1')}/embeddings.parquet").collect()
    x, ids = np.array([r.embedding for r in rows], np.float64), np.array([r.vec_id for r in rows])
    ask = ids % 20 == 0
    f = forest_of(x, ids)
    share = ann.fit_budget(x, ids, x[ask], ids[ask], f.strings, 20, len(x))
    q, i, _, scored = f.nearest(x[ask], ids[ask], int(np.ceil(share * len(x))), 20)
    exact = x[ask] @ x.T
    exact[ids[ask][:, None] == ids[None, :]] = -9
    top = {(a, b) for a, row in zip(ids[ask], np.argsort(-exact, 1)[:, :20]) for b in ids[row]}
    assert len(top & set(zip(q, i, strict=True))) >= 0.9 * len(top)
    assert scored <= 0.45 * ask.sum() * len(x), scored / (ask.sum() * len(x))


def test_every_query_gets_k_rows_on_clustered_data(spark):
    r = np.random.default_rng(8)
    unit = lambda v: v / np.linalg.norm(v, axis=-1, keepdims=True)
    big = np.repeat(unit(r.standard_normal((60, 32))), 60, axis=0)
    small = np.repeat(unit(r.standard_normal((100, 32))), 3, axis=0)
    x = unit(np.concatenate([big, small]) + 0.01 * r.standard_normal((3900, 32))).astype(np.float32)
    ids = r.permutation(3900)
    table = spark.createDataFrame([(int(k), v.tolist(), 0) for k, v in zip(ids, x, strict=True)], SCHEMA)
    got = as_rows(ann.search(table))
    assert set(got) == {int(k) for k in ids if k % 20 == 0}
    assert all(len({d for d, _ in v}) == 20 for v in got.values())
    want = brute(list(zip(ids.tolist(), x, strict=True)))
    hits = sum(len({d for d, _ in got[q]} & {d for d, _ in want[q]}) for q in want)
    assert hits >= 0.9 * 20 * len(want)
    f = forest_of(x.astype(np.float64), ids)
    ask = ids % 20 == 0
    share = ann.fit_budget(f.x, ids, f.x[ask], ids[ask], f.strings, 20, 3900)
    assert share < 0.2, share


def test_shards_and_own_ids(spark, monkeypatch):
    monkeypatch.setattr(ann, "SHARD_ROWS", 100)
    r = np.random.default_rng(5)
    rows = [(k, [float(v) for v in r.standard_normal(4)]) for k in range(200)] + [(20, [1.0, 2.0, 3.0, 4.0])] * 300
    table = spark.createDataFrame([(*x, 1) for x in rows], SCHEMA)
    got = as_rows(ann.search(table))
    assert all(len(v) == 20 for v in got.values())
    assert all(d != 20 for d, _ in got[20])
    hits = sum(len({d for d, _ in got[q]} & {d for d, _ in w}) for q, w in brute([(d, np.float32(x)) for d, x in rows]).items() if q == 20)
    assert hits >= 18


def test_edges(spark):
    r = np.random.default_rng(3)
    same = [float(v) for v in r.standard_normal(4)]
    rows = [(0, same), (20, None), (40, [0.0] * 4), (60, [1.0, None, 0.0, 0.0]), (80, [float("nan")] * 4), (100, [float("inf"), 0.0, 0.0, 1.0]), (None, same), (120, [1.0, 2.0]), (140, [])]
    rows += [(k, same) for k in range(1, 60) if k % 20] + [(161, [2.0, 0.0, 0.0, 0.0]), (161, [2.0, 0.0, 0.0, 0.0]), (180, [1.0, 0.0, 0.0, 0.0]), (180, [1.0, 0.0, 0.0, 0.0])]
    table = spark.createDataFrame([(*x, 1) for x in rows], SCHEMA).withColumnRenamed("label", "score")
    live = [(d, np.float32(x)) for d, x in rows if d is not None and x is not None and len(x) == 4 and all(v is not None and np.isfinite(v) for v in x) and any(x)]
    assert as_rows(ann.search(table)) == brute(live)
    assert ann.search(table.where("false")).collect() == []
    few = spark.createDataFrame([(0, [1.0, 0.0], 1), (1, [0.5, 0.0], 1)], SCHEMA)
    assert as_rows(ann.search(few)) == {0: [(1, 0.5)]}
