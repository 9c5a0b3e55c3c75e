import random
import re

from pyspark.sql import functions as F

from postpress.llm import entries, mixing


def test_targets_cap_and_reshare():
    t = mixing.solve_targets([10, 100, 100], [3, 1, 1], 210)
    assert t == [30, 90, 90]
    assert sum(mixing.solve_targets([5, 0, 7], [1, 2, 3], 12)) == 12
    assert mixing.solve_targets([0, 0], [1, 2], 0) == [0, 0]


def test_flow_prefers_few_repetitions():
    got = mixing.route({("a",): 10, ("a", "b"): 10, ("b",): 10}, {"a": 18, "b": 12})
    assert sum(x["a"] for x in got.values() if "a" in x) == 18 and sum(x["b"] for x in got.values() if "b" in x) == 12
    assert all(sum(x.values()) <= 10 for x in got.values())


def test_flow_is_least_cost():
    r = random.Random(2)
    for _ in range(20):
        sizes = {p: r.randint(0, 3) for p in (("a",), ("b",), ("a", "b"))}
        quota = {s: r.randint(0, 5) for s in "ab"}
        got = mixing.route(sizes, quota)
        cost = lambda x, n: sum(k * min(max(x - k * n, 0), n) for k in range(3))
        best = None
        for x in range(0, 3 * sizes["a",] + 1):
            for y in range(0, 3 * sizes["b",] + 1):
                for u in range(0, 3 * sizes["a", "b"] + 1):
                    for v in range(0, 3 * sizes["a", "b"] - u + 1):
                        if x + u <= quota["a"] and y + v <= quota["b"]:
                            key = (-(x + y + u + v), cost(x, sizes["a",]) + cost(y, sizes["b",]) + cost(u + v, sizes["a", "b"]))
                            best = key if best is None else min(best, key)
        used = {p: sum(v.values()) for p, v in got.items()}
        assert best == (-sum(used.values()), sum(cost(used[p], sizes[p]) for p in sizes))


def test_documents(spark, sf, documents):
    rows = entries.op2_mixing(spark, sf).collect()
    again = entries.op2_mixing(spark, sf).collect()
    key = lambda rs: sorted((r.doc_id, r.taken) for r in rs)
    assert key(rows) == key(again)
    facts = {d: (len(re.findall(r"[^\x20\x09-\x0D]+", t)), s) for d, t, s in documents.select("doc_id", "text", "source").collect()}
    sizes, taken, target = {}, {}, {}
    for d, (n, s) in facts.items():
        sizes[s] = sizes.get(s, 0) + n
    for r in rows:
        n, s = facts[r.doc_id]
        assert r.size == n and r.source_size == sizes[s] and r.taken <= 3 * n and (n == 0 or r.taken % n == 0)
        taken[s] = taken.get(s, 0) + r.taken
        target[s] = r.target
    want = mixing.solve_targets([sizes[s] for s in sorted(sizes)], [k % 3 + 1 for k in range(len(sizes))], sum(sizes.values()))
    for s, t in zip(sorted(sizes), want, strict=True):
        assert abs(target[s] - float(t)) < 1e-6
        assert abs(taken[s] - target[s]) <= max(30, 0.02 * target[s]), (s, taken[s], target[s])


def test_edges(make_docs):
    docs = make_docs([(1, None, None), (2, "", "a"), (3, "x y", None), (4, "x y", "b"), (4, "x y", "b"), (None, "z", "c"), (6, "w " * 50_000, "c")])
    made = mixing.mix(docs, docs.columns).documents.collect()
    assert len(made) == 7 and all(0 <= r._copies <= 3 for r in made)
    out = mixing.repeated(docs)
    assert out.columns == docs.columns
    assert sum(r._copies for r in made) == out.count()
    assert mixing.repeated(docs.where("false")).collect() == []


def test_overlapping_sources(spark):
    docs = spark.createDataFrame([(k, "w " * (k % 5 + 1), ["a"] if k % 3 == 0 else ["a", "b"] if k % 3 == 1 else []) for k in range(200)], "doc_id long, text string, source array<string>")
    got = mixing.mix(docs, ["doc_id"], weights={"a": 1, "b": 1, None: 2})
    words = {tuple(r._pattern): r.w for r in got.documents.groupBy("_pattern").agg(F.sum(F.col("_size") * F.col("_copies")).alias("w")).collect()}
    for p, x in got.routed.items():
        assert abs(words[p] - sum(x.values())) <= 5


def test_clashing_columns_keep_their_values(make_docs):
    names = ["bins", "left", "whole", "last", "bin", "_size", "_pattern", "_draw", "_copy", "_copies", "d", "col", "words", "_path", "_side", "_left"]
    docs = make_docs([(k, "w " * (k % 7), "ab"[k % 2]) for k in range(40)])
    for i, n in enumerate(names):
        docs = docs.withColumn(n, F.col("doc_id") * 100 + i)
    out = mixing.repeated(docs)
    assert out.columns == docs.columns and out.count() > 0
    for r in out.collect():
        assert all(r[n] == r.doc_id * 100 + i for i, n in enumerate(names))


def test_bins_of_bins(make_docs, monkeypatch):
    """Quotas that end in bins of bins, and bins of one draw."""
    r = random.Random(4)
    rows = [(k, "w " * r.randint(0, 9), "abc"[k % 3]) for k in range(400)] + [(1000, "x y z", "a")] * 60
    want = None
    for bins, few in ((1024, 500), (4, 10), (3, 2)):
        monkeypatch.setattr(mixing, "BINS", bins)
        monkeypatch.setattr(mixing, "BIN_DOCS", few)
        made = mixing.mix(make_docs(rows), ["doc_id"])
        got = made.documents.collect()
        assert len(got) == len(rows) and all(0 <= x._copies <= 3 for x in got)
        for s, t in made.targets.items():
            taken = sum(x._size * x._copies for x in got if x._pattern == [s])
            assert -1 <= t - taken <= 9, (bins, s, t, taken)
        want = want or made.targets
        assert made.targets == want


def test_subsets_within_the_work(monkeypatch):
    r = random.Random(6)
    for work in (1 << 30, 2000, 0):
        monkeypatch.setattr(mixing, "SUBSET_WORK", work)
        for _ in range(60):
            sizes = [r.randint(0, 30) for _ in range(r.randint(1, 40))]
            left = r.randint(0, sum(sizes))
            got = mixing.nearest(sizes, left)
            taken = sum(s for s, t in zip(sizes, got, strict=True) if t)
            assert taken <= left and left - taken <= max(sizes)
            if work == 1 << 30:
                reach = {0}
                for s in sizes:
                    reach |= {x + s for x in reach if x + s <= left}
                assert taken == max(reach)


def test_too_many_patterns_are_an_error(make_docs, monkeypatch):
    import pytest

    monkeypatch.setattr(mixing, "MOST_PATTERNS", 2)
    with pytest.raises(ValueError):
        mixing.mix(make_docs([(k, "w", f"s{k}") for k in range(4)]), ["doc_id"])
