import random
import re

import numpy as np

from postpress.llm import ordermin

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_distances_equal_dynamic_programming():
    r = random.Random(4)
    pairs = []
    for _ in range(400):
        a = [r.randint(1, 30) for _ in range(r.randint(0, 120))]
        b = list(a)
        for _ in range(r.randint(0, 30)):
            what = r.random()
            i = r.randrange(len(b) + 1)
            if what < 0.3:
                b.insert(i, r.randint(1, 30))
            elif b and what < 0.6:
                del b[min(i, len(b) - 1)]
            elif b:
                b[min(i, len(b) - 1)] = r.randint(1, 30)
        pairs.append((np.array(a, np.uint32) * 2 + 1, np.array(b, np.uint32) * 2 + 1))
    for (a, b), got in zip(pairs, ordermin.distances(pairs), strict=True):
        want = distance(a.tolist(), b.tolist())
        assert got == (want if want <= int(0.2 * max(len(a), len(b)) + 1e-9) else -1)


def test_sketch_keeps_text_order():
    a = np.arange(1, 400, dtype=np.uint64)
    kmers, begin = ordermin.labelled_kmers(np.concatenate([a, a[::-1]]), np.array([0, 399, 798]))
    both = ordermin.sketches(kmers, begin)
    assert (both[0] == both[1]).mean() < 0.2
    again, begin = ordermin.labelled_kmers(np.concatenate([a, a]), np.array([0, 399, 798]))
    both = ordermin.sketches(again, begin)
    assert (both[0] == both[1]).all()


def test_occurrences_are_labelled():
    w = np.array([1, 2, 3, 4, 5] * 4, np.uint64)
    kmers, _ = ordermin.labelled_kmers(w, np.array([0, 20]))
    assert len(set(kmers.tolist())) == 16


def roots(links, nodes):
    parent = {n: n for n in nodes}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        parent[b] = a
    return {n: find(n) for n in nodes}


def test_components(spark):
    r = random.Random(6)
    for n, m in ((1, 0), (50, 30), (200, 210)):
        links = [(r.randrange(n), r.randrange(n)) for _ in range(m)] + [(1000 + k, 1001 + k) for k in range(40)]
        got = {x.node: x.root for x in ordermin.components(spark.createDataFrame(links, "a long, b long")).collect()}
        want = roots(links, {x for l in links for x in l})
        assert {k: v for k, v in want.items() if v != k} == got


def brute(rows):
    texts = {}
    for d, t in rows:
        if d is not None:
            texts.setdefault(t or "", []).append(d)
    reps = {t: min(ds) for t, ds in texts.items()}
    split = {t: words(t) for t in texts}
    links = []
    keys = list(texts)
    for i, a in enumerate(keys):
        for b in keys[:i]:
            x, y = split[a], split[b]
            longer = max(len(x), len(y))
            if longer and abs(len(x) - len(y)) <= 0.2 * longer and len(set(x) & set(y)) >= 0.3 * len(set(x)) and distance(x, y) <= int(0.2 * longer + 1e-9):
                links.append((reps[a], reps[b]))
    r = roots(links, reps.values())
    return {d: r[reps[t]] for t, ds in texts.items() for d in ds}


def test_documents(documents):
    short = documents.where("n_chars < 4000 and n_chars > 150")
    rows = [tuple(x) for x in short.select("doc_id", "text").collect()]
    got = {r.doc_id: r.class_id for r in ordermin.classes(short).collect()}
    assert got == brute(rows)


def test_edges(make_docs):
    r = random.Random(8)
    base = " ".join(f"w{r.randrange(500)}" for _ in range(120))
    near = base.split()
    near[60] = "changed"
    rows = [(1, None), (2, ""), (3, "one two"), (4, "one two"), (5, base), (9, " ".join(near)), (7, base), (7, base), (None, base), (11, base.upper()), (12, "long " * 40_000), (13, "x")]
    docs = make_docs(rows).withColumnRenamed("lang", "class_id")
    got = ordermin.classes(docs).collect()
    assert len(got) == len(rows)
    of = {x.doc_id: x.class_id for x in got}
    assert of == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5, 9: 5, 7: 5, None: None, 11: 5, 12: 12, 13: 13}
    assert sorted(x.doc_id for x in ordermin.keep_one(docs.where("doc_id is not null")).collect()) == [1, 3, 5, 12, 13]
    assert ordermin.classes(docs.where("false")).collect() == []


def test_large_groups_of_near_copies(make_docs):
    r = random.Random(10)
    base = [f"w{r.randrange(800)}" for _ in range(200)]
    rows = []
    for k in range(300):
        w = list(base)
        for _ in range(6):
            w[r.randrange(200)] = f"n{r.randrange(10**6)}"
        rows.append((k, " ".join(w)))
    assert {x.class_id for x in ordermin.classes(make_docs(rows)).collect()} == {0}


def test_family_that_shares_boilerplate(make_docs):
    """Near copies inside a large bucket of texts that are otherwise under 0.8 of each other."""
    r = random.Random(21)
    frame = [f"b{k}" for k in range(120)]
    rows = []
    for k in range(60):
        own = [f"x{r.randrange(10**6)}" for _ in range(60)]
        other = list(own)
        for at in r.sample(range(60), 26):
            other[at] = f"y{r.randrange(10**6)}"
        rows += [(2 * k, " ".join(frame + own)), (2 * k + 1, " ".join(frame + other))]
    got = {x.doc_id: x.class_id for x in ordermin.classes(make_docs(rows)).collect()}
    assert got == {d: d - d % 2 for d, _ in rows}


def test_short_texts_with_one_edit(make_docs):
    """Nine and ten words with the fifth changed have no or one five-word k-mer in common."""
    rows = []
    for k in range(20):
        a = [f"s{k}w{j}" for j in range(9 + k % 2)]
        rows += [(2 * k, " ".join(a)), (2 * k + 1, " ".join([*a[:4], f"c{k}", *a[5:]]))]
    got = {x.doc_id: x.class_id for x in ordermin.classes(make_docs(rows)).collect()}
    assert got == {d: d - d % 2 for d, _ in rows}


def test_counters_bound_the_edits():
    r = random.Random(31)
    for _ in range(200):
        a = [r.randint(1, 40) for _ in range(r.randint(1, 300))]
        b = list(a)
        for _ in range(r.randint(0, 60)):
            at = r.randrange(len(b) + 1)
            b[at : at + r.randint(0, 1)] = [r.randint(1, 40)] * r.randint(0, 1)
        words = ordermin.mix64(np.array(a + b, np.uint64))
        bag = ordermin.bags(words, np.array([0, len(a), len(a) + len(b)]))
        x, y = ordermin.counters(bag)
        d = distance(a, b)
        assert ordermin.least_edits(x[None], y[None])[0] <= d
        sums = ordermin.counters(bag).reshape(2, -1, ordermin.SUMS).sum(1)
        assert ordermin.least_edits(sums[:1], sums[1:])[0] <= d
    assert ordermin.counters(ordermin.bags(np.full(700, 5, np.uint64), np.array([0, 700]))).max() == 15


def edited(r, n, similarity):
    """Two texts whose edit similarity is that or a little more: substitutions, deletions and insertions at scattered places."""
    a = [r.getrandbits(60) | 1 for _ in range(n)]
    b = list(a)
    for at in sorted(r.sample(range(n), int((1 - similarity) * n + 1e-9)), reverse=True):
        kind = r.random()
        b[at : at + (kind < 0.8)] = [r.getrandbits(60) | 1] * (kind < 0.6) + [r.getrandbits(60) | 1, b[at]][: 2 * (kind >= 0.8)]
    return a, b


def test_recall_of_sketches():
    """Pairs that meet in a sketch, of all lengths, with as many scattered edits as the similarity allows."""
    r = random.Random(3)
    for n in (5, 9, 10, 20, 50, 63, 64, 90, 300):
        pairs = [p for p in (edited(r, n, 0.8) for _ in range(400)) if min(map(len, p)) >= 0.8 * max(map(len, p))]
        words = ordermin.mix64(np.array([w for p in pairs for t in p for w in t], np.uint64))
        keys, begin = ordermin.keys_of(words, np.concatenate([[0], np.cumsum([len(t) for p in pairs for t in p])]))
        sets = [set(keys[a:b].tolist()) for a, b in zip(begin, begin[1:])]
        met = sum(bool(x & y) for x, y in zip(sets[0::2], sets[1::2], strict=True)) / len(pairs)
        assert met >= 0.9, (n, met)


def test_blocks_of_a_bucket_lose_no_pair(make_docs, monkeypatch):
    monkeypatch.setattr(ordermin, "TILE", 7)
    monkeypatch.setattr(ordermin, "SALT_ROWS", 10)
    test_family_that_shares_boilerplate(make_docs)
    test_large_groups_of_near_copies(make_docs)


def test_shuffled_sides_give_the_same(documents, monkeypatch):
    few = documents.limit(120)
    want = {r.doc_id: r.class_id for r in ordermin.classes(few).collect()}
    monkeypatch.setattr(ordermin, "SMALL_LIST", 0)
    assert {r.doc_id: r.class_id for r in ordermin.classes(few).collect()} == want


def test_rows_of_one_id_with_different_texts(make_docs):
    r = random.Random(17)
    some = lambda: " ".join(f"w{r.randrange(10**6)}" for _ in range(70))
    a, b, c = some(), some(), some()
    docs = make_docs([(1, a), (1, b), (2, b + " end"), (3, c), (3, c), (None, c)])
    got = sorted((x.doc_id or 0, x.class_id or 0) for x in ordermin.classes(docs).collect())
    assert got == [(0, 0), (1, 1), (1, 1), (2, 1), (3, 3), (3, 3)]
    kept = ordermin.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted((x.doc_id or 0, x.text) for x in kept.collect()) == sorted([(0, c), (1, a), (1, b), (3, c)])


def test_too_long_chains_are_an_error(spark):
    import pytest

    with pytest.raises(RuntimeError):
        ordermin.components(spark.createDataFrame([(k, k + 1) for k in range(100)], "a long, b long"), rounds=1)
