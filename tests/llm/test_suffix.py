import hashlib
import random

import numpy as np
import pytest

from postpress.llm import suffix


def naive(text):
    return sorted(range(len(text)), key=lambda i: text[i:])


@pytest.mark.parametrize("letters", [1, 2, 3, 5, 26])
def test_suffix_arrays_equal_sorting(letters):
    r = random.Random(letters)
    for _ in range(60):
        lanes = []
        for _ in range(r.randint(1, 6)):
            n = r.randint(0, 60)
            body = [r.randint(1, letters) for _ in range(n)]
            if r.random() < 0.3 and n:
                unit = body[: r.randint(1, n)]
                body = (unit * (n // len(unit) + 1))[:n]
            lanes.append([*body, 0])
        off = np.concatenate([[0], np.cumsum([len(x) for x in lanes])])
        got = suffix.suffix_arrays(np.array(sum(lanes, []), np.uint16), off)
        for k, x in enumerate(lanes):
            assert (got[off[k] : off[k + 1]] - off[k]).tolist() == naive(x)


def brute(texts, span):
    seen = {}
    data = [(t or "").encode() for t in texts]
    for d in data:
        for i in range(len(d) - span + 1):
            seen[d[i : i + span]] = seen.get(d[i : i + span], 0) + 1
    out = []
    for d in data:
        gone = np.zeros(len(d), bool)
        for i in range(len(d) - span + 1):
            if seen[d[i : i + span]] > 1:
                gone[i : i + span] = True
        runs = int(np.count_nonzero(np.diff(np.concatenate([[False], gone]).astype(np.int8)) == 1))
        kept = bytes(b for b, g in zip(d, gone, strict=True) if not g)
        out.append((len(d), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return out


def test_repeated_starts_of_groups():
    r = random.Random(1)
    groups = []
    for _ in range(30):
        common = bytes(r.choice(b"ab") for _ in range(40))
        groups.append([bytes(r.choice(b"ab") for _ in range(r.randint(0, 6))) + common[r.randint(0, 8) : 40 - r.randint(0, 8)] + bytes(r.choice(b"ab") for _ in range(r.randint(0, 6))) for _ in range(r.randint(1, 5))])
    flat = sum(groups, [])
    bounds = np.concatenate([[0], np.cumsum([len(g) for g in groups])])
    got = suffix.repeated_starts(flat, bounds, 12)
    k = 0
    for g in groups:
        seen = {}
        for s in g:
            for i in range(len(s) - 11):
                seen[s[i : i + 12]] = seen.get(s[i : i + 12], 0) + 1
        for s in g:
            assert got[k].tolist() == [i for i in range(len(s) - 11) if seen[s[i : i + 12]] > 1]
            k += 1


def run(docs, **more):
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix.remove_repeats(docs, **more).collect()}


def test_documents(documents):
    rows = documents.select("doc_id", "text").collect()
    got = run(documents)
    for (d, _), want in zip(rows, brute([t for _, t in rows], 200), strict=True):
        assert got[d] == want, d


def test_planted_passages(make_docs):
    r = random.Random(7)
    words = ["".join(r.choice("abcdeé") for _ in range(r.randint(1, 7))) for _ in range(400)]
    noise = lambda n: " ".join(r.choice(words) for _ in range(n))
    passages = [noise(60) for _ in range(5)]
    texts = []
    for _ in range(120):
        t = noise(r.randint(0, 80))
        for _ in range(r.randint(0, 2)):
            p = r.choice(passages)
            cut = r.randint(0, 60)
            t += " " + p[cut:] + " " + noise(r.randint(0, 30))
        texts.append(t)
    texts += [None, "", "x" * 199, "x" * 200, "x" * 201, "y" * 5000, "ab" * 150, texts[3], texts[3], "é" * 120, "z" * 250, "z" * 250]
    got = run(make_docs(list(enumerate(texts))))
    for k, want in enumerate(brute(texts, 200)):
        assert got[k] == want, (k, texts[k], got[k], want)


def test_hot_anchors_equal_brute_force(make_docs, monkeypatch):
    monkeypatch.setattr(suffix, "HOT_KINDS", 2)
    test_planted_passages(make_docs)
    r = random.Random(12)
    passage = "".join(r.choice("abcdefgh ") for _ in range(420))
    texts = ["".join(r.choice("klmnop ") for _ in range(r.randint(0, 250))) + passage[r.randint(0, 60) : 420 - r.randint(0, 100)] + "".join(r.choice("klmnop ") for _ in range(r.randint(0, 250))) for _ in range(60)]
    got = run(make_docs(list(enumerate(texts))))
    for k, want in enumerate(brute(texts, 200)):
        assert got[k] == want, k


def test_edges(make_docs):
    long = "".join(chr(97 + (i * i + i // 7) % 26) for i in range(600))
    rows = [(1, long), (1, long), (None, "q" + long[:300]), (None, "short"), (4, long[:150])]
    docs = make_docs(rows).withColumnRenamed("lang", "n_bytes")
    got = sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix.remove_repeats(docs).collect()), key=repr)
    assert got == sorted(((d, *w) for (d, _), w in zip(rows, brute([t for _, t in rows], 200), strict=True)), key=repr)
    assert suffix.remove_repeats(docs.where("false")).collect() == []


def test_periodic_texts(make_docs):
    r = random.Random(3)
    noise = lambda n: "".join(r.choice("abcdefgh ") for _ in range(n))
    line = "the same line again and again, "
    texts = ["x" * 900, "x" * 200, noise(300) + "x" * 450 + noise(300), "ab" * 400, "ba" * 130, line * 40, noise(50) + line * 9 + noise(100), line * 7 + noise(260), noise(250) + line * 6 + "the same", (noise(150) + "q") * 5, "abc" * 67, "zx" * 100 + "z", noise(400), "é" * 300, ("k" * 230 + "l") * 3]
    got = run(make_docs(list(enumerate(texts))))
    for k, want in enumerate(brute(texts, 200)):
        assert got[k] == want, (k, texts[k][:50], got[k], want)
    for t in (texts[0], texts[7]):
        alone = run(make_docs([(0, t)]))
        assert alone[0] == brute([t], 200)[0], t[:50]


def test_stripes_of_a_long_text(make_docs, monkeypatch):
    r = random.Random(13)
    passage = "".join(r.choice("abcdefgh ") for _ in range(420))
    noise = lambda n: "".join(r.choice("klmnop ") for _ in range(n))
    texts = [noise(900) + passage + noise(700) + passage[40:300] + noise(500) + "x" * 1500, passage[100:], noise(100), "x" * 210]
    data = np.frombuffer(texts[0].encode(), np.uint8)
    want = brute(texts, 200)
    got = run(make_docs(list(enumerate(texts))))
    assert [got[k] for k in range(4)] == want
    monkeypatch.setattr(suffix, "STRIPE", 512)
    h, starts, number, *_ = suffix.striped_segments(data, np.array([0, len(data)]))
    assert (np.diff(starts) >= number[:-1]).all() and len(h) > 0


def test_ten_megabytes_of_one_letter(make_docs):
    n = 10_000_000
    data = np.full(n, 120, np.uint8)
    h, _, _, _, first, last = suffix.striped_segments(data, np.array([0, n]))
    assert len(h) <= 20 and len(first) <= 20 and last[-1] == n - 200
    got = run(make_docs([(1, "x" * n), (2, "x" * 200), (3, "y")]))
    assert got[1][:3] == (n, n, 1) and got[2][:3] == (200, 200, 1) and got[3][:3] == (1, 0, 0)
