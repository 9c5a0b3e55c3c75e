import hashlib
import itertools
import random
import re
import time

import numpy as np
import pytest

from postpress.llm import pii

RULES = (
    ("email", re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")),
    ("ip", re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")),
    ("card", re.compile(r"[0-9]([\x20-]?[0-9])+")),
    ("phone", re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")),
)


def holds(kind, s):
    digits = [int(c) for c in s if c in "0123456789"]
    if kind == "ip":
        return all(int(p) <= 255 for p in s.split("."))
    if kind == "card":
        double = [d * 2 - 9 * (d * 2 > 9) if k % 2 else d for k, d in enumerate(digits[::-1])]
        return 12 <= len(digits) <= 19 and sum(double) % 10 == 0
    return kind == "email" or 9 <= len(digits) <= 15


def brute(text):
    spans = [(m.start(), k, m.end()) for k, (kind, p) in enumerate(RULES) for m in p.finditer(text or "") if holds(kind, m[0])]
    return sorted(spans)


def check(rows, docs):
    got = {}
    for r in pii.find(docs).collect():
        got.setdefault(r.doc_id, r)
    for d, t in rows:
        want = brute(t)
        r = got[d]
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(x[1] == k for x in want) for k in range(4)], (d, t[:200])
        assert r.base_sha256 == hashlib.sha256(pii.joined(want).encode()).hexdigest()
        assert set(filter(None, pii.joined(want).split(","))) <= set(filter(None, r.spans.split(",")))
    return got


def test_documents(documents):
    rows = [tuple(r) for r in documents.select("doc_id", "text").collect()]
    got = check(rows, documents)
    # secrets are found, and little else is added
    texts = dict(rows)
    secrets = {d: [m.span(1) for m in re.finditer(r'token = "([0-9a-f]+)"', t)] for d, t in texts.items()}
    for d, spans in secrets.items():
        for a, b in spans:
            assert f"secret:{a}:{b}" in got[d].spans, (d, texts[d][a - 20 : b + 5], got[d].spans)
    added = sum(len(list(filter(None, got[d].spans.split(",")))) - len(brute(texts[d])) - len(secrets[d]) for d in texts)
    assert added <= 0.02 * len(texts), added


def test_random_texts(make_docs):
    r, rows = random.Random(9), []
    pool = list("0123456789") * 3 + list("..@@+--() ab_%é\n") + ["4111 1111 1111 1111", "1.2.3.4", "a@b.c", "+1 (234) 567-8901", "a" * 50]
    for k in range(800):
        rows.append((k, "".join(r.choice(pool) for _ in range(r.randint(0, 40)))))
    check(rows, make_docs(rows))


def test_edges(make_docs):
    rows = [(1, None), (2, ""), (3, "a" * 300_000 + "@"), (4, "9" * 300_000), (5, "a@" + "b" * 300_000), (6, "+1" + "(" * 100_000), (7, "x@y.zz x@y.zz"), (7, "x@y.zz x@y.zz")]
    docs = make_docs(rows).withColumnRenamed("lang", "spans")
    got = {r.doc_id: r for r in pii.find(docs).collect()}
    assert len(got) == 7 and got[7].n_email == 2 and got[1].spans == ""
    assert pii.find(docs.where("false")).collect() == []


def test_redact_keeps_columns(make_docs):
    docs = make_docs([(1, "write to a.b@c.org now"), (2, None), (3, "plain")])
    out = {r.doc_id: r for r in pii.redact(docs, length_col="n_chars").collect()}
    assert pii.redact(docs).columns == docs.columns
    assert out[1].text == "write to [EMAIL] now" and out[1].n_chars == 20 and out[2].text is None and out[3].text == "plain"


@pytest.fixture(scope="module")
def field():
    return pii.production_field()


def test_viterbi_equals_enumeration(field):
    tagger = pii.Tagger(field)
    r = np.random.default_rng(4)
    hard = np.flatnonzero(~tagger.sure[: pii.N_CODES])
    for _ in range(40):
        n = int(r.integers(1, 6))
        codes = r.choice(np.concatenate([hard[:500], np.array([1 << 10 | 1, 1, 5])]), n)
        score = lambda y: field.first[y[0]] + field.last[y[-1]] + sum(tagger.scores[c, k] for c, k in zip(codes, y, strict=True)) + sum(field.steps[a, b] for a, b in itertools.pairwise(y))  # noqa: B023,E731
        best = max(itertools.product(range(len(pii.LABELS)), repeat=n), key=score)
        got = tagger.tag(codes, np.array([0, n]))
        assert abs(score(tuple(got)) - score(best)) < 1e-9


def test_held_out_accuracy(field):
    tagger, right, total, hits, found = pii.Tagger(field), 0, 0, 0, 0
    for words, labels in pii.labelled_table(300, seed=99):
        got = tagger.tag(pii.codes_of(words), np.array([0, len(words)]))
        right += sum(a == b for a, b in zip(got, labels, strict=True))
        total += len(words)
        hits += sum(a == b for a, b in zip(got, labels, strict=True) if b)
        found += sum(1 for b in labels if b)
    assert right / total > 0.98 and hits / found > 0.95, (right / total, hits / found)


def test_added_spans_by_their_own_columns(make_docs):
    rows = [(1, 'token = "0123456789abcdef0123456789abcdef" and a.b@c.org'), (2, "nothing here"), (3, None)]
    got = {r.doc_id: (r.n_email, r.n_secret, r.n_field, r.n_spans) for r in pii.find(make_docs(rows)).collect()}
    assert got == {1: (1, 1, 1, 2), 2: (0, 0, 0, 0), 3: (0, 0, 0, 0)}


def test_spans_that_touch_base_spans(field):
    base = [(5, 0, 9), (7, 1, 20), (30, 2, 31)]
    for a in range(0, 40):
        for n in (1, 4):
            got = pii.field_spans([(a, "x" * n, 5)], base)
            assert bool(got) == (not any(x < a + n and a < y for x, _, y in base))


def test_long_texts_take_linear_time(field):
    import pyarrow as pa

    tagger = pii.Tagger(field)

    def seconds(k):
        text = 'Ü words token = "0123456789abcdef01234567" mail a.b@c.org +1 (234) 567-8901 1.2.3.4 ' * k
        raw = np.frombuffer(text.encode(), np.uint8)
        began = time.process_time()
        base, spans = pii.spans_of(raw, np.array([0, len(raw)]), pa.array([text]), tagger)[0]
        assert len(base) == 3 * k and len(spans) >= 4 * k
        for a, kind, b in spans[:50]:
            assert pii.KINDS[kind] != "secret" or text[a:b] == "0123456789abcdef01234567"
        return time.process_time() - began

    seconds(50)
    one, four = seconds(2000), seconds(8000)
    assert four < 8 * one + 0.3, (one, four)


def test_templates_that_the_generator_lacks(field):
    """Held-out wording: contexts and layouts that no rule of the labelled table makes."""
    tagger = pii.Tagger(field)
    found = lambda t: [pii.KINDS[k] for _, k, _ in pii.spans_of(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t.encode())]), __import__("pyarrow").array([t]), tagger)[0][1]]
    secrets = ["export API_KEY=f3a9c1d27b8e4f60a1b2c3d4e5f60718", "my password: 9f8e7d6c5b4a39281706f5e4d3c2b1a0 thanks", "secret = 'deadbeef00112233445566778899aabb'", "Access-Key: 00ffee11dd22cc33bb44aa5566778899"]
    assert sum("secret" in found(t) for t in secrets) >= 3
    plain = ["Chapter 12 covers 1999 to 2004 in 30 pages.", "The meeting is at 10:30 on 2024-05-01.", "Version 2.1.4 was released in March", "A token of thanks was given to the secretary.", "He scored 45-31 against them", "Zip 90210 and room 404"]
    assert sum(bool(found(t)) for t in plain) <= 1, [found(t) for t in plain]


def test_pieces_on_the_way_to_a_redacted_table_are_small():
    import pyarrow as pa

    texts = ["write to ann@example.org or call +44 20 7946 0958 now " * 40] * 2000
    batch = pa.RecordBatch.from_arrays([pa.array(texts)], ["text"])
    got = list(pii.redacted(pii.Tagger(pii.production_field()), iter([batch]), "text"))
    assert sum(b.num_rows for b in got) == 2000
    assert max(b.get_total_buffer_size() for b in got) <= 2 << 20 and len(got) == -(-sum(map(len, texts)) // (1 << 20))
