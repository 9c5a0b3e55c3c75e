import random
import re
import time

from postpress.llm import license

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def near(words, x):
    """Some run of whole words is within the notice's edits."""
    starts = [0]
    for w in words:
        starts.append(starts[-1] + len(w) + 1)
    joined = " ".join(words)
    return any(
        abs(starts[j] - 1 - starts[i] - len(x.words)) <= x.errors and distance(joined[starts[i] : starts[j] - 1], x.words) <= x.errors
        for i in range(len(words))
        for j in range(i + 1, min(len(words), i + 16) + 1)
    )


def brute(text):
    words = WORD.findall(lower(text))
    places = []
    for phrase, label in license.BASE:
        p = phrase.split()
        places += [(i, label) for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]
    places.sort()
    more = {x.label for x in license.NOTICES if len(words) < 60 and near(words, x)}
    base = {x for _, x in places}
    return len(words), len(places), places[0][0] if places else None, places[-1][0] if places else None, ",".join(sorted(base)), ",".join(sorted(base | more))


def run(docs):
    return {r.doc_id: (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels, r.labels) for r in license.scan_documents(docs).collect()}


def test_documents(documents):
    got = run(documents)
    for d, t in documents.select("doc_id", "text").collect():
        assert got[d][:5] == brute(t)[:5], d
        assert set(filter(None, got[d][5].split(","))) >= set(filter(None, brute(t)[5].split(","))), d


def test_edited_notices(make_docs):
    r, rows = random.Random(5), []
    fill = "lorem ipsum dolor sit amet été über".split()
    for k in range(300):
        x = r.choice(license.NOTICES)
        text = list(x.words if r.random() < 0.5 else x.words.title())
        for _ in range(r.randint(0, x.errors + 2)):
            i = r.randrange(len(text))
            what = r.random()
            if what < 0.4:
                text[i] = r.choice("abcxyz")
            elif what < 0.7:
                del text[i]
            else:
                text.insert(i, r.choice("abcxyz"))
        noise = lambda n: " ".join(r.choice(fill) for _ in range(n))
        rows.append((k, noise(r.randint(0, 6)) + r.choice([" ", ". ", "\n", ""]) + "".join(text) + r.choice([" ", ".\n", ""]) + noise(r.randint(0, 6))))
    got = run(make_docs(rows))
    for k, t in rows:
        assert got[k] == brute(t), (k, t)


def test_edges(make_docs):
    rows = [(1, None), (2, ""), (3, " .. "), (4, "CC-BY cc by"), (5, "ccby"), (6, "cc\x00byé"), (7, "x " * 60_000 + "All Rights Reserved."), (8, "all rights reserved"), (8, "all rights reserved")]
    docs = make_docs(rows).withColumnRenamed("lang", "labels")
    got = license.scan_documents(docs).collect()
    assert len(got) == len(rows)
    for r in got:
        text = next(t for d, t in rows if d == r.doc_id)
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == brute(text)[:5]
        assert 0 <= r.score <= 1
    assert license.scan_documents(docs.where("false")).collect() == []


def test_labels_of_whole_documents(spark, documents):
    """The method's labels, against words compared one by one, on all texts; near places are looked for around words that only notices have."""
    got = run(documents)
    for d, t in documents.select("doc_id", "text").collect():
        words = WORD.findall(lower(t))
        starts = [0]
        for w in words:
            starts.append(starts[-1] + len(w) + 1)
        joined = " ".join(words) + " "
        want = set()
        for x in license.NOTICES:
            hits = {m.start() for _, p in license.pieces(x) for m in re.finditer(f"(?={re.escape(p)})", joined)}
            first = sorted({k for h in hits for k in range(len(words)) if abs(starts[k] - h) <= len(x.words) + x.errors}) if len(hits) < 40 else range(len(words))
            for i in first:
                for j in range(i + 1, min(len(words), i + 16) + 1):
                    if abs(starts[j] - 1 - starts[i] - len(x.words)) <= x.errors and distance(joined[starts[i] : starts[j] - 1], x.words) <= x.errors:
                        want.add(x.label)
        want |= {label for phrase, label in license.BASE if f" {phrase} " in " " + joined}
        assert set(filter(None, got[d][5].split(","))) == want, d


def seconds(text):
    import numpy as np

    raw = np.frombuffer(text.encode(), np.uint8)
    began = time.process_time()
    license.Scanner().scan(raw, np.array([0, len(raw)]))
    return time.process_time() - began


def test_long_texts_take_linear_time():
    unit = "some words released under the mit license and all rights reserved by cc-by "
    seconds(unit * 100)
    one, four = seconds(unit * 3000), seconds(unit * 12_000)
    assert four < 8 * one + 0.2, (one, four)
