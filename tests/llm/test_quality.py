import re
from collections import Counter

from postpress.llm import quality

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(text):
    text = text or ""
    w = WORD.findall(text)
    seen = Counter(zip(w, w[1:], w[2:], strict=False))
    cover = {i + k for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(cover), len(w) < 50 or 100 * len(cover) > 50 * len(w)


def run(docs):
    return [(r.doc_id, (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed), r.kept) for r in quality.judge(docs).collect()]


def test_documents(documents):
    texts = dict(documents.select("doc_id", "text").collect())
    for d, got, kept in run(documents):
        assert got == brute(texts[d]), d
        assert not (got[-1] and kept)


def test_edges(make_docs):
    rows = [(1, None), (2, ""), (3, " \n\t\x0b "), (4, "a a a a"), (5, "a b c a b c a"), (6, "x y z"), (7, "\n".join(["same line", "same line", "", " ", "same line"])), (8, "la la " * 20_000), (9, "é b ü"), (9, "é b ü"), (10, "a b c d a b c e b c d")]
    docs = make_docs(rows).withColumnRenamed("lang", "n_words")
    got = run(docs)
    assert len(got) == len(rows)
    for d, counts, _ in got:
        assert counts == brute(next(t for k, t in rows if k == d)), d
    assert run(docs.where("false")) == []


def test_no_user_functions_or_exchange(documents):
    plan = quality.judge(documents)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def test_good_documents_are_kept(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("quality = 1"), "doc_id")
    out = quality.judge(docs).where("not base_failed").selectExpr("count(*) n", "count_if(kept) k").first()
    assert out.k == out.n


def test_other_columns_keep_their_values(make_docs):
    docs = make_docs([(1, "a b c")]).withColumnsRenamed({"lang": "q", "source": "q_"})
    out = quality.judge(docs)
    assert (out.first().q, out.first().q_) == ("en", "s") and out.columns[: len(docs.columns)] == docs.columns
