import re
from collections import Counter

import corpus_pipeline
from postpress import _tokenizer_assets
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from postpress.llm import mixing, ordermin, pii, quality
from postpress.llm.common import materialise


def stage_by_stage(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs]
    for name, f in corpus_pipeline.STAGES:
        docs = materialise(f(spark, docs, sf), name)
        out.append(docs)
    return out


def test_stages(spark, sf):
    start, kept, single, clean, mixed, coded = stage_by_stage(spark, sf)
    for df in (kept, single, clean, mixed):
        assert df.columns == start.columns and df.schema.simpleString() == start.schema.simpleString()
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in quality.judge(start).where("kept").collect()}
    classes = {r.doc_id: r.class_id for r in ordermin.classes(kept).collect()}
    assert {r.doc_id for r in single.collect()} == set(classes.values())
    texts = {r.doc_id: r.text for r in single.collect()}
    for r in clean.collect():
        assert not pii.base_spans(r.text, 15) or texts[r.doc_id] == r.text
        assert r.n_chars == len(r.text)
    sizes, copies = {}, Counter(r.doc_id for r in mixed.collect())
    words = {r.doc_id: len(re.findall(r"[^\x20\x09-\x0D]+", r.text)) for r in clean.collect()}
    for r in clean.collect():
        sizes[r.source] = sizes.get(r.source, 0) + words[r.doc_id]
    order = sorted(sizes)
    targets = dict(zip(order, mixing.solve_targets([sizes[s] for s in order], [k % 3 + 1 for k in range(len(order))], sum(sizes.values())), strict=True))
    taken = Counter()
    for r in clean.collect():
        taken[r.source] += copies[r.doc_id] * words[r.doc_id]
        assert copies[r.doc_id] <= 3
    # whole documents come within one document of the target
    largest = {s: max(words[r.doc_id] for r in clean.collect() if r.source == s) for s in order}
    assert all(-1 <= targets[s] - taken[s] < largest[s] for s in order)
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = Counter((r.doc_id, len(tok.encode(r.text, add_special_tokens=False).ids)) for r in mixed.collect())
    assert Counter((r.doc_id, r.n_tokens) for r in coded.select("doc_id", "n_tokens").collect()) == want
    again = corpus_pipeline.run(spark, sf)
    assert Counter(map(tuple, again.collect())) == Counter(map(tuple, coded.collect()))


def test_edges(spark, make_docs):
    text = " ".join(f"the w{k} of" for k in range(60))
    docs = make_docs([(1, None), (2, ""), (3, text), (3, text), (None, text), (4, text + " mail a.b@c.org", None), (5, "x " * 30_000)])
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, "")
    assert {r.doc_id for r in docs.collect()} <= {3, 4, None}
    empty = make_docs([(1, "x")]).where(F.lit(False))
    for _, f in corpus_pipeline.STAGES:
        empty = materialise(f(spark, empty, ""), "empty")
    assert empty.collect() == []


def test_clashing_columns_pass_all_stages(spark, make_docs):
    names = ["q", "bins", "left", "whole", "last", "bin", "_size", "_pattern", "_draw", "_copy", "d", "digest", "key", "keys", "_gone", "class_id", "salt", "kept", "n_words"]
    docs = make_docs([(k, " ".join(f"the w{k * 100 + j} of" for j in range(60)) + (" mail a.b@c.org" if k % 2 else ""), "ab"[k % 2]) for k in range(12)])
    for i, n in enumerate(names):
        docs = docs.withColumn(n, F.col("doc_id") * 100 + i)
    for name, f in corpus_pipeline.STAGES[:-1]:
        docs = materialise(f(spark, docs, ""), name)
        rows = docs.collect()
        assert rows and all(r[n] == r.doc_id * 100 + i for r in rows for i, n in enumerate(names)), name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, "").count() == docs.count()
