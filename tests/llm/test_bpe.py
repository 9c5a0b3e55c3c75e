import hashlib
import random

from postpress import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from postpress.llm import bpe

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


@pytest.fixture(scope="module")
def encoder():
    return bpe.Encoder(PATH)


def ids(encoder, text):
    import numpy as np

    return np.frombuffer(encoder.encode(text), "<u4").tolist()


def test_random_texts_equal_library(library, encoder):
    r = random.Random(3)
    pools = ["abcdefghij", "aab ", "the and ing  \n\t", "éüßñ 中文字", "0123456789.,-", "😀👍🏽​ x", "ABC'sdon't", "\x00\x1c\x85  "]
    for k in range(1500):
        pool = r.choice(pools) + (r.choice(pools) if k % 3 == 0 else "")
        text = "".join(r.choice(pool) for _ in range(r.randint(0, 60)))
        assert ids(encoder, text) == library.encode(text, add_special_tokens=False).ids, repr(text)


def test_long_words_and_special_tokens(library, encoder):
    for text in ["a" * 20_000, "ab" * 5000, "<|endoftext|>", "x<|endoftext|> y<|endoftext|><|endoftext|>", "<|endoftext", " " * 3000 + "x", "=" * 4001, "\n" * 999]:
        assert ids(encoder, text) == library.encode(text, add_special_tokens=False).ids, text[:30]


def test_documents(spark, documents, library):
    got = {r.doc_id: r for r in bpe.encode_digests(documents, PATH).collect()}
    rows = documents.select("doc_id", "text").collect()
    assert len(got) == len(rows)
    for d, text in rows:
        want = library.encode(text, add_special_tokens=False).ids
        assert got[d].n_tokens == len(want)
        assert got[d].ids_sha256 == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
        assert got[d].decoded_sha256 == hashlib.sha256(library.decode(want, skip_special_tokens=False).encode()).hexdigest()


def test_edges(make_docs):
    docs = make_docs([(1, None), (2, ""), (None, "a b"), (4, "a b"), (4, "a b"), (5, "é" * 5000)]).withColumnRenamed("lang", "n_tokens")
    rows = bpe.encode_digests(docs, PATH, with_ids=True).collect()
    assert len(rows) == 6
    empty = hashlib.sha256(b"").hexdigest()
    assert [(r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in rows if r.doc_id in (1, 2)] == [(0, empty, empty)] * 2
    assert bpe.encode_digests(docs.where("false"), PATH).collect() == []


def test_a_worker_gathers_small_pieces(encoder):
    import tracemalloc

    import pyarrow as pa

    texts = ["the mix of words and 12 numbers\n" * 60] * 1000
    batch = pa.RecordBatch.from_arrays([pa.array(range(1000)), pa.array(texts)], ["doc_id", "text"])
    tracemalloc.start()
    n = sum(b.num_rows for b in bpe.digests(encoder, iter([batch])))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert n == 1000 and peak < 16 << 20  # 2 MB of text
    assert all(isinstance(k, int) for k in (*encoder.voc.rank, *encoder.voc.pairs))
