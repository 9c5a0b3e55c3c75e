import zlib

import numpy as np
from postpress import _tokenizer_assets
from tokenizers import Tokenizer

from postpress.llm import tokenfile
from postpress.llm.common import fresh_path

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def test_planes_round_trip():
    r = np.random.default_rng(1)
    for n in (1, 7, 8, 9, 1000):
        ids = r.integers(0, 1 << 32, n, dtype=np.uint32)
        for mode in ("bit", "byte"):
            assert (tokenfile.from_planes(tokenfile.to_planes(ids, mode), n, mode) == ids).all()


def test_writer_reader_blocks():
    import pyarrow as pa

    for mode in ("bit", "byte"):
        w = tokenfile.PlaneWriter(mode, block_ids=16)
        docs = [(k, np.arange(k * 7 % 50, dtype=np.uint32) + k) for k in range(60)]
        for d, ids in docs:
            w.add(d, ids)
        data = b"".join(w.close())
        r = tokenfile.PlaneReader(pa.BufferReader(data))
        flat = np.concatenate([x for _, x in docs])
        assert (r.block(3) == flat[48:64]).all()
        for (d, want), (e, got) in zip(docs, r.documents(), strict=True):
            assert d == e and (want == got).all()


def test_pieces_equal_whole_texts():
    import random

    r, enc, tok = random.Random(2), tokenfile.PieceEncoder(PATH), Tokenizer.from_file(PATH)
    pool = ["a", "B", "%%%", "!!", "-'s", "<|EndOfText|>", "µ", "Àß", "the", "Word", "Überß", "ñé", "ŉ", "ĳ", ".", ",", "don.", "t,", "don't", "'s", "'", " ", "  ", "\n", "\t", "\x0b", "\x1c", "\x85", "\xa0", "\u2003", "\u0301", "e\u0301", "É", "Σ", "ΑΣ", "İ", "ß", "12", "½", "中文", "😀", "<|endoftext|>", "<|startoftext|>", "#$%", "\r\n", "ǅ", "ﬁ", "\u200b", "\ufeff", "x" * 60]
    texts = ["".join(r.choice(pool) for _ in range(r.randint(0, 25))) for _ in range(4000)]
    for t, ids in zip(texts, encoded(enc, texts), strict=True):
        assert ids == tok.encode(t, add_special_tokens=False).ids, repr(t)


def encoded(enc, texts):
    data = [t.encode() for t in texts]
    ids, counts = enc.encode(np.frombuffer(b"".join(data), np.uint8), np.concatenate([[0], np.cumsum([len(d) for d in data])]))
    return [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])]


def test_capitals_before_combining_marks():
    enc, tok = tokenfile.PieceEncoder(PATH), Tokenizer.from_file(PATH)
    texts = [a + m + " Word ÀÞ×" for a in "AHJTWYÀÖaj" for m in "\u0300\u0308\u030a\u030c\u0331\u0345"] + ["KÅ \u212b ΣΑΣ Straße", "日本 Ärger", "<|ENDOFTEXT|>", "x<|startoftext|>Y Z"]
    for t, ids in zip(texts, encoded(enc, texts), strict=True):
        assert ids == tok.encode(t, add_special_tokens=False).ids, repr(t)


def test_other_vocabularies_go_to_the_library_whole():
    other = _tokenizer_assets.path("byte_bpe_50k.json")
    assert tokenfile.splits_at_blanks(PATH) and not tokenfile.splits_at_blanks(other)
    enc, tok = tokenfile.piece_encoder(other), Tokenizer.from_file(other)
    texts = ["Two  words\n", "", "é\tÀ"]
    assert encoded(enc, texts) == [tok.encode(t, add_special_tokens=False).ids for t in texts]


def test_pieces_kept_over_full_tables(monkeypatch):
    monkeypatch.setattr(tokenfile, "CACHE_PIECES", 20)
    enc, tok = tokenfile.PieceEncoder(PATH), Tokenizer.from_file(PATH)
    for k in range(12):
        texts = [f"word{j} again, w{'x' * j}. same" for j in range(k, k + 9)]
        assert encoded(enc, texts) == [tok.encode(t, add_special_tokens=False).ids for t in texts]


def brute(rows):
    tok, start, out = Tokenizer.from_file(PATH), 0, []
    for d, t in sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0, x[1] or "")):
        ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
        out.append((d, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


def collect(df):
    return sorted(((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in df.select("doc_id", "start", "n_tokens", "ids_crc32").collect()), key=lambda r: r[1])


def test_documents(documents):
    assert collect(tokenfile.round_trip(documents, PATH)) == brute([tuple(r) for r in documents.select("doc_id", "text").collect()])


def test_edges(make_docs):
    rows = [(3, None), (1, ""), (None, "null id"), (2, "twice"), (2, "twice"), (-5, "x " * 30_000)]
    docs = make_docs(rows).withColumnRenamed("lang", "start")
    assert collect(tokenfile.round_trip(docs, PATH)) == brute(rows)
    assert collect(tokenfile.round_trip(docs.where("false"), PATH)) == []


def test_ids_come_back(spark, make_docs):
    docs = make_docs([(1, "hello world"), (2, "again")])
    manifest = tokenfile.write_tokens(docs, fresh_path(spark, "t"), PATH, mode="byte")
    got = {r.doc_id: r.ids for r in tokenfile.read_tokens(manifest, with_ids=True).collect()}
    tok = Tokenizer.from_file(PATH)
    assert got[1] == tok.encode("hello world", add_special_tokens=False).ids + [2]
