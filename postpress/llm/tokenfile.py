"""Binary token files: fixed-size id blocks shuffled into bit planes, each plane compressed by zstandard.

A file holds blocks, then a footer. A block keeps up to `block_ids` ids: as 32 bit planes (or 4 byte planes)
of which the all-zero ones are left out; planes are compressed one by one. The footer is a JSON index with
each block's place, id count and plane sizes, and the documents' ids and token counts; the last 12 bytes are
the footer's length and the magic word. Any block can be read without the others.

Null texts are empty documents: they hold the end id alone. Rows with null ids come first; rows with equal
ids keep their text order (by text), so that equal tables give equal files. An empty table gives no file.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, column, fresh_path, materialise, open_fs, write_file

#: Fixed value: the last bytes of every file.
MAGIC = b"TOKPLAN1"
BLOCK_IDS = 1 << 16
#: Ids after which a task closes a file and begins the next.
FILE_IDS = 64 << 20
#: Text bytes that are encoded at once.
ENCODE_BYTES = 8 << 20
MANIFEST = "part int, number int, folder string, file string, docs long, ids long"
DOCUMENTS = "part int, number int, place long, doc_id long, start long, n_tokens long, ids_crc32 long"


def to_planes(ids: np.ndarray, mode: str) -> list[bytes]:
    """Planes of a block, lowest first, empty if all zero; bit planes pack eight ids to a byte."""
    out = []
    for quarter in np.ascontiguousarray(ids.astype("<u4").view(np.uint8).reshape(-1, 4).T):
        used = int(np.bitwise_or.reduce(quarter)) if len(quarter) else 0
        if mode == "byte":
            out.append(quarter.tobytes() if used else b"")
        else:
            out += [np.packbits(quarter & np.uint8(1 << k), bitorder="little").tobytes() if used >> k & 1 else b"" for k in range(8)]
    return out


def from_planes(planes: list[bytes], n: int, mode: str) -> np.ndarray:
    quarters = np.zeros((4, n), np.uint8)
    for k, p in enumerate(planes):
        if p and mode == "byte":
            quarters[k] = np.frombuffer(p, np.uint8)
        elif p:
            quarters[k // 8] |= np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") << np.uint8(k % 8)
    return np.ascontiguousarray(quarters.T).reshape(-1).view("<u4")


class PlaneWriter:
    """Gathers ids and closes blocks; memory holds compressed blocks and one open block."""

    def __init__(self, mode: str = "bit", block_ids: int = BLOCK_IDS, level: int = 1):
        self.mode, self.block_ids, self.press = mode, block_ids, zstandard.ZstdCompressor(level=level)
        self.parts: list[bytes] = []
        self.index: list = []
        self.at = 0
        self.open: list[np.ndarray] = []
        self.n_open = self.ids = 0
        self.docs: list[int | None] = []
        self.counts: list[int] = []

    def add(self, doc_id, ids: np.ndarray) -> None:
        self.extend([doc_id], [len(ids)], ids)

    def extend(self, docs: list, counts: list[int], ids: np.ndarray) -> None:
        """Documents one behind the other, and how many of the ids each has."""
        self.docs += docs
        self.counts += counts
        self.ids += len(ids)
        self.open.append(ids)
        self.n_open += len(ids)
        if self.n_open >= self.block_ids:
            flat = np.concatenate(self.open)
            whole = len(flat) // self.block_ids * self.block_ids
            for k in range(0, whole, self.block_ids):
                self._block(flat[k : k + self.block_ids])
            self.open, self.n_open = [flat[whole:]], len(flat) - whole

    def _block(self, ids: np.ndarray) -> None:
        sizes = []
        for plane in to_planes(ids, self.mode):
            packed = self.press.compress(plane) if plane else b""
            sizes.append(len(packed))
            self.parts.append(packed)
        self.index.append([self.at, len(ids), sizes])
        self.at += sum(sizes)

    def close(self) -> list[bytes]:
        if self.n_open:
            self._block(np.concatenate(self.open))
            self.open, self.n_open = [], 0
        foot = self.press.compress(json.dumps({"mode": self.mode, "blocks": self.index, "docs": self.docs, "counts": self.counts}).encode())
        return [*self.parts, foot, struct.pack("<I", len(foot)), MAGIC]


class PlaneReader:
    """Reads the footer, then blocks in order or by number."""

    def __init__(self, source):
        self.source, self.size = source, source.size()
        source.seek(self.size - 12)
        tail = source.read(12)
        if tail[4:] != MAGIC:
            raise ValueError("not a token file")
        (n,) = struct.unpack("<I", tail[:4])
        source.seek(self.size - 12 - n)
        self.unpack = zstandard.ZstdDecompressor()
        self.meta = json.loads(self.unpack.decompress(source.read(n)))

    def block(self, k: int) -> np.ndarray:
        at, n, sizes = self.meta["blocks"][k]
        self.source.seek(at)
        data, planes, p = self.source.read(sum(sizes)), [], 0
        for s in sizes:
            planes.append(self.unpack.decompress(data[p : p + s]) if s else b"")
            p += s
        return from_planes(planes, n, self.meta["mode"])

    def documents(self) -> Iterator[tuple[int | None, np.ndarray]]:
        held, at, k = np.zeros(0, np.uint32), 0, 0
        for doc, n in zip(self.meta["docs"], self.meta["counts"], strict=True):
            pieces = [held[at : at + n]]
            have = len(pieces[0])
            while have < n:
                held, k, at = self.block(k), k + 1, 0
                pieces.append(held[: n - have])
                have += len(pieces[-1])
                at = len(pieces[-1])
            if len(pieces) == 1:
                at += n
            yield doc, np.concatenate(pieces) if len(pieces) > 1 else pieces[0]


#: Pieces whose ids a worker keeps (twice, while an old table empties), and the longest that it keeps.
CACHE_PIECES, CACHE_CHARS = 700_000, 48
_TOKENIZERS: dict = {}


def library_tokenizer(path: str):
    """The library's tokenizer of a vocabulary file, once per worker; padding and truncation unused."""
    if path not in _TOKENIZERS:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        found = Tokenizer.from_file(path)
        found.no_padding()
        found.no_truncation()
        _TOKENIZERS[path] = found
    return _TOKENIZERS[path]


#: The steps of vocabularies that compose and fold letters, turn blanks into one kind and drop them.
FOLDING = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]}
WORD_SPLIT = {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True}
BYTE_LETTERS = {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}


def splits_at_blanks(path: str) -> bool:
    """Whether a vocabulary's rules are those that `PieceEncoder` relies on."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    model = spec["model"]
    plain = not any(model.get(x) for x in ("dropout", "ignore_merges", "continuing_subword_prefix")) and not any(t[x] for t in spec["added_tokens"] for x in ("single_word", "lstrip", "rstrip", "normalized"))
    rules = spec["normalizer"] == FOLDING and spec["pre_tokenizer"] == {"type": "Sequence", "pretokenizers": [WORD_SPLIT, BYTE_LETTERS]}
    return plain and rules and model["type"] == "BPE" and model["end_of_word_suffix"] == "</w>" and spec["post_processor"] is None


_PIECES: dict = {}


def piece_encoder(path: str) -> PieceEncoder | WholeEncoder:
    """The encoder that a vocabulary's rules allow, once per worker."""
    if path not in _PIECES:
        _PIECES[path] = PieceEncoder(path) if splits_at_blanks(path) else WholeEncoder(path)
    return _PIECES[path]


class WholeEncoder:
    """The library's ids of whole texts, for any vocabulary."""

    def __init__(self, path: str):
        self.tok = library_tokenizer(path)

    def encode(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        data = raw.tobytes()
        texts = [data[a:b].decode() for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
        found = [np.array(e.ids, "<u4") for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]
        return np.concatenate([np.zeros(0, "<u4"), *found]), np.array([len(x) for x in found], np.int64)


def latin(piece: str) -> bool:
    """Letters alone, of the blocks whose letters no rule joins with their neighbours."""
    return piece.isalpha() and (piece.isascii() or max(piece) < "\u0180" and "\u0130" not in piece)


#: ASCII punctuation but the apostrophe, which can begin a word.
_TAIL = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
#: Bytes with A-Z in lower case, line ends and tabs as blanks; and with these blanks alone.
_BLANKS = np.arange(256, dtype=np.uint8)
_BLANKS[[9, 10]] = 32
_FOLDED = _BLANKS.copy()
_FOLDED[0x41:0x5B] += 32
_MARK = np.zeros(256, bool)
_MARK[list(_TAIL.encode())] = True


class PieceEncoder:
    """The library's ids of whole texts, piece by piece.

    Such a vocabulary's rules fold case, drop blanks, split at them and look at no character beyond them: a text's ids are those
    of its pieces between blanks, one after the other. So texts are split and their different pieces found by Arrow's kernels, each
    different piece is encoded by the library once, and kept, and the texts' ids are gathered from those of the pieces.
    Pieces of letters alone are words, which end in a token with the end mark: they go to the library many in one text.
    Punctuation behind letters is a word of its own, so that pieces that differ only by it share their ids.
    """

    def __init__(self, path: str):
        self.tok, self.kept, self.old = library_tokenizer(path), {}, {}
        self.special = [t.content.encode() for t in self.tok.get_added_tokens_decoder().values()]
        known = self.tok.get_vocab()
        self.closes = np.zeros(max(known.values()) + 1, bool)
        self.closes[[i for t, i in known.items() if t.endswith("</w>")]] = True

    def encode(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one behind the other, and how many each has. raw, off: the texts' bytes and where each begins."""
        if not len(raw):
            return np.zeros(0, "<u4"), np.zeros(len(off) - 1, np.int64)
        low, off = self._folded(raw, off)
        texts = pa.LargeStringArray.from_buffers(len(off) - 1, pa.py_buffer(np.ascontiguousarray(off, np.int64)), pa.py_buffer(low))
        pieces = pc.split_pattern(texts, " ")
        coded = pieces.flatten().dictionary_encode()
        met = pa.array(self._ids(coded.dictionary.to_pylist()), pa.large_binary()).take(coded.indices)
        _, ends, data = met.buffers()
        upto = np.frombuffer(ends, np.int64)[: len(met) + 1] >> 2
        first = pieces.offsets.to_numpy()
        return np.frombuffer(data, "<u4")[: upto[-1]], np.diff(upto[first - first[0]])

    def _folded(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Lower case where that is sure to be the library's: A-Z and the capitals of ISO 8859-1. Blanks between words and punctuation.

        Texts with combining marks are left as they are (a capital may be composed before it is folded, a small letter not), and
        so are texts that would hold a special token's string then.
        """
        low = _FOLDED[raw]
        lead = np.flatnonzero(raw[:-1] == 0xC3) + 1
        low[lead[(raw[lead] >= 0x80) & (raw[lead] <= 0x9E) & (raw[lead] != 0x97)]] += 0x20
        keep = [np.flatnonzero((raw == 0xCC) | (raw == 0xCD))]
        if len(raw) and self.special:
            data = low.tobytes()
            keep += [np.array([m.start() for m in re.finditer(re.escape(x), data)], np.int64) for x in self.special]
        edge = np.zeros(len(raw), bool)
        letter, mark = (low >= 0x61) & (low <= 0x7A), _MARK[low]
        edge[1:] = (letter[:-1] & mark[1:]) | (mark[:-1] & letter[1:])
        edge[off[:-1][off[:-1] < len(raw)]] = False
        for k in np.unique(np.searchsorted(off, np.concatenate(keep), side="right") - 1).tolist():
            low[off[k] : off[k + 1]] = _BLANKS[raw[off[k] : off[k + 1]]]
            edge[off[k] : off[k + 1]] = False
        at = np.flatnonzero(edge)
        return np.insert(low, at, 32), off + np.searchsorted(at, off)

    def _ids(self, pieces: list[str]) -> list[bytes]:
        """Ids of different pieces, as bytes."""
        new = [p for p in pieces if p not in self.kept]
        if len(self.kept) + len(new) > CACHE_PIECES:
            self.old, self.kept, new = self.kept, {}, pieces  # pieces still in use come over from the old table
        if self.old:
            again = [p for p in new if p in self.old]
            self.kept.update((p, self.old[p]) for p in again)
            new = [p for p in new if p not in self.kept]
        kept, rest = self.kept, {}
        words, ended, others = set(), [], []
        for p in new:
            if latin(p):
                words.add(p)
                continue
            word = p.rstrip(_TAIL)
            if len(word) < len(p) and latin(word):
                ended.append((p, word, p[len(word) :]))
            else:
                others.append(p)
        words.update(w for _, w, _ in ended if w not in kept)
        tails = {t for _, _, t in ended if t not in kept}
        others += tails.difference(others)
        put = lambda p, ids: (kept if len(p) <= CACHE_CHARS else rest).__setitem__(p, ids)
        for p, ids in self._words(list(words)):
            put(p, ids)
        for p, e in zip(others, self.tok.encode_batch_fast(others, add_special_tokens=False), strict=True):
            put(p, np.array(e.ids, "<u4").tobytes())
        get = (lambda p: kept[p] if p in kept else rest[p]) if rest else kept.__getitem__
        for p, word, tail in ended:
            put(p, get(word) + get(tail))
        get = (lambda p: kept[p] if p in kept else rest[p]) if rest else kept.__getitem__
        return list(map(get, pieces))

    def _words(self, words: list[str]) -> Iterator[tuple[str, bytes]]:
        """Ids of words of letters alone."""
        parts = [words[at : at + 4096] for at in range(0, len(words), 4096)]
        for part, e in zip(parts, self.tok.encode_batch_fast([" ".join(p) for p in parts], add_special_tokens=False), strict=True):
            ids = np.array(e.ids, "<u4")
            cuts = np.flatnonzero(self.closes[ids]) + 1
            if len(cuts) != len(part):
                raise ValueError("a word doesn't end in one token with the end mark")
            data, ends = ids.tobytes(), (4 * cuts).tolist()
            for p, a, b in zip(part, [0, *ends], ends, strict=False):
                yield p, data[a:b]


def write_tokens(docs: DataFrame, folder: str, vocabulary: str, end_id: int = 2, mode: str = "bit", id_col: str = "doc_id", text_col: str = "text", partitions: int | None = None) -> DataFrame:
    """Encode documents in rising id order into files; the manifest's (part, number) order is the id order."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = rows.repartitionByRange(n, F.asc_nulls_first("doc_id")).sortWithinPartitions(F.asc_nulls_first("doc_id"), F.asc("text"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, part, number, out = piece_encoder(vocabulary), TaskContext.get().partitionId(), 0, PlaneWriter(mode)

        def close():
            name = write_file(folder, f"part-{part:05d}-{number:04d}.tok", out.close())
            return pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "number": pa.array([number], pa.int32()), "folder": [folder], "file": [name], "docs": [len(out.docs)], "ids": [out.ids]})

        for batch in batches:
            for piece, raw, off in chunks(batch, "text", ENCODE_BYTES):
                ids, counts = enc.encode(raw, off)
                counts = counts + 1
                ended = np.full(len(ids) + len(counts), end_id, "<u4")
                own = np.ones(len(ended), bool)
                own[np.cumsum(counts) - 1] = False
                ended[own] = ids
                out.extend(column(piece, "doc_id").to_pylist(), counts.tolist(), ended)
                if out.ids >= FILE_IDS:
                    yield close()
                    number, out = number + 1, PlaneWriter(mode)
        if out.docs:
            yield close()

    return materialise(ordered.mapInArrow(write, MANIFEST), "token-manifest")


def placed(manifest: DataFrame) -> DataFrame:
    """The manifest with the ids of all files before each. Sums run over files (a row each), never over documents."""
    files = manifest.select("part", "number", "folder", "file", "ids").collect()  # a row per file of about FILE_IDS ids
    rows, total = [], 0
    for r in sorted(files, key=lambda r: (r.part, r.number)):
        rows.append((r.part, r.number, r.folder, r.file, total))
        total += r.ids
    return manifest.sparkSession.createDataFrame(rows, "part int, number int, folder string, file string, before long")


def read_tokens(manifest: DataFrame, with_ids: bool = False) -> DataFrame:
    """Documents of the files: place in the file, ids of all documents before, token count, checksum (and ids)."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x in batch.to_pylist():
                fs, base = open_fs(x["folder"])
                with fs.open_input_file(f"{base}/{x['file']}") as source:
                    rows, start, held = [], x["before"], 0
                    for place, (doc, ids) in enumerate(PlaneReader(source).documents()):
                        rows.append((x["part"], x["number"], place, doc, start, len(ids), zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes()), ids.tolist() if with_ids else None))
                        start += len(ids)
                        held += len(ids) if with_ids else 1
                        if held >= 1 << 20 or len(rows) >= 20_000:
                            yield _table(rows, with_ids)
                            rows, held = [], 0
                    if rows:
                        yield _table(rows, with_ids)

    files = placed(manifest)
    tasks = max(1, min(files.count(), 20_000))
    return files.repartition(tasks, "file").mapInArrow(read, DOCUMENTS + (", ids array<long>" if with_ids else ""))


def _table(rows: list[tuple], with_ids: bool) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64()] + [pa.list_(pa.int64())] * with_ids
    names = ["part", "number", "place", "doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*rows, strict=True))[: len(kinds)], kinds, strict=True)], names)


def round_trip(docs: DataFrame, vocabulary: str) -> DataFrame:
    return read_tokens(write_tokens(docs, fresh_path(docs.sparkSession, "tokens"), vocabulary))
