"""Byte-level BPE without a merge loop: longest matches, a pair check and backtracking; decoding by an offset table.

The encoder walks a word from the left. One run of an Aho-Corasick automaton over all token strings gives
the longest token that begins at each place; a token may follow another only if the two would not have been merged
otherwise (`compatible`), which the merge table decides by walking both tokens' splits. A place from which
no compatible token leads on is marked and never visited again, so that a word costs time in proportion to
its length. The result is the merge loop's, token for token.

Null texts are empty and give no ids. Rows are encoded one by one: ties, repeated rows and other columns make
no difference; an empty table gives an empty result. Texts of any length are split by the word pattern first,
and one word of any length is still linear work.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, column, ragged_index, trim

#: Words whose ids a task keeps; beyond it the table is begun anew.
CACHE_WORDS = 200_000
#: Longer words are encoded each time.
CACHE_CHARS = 64
#: Pairs whose check a task keeps.
MOST_PAIRS = 250_000
#: A pair of tokens is one whole number, which takes less than half a tuple's memory.
KEY_BITS = 32
#: Text bytes whose ids, printed ids and decoded bytes are gathered at once: a gather takes many bytes for each of them.
GATHER_BYTES = 1 << 17
#: Fixed value: the pattern that splits text into words.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_letters() -> list[str]:
    """The visible letter that stands for each byte in byte-level vocabularies."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    at = {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}
    return [at[b] for b in range(256)]


class Vocabulary:
    """Tokens, merges and the tables that encoding and decoding need."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        of = {c: b for b, c in enumerate(letters)}
        known = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        raw = {i: bytes(of[c] for c in s) for s, i in known.items()}
        raw |= {i: s.encode() for s, i in self.special.items()}
        size = max(raw) + 1
        self.tokens = [raw.get(i, b"") for i in range(size)]
        # decoding: all token bytes in a row and where each begins
        self.lengths = np.array([len(t) for t in self.tokens], np.int64)
        self.offsets = np.concatenate([[0], np.cumsum(self.lengths)])
        self.sizes = self.lengths.tolist()
        self.bytes = np.frombuffer(b"".join(self.tokens), np.uint8)
        # decimals: the same layout for the printed ids, each with a comma behind
        printed = [b"%d," % i for i in range(size)]
        self.print_lengths = np.array([len(t) for t in printed], np.int64)
        self.print_offsets = np.concatenate([[0], np.cumsum(self.print_lengths)])
        self.print_bytes = np.frombuffer(b"".join(printed), np.uint8)
        # a merge's rank, the token it makes, and the two parts of each token
        self.rank: dict[int, int] = {}
        self.made, self.left, self.right = [-1] * size, [-1] * size, [-1] * size
        for k, m in enumerate(spec["model"]["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            pair, whole = (known[a], known[b]), known[a + b]
            key = pair[0] << KEY_BITS | pair[1]
            if key not in self.rank:
                self.rank[key] = k
                if self.made[whole] < 0:
                    self.made[whole], (self.left[whole], self.right[whole]) = k, pair
        single = {t[0]: i for i, t in enumerate(self.tokens) if len(t) == 1}
        self.single = [single[b] for b in range(256)]
        self._automaton(size)
        self.pairs: dict[int, bool] = {}

    def _stands(self, token: int) -> bool:
        """Whether the merge loop over the token's own bytes ends in that token: it does if its two parts stand
        until the merge that joins them."""
        return self._seam(self.left[token], self.right[token], self.made[token])

    def _seam(self, a: int, b: int, until: int) -> bool:
        """No merge across the seam of a and b has a rank under `until`.

        Time runs backwards: the token made last is taken apart, and the parts at the seam are looked up with
        the time up to which they lay there. Of equal merges that overlap, the left one comes first.
        """
        rank, made, limit = self.rank, self.made, until
        while True:
            k = rank.get(a << KEY_BITS | b)
            if k is not None and k < limit:
                return False
            if made[a] > made[b]:
                limit = min(limit, made[a])
                a = self.right[a]
            elif made[b] >= 0:
                limit = min(limit, made[b] + 1)
                b = self.left[b]
            else:
                return True

    def _automaton(self, size: int) -> None:
        """Longest tokens by Aho-Corasick, and each token's next shorter prefix that is a token."""
        special = set(self.special.values())
        reach = {t.decode("latin-1"): i for i, t in enumerate(self.tokens) if t and i not in special and (len(t) == 1 or self.made[i] >= 0 and self._stands(i))}
        machine = ahocorasick.Automaton()
        for s, i in reach.items():
            machine.add_word(s, i)
        machine.make_automaton()
        self.machine = machine
        self.shorter = [-1] * size
        for s, i in reach.items():
            for n in range(len(s) - 1, 0, -1):
                if (j := reach.get(s[:n])) is not None:
                    self.shorter[i] = j
                    break

    def compatible(self, a: int, b: int) -> bool:
        """Whether the merge loop leaves tokens a and b side by side."""
        key = a << KEY_BITS | b
        found = self.pairs.get(key)
        if found is None:
            if len(self.pairs) > MOST_PAIRS:
                self.pairs.clear()
            found = self.pairs[key] = self._seam(a, b, 1 << 60)
        return found

    def encode_word(self, word: bytes) -> list[int]:
        """Exact merges of one word by longest matches and backtracking."""
        n = len(word)
        longest = [0] * n
        lengths, shorter = self.sizes, self.shorter
        for end, i in self.machine.iter(word.decode("latin-1")):
            longest[end + 1 - lengths[i]] = i  # ends rise: the longest is kept
        if n == lengths[longest[0]]:
            return [longest[0]]
        dead = bytearray(n + 1)
        out: list[int] = []
        at, token = 0, longest[0]
        while True:
            end = at + lengths[token]
            if not dead[end] and (not out or self.compatible(out[-1], token)):
                out.append(token)
                if end == n:
                    return out
                at, token = end, longest[end]
            elif shorter[token] >= 0:
                token = shorter[token]
            else:
                dead[at] = 1
                token = out.pop()  # no way on from here: the token before must be shorter
                at -= lengths[token]

    def decode(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of all tokens in a row, and the bytes of each."""
        n = self.lengths[ids]
        return self.bytes[ragged_index(self.offsets[ids], n)], n

    def printed(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = self.print_lengths[ids]
        return self.print_bytes[ragged_index(self.print_offsets[ids], n)], n


class WordCache(dict):
    """Ids of words, as bytes; a word that isn't there is encoded and, if short, kept."""

    def __init__(self, voc: Vocabulary):
        super().__init__()
        self.voc = voc

    def __missing__(self, word: str) -> bytes:
        found = np.array(self.voc.encode_word(word.encode()), "<u4").tobytes()
        if len(word) <= CACHE_CHARS:
            if len(self) >= CACHE_WORDS:
                self.clear()
            self[word] = found
        return found


class Encoder:
    def __init__(self, path: str):
        self.voc = Vocabulary(path)
        self.cache = WordCache(self.voc)
        self.words = regex.compile(WORDS)
        names = sorted(self.voc.special, key=len, reverse=True)
        self.marks = regex.compile("(" + "|".join(map(regex.escape, names)) + ")") if names else None
        self.names = names

    def encode(self, text: str) -> bytes:
        """Ids as little-endian bytes. Strings of special tokens in a text are those tokens, as in the library."""
        get = self.cache.__getitem__
        if not any(x in text for x in self.names):
            return b"".join(map(get, self.words.findall(text)))
        out = []
        for piece in self.marks.split(text):
            if piece in self.voc.special:
                out.append(np.array([self.voc.special[piece]], "<u4").tobytes())
            else:
                out += map(get, self.words.findall(piece))
        return b"".join(out)


def digests(enc: Encoder, batches: Iterator[pa.RecordBatch], with_ids: bool = False) -> Iterator[pa.RecordBatch]:
    """Counts and digests of (doc_id, text) batches, in pieces."""
    for batch in batches:
        for piece, _, _ in chunks(batch, "text", GATHER_BYTES):
            coded = [enc.encode(t) for t in column(piece, "text").to_pylist()]
            counts = np.array([len(c) // 4 for c in coded], np.int64)
            ids = np.frombuffer(b"".join(coded), "<u4").astype(np.int64)
            ends = np.cumsum(counts)
            plain, plain_n = enc.voc.decode(ids)
            shown, shown_n = enc.voc.printed(ids)
            text_at, show_at = (np.concatenate([[0], np.cumsum(n)])[np.concatenate([[0], ends])] for n in (plain_n, shown_n))
            texts, prints = plain.tobytes(), shown.tobytes()
            id_sha, text_sha = [], []
            for k in range(len(coded)):
                id_sha.append(hashlib.sha256(prints[show_at[k] : max(show_at[k], show_at[k + 1] - 1)]).hexdigest())
                text_sha.append(hashlib.sha256(texts[text_at[k] : text_at[k + 1]].decode("utf-8", "replace").encode()).hexdigest())
            arrays = [column(piece, "doc_id"), pa.array(counts), pa.array(id_sha), pa.array(text_sha)]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                arrays.append(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(ids.astype(np.int32))))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(arrays, names)


def encode_digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Per document: token count, digest of the printed ids, digest of the text decoded from the ids (and the ids)."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = Encoder(vocabulary)  # the task's own: a worker that lives on holds no tables
        yield from digests(enc, batches, with_ids)
        del enc
        trim()

    return rows.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if with_ids else ""))
