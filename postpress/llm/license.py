"""Fuzzy search for short licence notices.

A notice of m characters with up to k errors is cut into k + 1 pieces; one of them must stand unchanged in
any text that is within k edits (pigeonhole). One Aho-Corasick run finds all pieces of all notices; around each
hit the regex library's bounded-error matching verifies the notice, counts its edits and gives its span.

Texts are compared as lower-case (A-Z only) words joined by single blanks. Null and empty texts have no words.
Rows are searched one by one, so ties, repeated rows and extra columns make no difference; an empty table gives an
empty result. Texts are worked on whole, whatever their length; a batch keeps a few MB at once.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, column

#: Phrases whose exact places are the base result, and their labels.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))


@dataclass(frozen=True)
class Notice:
    label: str
    words: str
    errors: int


#: Short notices, their labels and the edits allowed (about one in ten characters).
NOTICES = (
    Notice("apache", "licensed under the apache license", 3),
    Notice("apache", "apache license version 2 0", 2),
    Notice("mit", "released under the mit license", 2),
    Notice("mit", "permission is hereby granted free of charge to any person", 4),
    Notice("bsd", "redistribution and use in source and binary forms", 4),
    Notice("gpl", "gnu general public license", 2),
    Notice("gpl", "general public license", 2),
    Notice("lgpl", "gnu lesser general public license", 3),
    Notice("mpl", "mozilla public license", 2),
    Notice("cc-by", "creative commons attribution", 2),
    Notice("cc-by", "licensed under cc by", 2),
    Notice("reserved", "all rights reserved", 2),
    Notice("proprietary", "proprietary and confidential", 2),
    Notice("public-domain", "released into the public domain", 3),
    Notice("spdx", "spdx license identifier", 2),
)


def pieces(notice: Notice) -> list[tuple[int, str]]:
    """k + 1 pieces of nearly equal length and where they begin."""
    n, parts = len(notice.words), notice.errors + 1
    cuts = [n * i // parts for i in range(parts + 1)]
    return [(a, notice.words[a:b]) for a, b in zip(cuts, cuts[1:])]


#: Lower-case A-Z; what isn't a word byte becomes a blank. Words: digits, letters a-z and all bytes from 0x80 on.
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 32
_WORD = np.zeros(256, bool)
_WORD[0x30:0x3A] = _WORD[0x61:0x7B] = True
_WORD[0x80:] = True
_LOWER[~_WORD[_LOWER]] = 32


def normalise(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts as words with one blank behind each; offsets of the texts; words of each text.

    A line feed ends each text, so that no match crosses into the next.
    """
    n = len(off) - 1
    # the blank behind a text's last word comes from a byte put in at each end
    data = np.full(len(raw) + n, 32, np.uint8)
    at = off + np.arange(n + 1)
    keep = np.ones(len(data), bool)
    keep[at[1:] - 1] = False
    data[keep] = _LOWER[raw]
    word = data != 32
    before = np.zeros(len(word), bool)
    before[1:] = word[:-1]
    keep = word | before
    ends = at[1:] - 1
    starts = np.concatenate([[0], np.cumsum(word & ~before)])
    counts = starts[at[1:]] - starts[at[:-1]]
    data[ends] = 10
    # the end mark stays for each text, after the blank of its last word if there is one
    held = keep.copy()
    held[ends] = True
    new = np.concatenate([[0], np.cumsum(held)])[at]
    return data[held], new, counts


class Scanner:
    def __init__(self, notices=NOTICES, base=BASE):
        self.notices, self.base = notices, base
        self.exact = [(re.compile(rb"(?<![^ \n])" + p.encode() + rb"(?=[ \n])"), label) for p, label in base]
        seeds: dict[str, list[tuple[int, int]]] = {}
        for k, x in enumerate(notices):
            for at, piece in pieces(x):
                seeds.setdefault(piece, []).append((k, at))
        self.machine = ahocorasick.Automaton()
        for piece, uses in seeds.items():
            self.machine.add_word(piece, (len(piece), tuple(uses)))
        self.machine.make_automaton()
        # whole words: the match is framed by blanks or the text's ends
        self.fuzzy = [regex.compile(rf"(?b)(?<![^ \n])(?:{x.words}){{e<={x.errors}}}(?![^ \n])") for x in notices]

    def candidates(self, text: str) -> dict[int, list[tuple[int, int]]]:
        """Stretches of the text (its bytes as letters), by notice, that hold a piece with room for the notice around it."""
        found: dict[int, list[tuple[int, int]]] = {}
        for end, (size, uses) in self.machine.iter(text):
            first = end + 1 - size
            for k, at in uses:
                x = self.notices[k]
                slack = 4 * x.errors  # an inserted character has up to four bytes
                a, b = max(0, first - at - slack), min(len(text), first - at + len(x.words) + slack)
                a = text.rfind("\n", a, first) + 1 or a  # not past the text's own ends
                if (stop := text.find("\n", end, b)) >= 0:
                    b = stop
                spans = found.setdefault(k, [])
                if spans and a <= spans[-1][1]:
                    spans[-1] = (min(a, spans[-1][0]), max(b, spans[-1][1]))
                else:
                    spans.append((a, b))
        return found

    def verify(self, buffer: bytes, found: dict[int, list[tuple[int, int]]]) -> list[tuple[int, int, int, int]]:
        """(start, end, notice, edits) of all notices within their errors; edits are of characters, places of bytes."""
        out = []
        for k, spans in found.items():
            for a, b in spans:
                a, b = max(0, a - 1), min(len(buffer), b + 1)  # with the blanks that frame a match
                while a and buffer[a] & 0xC0 == 0x80:
                    a -= 1
                while b < len(buffer) and buffer[b] & 0xC0 == 0x80:
                    b += 1
                text = buffer[a:b].decode()
                for m in self.fuzzy[k].finditer(text):
                    if m.end() > m.start():
                        start = a + len(text[: m.start()].encode())
                        out.append((start, start + len(m[0].encode()), k, sum(m.fuzzy_counts)))
        return sorted(out)

    def scan(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, dict[int, list], dict[int, list]]:
        """Words of each text; exact places and verified notices of the texts that have some.

        Exact places: (word, label). Notices: (first word, words, label, edits, length).
        """
        data, at, counts = normalise(raw, off)
        buffer = data.tobytes()
        blanks = np.flatnonzero(data == 32)
        first = np.searchsorted(blanks, at)  # blanks before each text
        exact: dict[int, list] = {}

        def word_at(doc: int, place: int) -> int:
            return int(np.searchsorted(blanks, place) - first[doc])

        for pattern, label in self.exact:
            for m in pattern.finditer(buffer):
                doc = int(np.searchsorted(at, m.start(), side="right")) - 1
                exact.setdefault(doc, []).append((word_at(doc, m.start()), label))
        text = buffer.decode("latin-1")
        near: dict[int, list] = {}
        for a, b, k, edits in self.verify(buffer, self.candidates(text)):
            doc = int(np.searchsorted(at, a, side="right")) - 1
            if b <= at[doc + 1]:
                near.setdefault(doc, []).append((word_at(doc, a), buffer.count(b" ", a, b) + 1, self.notices[k].label, edits, len(self.notices[k].words)))
        return counts, exact, near


SPANS = "array<struct<first_word:int,n_words:int,label:string,edits:int>>"


def scan_documents(docs: DataFrame, notices=NOTICES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: words, exact places, labels, a score (the best match's share of unchanged characters) and spans."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(notices)
        spans_type = pa.list_(pa.struct([("first_word", pa.int32()), ("n_words", pa.int32()), ("label", pa.string()), ("edits", pa.int32())]))
        for batch in batches:
            for piece, raw, off in chunks(batch, "text"):
                counts, exact, near = scanner.scan(raw, off)
                out = []
                for k in range(len(counts)):
                    base, more = sorted(exact.get(k, ())), near.get(k, ())
                    labels = {x for _, x in base}
                    score = max([1.0 if base else 0.0, *(1 - e / n for *_, e, n in more)])
                    out.append((len(base), base[0][0] if base else None, base[-1][0] if base else None, ",".join(sorted(labels)), ",".join(sorted(labels | {x[2] for x in more})), max(0.0, score), [{"first_word": w, "n_words": n, "label": x, "edits": e} for w, n, x, e, _ in more]))
                cols = list(zip(*out, strict=True))
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.float64(), spans_type]
                yield pa.RecordBatch.from_arrays([column(piece, "doc_id"), pa.array(counts.astype(np.int64)), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=True))], ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"])

    return rows.mapInArrow(run, f"doc_id {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans {SPANS}")
