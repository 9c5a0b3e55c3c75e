"""Personal data by fixed patterns and a linear-chain conditional random field over word shapes.

Base spans come from four fixed patterns. The field labels words (runs without blanks) from shape features that
numpy computes for whole batches; it is trained here from a small labelled table and decoded by Viterbi in lockstep over
many stretches. A word whose shape favours "outside" by more than all transitions together can gain is outside in any
best path, so that it cuts the chain: the rest is decoded exactly. Spans that the field adds never touch base spans.

Offsets are code points, the end exclusive. Null and empty texts have no spans. Rows are judged one by one: ties, repeated
rows and extra columns make no difference, an empty table gives an empty result, and texts are searched whole in linear time.
"""

from __future__ import annotations

import bisect
import hashlib
import itertools
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, column, trim

KINDS = ("email", "ip", "card", "phone", "secret")
LABELS = ("outside", *KINDS)

_LOCAL = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def emails(text: str) -> Iterator[tuple[int, int]]:
    """The runs before each @ and the domains behind it, in one pass from the left."""
    last, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            last = m.end()
        at = text.find("@", max(last, at + 1))


def ips(text: str) -> Iterator[tuple[int, int]]:
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            yield m.span()


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(map(int, reversed(digits))):
        total += d if k % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def cards(text: str) -> Iterator[tuple[int, int]]:
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 12 <= len(digits) <= 19 and luhn(digits):
            yield m.span()


def phones(text: str) -> Iterator[tuple[int, int]]:
    for m in _PHONE.finditer(text):
        if 9 <= sum(c.isdigit() for c in m[0]) <= 15:
            yield m.span()


BASE = (emails, ips, cards, phones)

# --- shapes ---------------------------------------------------------------------------------------------------

#: Shape features of a word; bit numbers of its code.
BITS = ("letter", "upper", "digit", "at", "dot", "plus", "dash", "paren", "quote", "equals", "hexonly", "long8", "long16", "digits4", "digits9", "cue")
N_CODES = 1 << len(BITS)
#: Words that announce a secret, as they stand before blanks, ":" or "=".
_CUE = re.compile(rb"(?i)(?<![a-z0-9])(?:token|secret|password|passwd|api[_-]?key|access[_-]?key|credential)s?(?![a-z0-9])")


def _byte_bits() -> np.ndarray:
    bits = np.zeros(256, np.uint16)
    for b in range(256):
        c, x = chr(b), 0
        x |= 1 << 0 if c.isascii() and c.isalpha() or b >= 0x80 else 0
        x |= 1 << 1 if "A" <= c <= "Z" else 0
        x |= 1 << 2 if "0" <= c <= "9" else 0
        for bit, chars in ((3, "@"), (4, "."), (5, "+"), (6, "-"), (7, "()"), (8, "\"'`"), (9, "=:")):
            x |= 1 << bit if c in chars else 0
        x |= 1 << 10 if (b >= 0x80 or c in "ghijklmnopqrstuvwxyzGHIJKLMNOPQRSTUVWXYZ") else 0  # turned over below
        bits[b] = x
    return bits


_BYTE_BITS = _byte_bits()
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True


def shapes(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (bytes) of all words, their codes, and the first word of each text (n + 1 entries)."""
    solid = ~_BLANK[raw]
    before = np.zeros(len(raw), bool)
    before[1:] = solid[:-1]
    firsts = off[:-1][off[:-1] < off[1:]]
    before[firsts] = False
    starts = np.flatnonzero(solid & ~before)
    after = np.zeros(len(raw), bool)
    after[:-1] = solid[1:]
    after[off[1:][off[:-1] < off[1:]] - 1] = False
    ends = np.flatnonzero(solid & ~after) + 1
    owner = np.searchsorted(starts, off)
    if not len(starts):
        return starts, ends, np.zeros(0, np.int64), owner
    code = np.bitwise_or.reduceat(_BYTE_BITS[raw], starts).astype(np.int64)
    code ^= 1 << 10
    length = ends - starts
    code |= (length >= 8).astype(np.int64) << 11 | (length >= 16).astype(np.int64) << 12
    with_digits = np.flatnonzero(code & 4)
    if len(with_digits):
        is_digit = ((raw >= 48) & (raw <= 57)).astype(np.int32)
        upto = np.concatenate([[0], np.cumsum(is_digit)])
        count = upto[ends[with_digits]] - upto[starts[with_digits]]
        code[with_digits] |= (count >= 4).astype(np.int64) << 13 | (count >= 9).astype(np.int64) << 14
    for m in _CUE.finditer(raw.tobytes()):
        code[np.searchsorted(starts, m.start(), side="right") - 1] |= 1 << 15
    return starts, ends, code, owner


# --- the field ------------------------------------------------------------------------------------------------

#: Feature pairs that count beside the single bits.
PAIRS = (("letter", "digit"), ("at", "dot"), ("digit", "dot"), ("digit", "dash"), ("digit", "paren"), ("plus", "digit"), ("digit", "quote"), ("hexonly", "long16"), ("digits4", "letter"), ("digits9", "letter"), ("digit", "long16"))
N_FEATURES = 1 + len(BITS) + len(PAIRS)


def features(codes: np.ndarray) -> np.ndarray:
    bit = (codes[:, None] >> np.arange(len(BITS))) & 1
    at = {n: k for k, n in enumerate(BITS)}
    both = np.stack([bit[:, at[a]] & bit[:, at[b]] for a, b in PAIRS], axis=1)
    return np.concatenate([np.ones((len(codes), 1)), bit, both], axis=1).astype(np.float64)


def labelled_table(n: int = 600, seed: int = 11) -> list[tuple[list[str], list[int]]]:
    """A small labelled table made by rule: prose with personal data, and with numbers and names that are none."""
    r = random.Random(seed)
    syllables = "an the ing er ou st ha re on in le de la en ch ung ar ción ez é ß".split()
    digits = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    hexa = lambda k: "".join(r.choice("0123456789abcdef") for _ in range(k))

    def word() -> str:
        w = "".join(r.choice(syllables) for _ in range(r.randint(1, 4)))
        return (w.capitalize() if r.random() < 0.15 else w.upper() if r.random() < 0.05 else w) + r.choice(["", "", "", "", ",", ".", "###", "!!", "%%%"])

    def item() -> list[tuple[str, str]]:
        kind = r.randrange(12)
        if kind < 2:
            return [(f"{word().strip('.,#!%')}.{digits(2)}@mail{digits(1)}.example.{r.choice(['com', 'org', 'de'])}" + r.choice(["", ".", ",", "###"]), "email")]
        if kind < 4:
            whole = r.choice([f"+1 ({digits(3)}) {digits(3)}-{digits(4)}", f"({digits(3)}) {digits(3)}-{digits(4)}", f"+{digits(2)} {digits(3)} {digits(7)}"])
            return [(p, "phone") for p in whole.split()]
        if kind == 4:
            return [(".".join(str(r.randrange(1, 255)) for _ in range(4)) + r.choice(["", ","]), "ip")]
        if kind == 5:
            return [(p, "card") for p in r.choice([digits(16), f"{digits(4)} {digits(4)} {digits(4)} {digits(4)}", f"{digits(4)}-{digits(4)}-{digits(4)}-{digits(4)}"]).split()]
        if kind < 8:
            cue = r.choice(["token", "secret", "password", "api_key"])
            value = f'"{hexa(r.choice([24, 32, 40]))}"' + r.choice(["", "###", ","])
            return r.choice([[(cue, "outside"), ("=", "outside"), (value, "secret")], [(cue + ":", "outside"), (value.replace('"', ""), "secret")], [(cue + "=" + value, "secret")]])
        plain = r.choice([digits(r.randint(1, 4)), f"{digits(1)}.{digits(1)}", f"{digits(2)}-{digits(2)}", f"v{digits(1)}.{digits(1)}", f"(c) {digits(4)}", "token", "the secret", f"{digits(2)}:{digits(2)}", "well-known", '"quoted"', "e.g.", "@" + word(), f"x{digits(2)}", f"{digits(1)},{digits(3)},{digits(3)}", "http://a.example.com/x-1", f"{digits(4)}-{digits(2)}-{digits(2)}"])
        return [(p, "outside") for p in plain.split()]

    rows = []
    for _ in range(n):
        row: list[tuple[str, str]] = []
        for _ in range(r.randint(1, 3)):
            row += [(word(), "outside") for _ in range(r.randint(1, 6))] + item()
        row += [(word(), "outside") for _ in range(r.randint(0, 3))]
        rows.append(([w for w, _ in row], [LABELS.index(k) for _, k in row]))
    return rows


@dataclass
class Field:
    weights: np.ndarray  # features x labels
    steps: np.ndarray  # label to label
    first: np.ndarray
    last: np.ndarray

    def table(self) -> np.ndarray:
        """Scores of all codes."""
        return np.concatenate([features(np.arange(a, a + 4096)) @ self.weights for a in range(0, N_CODES, 4096)])


def codes_of(words: list[str]) -> np.ndarray:
    data = " ".join(words).encode()
    return shapes(np.frombuffer(data, np.uint8), np.array([0, len(data)]))[2]


def train(rows: list[tuple[list[str], list[int]]], rounds: int = 150, rate: float = 0.15, penalty: float = 1e-3) -> Field:
    """Largest penalised likelihood by Adam; forward and backward sums in lockstep over all rows."""
    n, k, length = len(rows), len(LABELS), max(len(w) for w, _ in rows)
    x, y, live = np.zeros((n, length, N_FEATURES)), np.zeros((n, length), int), np.zeros((n, length), bool)
    for i, (words, labels) in enumerate(rows):
        m = len(words)
        x[i, :m], y[i, :m], live[i, :m] = features(codes_of(words)), labels, True
    ends = live.sum(1) - 1
    at = np.arange(n)
    theta = np.zeros(N_FEATURES * k + k * k + 2 * k)
    moment, speed = np.zeros_like(theta), np.zeros_like(theta)
    cuts = [N_FEATURES * k, N_FEATURES * k + k * k, N_FEATURES * k + k * k + k]
    hot = np.eye(k)[y] * live[..., None]
    seen_w = np.einsum("nlf,nlk->fk", x, hot)
    seen_t = np.einsum("nlj,nlk->jk", hot[:, :-1], hot[:, 1:])
    seen_a, seen_b = hot[:, 0].sum(0), hot[at, ends].sum(0)
    lse = lambda a, axis: np.log(np.exp(a - a.max(axis, keepdims=True)).sum(axis)) + a.max(axis)
    for step in range(1, rounds + 1):
        w, t, a, b = (v.reshape(s) for v, s in zip(np.split(theta, cuts), ((N_FEATURES, k), (k, k), (k,), (k,)), strict=True))
        score = x @ w
        fore, back = np.zeros((n, length, k)), np.zeros((n, length, k))
        fore[:, 0] = a + score[:, 0]
        for i in range(1, length):
            fore[:, i] = np.where(live[:, i, None], lse(fore[:, i - 1, :, None] + t, 1) + score[:, i], fore[:, i - 1])
        total = lse(fore[at, ends] + b, 1)
        back[at, ends] = b
        for i in range(length - 2, -1, -1):
            inner = lse(t + (score[:, i + 1] + back[:, i + 1])[:, None, :], 2)
            back[:, i] = np.where((i < ends)[:, None], inner, back[:, i])
        node = np.exp(fore + back - total[:, None, None]) * live[..., None]
        pair = np.zeros((k, k))
        for i in range(length - 1):
            m = i < ends
            pair += np.exp(fore[m, i, :, None] + t + (score[m, i + 1] + back[m, i + 1])[:, None, :] - total[m, None, None]).sum(0)
        grad = np.concatenate([(seen_w - np.einsum("nlf,nlk->fk", x, node)).ravel(), (seen_t - pair).ravel(), seen_a - node[:, 0].sum(0), seen_b - node[at, ends].sum(0)]) / n - penalty * theta
        moment = 0.9 * moment + 0.1 * grad
        speed = 0.99 * speed + 0.01 * grad * grad
        theta = theta + rate * (moment / (1 - 0.9**step)) / (np.sqrt(speed / (1 - 0.99**step)) + 1e-8)
    w, t, a, b = (v.reshape(s) for v, s in zip(np.split(theta, cuts), ((N_FEATURES, k), (k, k), (k,), (k,)), strict=True))
    return Field(w, t, a, b)


class Tagger:
    """Viterbi over batches of words."""

    def __init__(self, field: Field):
        self.field, self.scores = field, field.table()
        gain = [field.steps.max() - field.steps.min()] * 2
        ends = max(np.ptp(field.first), np.ptp(field.last))
        self.margin = self.scores[:, 0] - self.scores[:, 1:].max(1)
        self.sure = self.margin > sum(gain) + 2 * ends

    def tag(self, codes: np.ndarray, owner: np.ndarray) -> np.ndarray:
        """Labels of all words; owner: first word of each text."""
        out = np.zeros(len(codes), np.int64)
        open_ = np.flatnonzero(~self.sure[codes])
        if not len(open_):
            return out
        edge = np.zeros(len(codes) + 1, bool)
        edge[owner[:-1]] = True
        new = np.ones(len(open_), bool)
        new[1:] = (np.diff(open_) > 1) | edge[open_[1:]]
        begin = open_[new]
        count = np.diff(np.append(np.flatnonzero(new), len(open_)))
        starts_text = edge[begin]
        finish = begin + count
        edge[len(codes)] = True
        edge[owner[1:]] = True
        ends_text = edge[finish]
        order = np.argsort(count, kind="stable")
        for part in np.array_split(order, max(1, int(count.sum()) // 200_000 + 1)):
            # stretches of like length together; each group's padding is at most as much as its words
            while len(part):
                size = int(count[part[0]])
                stop = int(np.searchsorted(count[part], 2 * size, side="right"))
                self._group(codes, begin[part[:stop]], count[part[:stop]], starts_text[part[:stop]], ends_text[part[:stop]], out)
                part = part[stop:]
        return out

    def _group(self, codes, begin, count, starts_text, ends_text, out) -> None:
        f, n, length = self.field, len(begin), int(count.max())
        at = np.arange(n)
        best = np.where(starts_text[:, None], f.first, f.steps[0]) + self.scores[codes[begin]]
        back = np.zeros((length, n, len(LABELS)), np.uint8)
        for i in range(1, length):
            live = i < count
            way = best[:, :, None] + f.steps
            back[i] = way.argmax(1)
            best = np.where(live[:, None], way.max(1) + self.scores[codes[np.minimum(begin + i, len(codes) - 1)]], best)
        label = (best + np.where(ends_text[:, None], f.last, f.steps[:, 0])).argmax(1)
        for i in range(length - 1, -1, -1):
            live = i < count
            out[begin[live] + i] = label[live]
            if i:
                label = np.where(live, back[i, at, label], label)


_FIELD: list[Field] = []


def production_field() -> Field:
    if not _FIELD:
        _FIELD.append(train(labelled_table()))
    return _FIELD[0]


# --- spans ----------------------------------------------------------------------------------------------------

_TRIM = "\"'`.,;:!?=#*$%&|<>"


def base_spans(text: str, need: int) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base patterns whose bit is set in need."""
    found = []
    for k, of in enumerate(BASE):
        if need >> k & 1:
            found += [(a, k, b) for a, b in of(text)]
    return sorted(found)


def field_spans(pieces: list[tuple[int, str, int]], base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Spans (start, kind, end) of labelled stretches (start, text, label), less those that touch base spans (sorted)."""
    begins, reach = [x for x, _, _ in base], list(itertools.accumulate((y for _, _, y in base), max))
    out = []
    for start, got, label in pieces:
        if label == len(KINDS) and (cut := max(got.find("="), got.find(":"))) >= 0 and cut < len(got) - 1:
            start, got = start + cut + 1, got[cut + 1 :]
        shown = got.lstrip(_TRIM)
        start, got = start + len(got) - len(shown), shown.rstrip(_TRIM)
        stop = start + len(got)
        before = bisect.bisect_left(begins, stop)  # base spans that begin before the end: one of them reaches in, or none
        if got and not (before and reach[before - 1] > start):
            out.append((start, label - 1, stop))
    return out


def spans_of(raw: np.ndarray, off: np.ndarray, texts: pa.Array, tagger: Tagger) -> list[tuple[list, list]]:
    """For each text its base spans and all its spans."""
    starts, ends, codes, owner = shapes(raw, off)
    labels = tagger.tag(codes, owner)
    n = len(off) - 1
    inner = {}
    tagged = np.flatnonzero(labels)
    if len(tagged):
        doc = np.searchsorted(owner, tagged, side="right") - 1
        new = np.ones(len(tagged), bool)
        new[1:] = (np.diff(tagged) > 1) | (np.diff(labels[tagged]) != 0) | (np.diff(doc) != 0)
        heads = np.flatnonzero(new)
        tails = np.append(heads[1:], len(tagged)) - 1
        letters = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])  # code points before each byte
        for h, t in zip(heads, tails, strict=True):
            d, a, b = int(doc[h]), int(starts[tagged[h]]), int(ends[tagged[t]])
            inner.setdefault(d, []).append((int(letters[a] - letters[off[d]]), raw[a:b].tobytes().decode("utf-8", "ignore"), int(labels[tagged[h]])))
    digit = np.concatenate([[0], np.cumsum((raw >= 48) & (raw <= 57))])
    digits = digit[off[1:]] - digit[off[:-1]]
    with_at, with_plus, with_dot = (np.zeros(n, bool) for _ in range(3))
    for flags, byte in ((with_at, 64), (with_plus, 43), (with_dot, 46)):
        flags[np.searchsorted(off, np.flatnonzero(raw == byte), side="right") - 1] = True
    need = with_at * 1 + (with_dot & (digits >= 4)) * 2 + (digits >= 12) * 4 + (with_plus & (digits >= 9)) * 8
    out = []
    for k in range(n):
        if not need[k] and k not in inner:
            out.append(([], []))
            continue
        text = texts[k].as_py() or ""
        base = base_spans(text, int(need[k]))
        more = field_spans(inner[k], base) if k in inner else []
        out.append((base, sorted(base + more)))
    return out


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def find(docs: DataFrame, field: Field | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: base counts, digest of the base spans, all spans; how many are secrets, the field's, and in all."""
    field = field or production_field()
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tagger = Tagger(field)
        for batch in batches:
            for piece, raw, off in chunks(batch, "text", 2 << 20):
                found = spans_of(raw, off, column(piece, "text"), tagger)
                counts = [[sum(x[1] == k for x in base) for base, _ in found] for k in range(4)]
                more = [[sum(x[1] == len(KINDS) - 1 for x in spans) for _, spans in found], [len(spans) - len(base) for base, spans in found], [len(spans) for _, spans in found]]
                yield pa.RecordBatch.from_arrays(
                    [column(piece, "doc_id"), *(pa.array(c, pa.int64()) for c in counts), pa.array([hashlib.sha256(joined(b).encode()).hexdigest() for b, _ in found]), pa.array([joined(x) for _, x in found]), *(pa.array(c, pa.int64()) for c in more)],
                    ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_secret", "n_field", "n_spans"],
                )

    return rows.mapInArrow(run, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_secret long, n_field long, n_spans long")


def mask(text: str, spans: list[tuple[int, int, int]]) -> str:
    out, at = [], 0
    for a, k, b in spans:
        if b <= at:
            continue
        out += [text[at : max(a, at)], f"[{KINDS[k].upper()}]"]
        at = b
    return "".join(out) + text[at:]


#: Text bytes whose spans are found at once on the way to a redacted table: the arrays take many bytes for each of them.
REDACT_BYTES = 1 << 20


def redacted(tagger: Tagger, batches: Iterator[pa.RecordBatch], text_col: str) -> Iterator[pa.RecordBatch]:
    """batches with masked texts, in pieces."""
    for batch in batches:
        for piece, raw, off in chunks(batch, text_col, REDACT_BYTES):
            texts = column(piece, text_col)
            found = spans_of(raw, off, texts, tagger)
            new = [t if not s else mask(t, s) for t, (_, s) in zip(texts.to_pylist(), found, strict=True)]
            arrays = list(piece.columns)
            arrays[piece.schema.get_field_index(text_col)] = pa.array(new, texts.type)
            yield pa.RecordBatch.from_arrays(arrays, names=piece.schema.names)
        trim()


def redact(docs: DataFrame, field: Field | None = None, text_col: str = "text", length_col: str | None = None) -> DataFrame:
    """docs with all spans replaced by their kind; null texts stay null; length_col: code points of the new text."""
    field = field or production_field()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from redacted(Tagger(field), batches, text_col)

    out = docs.mapInArrow(run, docs.schema)
    if length_col:
        out = out.withColumn(length_col, F.when(F.col(text_col).isNull(), F.col(length_col)).otherwise(F.length(text_col).cast(docs.schema[length_col].dataType)))
    return out
