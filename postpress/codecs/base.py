"""What all codecs share: a batch of lists in, one byte string and an account of its bits for each list out."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Coded:
    """Byte strings of lists; bits by use: payload, selectors, framing (lengths, padding), and unused payload bits."""

    data: list[bytes]
    selector_bits: np.ndarray
    framing_bits: np.ndarray
    waste_bits: np.ndarray
    extra: dict = field(default_factory=dict)

    @property
    def payload_bits(self) -> np.ndarray:
        return np.array([8 * len(d) for d in self.data], np.int64) - self.selector_bits - self.framing_bits


def coded(data: list[bytes], selector=0, framing=0, waste=0, **extra) -> Coded:
    full = lambda x: np.broadcast_to(np.asarray(x, np.int64), (len(data),)).copy()
    return Coded(data, full(selector), full(framing), full(waste), extra)


class Codec:
    """encode(values, offsets) and decode(data, n) of whole batches; a model, where needed, is given at creation."""

    name = ""
    #: What the first pass counts: "", "bytes", "bands" (by block) or "windows" (by estimated context).
    trains = ""

    def encode(self, values: np.ndarray, offsets: np.ndarray) -> Coded:
        raise NotImplementedError

    def decode(self, data: list[bytes], n: np.ndarray) -> np.ndarray:
        raise NotImplementedError


def owners(offsets: np.ndarray) -> np.ndarray:
    return np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))


def checked(values: np.ndarray) -> np.ndarray:
    if len(values) and (values.astype(np.int64) < 1).any():
        raise ValueError("values must be 1 or more")
    return values.astype(np.uint64)
