"""MD5 of many short texts at once: ids in decimal, followed by one tail; sixty-four vector steps a block."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

BLOCK = 8192
_K = [np.uint32(int(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]
_TURN = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_WORD = [lambda i: i, lambda i: (5 * i + 1) % 16, lambda i: (3 * i + 5) % 16, lambda i: 7 * i % 16]
_START = tuple(np.uint32(v) for v in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476))


def _head(words: list) -> tuple[np.ndarray, np.ndarray]:
    """First two words of the digest of one block of sixteen words (None: zero)."""
    a, b, c, d = _START
    for i in range(64):
        form = i // 16
        if form == 0:
            f = d ^ (b & (c ^ d))
        elif form == 1:
            f = c ^ (d & (b ^ c))
        elif form == 2:
            f = b ^ c ^ d
        else:
            f = c ^ (b | ~d)
        f = f + (a + _K[i])
        w = words[_WORD[form](i)]
        if w is not None:
            f = f + w
        s = np.uint32(_TURN[form][i % 4])
        a, d, c, b = d, c, b, b + ((f << s) | (f >> (np.uint32(32) - s)))
    return a + _START[0], b + _START[1]


class Texts:
    """Ids as decimal texts, sorted into groups of one length (null: no text)."""

    def __init__(self, ids: pa.Array):
        text = ids.cast(pa.int64()).cast(pa.string())
        size = np.asarray(pa.compute.binary_length(text).fill_null(0))
        at = np.frombuffer(text.buffers()[1], np.int32)[text.offset : text.offset + len(text)]
        data = np.frombuffer(text.buffers()[2] or b"", np.uint8)
        self.n, self.groups = len(ids), []
        for m in np.unique(size):
            rows = np.flatnonzero(size == m)
            for a in range(0, len(rows), BLOCK):
                part = rows[a : a + BLOCK]
                self.groups.append((part, data[at[part][:, None] + np.arange(m)] if m else np.zeros((len(part), 0), np.uint8)))

    def slices(self, tail: str) -> tuple[np.ndarray, np.ndarray]:
        """Digits 1 to 8 and 9 to 16 of the hexadecimal digest of "id|tail", as doubles."""
        out = np.empty((2, self.n))
        for rows, digits in self.groups:
            m = digits.shape[1]
            end = (b"|" if m else b"") + tail.encode()
            size = m + len(end)
            if size > 55:
                raise ValueError("texts of more than 55 bytes take a second block")
            text = np.zeros((len(rows), 64), np.uint8)
            text[:, :m] = digits
            text[:, m:size] = np.frombuffer(end, np.uint8)
            text[:, size] = 0x80
            words = np.ascontiguousarray(text.view("<u4").T)
            used = -(-(size + 1) // 4)
            block = [words[j] if j < used else None for j in range(16)]
            block[14] = np.uint32(8 * size)
            with np.errstate(over="ignore"):
                for half, v in enumerate(_head(block)):
                    out[half, rows] = v.astype("<u4").view(">u4")
        return out[0], out[1]
