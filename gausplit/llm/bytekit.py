"""NumPy kernels over many texts at a time: bytes, words, hashes, exact lookups.

Texts arrive as Arrow string columns; their bytes are viewed without a copy and worked on in
chunks of a few MB (one longer text is one chunk), so that memory does not grow with a batch.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 2 << 20
U = np.uint64

_space = np.zeros(256, bool)
_space[[0x20, *range(0x09, 0x0E)]] = True
_lower = np.arange(256, dtype=np.uint8)
_lower[65:91] += 32
_table = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
_BASE = U(0x9E3779B97F4A7C15)
_INV = U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_powers = [np.ones(1, U), np.ones(1, U)]
_mask = np.array([(1 << 8 * k) - 1 for k in range(9)], U)


def texts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts (null: empty) and the n+1 offsets into them."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    off = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = column.buffers()[2]
    return np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8), off


def chunks(buf: np.ndarray, off: np.ndarray, size: int = CHUNK):
    """(first row, last row + 1, bytes, offsets from 0) of runs of whole texts."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + size, "right")) - 1)
        yield i, j, buf[off[i] : off[j]], off[i : j + 1] - off[i]
        i = j


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x ^= x >> U(33)
    x *= U(0xC4CEB9FE1A85EC53)
    x ^= x >> U(33)
    return x


def span_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray, long: int = 256) -> np.ndarray:
    """64-bit name of each span: eight bytes at a time, each step mixed; spans of over ``long`` bytes by BLAKE2b."""
    n = end - start
    padded = np.zeros(len(buf) + 8, np.uint8)
    padded[: len(buf)] = buf
    word = np.ndarray((len(buf) + 1,), "<u8", padded, strides=(1,))
    out = mix(n.astype(U) + _BASE)
    left, at, todo = n, start, None
    big = np.flatnonzero(n > long)
    if len(big):
        todo = np.flatnonzero((n > 0) & (n <= long))
        left, at = n[todo], start[todo]
    while len(left):
        v = word[at] & _mask[np.minimum(left, 8)]
        if todo is None:
            out = mix((out ^ v) + _BASE)
        else:
            out[todo] = mix((out[todo] ^ v) + _BASE)
        more = np.flatnonzero(left > 8)
        todo = more if todo is None else todo[more]
        left, at = left[more] - 8, at[more] + 8
    for i in big.tolist():
        out[i] = int.from_bytes(blake2b(buf[start[i] : end[i]], digest_size=8).digest(), "little")
    return out


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the rolling hash's base and of its inverse, modulo 2^64."""
    if len(_powers[0]) < n:
        m = max(n, CHUNK + 1024)
        for k, b in enumerate((_BASE, _INV)):
            a = np.full(m, b, U)
            a[0] = 1
            _powers[k] = np.multiply.accumulate(a)
    return _powers[0], _powers[1]


def rolling_sums(buf: np.ndarray) -> np.ndarray:
    """Prefix sums from which :func:`rolling_hash` hashes any span of ``buf``."""
    c = np.zeros(len(buf) + 1, U)
    np.cumsum(_table[buf] * powers(len(buf) + 1)[0][: len(buf)], out=c[1:])
    return c


def rolling_hash(c: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of spans at any distance, modulo 2^64: cheap at every position, but different strings of a regular
    build (Thue-Morse) can be equal under it. Equal strings are equal, so it may choose or group, never decide."""
    return mix((c[end] - c[start]) * powers(len(c))[1][start])


#: Primes and bases of the hash that decides on whole strings at every position.
_FIELDS = ((2147483647, 1103515245), (2147483629, 1812433253), (2147483587, 1664525013), (2147483579, 1566083941))


def _field_powers(p: int, base: int, n: int) -> np.ndarray:
    out = np.ones(1, U)
    while len(out) < n:
        out = np.concatenate([out, out * U(pow(base, len(out), p)) % U(p)])
    return out[:n]


def field_hashes(buf: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Two 62-bit names of every ``length`` bytes of ``buf``: polynomials over four prime fields."""
    m = len(buf) - length + 1
    if m <= 0:
        return np.zeros(0, U), np.zeros(0, U)
    out = []
    for p, base in _FIELDS:
        q, n = U(p), len(buf)
        power, back = (_field_powers(p, b, n) for b in (base, pow(base, -1, p)))
        c = np.zeros(n + 1, U)
        np.cumsum(((_table[buf] >> U(32)) % q) * power % q, out=c[1:])
        out.append((c[length:] - c[:m]) % q * back[:m] % q)
    return (out[0] << U(31)) | out[1], (out[2] << U(31)) | out[3]


def word_spans(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and for each text the number of the first of its words (n+1)."""
    word = ~_space[buf]
    n = len(buf)
    left = np.empty(n + 1, bool)
    left[0] = True
    left[1:] = ~word
    left[off] = True  # a text's first byte has nothing to its left, its last nothing to its right
    starts = np.flatnonzero(word & left[:n])
    right = np.empty(n + 1, bool)
    right[n] = True
    right[:n] = ~word
    right[off] = True
    ends = np.flatnonzero(word & right[1:]) + 1
    return starts, ends, np.searchsorted(starts, off)


def lower(buf: np.ndarray) -> np.ndarray:
    return _lower[buf]


def owner(first: np.ndarray) -> np.ndarray:
    """The text of each item, from each text's first item."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def gram_hash(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive values of ``h`` (len(h) - k + 1 of them)."""
    m = max(0, len(h) - k + 1)
    out = np.full(m, U(k))
    mult = U(0xD6E8FEB86659FD93)
    for j in range(k):
        out = (out ^ h[j : j + m]) * mult
        out ^= out >> U(32)
    return mix(out)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


class Merger:
    """Counts of keys, merged whenever many have gathered: memory follows the distinct keys."""

    def __init__(self, limit: int = 1_500_000):
        self.keys: list[np.ndarray] = []
        self.counts: list[np.ndarray] = []
        self.held, self.limit = 0, limit

    def add(self, keys: np.ndarray) -> None:
        k, c = np.unique(keys, return_counts=True)
        self.keys.append(k)
        self.counts.append(c)
        self.held += len(k)
        if self.held > self.limit:
            self.merge()
            self.limit = max(self.limit, 2 * self.held)

    def merge(self) -> tuple[np.ndarray, np.ndarray]:
        if len(self.keys) > 1:
            k, inv = np.unique(np.concatenate(self.keys), return_inverse=True)
            c = np.bincount(inv, np.concatenate(self.counts), len(k)).astype(np.int64)
            self.keys, self.counts, self.held = [k], [c], len(k)
        return (self.keys[0], self.counts[0]) if self.keys else (np.zeros(0, U), np.zeros(0, np.int64))


class Table:
    """Exact lookup of 64-bit keys: open addressing over an int32 index array."""

    def __init__(self, keys: np.ndarray):
        self.keys = np.ascontiguousarray(keys, U)
        bits = max(4, int(np.ceil(np.log2(max(1, 1.6 * len(keys))))))
        self.shift, self.mask = U(64 - bits), (1 << bits) - 1
        self.slots = np.full(1 << bits, -1, np.int32)
        left, at = np.arange(len(keys), dtype=np.int32), self._slot(self.keys)
        while len(left):
            free = self.slots[at] < 0
            self.slots[at[free]] = left[free]
            lost = self.slots[at] != left
            left, at = left[lost], (at[lost] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * _BASE) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, -1 where it is unknown."""
        if not len(self.keys):
            return np.full(len(keys), -1, np.int32)
        at = self._slot(keys)
        got = self.slots[at]
        todo = np.flatnonzero((got >= 0) & (self.keys[got] != keys))
        while len(todo):
            at[todo] = (at[todo] + 1) & self.mask
            got[todo] = self.slots[at[todo]]
            g = got[todo]
            todo = todo[(g >= 0) & (self.keys[g] != keys[todo])]
        return got


def batches(columns: dict[str, np.ndarray | pa.Array], schema: pa.Schema, rows: int = 100_000):
    """Record batches of at most ``rows`` rows."""
    n = len(next(iter(columns.values())))
    arrays = [x if isinstance(x := columns[f.name], pa.Array) else pa.array(x, f.type) for f in schema]
    whole = pa.RecordBatch.from_arrays(arrays, schema=schema)
    for i in range(0, n, rows):
        yield whole.slice(i, rows)
