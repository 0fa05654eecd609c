"""NumPy kernels over the UTF-8 buffers of Arrow string columns: words, hashes and n-grams without Python strings.

A word is a maximal run of ASCII letters, digits and non-ASCII characters, i.e. of ``[0-9A-Za-z\\u0080-\\U0010FFFF]``,
lower-cased character by character where that keeps the UTF-8 length (so byte offsets of the original text stay valid).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 19
U = np.uint64
_P, _M1, _M2, _G = U(0x9E3779B97F4A7C55), U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB), U(0x9E3779B97F4A7C15)
_P_INV = U(pow(int(_P), -1, 1 << 64))
WORD_RE = r"[0-9a-z\x{80}-\x{10FFFF}]+"

_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_pow: list[np.ndarray] = []
_table: dict[int, int] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64."""
    x = x ^ (x >> U(30))
    x = x * _M1
    x ^= x >> U(27)
    x *= _M2
    x ^= x >> U(31)
    return x


def buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets of n + 1) of a string or binary column; nulls count as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    n = len(col)
    _, off, data = col.buffers()
    if n == 0 or off is None:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[col.offset : col.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    offsets = offsets - offsets[0]
    if col.null_count:
        valid = np.asarray(col.is_valid())
        sizes = np.diff(offsets)
        if sizes[~valid].any():
            raw = raw[np.repeat(valid, sizes)]
        offsets = np.concatenate([[0], np.cumsum(np.where(valid, sizes, 0))])
    return raw, offsets


def chunks(col: pa.Array, limit: int = CHUNK_BYTES, max_rows: int = 60_000) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Row ranges of about ``limit`` bytes: (first row, end row, bytes, offsets from 0). A longer text is a chunk of its own."""
    raw, offsets = buffers(col)
    a, n = 0, len(offsets) - 1
    while a < n:
        b = int(np.searchsorted(offsets, offsets[a] + limit, "right")) - 1
        b = min(max(b, a + 1), n, a + max_rows)
        yield a, b, raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        a = b


def fold(raw: np.ndarray) -> np.ndarray:
    """Lower case, in place of each byte."""
    out = _LOWER[raw]
    if raw.size and raw.max() >= 0x80:
        if (raw >= 0xC4).any():
            if not _table:
                for c in range(0x80, 0x20000):
                    s = chr(c)
                    if not 0xD800 <= c < 0xE000 and (t := s.lower()) != s and len(t) == 1 and len(t.encode()) == len(s.encode()):
                        _table[c] = ord(t)
            text = out.tobytes().decode("utf-8", "surrogateescape").translate(_table)
            return np.frombuffer(text.encode("utf-8", "surrogateescape"), np.uint8)
        up = np.flatnonzero(raw[:-1] == 0xC3) + 1
        up = up[(raw[up] >= 0x80) & (raw[up] <= 0x9E) & (raw[up] != 0x97)]
        out[up] += 32
    return out


def words(folded: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, first): byte spans of all words, and for each text the number of its first word (n + 1)."""
    w = _WORD[folded]
    if not w.any():
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    left, right = w.copy(), w.copy()
    left[1:] &= ~w[:-1]
    right[:-1] &= ~w[1:]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < w.size)]
    left[cut] = w[cut]
    right[cut - 1] = w[cut - 1]
    starts, ends = np.flatnonzero(left), np.flatnonzero(right) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def _powers(n: int) -> list[np.ndarray]:
    """n + 1 powers of the base and of its inverse; only those for a usual chunk are kept."""
    if n < 2 * CHUNK_BYTES and _pow:
        return _pow
    out = []
    for p in (_P, _P_INV):
        x = np.full(max(n + 1, 2 * CHUNK_BYTES), p, U)
        x[0] = 1
        out.append(np.cumprod(x, out=x))
    if n < 2 * CHUNK_BYTES:
        _pow[:] = out
    return out


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each non-empty byte span, from prefix sums of a polynomial."""
    n = data.size
    up, down = _powers(n)
    h = np.zeros(n + 1, U)
    x = data.astype(U)
    x += U(1)
    x *= up[:n]
    np.cumsum(x, out=h[1:])
    x = (h[ends] - h[starts]) * down[starts]
    x += (ends - starts).astype(U) * _G
    return mix(x)


def factorize(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of each hash among the distinct ones, the distinct ones in order of appearance)."""
    d = pa.array(h).dictionary_encode()
    return d.indices.to_numpy(), d.dictionary.to_numpy()


def ngrams(h: np.ndarray, first: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, text number, first word number) of every word n-gram; a text of 1 to n - 1 words has one gram of all its words."""
    size = np.diff(first)
    if not h.size:
        return h, np.zeros(0, np.int64), np.zeros(0, np.int64)
    doc = np.repeat(np.arange(size.size), size)
    left = first[1:][doc] - np.arange(h.size)
    ok = left >= n
    g = np.zeros(h.size, U)
    x = np.zeros(h.size, U)
    for j in range(n):
        k = h.size - j
        x[:k] = x[:k] * _P + h[j:]
        short = np.flatnonzero(size == j + 1) if j + 1 < n else ()
        if len(short):
            at = first[short]
            g[at] = mix(x[at] + U(j + 1))
            ok[at] = True
    full = left >= n
    g[full] = mix(x[full] + U(n))
    at = np.flatnonzero(ok)
    return g[at], doc[at], at


def python_words(text: str | None) -> list[str]:
    """The same words of one text, by plain Python; for small inputs and tests."""
    import re

    raw = np.frombuffer((text or "").encode(), np.uint8)
    return re.findall("[0-9a-z\x80-\U0010ffff]+", fold(raw).tobytes().decode()) if raw.size else []
