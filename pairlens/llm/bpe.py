"""Byte-level BPE over Arrow buffers: pieces are cut and counted with NumPy, and each distinct piece is encoded once a worker.

Gives exactly the ids of the tiktoken encoding of the same ranks. Texts with characters outside ASCII and U+00C0..U+00FF go
through that encoding as a whole; all others are cut by character class here.
"""

from __future__ import annotations

import base64

import numpy as np
import pyarrow as pa

from . import vectext as V
from .shared import CACHES

TOKENIZER = "byte_bpe_50k.tiktoken"
CACHE_PIECES = 250_000
_L, _N, _O, _S = 0, 1, 2, 3
_CLASS = np.full(256, _O, np.uint8)
_CLASS[[*range(65, 91), *range(97, 123), *range(128, 256)]] = _L
_CLASS[48:58] = _N
_CLASS[[9, 10, 11, 12, 13, 32]] = _S
_loaded: dict[str, Bpe] = {}
CACHES["bpe"] = _loaded.clear


def tokenizer_path(name: str = TOKENIZER) -> str:
    """A file of the installed public tokenizers, or a path as it is."""
    if "/" in name:
        return name
    from pairlens import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(piece starts, slow): starts of the pieces that the split pattern makes, and the texts that need the general encoder."""
    n = raw.size
    cls = _CLASS[raw]
    slow = np.zeros(len(offsets) - 1, bool)
    if n and raw.max() >= 0x80:
        odd = np.flatnonzero((raw == 0xC2) | (raw >= 0xC4))
        slow[np.searchsorted(offsets, odd, "right") - 1] = True
        sign = np.flatnonzero((raw[:-1] == 0xC3) & ((raw[1:] == 0x97) | (raw[1:] == 0xB7)))
        cls[sign] = cls[sign + 1] = _O
    head = np.zeros(n + 1, bool)
    head[offsets] = True
    last = head[1:].copy()  # the last byte of a text
    head = head[:n]
    new = head.copy()
    new[1:] |= cls[1:] != cls[:-1]
    space = cls == _S
    # before a non-space, the last space of a run is a piece of its own, or, if it is ' ', the start of the next piece
    nxt = np.zeros(n, bool)
    nxt[:-1] = ~space[1:]
    tail = np.flatnonzero(space & nxt & ~last)
    new[tail] = True
    blank = tail[raw[tail] == 32]
    new[blank + 1] = False
    # contractions: only where no space or sign went before
    quote = np.flatnonzero(raw == 39)
    for q in quote.tolist():
        if not new[q] or q + 1 >= n or last[q]:
            continue
        two = bytes(raw[q + 1 : q + 3])
        if two in (b"re", b"ve", b"ll") and not last[q + 1]:
            size = 3
        elif two[:1] in (b"s", b"t", b"m", b"d"):
            size = 2
        else:
            continue
        new[q + 1 : q + size] = False
        if q + size < n:
            # a space run after it keeps its own cuts; letters or digits begin anew
            new[q + size] = True
    return np.flatnonzero(new), slow


class Bpe:
    """One vocabulary; keeps the ids of pieces that it has met, in arrays sorted by the piece's hash."""

    def __init__(self, path: str):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        from pairlens import _tokenizer_assets

        self.encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.vocabulary = max(ranks.values()) + 1
        self.width = 2 if self.vocabulary <= 1 << 16 else 4
        self.dtype = np.dtype("<u2" if self.width == 2 else "<u4")
        self.token_bytes = np.zeros(self.vocabulary, np.int64)
        for token, k in ranks.items():
            self.token_bytes[k] = len(token)
        self.hashes, self.at = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.starts, self.ids, self.n_ids = np.zeros(1, np.int64), np.zeros(1 << 16, self.dtype), 0

    @staticmethod
    def load(name: str) -> Bpe:
        if name not in _loaded:
            _loaded[name] = Bpe(tokenizer_path(name))
        return _loaded[name]

    def _learn(self, data: bytes, starts: list[int], ends: list[int]) -> np.ndarray:
        """Encode pieces and append their ids; returns their numbers."""
        encode = self.encoding._encode_single_piece
        got = [encode(data[a:b]) for a, b in zip(starts, ends)]
        flat = np.fromiter((i for x in got for i in x), self.dtype)
        need = self.n_ids + flat.size
        if need > self.ids.size:
            self.ids = np.concatenate([self.ids[: self.n_ids], np.zeros(need - self.n_ids + need // 4, self.dtype)])
        self.ids[self.n_ids : need] = flat
        self.n_ids = need
        k = self.starts.size - 1
        self.starts = np.concatenate([self.starts, self.starts[-1] + np.cumsum([len(x) for x in got])])
        return np.arange(k, k + len(got))

    def encode(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in order, first id of each text (n + 1))."""
        starts, slow = pieces(raw, offsets)
        ends = np.append(starts[1:], raw.size)
        doc = np.searchsorted(offsets, starts, "right") - 1
        if slow.any():
            fast = ~slow[doc]
            starts, ends, doc = starts[fast], ends[fast], doc[fast]
        code, seen = V.factorize(V.span_hashes(raw, starts, ends))
        put = np.searchsorted(self.hashes, seen)
        known = np.zeros(seen.size, bool)
        inside = put < self.hashes.size
        known[inside] = self.hashes[put[inside]] == seen[inside]
        number, kept, new = np.zeros(seen.size, np.int64), (self.starts.size, self.n_ids), np.flatnonzero(~known)
        number[known] = self.at[put[known]]
        # a full cache stays as it is: the pieces that came first are the common ones
        full = self.hashes.size + new.size > CACHE_PIECES or self.n_ids > 8 * CACHE_PIECES
        if new.size:
            where = np.full(seen.size, -1)
            where[code[::-1]] = np.arange(code.size)[::-1]
            new = new[np.argsort(seen[new])]
            number[new] = self._learn(raw.tobytes(), starts[where[new]].tolist(), ends[where[new]].tolist())
            if not full:
                put = np.searchsorted(self.hashes, seen[new])
                self.hashes = np.insert(self.hashes, put, seen[new])
                self.at = np.insert(self.at, put, number[new])
        entry = number[code]
        begin = self.starts[entry]
        size = self.starts[entry + 1] - begin
        total = np.cumsum(size)
        ids = self.ids[np.repeat(begin - total + size, size) + np.arange(int(total[-1]) if total.size else 0)]
        if full:
            self.starts, self.n_ids = self.starts[: kept[0]].copy(), kept[1]
            if self.ids.size > self.n_ids + (1 << 20):
                self.ids = self.ids[: self.n_ids].copy()
        per = np.bincount(doc, weights=size, minlength=slow.size).astype(np.int64)
        if slow.any():
            parts, fast_first = [], np.concatenate([[0], np.cumsum(per)])
            for d in range(slow.size):
                if slow[d]:
                    text = raw[offsets[d] : offsets[d + 1]].tobytes().decode("utf-8", "replace")
                    x = np.array(self.encoding.encode_ordinary(text), self.dtype)
                    per[d] = x.size
                    parts.append(x)
                else:
                    parts.append(ids[fast_first[d] : fast_first[d + 1]])
            ids = np.concatenate(parts)
        return ids, np.concatenate([[0], np.cumsum(per)])


def encode_column(col: pa.Array, name: str):
    """(first row, end row, bytes, offsets, ids, first id of each text) for chunks of a string column."""
    bpe = Bpe.load(name)
    for a, b, raw, offsets in V.chunks(col):
        ids, first = bpe.encode(raw, offsets)
        yield a, b, raw, offsets, ids, first
