"""Word shingles of whole texts as 64-bit hashes, and SuperMinHash signatures, vectorised over many texts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Words end at the six ASCII white-space bytes; only A-Z are lower-cased.
SPACES = b" \t\n\x0b\x0c\r"
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
BLOCK = 1 << 20  # bytes hashed at once; bounds memory whatever the text's length

_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[list(SPACES)] = True
#: Letters, digits and all bytes of other scripts make words; punctuation ends them.
LETTERS_ONLY = np.array([not (chr(b).isalnum() or b >= 128) for b in range(256)])
_BASE = 0x9E3779B97F4A7C15  # odd, so that it has an inverse modulo 2**64
_tables: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """The splitmix64 finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _tables.get("up")
    if have is None or len(have) < n:
        n = max(n, BLOCK + 1024)
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            t = np.full(n, base, np.uint64)
            t[0] = 1
            _tables[name] = np.cumprod(t, dtype=np.uint64)
        _tables["byte"] = mix(np.frombuffer(LOWER, np.uint8).astype(np.uint64) * np.uint64(0xD1342543DE82EF95) + np.uint64(1))
    return _tables["up"], _tables["down"]


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column, and where each text begins, with the end; nulls are empty. Nothing is copied."""
    column = column.fill_null("") if column.null_count else column
    _, offsets, data = column.buffers()
    wide = np.int64 if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type) else np.int32
    at = np.frombuffer(offsets, wide)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)), at


def blocks(at: np.ndarray, limit: int = BLOCK) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``limit`` bytes together; a longer text stands alone."""
    begin, n = 0, len(at) - 1
    while begin < n:
        end = max(begin + 1, int(np.searchsorted(at, at[begin] + limit, side="right")) - 1)
        yield begin, min(end, n)
        begin = end


def ranges(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """All numbers from each start on, so many as each length says."""
    end = np.cumsum(length)
    return np.arange(end[-1] if len(end) else 0) + np.repeat(start - end + length, length)


def word_hashes(data: np.ndarray, at: np.ndarray, breaks: np.ndarray = _IS_SPACE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words in order, and offsets: text i has the words ``offsets[i]:offsets[i + 1]``.

    ``data`` and ``at`` are those of ``utf8``, or a range of texts of it. ``breaks`` marks the bytes that end words;
    white space is always among them. Long texts are hashed in blocks that end between words.
    """
    first, last = int(at[0]), int(at[-1])
    inside = at[(at > first) & (at < last)]
    hashes, starts, lo = [], [], first
    while lo < last:
        hi = min(lo + BLOCK + (last - first <= 2 * BLOCK) * BLOCK, last)
        while hi < last and not breaks[data[hi]] and not breaks[data[hi - 1]]:  # a word never straddles two blocks
            hi += 1
        b = data[lo:hi]
        up, down = _powers(len(b) + 1)
        edge = np.ones(len(b) + 1, bool)  # whether a text or a break stands before each byte
        gap = breaks[b]
        edge[1:-1] = gap[:-1]
        cut = inside[(inside > lo) & (inside < hi)] - lo
        edge[cut] = True
        start = np.flatnonzero(edge[:-1] & ~gap)
        edge[1:-1] = gap[1:]
        edge[cut] = True
        end = np.flatnonzero(edge[1:] & ~gap) + 1
        prefix = np.zeros(len(b) + 1, np.uint64)
        np.cumsum(_tables["byte"][b] * up[: len(b)], out=prefix[1:])
        hashes.append(mix((prefix[end] - prefix[start]) * down[start]))
        starts.append(start + lo)
        lo = hi
    h = np.concatenate(hashes) if hashes else np.empty(0, np.uint64)
    s = np.concatenate(starts) if starts else np.empty(0, np.int64)
    return h, np.searchsorted(s, at)


def shingle_sets(data: np.ndarray, at: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct ``width``-word shingles of each text; fewer words: the whole sequence as one; none: empty."""
    words, to = word_hashes(data, at)
    sets = []
    for i in range(len(at) - 1):
        w = words[to[i] : to[i + 1]]
        if not len(w):
            sets.append(w)
            continue
        n = max(1, len(w) - width + 1)
        s = np.full(n, min(width, len(w)), np.uint64)
        for k in range(min(width, len(w))):
            s = mix(s * np.uint64(_BASE) + w[k : k + n])
        s.sort()
        sets.append(s[np.concatenate(([True], s[1:] != s[:-1]))])
    offsets = np.concatenate(([0], np.cumsum([len(s) for s in sets]))).astype(np.int64)
    return (np.concatenate(sets) if sets else np.empty(0, np.uint64)), offsets


def super_minhash(elements: np.ndarray, offsets: np.ndarray, m: int) -> np.ndarray:
    """SuperMinHash signatures, one row of ``m`` 32-bit values for each set.

    Each element walks a random permutation of the m slots. Its j-th visit offers rank j plus a fraction, so a slot
    prefers elements that reach it early and no two visits of one element compete for a slot. A set stops as soon as
    all its slots hold ranks below j: later visits can't win. All sets of a block take step j together.
    """
    n = len(offsets) - 1
    sizes = np.diff(offsets)
    h = np.full((n, m), 0xFFFFFFFF, np.uint32)
    flat = h.reshape(-1)
    row = np.repeat(np.arange(n), sizes)
    seed = elements
    perm = None
    for j in range(m):
        if j:
            # sets still open: some slot holds a rank of j or more
            open_ = (h.max(axis=1) >= np.uint32(j << 24)) & (sizes > 0)
            stay = open_[row]
            if not stay.all():
                row, seed = row[stay], seed[stay]
                perm = perm[stay] if perm is not None else None
            if not len(row):
                break
            if perm is None:
                perm = np.tile(np.arange(m, dtype=np.uint8 if m <= 256 else np.uint16), (len(row), 1))
                k = (first >> np.uint64(32))[stay] % np.uint64(m)
                line = np.arange(len(row))
                perm[line, 0], perm[line, k] = k, 0
        r = mix(seed + np.uint64((j + 1) * 0xA0761D6478BD642F & 0xFFFFFFFFFFFFFFFF))
        value = (r & np.uint64(0xFFFFFF)).astype(np.uint32) | np.uint32(j << 24)
        if j == 0:
            first = r
            slot = (r >> np.uint64(32)) % np.uint64(m)
        else:
            line = np.arange(len(row))
            k = np.uint64(j) + (r >> np.uint64(32)) % np.uint64(m - j)
            slot = perm[line, k]
            perm[line, k] = perm[line, j]
            perm[line, j] = slot
        np.minimum.at(flat, row * m + slot.astype(np.int64), value)
    return h


def band_keys(signatures: np.ndarray, rows: int) -> np.ndarray:
    """One 64-bit key for each band of ``rows`` values; the band's number is part of the key."""
    n, m = signatures.shape
    bands = m // rows
    parts = signatures[:, : bands * rows].reshape(n, bands, rows).astype(np.uint64)
    key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), (n, bands)).copy()
    for k in range(rows):
        key = mix(key * np.uint64(_BASE) + parts[:, :, k])
    return key.view(np.int64)
