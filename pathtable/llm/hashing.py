"""64-bit hashes of words and of word shingles, by arrays over many texts at once. A-Z count as a-z; blanks are the six ASCII ones."""

from __future__ import annotations

import hashlib

import numpy as np

#: Odd multipliers, fixed by their seed.
MIX = np.random.default_rng(20250101).integers(1, 2**63, 16, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_BLANK = np.zeros(256, bool)
_BLANK[[32, 9, 10, 11, 12, 13]] = True
#: Masks of the first n bytes of eight.
_FIRST = np.array([(1 << (8 * n)) - 1 for n in range(9)], np.uint64)
#: Bytes hashed at once; a word longer than LONG is hashed by itself.
AT_ONCE, LONG = 2_000_000, 64


def mixed(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0x7FB5D329728EA185)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x81DADEF4BC2DD44D)
    return h ^ (h >> np.uint64(33))


def utf8(text: str | bytes | None) -> bytes:
    return text if isinstance(text, bytes) else text.encode("utf-8", "surrogatepass") if isinstance(text, str) else b""


def _block(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first place of each word: eight bytes at a time, for all words that have so many."""
    raw = b" " + raw.lower() + b" " * 8
    blank = _BLANK[np.frombuffer(raw, np.uint8)]
    edge = np.flatnonzero(blank[1:] != blank[:-1]) + 1
    start, stop = edge[0::2], edge[1::2]
    size = stop - start
    eight = np.ndarray(len(raw) - 7, "<u8", raw, 0, (1,))
    h = mixed((eight[start] & _FIRST[np.minimum(size, 8)]) * MIX[0] + size.astype(np.uint64) * MIX[1])
    more, k = np.flatnonzero((size > 8) & (size <= LONG)), 8
    while len(more):
        h[more] = mixed(h[more] * MIX[2] + (eight[start[more] + k] & _FIRST[np.minimum(size[more] - k, 8)]))
        k += 8
        more = more[size[more] > k]
    for i in np.flatnonzero(size > LONG):
        h[i] = int.from_bytes(hashlib.blake2b(raw[start[i] : stop[i]], digest_size=8).digest(), "little")
    return h, start - 1


def word_hashes(texts: list[str | bytes | None]) -> list[np.ndarray]:
    """The hashes of each text's words in order."""
    out: list[np.ndarray] = []
    group: list[bytes] = []
    held = 0
    for t in [*texts, False]:
        raw = b"" if t is False else utf8(t)
        if t is False or held + len(raw) > AT_ONCE and group:
            if group:
                h, at = _block(b" ".join(group))
                ends = np.cumsum([len(r) + 1 for r in group])
                out += np.split(h, np.searchsorted(at, ends[:-1]))
            group, held = [], 0
        group.append(raw)
        held += len(raw) + 1
    return out


def shingle_hashes(w: np.ndarray, k: int) -> np.ndarray:
    """A hash of each run of k words."""
    n = len(w) - k + 1
    h = w[:n] * MIX[4] + np.uint64(k)
    for j in range(1, k):
        h += w[j : j + n] * MIX[4 + j]
    return mixed(h)


def distinct(h: np.ndarray) -> np.ndarray:
    """Sorted, each once."""
    h = np.sort(h)
    return h[np.append(True, h[1:] != h[:-1])] if len(h) else h


def shingle_sets(texts: list[str | bytes | None], k: int) -> list[np.ndarray]:
    """The sorted distinct hashes of each text's runs of k words; with fewer words the whole sequence is the one run."""
    return [distinct(shingle_hashes(w, k)) if len(w) >= k else shingle_hashes(w, len(w)) if len(w) else w for w in word_hashes(texts)]
