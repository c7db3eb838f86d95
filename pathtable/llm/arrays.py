"""Arrays of whole numbers as bytes, and grouping of 64-bit keys by one sort."""

from __future__ import annotations

import numpy as np


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of whole numbers by planes of bytes, compressed; planes of zeros cost next to nothing."""
    import zstandard

    head = np.array([len(arrays), *(x for a in arrays for x in (len(a), a.itemsize))], "<u4").tobytes()
    return zstandard.ZstdCompressor(level=1).compress(head + b"".join(a.view(np.uint8).reshape(len(a), a.itemsize).T.tobytes() for a in arrays))


def unpack(data: bytes) -> list[np.ndarray]:
    import zstandard

    raw = zstandard.ZstdDecompressor().decompress(data)
    k = int(np.frombuffer(raw, "<u4", 1)[0])
    sizes = np.frombuffer(raw, "<u4", 2 * k, 4).astype(np.int64)
    out, at = [], 4 + 8 * k
    for n, item in sizes.reshape(k, 2).tolist():
        out.append(np.ascontiguousarray(np.frombuffer(raw, np.uint8, n * item, at).reshape(item, n).T).view(f"<u{item}")[:, 0] if n else np.zeros(0, f"<u{item}"))
        at += n * item
    return out


def grouped(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, number of the distinct key by place in that order). The place rides in the key's low bits, so that one plain sort
    does; where two keys differ in those bits only, they are sorted by themselves."""
    n = len(keys)
    low = np.uint64(max(1, n - 1).bit_length())
    packed = (keys >> low << low) | np.arange(n, dtype=np.uint64)
    packed.sort()
    order = (packed & ((np.uint64(1) << low) - np.uint64(1))).astype(np.int64)
    k = keys[order]
    wrong = np.flatnonzero(k[1:] < k[:-1])
    if len(wrong):
        run = np.cumsum(np.append(0, np.diff(k >> low) != 0))
        some = np.zeros(run[-1] + 1, bool)
        some[run[wrong]] = True
        at = np.flatnonzero(some[run])
        order[at] = order[at][np.lexsort((k[at], run[at]))]
        k = keys[order]
    return order, np.cumsum(np.append(0, k[1:] != k[:-1])) if n else np.zeros(0, np.int64)


def widest(x: np.ndarray) -> np.ndarray:
    top = int(x.max(initial=0))
    return x.astype(np.uint8 if top < 256 else np.uint16 if top < 65536 else np.uint32 if top < 1 << 32 else np.uint64)


def distinct_of(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of sorted parts, and the number among them of each value of each part."""
    every = np.concatenate(parts)
    order, number = grouped(every)
    out = np.empty(len(every), np.int64)
    out[order] = number
    return every[order][np.append(True, np.diff(number) > 0)[: len(every)]], out
