"""GIF media columns: LZW code streams decoded, palettes, disposal and transparency applied, timed frames with colour
histograms; and texts carried losslessly as GIF samples.

Both ways are true variable-width LZW, by arrays. The writer codes many frames in step, a sample of each at a time; its table
of phrases is hashed without a second try, so it may miss a phrase and write a shorter one, which any reader takes. The reader
knows of each code where the phrase it stands for was first written, and follows those places back to literals by doubling. The
width of a code depends only on how many codes stand between it and the last clear code.

Defined cases: null and empty texts become one row of zero bytes; a payload longer than a frame's rows goes on in further
frames; a truncated or damaged file gives the frames before the damage, and a null medium no frames; an empty table gives an
empty table; equal texts give equal files.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

#: Width of a text's frames, and the most rows of one frame.
WIDTH, MOST_ROWS = 64, 32
#: Frames that are coded in step; slots of a frame's table of phrases, a power of two.
IN_STEP, SLOTS = 2048, 4096
#: Codes are at most this wide.
WIDEST = 12
#: Characters of the texts that are coded together.
AT_ONCE = 8_000_000
GREY = bytes(v for i in range(256) for v in (i, i, i))
HIST = 16


@dataclass
class Frame:
    number: int
    delay_ms: int
    rgb: np.ndarray  # rows x columns x 3, the canvas after this frame
    index: np.ndarray  # the frame's own samples
    histogram: np.ndarray  # HIST bins for each of the three channels


def _blocks(data: bytes) -> bytes:
    whole = len(data) // 255 * 255
    a = np.frombuffer(data[:whole], np.uint8).reshape(-1, 255)
    head = np.concatenate([np.full((len(a), 1), 255, np.uint8), a], axis=1).tobytes()
    rest = data[whole:]
    return head + (bytes([len(rest)]) + rest if rest else b"") + b"\0"


def widths(bits: int) -> np.ndarray:
    """Bits of the codes behind a clear code, up to the one by which the table is full; all later ones are as wide as that."""
    first = (1 << bits) + 2
    entries = np.arange(first - 1, (1 << WIDEST))  # the highest entry when a code is written
    return np.maximum(bits + 1, np.floor(np.log2(entries)).astype(np.int64) + 1)


_WIDTHS = {b: widths(b) for b in range(1, 9)}


def lzw_encode(samples: bytes, bits: int = 8) -> bytes:
    return lzw_encode_many([samples], bits)[0]


def lzw_encode_many(frames: list[bytes], bits: int = 8) -> list[bytes]:
    """Variable-width LZW streams of frames' samples. A table that is full stays as it is."""
    out: list[bytes] = [b""] * len(frames)
    order = sorted(range(len(frames)), key=lambda i: -len(frames[i]))
    for lo in range(0, len(order), IN_STEP):
        some = order[lo : lo + IN_STEP]
        for i, stream in zip(some, _in_step([frames[i] for i in some], bits), strict=True):
            out[i] = stream
    return out


def _in_step(frames: list[bytes], bits: int) -> list[bytes]:
    """Streams of frames in order of falling length."""
    clear, end, full = 1 << bits, (1 << bits) + 1, 1 << WIDEST
    sizes = np.array([len(f) for f in frames], np.int64)
    d, longest = len(frames), int(sizes[0])
    xs = np.frombuffer(b"".join(f.ljust(longest, b"\0") for f in frames), np.uint8).reshape(d, longest).T.astype(np.int64)
    live = np.searchsorted(-sizes, -np.arange(longest), side="left")  # frames longer than t
    keys, codes_of = np.full(d * SLOTS, -1, np.int32), np.zeros(d * SLOTS, np.int16)
    base = np.arange(d, dtype=np.int64) * SLOTS
    codes, n = np.full((d, longest + 2), clear, np.int64), np.ones(d, np.int64)
    word = xs[0].copy() if longest else np.zeros(d, np.int64)
    for t in range(1, longest):
        a = int(live[t])
        x, w = xs[t, :a], word[:a]
        k = w << 8 | x
        slot = base[:a] + ((k * 0x9E3779B1 >> 13) & (SLOTS - 1))
        known = keys[slot] == k
        new = np.flatnonzero(~known)
        if len(new):
            at = n[new]
            codes[new, at] = w[new]
            n[new] = at + 1
            entry = end + at  # the n-th code behind the clear code makes this entry
            room = entry < full
            new, entry = new[room], entry[room]
            keys[slot[new]] = k[new]
            codes_of[slot[new]] = entry
        word[:a] = np.where(known, codes_of[slot], x)
    some = np.flatnonzero(sizes > 0)
    codes[some, n[some]] = word[some]
    n[some] += 1
    codes[np.arange(d), n] = end
    n += 1
    by = _WIDTHS[bits]
    w = np.append(bits + 1, np.append(by, np.full(max(0, longest + 2 - len(by)), WIDEST)))
    used = np.arange(longest + 2) < n[:, None]
    return _packed(codes[used].astype(np.uint32), np.broadcast_to(w[: longest + 2], used.shape)[used], n)


def _packed(codes: np.ndarray, w: np.ndarray, n: np.ndarray) -> list[bytes]:
    """Streams of n codes each, of the widths given, low bits first. No two codes share a bit, so sums of bytes put them together."""
    ends = np.cumsum(w)
    last = np.cumsum(n) - 1
    bits = np.diff(ends[last], prepend=0)
    size = (bits + 7) // 8
    start = np.cumsum(size) - size  # streams begin at whole bytes
    at = ends - w + np.repeat(start * 8 - (np.cumsum(bits) - bits), n)
    v = codes << (at & 7).astype(np.uint32)
    place, total = at >> 3, int(size.sum())
    out = np.zeros(total + 3, np.float64)
    for k in range(3):
        out[k : k + total] += np.bincount(place, (v >> np.uint32(8 * k)) & np.uint32(255), total)
    whole = out[:total].astype(np.uint8).tobytes()
    return [whole[a : a + b] for a, b in zip(start.tolist(), size.tolist(), strict=True)]


def _taken(data: np.ndarray, at: int, w: np.ndarray) -> np.ndarray:
    """As many codes of the widths given as stand whole in data from bit at on. data has three bytes to spare."""
    ends = at + np.cumsum(w)
    n = int(np.searchsorted(ends, (len(data) - 3) * 8, side="right"))
    w = w[:n]
    starts = ends[:n] - w
    wide = data.astype(np.uint32)
    three = wide[:-2] | wide[1:-1] << np.uint32(8) | wide[2:] << np.uint32(16)
    return (three[starts >> 3] >> (starts & 7).astype(np.uint32)) & ((1 << w) - 1).astype(np.uint32)


def lzw_decode(data: bytes, bits: int, want: int) -> np.ndarray:
    """At most want samples of a code stream; a damaged stream ends early."""
    clear, end = 1 << bits, (1 << bits) + 1
    raw = np.frombuffer(data + b"\0\0\0", np.uint8)
    by = _WIDTHS[bits]
    more = np.full(len(by), WIDEST, np.int64)
    by = by[: len(data) * 8 // (bits + 1) + 1]
    out, run, size, at, w = [], [], 0, 0, by
    if (_taken(raw, 0, by[:1]) == clear).all():
        at = bits + 1
    while True:
        codes = _taken(raw, at, w)
        stop = np.flatnonzero((codes == clear) | (codes == end))
        upto = int(stop[0]) if len(stop) else len(codes)
        at += int(w[: upto + 1].sum())  # the code that stops is read as well
        run.append(codes[:upto])
        if upto == len(codes) == len(w):
            w = more  # a full table that goes on
            continue
        got, sound = _phrases((run[0] if len(run) == 1 else np.concatenate(run)).astype(np.int64), clear)
        out.append(got)
        size += len(got)
        if not sound or size >= want or upto == len(codes) or codes[upto] == end:
            return np.concatenate(out)[:want]
        run, w = [], by


def _phrases(codes: np.ndarray, clear: int) -> tuple[np.ndarray, bool]:
    """The samples of the codes between two clear codes, and whether all codes were sound.

    Entry i is made behind code i: that code's phrase and the first sample of the next one, so it stands in the samples
    where code i begins.
    """
    place = np.arange(len(codes))
    made = codes - (clear + 2)
    plain = codes < clear
    wrong = np.flatnonzero(~plain & (made >= place))
    sound = not len(wrong)
    if not sound:
        codes, made, plain, place = (x[: wrong[0]] for x in (codes, made, plain, place))
    up, longer = np.where(plain, place, made), np.where(plain, 0, 1)
    while not plain[up].all():
        longer, up = longer + longer[up], up[up]
    length = longer + 1
    start = np.cumsum(length) - length
    # each sample's place in an earlier phrase, until a literal is met
    back = np.arange(int(length.sum())) - np.repeat(np.where(plain, 0, start - start[np.where(plain, 0, made)]), length)
    literal = np.zeros(len(back), np.uint8)
    literal[start[plain]] = codes[plain]
    while True:
        further = back[back]
        if np.array_equal(further, back):
            return literal[back], sound
        back = further


@dataclass
class Drawn:
    """A frame to be written: its samples (rows x columns), place, time, disposal, transparent sample and own palette."""

    index: np.ndarray
    x: int = 0
    y: int = 0
    delay_cs: int = 4
    disposal: int = 1
    clear: int | None = None
    palette: bytes | None = None
    interlaced: bool = False


def _passes(rows: int) -> list[int]:
    """The order in which an interlaced frame's rows stand in its stream."""
    return [r for start, step in ((0, 8), (4, 8), (2, 4), (1, 2)) for r in range(start, rows, step)]


def encode(frames: list[np.ndarray | Drawn], palette: bytes = GREY) -> bytes:
    return encode_many([frames], palette)[0]


def encode_many(files: list[list[np.ndarray | Drawn]], palette: bytes = GREY) -> list[bytes]:
    """Files of eight-bit index frames; all their frames are coded together."""
    files = [[f if isinstance(f, Drawn) else Drawn(f) for f in frames] for frames in files]
    streams = iter(lzw_encode_many([(f.index[_passes(f.index.shape[0])] if f.interlaced else f.index).tobytes() for frames in files for f in frames]))
    return [_file(frames, streams, palette) for frames in files]


def _file(drawn: list[Drawn], streams: Iterator[bytes], palette: bytes) -> bytes:
    """One file; the canvas fits all frames."""
    h, w = max(f.y + f.index.shape[0] for f in drawn), max(f.x + f.index.shape[1] for f in drawn)
    out = [b"GIF89a", struct.pack("<HHBBB", w, h, 0xF7, 0, 0), palette]
    for f in drawn:
        out.append(b"\x21\xf9\x04" + struct.pack("<BHB", f.disposal << 2 | (f.clear is not None), f.delay_cs, f.clear or 0) + b"\0")
        how = (0x87 if f.palette else 0) | (0x40 if f.interlaced else 0)
        out.append(b"\x2c" + struct.pack("<HHHHB", f.x, f.y, f.index.shape[1], f.index.shape[0], how) + (f.palette or b"") + b"\x08")
        out.append(_blocks(next(streams)))
    return b"".join([*out, b"\x3b"])


def decode(data: bytes | None) -> list[Frame]:
    """All frames of a file, drawn in turn on its canvas."""
    out: list[Frame] = []
    if not data or data[:6] not in (b"GIF87a", b"GIF89a") or len(data) < 13:
        return out
    try:
        _read(data, out)
    except (IndexError, struct.error, ValueError):
        pass  # damaged: what stands before it counts
    return out


def _palette(data: bytes, at: int, flags: int) -> tuple[np.ndarray, int]:
    n = 3 * (2 << (flags & 7))
    table = np.zeros((256, 3), np.uint8)
    table[: n // 3] = np.frombuffer(data, np.uint8, n, at).reshape(-1, 3)
    return table, at + n


def _chunks(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while data[at]:
        parts.append(data[at + 1 : at + 1 + data[at]])
        at += 1 + data[at]
    return b"".join(parts), at + 1


def _read(data: bytes, out: list[Frame]) -> None:
    w, h, flags, _back, _ = struct.unpack_from("<HHBBB", data, 6)
    at, shared = 13, None
    if flags & 0x80:
        shared, at = _palette(data, at, flags)
    canvas = np.zeros((h, w, 3), np.uint8)
    delay = disposal = 0
    clear = None
    while True:
        kind = data[at]
        if kind == 0x3B:
            return
        if kind == 0x21:
            label = data[at + 1]
            body, at = _chunks(data, at + 2)
            if label == 0xF9:
                how, delay, seen = struct.unpack_from("<BHB", body)
                disposal, clear = how >> 2 & 7, seen if how & 1 else None
            continue
        if kind != 0x2C:
            raise ValueError("no block")
        x, y, fw, fh, how = struct.unpack_from("<HHHHB", data, at + 1)
        at += 10
        colours = shared
        if how & 0x80:
            colours, at = _palette(data, at, how)
        bits = data[at]
        body, at = _chunks(data, at + 1)
        if not 1 <= bits <= 8:
            raise ValueError("code size")
        got = lzw_decode(body, bits, fw * fh)
        index = np.zeros(fw * fh, np.uint8)
        index[: len(got)] = got
        index = index.reshape(fh, fw)
        if how & 0x40:  # rows come in four passes
            straight = np.empty_like(index)
            straight[_passes(fh)] = index
            index = straight
        before = canvas.copy() if disposal == 3 else None
        seen = index[: max(0, h - y), : max(0, w - x)]
        part = canvas[y : y + seen.shape[0], x : x + seen.shape[1]]
        drawn = (colours if colours is not None else np.zeros((256, 3), np.uint8))[seen]
        if clear is None:
            part[:] = drawn
        else:
            np.copyto(part, drawn, where=(seen != clear)[..., None])
        bins = np.stack([np.bincount(canvas[..., c].ravel() >> 4, minlength=HIST) for c in range(3)])
        out.append(Frame(len(out), delay * 10, canvas.copy(), index, bins))
        if disposal == 2:
            part[:] = 0
        elif disposal == 3:
            canvas = before
        delay = disposal = 0
        clear = None


def frames(media: DataFrame, id_col: str, data_col: str) -> DataFrame:
    """A row a frame: id, frame number, start and delay in ms, width, height, RGB bytes, histogram columns."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for i, raw in zip(b["media_id"], b["data"], strict=True):
                start, rows = 0, []
                for f in decode(bytes(raw) if raw is not None else None):
                    rows.append((i, f.number, start, f.delay_ms, f.rgb.shape[1], f.rgb.shape[0], f.rgb.tobytes(), *f.histogram.tolist()))
                    start += f.delay_ms
                yield pd.DataFrame(rows, columns=["media_id", "frame_no", "start_ms", "delay_ms", "width", "height", "rgb", "hist_r", "hist_g", "hist_b"])

    d = media.selectExpr(f"cast(`{id_col}` as bigint) as media_id", f"`{data_col}` as data")
    return d.mapInPandas(run, "media_id long, frame_no int, start_ms long, delay_ms int, width int, height int, rgb binary, hist_r array<long>, hist_g array<long>, hist_b array<long>")


#: Rows of an animation's frame.
FRAME_ROWS = 16


def _bounded(b: pd.DataFrame) -> Iterator[pd.DataFrame]:
    """A batch's rows in parts of some AT_ONCE characters."""
    sizes = b["text"].map(lambda t: len(t) if isinstance(t, str) else 0).to_numpy(np.int64)
    cut = np.flatnonzero(np.diff(np.cumsum(sizes) // AT_ONCE)) + 1
    for lo, hi in zip([0, *cut], [*cut, len(b)], strict=True):
        yield b.iloc[lo:hi]


def animation(text: str | None) -> list[Drawn]:
    """A text as a moving picture: a frame for every FRAME_ROWS x WIDTH bytes, blanks transparent, the disposal rules, places,
    own palettes and row orders in turn."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    size = WIDTH * FRAME_ROWS
    drawn = []
    for k in range(max(1, -(-len(raw) // size))):
        part = raw[k * size : (k + 1) * size]
        index = np.frombuffer(part.ljust(max(1, -(-len(part) // WIDTH)) * WIDTH, b"\0"), np.uint8).reshape(-1, WIDTH)
        turned = bytes(v for i in range(256) for v in ((i * (k % 5 + 1)) % 256, 255 - i, (i + 16 * k) % 256))
        drawn.append(Drawn(index, k % 3, k % 2, 2 + k % 7, k % 4, 32, turned if k % 2 else None, k % 5 == 4))
    return drawn


def text_frames(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """The frames of each text's animation, stored as GIF and decoded again."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for part in _bounded(b):
                yield pd.DataFrame({"doc_id": part["doc_id"], "media": encode_many([animation(t if isinstance(t, str) else None) for t in part["text"]])})

    d = docs.selectExpr(f"cast(`{id_col}` as bigint) as doc_id", f"`{text}` as text")
    return frames(d.mapInPandas(run, "doc_id long, media binary"), "doc_id", "media").withColumnRenamed("media_id", "doc_id")


def text_media(texts: list[str | None]) -> list[tuple[int, bytes, bytes]]:
    """Of each text: its bytes, its padded payload and the file that carries it."""
    raws = [t.encode("utf-8", "surrogatepass") if isinstance(t, str) else b"" for t in texts]
    payloads = [r.ljust(max(WIDTH, -(-len(r) // WIDTH) * WIDTH), b"\0") for r in raws]
    rows = [np.frombuffer(p, np.uint8).reshape(-1, WIDTH) for p in payloads]
    files = encode_many([[r[i : i + MOST_ROWS] for i in range(0, len(r), MOST_ROWS)] for r in rows])
    return list(zip(map(len, raws), payloads, files, strict=True))


def read_payload(media: bytes) -> tuple[bytes, list[Frame]]:
    """What a text's file holds: with the grey palette a pixel's red is its sample."""
    got = decode(media)
    parts = [f.rgb[: f.index.shape[0], :, 0].tobytes() for f in got]
    return b"".join(parts), got


def media_report(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Store each text as a GIF, read it back and describe it."""

    def one(n, media):
        back, got = read_payload(media)
        bins = sum(np.bincount(f.index.ravel() >> 4, minlength=HIST) for f in got)
        feature = f"frames={len(got)};ms={sum(f.delay_ms for f in got)};hist=" + "-".join(map(str, bins.tolist()))
        return n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for part in _bounded(b):
                out = pd.DataFrame([one(n, media) for n, _, media in text_media(part["text"].tolist())], columns=["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])
                out.insert(0, "doc_id", part["doc_id"].to_numpy())
                yield out

    d = docs.selectExpr(f"cast(`{id_col}` as bigint) as doc_id", f"`{text}` as text")
    return d.mapInPandas(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
