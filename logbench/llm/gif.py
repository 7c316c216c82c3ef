"""GIF media columns: LZW coding, palettes, disposal, transparency, timed frames with colour histograms.

A null text counts as empty, and an empty one is stored as 64 zero bytes; repeated rows are stored each, with equal values;
an empty table gives no rows. Texts of any length are stored whole, in frames of FRAME_ROWS rows; of what is drawn only one
canvas is held beside the samples. Null or broken media give a row that says so in frames(), and an error in media_digest().
Only key and text, or key and media, are read, so other columns may have any name.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import map_rows, text_or_empty

WIDTH = 64
#: Rows of a frame at most; a longer payload becomes more frames.
FRAME_ROWS = 1024
DELAY_CS = 10
MAX_CODES = 4096
#: Bins per colour channel.
BINS = 4


class GifError(ValueError):
    """The bytes are no decodable GIF."""


def _widths(min_size: int, count: int) -> np.ndarray:
    """Bits of the t-th code after a clear code: they depend on how many codes came before, not on which."""
    sizes = (1 << min_size) + 1 + np.arange(count)
    bits = np.floor(np.log2(sizes)).astype(np.int64) + 1
    return np.clip(bits, min_size + 1, 12)


_CACHE: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _schedule(min_size: int) -> tuple[np.ndarray, np.ndarray]:
    """Widths and bit offsets of the codes of one segment, for as long as the table can grow."""
    if min_size not in _CACHE:
        w = _widths(min_size, MAX_CODES)
        _CACHE[min_size] = (w, np.concatenate([[0], np.cumsum(w)]))
    return _CACHE[min_size]


def lzw_encode(data: bytes, min_size: int = 8) -> bytes:
    """Greedy LZW with a clear code whenever the table of 4096 codes is full."""
    clear, end = 1 << min_size, (1 << min_size) + 1
    # Codes are held eight bits up, so that a code and the byte after it are one sum.
    codes: list[int] = [clear << 8]
    put = codes.append
    if data:
        known: dict[int, int] = {}
        first, full = (clear + 2) << 8, MAX_CODES << 8
        find, free = known.get, first
        rest = iter(data)
        held = next(rest) << 8
        for byte in rest:
            pair = held + byte
            code = find(pair)
            if code is None:
                put(held)
                known[pair] = free
                free += 256
                held = byte << 8
                if free == full:
                    put(clear << 8)
                    known.clear()
                    free = first
            else:
                held = code
        put(held)
    put(end << 8)
    values = np.array(codes, np.int64) >> 8
    at = np.arange(len(values))
    last_clear = np.maximum.accumulate(np.where(values == clear, at, -1))
    since = np.concatenate([[0], (at - last_clear)[:-1]])
    widths = _schedule(min_size)[0][since]
    offsets = np.concatenate([[0], np.cumsum(widths)])
    byte_at, shifted = offsets[:-1] >> 3, values << (offsets[:-1] & 7)
    total = int(offsets[-1] + 7) >> 3
    packed = sum(np.bincount(byte_at + k, shifted >> (8 * k) & 255, minlength=total + 3) for k in range(3))
    return packed[:total].astype(np.uint8).tobytes()


def lzw_decode(stream: bytes, min_size: int, expected: int) -> bytes:
    """Indices of an LZW stream. Codes between two clear codes are cut out and expanded together."""
    clear, end = 1 << min_size, (1 << min_size) + 1
    widths, offsets = _schedule(min_size)
    bits = np.frombuffer(stream + b"\0\0\0", np.uint8).astype(np.int64)
    limit, at, out = len(stream) * 8, 0, bytearray()
    held: list[np.ndarray] = []
    seen, ended = 0, False
    # A code gives at least one index, so that no more are cut out than are asked for.
    while not ended and at < limit and len(out) + seen < expected:
        if seen + 1 < MAX_CODES:
            w, o = widths[seen:], offsets[seen:-1] - offsets[seen]
        else:
            w, o = np.full(MAX_CODES, 12), np.arange(MAX_CODES) * 12
        fit = int(np.searchsorted(o + w, limit - at, side="right"))
        if not fit:
            break
        pos, w = at + o[:fit], w[:fit]
        index = pos >> 3
        codes = (bits[index] | bits[index + 1] << 8 | bits[index + 2] << 16) >> (pos & 7) & ((1 << w) - 1)
        stops = np.flatnonzero((codes == clear) | (codes == end))
        stop = int(stops[0]) if len(stops) else fit
        held.append(codes[:stop])
        seen += stop
        if stop < fit:
            at = int(pos[stop] + w[stop])
            ended = bool(codes[stop] == end)
            out += _expand(np.concatenate(held), clear, expected - len(out))
            held, seen = [], 0
        else:
            at = int(pos[-1] + w[-1])
    if held:
        out += _expand(np.concatenate(held), clear, expected - len(out))
    if len(out) < expected:
        raise GifError("the stream has too few pixels")
    return bytes(out[:expected])


def _expand(codes: np.ndarray, clear: int, room: int) -> bytes:
    """Indices of the codes after a clear code, as far as the code that fills room.

    An entry of the table is the output of the code that made it and one index more, so every index that is not a code
    itself is a copy of an earlier one: chains of copies are shortened by half at each step until all end at such a code.
    """
    if not len(codes) or room <= 0:
        return b""
    own = np.arange(len(codes))
    entry = np.where(codes < clear, own, codes - clear - 2)
    if ((entry >= own) & (codes >= clear)).any():
        raise GifError("a code comes before its entry")
    sizes, up = np.where(codes < clear, 0, 1), entry
    while (further := sizes[up]).any():
        sizes, up = sizes + further, up[up]
    sizes = sizes + 1
    ends = np.cumsum(sizes)
    most = int(np.searchsorted(ends, room)) + 1
    sizes, ends, entry, codes = sizes[:most], ends[:most], entry[:most], codes[:most]
    starts = ends - sizes
    source = np.arange(ends[-1]) - np.repeat(starts - starts[entry], sizes)
    while not np.array_equal(further := source[source], source):
        source = further
    out = np.zeros(ends[-1], np.uint8)
    plain = codes < clear
    out[starts[plain]] = codes[plain]
    return out[source].tobytes()


@dataclass
class Frame:
    left: int
    top: int
    width: int
    height: int
    indices: bytes
    delay_cs: int = 0
    disposal: int = 0
    transparent: int | None = None
    palette: np.ndarray | None = None
    interlaced: bool = False
    #: RGBA canvas after the frame is drawn, if canvases are kept, and its histogram.
    canvas: np.ndarray | None = None
    colours: np.ndarray | None = None


@dataclass
class Gif:
    width: int
    height: int
    palette: np.ndarray | None
    frames: list[Frame] = field(default_factory=list)


def _blocks(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while data[at]:
        parts.append(data[at + 1 : at + 1 + data[at]])
        at += 1 + data[at]
    return b"".join(parts), at + 1


def _chop(stream: bytes) -> bytes:
    return b"".join(bytes([len(p := stream[k : k + 255])]) + p for k in range(0, len(stream), 255)) + b"\0"


def parse(data: bytes, render: bool = True, canvases: bool = False) -> Gif:
    """Decode a GIF87a or GIF89a. With render, every frame gets the histogram of its canvas after palette, transparency and
    disposal, and with canvases that itself."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise GifError("no GIF header")
    try:
        return _parse(data, render, canvases)
    except (IndexError, struct.error) as e:
        raise GifError("the file ends early") from e


def _palette(data: bytes, at: int, packed: int) -> tuple[np.ndarray | None, int]:
    if not packed & 0x80:
        return None, at
    n = 2 << (packed & 7)
    if len(data) < at + 3 * n:
        raise GifError("the palette ends early")
    return np.frombuffer(data, np.uint8, 3 * n, at).reshape(n, 3), at + 3 * n


def _parse(data: bytes, render: bool, canvases: bool) -> Gif:
    width, height, packed, _, _ = struct.unpack_from("<HHBBB", data, 6)
    palette, at = _palette(data, 13, packed)
    gif = Gif(width, height, palette)
    control: tuple[int, int, int | None] = (0, 0, None)
    canvas = np.zeros((height, width, 4), np.uint8) if render else None
    while data[at] != 0x3B:
        if data[at] == 0x21:
            body, after = _blocks(data, at + 2)
            if data[at + 1] == 0xF9:
                flags, delay, index = struct.unpack_from("<BHB", body)
                control = (flags >> 2 & 7, delay, index if flags & 1 else None)
            at = after
        elif data[at] == 0x2C:
            left, top, w, h, flags = struct.unpack_from("<HHHHB", data, at + 1)
            local, at = _palette(data, at + 10, flags)
            stream, after = _blocks(data, at + 1)
            indices = lzw_decode(stream, data[at], w * h)
            frame = Frame(left, top, w, h, indices, control[1], control[0], control[2], local, bool(flags & 0x40))
            if frame.interlaced:
                rows = np.frombuffer(indices, np.uint8).reshape(h, w)
                order = [r for start, step in ((0, 8), (4, 8), (2, 4), (1, 2)) for r in range(start, h, step)]
                plain = np.empty_like(rows)
                plain[order] = rows
                frame.indices = plain.tobytes()
            if canvas is not None:
                canvas = _draw(gif, frame, canvas)
                frame.colours = histogram(frame.canvas)
                if not canvases:
                    frame.canvas = None
            gif.frames.append(frame)
            control, at = (0, 0, None), after
        else:
            raise GifError(f"unknown block {data[at]}")
    return gif


def _draw(gif: Gif, frame: Frame, canvas: np.ndarray) -> np.ndarray:
    """Draw a frame; return the canvas that the next frame starts from."""
    colours = frame.palette if frame.palette is not None else gif.palette
    if colours is None:
        raise GifError("no palette")
    before = canvas
    rgba = np.zeros((256, 4), np.uint8)
    rgba[: len(colours), :3], rgba[: len(colours), 3] = colours, 255
    box = (slice(frame.top, min(frame.top + frame.height, gif.height)), slice(frame.left, min(frame.left + frame.width, gif.width)))
    cells = np.frombuffer(frame.indices, np.uint8).reshape(frame.height, frame.width)[: box[0].stop - frame.top, : box[1].stop - frame.left]
    shown = canvas.copy()
    drawn = rgba[cells]
    if frame.transparent is None:
        shown[box] = drawn
    else:
        keep = cells == frame.transparent
        drawn[keep] = shown[box][keep]
        shown[box] = drawn
    frame.canvas = shown
    if frame.disposal == 2:
        rest = shown.copy()
        rest[box] = 0
        return rest
    return before if frame.disposal == 3 else shown


def histogram(canvas: np.ndarray) -> np.ndarray:
    """Counts of opaque pixels in BINS x BINS x BINS cells of RGB."""
    flat = canvas.reshape(-1, 4)
    if not len(flat):
        return np.zeros(BINS**3, np.int64)
    shift = 8 - BINS.bit_length() + 1
    r, g, b = (flat[:, k].astype(np.int64) >> shift for k in range(3))
    return np.bincount(((r * BINS + g) * BINS + b)[flat[:, 3] > 0], minlength=BINS**3)


def encode_gray(samples: bytes, width: int = WIDTH, frame_rows: int = FRAME_ROWS, delay_cs: int = DELAY_CS) -> bytes:
    """Store 8-bit samples without loss: rows of width pixels with a grey palette, frame_rows rows a frame."""
    if not samples or len(samples) % width:
        raise ValueError("samples must fill whole rows")
    rows = len(samples) // width
    out = [b"GIF89a", struct.pack("<HHBBB", width, min(rows, frame_rows), 0xF7, 0, 0), np.repeat(np.arange(256, dtype=np.uint8), 3).tobytes()]
    for top in range(0, rows, frame_rows):
        h = min(frame_rows, rows - top)
        piece = samples[top * width : (top + h) * width]
        out += [b"\x21\xf9\x04", struct.pack("<BHB", 1 << 2, delay_cs, 0), b"\0", b"\x2c", struct.pack("<HHHHB", 0, 0, width, h, 0), b"\x08", _chop(lzw_encode(piece))]
    return b"".join(out) + b"\x3b"


def pad64(payload: bytes) -> bytes:
    return payload + b"\0" * (-len(payload) % 64 or 64 * (not payload))


def frames(gifs: DataFrame, media: str = "media", key: str = "doc_id") -> DataFrame:
    """One row per frame of each GIF: position, size, timing, disposal and the histogram of its rendered canvas.

    Null or undecodable media give one row with frame null and the reason in error. Other columns are dropped.
    """

    def make():
        def work(rows):
            for key_value, data in rows:
                try:
                    if data is None:
                        raise GifError("null")
                    gif, start = parse(bytes(data)), 0
                except GifError as e:
                    yield (key_value, None, None, None, None, None, None, None, None, str(e))
                    continue
                for n, f in enumerate(gif.frames):
                    yield (key_value, n, start * 10, f.delay_cs * 10, f.left, f.top, f.width, f.height, f.colours.tolist(), None)
                    start += f.delay_cs

        return work

    ddl = "id long, frame int, start_ms int, delay_ms int, left int, top int, width int, height int, histogram array<long>, error string"
    return map_rows(gifs.select(F.col(key).cast("long"), media), make, ddl).withColumnRenamed("id", key)


def store_texts(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Texts as GIFs: key, n_bytes, media. A null text counts as empty; an empty one becomes 64 zero bytes."""

    def make():
        def work(rows):
            for key_value, words in rows:
                raw = words.encode()
                yield key_value, len(raw), encode_gray(pad64(raw))

        return work

    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), make, f"{key} long, n_bytes long, media binary")


def media_digest(stored: DataFrame, key: str = "doc_id") -> DataFrame:
    """Read stored GIFs back: digests of payload and media, and a feature string of frames, timing and colours."""

    def make():
        def work(rows):
            for key_value, n_bytes, media in rows:
                media = bytes(media)
                gif = parse(media)
                payload = b"".join(f.indices for f in gif.frames)
                colours = sum(f.colours for f in gif.frames)
                feature = f"{gif.width}x{gif.height};frames={len(gif.frames)};ms={sum(f.delay_cs for f in gif.frames) * 10};hist=" + ",".join(f"{k}:{n}" for k, n in enumerate(colours.tolist()) if n)
                yield key_value, n_bytes, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature

        return work

    ddl = f"{key} long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_rows(stored.select(key, "n_bytes", "media"), make, ddl)
