"""GIF media: an own encoder and decoder (LZW code streams, palettes, disposal, transparency, interlacing)
and a table of timed frames with colour-histogram columns.

Codes are read and written in runs between two clear codes: within such a run a code's width
depends only on its place, so all codes of the run are (un)packed with array operations and
only the string table is walked code by code.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textvec import utf8

WIDTH, FRAME_ROWS, DELAY_MS = 64, 1024, 100
#: Levels of each channel in a colour histogram (their cube is the number of bins).
LEVELS = 4
#: Most pixels of an image or a screen that a task is to hold.
MOST_PIXELS = 1 << 26
#: Bit of a row's start and step in the four passes of an interlaced image; fixed values.
PASSES = ((0, 8), (4, 8), (2, 4), (1, 2))


class BadGif(ValueError):
    """The bytes are no whole GIF stream."""


def _widths(first_bits: int, n: int) -> np.ndarray:
    """Bits of the 1st, 2nd, ... code after a clear code, for a minimum code size of first_bits."""
    free = (1 << first_bits) + 2 + np.maximum(np.arange(n) - 1, 0)
    return np.minimum(np.maximum(first_bits + 1, np.ceil(np.log2(free + 1)).astype(np.int64)), 12)


def lzw_encode(data: bytes, first_bits: int = 8) -> bytes:
    """The code stream of one image's indices: clear, codes, a clear whenever the table is full, end."""
    clear, end = 1 << first_bits, (1 << first_bits) + 1
    runs: list[list[int]] = []
    codes: list[int] = []
    if data:
        table: dict[int, int] = {}
        free, seek = end + 1, table.get
        w = data[0]
        for b in data[1:]:
            k = w << 8 | b
            c = seek(k)
            if c is None:
                codes.append(w)
                table[k] = free
                free += 1
                w = b
                if free == 4096:
                    codes.append(clear)
                    runs.append(codes)
                    codes, free = [], end + 1
                    table.clear()
            else:
                w = c
        codes.append(w)
    codes.append(end)
    runs.append(codes)
    widths = _widths(first_bits, max(map(len, runs)))
    value = np.array([clear] + [c for run in runs for c in run], np.int64)
    width = np.concatenate([[first_bits + 1]] + [widths[: len(run)] for run in runs])
    at = np.cumsum(width) - width
    size = int(at[-1] + width[-1] + 7) // 8
    value <<= at & 7
    out = np.zeros(size + 3, np.int64)
    for k in range(3):
        out += np.bincount((at >> 3) + k, weights=(value >> (8 * k)) & 255, minlength=size + 3).astype(np.int64)
    return out[:size].astype(np.uint8).tobytes()


def lzw_decode(stream: bytes, first_bits: int, most: int) -> bytes:
    """At most ``most`` indices of a code stream. It may lack the end code, or keep a full table."""
    clear, end = 1 << first_bits, (1 << first_bits) + 1
    base = [bytes([k]) for k in range(clear)] + [b"", b""]
    held = np.frombuffer(stream + b"\0\0\0", np.uint8).astype(np.int64)
    bits, at, got, out = len(stream) * 8, 0, 0, []
    run = 4096
    steps = np.cumsum(_widths(first_bits, run))
    widths = np.diff(steps, prepend=0)
    table, prev, wide = base.copy(), b"", False
    while got < most and at < bits:
        w = np.full(run, 12) if wide else widths
        ends = np.arange(1, run + 1) * 12 if wide else steps
        n = int(np.searchsorted(ends, bits - at, side="right"))
        start = at + ends[:n] - w[:n]
        byte = start >> 3
        codes = ((held[byte] | held[byte + 1] << 8 | held[byte + 2] << 16) >> (start & 7)) & ((1 << w[:n]) - 1)
        stops = np.flatnonzero((codes == clear) | (codes == end))
        stop = int(stops[0]) if len(stops) else n
        part: list[bytes] = []
        for c in codes[:stop].tolist():
            if not prev:
                if c >= clear:
                    raise BadGif("a run begins with a code that no table has")
                prev = base[c]
                part.append(prev)
                continue
            if c < len(table):
                s = table[c]
            elif c == len(table):
                s = prev + prev[:1]
            else:
                raise BadGif("a code beyond the table")
            part.append(s)
            if len(table) < 4096:
                table.append(prev + s[:1])
            prev = s
        out += part
        got += sum(map(len, part))
        if stop == n:
            if n < run:
                break
            at, wide = int(at + ends[n - 1]), True
            continue
        at = int(at + ends[stop])
        if codes[stop] == end:
            break
        table, prev, wide = base.copy(), b"", False
    return b"".join(out)[:most]


def _blocks(data: bytes) -> bytes:
    return b"".join(bytes([len(part := data[k : k + 255])]) + part for k in range(0, len(data), 255)) + b"\0"


@dataclass
class Frame:
    """One image of a stream as it is stored; ``indices`` are in row order, whole."""

    left: int
    top: int
    width: int
    height: int
    palette: np.ndarray
    indices: bytes
    delay_ms: int = 0
    disposal: int = 0
    transparent: int | None = None


def encode(width: int, height: int, frames: list[Frame], loop: bool = False) -> bytes:
    """A GIF89a stream; each frame carries its own palette unless it is that of the first."""
    shared = frames[0].palette if frames else np.zeros((2, 3), np.uint8)

    def table(palette: np.ndarray) -> tuple[int, bytes]:
        bits = max(1, (len(palette) - 1).bit_length())
        return bits, palette.astype(np.uint8).tobytes() + bytes(3 * ((1 << bits) - len(palette)))

    bits, colours = table(shared)
    out = [b"GIF89a", struct.pack("<HHBBB", width, height, 0x80 | 0x70 | (bits - 1), 0, 0), colours]
    if loop:
        out.append(b"\x21\xff\x0bNETSCAPE2.0\x03\x01\0\0\0")
    for f in frames:
        flags = f.disposal << 2 | (f.transparent is not None)
        out.append(struct.pack("<BBBBHBB", 0x21, 0xF9, 4, flags, f.delay_ms // 10, f.transparent or 0, 0))
        own = f.palette is not shared and not np.array_equal(f.palette, shared)
        n, local = table(f.palette)
        out.append(struct.pack("<BHHHHB", 0x2C, f.left, f.top, f.width, f.height, (0x80 | (n - 1)) if own else 0))
        first = max(2, n if own else bits)
        out += [local if own else b"", bytes([first]), _blocks(lzw_encode(f.indices, first))]
    return b"".join([*out, b"\x3b"])


def screen_size(data: bytes) -> tuple[int, int]:
    """Width and height of a GIF87a or GIF89a stream's screen."""
    if data[:6] not in (b"GIF87a", b"GIF89a") or len(data) < 13:
        raise BadGif("no GIF header")
    return struct.unpack("<HH", data[6:10])


def frames(data: bytes, most_pixels: int = MOST_PIXELS) -> Iterator[Frame]:
    """The stored frames of a stream, each decoded when it is asked for.

    Raises BadGif at the first thing that is not as it must be: a stream cut off, a code size outside 2 .. 8, an image
    without a palette, of more than ``most_pixels`` or with pixels missing, an unknown block.
    """
    screen_size(data)
    flags, at, shared = data[10], 13, None
    control: dict = {}

    def take(n: int) -> bytes:
        nonlocal at
        if at + n > len(data):
            raise BadGif("cut off")
        at += n
        return data[at - n : at]

    def colours(bits: int) -> np.ndarray:
        return np.frombuffer(take(3 << bits), np.uint8).reshape(-1, 3)

    def blocks() -> bytes:
        parts = []
        while n := take(1)[0]:
            parts.append(take(n))
        return b"".join(parts)

    if flags & 0x80:
        shared = colours((flags & 7) + 1)
    while (kind := take(1)[0]) != 0x3B:
        if kind == 0x21:
            label, body = take(1)[0], blocks()
            if label == 0xF9 and len(body) >= 4:
                control = {"delay_ms": 10 * struct.unpack("<H", body[1:3])[0], "disposal": body[0] >> 2 & 7, "transparent": body[3] if body[0] & 1 else None}
        elif kind == 0x2C:
            left, top, w, h, own = struct.unpack("<HHHHB", take(9))
            if w * h > most_pixels:
                raise BadGif(f"an image of {w} x {h} pixels")
            palette = colours((own & 7) + 1) if own & 0x80 else shared
            if palette is None:
                raise BadGif("an image without a palette")
            first = take(1)[0]
            if not 2 <= first <= 8:
                raise BadGif(f"a code size of {first} bits")
            indices = lzw_decode(blocks(), first, w * h)
            if len(indices) < w * h:
                raise BadGif("an image that lacks pixels")
            if own & 0x40:
                rows = [r for a, b in PASSES for r in range(a, h, b)]
                grid = np.empty((h, w), np.uint8)
                grid[rows] = np.frombuffer(indices, np.uint8).reshape(h, w)
                indices = grid.tobytes()
            yield Frame(left, top, w, h, palette, indices, **control)
            control = {}
        else:
            raise BadGif("an unknown block")


def decode(data: bytes) -> tuple[int, int, list[Frame]]:
    """Screen width, height and all stored frames of a stream."""
    return *screen_size(data), list(frames(data))


def canvases(width: int, height: int, stored: Iterable[Frame], most_pixels: int = MOST_PIXELS) -> Iterator[tuple[Frame, np.ndarray]]:
    """Each frame and the RGBA picture on the screen during it: palettes, transparency and disposal applied. One picture is held at a time."""
    if width * height > most_pixels:
        raise BadGif(f"a screen of {width} x {height} pixels")
    screen = np.zeros((height, width, 4), np.uint8)
    for f in stored:
        before = screen.copy() if f.disposal == 3 else None
        area = screen[f.top : f.top + f.height, f.left : f.left + f.width]
        grid = np.frombuffer(f.indices, np.uint8).reshape(f.height, f.width)[: area.shape[0], : area.shape[1]]
        colours = np.zeros((256, 4), np.uint8)
        colours[: len(f.palette), :3] = f.palette
        colours[:, 3] = 255
        drawn = colours[grid]
        if f.transparent is None:
            area[:] = drawn
        else:
            seen = grid != f.transparent
            area[seen] = drawn[seen]
        yield f, screen.copy()
        if f.disposal == 2:
            area[:] = 0
        elif before is not None:
            screen = before


def histogram(picture: np.ndarray) -> np.ndarray:
    """Visible pixels by colour, LEVELS per channel."""
    level = (picture.astype(np.uint16) * LEVELS >> 8)[picture[..., 3] > 0]
    return np.bincount((level[:, 0] * LEVELS + level[:, 1]) * LEVELS + level[:, 2], minlength=LEVELS**3)


@dataclass
class Timed:
    """A picture as it is shown."""

    number: int
    start_ms: int
    frame: Frame
    picture: np.ndarray
    histogram: np.ndarray


def timed_frames(data: bytes, most_pixels: int = MOST_PIXELS) -> Iterator[Timed]:
    """The pictures of a stream in order, with their times and colour histograms."""
    start = 0
    for k, (f, picture) in enumerate(canvases(*screen_size(data), frames(data, most_pixels), most_pixels)):
        yield Timed(k, start, f, picture, histogram(picture))
        start += f.delay_ms


def frames_table(media: DataFrame, id_col: str = "id", media_col: str = "media", most_pixels: int = MOST_PIXELS) -> DataFrame:
    """One row for each frame of each GIF: id, frame, start_ms, delay_ms, width, height, pixels (RGBA of the
    whole screen) and histogram. Null media give no row. A broken stream, or one with an image or screen of more than
    ``most_pixels`` (a bound for memory), gives the frames before the fault and then one row with ``error`` set."""
    kind = media.schema[id_col].dataType.simpleString()
    names = ["id", "frame", "start_ms", "delay_ms", "width", "height", "pixels", "histogram", "error"]
    types = [pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.list_(pa.int64()), pa.string()]

    def rows(data: bytes) -> Iterator[tuple]:
        try:
            for t in timed_frames(data, most_pixels):
                h, w = t.picture.shape[:2]
                yield t.number, t.start_ms, t.frame.delay_ms, w, h, t.picture.tobytes(), t.histogram.tolist(), None
        except BadGif as wrong:
            yield None, None, None, None, None, None, None, str(wrong)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, data in zip(batch.column(0), batch.column(1)):
                if data.is_valid:
                    for row in rows(data.as_py()):
                        yield pa.RecordBatch.from_arrays([pa.array([key.as_py()], batch.schema.field(0).type), *(pa.array([x], t) for x, t in zip(row, types))], names)

    schema = f"id {kind}, frame int, start_ms long, delay_ms long, width int, height int, pixels binary, histogram array<long>, error string"
    return media.select(id_col, media_col).mapInArrow(run, schema)


GREYS = np.repeat(np.arange(256, dtype=np.uint8)[:, None], 3, axis=1)


def payload_gif(payload: bytes) -> bytes:
    """Bytes (a positive multiple of WIDTH) as frames of grey pixels, one byte a pixel, FRAME_ROWS rows a frame; each frame clears the screen behind it."""
    step = WIDTH * FRAME_ROWS
    parts = [payload[k : k + step] for k in range(0, len(payload), step)]
    stored = [Frame(0, 0, WIDTH, len(p) // WIDTH, GREYS, p, DELAY_MS, 2) for p in parts]
    return encode(WIDTH, stored[0].height, stored)


def gif_payload(media: bytes) -> tuple[bytes, int, int, np.ndarray, str]:
    """What payload_gif stored, read from the painted pictures: the bytes, number of frames, time, histogram of all pictures, and a feature that says it all."""
    parts, total, n, time = [], np.zeros(LEVELS**3, np.int64), 0, 0
    for t in timed_frames(media):
        parts.append(t.picture[: t.frame.height, :, 0].tobytes())
        total += t.histogram
        n, time = t.number + 1, t.start_ms + t.frame.delay_ms
    w, h = screen_size(media)
    return b"".join(parts), n, time, total, f"{w}x{h}/{n}/{time}ms/" + ",".join(f"{k}:{total[k]}" for k in np.flatnonzero(total))


def text_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every whole text as a GIF and what is read back from its bytes, painted frame by frame.

    Returns doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256,
    feature, n_frames, duration_ms, histogram. Null and empty texts are 64 zero bytes; equal texts give equal values; repeated rows
    and null ids are kept; an empty table gives no rows. Other columns are not read.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "n_frames", "duration_ms", "histogram"]
    types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64(), pa.list_(pa.int64())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, offsets = utf8(batch.column(1))
            rows = []
            for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()):
                raw = buf[a:b].tobytes()
                media = payload_gif(raw + bytes(-len(raw) % WIDTH if raw else WIDTH))
                payload, n, time, total, feature = gif_payload(media)
                rows.append((b - a, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature, n, time, total.tolist()))
            columns = [pa.array(x, t) for x, t in zip(zip(*rows), types)] if rows else [pa.array([], t) for t in types]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names)

    schema = f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_frames int, duration_ms long, histogram array<long>"
    return docs.select(F.col(id_col), F.col(text_col).cast("string")).mapInArrow(run, schema)
