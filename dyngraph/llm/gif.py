"""GIF media columns: LZW code streams, palettes, disposal, transparency, timed frames.

``encode_gif`` stores bytes as 8-bit palette indices of a 64-pixel-wide animation, at most
``ROWS`` rows a frame, so no frame grows with the payload.  ``read_gif`` is a general reader:
it decodes any LZW stream (variable code width, deferred and early clears), undoes
interlacing, resolves local and global palettes, and ``frames`` composes the timed canvas
under the disposal and transparency rules.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import materialise, ship_code

WIDTH, ROWS, DELAY, BINS = 64, 1024, 4, 16
GREY = np.repeat(np.arange(256, dtype=np.uint8), 3).tobytes()


def _pack(codes: np.ndarray, widths: np.ndarray) -> bytes:
    """Codes back to back, least significant bit first; a code touches at most three bytes."""
    ends = np.cumsum(widths)
    at = ends - widths
    spread, byte, size = codes << (at & 7), at >> 3, int(ends[-1] + 7) // 8
    out = np.zeros(size + 2)
    for k in range(3):
        out += np.bincount(byte + k, weights=spread >> 8 * k & 255, minlength=size + 2)[: size + 2]
    return out[:size].astype(np.uint8).tobytes()


_SCHEDULES: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _schedule(size: int) -> tuple[np.ndarray, np.ndarray]:
    """Widths and bit offsets of the codes from a clear until the table is full."""
    if size not in _SCHEDULES:
        wide = _widths(4096 - (1 << size) - 1, size)
        _SCHEDULES[size] = wide, np.concatenate(([0], np.cumsum(wide)))
    return _SCHEDULES[size]


def _widths(count: int, size: int) -> np.ndarray:
    """Code widths of the codes after a clear: the table grows by one entry per code but the first."""
    entries = np.minimum((1 << size) + 2 + np.maximum(np.arange(count) - 1, 0), 4095)
    return np.floor(np.log2(entries)).astype(np.int64) + 1


def lzw_encode(pixels: bytes, size: int = 8) -> bytes:
    """Pixels -> code stream with a clear whenever the table is full, and an end code."""
    clear, end = 1 << size, (1 << size) + 1
    pieces = [np.array([clear])]
    if pixels:
        code, run, table, at = pixels[0], [], {}, end + 1
        known, put = table.get, run.append
        for c in memoryview(pixels)[1:]:
            key = code << 8 | c
            found = known(key)
            if found is not None:
                code = found
                continue
            put(code)
            code = c
            if at < 4095:
                table[key] = at
                at += 1
            else:
                put(clear)
                pieces.append(np.array(run))
                run, table, at = [], {}, end + 1
                known, put = table.get, run.append
        put(code)
        put(end)
        pieces.append(np.array(run))
    else:
        pieces.append(np.array([end]))
    wide = _schedule(size)[0]
    widths = [np.array([size + 1]), *(wide[: len(p)] for p in pieces[1:])]
    return _pack(np.concatenate(pieces), np.concatenate(widths))


def lzw_decode(data: bytes, size: int, most: int) -> bytes:
    """Code stream -> at most ``most`` pixels; a stream that ends early gives what it holds."""
    clear, end = 1 << size, (1 << size) + 1
    raw = np.concatenate((np.frombuffer(data, np.uint8), np.zeros(3, np.uint8))).astype(np.int32)
    total = 8 * len(data)
    schedule, offsets = _schedule(size)
    first = [bytes((i,)) for i in range(clear)] + [b"", b""]
    out, length, at, stop = [], 0, 0, False
    table, add, place = list(first), None, 0  # place: codes read since the last clear
    while not stop and length < most:
        if place < len(schedule):
            starts = at + offsets[place:-1] - offsets[place]
            wide = schedule[place:]
        else:  # a full table stays in use at 12 bits until a clear
            starts, wide = at + 12 * np.arange(2048), np.full(2048, 12)
        fit = int(np.searchsorted(starts + wide, total, side="right"))
        if not fit:
            break
        starts, wide = starts[:fit], wide[:fit]
        byte = starts >> 3
        codes = (raw[byte] | raw[byte + 1] << 8 | raw[byte + 2] << 16) >> (starts & 7) & ((1 << wide) - 1)
        marks = np.flatnonzero((codes == clear) | (codes == end))
        used = int(marks[0]) if len(marks) else fit
        grow, put, size_now = table.append, out.append, len(table)
        for code in codes[:used].tolist():
            if code < size_now:
                entry = table[code]
            elif add is not None and code == size_now:
                entry = add + add[:1]
            else:
                raise ValueError("damaged code stream")
            if add is not None and size_now < 4096:
                grow(add + entry[:1])
                size_now += 1
            put(entry)
            length += len(entry)
            add = entry
        place += used
        if len(marks):
            stop = bool(codes[used] == end)
            at = int(starts[used] + wide[used])
            table, add, place = list(first), None, 0
        else:
            at = int(starts[-1] + wide[-1])
    return b"".join(out)[:most]


def encode_gif(payload: bytes, delay: int = DELAY) -> bytes:
    """Payload of a positive multiple of 64 bytes -> animated grey-scale GIF of its bytes."""
    rows = len(payload) // WIDTH
    out = [b"GIF89a", struct.pack("<HHBBB", WIDTH, min(rows, ROWS), 0xF7, 0, 0), GREY]
    for top in range(0, rows, ROWS):
        part = payload[top * WIDTH: (top + ROWS) * WIDTH]
        out += [b"!\xf9\x04", struct.pack("<BHBB", 1 << 2, delay, 0, 0),
                b",", struct.pack("<HHHHB", 0, 0, WIDTH, len(part) // WIDTH, 0), b"\x08"]
        stream = lzw_encode(part)
        for at in range(0, len(stream), 255):
            block = stream[at: at + 255]
            out += [bytes((len(block),)), block]
        out.append(b"\x00")
    out.append(b";")
    return b"".join(out)


@dataclass
class Frame:
    left: int
    top: int
    indices: np.ndarray
    palette: np.ndarray
    delay_ms: int
    disposal: int
    transparent: int | None


def read_gif(data: bytes):
    """GIF bytes -> (width, height, background RGB, frames one after another)."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise ValueError("not a GIF")
    width, height, flags, background, _ = struct.unpack_from("<HHBBB", data, 6)
    at, common = 13, None
    if flags & 0x80:
        common = np.frombuffer(data, np.uint8, 3 << (flags & 7) + 1, at).reshape(-1, 3)
        at += common.size
    ground = common[background] if common is not None and background < len(common) else np.zeros(3, np.uint8)

    def walk(at):
        delay, disposal, clear = 0, 0, None
        while at < len(data) and data[at] != 0x3B:
            if data[at] == 0x21:
                if data[at + 1] == 0xF9:
                    mode, delay, index = struct.unpack_from("<BHB", data, at + 3)
                    disposal, clear = mode >> 2 & 7, index if mode & 1 else None
                _, at = _blocks(data, at + 2)
                continue
            if data[at] != 0x2C:
                raise ValueError("damaged GIF")
            left, top, w, h, local = struct.unpack_from("<HHHHB", data, at + 1)
            at, palette = at + 10, common
            if local & 0x80:
                palette = np.frombuffer(data, np.uint8, 3 << (local & 7) + 1, at).reshape(-1, 3)
                at += palette.size
            stream, after = _blocks(data, at + 1)
            raw = lzw_decode(stream, data[at], w * h)
            if len(raw) != w * h:
                raise ValueError("damaged GIF: a frame ends early")
            pixels = np.frombuffer(raw, np.uint8)
            pixels, at = pixels.reshape(h, w), after
            if local & 0x40:
                order = np.concatenate([np.arange(a, h, s) for a, s in ((0, 8), (4, 8), (2, 4), (1, 2))])
                pixels = pixels[np.argsort(order, kind="stable")]
            yield Frame(left, top, pixels, palette if palette is not None else np.zeros((256, 3), np.uint8), delay * 10, disposal, clear)
            delay, disposal, clear = 0, 0, None

    return width, height, ground, walk(at)


def _blocks(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while data[at]:
        parts.append(data[at + 1: at + 1 + data[at]])
        at += 1 + data[at]
    return b"".join(parts), at + 1


def composed(data: bytes):
    """GIF bytes -> (frame as stored, start in ms, RGB canvas as shown) per frame; the canvas is drawn on again by the next one."""
    width, height, ground, found = read_gif(data)
    canvas, clock = np.tile(ground, (height, width, 1)), 0
    for f in found:
        before = canvas.copy() if f.disposal == 3 else None
        h, w = min(f.indices.shape[0], height - f.top), min(f.indices.shape[1], width - f.left)
        part = f.indices[:h, :w]
        colours = f.palette[np.minimum(part, len(f.palette) - 1)]
        spot = canvas[f.top: f.top + h, f.left: f.left + w]
        if f.transparent is None:
            spot[:] = colours
        else:
            seen = part != f.transparent
            spot[seen] = colours[seen]
        yield f, clock, canvas
        clock += f.delay_ms
        if f.disposal == 2:
            canvas[f.top: f.top + h, f.left: f.left + w] = ground
        elif f.disposal == 3:
            canvas = before


def frames(data: bytes):
    """GIF bytes -> (start in ms, delay in ms, RGB canvas as shown) per frame."""
    for f, start, canvas in composed(data):
        yield start, f.delay_ms, canvas.copy()


def histogram(canvas: np.ndarray, bins: int = BINS) -> np.ndarray:
    """Counts of the three channels in equal bins, (3, bins)."""
    step = 256 // bins
    return np.stack([np.bincount(canvas[..., c].ravel() // step, minlength=bins) for c in range(3)])


def _store_batches(batches):
    for b in batches:
        sizes, media, held = [], [], 0
        for text in b.column(1).to_pylist():
            raw = (text or "").encode("utf-8", "surrogatepass")
            sizes.append(len(raw))
            media.append(encode_gif(raw + bytes(-len(raw) % WIDTH if raw else WIDTH)))
            held += len(media[-1])
            if held > 8_000_000:
                yield pa.RecordBatch.from_arrays([b.column(0).slice(0, len(media)), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])
                b, sizes, media, held = b.slice(len(media)), [], [], 0
        if media:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])


def store(docs: DataFrame) -> DataFrame:
    """documents -> stored table (doc_id, n_bytes, media): one GIF per whole text, null as empty."""
    ship_code(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    media = docs.select("doc_id", "text").mapInArrow(_store_batches, f"doc_id {kind}, n_bytes bigint, media binary")
    return materialise(media, "gif")


def _frame_batches(batches):
    for b in batches:
        rows = []
        for i, data in enumerate(b.column(1).to_pylist()):
            for k, (start, delay, canvas) in enumerate(frames(data)):
                rows.append((i, k, start, delay, canvas.shape[1], canvas.shape[0], histogram(canvas).ravel().tolist()))
        cols = list(zip(*rows)) if rows else [[] for _ in range(7)]
        yield pa.RecordBatch.from_arrays(
            [b.column(0).take(pa.array(cols[0], pa.int32())), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int32()),
             pa.array(cols[4], pa.int32()), pa.array(cols[5], pa.int32()), pa.array(cols[6], pa.list_(pa.int64()))],
            names=["doc_id", "frame", "start_ms", "delay_ms", "width", "height", "histogram"])


def timed_frames(stored: DataFrame) -> DataFrame:
    """Stored GIFs -> (doc_id, frame, start_ms, delay_ms, width, height, histogram of 3 x 16 bins)."""
    ship_code(stored.sparkSession)
    kind = stored.schema["doc_id"].dataType.simpleString()
    return stored.select("doc_id", "media").mapInArrow(
        _frame_batches, f"doc_id {kind}, frame int, start_ms bigint, delay_ms int, width int, height int, histogram array<bigint>")


def _feature_batches(batches):
    for b in batches:
        cols = [[] for _ in range(6)]
        for data in b.column(2).to_pylist():
            total, sha, tail = np.zeros((3, BINS), np.int64), hashlib.sha256(), b""
            size = count = clock = 0
            for f, start, canvas in composed(data):
                raw = f.indices.tobytes()
                sha.update(raw)
                size, tail, count, clock = size + len(raw), raw[-WIDTH:], count + 1, start + f.delay_ms
                total += histogram(canvas)
            feature = f"{count}:{clock}:" + ",".join(map(str, total.ravel().tolist()))
            for c, v in zip(cols, (size, sha.hexdigest(), zlib.crc32(tail), len(data), hashlib.sha256(data).hexdigest(), feature)):
                c.append(v)
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *(pa.array(c, k) for c, k in zip(cols, kinds))],
                                         names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])


def media_columns(docs: DataFrame) -> DataFrame:
    """documents -> stored GIFs -> columns computed from the bytes read back.

    One row per input row: doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32,
    media_bytes, media_sha256, feature (frames, milliseconds and the 3 x 16-bin histogram of the
    canvases as shown, composed by disposal and transparency).  Null and empty texts store
    64 zero bytes.  Equal texts give equal values; extra columns are not read.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    return store(docs).mapInArrow(
        _feature_batches, f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string")
