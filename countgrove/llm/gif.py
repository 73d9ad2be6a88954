"""Animated GIF columns: LZW code streams, palettes, disposal, transparency, timed frames, colour histograms.

decode() reads any GIF87a/89a stream by the public format: global and local palettes, interlacing, graphic
control (delay, disposal 0 to 3, transparent index) and LZW codes of growing width.

store() writes bytes losslessly as an animation of 192-pixel rows, up to 64 of them a frame: the palette holds the greys of the bytes
that occur, pixels are places in it, and each frame is one LZW stream with dictionary codes. Reading back takes the codes from the
stream's bits, the pixels from the codes and the bytes from the palette. Codes' widths follow from their number since the last
clear code, so they are taken from (and put into) the bits as one array for each run between clear codes.

Defined results: null and empty texts are stored as 192 blanks; frames that end early are filled with index 0;
a stream without a GIF signature raises ValueError; an empty table gives an empty table.
"""

from __future__ import annotations

import functools
import hashlib
import struct
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .support import ship

ROW = 192
FRAME_ROWS = 64
DELAY_CS = 10
#: Fixed value of the format: the number of codes at which the dictionary is full.
MOST_CODES = 4096


@dataclass
class Frame:
    """One composed frame: its own rectangle, its delay and the canvas after it was drawn."""

    left: int
    top: int
    width: int
    height: int
    delay_ms: int
    disposal: int
    rgba: np.ndarray

    def pixels(self) -> np.ndarray:
        return self.rgba[self.top : self.top + self.height, self.left : self.left + self.width]


@functools.cache
def widths(bits: int) -> np.ndarray:
    """Bits of each code after a clear code, in order, up to the first one that finds the dictionary full."""
    entries = np.minimum((1 << bits) + 1 + np.arange(MOST_CODES - (1 << bits)), MOST_CODES - 1)  # places taken when the code is read
    out = np.zeros(len(entries), np.int64)
    for w in range(bits + 1, 13):
        out[(out == 0) & (entries < 1 << w)] = w
    return out


def pack_codes(codes: np.ndarray, width: np.ndarray) -> bytes:
    """Codes of given widths as bytes, lowest bit first."""
    bits = np.unpackbits(codes.astype("<u2").view(np.uint8).reshape(-1, 2), axis=1, bitorder="little")
    return np.packbits(bits[np.arange(16) < width[:, None]], bitorder="little").tobytes()


def lzw_encode(samples: bytes, bits: int) -> bytes:
    """LZW of samples below 1 << bits: clear code, dictionary codes, end code; a full dictionary is cleared."""
    clear = 1 << bits
    most = MOST_CODES - clear - 2
    codes, runs = [clear], []
    table: dict[int, int] = {}
    look, put, left = table.get, codes.append, most
    prefix = samples[0] if samples else -1
    for s in samples[1:]:
        key = prefix << 8 | s
        code = look(key)
        if code is not None:
            prefix = code
            continue
        put(prefix)
        prefix = s
        if left:
            table[key] = MOST_CODES - left
            left -= 1
        else:
            put(clear)
            runs.append(len(codes) - 1)
            table.clear()
            left = most
    if prefix >= 0:
        put(prefix)
    put(clear + 1)
    # a run's codes are as wide as their number in it demands; the clear code that ends a run counts to that run
    size, steps = np.full(len(codes), bits + 1, np.int64), widths(bits)
    edges = [0, *runs, len(codes) - 1]
    for a, b in zip(edges[:-1], edges[1:]):
        at = np.minimum(np.arange(b - a), len(steps) - 1)
        size[a + 1 : b + 1] = steps[at]
    return pack_codes(np.array(codes, np.uint16), size)


def _codes(data: np.ndarray, places: np.ndarray, size: np.ndarray | int) -> np.ndarray:
    """Codes of `size` bits at places of a bit stream (which is followed by two spare bytes)."""
    at = places >> 3
    window = data[at] | data[at + 1] << 8 | data[at + 2] << 16
    return window >> (places & 7) & ((1 << size) - 1)


def _spell(run: np.ndarray, clear: int) -> tuple[np.ndarray, bool]:
    """Samples of the codes between two clear codes, and whether all of them exist.

    A dictionary code stands for the samples of an earlier code of the run and the one after these: it is a copy of earlier
    output. Lengths, then samples, come from following all these references at once, twice as far each time.
    """
    refers = run - (clear + 2)
    wrong = np.flatnonzero(((run >= clear) & (refers < 0)) | (refers >= np.arange(len(run))))
    if len(wrong):
        run, refers = run[: wrong[0]], refers[: wrong[0]]
    if not len(run):
        return np.zeros(0, np.uint8), not len(wrong)
    plain = refers < 0
    size, to = (~plain).astype(np.int64), np.where(plain, np.arange(len(run)), refers)
    while True:
        far = to[to]
        if np.array_equal(far, to):
            break
        size, to = size + size[to], far
    size += 1
    start = np.cumsum(size) - size
    place = np.arange(int(size.sum()))
    source = place + np.repeat(np.where(plain, 0, start[np.maximum(refers, 0)] - start), size)
    while True:
        far = source[source]
        if np.array_equal(far, source):
            break
        source = far
    literal = np.zeros(len(place), np.uint8)
    literal[start[plain]] = np.minimum(run[plain], 255)
    return literal[source], not len(wrong)


def lzw_decode(data: bytes, bits: int, need: int) -> np.ndarray:
    """The first `need` samples of an LZW code stream; missing ones are 0."""
    clear, end, at, total, parts = 1 << bits, len(data) * 8, 0, 0, []
    stream = np.concatenate((np.frombuffer(data, np.uint8), np.zeros(3, np.uint8))).astype(np.int32)
    steps = widths(bits)
    offsets = np.concatenate(([0], np.cumsum(steps)))
    while total < need:
        if at + bits < end and _codes(stream, np.array([at]), bits + 1)[0] == clear:
            at += bits + 1
            continue
        # the codes up to the next clear or end code: their widths follow from their number, and are 12 bits in the end
        full = int(np.searchsorted(offsets, end - at, side="right")) - 1
        run, after = _codes(stream, at + offsets[:full], steps[:full]), at + int(offsets[full])
        if full == len(steps) and not ((run == clear) | (run == clear + 1)).any():
            rest = np.arange(after, end - 11, 12)
            run, after = np.concatenate((run, _codes(stream, rest, 12))), after + 12 * len(rest)
        stops = np.flatnonzero((run == clear) | (run == clear + 1))
        stop = int(stops[0]) if len(stops) else len(run)
        samples, whole = _spell(run[:stop], clear)
        parts.append(samples)
        total += len(samples)
        if not whole or not len(stops) or run[stop] == clear + 1:
            break
        at += int(offsets[stop + 1]) if stop + 1 <= len(steps) else int(offsets[-1]) + 12 * (stop + 1 - len(steps))
    out = np.zeros(need, np.uint8)
    got = np.concatenate(parts)[:need] if parts else out[:0]
    out[: len(got)] = got
    return out


def _sub_blocks(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while at < len(data) and data[at]:
        parts.append(data[at + 1 : at + 1 + data[at]])
        at += 1 + data[at]
    return b"".join(parts), at + 1


def _interlaced(rows: np.ndarray) -> np.ndarray:
    order = [y for start, step in ((0, 8), (4, 8), (2, 4), (1, 2)) for y in range(start, len(rows), step)]
    out = np.empty_like(rows)
    out[order] = rows
    return out


def decode(data: bytes) -> list[Frame]:
    """Composed frames of a GIF stream, in order."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise ValueError("not a GIF stream")
    width, height, flags = struct.unpack_from("<HHB", data, 6)
    at, shared = 13, None
    if flags & 0x80:
        n = 2 << (flags & 7)
        shared = np.frombuffer(data, np.uint8, 3 * n, at).reshape(n, 3)
        at += 3 * n
    canvas = np.zeros((height, width, 4), np.uint8)
    frames: list[Frame] = []
    delay, disposal, clear_index = 0, 0, -1
    while at < len(data) and data[at] != 0x3B:
        if data[at] == 0x21:
            label = data[at + 1]
            body, at = _sub_blocks(data, at + 2)
            if label == 0xF9 and len(body) >= 4:
                disposal, delay = (body[0] >> 2) & 7, struct.unpack_from("<H", body, 1)[0]
                clear_index = body[3] if body[0] & 1 else -1
        elif data[at] == 0x2C:
            left, top, w, h, f = struct.unpack_from("<HHHHB", data, at + 1)
            at += 10
            palette = shared
            if f & 0x80:
                n = 2 << (f & 7)
                palette = np.frombuffer(data, np.uint8, 3 * n, at).reshape(n, 3)
                at += 3 * n
            bits = data[at]
            codes, at = _sub_blocks(data, at + 1)
            index = lzw_decode(codes, bits, w * h).reshape(h, w)
            if f & 0x40:
                index = _interlaced(index)
            if palette is None:
                palette = np.repeat(np.arange(256, dtype=np.uint8), 3).reshape(256, 3)
            before = canvas.copy() if disposal == 3 else None
            h, w = min(h, max(0, height - top)), min(w, max(0, width - left))
            index = index[:h, :w]
            spot = canvas[top : top + h, left : left + w]
            drawn = np.full((h, w, 4), 255, np.uint8)
            drawn[..., :3] = palette[np.minimum(index, len(palette) - 1)]
            if clear_index >= 0:
                np.copyto(spot, drawn, where=(index != clear_index)[..., None])
            else:
                spot[...] = drawn
            frames.append(Frame(left, top, w, h, delay * 10, disposal, canvas.copy()))
            if disposal == 2:
                spot[...] = 0
            elif disposal == 3:
                canvas = before
            delay, disposal, clear_index = 0, 0, -1
        else:
            break
    return frames


def store(payload: bytes) -> bytes:
    """An animation whose grey samples are the payload; its length must be a positive multiple of 192."""
    rows = len(payload) // ROW
    if not rows or len(payload) % ROW:
        raise ValueError("the payload must be a positive multiple of 192 bytes")
    used = np.flatnonzero(np.bincount(np.frombuffer(payload, np.uint8), minlength=256)).astype(np.uint8)
    depth = max(1, int(len(used) - 1).bit_length())
    greys = np.zeros(1 << depth, np.uint8)
    greys[: len(used)] = used
    place = np.zeros(256, np.uint8)
    place[used] = np.arange(len(used))
    samples, bits = payload.translate(place.tobytes()), max(2, depth)
    out = [b"GIF89a", struct.pack("<HHBBB", ROW, min(rows, FRAME_ROWS), 0xF0 | depth - 1, 0, 0), np.repeat(greys, 3).tobytes()]
    for first in range(0, rows, FRAME_ROWS):
        part = samples[first * ROW : (first + FRAME_ROWS) * ROW]
        codes = lzw_encode(part, bits)
        out.append(b"\x21\xf9\x04" + struct.pack("<BHBB", 1 << 2, DELAY_CS, 0, 0))
        out.append(b"\x2c" + struct.pack("<HHHHB", 0, 0, ROW, len(part) // ROW, 0) + bytes((bits,)))
        out.extend(bytes((len(codes[i : i + 255]),)) + codes[i : i + 255] for i in range(0, len(codes), 255))
        out.append(b"\x00")
    out.append(b"\x3b")
    return b"".join(out)


def histogram(frame: Frame, bins: int = 4) -> np.ndarray:
    """Counts of the frame's opaque pixels over bins x bins x bins colour cells."""
    px = frame.pixels().reshape(-1, 4)
    seen = px[:, 3] > 0
    r, g, b = (px[:, c].astype(np.uint32) * bins >> 8 for c in range(3))
    return np.bincount(((r * bins + g) * bins + b)[seen], minlength=bins**3)


def payload_of(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8")
    return len(raw), raw + b" " * (-len(raw) % ROW if raw else ROW)


def read_back(media: bytes) -> tuple[bytes, np.ndarray, int]:
    """Payload, colour histogram over all frames and playing time of a stored animation."""
    parts, seen, time_ms = [], np.zeros(64, np.int64), 0
    for frame in decode(media):
        parts.append(np.ascontiguousarray(frame.pixels()[..., 0]).tobytes())
        seen += histogram(frame)
        time_ms += frame.delay_ms
    return b"".join(parts), seen, time_ms


def _digest(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part, rows = batch.slice(at, 256), []
            for text in part.column("text"):
                n, payload = payload_of(text.as_py())
                media = store(payload)
                back, seen, time_ms = read_back(media)
                grey = seen.reshape(4, 4, 4)[range(4), range(4), range(4)]
                feature = f"frames={-(-len(back) // (ROW * FRAME_ROWS))};ms={time_ms};grey={','.join(map(str, grey.tolist()))}"
                rows.append((n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), feature))
            columns = list(zip(*rows))
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
            yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds))], ["key", *names])


def media_digests(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store each text as an animation, read the stored bytes back, and describe both; one row per input row."""
    ship(df.sparkSession)
    plain = df.select(df[id_col].alias("key"), df[text_col].cast("string").alias("text"))
    out = plain.mapInArrow(
        _digest,
        f"key {plain.schema['key'].dataType.simpleString()}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string",
    )
    return out.withColumnRenamed("key", id_col)


def stored(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id column and the animation itself as `media`."""
    ship(df.sparkSession)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([store(payload_of(t.as_py())[1]) for t in part.column(1)], pa.binary())], ["key", "media"])

    plain = df.select(df[id_col].alias("key"), df[text_col].cast("string").alias("text"))
    return plain.mapInArrow(run, f"key {plain.schema['key'].dataType.simpleString()}, media binary").withColumnRenamed("key", id_col)


def frames(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row per frame of each animation: frame_no, start_ms, delay_ms, left, top, width, height, disposal, rgba, histogram.

    Null media have no frames.
    """
    ship(df.sparkSession)
    names = ["frame_no", "start_ms", "delay_ms", "left", "top", "width", "height", "disposal"]

    def run(batches):
        for batch in batches:
            for key, media in zip(batch.column(0), batch.column(1)):
                rows, start = [], 0
                for i, f in enumerate(decode(media.as_py()) if media.is_valid else []):
                    rows.append((i, start, f.delay_ms, f.left, f.top, f.width, f.height, f.disposal, f.rgba.tobytes(), histogram(f).tolist()))
                    start += f.delay_ms
                if rows:
                    cols = list(zip(*rows))
                    yield pa.RecordBatch.from_arrays([pa.array([key.as_py()] * len(rows), batch.column(0).type), *(pa.array(c, pa.int32()) for c in cols[:8]), pa.array(cols[8], pa.binary()), pa.array(cols[9], pa.list_(pa.int64()))], ["key", *names, "rgba", "histogram"])

    plain = df.select(df[id_col].alias("key"), df[media_col].alias("media"))
    kind = plain.schema["key"].dataType.simpleString()
    return plain.mapInArrow(run, f"key {kind}, " + ", ".join(f"{n} int" for n in names) + ", rgba binary, histogram array<bigint>").withColumnRenamed("key", id_col)
