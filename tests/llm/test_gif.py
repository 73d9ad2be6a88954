import random
import struct

import numpy as np
import pytest

from countgrove.llm import gif


def plain_lzw(data, bits, need):
    """Code by code from the bits, by the format's rules alone; also the number of dictionary codes met."""
    stream = "".join(f"{byte:08b}"[::-1] for byte in data)
    clear, at, width, table, last, out, used = 1 << bits, 0, bits + 1, {}, None, [], 0
    while len(out) < need:
        code = int(stream[at : at + width][::-1], 2)
        at += width
        if code == clear:
            table, width, last = {i: [i] for i in range(clear)}, bits + 1, None
        elif code == clear + 1:
            break
        else:
            used += code > clear
            known = len(table) + 2
            if last is not None and known < 4096:
                table[known] = last + (table[code] if code in table else last)[:1]
            last = table[code]
            out += last
            if len(table) + 2 == 1 << width and width < 12:
                width += 1
    return out, used


def plain_gif(media):
    """Payload of a stored animation by an independent reader, and its dictionary codes."""
    size = 2 << (media[10] & 7)
    palette, at, out, used = media[13 : 13 + 3 * size], 13 + 3 * size, [], 0
    while media[at] != 0x3B:
        head, at = media[at], at + (2 if media[at] == 0x21 else 10)
        if head == 0x2C:
            w, h, bits = *struct.unpack_from("<HH", media, at - 5), media[at]
            at += 1
        body = b""
        while media[at]:
            body += media[at + 1 : at + 1 + media[at]]
            at += media[at] + 1
        at += 1
        if head == 0x2C:
            pixels, n = plain_lzw(body, bits, w * h)
            assert len(pixels) == w * h
            out += [palette[3 * p] for p in pixels]
            used += n
    return bytes(out), used


def test_round_trips():
    rng = random.Random(3)
    for rows in (1, 2, 63, 64, 65, 130):
        for spread in (1, 2, 3, 17, 128, 129, 256):
            p = bytes(rng.randrange(spread) for _ in range(192 * rows))
            media = gif.store(p)
            back, seen, ms = gif.read_back(media)
            assert back == p and seen.sum() == len(p) and ms == 100 * -(-rows // 64)
            assert plain_gif(media)[0] == p


def test_dictionary_codes_run_full():
    p = np.random.default_rng(1).integers(0, 256, 192 * 64, dtype=np.uint8).tobytes()
    codes = gif.lzw_encode(p, 8)
    assert gif.lzw_decode(codes, 8, len(p)).tobytes() == p == bytes(plain_lzw(codes, 8, len(p))[0])


def test_full_dictionary_that_is_not_cleared():
    """A stream that goes on with 12 bits once its dictionary is full, then clears it."""
    rng = random.Random(6)
    codes = [256, *(rng.randrange(256) for _ in range(5000)), 256, 65, 66, 257]
    sizes, known = [], 258
    for i, c in enumerate(codes):
        known = 258 if i and codes[i - 1] == 256 else known
        sizes.append(min(12, max(9, known.bit_length())))
        known += c < 256 and i > 0 and codes[i - 1] != 256 and known < 4096
    stream = gif.pack_codes(np.array(codes, np.uint16), np.array(sizes))
    want = bytes(c for c in codes if c < 256)
    assert bytes(plain_lzw(stream, 8, 5002)[0]) == want == gif.lzw_decode(stream, 8, 5002).tobytes()


def test_prose_is_stored_by_dictionary_codes_and_shrinks(data):
    import pyarrow.parquet as pq

    texts = [t for t in pq.read_table(f"{data}/documents.parquet", columns=["text"]).column("text").to_pylist() if len(t) > 3000][:8]
    for t in texts:
        payload = gif.payload_of(t)[1]
        media = gif.store(payload)
        back, used = plain_gif(media)
        assert back == payload and used > 500 and len(media) < len(payload)


def test_broken_streams():
    codes = gif.lzw_encode(bytes(range(192)), 8)
    for cut in range(0, len(codes), 7):
        got = gif.lzw_decode(codes[:cut], 8, 192).tolist()
        whole = max(0, cut * 8 // 9 - 1)  # codes of nine bits, less the clear code
        assert got == [*range(min(whole, 192)), *[0] * (192 - whole)]
    assert gif.lzw_decode(b"\xff" * 40, 8, 10).tolist() == [0] * 10


def animation(disposal):
    """Two frames on a 2 x 2 canvas: all red, then one blue pixel with a transparent one beside it; then a third, green one."""
    palette = bytes([255, 0, 0, 0, 0, 255, 0, 255, 0, 9, 9, 9])
    out = b"GIF89a" + struct.pack("<HHBBB", 2, 2, 0xF1, 0, 0) + palette

    def frame(x, y, w, h, samples, flags, clear, delay):
        codes = gif.lzw_encode(bytes(samples), 2)
        return b"\x21\xf9\x04" + struct.pack("<BHBB", flags, delay, clear, 0) + b"\x2c" + struct.pack("<HHHHB", x, y, w, h, 0) + b"\x02" + bytes([len(codes)]) + codes + b"\x00"

    out += frame(0, 0, 2, 2, [0, 0, 0, 0], 1 << 2, 0, 5)
    out += frame(0, 0, 2, 1, [1, 3], disposal << 2 | 1, 3, 7)
    return out + frame(1, 1, 1, 1, [2], 1 << 2, 0, 9) + b"\x3b"


@pytest.mark.parametrize("disposal, left", [(1, [0, 0, 255, 255]), (2, [0, 0, 0, 0]), (3, [255, 0, 0, 255])])
def test_disposal_and_transparency(disposal, left):
    frames = gif.decode(animation(disposal))
    assert [f.delay_ms for f in frames] == [50, 70, 90]
    assert frames[1].rgba[0, 0].tolist() == [0, 0, 255, 255] and frames[1].rgba[0, 1].tolist() == [255, 0, 0, 255]
    assert frames[2].rgba[0, 0].tolist() == left and frames[2].rgba[1, 1].tolist() == [0, 255, 0, 255]


def test_not_a_gif():
    with pytest.raises(ValueError):
        gif.decode(b"PNG.....")


def test_tables(spark):
    df = spark.createDataFrame([(1, "abc", 0), (2, None, 0), (3, "", 0), (4, "ü" * 7000, 0), (1, "abc", 0)], "doc_id bigint, text string, media int")
    rows = gif.media_digests(df).collect()
    assert [r["n_bytes"] for r in rows] == [3, 0, 0, 14000, 3] and [r["payload_bytes"] for r in rows] == [192, 192, 192, 14016, 192]
    assert rows[0][1:] == rows[4][1:] and rows[1][1:] == rows[2][1:]
    shown = gif.frames(gif.stored(df)).orderBy("doc_id", "frame_no").collect()
    assert [(r["doc_id"], r["frame_no"], r["start_ms"]) for r in shown if r["doc_id"] == 4] == [(4, 0, 0), (4, 1, 100)]
    assert sum(shown[0]["histogram"]) == 192
    assert gif.media_digests(df.limit(0)).count() == 0
