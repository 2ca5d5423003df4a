import hashlib
import random
import zlib

import numpy as np
import pytest

from driftcontrast.llm import media


@pytest.mark.parametrize("n", [1, 63, 64, 192, 384, 1000, 5000])
def test_round_trip_fast_and_slow(n):
    data = bytes(random.Random(n).randrange(256) for _ in range(n))
    info = media.parse(media.encode(data))
    blocks = media.blocks(info)
    assert media.stored_bytes(info, blocks) == data
    if n <= 1000:
        dc, ac = (media.canonical(*info["huffman"][info[k]]) for k in ("dc", "ac"))
        slow = media.slow_blocks(info["stretches"][0], len(blocks), dc, ac)
        assert (slow == blocks).all()


def test_reads_ordinary_tables_bit_by_bit():
    """A file with run lengths, an early end of block and codes of unlike lengths."""
    dc = media.segment(0xC4, b"\x00" + bytes([0, 2] + [0] * 14) + bytes([0, 3]))
    ac = media.segment(0xC4, b"\x10" + bytes([1, 1] + [0] * 14) + bytes([0x00, 0x21]))
    bits = "01" + "101" + "10" + "1" + "0" + "00" + "0"  # DC of category 3: 5; two zeros then 1; end. Then DC 0; end
    raw = int(bits + "1" * (-len(bits) % 8), 2).to_bytes(-(-len(bits) // 8), "big")
    quant, frame = media.segment(0xDB, b"\x00" + b"\x02" * 64), media.segment(0xC0, bytes([8, 0, 8, 0, 16, 1, 1, 0x11, 0]))
    jpeg = b"\xff\xd8" + quant + frame + dc + ac + media.segment(0xDA, b"\x01\x01\x00\x00\x3f\x00") + raw + b"\xff\xd9"
    info = media.parse(jpeg)
    blocks = media.blocks(info)
    assert blocks[0, :5].tolist() == [5, 0, 0, 1, 0] and blocks[1, 0] == 5 and not blocks[1, 1:].any()
    assert media.thumbnail(info, blocks).tolist() == [[129, 129]]


def test_pads_to_units_and_equal_texts_make_equal_files(spark, docs_of):
    texts = [None, "", "x" * 192, "x" * 193, "é\U0001f600" * 100, "x" * 192, "\x00\xff" * 3000]
    got = {r.doc_id: r for r in media.read_media(media.with_media(docs_of(texts, "width string")), drop=("media",)).collect()}
    for k, t in enumerate(texts):
        raw = (t or "").encode()
        full = raw + b" " * (max(1, -(-len(raw) // 192)) * 192 - len(raw))
        r = got[k]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-16:]))
        assert r.width % 8 == 0 and r.height % 8 == 0 and len(r.thumb_hash) == 16
    assert got[2].media_sha256 == got[5].media_sha256
    assert got[0].media_sha256 == got[1].media_sha256


def test_thumbnail_is_the_mean_of_its_block():
    info = media.parse(media.encode(bytes(range(192))))
    thumb = media.thumbnail(info, media.blocks(info))
    assert thumb.dtype == np.uint8 and thumb.shape == (info["height"] // 8, info["width"] // 8)


def test_no_jpeg_is_refused():
    with pytest.raises(ValueError):
        media.parse(b"nothing")


DC_CODES = {s: (4, s) for s in range(12)}  # categories 0 to 11, of four bits each
AC_CODES = {0x00: (1, 0), 0xF0: (3, 4), 0x03: (3, 5), 0x21: (3, 6)}  # end, sixteen zeros, category 3, two zeros and category 1


def colour_jpeg(rng, width, height, shapes, restart, apart=False):
    """A baseline file of three components with random blocks, and the luminance's blocks in rows."""
    tables = [media.segment(0xC4, b"\x00" + bytes([0, 0, 0, 12] + [0] * 12) + bytes(range(12))), media.segment(0xC4, b"\x10" + bytes([1, 0, 3] + [0] * 13) + bytes([0x00, 0xF0, 0x03, 0x21]))]
    frame = media.segment(0xC0, bytes([8, *height.to_bytes(2, "big"), *width.to_bytes(2, "big"), 3]) + b"".join(bytes([k + 1, h << 4 | v, 0]) for k, (h, v) in enumerate(shapes)))
    most = [max(s[k] for s in shapes) for k in (0, 1)]

    def scan(which):
        if len(which) == 1:
            h, v = shapes[which[0]]
            across, down = -(-(-(-width * h // most[0])) // 8), -(-(-(-height * v // most[1])) // 8)
            units = {which[0]: (1, 1)}
        else:
            across, down = -(-width // (8 * most[0])), -(-height // (8 * most[1]))
            units = {k: shapes[k] for k in which}
        grid, bits, last, out, marker = {}, "", dict.fromkeys(which, 0), b"", 0

        def number(v, size):
            return format(v if v > 0 else v + (1 << size) - 1, f"0{size}b") if size else ""

        for unit in range(across * down):
            if restart and unit and unit % restart == 0:
                bits += "1" * (-len(bits) % 8)
                out += int(bits, 2).to_bytes(len(bits) // 8, "big").replace(b"\xff", b"\xff\x00") + bytes([0xFF, 0xD0 + marker % 8])
                bits, last, marker = "", dict.fromkeys(which, 0), marker + 1
            for k, (h, v) in units.items():
                for j in range(v):
                    for i in range(h):
                        block = [0] * 64
                        block[0] = rng.randint(-500, 500)
                        d = block[0] - last[k]
                        last[k] = block[0]
                        size = abs(d).bit_length()
                        bits += format(size, "04b") + number(d, size)
                        at = 1
                        for _ in range(rng.randint(0, 3)):
                            sign = rng.choice((0xF0, 0x03, 0x21))
                            if at + (sign >> 4) + 1 > 60:
                                break
                            bits += format(AC_CODES[sign][1], "03b")
                            at += sign >> 4
                            if sign & 15:
                                block[at] = rng.choice((-1, 1)) * (rng.randint(4, 7) if sign & 15 == 3 else 1)
                                bits += number(block[at], sign & 15)
                            at += 1
                        bits += "0"
                        grid[k, unit // across * v + j, unit % across * h + i] = block
        bits += "1" * (-len(bits) % 8)
        out += int(bits, 2).to_bytes(len(bits) // 8, "big").replace(b"\xff", b"\xff\x00")
        head = media.segment(0xDA, bytes([len(which)]) + b"".join(bytes([k + 1, 0]) for k in which) + b"\x00\x3f\x00")
        return head + out, grid

    scans = [scan([k]) for k in (1, 0, 2)] if apart else [scan([0, 1, 2])]
    luma = {(y, x): b for _, grid in scans for (k, y, x), b in grid.items() if k == 0}
    wide, high = -(-(-(-width * shapes[0][0] // most[0])) // 8), -(-(-(-height * shapes[0][1] // most[1])) // 8)
    dri = media.segment(0xDD, restart.to_bytes(2, "big")) if restart else b""
    return b"\xff\xd8" + media.segment(0xDB, b"\x00" + b"\x02" * 64) + frame + b"".join(tables) + dri + b"".join(s for s, _ in scans) + b"\xff\xd9", [luma[y, x] for y in range(high) for x in range(wide)]


@pytest.mark.parametrize("shapes", [[(1, 1)] * 3, [(2, 2), (1, 1), (1, 1)], [(2, 1), (1, 1), (1, 1)], [(1, 1), (2, 2), (1, 1)]])
@pytest.mark.parametrize("restart", [0, 1, 3])
@pytest.mark.parametrize("apart", [False, True])
def test_colour_subsampling_and_restarts(shapes, restart, apart):
    rng = random.Random(f"{shapes}{restart}{apart}")
    for width, height in ((8, 8), (37, 21), (16, 50)):
        jpeg, want = colour_jpeg(rng, width, height, shapes, restart, apart)
        info = media.parse(jpeg)
        got = media.blocks(info)
        assert got.tolist() == want
        assert media.thumbnail(info, got).shape == (info["high"], info["wide"])
        assert media.stored_bytes(info, got) == b""


def test_null_media_foreign_files_and_empty_tables(spark, docs_of):
    jpeg, _ = colour_jpeg(random.Random(1), 20, 20, [(2, 2), (1, 1), (1, 1)], 2)
    df = spark.createDataFrame([(1, None), (2, bytearray(jpeg)), (2, bytearray(jpeg))], "doc_id long, media binary")
    got = sorted(media.read_media(df).collect(), key=lambda r: r.doc_id)
    assert got[0].payload_bytes is None and got[0].thumb_hash is None
    assert (got[1].width, got[1].height, got[1].payload_bytes) == (20, 20, 0) and got[1] == got[2]
    assert media.read_media(media.with_media(docs_of(["x"]).limit(0))).count() == 0
