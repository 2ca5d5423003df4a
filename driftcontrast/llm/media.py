"""Media columns: baseline JPEG, written and read at the level of its quantised coefficients.

A JPEG does not keep samples, but it keeps every quantised coefficient, so a payload is stored with one byte in
each coefficient (the format's unit): the first of 64 in the block's DC coefficient, 63 in its AC coefficients. All
tables are ordinary baseline tables. Their code lengths are chosen so that code and amplitude of a coefficient take a
constant number of bits, which lets numpy decode whole scans at once; any other table, colour (of which the luminance is
kept) and restart intervals take the bit-by-bit decoder.

The payload is the text's UTF-8 (null: empty), filled with spaces up to a positive multiple of 192. Equal texts give
equal files. Sizes up to 65,528 pixels a side, so 4 GB of payload, fit.
"""

from __future__ import annotations

import hashlib
import math
import re
import struct
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from driftcontrast.llm.common import add_columns, field, octets, table

UNIT = 192
DC_BITS, AC_BITS = 12, 9
BLOCK_BITS = DC_BITS + 63 * AC_BITS


def payload(text: bytes | None) -> bytes:
    raw = text or b""
    return raw + b" " * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw))


SCAN_END, RESTART = re.compile(b"\xff[^\x00\xd0-\xd7\xff]"), re.compile(b"\xff+[\xd0-\xd7]")


def segment(mark: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, mark, len(body) + 2) + body


def canonical(lengths: list[int], symbols: bytes) -> dict[tuple[int, int], int]:
    """(length, code) to symbol, from a table's sixteen counts."""
    out, code, at = {}, 0, 0
    for n, count in enumerate(lengths, 1):
        for _ in range(count):
            out[n, code] = symbols[at]
            code, at = code + 1, at + 1
        code <<= 1
    return out


#: A category s of DC differences has a code of 12 - s bits; AC coefficients are all of category 8 and have a code of 1.
DC_LENGTHS = [int(4 <= n <= 12) for n in range(1, 17)]
DC_SYMBOLS = bytes(range(8, -1, -1))
AC_LENGTHS, AC_SYMBOLS = [1] + [0] * 15, b"\x08"


@lru_cache
def dc_words() -> np.ndarray:
    """The 12 bits of each difference from -255 to 255."""
    code = {s: (n, c) for (n, c), s in canonical(DC_LENGTHS, DC_SYMBOLS).items()}
    out = []
    for d in range(-255, 256):
        s = abs(d).bit_length()
        out.append(code[s][1] << s | (d if d >= 0 else d + (1 << s) - 1))
    return np.array(out, np.uint16)


def encode(data: bytes) -> bytes:
    """A greyscale JPEG with one byte of data in each coefficient; its length in a comment."""
    n = -(-len(data) // 64)
    wide = math.ceil(math.sqrt(n))
    high = -(-n // wide)
    grid = np.zeros((wide * high, 64), np.uint8)
    grid.reshape(-1)[: len(data)] = np.frombuffer(data, np.uint8)
    bits = np.zeros((len(grid), BLOCK_BITS), np.uint8)
    diff = np.diff(grid[:, 0].astype(np.int16) - 128, prepend=np.int16(0))
    words = dc_words()[diff + 255].astype(">u2").view(np.uint8).reshape(-1, 2)
    bits[:, :DC_BITS] = np.unpackbits(words, axis=1)[:, 4:]
    bits[:, DC_BITS:].reshape(-1, 63, AC_BITS)[:, :, 1:] = np.unpackbits(grid[:, 1:], axis=1).reshape(-1, 63, 8)
    flat = bits.reshape(-1)
    if fill := -len(flat) % 8:
        flat = np.concatenate([flat, np.ones(fill, np.uint8)])
    scan = np.packbits(flat).tobytes().replace(b"\xff", b"\xff\x00")
    return b"".join(
        [
            b"\xff\xd8",
            segment(0xFE, b"%d" % len(data)),
            segment(0xDB, b"\x00" + b"\x01" * 64),
            segment(0xC0, struct.pack(">BHHBBBB", 8, high * 8, wide * 8, 1, 1, 0x11, 0)),
            segment(0xC4, b"\x00" + bytes(DC_LENGTHS) + DC_SYMBOLS + b"\x10" + bytes(AC_LENGTHS) + AC_SYMBOLS),
            segment(0xDA, b"\x01\x01\x00\x00\x3f\x00"),
            scan,
            b"\xff\xd9",
        ]
    )


def parse(jpeg: bytes) -> dict:
    """Markers of a baseline JPEG: sizes, tables, components, comment, and the first scan that holds the luminance (the first
    component) without stuffed bytes, cut at its restart markers."""
    if jpeg[:2] != b"\xff\xd8":
        raise ValueError("no JPEG")
    at, out = 2, {"huffman": {}, "quant": {}, "restart": 0}
    while True:
        if jpeg[at : at + 1] != b"\xff":
            raise ValueError(f"no marker at {at}")
        mark, size = jpeg[at + 1], int.from_bytes(jpeg[at + 2 : at + 4], "big")
        body = jpeg[at + 4 : at + 2 + size]
        at += 2 + size
        if mark == 0xFE:
            out["comment"] = body
        elif mark == 0xDB:
            while body:
                if body[0] >> 4:
                    raise ValueError("a 16-bit table is not baseline")
                out["quant"][body[0] & 15], body = body[1:65], body[65:]
        elif mark == 0xC0:
            precision, out["height"], out["width"], parts = struct.unpack(">BHHB", body[:6])
            if precision != 8:
                raise ValueError("only 8 bits are baseline")
            out["parts"] = [(body[6 + 3 * k], body[7 + 3 * k] >> 4, body[7 + 3 * k] & 15) for k in range(parts)]
            out["table"] = body[8]
        elif 0xC1 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC):
            raise ValueError("only baseline")
        elif mark == 0xC4:
            while body:
                counts = list(body[1:17])
                n = sum(counts)
                out["huffman"][body[0]] = (counts, body[17 : 17 + n])
                body = body[17 + n :]
        elif mark == 0xDD:
            out["restart"] = int.from_bytes(body, "big")
        elif mark == 0xDA:
            end = SCAN_END.search(jpeg, at)
            if not end:
                raise ValueError("the scan has no end")
            own = [(body[1 + 2 * k], body[2 + 2 * k] >> 4, 0x10 | body[2 + 2 * k] & 15) for k in range(body[0])]
            if out["parts"][0][0] in [c for c, _, _ in own]:
                break
            at = end.start()
        elif mark == 0xD9:
            raise ValueError("no scan holds the luminance")
    shape = {c: (h, v) for c, h, v in out["parts"]}
    out["scan_parts"] = [(c == out["parts"][0][0], *shape[c], dc, ac) for c, dc, ac in own]
    _, _, _, out["dc"], out["ac"] = next(p for p in out["scan_parts"] if p[0])
    raw = jpeg[at : end.start()]
    out["stretches"] = [x.replace(b"\xff\x00", b"\xff") for x in (RESTART.split(raw) if out["restart"] else [raw])]
    most = [max(p[k] for p in out["parts"]) for k in (1, 2)]
    _, h, v = out["parts"][0]
    #: Blocks of the luminance, across and down, and the most samples of any component.
    out["wide"], out["high"] = -(-(-(-out["width"] * h // most[0])) // 8), -(-(-(-out["height"] * v // most[1])) // 8)
    out["most"] = most
    return out


def amplitude(size: int, bits: int) -> int:
    return bits if size and bits >> (size - 1) else bits - (1 << size) + 1


class Bits:
    """Reads codes and amplitudes of a scan bit by bit; past the end there are ones, as fill bits are."""

    def __init__(self, data: bytes):
        self.bits, self.at = np.unpackbits(np.frombuffer(data, np.uint8)).tolist(), 0

    def take(self, size: int) -> int:
        own = self.bits[self.at : self.at + size]
        self.at += size
        v = 0
        for bit in own:
            v = v << 1 | bit
        return (v + 1 << size - len(own)) - 1 if len(own) < size else v

    def symbol(self, codes: dict) -> int:
        code = 0
        for size in range(1, 17):
            code = code << 1 | (self.bits[self.at] if self.at < len(self.bits) else 1)
            self.at += 1
            if (size, code) in codes:
                return codes[size, code]
        raise ValueError("no such code")

    def block(self, dc: dict, ac: dict, last: int) -> list[int]:
        """One block in zigzag order; last: the DC coefficient before it."""
        out = [0] * 64
        size = self.symbol(dc)
        out[0] = last + amplitude(size, self.take(size))
        k = 1
        while k < 64:
            run, size = divmod(self.symbol(ac), 16)
            if not size and run != 15:
                break
            k += run
            if size and k < 64:
                out[k] = amplitude(size, self.take(size))
            k += 1
        return out


def slow_blocks(scan: bytes, n: int, dc: dict, ac: dict) -> np.ndarray:
    """Coefficients of one component in zigzag order, decoded bit by bit; for any baseline tables."""
    bits, last, out = Bits(scan), 0, np.zeros((n, 64), np.int32)
    for k in range(n):
        out[k] = bits.block(dc, ac, last)
        last = int(out[k, 0])
    return out


def scan_blocks(info: dict) -> np.ndarray:
    """The luminance's coefficients of any baseline scan: interleaved or not, with or without restarts."""
    parts = [(luma, h, v, canonical(*info["huffman"][dc]), canonical(*info["huffman"][ac])) for luma, h, v, dc, ac in info["scan_parts"]]
    if len(parts) == 1:  # a component alone has no units of several blocks
        parts = [(True, 1, 1, *parts[0][3:])]
        across, down = info["wide"], info["high"]
    else:
        across, down = (-(-info[side] // (8 * most)) for side, most in zip(("width", "height"), info["most"], strict=True))
    h, v = next((h, v) for luma, h, v, _, _ in parts if luma)
    grid = np.zeros((down * v, across * h, 64), np.int32)
    each = info["restart"] or across * down
    for s, stretch in enumerate(info["stretches"]):
        bits, last = Bits(stretch), [0] * len(parts)
        for unit in range(s * each, min(across * down, (s + 1) * each)):
            row, column = divmod(unit, across)
            for k, (luma, wide, high, dc, ac) in enumerate(parts):
                for j in range(high):
                    for i in range(wide):
                        block = bits.block(dc, ac, last[k])
                        last[k] = block[0]
                        if luma:
                            grid[row * high + j, column * wide + i] = block
    return grid[: info["high"], : info["wide"]].reshape(-1, 64)


def fast_blocks(scan: bytes, n: int, dc: dict, ac: dict) -> np.ndarray | None:
    """The same where every code with its amplitude takes a constant number of bits; else None."""
    totals = {size + s for (size, _), s in dc.items()}
    if len(totals) != 1 or len(ac) != 1 or (only := next(iter(ac.items())))[1] >> 4 or not only[1]:
        return None
    first, (one, code), size = totals.pop(), only[0], only[1]
    if first > 16 or size > 8:
        return None
    step = one + size
    bits = np.unpackbits(np.frombuffer(scan, np.uint8), count=n * (first + 63 * step)).reshape(n, -1)
    table = np.full(1 << first, 1 << 20, np.int32)
    for (length, c), s in dc.items():
        v = np.arange(1 << s)
        table[(c << s) + v] = np.where((v >> max(s - 1, 0)) & 1 if s else True, v, v - (1 << s) + 1)
    head = np.zeros((n, 16), np.uint8)
    head[:, 16 - first :] = bits[:, :first]
    diff = table[np.packbits(head, axis=1).view(">u2").ravel()]
    rest = bits[:, first:].reshape(n, 63, step)
    want = np.array([code >> (one - 1 - i) & 1 for i in range(one)], np.uint8)
    if (diff == 1 << 20).any() or (rest[:, :, :one] != want).any():
        raise ValueError("no such code")
    if size == 8:
        amp = np.packbits(rest[:, :, one:], axis=2)[:, :, 0].astype(np.int32)
    else:
        wide = np.zeros((n, 63, 8), np.uint8)
        wide[:, :, 8 - size :] = rest[:, :, one:]
        amp = np.packbits(wide, axis=2)[:, :, 0].astype(np.int32)
    out = np.empty((n, 64), np.int32)
    out[:, 0] = np.cumsum(diff)
    out[:, 1:] = np.where(amp >> (size - 1), amp, amp - (1 << size) + 1)
    return out


def blocks(info: dict) -> np.ndarray:
    """The luminance's coefficients, block by block in rows."""
    if len(info["scan_parts"]) == 1 and not info["restart"]:
        dc, ac = (canonical(*info["huffman"][info[k]]) for k in ("dc", "ac"))
        got = fast_blocks(info["stretches"][0], info["wide"] * info["high"], dc, ac)
        if got is not None:
            return got
    return scan_blocks(info)


def stored_bytes(info: dict, coefficients: np.ndarray) -> bytes:
    """The payload of a file that encode() made; nothing of any other, whose comment names no length."""
    if not info.get("comment", b"").isdigit():
        return b""
    data = np.empty(coefficients.shape, np.uint8)
    data[:, 0] = coefficients[:, 0] + 128
    ac = coefficients[:, 1:]
    data[:, 1:] = np.where(ac > 0, ac, ac + 255)
    return data.tobytes()[: int(info["comment"])]


def thumbnail(info: dict, coefficients: np.ndarray) -> np.ndarray:
    """Luminance of each block from its DC coefficient alone."""
    step = info["quant"][info["table"]][0]
    mean = coefficients[:, 0] * step / 8 + 128
    return np.clip(np.rint(mean), 0, 255).astype(np.uint8).reshape(info["high"], info["wide"])


def thumbnail_hash(thumb: np.ndarray, side: int = 8) -> str:
    """Which cells of a side x side reduction are brighter than their mean, as 16 hex digits."""
    cells = thumb.astype(np.float64)
    for axis in (0, 1):
        n = cells.shape[axis]
        edges = np.arange(side + 1) * n // side
        low = np.minimum(edges[:-1], n - 1)
        high = np.maximum(edges[1:], low + 1)
        total = np.concatenate([np.zeros_like(cells.take([0], axis)), np.cumsum(cells, axis)], axis)
        shape = [-1 if a == axis else 1 for a in (0, 1)]
        cells = (total.take(high, axis) - total.take(low, axis)) / (high - low).reshape(shape)
    return np.packbits(cells.ravel() > cells.mean()).tobytes().hex()


def with_media(docs: DataFrame, drop: tuple[str, ...] = ()) -> DataFrame:
    """docs with a media column: the stored JPEG of each text."""

    def make():
        return lambda batch: [[encode(payload(t)) for t in octets(batch, "text")], [len(t or b"") for t in octets(batch, "text")]]

    return add_columns(docs, make, [field("media", "binary"), field("n_bytes", "long")], drop=drop)


def read_media(media: DataFrame, drop: tuple[str, ...] = ()) -> DataFrame:
    """Reads the media column back: payload digests, dimensions, thumbnail hash. Null media has nulls. Any baseline JPEG is
    read, colour and restart intervals included; one that encode() did not make has an empty payload."""

    def work(batch: pa.RecordBatch) -> list:
        out: list[list] = [[] for _ in range(8)]
        for jpeg in batch.column("media").to_pylist():
            if jpeg is None:
                for own in out:
                    own.append(None)
                continue
            info = parse(jpeg)
            found = blocks(info)
            data = stored_bytes(info, found)
            digest = thumbnail_hash(thumbnail(info, found))
            row = (len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-16:]), len(jpeg), hashlib.sha256(jpeg).hexdigest())
            for k, v in enumerate((*row, info["width"], info["height"], digest)):
                out[k].append(v)
        return out

    kinds = ("payload_bytes long", "payload_sha256 string", "tail_crc32 long", "media_bytes long", "media_sha256 string")
    fields = [field(*x.split()) for x in (*kinds, "width int", "height int", "thumb_hash string")]
    return add_columns(media, lambda: work, fields, by="media", drop=drop)


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    read = read_media(with_media(docs, drop=("text",)), drop=("media",))
    return read.selectExpr(
        "doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256",
        "concat(width, 'x', height, ':', thumb_hash) as feature",
    )
