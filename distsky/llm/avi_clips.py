"""Media columns: AVI with motion-JPEG, its RIFF index, intra frames and shots.

Container: RIFF ``AVI `` with an ``hdrl`` list (main header, one video stream), a ``movi`` list with one ``00dc``
chunk for each frame, and an ``idx1`` index.  The reader walks the chunks by their sizes, takes frame places from
``idx1`` (or from the ``movi`` list, with or without ``rec `` lists, if there is no index) and ignores unknown chunks.

Frames of any baseline JPEG decode (:func:`decode_image`): Huffman tables of their own or, as motion-JPEG often leaves
them out, the standard's; AC coefficients, grey or colour with any sampling, interleaved or separate scans, restart
intervals.  Progressive and arithmetic coding are refused by name.

Frames that :func:`write_avi` stores are grey, 8 x 8 blocks.  A stored sample is one block: only its DC coefficient is
set and the quantiser is 8, so a decoder shows the sample's value, exactly, in all 64 pixels.  The
Huffman table gives category ``c`` a code of ``15 - c`` bits; with ``c`` extra bits and a one-bit end of
block every block takes 16 bits, whatever its value.  So frames are lossless, code and decode are table
lookups over arrays (:func:`decode_frame`), and no byte of the scan is 0xFF.

Shots: differences of 32-bin histograms of neighbouring frames' luma; a cut is a difference above the mean plus
``CUT_SIGMAS`` standard deviations of the differences in the ``SPAN`` frames before and after it (and above a floor).
A clip row is (clip, first frame, frames, start and end in milliseconds).

Edge cases: null bytes give no clips; an empty text is 64 zero bytes, one frame; the last frame is padded with
zeros and the payload length is kept in the file's comment chunk; broken files give an error message
in ``problem`` and no clips; repeated rows stay rows; other columns pass through, those named like a result are replaced;
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, in_portions
from distsky.sources.ship import ship

WIDTH = 64  # samples in a row of a frame
MAX_ROWS = 32
FRAME_RATE = 25
BINS = 32
SPAN = 8
CUT_SIGMAS = 3.0
CUT_FLOOR = 0.15
_STOP = 15


#: fixed values of the JPEG standard: the typical Huffman tables (counts of codes by length, symbols by code)
STANDARD_DC = (
    ((0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0), tuple(range(12))),
    ((0, 3, 1, 1, 1, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0), tuple(range(12))),
)
STANDARD_AC = (
    (
        (0, 2, 1, 3, 3, 2, 4, 3, 5, 5, 4, 4, 0, 0, 1, 125),
        tuple(bytes.fromhex(
            "01 02 03 00 04 11 05 12 21 31 41 06 13 51 61 07 22 71 14 32 81 91 a1 08 23 42 b1 c1 15 52 d1 f0 24 33 62 72 82 09 0a 16 17 18 19 1a 25 26 27 28 29 2a "
            "34 35 36 37 38 39 3a 43 44 45 46 47 48 49 4a 53 54 55 56 57 58 59 5a 63 64 65 66 67 68 69 6a 73 74 75 76 77 78 79 7a 83 84 85 86 87 88 89 8a "
            "92 93 94 95 96 97 98 99 9a a2 a3 a4 a5 a6 a7 a8 a9 aa b2 b3 b4 b5 b6 b7 b8 b9 ba c2 c3 c4 c5 c6 c7 c8 c9 ca d2 d3 d4 d5 d6 d7 d8 d9 da "
            "e1 e2 e3 e4 e5 e6 e7 e8 e9 ea f1 f2 f3 f4 f5 f6 f7 f8 f9 fa"
        )),
    ),
    (
        (0, 2, 1, 2, 4, 4, 3, 4, 7, 5, 4, 4, 0, 1, 2, 119),
        tuple(bytes.fromhex(
            "00 01 02 03 11 04 05 21 31 06 12 41 51 07 61 71 13 22 32 81 08 14 42 91 a1 b1 c1 09 23 33 52 f0 15 62 72 d1 0a 16 24 34 e1 25 f1 17 18 19 1a 26 27 28 29 2a "
            "35 36 37 38 39 3a 43 44 45 46 47 48 49 4a 53 54 55 56 57 58 59 5a 63 64 65 66 67 68 69 6a 73 74 75 76 77 78 79 7a 82 83 84 85 86 87 88 89 8a "
            "92 93 94 95 96 97 98 99 9a a2 a3 a4 a5 a6 a7 a8 a9 aa b2 b3 b4 b5 b6 b7 b8 b9 ba c2 c3 c4 c5 c6 c7 c8 c9 ca d2 d3 d4 d5 d6 d7 d8 d9 da "
            "e2 e3 e4 e5 e6 e7 e8 e9 ea f2 f3 f4 f5 f6 f7 f8 f9 fa"
        )),
    ),
)
#: place (row * 8 + column) of each coefficient in zigzag order: along the anti-diagonals, turning at their ends
ZIGZAG = tuple(r * 8 + c for r, c in sorted(((r, c) for r in range(8) for c in range(8)), key=lambda p: (p[0] + p[1], p[0] if (p[0] + p[1]) % 2 else p[1])))


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


@lru_cache
def _dc_codes() -> tuple[list[int], list[int], dict[int, int]]:
    """(number of codes of each length 1..16, symbols by length, symbol -> code): canonical, 15 - c bits for category c."""
    counts, symbols, codes, code, last = [0] * 16, [], {}, 0, 0
    for length in range(1, 17):
        code <<= length - last
        last = length
        category = _STOP - length
        if 0 <= category <= 8:
            counts[length - 1] = 1
            symbols.append(category)
            codes[category] = code
            code += 1
    return counts, symbols, codes


@lru_cache
def _block_words() -> tuple[np.ndarray, np.ndarray]:
    """(difference + 255 -> the block's 16 bits, 16 bits -> difference)."""
    _, _, codes = _dc_codes()
    to_word, to_diff = np.zeros(511, np.uint16), np.full(65536, -1000, np.int16)
    for d in range(-255, 256):
        c = abs(d).bit_length()
        extra = d if d >= 0 else d + (1 << c) - 1
        word = ((codes[c] << c) | extra) << 1
        to_word[d + 255], to_diff[word] = word, d
    return to_word, to_diff


@lru_cache
def frame_header(rows: int, width: int) -> bytes:
    counts, symbols, _ = _dc_codes()
    quant = bytes([0] + [8] * 64)
    return (
        b"\xff\xd8"
        + _segment(0xDB, quant)
        + _segment(0xC0, struct.pack(">BHHBBBB", 8, rows * 8, width * 8, 1, 1, 0x11, 0))
        + _segment(0xC4, bytes([0x00, *counts, *symbols]))
        + _segment(0xC4, bytes([0x10, 1, *[0] * 15, 0x00]))
        + _segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0]))
    )


def encode_frame(samples: np.ndarray) -> bytes:
    """A (rows x width) array of 8-bit samples as one JPEG image."""
    values = samples.astype(np.int16).ravel()
    diff = np.diff(values, prepend=np.int16(128))
    return frame_header(*samples.shape) + _block_words()[0][diff + 255].astype(">u2").tobytes() + b"\xff\xd9"


@dataclass
class _Part:
    """One colour component of a frame."""

    wide: int  # sampling factors
    high: int
    quant: int
    columns: int = 0  # of blocks, padded to whole units
    rows: int = 0
    level: int = 0
    coefficients: np.ndarray | None = None


@lru_cache(64)
def _lookup(counts: tuple[int, ...], symbols: tuple[int, ...]) -> tuple[list[int], list[int]]:
    """Of the next 16 bits: (length of the code in front, or 0, and its symbol)."""
    lengths, found, code, k = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64), 0, 0
    for length, count in enumerate(counts, 1):
        for _ in range(count):
            first, last = code << (16 - length), (code + 1) << (16 - length)
            lengths[first:last], found[first:last] = length, symbols[k]
            code, k = code + 1, k + 1
        code <<= 1
    return lengths.tolist(), found.tolist()


@lru_cache
def _cosines() -> np.ndarray:
    k, x = np.arange(8)[:, None], np.arange(8)[None, :]
    return np.cos((2 * x + 1) * k * np.pi / 16) * np.where(k == 0, np.sqrt(1 / 8), 0.5)


def _scan_end(image: bytes, at: int) -> int:
    """Where the coded data from ``at`` on end: the next marker that is neither a stuffed byte nor a restart."""
    while True:
        at = image.find(b"\xff", at)
        if at < 0 or at + 1 >= len(image):
            return len(image)
        if image[at + 1] and not 0xD0 <= image[at + 1] <= 0xD7 and image[at + 1] != 0xFF:
            return at
        at += 1 if image[at + 1] == 0xFF else 2


def _parts_of_scan(scan: bytes) -> list[bytes]:
    """The coded data between restart markers, without stuffed bytes."""
    out, begin, at = [], 0, 0
    while (at := scan.find(b"\xff", at)) >= 0:
        if at + 1 < len(scan) and 0xD0 <= scan[at + 1] <= 0xD7:
            out.append(scan[begin:at])
            begin = at + 2
        at += 2
    return [p.replace(b"\xff\x00", b"\xff") for p in (*out, scan[begin:])]


def _decode_scan(scan: bytes, units: list[list[tuple[_Part, int]]], tables: dict[int, tuple], restart: int) -> None:
    """Huffman decoding.  ``units``: for each unit of the scan its blocks as (component, block number); ``tables``: the
    lookups (DC, AC) by component identity."""
    parts, done = _parts_of_scan(scan), 0
    for part in parts:
        stop = min(len(units), done + restart) if restart else len(units)
        at = acc = have = 0
        for unit in units[done:stop]:
            for c, block in unit:
                (dc_size, dc_symbol), (ac_size, ac_symbol) = tables[id(c)]
                row, k = c.coefficients[block], 0
                while k < 64:
                    if have < 32:
                        acc = (acc & ((1 << have) - 1)) << 48 | int.from_bytes(part[at : at + 6].ljust(6, b"\0"), "big")
                        at, have = at + 6, have + 48
                    bits = acc >> (have - 16) & 0xFFFF
                    size, symbol = (ac_size[bits], ac_symbol[bits]) if k else (dc_size[bits], dc_symbol[bits])
                    if not size or at - have // 8 > len(part) + 2:
                        raise ValueError("broken scan")
                    have -= size
                    extra = symbol & 15
                    value = 0
                    if extra:
                        have -= extra
                        value = acc >> have & ((1 << extra) - 1)
                        if not value >> (extra - 1):
                            value -= (1 << extra) - 1
                    if not k:
                        c.level += value
                        row[0] = c.level
                        k = 1
                    elif extra:
                        k += symbol >> 4
                        if k > 63:
                            raise ValueError("broken scan")
                        row[ZIGZAG[k]] = value
                        k += 1
                    elif symbol == 0xF0:
                        k += 16
                    else:
                        break
        done = stop
        for c in {id(c): c for unit in units for c, _ in unit}.values():
            c.level = 0
    if done < len(units):
        raise ValueError("broken scan")


def _parsed(image: bytes) -> tuple[list[_Part], tuple[int, int], dict[int, np.ndarray]]:
    """(components with their coefficients, (height, width), quantisers by number, in rows) of a baseline JPEG."""
    if image[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG image")
    at, quant, restart, size = 2, {}, 0, None
    codes = {(kind, n): table for kind, some in ((0, STANDARD_DC), (1, STANDARD_AC)) for n, table in enumerate(some)}
    found: dict[int, _Part] = {}
    seen = False
    while at + 4 <= len(image):
        if image[at] != 0xFF:
            raise ValueError("broken JPEG segment")
        marker = image[at + 1]
        if marker == 0xFF:
            at += 1
            continue
        if marker == 0xD9:
            break
        length = struct.unpack_from(">H", image, at + 2)[0]
        body = image[at + 4 : at + 2 + length]
        if len(body) != length - 2:
            raise ValueError("broken JPEG segment")
        at += 2 + length
        if marker == 0xDB:
            while body:
                wide = 1 + (body[0] >> 4)
                values = np.frombuffer(body[1 : 1 + 64 * wide], ">u2" if wide == 2 else "u1")
                quant[body[0] & 15] = np.zeros(64)
                quant[body[0] & 15][list(ZIGZAG)] = values
                body = body[1 + 64 * wide :]
        elif marker in (0xC0, 0xC1):
            _, high, across, count = struct.unpack_from(">BHHB", body)
            size = (high, across)
            for i in range(count):
                name, sampling, q = body[6 + 3 * i : 9 + 3 * i]
                found[name] = _Part(sampling >> 4, sampling & 15, q)
            most = max(c.wide for c in found.values()), max(c.high for c in found.values())
            units = -(-across // (8 * most[0])), -(-high // (8 * most[1]))
            for c in found.values():
                c.columns, c.rows = units[0] * c.wide, units[1] * c.high
                c.coefficients = np.zeros((c.columns * c.rows, 64), np.int32)
        elif 0xC2 <= marker <= 0xCF and marker not in (0xC4, 0xC8, 0xCC):
            raise ValueError("only baseline JPEG is decoded (this frame is progressive, lossless or arithmetic)")
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                codes[body[0] >> 4, body[0] & 15] = (tuple(body[1:17]), tuple(body[17 : 17 + n]))
                body = body[17 + n :]
        elif marker == 0xDD:
            restart = struct.unpack(">H", body[:2])[0]
        elif marker == 0xDA:
            if size is None:
                raise ValueError("no frame header")
            chosen = [(found[body[1 + 2 * i]], body[2 + 2 * i]) for i in range(body[0])]
            tables = {id(c): (_lookup(*codes[0, t >> 4]), _lookup(*codes[1, t & 15])) for c, t in chosen}
            end = _scan_end(image, at)
            if len(chosen) == 1:  # one component: its own blocks, row by row, without padding
                c = chosen[0][0]
                across, down = -(-(-(-size[1] * c.wide // most[0])) // 8), -(-(-(-size[0] * c.high // most[1])) // 8)
                plan = [[(c, y * c.columns + x)] for y in range(down) for x in range(across)]
            else:
                plan = [[(c, (uy * c.high + y) * c.columns + ux * c.wide + x) for c, _ in chosen for y in range(c.high) for x in range(c.wide)] for uy in range(units[1]) for ux in range(units[0])]
            for c, _ in chosen:
                c.level = 0
            _decode_scan(image[at:end], plan, tables, restart)
            at, seen = end, True
    if not seen:
        raise ValueError("no frame header" if size is None else "no scan")
    return list(found.values()), size, quant


def _wider(plane: np.ndarray, times: int) -> np.ndarray:
    """Rows of a plane brought to full resolution: doubled ones lie between their neighbours (3 : 1), others repeat."""
    if times != 2:
        return plane.repeat(times, axis=0)
    out = np.empty((2 * len(plane), plane.shape[1]))
    out[::2] = (3 * plane + np.concatenate([plane[:1], plane[:-1]])) / 4
    out[1::2] = (3 * plane + np.concatenate([plane[1:], plane[-1:]])) / 4
    return out


def decode_image(image: bytes, luma_only: bool = False) -> np.ndarray:
    """The pixels of a baseline JPEG: height x width if grey (or ``luma_only``), else height x width x 3 (RGB)."""
    parts, (high, across), quant = _parsed(image)
    most = max(c.wide for c in parts), max(c.high for c in parts)
    planes, a = [], _cosines()
    for c in parts[:1] if luma_only else parts:
        blocks = (c.coefficients * quant[c.quant]).reshape(-1, 8, 8)
        pixels = np.einsum("ki,nkl,lj->nij", a, blocks, a, optimize=True) + 128
        plane = pixels.reshape(c.rows, c.columns, 8, 8).swapaxes(1, 2).reshape(c.rows * 8, c.columns * 8)
        plane = plane[: -(-high * c.high // most[1]), : -(-across * c.wide // most[0])]
        planes.append(_wider(_wider(plane, most[1] // c.high).T, most[0] // c.wide).T[:high, :across])
    if len(planes) < 3:
        out = planes[0]
    else:
        y, b, r = planes[0], planes[1] - 128, planes[2] - 128
        out = np.stack([y + 1.402 * r, y - 0.344136 * b - 0.714136 * r, y + 1.772 * b], axis=-1)
    return np.clip(np.rint(out), 0, 255).astype(np.uint8)


def decode_frame(image: bytes) -> np.ndarray:
    """The samples (one for each block) of a frame of :func:`write_avi`."""
    at = image.find(b"\xff\xda")
    size = struct.unpack_from(">HH", image, image.find(b"\xff\xc0") + 5) if at > 0 else (0, 0)
    rows, width = size[0] // 8, size[1] // 8
    head = frame_header(rows, width)
    scan = image[len(head) : -2]
    if not image.startswith(head) or not image.endswith(b"\xff\xd9") or len(scan) != 2 * rows * width:
        raise ValueError("not a frame of one sample a block")
    diff = _block_words()[1][np.frombuffer(scan, ">u2")]
    if (diff < -255).any():
        raise ValueError("a block has an unknown code")
    return np.clip(128 + np.cumsum(diff, dtype=np.int64), 0, 255).astype(np.uint8).reshape(rows, width)


def luma_of(image: bytes) -> np.ndarray:
    """What shots are told by: the samples of a stored frame, or the luma of any other."""
    try:
        return decode_frame(image)
    except ValueError:
        return decode_image(image, luma_only=True)


def _chunk(name: bytes, body: bytes) -> bytes:
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) & 1)


def _list(name: bytes, *chunks: bytes) -> bytes:
    return _chunk(b"LIST", name + b"".join(chunks))


def write_avi(payload: bytes, width: int = WIDTH, max_rows: int = MAX_ROWS, rate: int = FRAME_RATE) -> bytes:
    """Store a payload (bytes as samples) as frames of one size; the length goes into the comment."""
    rows = min(max_rows, max(1, -(-len(payload) // width)))
    per = rows * width
    count = max(1, -(-len(payload) // per))
    samples = np.zeros(count * per, np.uint8)
    samples[: len(payload)] = np.frombuffer(payload, np.uint8)
    frames = [encode_frame(f) for f in samples.reshape(count, rows, width)]
    largest = max(map(len, frames))
    main = struct.pack("<14I", 1_000_000 // rate, largest * rate, 0, 0x10, count, 0, 1, largest, width * 8, rows * 8, 0, 0, 0, 0)
    stream = b"vidsMJPG" + struct.pack("<IHHIIIIIIII4H", 0, 0, 0, 0, 1, rate, 0, count, largest, 0xFFFFFFFF, 0, 0, 0, width * 8, rows * 8)
    shape = struct.pack("<IiiHH4sIiiII", 40, width * 8, rows * 8, 1, 8, b"MJPG", width * rows * 64, 0, 0, 0, 0)
    places, at = [], 4
    for f in frames:
        places.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(f)))
        at += 8 + len(f) + (len(f) & 1)
    body = (
        _list(b"hdrl", _chunk(b"avih", main), _list(b"strl", _chunk(b"strh", stream), _chunk(b"strf", shape)))
        + _list(b"INFO", _chunk(b"ICMT", f"payload={len(payload)}".encode()))
        + _list(b"movi", *[_chunk(b"00dc", f) for f in frames])
        + _chunk(b"idx1", b"".join(places))
    )
    return _chunk(b"RIFF", b"AVI " + body)


def read_avi(data: bytes) -> dict:
    """{rate, payload (or None), frames: [bytes], indexed}: walks the RIFF chunks."""
    if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
        raise ValueError("not an AVI file")
    out: dict = {"rate": float(FRAME_RATE), "payload": None, "frames": [], "indexed": False}
    movi, index = (0, 0), b""

    def walk(at: int, end: int) -> None:
        nonlocal movi, index
        while at + 8 <= end:
            name, size = data[at : at + 4], struct.unpack_from("<I", data, at + 4)[0]
            if at + 8 + size > end:
                raise ValueError("a chunk reaches beyond its list")
            body = at + 8
            if name == b"LIST":
                if data[body : body + 4] == b"movi":
                    movi = (body, body + size)
                else:
                    walk(body + 4, body + size)
            elif name == b"avih":
                out["rate"] = 1e6 / max(1, struct.unpack_from("<I", data, body)[0])
            elif name == b"ICMT" and data[body : body + 8] == b"payload=":
                out["payload"] = int(data[body + 8 : body + size].rstrip(b"\0"))
            elif name == b"idx1":
                index = data[body : body + size]
            at = body + size + (size & 1)

    walk(12, min(len(data), 8 + struct.unpack_from("<I", data, 4)[0]))
    start, end = movi
    if index:
        out["indexed"] = True
        entries = list(struct.iter_unpack("<4sIII", index[: len(index) // 16 * 16]))
        base = start if entries and data[start + entries[0][2] : start + entries[0][2] + 4] == entries[0][0] else 0  # offsets count from the list or from the file
        out["frames"] = [data[base + at + 8 : base + at + 8 + size] for name, _, at, size in entries if name[2:] in (b"dc", b"db")]
    else:
        at = start + 4
        while at + 8 <= end:
            name, size = data[at : at + 4], struct.unpack_from("<I", data, at + 4)[0]
            if name == b"LIST":  # a group of chunks that belong together: go into it
                at += 12
                continue
            if name[2:] in (b"dc", b"db"):
                out["frames"].append(data[at + 8 : at + 8 + size])
            at += 8 + size + (size & 1)
    return out


def shots(frames: list[np.ndarray]) -> list[tuple[int, int]]:
    """(first frame, number of frames) of each shot, by adaptive differences of histograms."""
    if not frames:
        return []
    if len(frames) == 1:
        return [(0, 1)]
    hist = np.stack([np.bincount(f.ravel() >> 3, minlength=BINS) / f.size for f in frames])
    diff = np.abs(np.diff(hist, axis=0)).sum(axis=1) / 2
    total, squares = (np.concatenate([[0.0], np.cumsum(x)]) for x in (diff, diff**2))
    i = np.arange(len(diff))
    lo, hi = np.maximum(0, i - SPAN), np.minimum(len(diff), i + SPAN + 1)
    others = np.maximum(hi - lo - 1, 1)  # a difference is judged by the others around it
    mean = (total[hi] - total[lo] - diff) / others
    spread = np.sqrt(np.maximum((squares[hi] - squares[lo] - diff**2) / others - mean**2, 0))
    cuts = np.flatnonzero((diff > mean + CUT_SIGMAS * spread) & (diff > CUT_FLOOR)) + 1
    edges = [0, *cuts.tolist(), len(frames)]
    return [(a, b - a) for a, b in zip(edges, edges[1:], strict=False)]


def clips_of(data: bytes) -> list[dict]:
    """Timed clip rows of one file."""
    found = read_avi(data)
    ms = 1000 / found["rate"]
    return [{"clip": k, "first_frame": a, "frames": n, "start_ms": round(a * ms), "end_ms": round((a + n) * ms)} for k, (a, n) in enumerate(shots([luma_of(f) for f in found["frames"] if f]))]


_CLIP = T.StructType([T.StructField("clip", T.IntegerType()), T.StructField("first_frame", T.IntegerType()), T.StructField("frames", T.IntegerType()), T.StructField("start_ms", T.LongType()), T.StructField("end_ms", T.LongType()), T.StructField("problem", T.StringType())])


def clips(df: DataFrame, media: str = "media") -> DataFrame:
    """One row for each clip: the other columns of ``df``, then clip, first_frame, frames, start_ms, end_ms; a broken file
    gives one row with ``problem``."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    kept = [c for c in df.columns if c != media and c not in _CLIP.names]
    schema = T.StructType([*[df.schema[c] for c in kept], *_CLIP])
    arrow, own = to_arrow_schema(schema), to_arrow_schema(_CLIP)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, media, 8_000_000):
            rows, out = [], []
            for i, data in enumerate(as_bytes(part.column(len(kept)))):
                if data is None:
                    continue
                try:
                    found = clips_of(data)
                except (ValueError, struct.error, IndexError, KeyError) as e:
                    found = [{"problem": str(e)}]
                rows += [i] * len(found)
                out += found
            made = pa.RecordBatch.from_pylist(out, schema=own)
            take = pa.array(rows, pa.int64())
            yield pa.RecordBatch.from_arrays([*[part.column(i).take(take) for i in range(len(kept))], *made.columns], schema=arrow)

    return df.select(*kept, media).mapInArrow(run, schema)


def store(df: DataFrame, text: str = "text", name: str = "media") -> DataFrame:
    """``df`` without ``text`` and with the text's bytes (padded to a positive multiple of 64) stored as an AVI column."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    kept = [c for c in df.columns if c not in (text, name)]
    schema = T.StructType([*[df.schema[c] for c in kept], T.StructField(name, T.BinaryType())])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, text, 4_000_000):
            media = [write_avi(padded(t or b"")) for t in as_bytes(part.column(len(kept)))]
            yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(len(kept))], pa.array(media, pa.binary())], schema=arrow)

    return df.select(*kept, text).mapInArrow(run, schema)


def padded(data: bytes) -> bytes:
    return data + b"\0" * (max(64, -(-len(data) // 64) * 64) - len(data))


_FEATURES = T.StructType([
    T.StructField("n_bytes", T.LongType()), T.StructField("payload_bytes", T.LongType()), T.StructField("payload_sha256", T.StringType()), T.StructField("tail_crc32", T.LongType()),
    T.StructField("media_bytes", T.LongType()), T.StructField("media_sha256", T.StringType()), T.StructField("feature", T.StringType()),
])


def features_of(data: bytes) -> tuple[bytes, str]:
    """(the payload as read back from the stored file, the times of all its clips and mean levels as text)."""
    found = read_avi(data)
    frames = [decode_frame(f) for f in found["frames"]]
    samples = np.concatenate([f.ravel() for f in frames])[: found["payload"]]
    ms = 1000 / found["rate"]
    runs = shots(frames)
    clips_ = ",".join(f"{round(a * ms)}-{round((a + n) * ms)}" for a, n in runs)
    return samples.tobytes(), f"frames={len(frames)};clips={len(runs)};times={clips_};mean={int(samples.sum(dtype=np.int64)) * 100 // max(1, len(samples))}"


def stored_features(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` without ``text``, with the digests of the payload read back from its stored form, the digests of that form
    and a feature text.  Storing and reading share one task, so media never travel between processes."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    kept = [c for c in df.columns if c != text and c not in _FEATURES.names]
    schema = T.StructType([*[df.schema[c] for c in kept], *_FEATURES])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, text, 8_000_000):
            rows = []
            for t in as_bytes(part.column(len(kept))):
                media = write_avi(padded(t or b""))
                payload, feature = features_of(media)
                rows.append((len(t or b""), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature))
            if rows:
                own = [pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), [arrow.field(len(kept) + i) for i in range(len(_FEATURES))], strict=True)]
                yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(len(kept))], *own], schema=arrow)

    return df.select(*kept, text).mapInArrow(run, schema)
