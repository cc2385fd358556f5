"""A small PNG codec over zlib, with the density chunk: writes 8-bit grey or RGB, reads every kind but interlaced ones."""

from __future__ import annotations

import struct
import zlib

import numpy as np

SIGNATURE = b"\x89PNG\r\n\x1a\n"
PER_METRE = 39.3700787


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def encode(pixels: np.ndarray, dpi: int | None = None) -> bytes:
    """(h, w) grey or (h, w, 3) RGB bytes to a PNG file."""
    h, w = pixels.shape[:2]
    rgb = pixels.ndim == 3
    lines = np.zeros((h, 1 + w * (3 if rgb else 1)), dtype=np.uint8)  # a filter byte of 0, then the row
    lines[:, 1:] = pixels.reshape(h, -1)
    out = SIGNATURE + _chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 2 if rgb else 0, 0, 0, 0))
    if dpi:
        unit = round(dpi * PER_METRE)
        out += _chunk(b"pHYs", struct.pack(">IIB", unit, unit, 1))
    return out + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 6)) + _chunk(b"IEND", b"")


#: Samples a pixel of each colour type.
SAMPLES = {0: 1, 2: 3, 3: 1, 4: 2, 6: 4}


def header(data: bytes) -> tuple[int, int, int, int] | None:
    """(width, height, bits a sample, colour type), or nothing if it is no PNG that this codec reads."""
    if len(data) < 33 or data[:8] != SIGNATURE or data[12:16] != b"IHDR":
        return None
    w, h, depth, colour, _, _, lace = struct.unpack(">IIBBBBB", data[16:29])
    known = depth in (8, 16) or depth in (1, 2, 4) and colour in (0, 3)
    return (w, h, depth, colour) if w and h and colour in SAMPLES and known and not lace else None


def decode(data: bytes) -> tuple[np.ndarray, int | None]:
    """Grey or RGB pixels of 8 bits and density; alpha is left out. Raises ValueError on anything broken."""
    head = header(data)
    if head is None:
        raise ValueError("not a readable PNG")
    w, h, depth, colour = head
    at, body, dpi, palette = 8, b"", None, None
    while at < len(data):
        if at + 12 > len(data):
            raise ValueError("truncated")
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        part = data[at + 8 : at + 8 + n]
        if len(part) < n or struct.unpack(">I", data[at + 8 + n : at + 12 + n] or b"\0\0\0\0")[0] != zlib.crc32(kind + part):
            raise ValueError("damaged")
        if kind == b"IDAT":
            body += part
        elif kind == b"PLTE":
            palette = np.frombuffer(part, np.uint8).reshape(-1, 3)
        elif kind == b"pHYs" and part[8] == 1:
            dpi = round(struct.unpack(">I", part[:4])[0] / PER_METRE)
        at += 12 + n
    bits = depth * SAMPLES[colour]
    stride, step = -(-w * bits // 8), max(1, bits // 8)
    try:
        raw = np.frombuffer(zlib.decompress(body), dtype=np.uint8).reshape(h, 1 + stride)
    except (zlib.error, ValueError) as e:
        raise ValueError(str(e)) from e
    out = np.zeros((h, stride), dtype=np.uint8)
    before = np.zeros(stride, dtype=np.int64)
    for y in range(h):
        before = _unfilter(int(raw[y, 0]), raw[y, 1:].astype(np.int64), before, step)
        out[y] = before
    return _pixels(out, w, depth, colour, palette), dpi


def _pixels(rows: np.ndarray, w: int, depth: int, colour: int, palette: np.ndarray | None) -> np.ndarray:
    if depth == 16:
        rows = rows[:, ::2]  # the high bytes
    elif depth < 8:
        bits = np.unpackbits(rows, axis=1).reshape(len(rows), -1, depth)[:, :w]
        rows = bits @ (1 << np.arange(depth - 1, -1, -1))
        rows = (rows * (255 // ((1 << depth) - 1)) if colour == 0 else rows).astype(np.uint8)
    px = rows.reshape(len(rows), w, SAMPLES[colour])
    if colour == 3:
        if palette is None or px.max(initial=0) >= len(palette):
            raise ValueError("damaged")
        return palette[px[:, :, 0]]
    return np.ascontiguousarray(px[:, :, :3] if colour in (2, 6) else px[:, :, 0])


def _unfilter(kind: int, row: np.ndarray, up: np.ndarray, bpp: int) -> np.ndarray:
    if kind == 0:
        return row
    if kind == 2:
        return (row + up) & 255
    if kind == 1:  # sums along the row, each of a pixel's bytes by itself
        wide = np.zeros(-(-len(row) // bpp) * bpp, dtype=np.int64)
        wide[: len(row)] = row
        return (wide.reshape(-1, bpp).cumsum(axis=0) & 255).reshape(-1)[: len(row)]
    # each byte needs the one to its left: plain integers are quicker than numpy's
    own, above, out = row.tolist(), up.tolist(), []
    for i, v in enumerate(own):
        a = out[i - bpp] if i >= bpp else 0
        b = above[i]
        if kind == 3:
            p = (a + b) >> 1
        elif kind == 4:
            c = above[i - bpp] if i >= bpp else 0
            t = a + b - c
            pa, pb, pc = abs(t - a), abs(t - b), abs(t - c)
            p = a if pa <= pb and pa <= pc else b if pb <= pc else c
        else:
            raise ValueError("damaged")
        out.append((v + p) & 255)
    return np.array(out, dtype=np.int64)
