"""Image formats other than PNG, over numpy: BMP, PNM and GIF (first picture), and telling formats by their first bytes.

``DECODERS`` maps a format to a function from bytes to (pixels, density); a caller can hand over more of them. Files in formats
that the JVM reads (JPEG among them) are decoded there by ``images.load``."""

from __future__ import annotations

import re
import struct

import numpy as np

from pairlab.operators import png

#: First bytes of each format.
MAGIC = {"png": png.SIGNATURE, "jpeg": b"\xff\xd8\xff", "gif": b"GIF8", "bmp": b"BM", "pgm": b"P5", "ppm": b"P6", "tiff": b"II*\x00", "webp": b"RIFF"}


def sniff(data: bytes) -> str | None:
    return next((name for name, magic in MAGIC.items() if data.startswith(magic)), None)


def encode_bmp(pixels: np.ndarray, dpi: int | None = None) -> bytes:
    """24-bit rows from the bottom up, each a multiple of four bytes."""
    rgb = np.repeat(pixels[:, :, None], 3, axis=2) if pixels.ndim == 2 else pixels
    h, w = rgb.shape[:2]
    rows = np.zeros((h, -(-3 * w // 4) * 4), dtype=np.uint8)
    rows[:, : 3 * w] = rgb[::-1, :, ::-1].reshape(h, -1)
    unit = round((dpi or 0) * png.PER_METRE)
    info = struct.pack("<IiiHHIIiiII", 40, w, h, 1, 24, 0, rows.size, unit, unit, 0, 0)
    return b"BM" + struct.pack("<IHHI", 54 + rows.size, 0, 0, 54) + info + rows.tobytes()


def decode_bmp(data: bytes) -> tuple[np.ndarray, int | None]:
    try:
        start = struct.unpack("<I", data[10:14])[0]
        size, w, h, _, bits, packed, _, unit, _, colours, _ = struct.unpack("<IiiHHIIiiII", data[14:54])
    except struct.error as e:
        raise ValueError("truncated") from e
    if size < 40 or packed or bits not in (8, 24, 32) or w <= 0 or not h:
        raise ValueError("a kind of BMP that isn't read")
    n, width = abs(h), bits // 8
    stride = -(-w * width // 4) * 4
    if len(data) < start + stride * n:
        raise ValueError("truncated")
    rows = np.frombuffer(data, np.uint8, stride * n, start).reshape(n, stride)[:, : w * width].reshape(n, w, width)
    rows = rows[::-1] if h > 0 else rows
    dpi = round(unit / png.PER_METRE) or None
    if width == 1:
        table = np.frombuffer(data, np.uint8, 4 * (colours or 256), 14 + size).reshape(-1, 4)[:, 2::-1]
        return table[np.minimum(rows[:, :, 0], len(table) - 1)], dpi
    return np.ascontiguousarray(rows[:, :, 2::-1]), dpi


def encode_pnm(pixels: np.ndarray) -> bytes:
    h, w = pixels.shape[:2]
    return f"P{5 if pixels.ndim == 2 else 6}\n{w} {h}\n255\n".encode() + pixels.tobytes()


def decode_pnm(data: bytes) -> tuple[np.ndarray, int | None]:
    head = re.match(rb"P([56])\s+(?:#.*\n\s*)*(\d+)\s+(\d+)\s+(\d+)\s", data)
    if head is None or int(head[4]) != 255:
        raise ValueError("a kind of PNM that isn't read")
    w, h, channels = int(head[2]), int(head[3]), 1 if head[1] == b"5" else 3
    if not w or not h or len(data) - head.end() < w * h * channels:
        raise ValueError("truncated")
    px = np.frombuffer(data, np.uint8, w * h * channels, head.end())
    return px.reshape((h, w) if channels == 1 else (h, w, 3)), None


def encode_gif(pixels: np.ndarray) -> bytes:
    """A grey picture: nine-bit codes with the table cleared before it grows to ten."""
    h, w = pixels.shape[:2]
    table = bytes(v for i in range(256) for v in (i, i, i))
    codes = []
    for lo in range(0, h * w, 250):
        codes += [256, *pixels.reshape(-1)[lo : lo + 250].tolist()]
    bits = np.unpackbits(np.array([*codes, 257], dtype="<u2").view(np.uint8).reshape(-1, 2), axis=1, bitorder="little")[:, :9]
    body = np.packbits(bits.reshape(-1), bitorder="little").tobytes()
    blocks = b"".join(bytes([len(body[i : i + 255])]) + body[i : i + 255] for i in range(0, len(body), 255))
    return b"GIF89a" + struct.pack("<HHBBB", w, h, 0xF7, 0, 0) + table + b"," + struct.pack("<HHHHB", 0, 0, w, h, 0) + b"\x08" + blocks + b"\x00;"


def _unpacked(body: bytes, least: int, n: int) -> np.ndarray:
    """LZW codes of at least ``least`` + 1 bits to ``n`` colour numbers."""
    clear, out = 1 << least, bytearray()
    table: list[bytes] = []
    size, last, held, have = least + 1, None, 0, 0
    for byte in body:
        held |= byte << have
        have += 8
        while have >= size:
            code, held, have = held & ((1 << size) - 1), held >> size, have - size
            if code == clear:
                table, size, last = [bytes([i]) for i in range(clear)] + [b"", b""], least + 1, None
                continue
            if code == clear + 1 or len(out) >= n:
                return np.frombuffer(bytes(out[:n]), np.uint8)
            if not table or code > len(table) or (code == len(table) and last is None):
                raise ValueError("damaged")
            entry = table[code] if code < len(table) else last + last[:1]
            out += entry
            if last is not None and len(table) < 4096:
                table.append(last + entry[:1])
            last = entry
            if len(table) == 1 << size and size < 12:
                size += 1
    return np.frombuffer(bytes(out[:n]), np.uint8)


def decode_gif(data: bytes) -> tuple[np.ndarray, int | None]:
    try:
        flags, at = data[10], 13
        colours = None
        if flags & 0x80:
            n = 2 << (flags & 7)
            colours, at = np.frombuffer(data, np.uint8, 3 * n, at).reshape(n, 3), at + 3 * n
        while data[at] == 0x21:  # an extension: its kind, then blocks
            at += 2
            while data[at]:
                at += 1 + data[at]
            at += 1
        if data[at] != 0x2C:
            raise ValueError("no picture")
        w, h, own = struct.unpack("<HHB", data[at + 5 : at + 10])
        at += 10
        if own & 0x80:
            n = 2 << (own & 7)
            colours, at = np.frombuffer(data, np.uint8, 3 * n, at).reshape(n, 3), at + 3 * n
        if colours is None or not w or not h:
            raise ValueError("a kind of GIF that isn't read")
        least, at, body = data[at], at + 1, b""
        while data[at]:
            part = data[at + 1 : at + 1 + data[at]]
            body, at = body + part, at + 1 + data[at]
    except (IndexError, struct.error) as e:
        raise ValueError("truncated") from e
    numbers = _unpacked(body, least, w * h)
    if len(numbers) < w * h:
        raise ValueError("truncated")
    px = colours[np.minimum(numbers, len(colours) - 1)].reshape(h, w, 3)
    if own & 0x40:  # rows in four passes
        order = [y for start, step in ((0, 8), (4, 8), (2, 4), (1, 2)) for y in range(start, h, step)]
        px = px[np.argsort(order)]
    return px, None


DECODERS = {"png": png.decode, "bmp": decode_bmp, "pgm": decode_pnm, "ppm": decode_pnm, "gif": decode_gif}
