"""PNG, animated PNG and KML, with the standard library alone."""

from __future__ import annotations

import struct
import zlib
from xml.sax.saxutils import escape

import numpy as np

SIGNATURE = b"\x89PNG\r\n\x1a\n"


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def _header(w: int, h: int) -> bytes:
    return _chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 6, 0, 0, 0))


def _packed(rgba: np.ndarray) -> bytes:
    h, w, _ = rgba.shape
    return zlib.compress(np.concatenate([np.zeros((h, 1), np.uint8), rgba.reshape(h, w * 4)], axis=1).tobytes(), 6)


def png(rgba: np.ndarray) -> bytes:
    """An image of height x width x 4 bytes."""
    rgba = np.ascontiguousarray(rgba, np.uint8)
    return SIGNATURE + _header(rgba.shape[1], rgba.shape[0]) + _chunk(b"IDAT", _packed(rgba)) + _chunk(b"IEND", b"")


def strip(rgba: np.ndarray) -> bytes:
    """Rows of an image, packed so that strips can follow each other: sum and length of the plain bytes, then the packed ones."""
    h, w, _ = rgba.shape
    plain = np.concatenate([np.zeros((h, 1), np.uint8), rgba.reshape(h, w * 4)], axis=1).tobytes()
    packer = zlib.compressobj(6, zlib.DEFLATED, -15)
    return struct.pack(">II", zlib.adler32(plain), len(plain)) + packer.compress(plain) + packer.flush(zlib.Z_FULL_FLUSH)


#: Fixed value: the modulus of the check sum.
ADLER = 65_521


def png_of_strips(strips: list[bytes], width: int, height: int) -> bytes:
    """An image from the packed strips of its rows, in order."""
    a, b, body = 1, 0, []
    for s in strips:
        sums, n = struct.unpack(">II", s[:8])
        low, high = sums & 0xFFFF, sums >> 16
        # The sum of two strings one after the other follows from theirs and the second one's length.
        a, b = (a + low - 1) % ADLER, (b + high + (a - 1) * n) % ADLER
        body.append(s[8:])
    data = b"\x78\x9c" + b"".join(body) + b"\x03\x00" + struct.pack(">I", b << 16 | a)
    return SIGNATURE + _header(width, height) + _chunk(b"IDAT", data) + _chunk(b"IEND", b"")


def _body(data: bytes) -> tuple[bytes, bytes]:
    """The header and the packed rows of an image that png() made."""
    at, head, body = 8, b"", b""
    while at < len(data):
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        part = data[at + 8 : at + 8 + n]
        head, body = (part, body) if kind == b"IHDR" else (head, body + part) if kind == b"IDAT" else (head, body)
        at += n + 12
    return head, body


def png_decode(data: bytes) -> np.ndarray:
    """The pixels of an image that png() made."""
    if not data.startswith(SIGNATURE):
        raise ValueError("not a PNG")
    at, body, w, h = 8, b"", 0, 0
    while at < len(data):
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        part = data[at + 8 : at + 8 + n]
        if kind == b"IHDR":
            w, h = struct.unpack(">II", part[:8])
        elif kind == b"IDAT":
            body += part
        at += n + 12
    return np.frombuffer(zlib.decompress(body), np.uint8).reshape(h, w * 4 + 1)[:, 1:].reshape(h, w, 4)


def apng(frames: list[np.ndarray | bytes], delay_ms: int = 200) -> bytes:
    """Frames in order, as arrays or as images that png() made, shown again and again."""
    packed = [_body(f if isinstance(f, bytes) else png(f)) for f in frames]
    w, h = struct.unpack(">II", packed[0][0][:8])
    out, seq = SIGNATURE + _header(w, h) + _chunk(b"acTL", struct.pack(">II", len(frames), 0)), 0
    for i, (_, data) in enumerate(packed):
        out += _chunk(b"fcTL", struct.pack(">IIIIIHHBB", seq, w, h, 0, 0, delay_ms, 1000, 0, 0))
        seq += 1
        if i:
            data, kind = struct.pack(">I", seq) + data, b"fdAT"
            seq += 1
        else:
            kind = b"IDAT"
        out += _chunk(kind, data)
    return out + _chunk(b"IEND", b"")


def kml(lat0: float, lat1: float, lon0: float, lon1: float, href: str, name: str, begin: str | None = None) -> str:
    """An overlay document that puts an image on the globe."""
    when = f"<TimeStamp><when>{escape(begin)}</when></TimeStamp>" if begin else ""
    return (
        '<?xml version="1.0" encoding="UTF-8"?><kml xmlns="http://www.opengis.net/kml/2.2"><Document><GroundOverlay>'
        f"<name>{escape(name)}</name>{when}<Icon><href>{escape(href)}</href></Icon>"
        f"<LatLonBox><north>{lat1}</north><south>{lat0}</south><east>{lon1}</east><west>{lon0}</west></LatLonBox></GroundOverlay></Document></kml>"
    )
