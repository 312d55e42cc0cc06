"""Media columns: bytes as 8-bit grey PNG images in binary columns, and cosine-transform hashes of images.

Writer and reader are our own: a signature, checked chunks (length, type, data, CRC-32), one zlib stream of
filtered rows, each row under the one of three filters that suits it best. The reader tests every checksum and undoes
all five row filters with numpy, many rows at a time. The hash shrinks the
image to 32 x 32 by block means, takes the 8 x 8 lowest frequencies of its cosine transform and notes which exceed
their median.

Defined results: a null text is the empty text; its payload is one row of padding. Equal texts give equal images
and hashes. Repeated rows give repeated results. An empty table gives an empty table. A damaged image raises
ValueError in decode_png and gives nulls in read_media(on_error="null").
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH = 576
PAD = 255
SIGNATURE = b"\x89PNG\r\n\x1a\n"
SIDE, LOW = 32, 8


def chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def _filtered(pixels: np.ndarray, f: int) -> np.ndarray:
    """Every row under filter f: 0 none, 1 left, 2 up, 3 average, 4 predictor; one byte a pixel."""
    if f == 0:
        return pixels
    h, w = pixels.shape
    left, up, corner = (np.zeros((h, w), np.int16) for _ in range(3))
    left[:, 1:], up[1:], corner[1:, 1:] = pixels[:, :-1], pixels[:-1], pixels[:-1, :-1]
    guess = left if f == 1 else up if f == 2 else (left + up) >> 1 if f == 3 else _predictor(left, up, corner)
    return (pixels - guess).astype(np.uint8)


def _predictor(left: np.ndarray, up: np.ndarray, corner: np.ndarray) -> np.ndarray:
    pa, pb, pc = abs(up - corner), abs(left - corner), abs(left + up - 2 * corner)
    return np.where((pa <= pb) & (pa <= pc), left, np.where(pb <= pc, up, corner))


def encode_png(pixels: np.ndarray, level: int = 6, row_filters: tuple[int, ...] = (0, 1, 2)) -> bytes:
    """An 8-bit grey image; each row takes the filter that leaves the smallest sum of absolute signed bytes."""
    h, w = pixels.shape
    rows = np.empty((h, w + 1), np.uint8)
    least = np.full(h, np.iinfo(np.int64).max)
    for f in row_filters:
        body = _filtered(pixels, f)
        cost = np.abs(body.view(np.int8).astype(np.int16)).sum(axis=1, dtype=np.int64)
        better = cost < least
        rows[better, 0], rows[better, 1:] = f, body[better]
        least[better] = cost[better]
    return SIGNATURE + chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(rows.tobytes(), level)) + chunk(b"IEND", b"")


def chunks(data: bytes) -> Iterator[tuple[bytes, bytes]]:
    """The chunks of a PNG file; every checksum is tested."""
    if data[:8] != SIGNATURE:
        raise ValueError("no PNG signature")
    at = 8
    while at < len(data):
        if at + 12 > len(data):
            raise ValueError("a chunk is cut off")
        size, kind = struct.unpack(">I4s", data[at : at + 8])
        end = at + 12 + size
        if end > len(data):
            raise ValueError("a chunk is cut off")
        body = data[at + 8 : end - 4]
        if zlib.crc32(kind + body) != struct.unpack(">I", data[end - 4 : end])[0]:
            raise ValueError(f"checksum of {kind!r} is wrong")
        yield kind, body
        if kind == b"IEND":
            return
        at = end
    raise ValueError("no end chunk")


def unfilter(rows: np.ndarray, step: int = 1) -> np.ndarray:
    """Undo the row filters of h x (1 + w) filtered bytes with `step` bytes a pixel.

    Rows of one kind in a row are undone together: running sums for left and up, a diagonal front for the others.
    """
    kinds, body = rows[:, 0], rows[:, 1:]
    h, w = body.shape
    if (kinds > 4).any():
        raise ValueError("unknown row filter")
    out = np.zeros((h, w), np.uint8)
    groups = np.where(kinds > 2, 3, kinds)
    edges = np.append(np.flatnonzero(np.diff(groups, prepend=-1)), h)
    for lo, hi in zip(edges[:-1].tolist(), edges[1:].tolist()):
        part, above = body[lo:hi], out[lo - 1] if lo else np.zeros(w, np.uint8)
        if groups[lo] == 0:
            out[lo:hi] = part
        elif groups[lo] == 1:
            out[lo:hi] = np.cumsum(part.reshape(hi - lo, -1, step), axis=1, dtype=np.uint8).reshape(hi - lo, w)
        elif groups[lo] == 2:
            out[lo:hi] = np.cumsum(part, axis=0, dtype=np.uint8) + above
        else:
            out[lo:hi] = _by_front(part, above, kinds[lo:hi], step)
    return out


def _by_front(part: np.ndarray, above: np.ndarray, kinds: np.ndarray, step: int) -> np.ndarray:
    """Average and predictor rows: a pixel needs those left of it and above, so pixels go diagonal by diagonal."""
    h, w = part.shape[0], part.shape[1] // step
    done = np.zeros((h + 1, w + 1, step), np.int16)
    done[0, 1:] = above.reshape(w, step)
    src = part.reshape(h, w, step).astype(np.int16)
    mean = (kinds == 3)[:, None]
    for d in range(h + w - 1):
        y = np.arange(max(0, d - w + 1), min(h, d + 1))
        x = d - y
        left, up, corner = done[y + 1, x], done[y, x + 1], done[y, x]
        guess = np.where(mean[y], (left + up) >> 1, _predictor(left, up, corner))
        done[y + 1, x + 1] = (src[y, x] + guess) & 255
    return done[1:, 1:].reshape(h, w * step).astype(np.uint8)


def decode_png(data: bytes) -> np.ndarray:
    """The h x w grey samples of an 8-bit grey PNG without interlace."""
    head, body = None, []
    for kind, c in chunks(data):
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", c)
        elif kind == b"IDAT":
            body.append(c)
    if head is None or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("only 8-bit grey images without interlace are read")
    w, h = head[:2]
    raw = zlib.decompress(b"".join(body))
    if len(raw) != h * (w + 1):
        raise ValueError("pixel data has the wrong length")
    return unfilter(np.frombuffer(raw, np.uint8).reshape(h, w + 1))


@cache
def cosine_basis() -> np.ndarray:
    k, n = np.arange(LOW)[:, None], np.arange(SIDE)[None, :]
    return np.cos(np.pi * (2 * n + 1) * k / (2 * SIDE))


def shrink(pixels: np.ndarray, side: int = SIDE) -> np.ndarray:
    """Block means on a side x side grid; a dimension of less than `side` repeats its samples."""
    out = pixels.astype(np.float64)
    for axis in (0, 1):
        n = out.shape[axis]
        if n < side:
            out = np.take(out, np.arange(side) * n // side, axis=axis)
        else:
            edges = np.arange(side) * n // side
            out = np.add.reduceat(out, edges, axis=axis)
            size = np.diff(np.append(edges, n)).reshape((-1, 1) if axis == 0 else (1, -1))
            out = out / size
    return out


def cosine_hash(pixels: np.ndarray) -> str:
    """64 bits as 16 hex digits: which low frequencies lie above the median of those but the mean."""
    basis = cosine_basis()
    low = np.round(basis @ shrink(pixels) @ basis.T, 6).reshape(-1)
    return f"{int(''.join('1' if b else '0' for b in low > np.median(low[1:])), 2):016x}"


def hash_distance(a: str, b: str) -> int:
    return (int(a, 16) ^ int(b, 16)).bit_count()


def store_text(docs: DataFrame, text_col: str = "text", out: str = "media") -> DataFrame:
    """docs with the padded UTF-8 bytes of text_col as a PNG in the binary column `out`."""

    @F.pandas_udf("binary")
    def png(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in parts:
            images = []
            for t in texts:
                raw = t.encode()
                n = max(1, -(-len(raw) // WIDTH)) * WIDTH
                images.append(encode_png(np.frombuffer(raw.ljust(n, bytes([PAD])), np.uint8).reshape(-1, WIDTH)))
            yield pd.Series(images, dtype=object)

    return docs.withColumn(out, png(F.coalesce(F.col(text_col), F.lit(""))))


FEATURES = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def read_media(media: DataFrame, col: str = "media", on_error: str = "raise") -> DataFrame:
    """media with digests and hash of the image in `col`, all computed from the stored bytes (see FEATURES)."""

    def features(data: bytes | None):
        if data is None:
            return (None,) * 6
        try:
            pixels = decode_png(data)
        except (ValueError, zlib.error):
            if on_error == "raise":
                raise
            return None, None, None, len(data), hashlib.sha256(data).hexdigest(), None
        payload = pixels.tobytes()
        return len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), cosine_hash(pixels)

    names = [c.split(" ")[0] for c in FEATURES.split(", ")]

    @F.pandas_udf(FEATURES)
    def read(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for images in parts:
            out = pd.DataFrame([features(x) for x in images], columns=names)
            yield out.astype({"payload_bytes": "Int64", "tail_crc32": "Int64", "media_bytes": "Int64"})

    plain = media.drop(*names)
    kept = [c for c in plain.columns if c != "_read"]
    return plain.select(*kept, read(F.col(col)).alias("_read")).select(*kept, "_read.*")
