"""Texts kept as PNG images in a binary column, and read back with checks.

The payload of a text is its UTF-8 bytes, padded with zero bytes to a positive multiple of 64.  It becomes an 8-bit grey
image of 64 pixels a row: rows filtered by difference with the row above where that makes them smaller, one zlib stream
cut over IDAT chunks.  Reading tests signature, chunk checksums and sizes, inflates, and undoes all five row filters with
numpy.  The feature is a 64-bit hash: signs of the lowest 8 x 8 terms of the cosine transform of the image, shrunk to
32 x 32, against their median.

Texts of any length are taken whole.  Null texts count as empty (64 zero bytes); equal texts give equal images; repeated rows repeated results; empty tables
empty results; other columns of the input are not looked at.  A broken image raises ``ValueError``.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

WIDTH = 64
#: Fixed values of the PNG format.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
IDAT_BYTES = 1 << 16
SIDE, LOW = 32, 8


def payload(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % WIDTH if raw else WIDTH)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def encode_png(data: bytes, level: int = 1) -> bytes:
    pixels = np.frombuffer(data, dtype=np.uint8).reshape(-1, WIDTH)
    above = np.zeros_like(pixels)
    above[1:] = pixels[:-1]
    up = pixels - above
    cost = lambda x: np.minimum(x, 256 - x.astype(np.int16)).sum(axis=1)
    use_up = cost(up) < cost(pixels)
    rows = np.empty((len(pixels), WIDTH + 1), dtype=np.uint8)
    rows[:, 0] = np.where(use_up, 2, 0)
    rows[:, 1:] = np.where(use_up[:, None], up, pixels)
    stream = zlib.compress(rows.tobytes(), level)
    head = struct.pack(">IIBBBBB", WIDTH, len(pixels), 8, 0, 0, 0, 0)
    body = b"".join(_chunk(b"IDAT", stream[at : at + IDAT_BYTES]) for at in range(0, len(stream), IDAT_BYTES))
    return SIGNATURE + _chunk(b"IHDR", head) + body + _chunk(b"IEND", b"")


def unfilter(rows: np.ndarray) -> np.ndarray:
    """Pixels of rows that begin with their filter's number (0 none, 1 left, 2 above, 3 mean, 4 nearest of three)."""
    kinds, body = rows[:, 0], rows[:, 1:]
    if kinds.max(initial=0) > 4:
        raise ValueError("unknown row filter")
    out = np.empty_like(body)
    edges = [0, *(np.flatnonzero(np.diff(kinds)) + 1).tolist(), len(kinds)]
    before = np.zeros(body.shape[1], dtype=np.uint8)
    for lo, hi in zip(edges, edges[1:], strict=False):
        if lo == hi:
            continue
        kind, part = int(kinds[lo]), body[lo:hi]
        if kind == 0:
            out[lo:hi] = part
        elif kind == 1:
            out[lo:hi] = np.cumsum(part, axis=1, dtype=np.uint8)
        elif kind == 2:
            out[lo:hi] = np.cumsum(part, axis=0, dtype=np.uint8) + before
        else:
            for k in range(lo, hi):
                top = (out[k - 1] if k else before).astype(int)
                left = corner = 0
                for x, d in enumerate(body[k].tolist()):
                    b = int(top[x])
                    if kind == 3:
                        guess = (left + b) // 2
                    else:
                        p = left + b - corner
                        guess = min((abs(p - left), 0, left), (abs(p - b), 1, b), (abs(p - corner), 2, corner))[2]
                    left, corner = (d + guess) & 255, b
                    out[k, x] = left
        before = out[hi - 1]
    return out


def decode_png(image: bytes) -> bytes:
    if image[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, stream, shape, ended = 8, [], None, False
    while at < len(image) and not ended:
        size, kind = struct.unpack(">I4s", image[at : at + 8])
        body = image[at + 8 : at + 8 + size]
        if len(body) != size or image[at + 8 + size : at + 12 + size] != struct.pack(">I", zlib.crc32(kind + body)):
            raise ValueError(f"damaged chunk {kind!r}")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            stream.append(body)
        ended = kind == b"IEND"
        at += 12 + size
    if shape is None or shape[2:] != (8, 0, 0, 0, 0) or not ended:
        raise ValueError("not an 8-bit grey image, or cut short")
    flat = np.frombuffer(zlib.decompress(b"".join(stream)), dtype=np.uint8)
    if len(flat) != shape[1] * (shape[0] + 1):
        raise ValueError("wrong number of samples")
    return unfilter(flat.reshape(shape[1], shape[0] + 1)).tobytes()


def _cosines(n: int, low: int) -> np.ndarray:
    k, x = np.arange(low)[:, None], np.arange(n)[None]
    return np.cos(np.pi * k * (2 * x + 1) / (2 * n))


_BASIS = _cosines(SIDE, LOW)


def shrink(pixels: np.ndarray) -> np.ndarray:
    """Means over a 32 x 32 grid; rows are repeated where an image has fewer."""
    cols = pixels.reshape(len(pixels), SIDE, -1).mean(axis=2)
    if len(cols) < SIDE:
        return cols[np.arange(SIDE) * len(cols) // SIDE]
    edges = np.arange(SIDE) * len(cols) // SIDE
    return np.add.reduceat(cols, edges, axis=0) / np.diff([*edges, len(cols)])[:, None]


def cosine_hash(data: bytes) -> str:
    terms = np.round(_BASIS @ shrink(np.frombuffer(data, dtype=np.uint8).reshape(-1, WIDTH)) @ _BASIS.T, 6).ravel()
    bits = terms > np.median(terms[1:])
    return np.packbits(bits).tobytes().hex()


def to_png(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_bytes and the binary column ``png``."""

    def run(batches):
        for b in batches:
            for at in range(0, len(b), 512):
                part = b.iloc[at : at + 512]
                yield pd.DataFrame({id_col: part[id_col].array, "n_bytes": part["n_bytes"].array, "png": [encode_png(payload(t.encode("utf-8", "replace"))) for t in part["text"]]})

    text = text_or_empty(text_col)
    narrow = docs.select(F.col(id_col).cast("long").alias(id_col), F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    return narrow.mapInPandas(run, f"{id_col} long, n_bytes long, png binary")


def from_png(images: DataFrame, keep: list[str], png_col: str = "png") -> DataFrame:
    """The columns of ``keep``, the image, its payload and its feature."""

    def run(batches):
        for b in batches:
            for at in range(0, len(b), 512):
                part = b.iloc[at : at + 512]
                data = [decode_png(x) for x in part[png_col]]
                yield part.assign(payload=data, feature=[cosine_hash(x) for x in data])

    narrow = images.select(*keep, png_col)
    schema = ", ".join(f"`{n}` {t}" for n, t in narrow.dtypes)
    return narrow.mapInPandas(run, f"{schema}, payload binary, feature string")
