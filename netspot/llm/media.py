"""Media columns: images as PNG files in binary columns, and a low-frequency cosine hash of them.

The encoder writes true colour PNG files of 8-bit samples: chunks with their checksums, one zlib stream,
and for each row the cheapest of the filters none, left and above. The decoder tests every checksum and
undoes all five standard filters with numpy: whole rows for none, left and above, and whole
anti-diagonals for the two that depend on three neighbours.

Nulls: a null payload counts as empty and is stored as padding. Texts of any length are whole images. Of filters of one cost the
first is written. Equal texts give equal files and features, so repeated rows do; an empty table gives an empty result, and extra
columns of any name are not looked at.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from netspot.llm.common import texts_of
from netspot.shipping import ship

#: Fixed values of the file format.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
TRUE_COLOUR = 2
SAMPLES = 3
WIDTH = 64
ROW = WIDTH * SAMPLES

MEDIA_SCHEMA = "doc_id long, n_bytes long, media binary"
DIGEST_SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int"


class BadImage(ValueError):
    """The stored bytes are not a valid image."""


def chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(body, zlib.crc32(kind)))


def pad(payload: bytes) -> bytes:
    """Spaces up to a positive multiple of a row."""
    return payload + b" " * (-len(payload) % ROW or (0 if payload else ROW))


def encode_png(payload: bytes, level: int = 6) -> bytes:
    """Rows of 64 pixels of three samples; the payload's length is a positive multiple of 192."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    left = rows.copy()
    left[:, SAMPLES:] -= rows[:, :-SAMPLES]
    above = rows.copy()
    above[1:] -= rows[:-1]
    forms = np.stack([rows, left, above])
    cost = np.abs(forms.view(np.int8).astype(np.int16)).sum(axis=2)
    best = cost.argmin(axis=0)
    lines = np.empty((len(rows), ROW + 1), np.uint8)
    lines[:, 0] = best
    lines[:, 1:] = forms[best, np.arange(len(rows))]
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, TRUE_COLOUR, 0, 0, 0)
    return SIGNATURE + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + chunk(b"IEND", b"")


def _by_diagonals(kind: int, line: np.ndarray, prior: np.ndarray) -> np.ndarray:
    """Undoes the average (3) or the nearest-neighbour (4) filter of one row, pixel by pixel over all its samples at once."""
    out = np.zeros((len(line) // SAMPLES + 1, SAMPLES), np.int16)
    up = np.vstack([np.zeros((1, SAMPLES), np.int16), prior.reshape(-1, SAMPLES).astype(np.int16)])
    pixels = line.reshape(-1, SAMPLES).astype(np.int16)
    for x in range(1, len(out)):
        a, b, c = out[x - 1], up[x], up[x - 1]
        if kind == 3:
            guess = (a + b) >> 1
        else:
            da, db, dc = np.abs(b - c), np.abs(a - c), np.abs(a + b - 2 * c)
            guess = np.where((da <= db) & (da <= dc), a, np.where(db <= dc, b, c))
        out[x] = (pixels[x - 1] + guess) & 255
    return out[1:].astype(np.uint8).ravel()


def unfilter(lines: np.ndarray) -> np.ndarray:
    """Rows of samples from rows that start with their filter's number."""
    kinds, data = lines[:, 0], lines[:, 1:].copy()
    if kinds.max(initial=0) > 4:
        raise BadImage("unknown filter")
    sub = np.flatnonzero(kinds == 1)
    if len(sub):
        data[sub] = np.cumsum(data[sub].reshape(len(sub), -1, SAMPLES), axis=1, dtype=np.uint8).reshape(len(sub), -1)
    for y in np.flatnonzero(kinds >= 2):
        prior = data[y - 1] if y else np.zeros(data.shape[1], np.uint8)
        data[y] = data[y] + prior if kinds[y] == 2 else _by_diagonals(int(kinds[y]), data[y], prior)
    return data


def decode_png(media: bytes) -> np.ndarray:
    """Rows of samples; raises BadImage where a checksum, the layout or the pixel data is wrong."""
    if media[:8] != SIGNATURE:
        raise BadImage("no signature")
    at, size, body, ended = 8, None, [], False
    while at < len(media) and not ended:
        if len(media) < at + 12:
            raise BadImage("cut off")
        (length,), kind = struct.unpack_from(">I", media, at), media[at + 4 : at + 8]
        data = media[at + 8 : at + 8 + length]
        if len(media) < at + 12 + length or struct.unpack_from(">I", media, at + 8 + length)[0] != zlib.crc32(data, zlib.crc32(kind)):
            raise BadImage(f"checksum of {kind!r}")
        if kind == b"IHDR":
            size = struct.unpack(">IIBBBBB", data)
        elif kind == b"IDAT":
            body.append(data)
        ended, at = kind == b"IEND", at + 12 + length
    if not ended or size is None or size[2:] != (8, TRUE_COLOUR, 0, 0, 0):
        raise BadImage("not an 8-bit true colour image")
    try:
        raw = zlib.decompress(b"".join(body))
    except zlib.error as e:
        raise BadImage(str(e)) from e
    if len(raw) != size[1] * (size[0] * SAMPLES + 1):
        raise BadImage("amount of pixels")
    return unfilter(np.frombuffer(raw, np.uint8).reshape(size[1], -1))


SIDE, LOW = 32, 8
_k, _n = np.arange(LOW)[:, None], np.arange(SIDE)[None, :]
COSINES = np.cos(np.pi * (2 * _n + 1) * _k / (2 * SIDE))


def shrink(grey: np.ndarray) -> np.ndarray:
    """Area means of an image on a square of SIDE cells; exact also where a cell covers parts of pixels."""
    for _ in range(2):
        total = np.vstack([np.zeros((1, grey.shape[1])), np.cumsum(grey, axis=0)])
        at = np.linspace(0, len(grey), SIDE + 1)
        low = np.minimum(at.astype(int), len(grey) - 1)
        edge = total[low] + (at - low)[:, None] * grey[low]
        grey = (np.diff(edge, axis=0) * (SIDE / len(grey))).T
    return grey


def cosine_hash(samples: np.ndarray) -> str:
    """64 bits in hexadecimal: which of the 8 by 8 lowest frequencies exceed their median (the mean itself left out)."""
    grey = samples.reshape(len(samples), -1, SAMPLES).mean(axis=2)
    low = np.round(COSINES @ shrink(grey) @ COSINES.T, 6).ravel()
    bits = low > np.median(low[1:])
    bits[0] = False
    return np.packbits(bits).tobytes().hex()


def store_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes and ``media``: the text's bytes, padded, as an image file. Narrow: no shuffle."""

    ship(docs.sparkSession)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw = [t.encode() for t in texts_of(b, text_col)]
            yield pa.RecordBatch.from_arrays([b.column(id_col), pa.array([len(r) for r in raw], pa.int64()), pa.array([encode_png(pad(r)) for r in raw], pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select(id_col, text_col).mapInArrow(encode, MEDIA_SCHEMA)


def read_media(media: DataFrame) -> DataFrame:
    """Reads stored images back: digests of payload and file, size in pixels and the cosine hash."""

    ship(media.sparkSession)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for m in b.column("media").to_pylist():
                samples = decode_png(m)
                payload = samples.tobytes()
                out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(m), hashlib.sha256(m).hexdigest(), cosine_hash(samples), samples.shape[1] // SAMPLES, samples.shape[0]))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32()]
            columns = [pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_bytes"), *columns], [x.strip().split(" ")[0] for x in DIGEST_SCHEMA.split(",")])

    return media.mapInArrow(decode, DIGEST_SCHEMA)
