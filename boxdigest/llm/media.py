"""Byte payloads kept losslessly as 8-bit grey PNG images, and perceptual hashes of them.

Images are written as zlib-compressed chunks with checksums, read back with every
chunk checked, and unfiltered in numpy. The hash is made of the signs of the
low-frequency cosine coefficients against their median, in a binary column.

Defined results: a null or empty text is one row of 64 zero bytes; equal texts give
equal media, digests and hashes; a damaged image raises ``ValueError`` naming the
fault; an empty table gives no rows; extra columns are left out.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from boxdigest.llm.common import arrow_map

WIDTH = 64
SIDE, KEPT = 32, 8
#: Fixed values of the image format: its signature, and the numbers of its filters.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
NONE, SUB, UP, AVERAGE, PAETH = range(5)


def padded(text: str | None) -> tuple[bytes, int]:
    """The payload (a positive multiple of 64 bytes) of a text, and its bytes before padding."""
    data = (text or "").encode("utf-8", "surrogatepass")
    return data + bytes(-len(data) % WIDTH if data else WIDTH), len(data)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def _filtered(image: np.ndarray, kind: int) -> np.ndarray:
    if kind == NONE:
        return image
    before = np.zeros_like(image)
    if kind == SUB:
        before[:, 1:] = image[:, :-1]
    else:
        before[1:] = image[:-1]
    return image - before


def write_png(samples: bytes, width: int = WIDTH, level: int = 3) -> bytes:
    """A grey 8-bit image of the samples, filtered by the one of three filters that leaves the least."""
    image = np.frombuffer(samples, np.uint8).reshape(-1, width)
    trial = image[:256]
    cost = {k: int(np.abs(_filtered(trial, k).view(np.int8).astype(np.int16)).sum()) for k in (NONE, SUB, UP)}
    kind = min(cost, key=lambda k: (cost[k], k))
    rows = np.empty((len(image), width + 1), np.uint8)
    rows[:, 0], rows[:, 1:] = kind, _filtered(image, kind)
    head = struct.pack(">IIBBBBB", width, len(image), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows, level)) + _chunk(b"IEND", b"")


def _unfilter(kinds: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Undoes the filters in place, a run of rows with one filter at a time."""
    starts = np.flatnonzero(np.r_[True, kinds[1:] != kinds[:-1]])
    for a, b in zip(starts, [*starts[1:], len(kinds)], strict=True):
        kind = kinds[a]
        if kind == SUB:
            np.cumsum(rows[a:b], axis=1, dtype=np.uint8, out=rows[a:b])
        elif kind == UP:
            if a:
                rows[a] += rows[a - 1]
            np.cumsum(rows[a:b], axis=0, dtype=np.uint8, out=rows[a:b])
        elif kind in (AVERAGE, PAETH):
            for r in range(a, b):
                above = rows[r - 1].astype(int).tolist() if r else [0] * rows.shape[1]
                line, left, corner = rows[r].tolist(), 0, 0
                for c, up in enumerate(above):
                    if kind == AVERAGE:
                        guess = (left + up) >> 1
                    else:
                        near = (abs(up - corner), abs(left - corner), abs(left + up - 2 * corner))
                        guess = (left, up, corner)[near.index(min(near))]
                    left = line[c] = (line[c] + guess) & 255
                    corner = up
                rows[r] = line
        elif kind != NONE:
            raise ValueError(f"unknown filter {kind}")
    return rows


def read_png(data: bytes) -> np.ndarray:
    """The samples of a grey 8-bit image; raises ``ValueError`` where a chunk is damaged."""
    if not data.startswith(SIGNATURE):
        raise ValueError("not an image: wrong signature")
    at, head, packed, ended = len(SIGNATURE), None, [], False
    while at < len(data) and not ended:
        if at + 12 > len(data):
            raise ValueError("a chunk is cut short")
        (size,) = struct.unpack_from(">I", data, at)
        kind, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + size]
        if len(data) < at + 12 + size:
            raise ValueError("a chunk is cut short")
        if struct.unpack_from(">I", data, at + 8 + size)[0] != zlib.crc32(kind + body):
            raise ValueError(f"checksum of chunk {kind!r} is wrong")
        at += 12 + size
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            packed.append(body)
        ended = kind == b"IEND"
    if head is None or not ended or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("not a complete grey 8-bit image")
    width, height = head[:2]
    rows = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8)
    if rows.size != height * (width + 1):
        raise ValueError("wrong number of samples")
    rows = rows.reshape(height, width + 1).copy()
    return _unfilter(rows[:, 0].copy(), rows[:, 1:])


def _cosines(side: int, kept: int) -> np.ndarray:
    k, x = np.arange(kept)[:, None], np.arange(side)[None, :]
    return np.cos(np.pi * k * (2 * x + 1) / (2 * side))


def _shrunk(values: np.ndarray, side: int) -> np.ndarray:
    """Means of the rows of an array in ``side`` parts (rows repeat where there are fewer)."""
    n = len(values)
    low = np.arange(side) * n // side
    high = np.maximum(np.arange(1, side + 1) * n // side, low + 1)
    total = np.vstack([np.zeros((1, values.shape[1])), np.cumsum(values, axis=0)])
    return (total[high] - total[low]) / (high - low)[:, None]


def cosine_hash(image: np.ndarray, basis: np.ndarray | None = None) -> bytes:
    """64 bits: which of the 8 x 8 lowest coefficients of the 32 x 32 mean image exceed their median."""
    basis = _cosines(SIDE, KEPT) if basis is None else basis
    small = _shrunk(_shrunk(image.astype(np.float64), SIDE).T, SIDE).T
    low = np.round(basis @ small @ basis.T, 6).ravel()
    return np.packbits(low > np.median(low[1:])).tobytes()


def with_media(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", level: int = 3) -> DataFrame:
    """doc_id, n_bytes and ``media``: the text's padded bytes as an image."""

    def written(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for start in range(0, whole.num_rows, 512):
                batch = whole.slice(start, 512)
                made = [padded(t.as_py()) for t in batch.column(1)]
                media = pa.array([write_png(p, level=level) for p, _ in made], pa.binary())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), pa.array([n for _, n in made], pa.int64()), media], ["doc_id", "n_bytes", "media"]
                )

    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    return arrow_map(source, written, "doc_id long, n_bytes long, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """Reads stored images back: digests of the payload and of the stored form, and the hash in ``phash``."""

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        basis = _cosines(SIDE, KEPT)
        for batch in batches:
            out: list[list] = [[] for _ in range(6)]
            for cell in batch.column(2):
                data = cell.as_py()
                image = read_png(data)
                samples = image.tobytes()
                for column, value in zip(
                    out,
                    (
                        len(samples),
                        hashlib.sha256(samples).hexdigest(),
                        zlib.crc32(samples[-WIDTH:]),
                        len(data),
                        hashlib.sha256(data).hexdigest(),
                        cosine_hash(image, basis),
                    ),
                    strict=True,
                ):
                    column.append(value)
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), *(pa.array(v, k) for v, k in zip(out, kinds, strict=True))],
                ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "phash"],
            )

    return arrow_map(
        media,
        features,
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, "
        "media_bytes long, media_sha256 string, phash binary",
    )
