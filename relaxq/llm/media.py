"""Media columns: PNG images in binary columns, and low-frequency cosine hashes of what they hold.

Only the standard zlib and numpy are used. `encode_png` writes signature, header, data and end chunks, each with its
checksum; `decode_png` tests every checksum, inflates and undoes all five row filters.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relaxq.session import ship

from .common import table

SIGNATURE = b"\x89PNG\r\n\x1a\n"
#: 64 RGB pixels a row: 192 bytes.
WIDTH, CHANNELS = 64, 3
ROW = WIDTH * CHANNELS
IDAT = 1 << 20
HASH_SIDE, HASH_KEEP = 32, 8
_CHANNELS_OF = {0: 1, 2: 3, 4: 2, 6: 4}  # fixed values: samples a pixel by colour type
SLICE = 64
#: Rows filtered at a time: under a megabyte, however tall the image.
ROWS_AT_ONCE = 4096


def payload_of(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes padded with spaces to a positive multiple of a pixel row, and their number before."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b" " * (-len(raw) % ROW or (ROW if not raw else 0)), len(raw)


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def _filtered(rows: np.ndarray, above: np.ndarray, channels: int) -> bytes:
    """Each row behind its filter byte: none, sub or up, whichever has the least sum of distances from zero."""
    sub = rows.copy()
    sub[:, channels:] -= rows[:, :-channels]
    up = rows.copy()
    up[0] -= above
    up[1:] -= rows[:-1]
    forms = np.stack([rows, sub, up])
    kind = np.minimum(forms, 0 - forms).sum(axis=2, dtype=np.int64).argmin(axis=0)
    out = np.empty((len(rows), rows.shape[1] + 1), dtype=np.uint8)
    out[:, 0] = kind
    out[:, 1:] = forms[kind, np.arange(len(rows))]
    return out.tobytes()


def encode_png(samples: np.ndarray) -> bytes:
    """An 8-bit RGB or grey image (height, width, channels) as PNG, filtered and deflated in blocks of rows."""
    height, width, channels = samples.shape
    rows = samples.reshape(height, width * channels)
    deflate, above, parts = zlib.compressobj(6), np.zeros(width * channels, dtype=np.uint8), []
    for at in range(0, height, ROWS_AT_ONCE):
        block = rows[at : at + ROWS_AT_ONCE]
        parts.append(deflate.compress(_filtered(block, above, channels)))
        above = block[-1]
    data = b"".join([*parts, deflate.flush()])
    header = struct.pack(">IIBBBBB", width, height, 8, {1: 0, 3: 2}[channels], 0, 0, 0)
    body = b"".join(_chunk(b"IDAT", data[i : i + IDAT]) for i in range(0, len(data), IDAT))
    return SIGNATURE + _chunk(b"IHDR", header) + body + _chunk(b"IEND", b"")


def decode_png(data: bytes) -> np.ndarray:
    """Samples (height, width, channels) of an 8-bit PNG without interlace; ValueError for broken or other files."""
    if data[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, head, parts, ended = 8, None, [], False
    while at < len(data) and not ended:
        if at + 12 > len(data):
            raise ValueError("cut off inside a chunk")
        size, kind = struct.unpack(">I4s", data[at : at + 8])
        body, crc = data[at + 8 : at + 8 + size], data[at + 8 + size : at + 12 + size]
        if len(crc) < 4 or zlib.crc32(kind + body) != struct.unpack(">I", crc)[0]:
            raise ValueError(f"checksum of {kind!r} fails")
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            parts.append(body)
        ended = kind == b"IEND"
        at += 12 + size
    if head is None or not ended:
        raise ValueError("header or end is missing")
    width, height, depth, colour, _, _, interlace = head
    if depth != 8 or colour not in _CHANNELS_OF or interlace:
        raise ValueError("only 8-bit samples without interlace or palette")
    channels = _CHANNELS_OF[colour]
    try:
        flat = np.frombuffer(zlib.decompress(b"".join(parts)), dtype=np.uint8)
    except zlib.error as e:
        raise ValueError("broken data") from e
    if len(flat) != height * (width * channels + 1):
        raise ValueError("size of data fails")
    flat = flat.reshape(height, width * channels + 1)
    return _unfilter(flat[:, 0], flat[:, 1:], channels).reshape(height, width, channels)


def _unfilter(kinds: np.ndarray, rows: np.ndarray, channels: int) -> np.ndarray:
    """Undo the row filters. Runs of rows of one kind among none, sub and up are undone at once by wrapping sums."""
    height, width = rows.shape
    out = np.empty_like(rows)
    above = np.zeros(width, dtype=np.uint8)
    edges = np.flatnonzero(np.diff(kinds)) + 1
    for a, b in zip([0, *edges], [*edges, height], strict=True):
        kind, part = kinds[a], rows[a:b]
        if kind == 0:
            out[a:b] = part
        elif kind == 1:
            out[a:b] = np.cumsum(part.reshape(b - a, -1, channels), axis=1, dtype=np.uint8).reshape(b - a, width)
        elif kind == 2:
            out[a:b] = np.cumsum(part, axis=0, dtype=np.uint8) + above
        elif kind in (3, 4):
            for r in range(a, b):
                _unfilter_row(kind, rows[r], above, out[r], channels)
                above = out[r]
        else:
            raise ValueError(f"no row filter {kind}")
        above = out[b - 1]
    return out


def _unfilter_row(kind: int, row: np.ndarray, above: np.ndarray, out: np.ndarray, channels: int) -> None:
    """Average and Paeth depend on the pixel before, so pixels go one by one, their channels together."""
    left, corner = np.zeros(channels, dtype=np.int64), np.zeros(channels, dtype=np.int64)
    for at in range(0, len(row), channels):
        up = above[at : at + channels].astype(np.int64)
        if kind == 3:
            guess = (left + up) >> 1
        else:
            base = left + up - corner
            dl, du, dc = abs(base - left), abs(base - up), abs(base - corner)
            guess = np.where((dl <= du) & (dl <= dc), left, np.where(du <= dc, up, corner))
        left = (row[at : at + channels] + guess) & 255
        corner = up
        out[at : at + channels] = left


def _cosines(keep: int, side: int) -> np.ndarray:
    k, n = np.arange(keep)[:, None], np.arange(side)[None, :]
    return np.cos(np.pi * (2 * n + 1) * k / (2 * side))


_BASIS = _cosines(HASH_KEEP, HASH_SIDE)


def cosine_hash(samples: np.ndarray) -> int:
    """64 bits: which of the 8 x 8 lowest cosine frequencies of the grey 32 x 32 reduction exceed their median."""
    grey = samples[:, :, :3].mean(axis=2) if samples.shape[2] > 1 else samples[:, :, 0].astype(np.float64)
    small = _area(_area(grey, HASH_SIDE).T, HASH_SIDE).T
    low = (_BASIS @ small @ _BASIS.T).ravel()
    bits = np.round(low, 6) > np.round(np.median(low[1:]), 6)
    return int(np.packbits(bits).view(">u8")[0])


def _area(x: np.ndarray, side: int) -> np.ndarray:
    """Rows reduced or stretched to `side` rows, each the mean over its share of the height."""
    total = np.concatenate([np.zeros((1, x.shape[1])), np.cumsum(x, axis=0)])
    at = np.linspace(0, len(x), side + 1)
    whole = np.minimum(at.astype(np.int64), len(x) - 1)
    upto = total[whole] + (at - whole)[:, None] * x[whole]
    return np.diff(upto, axis=0) * (side / len(x))


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): each whole text, however long, as a PNG in a binary column. Null is stored as empty; repeated rows stay
    and are stored alike; an empty table gives no rows; other columns are ignored, whatever their names."""
    ship(docs.sparkSession)
    schema = pa.schema([(id_col, pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                sizes, images = [], []
                for text in part.column(1).to_pylist():
                    payload, n = payload_of(text)
                    sizes.append(n)
                    images.append(encode_png(np.frombuffer(payload, dtype=np.uint8).reshape(-1, WIDTH, CHANNELS)))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(images, pa.binary())], schema=schema)

    return docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string")).mapInArrow(run, f"{id_col} bigint, n_bytes bigint, media binary")


def features(stored: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """What the stored bytes say when read back: size and digests of payload and file, and the cosine hash.

    A null or broken image gives null payload columns and its reason in `error`; it never stops the job. Repeated rows stay, an empty
    table gives no rows. `n_bytes` as `store` made it (a long) is carried along; any other column, of that name too, is ignored.
    """
    ship(stored.sparkSession)
    names = [(id_col, pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string()), ("error", pa.string()), ("n_bytes", pa.int64())]
    keep_size = dict(stored.dtypes).get("n_bytes") == "bigint"
    schema = pa.schema(names if keep_size else names[:-1])

    def row(media: bytes | None) -> tuple:
        if media is None:
            return None, None, None, None, None, None, "null"
        digest = hashlib.sha256(media).hexdigest()
        try:
            samples = decode_png(media)
        except ValueError as e:
            return None, None, None, len(media), digest, None, str(e)
        payload = samples.tobytes()
        return len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), digest, f"{cosine_hash(samples):016x}", None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                cols = list(zip(*(row(m) for m in part.column(1).to_pylist()), strict=True)) if part.num_rows else [[]] * 7
                arrays = [part.column(0), *(pa.array(c, t) for c, (_, t) in zip(cols, names[1:8], strict=True))]
                yield pa.RecordBatch.from_arrays(arrays + ([part.column(2)] if keep_size else []), schema=schema)

    ddl = f"{id_col} bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, error string" + ", n_bytes bigint" * keep_size
    return stored.select(F.col(id_col).cast("bigint").alias(id_col), F.col(media_col), *(["n_bytes"] if keep_size else [])).mapInArrow(run, ddl)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = features(store(table(spark, sf_dir, "documents")))
    return out.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")
