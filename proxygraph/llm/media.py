"""Binary media columns: lossless PNG storage and perceptual hashes by low-frequency cosine transform.

``pack`` stores bytes as an 8-bit greyscale PNG, one sample a byte; ``unpack`` reads any non-interlaced 8-bit PNG back: chunk by
chunk with a CRC test, IDAT data through one zlib stream (whose own checksum is tested), and the five row filters undone
with numpy.  ``feature_hash`` averages the image to 32 x 32, takes the 8 x 8 lowest cosine coefficients and keeps one bit per
coefficient (above the median), as hexadecimal.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import anchors
from .common import packed, unpacked

SIGNATURE = b"\x89PNG\r\n\x1a\n"
#: Samples in a row of a packed payload, its padding byte, and the most bytes of one IDAT chunk.
ROW = 576
PAD = 255
IDAT_BYTES = 1 << 16
_CHANNELS = {0: 1, 2: 3, 4: 2, 6: 4}


class MediaError(ValueError):
    """The stored bytes are no whole PNG of a supported kind."""


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(body, zlib.crc32(kind)))


def _filter_rows(img: np.ndarray) -> np.ndarray:
    """Rows with their filter byte.  Up where it makes the row's absolute sum smaller, else none."""
    up = img.copy()
    up[1:] -= img[:-1]
    cost = np.abs(up.view(np.int8).astype(np.int16)).sum(1)
    plain = np.abs(img.view(np.int8).astype(np.int16)).sum(1)
    better = cost < plain
    out = np.empty((img.shape[0], img.shape[1] + 1), np.uint8)
    out[:, 0] = np.where(better, 2, 0)
    out[:, 1:] = np.where(better[:, None], up, img)
    return out


def pack(payload: bytes, width: int = ROW, level: int = 1) -> bytes:
    """Greyscale PNG of a payload whose length is a positive multiple of ``width``."""
    if not payload or len(payload) % width:
        raise MediaError("payload is no positive multiple of the row")
    img = np.frombuffer(payload, np.uint8).reshape(-1, width)
    data = zlib.compress(_filter_rows(img).tobytes(), level)
    head = struct.pack(">IIBBBBB", width, img.shape[0], 8, 0, 0, 0, 0)
    idat = b"".join(_chunk(b"IDAT", data[i : i + IDAT_BYTES]) for i in range(0, len(data), IDAT_BYTES))
    return SIGNATURE + _chunk(b"IHDR", head) + idat + _chunk(b"IEND", b"")


def _unfilter(rows: np.ndarray, bpp: int) -> np.ndarray:
    """Undo the row filters: runs of None and Up rows at once, Sub along columns, Average and Paeth pixel by pixel."""
    kinds, data = rows[:, 0], rows[:, 1:].copy()
    if kinds.max(initial=0) > 4:
        raise MediaError("unknown filter")
    n, stride = data.shape
    edge = np.flatnonzero(np.concatenate(([True], kinds[1:] != kinds[:-1], [True])))
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        kind = kinds[a]
        if kind == 0:
            continue
        if kind == 2:
            if a:
                data[a] += data[a - 1]
            np.cumsum(data[a:b], axis=0, dtype=np.uint8, out=data[a:b])
        elif kind == 1:
            px = data[a:b].reshape(b - a, stride // bpp, bpp)
            np.cumsum(px, axis=1, dtype=np.uint8, out=px)
        else:
            for r in range(a, b):
                up = data[r - 1].astype(np.int32) if r else np.zeros(stride, np.int32)
                cur = data[r].astype(np.int32)
                left, corner = np.zeros(bpp, np.int32), np.zeros(bpp, np.int32)
                for x in range(0, stride, bpp):
                    above = up[x : x + bpp]
                    if kind == 3:
                        guess = (left + above) >> 1
                    else:
                        p = left + above - corner
                        dl, du, dc = abs(p - left), abs(p - above), abs(p - corner)
                        guess = np.where((dl <= du) & (dl <= dc), left, np.where(du <= dc, above, corner))
                    left = (cur[x : x + bpp] + guess) & 255
                    corner = above
                    cur[x : x + bpp] = left
                data[r] = cur.astype(np.uint8)
    return data


def unpack(media: bytes) -> np.ndarray:
    """Samples (height, width * channels) of an 8-bit, non-interlaced PNG.  Every checksum is tested."""
    if media[:8] != SIGNATURE:
        raise MediaError("no PNG signature")
    at, head, ended, parts = 8, None, False, []
    stream = zlib.decompressobj()
    while at < len(media) and not ended:
        if at + 12 > len(media):
            raise MediaError("cut chunk")
        size, kind = struct.unpack_from(">I4s", media, at)
        body = media[at + 8 : at + 8 + size]
        if len(body) != size or at + 12 + size > len(media):
            raise MediaError("cut chunk")
        if zlib.crc32(body, zlib.crc32(kind)) != struct.unpack_from(">I", media, at + 8 + size)[0]:
            raise MediaError(f"checksum of {kind!r}")
        at += 12 + size
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            parts.append(stream.decompress(body))
        elif kind == b"IEND":
            ended = True
        elif not kind[0] & 0x20 and kind != b"PLTE":
            raise MediaError("unknown critical chunk")
    if head is None or not ended or not stream.eof:
        raise MediaError("no whole image")
    width, height, depth, colour, method, filters, lace = head
    if depth != 8 or colour not in _CHANNELS or method or filters or lace:
        raise MediaError("unsupported kind of PNG")
    stride = width * _CHANNELS[colour]
    raw = np.frombuffer(b"".join(parts), np.uint8)
    if len(raw) != height * (stride + 1):
        raise MediaError("wrong amount of samples")
    return _unfilter(raw.reshape(height, stride + 1), _CHANNELS[colour])


def _cosines(n: int, k: int) -> np.ndarray:
    return np.cos(np.pi * (2 * np.arange(n)[None, :] + 1) * np.arange(k)[:, None] / (2 * n))


_C = _cosines(32, 8)


def _shrink(x: np.ndarray, n: int) -> np.ndarray:
    """Exact area sums along axis 0: m rows to n rows, each weighing m/n rows (times n)."""
    m = x.shape[0]
    if m % n == 0:
        return x.reshape(n, m // n, *x.shape[1:]).sum(1) * n
    total = np.zeros((m + 1, *x.shape[1:]), np.int64)
    np.cumsum(x, axis=0, out=total[1:])
    edge = np.arange(n + 1) * m
    whole, part = edge // n, edge % n
    at = total[whole] * n
    inside = part > 0
    at[inside] += x[whole[inside]] * part[inside].reshape(-1, *[1] * (x.ndim - 1))
    return np.diff(at, axis=0)


def feature_hash(img: np.ndarray) -> str:
    """16 hexadecimal digits; one bit for each of the 64 lowest cosine coefficients, set if above their median."""
    small = _shrink(np.ascontiguousarray(_shrink(img.T.astype(np.int64), 32).T), 32)
    scale = img.shape[0] * img.shape[1]
    low = np.round(_C @ (small / scale) @ _C.T, 6)
    return np.packbits((low > np.median(low)).ravel()).tobytes().hex()


def payload_of(text: bytes, multiple: int = ROW) -> bytes:
    short = -len(text) % multiple if text else multiple
    return text + bytes([PAD]) * short


def encode_column(df: DataFrame, text_col: str = "text", media_col: str = "media", size_col: str = "n_bytes") -> DataFrame:
    """``df`` without text, plus the stored media (binary) and the unpadded byte count.  Null text counts as empty.

    Own names replace columns of the same name; other columns, nulls included, pass through under any name.  Repeated rows stay; an
    empty table gives an empty one; a text is held whole, others are handled a bounded amount at a time.
    """
    rest = df.drop(*{text_col, media_col, size_col} & set(df.columns)).columns
    held = df.select(packed(rest), F.col(f"`{text_col}`").alias("text"))
    out = held.select("row", F.lit(None).cast("long").alias("size"), F.lit(None).cast("binary").alias("media")).schema

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, off = anchors.arrow_text(batch.column("text"))
            begin = 0
            while begin < batch.num_rows:  # bounded output batches
                end = max(begin + 1, min(batch.num_rows, int(np.searchsorted(off, off[begin] + (4 << 20), "right")) - 1))
                media = [pack(payload_of(data[off[i] : off[i + 1]].tobytes())) for i in range(begin, end)]
                part = batch.slice(begin, end - begin)
                yield pa.record_batch([part.column("row"), pa.array(np.diff(off[begin : end + 1]), pa.int64()), pa.array(media, pa.binary())], names=out.names)
                begin = end

    return held.mapInArrow(scan, out).select(*unpacked(rest), F.col("size").alias(size_col), F.col("media").alias(media_col))


def decode_features(df: DataFrame, media_col: str = "media") -> DataFrame:
    """``df`` without the media, plus payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature.

    A null or damaged medium gives nulls in what cannot be read, and its fault in ``media_error``.
    """
    own = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "media_error"]
    rest = [c for c in df.columns if c != media_col and c not in own]
    out = df.select(*rest, *(F.lit(None).cast("long" if c in ("payload_bytes", "tail_crc32", "media_bytes") else "string").alias(c) for c in own)).schema

    def look(media: bytes | None) -> tuple:
        if media is None:
            return None, None, None, None, None, None, "null"
        sizes = len(media), hashlib.sha256(media).hexdigest()
        try:
            img = unpack(media)
        except (MediaError, zlib.error, struct.error) as e:
            return None, None, None, *sizes, None, str(e)
        raw = img.tobytes()
        return len(raw), hashlib.sha256(raw).hexdigest(), zlib.crc32(raw[-32:]), *sizes, feature_hash(img), None

    def scan(batches):
        for batch in batches:
            rows = [look(m.as_py()) for m in batch.column(media_col)]
            cols = list(zip(*rows, strict=True)) or [()] * len(own)
            kinds = [out[c].dataType.simpleString() == "bigint" for c in own]
            yield pa.record_batch([*(batch.column(c) for c in rest), *(pa.array(v, pa.int64() if k else pa.string()) for v, k in zip(cols, kinds, strict=True))], names=[*rest, *own])

    return df.mapInArrow(scan, out)
