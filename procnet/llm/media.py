"""Media columns: Netpbm and BMP images decoded to arrays, area-resized by integral images, kept as NPY tiles.

``decode`` reads binary and plain Netpbm (P1-P6, 8 and 16 bit) and uncompressed BMP (1, 4, 8, 24 and 32 bit); anything
else gives no image and a stated reason. ``shrink`` averages exact areas with an integral image. ``dhash`` compares
neighbours of a 9x8 reduction, row by row. ``tiles`` cuts an array into NPY files.

Null or empty media have no image (``error`` says so); in ``store_texts`` a null text counts as empty, whose payload is
64 zero bytes. Rows are independent: equal inputs give equal outputs, repeated rows repeat, an empty table gives an
empty one, and other columns of the table are never read.
"""

from __future__ import annotations

import hashlib
import io
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import text as T

WIDTH = 64


def netpbm_header(raw: bytes, n: int) -> tuple[list[int], int]:
    """n numbers after the magic, past comments, and where the byte after the single white space behind them is."""
    at, out = 2, []
    while len(out) < n:
        while at < len(raw) and (raw[at : at + 1].isspace() or raw[at] == 0x23):
            if raw[at] == 0x23:
                at = raw.find(b"\n", at)
                if at < 0:
                    raise ValueError("header ends in a comment")
            at += 1
        end = at
        while end < len(raw) and 0x30 <= raw[end] <= 0x39:
            end += 1
        if end == at:
            raise ValueError("header lacks a number")
        out.append(int(raw[at:end]))
        at = end
    return out, at + 1


def netpbm(raw: bytes) -> np.ndarray:
    kind = raw[1] - 0x30
    bitmap = kind in (1, 4)
    (w, h, *most), at = netpbm_header(raw, 2 if bitmap else 3)
    top, planes = (most or [1])[0], 3 if kind in (3, 6) else 1
    if not (w > 0 and h > 0 and 0 < top < 65536):
        raise ValueError("bad size or depth")
    if kind <= 3:
        body = b"\n".join(x.partition(b"#")[0] for x in raw[at - 1 :].split(b"\n"))
        flat = np.array(list(body.translate(None, b" \t\r\n\v\f")), np.int64) - 0x30 if bitmap else np.array(body.split(), np.int64)
    elif bitmap:
        rows = np.frombuffer(raw, np.uint8, h * ((w + 7) // 8), at).reshape(h, -1)
        flat = np.unpackbits(rows, axis=1)[:, :w].ravel()
    else:
        flat = np.frombuffer(raw, np.uint8 if top < 256 else ">u2", w * h * planes, at)
    if len(flat) < w * h * planes:
        raise ValueError("too few samples")
    flat = flat[: w * h * planes]
    image = (1 - flat) * 255 if bitmap else flat
    return image.astype(np.uint8 if top < 256 else np.uint16).reshape((h, w, 3) if planes == 3 else (h, w))


def bmp(raw: bytes) -> np.ndarray:
    u = lambda at, n: int.from_bytes(raw[at : at + n], "little", signed=n == 4)
    start, head, w, h, bits, packed, colours = u(10, 4), u(14, 4), u(18, 4), u(22, 4), u(28, 2), u(30, 4), u(46, 4)
    if head < 40 or w <= 0 or h == 0 or bits not in (1, 4, 8, 24, 32) or packed not in (0, 3):
        raise ValueError("kind of BMP not supported")
    stride = (w * bits + 31) // 32 * 4
    rows = np.frombuffer(raw, np.uint8, stride * abs(h), start).reshape(abs(h), stride)
    rows = rows[::-1] if h > 0 else rows
    if bits >= 24:
        return np.ascontiguousarray(rows[:, : w * bits // 8].reshape(abs(h), w, bits // 8)[:, :, 2::-1])
    table = np.frombuffer(raw, np.uint8, 4 * (colours or 1 << bits), 14 + head).reshape(-1, 4)[:, 2::-1]
    index = rows[:, :w] if bits == 8 else np.unpackbits(rows, axis=1)[:, : w * bits]
    if bits == 4:
        index = index.reshape(abs(h), w, 4) @ np.array([8, 4, 2, 1], np.uint8)
    if index.max(initial=0) >= len(table):
        raise ValueError("a sample has no colour")
    grey = (table[:, 0] == table[:, 1]) & (table[:, 1] == table[:, 2])
    return table[index][:, :, 0] if grey.all() else table[index]


def decode(raw: bytes | None) -> tuple[np.ndarray | None, str]:
    """The image as (height, width) or (height, width, 3) samples, or None and why not."""
    try:
        if not raw:
            return None, "empty"
        if raw[:1] == b"P" and raw[1:2] in (b"1", b"2", b"3", b"4", b"5", b"6"):
            return netpbm(raw), ""
        return (bmp(raw), "") if raw[:2] == b"BM" else (None, "format unknown")
    except (ValueError, IndexError) as e:
        return None, str(e) or "damaged"


def encode_pgm(image: np.ndarray) -> bytes:
    return b"P5\n%d %d\n255\n" % (image.shape[1], image.shape[0]) + image.tobytes()


def encode_bmp(image: np.ndarray) -> bytes:
    """8-bit grey BMP, bottom row first."""
    h, w = image.shape
    stride = (w + 3) // 4 * 4
    body = np.zeros((h, stride), np.uint8)
    body[:, :w] = image[::-1]
    n = lambda *x: b"".join(int(v).to_bytes(4, "little") for v in x)
    palette = np.repeat(np.arange(256, dtype=np.uint8), 4).reshape(256, 4).copy()
    palette[:, 3] = 0
    start = 14 + 40 + 1024
    return b"BM" + n(start + body.size, 0, start) + n(40, w, h) + b"\x01\x00\x08\x00" + n(0, body.size, 2835, 2835, 256, 256) + palette.tobytes() + body.tobytes()


def axis_sums(total: np.ndarray, n: int) -> np.ndarray:
    """Differences of an integral image at n+1 evenly spaced, fractional places along the first axis."""
    at = np.arange(n + 1) * ((len(total) - 1) / n)
    low = np.minimum(at.astype(np.int64), len(total) - 2)
    part = (at - low).reshape(-1, *[1] * (total.ndim - 1))
    return np.diff(total[low] * (1 - part) + total[low + 1] * part, axis=0)


def integral(image: np.ndarray) -> np.ndarray:
    """Sums of all samples above and left of each corner, in double precision; colours become grey first."""
    grey = image.astype(np.float64) if image.ndim == 2 else image.astype(np.float64) @ np.array([0.299, 0.587, 0.114])
    total = np.zeros((grey.shape[0] + 1, grey.shape[1] + 1))
    np.cumsum(np.cumsum(grey, axis=0), axis=1, out=total[1:, 1:])
    return total


def shrink(total: np.ndarray, h: int, w: int) -> np.ndarray:
    """Area averages on h x w cells, from the integral image; each cell weighs what it covers."""
    sums = axis_sums(axis_sums(total, h).T, w).T
    return sums * (h * w / ((total.shape[0] - 1) * (total.shape[1] - 1)))


def resized(image: np.ndarray, total: np.ndarray, h: int, w: int) -> np.ndarray:
    return np.rint(shrink(total, h, w)).astype(np.uint16 if image.dtype == np.uint16 else np.uint8)


def dhash(total: np.ndarray) -> str:
    small = np.rint(shrink(total, 8, 9) * 256)  # rounding hides the last bits of the sums
    return np.packbits(small[:, 1:] > small[:, :-1]).tobytes().hex()


def npy(array: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.save(out, np.ascontiguousarray(array), allow_pickle=False)
    return out.getvalue()


def tiles(image: np.ndarray, side: int) -> list[tuple[int, int, bytes]]:
    """(row, column, NPY file) of each tile; those at the edges are smaller."""
    return [(r, c, npy(image[r : r + side, c : c + side])) for r in range(0, image.shape[0], side) for c in range(0, image.shape[1], side)]


def decode_media(media: DataFrame, column: str, key: str, height: int = 32, width: int = 32, side: int = 16) -> DataFrame:
    """key, size, error, dhash and the NPY tiles of a height x width reduction of each image in a binary column."""
    schema = "key string, height int, width int, error string, dhash string, tiles array<struct<row:int,col:int,npy:binary>>"

    def run(batches):
        for batch in batches:
            out = []
            for key_, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                image, why = decode(raw)
                row = {"key": key_, "height": None, "width": None, "error": why or None, "dhash": None, "tiles": None}
                if image is not None:
                    total = integral(image)
                    small = resized(image, total, height, width)
                    row |= {"height": image.shape[0], "width": image.shape[1], "dhash": dhash(total), "tiles": [{"row": r, "col": c, "npy": b} for r, c, b in tiles(small, side)]}
                out.append(row)
            yield pa.RecordBatch.from_pylist(out, schema=SCHEMA_MEDIA)

    return media.selectExpr(f"cast(`{key}` as string) as key", f"cast(`{column}` as binary) as media").mapInArrow(T.tidy(run), schema)


SCHEMA_MEDIA = pa.schema([("key", pa.string()), ("height", pa.int32()), ("width", pa.int32()), ("error", pa.string()), ("dhash", pa.string()), ("tiles", pa.list_(pa.struct([("row", pa.int32()), ("col", pa.int32()), ("npy", pa.binary())])))])


def store_texts(docs: DataFrame, form: str = "pgm", text: str = "text", key: str = "doc_id", with_media: bool = False, reduced: int = 32, side: int = 16) -> DataFrame:
    """Each text's bytes, padded with zeros to a positive multiple of 64, as an 8-bit image 64 wide, read back and hashed.

    The image that was read is resized to ``reduced`` x ``reduced`` and cut into NPY tiles, which are read back, too.
    """
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_tiles long, tiles_sha256 string"
    write = {"pgm": encode_pgm, "bmp": encode_bmp}[form]

    def run(batches):
        for batch in batches:
            buf, off = T.column(batch, "text")
            cols: list[list] = [[] for _ in range(11)]
            for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True):
                image = np.zeros((max(1, -(-(b - a) // WIDTH)), WIDTH), np.uint8)
                image.reshape(-1)[: b - a] = buf[a:b]
                media = write(image)
                back, why = decode(media)
                if back is None:
                    raise ValueError(why)
                payload, total = back.tobytes(), integral(back)
                small = resized(back, total, reduced, reduced)
                parts = tiles(small, side)
                if any((np.load(io.BytesIO(n)) != small[r : r + side, c : c + side]).any() for r, c, n in parts):
                    raise ValueError("a tile differs from its image")
                row = (b - a, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), dhash(total), len(parts), hashlib.sha256(b"".join(n for _, _, n in parts)).hexdigest(), media, [n for _, _, n in parts])
                for col, value in zip(cols, row, strict=True):
                    col.append(value)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary(), pa.list_(pa.binary())][: 9 + 2 * with_media]
            names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "n_tiles", "tiles_sha256", "media", "tiles"][: 10 + 2 * with_media]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], names)  # noqa: B905

    return docs.selectExpr(f"cast(`{key}` as long) as doc_id", f"cast(`{text}` as string) as text").mapInArrow(T.tidy(run), schema + ", media binary, tiles array<binary>" * with_media)
