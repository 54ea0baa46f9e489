"""Media columns: Netpbm and BMP images decoded to arrays, resized, tiled as NPY and hashed.

Images are decoded from their bytes without an image library: binary and plain PBM, PGM and PPM with 8-bit
or 16-bit samples, and uncompressed BMP of 8, 24 or 32 bits. Resizing averages areas read from an integral image; the
difference hash compares neighbours of a 9 x 8 grey image.

Bytes of any kind become images too: a payload padded to rows of 192 bytes is a picture 64 RGB pixels wide,
stored as BMP where its number of rows is even, else as PPM. Both hold all bytes unchanged.

Stored forms and tiles are tables in the shared folder; features come from the stored bytes as they are read back.

Edge cases: null and empty texts become one row of spaces; a null or damaged image gives nulls and the reason in
`error`; an image without pixels, or with a header that promises more samples than there are bytes, is damaged.
"""

from __future__ import annotations

import hashlib
import io
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .tables import saved

ROW_BYTES = 192
PAD = b" "
TILE = 16


def decode(data: bytes) -> np.ndarray:
    """Pixels (rows, columns, channels) of a Netpbm or BMP image."""
    if data[:2] == b"BM":
        return _decode_bmp(data)
    if data[:1] == b"P" and data[1:2] in b"123456" and len(data) > 2:
        return _decode_netpbm(data)
    raise ValueError("neither Netpbm nor BMP")


def _header(data: bytes, n: int) -> tuple[list[int], int]:
    """n integers after the magic number, past white space and comments, and where the samples begin."""
    out, at = [], 2
    while len(out) < n:
        while data[at : at + 1].isspace() or data[at : at + 1] == b"#":
            if data[at : at + 1] == b"#":
                end = data.find(b"\n", at)
                at = len(data) if end < 0 else end
            at += 1
        end = at
        while data[end : end + 1].isdigit():
            end += 1
        if end == at:
            raise ValueError("damaged header")
        if end - at > 9:
            raise ValueError("damaged header")
        out.append(int(data[at:end]))
        at = end
    return out, at + 1


def _decode_netpbm(data: bytes) -> np.ndarray:
    kind = data[1] - 48
    bits = kind in (1, 4)
    (width, height, *rest), at = _header(data, 2 if bits else 3)
    most = rest[0] if rest else 1
    channels = 3 if kind in (3, 6) else 1
    if not width or not height or not 0 < most < 65536:
        raise ValueError("no pixels")
    n = width * height * channels
    if n > 8 * len(data):
        raise ValueError("too few samples")
    if kind <= 3:
        text = data[at:]
        values = [c - 48 for c in text if c in b"01"] if kind == 1 else text.split()
        flat = np.array(values[:n], dtype=np.int64)
    elif kind == 4:
        stride = (width + 7) // 8
        raw = np.frombuffer(data, np.uint8, stride * height, at).reshape(height, stride)
        flat = np.unpackbits(raw, axis=1)[:, :width].astype(np.int64).ravel()
    else:
        flat = np.frombuffer(data, np.dtype(">u2") if most > 255 else np.uint8, n, at)
    if len(flat) < n:
        raise ValueError("too few samples")
    flat = 1 - flat if bits else flat
    return flat.reshape(height, width, channels).astype(np.uint16 if most > 255 else np.uint8)


def _decode_bmp(data: bytes) -> np.ndarray:
    if len(data) < 54:
        raise ValueError("damaged header")
    start, size, width, height, _, depth, packing = struct.unpack_from("<I I i i H H I", data, 10)
    if packing or depth not in (8, 24, 32) or width <= 0 or height == 0:
        raise ValueError("unsupported BMP")
    rows, channels = abs(height), depth // 8
    stride = (width * channels + 3) // 4 * 4
    if len(data) < start + stride * rows:
        raise ValueError("too few samples")
    pixels = np.frombuffer(data, np.uint8, stride * rows, start).reshape(rows, stride)[:, : width * channels].reshape(rows, width, channels)
    if height > 0:
        pixels = pixels[::-1]
    if channels == 1:
        colours = struct.unpack_from("<I", data, 46)[0] or 256
        palette = np.frombuffer(data, np.uint8, 4 * colours, 14 + size).reshape(-1, 4)[:, 2::-1]
        return palette[pixels[:, :, 0]]
    return pixels[:, :, 2::-1]


def encode_ppm(pixels: np.ndarray) -> bytes:
    """Binary PPM of RGB bytes, binary PGM of grey ones."""
    height, width, channels = pixels.shape
    return b"P%d\n%d %d\n255\n" % (6 if channels == 3 else 5, width, height) + pixels.tobytes()


def encode_bmp(pixels: np.ndarray) -> bytes:
    """24-bit BMP of RGB bytes, bottom row first."""
    height, width, _ = pixels.shape
    stride = (width * 3 + 3) // 4 * 4
    rows = np.zeros((height, stride), np.uint8)
    rows[:, : width * 3] = pixels[::-1, :, ::-1].reshape(height, -1)
    return b"BM" + struct.pack("<IHHI", 54 + stride * height, 0, 0, 54) + struct.pack("<IiiHHIIiiII", 40, width, height, 1, 24, 0, stride * height, 2835, 2835, 0, 0) + rows.tobytes()


def grey(pixels: np.ndarray) -> np.ndarray:
    """Luma in thousandths, as integers, so that results are the same everywhere."""
    if pixels.shape[2] < 3:
        return pixels[:, :, 0].astype(np.int64) * 1000
    return pixels[:, :, 0] * np.int64(299) + pixels[:, :, 1] * np.int64(587) + pixels[:, :, 2] * np.int64(114)


def area_resize(plane: np.ndarray, rows: int, columns: int) -> np.ndarray:
    """Mean of the area below each output pixel, fractional edges included, from the integral image."""
    height, width = plane.shape
    table = np.zeros((height + 1, width + 1), np.float64)
    np.cumsum(np.cumsum(plane, 0), 1, out=table[1:, 1:])

    def at(edges: np.ndarray, values: np.ndarray) -> np.ndarray:
        low = np.minimum(edges.astype(np.int64), len(values) - 2)
        part = (edges - low)[:, None]
        return values[low] * (1 - part) + values[low + 1] * part

    y = np.arange(rows + 1) * height / rows
    x = np.arange(columns + 1) * width / columns
    sums = at(x, at(y, table).T).T
    return np.diff(np.diff(sums, axis=0), axis=1) * (rows * columns / (height * width))


def difference_hash(plane: np.ndarray) -> str:
    """64 bits: whether each pixel of the 9 x 8 image is darker than its right neighbour, as hexadecimal digits."""
    small = np.rint(area_resize(plane, 8, 9))
    return np.packbits(small[:, :-1] < small[:, 1:]).tobytes().hex()


def npy(tile: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.save(out, tile, allow_pickle=False)
    return out.getvalue()


def payload_image(payload: bytes) -> bytes:
    """The stored form of a padded payload."""
    pixels = np.frombuffer(payload, np.uint8).reshape(-1, ROW_BYTES // 3, 3)
    return encode_ppm(pixels) if len(pixels) % 2 else encode_bmp(pixels)


def write_media(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media) of every row of docs: its text's bytes as an image, written."""

    def encode(text: pa.Array) -> pa.Array:
        n_bytes, media = [np.zeros(0, np.int64)], []
        for _, _, raw, offsets in tn.pieces(text):
            n_bytes.append(np.diff(offsets))
            for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                own = raw[a:b].tobytes()
                media.append(payload_image(own + PAD * (ROW_BYTES if not own else -len(own) % ROW_BYTES)))
        return pa.StructArray.from_arrays([pa.array(np.concatenate(n_bytes), pa.int64()), pa.array(media, pa.binary())], ["n_bytes", "media"])

    stored = F.arrow_udf(encode, "struct<n_bytes: long, media: binary>")(F.col(text_col)).alias("m")
    return saved(docs.select(F.col(id_col).alias("doc_id"), stored).select("doc_id", "m.n_bytes", "m.media"), "media", "zstd")


def read_media(stored: DataFrame, *, tile: int = TILE) -> DataFrame:
    """Payloads, digests, difference hashes and NPY tiles from stored(doc_id, n_bytes, media)."""

    def features(column: pa.Array) -> pa.Array:
        rows = []
        for value in column:
            media = value.as_py()
            pixels = decode(media)
            back, plane = pixels.tobytes(), grey(pixels)
            small = np.clip(np.rint(area_resize(plane, tile, tile) / 1000), 0, 255).astype(np.uint8)
            rows.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), difference_hash(plane), npy(small)))
        columns = zip(*rows, strict=True) if rows else [()] * len(kinds)
        return pa.StructArray.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)

    names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "tile_npy"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]
    schema = "struct<payload_bytes: long, payload_sha256: string, tail_crc32: long, media_bytes: long, media_sha256: string, feature: string, tile_npy: binary>"
    return stored.select("doc_id", "n_bytes", F.arrow_udf(features, schema)("media").alias("f")).select("doc_id", "n_bytes", "f.*")


def stored_text(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tile: int = TILE) -> DataFrame:
    """Every text written as an image, read back and written as an NPY tile with its difference hash: the table of tiles and digests."""
    return saved(read_media(write_media(docs, id_col=id_col, text_col=text_col), tile=tile), "tiles")


def image_tiles(images: DataFrame, *, id_col: str = "id", data_col: str = "data", size: int = 4 * TILE, tile: int = TILE) -> DataFrame:
    """NPY tiles of every image resized to size x size, with each tile's difference hash.

    One row for each tile (row, column), or one row with an error for an image that can't be decoded.
    """
    src = images.select(F.col(id_col).alias("id"), F.col(data_col).alias("data"))
    schema = f"id {src.schema['id'].dataType.simpleString()}, tile_row int, tile_column int, height int, width int, image_hash string, tile_hash string, npy binary, error string"
    names = ["id", "tile_row", "tile_column", "height", "width", "image_hash", "tile_hash", "npy", "error"]

    def one(data: bytes | None):
        if data is None:
            return [(None,) * 7 + ("no image",)]
        try:
            pixels = decode(data)
        except (ValueError, OverflowError, struct.error, IndexError) as e:
            return [(None,) * 7 + (str(e),)]
        plane = grey(pixels)
        whole = difference_hash(plane)
        big = np.clip(np.rint(area_resize(plane, size, size) / 1000), 0, 255).astype(np.uint8)
        cut = [(r, c, big[r : r + tile, c : c + tile]) for r in range(0, size, tile) for c in range(0, size, tile)]
        return [(r // tile, c // tile, pixels.shape[0], pixels.shape[1], whole, difference_hash(t), npy(t), None) for r, c, t in cut]

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):  # an image at a time bounds memory
                rows = one(batch.column(1)[k].as_py())
                arrays = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(),) * 4 + (pa.string(),) * 2 + (pa.binary(), pa.string()), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([batch.column(0)[k].as_py()] * len(rows), batch.schema.field(0).type), *arrays], names=names)

    return src.mapInArrow(run, schema)


def write_tiles(tiles: DataFrame, path: str) -> None:
    """Tiles as a Parquet table of NPY values, partitioned by their place; damaged images are kept apart."""
    tiles.withColumn("damaged", F.col("error").isNotNull()).write.partitionBy("damaged").mode("overwrite").parquet(path)


def read_images(spark, path: str) -> DataFrame:
    """(id, data) of image files below a folder."""
    return spark.read.format("binaryFile").load(path).select(F.col("path").alias("id"), F.col("content").alias("data"))
