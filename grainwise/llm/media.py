"""Raster columns: Netpbm and BMP to arrays, area resizing, NPY tiles, difference hashes."""

from __future__ import annotations

import hashlib
import io
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

#: A row of text payload: 64 RGB pixels; the side of stored tiles.
ROW_BYTES, ROW_PIXELS, SIDE = 192, 64, 64
#: Height, width and side of the tiles of a resized image.
SMALL = (32, 32, 32)


def _header(data: bytes, count: int) -> tuple[list[int], int]:
    """``count`` numbers behind the magic number, and where the samples begin; # starts a comment."""
    numbers, at = [], 2
    while len(numbers) < count:
        while data[at : at + 1].isspace():
            at += 1
        if data[at : at + 1] == b"#":
            at = data.index(b"\n", at) + 1
            continue
        end = at
        while data[end : end + 1].isdigit():
            end += 1
        if end == at or end - at > 9:
            raise ValueError("a Netpbm header needs a number here")
        numbers.append(int(data[at:end]))
        at = end
    return numbers, at + 1


def _scaled(flat: np.ndarray, top: int) -> np.ndarray:
    """Samples from 0 to ``top`` as uint8 or uint16 of the whole range, half rounded up."""
    if flat.size and int(flat.max()) > top:
        raise ValueError("a sample is above the largest value")
    full = 65535 if top > 255 else 255
    if top != full:
        flat = (flat.astype(np.int64) * (2 * full) + top) // (2 * top)
    return flat.astype(np.uint16 if top > 255 else np.uint8)


def decode_netpbm(data: bytes) -> np.ndarray:
    """height x width x channels, uint8 or uint16 over the whole range, from P1 to P6. Anything else is a ValueError."""
    kind = data[:2]
    if kind not in (b"P1", b"P2", b"P3", b"P4", b"P5", b"P6"):
        raise ValueError("no Netpbm image")
    bits = kind in (b"P1", b"P4")
    (width, height, *top), at = _header(data, 2 if bits else 3)
    top, channels = top[0] if top else 1, 3 if kind in (b"P3", b"P6") else 1
    shape = height, width, channels
    count = height * width * channels
    if not count or not 0 < top < 65536:
        raise ValueError("an image needs a size and a largest value")
    if kind == b"P4":
        step = -(-width // 8)
        packed = np.frombuffer(data, np.uint8, height * step, at).reshape(height, step)
        return (1 - np.unpackbits(packed, axis=1)[:, :width, None]) * np.uint8(255)
    if kind == b"P1":
        digits = np.frombuffer(bytes(x for x in data[at:] if x in b"01"), np.uint8)[:count] - 48
        if len(digits) < count:
            raise ValueError("samples are missing")
        return ((1 - digits) * np.uint8(255)).reshape(shape)
    if kind in (b"P2", b"P3"):
        words = data[at:].split(maxsplit=count)[:count]
        if len(words) < count or not all(w.isdigit() and len(w) < 6 for w in words):
            raise ValueError("samples are missing or no numbers")
        return _scaled(np.array([int(w) for w in words], np.int64), top).reshape(shape)
    unit = np.dtype(">u2") if top > 255 else np.dtype(np.uint8)
    return _scaled(np.frombuffer(data, unit, count, at), top).reshape(shape)


def encode_ppm(pixels: np.ndarray) -> bytes:
    height, width = pixels.shape[:2]
    return b"P6\n%d %d\n255\n" % (width, height) + np.ascontiguousarray(pixels, np.uint8).tobytes()


def _masked(words: np.ndarray, mask: int) -> np.ndarray:
    """The bits of ``mask`` in each word, scaled to 8 bits."""
    if not mask:
        return np.zeros(words.shape, np.uint8)
    low = (mask & -mask).bit_length() - 1
    top = mask >> low
    return ((((words & np.uint32(mask)) >> np.uint32(low)).astype(np.int64) * 510 + top) // (2 * top)).astype(np.uint8)


def decode_bmp(data: bytes) -> np.ndarray:
    """height x width x 3 (RGB), from uncompressed BMP of 8, 16, 24 or 32 bits a pixel, with or without masks, either row order."""
    if data[:2] != b"BM":
        raise ValueError("no BMP image")
    start, head, width, height, _, depth, packing = struct.unpack_from("<I I i i H H I", data, 10)
    if not (packing == 0 and depth in (8, 16, 24, 32) or packing == 3 and depth in (16, 32)) or head < 40:
        raise ValueError(f"BMP with {depth} bits and packing {packing} is not supported")
    rows, step = abs(height), -(-width * depth // 32) * 4
    if width < 1 or not rows:
        raise ValueError("an image needs a size")
    grid = np.frombuffer(data, np.uint8, rows * step, start).reshape(rows, step)
    if depth == 8:
        used = struct.unpack_from("<I", data, 46)[0] or 256
        palette = np.frombuffer(data, np.uint8, used * 4, 14 + head).reshape(-1, 4)
        pixels = palette[grid[:, :width]][:, :, 2::-1]
    elif depth == 24:
        pixels = grid[:, : width * 3].reshape(rows, width, 3)[:, :, ::-1]
    else:
        usual = (0x7C00, 0x3E0, 0x1F) if depth == 16 else (0xFF0000, 0xFF00, 0xFF)
        masks = struct.unpack_from("<3I", data, 54) if packing == 3 else usual
        words = np.ascontiguousarray(grid[:, : width * depth // 8]).view(f"<u{depth // 8}").astype(np.uint32)
        pixels = np.stack([_masked(words, m) for m in masks], axis=2)
    return np.ascontiguousarray(pixels[::-1] if height > 0 else pixels)


def encode_bmp(pixels: np.ndarray) -> bytes:
    height, width = pixels.shape[:2]
    step = -(-width * 3 // 4) * 4
    grid = np.zeros((height, step), np.uint8)
    grid[:, : width * 3] = pixels[::-1, :, ::-1].reshape(height, -1)
    size = 54 + grid.size
    return struct.pack("<2sIIIIiiHHIIiiII", b"BM", size, 0, 54, 40, width, height, 1, 24, 0, grid.size, 2835, 2835, 0, 0) + grid.tobytes()


def _integral_at(values: np.ndarray, cuts: int) -> np.ndarray:
    """The integral along the first axis at ``cuts`` + 1 even places, parts of the last sample included.

    Only those places are made, so a long image takes no more than its own room.
    """
    size = values.shape[0]
    at = np.arange(cuts + 1) * size / cuts
    low = np.minimum(at.astype(np.int64), size - 1)
    edges = np.unique(np.concatenate([[0], low]))
    sums = np.add.reduceat(values, edges, axis=0, dtype=np.float64)
    before = np.concatenate([np.zeros((1, *values.shape[1:])), np.cumsum(sums, axis=0)])[np.searchsorted(edges, low)]
    return before + values[low] * (at - low).reshape(-1, *[1] * (values.ndim - 1))


def area_resize(pixels: np.ndarray, height: int, width: int) -> np.ndarray:
    """Means over equal areas, with parts of pixels at the borders, from the integral image."""
    rows, columns = pixels.shape[:2]
    down = _integral_at(pixels, height)
    both = np.moveaxis(_integral_at(np.moveaxis(down, 1, 0), width), 0, 1)
    sums = both[1:, 1:] - both[:-1, 1:] - both[1:, :-1] + both[:-1, :-1]
    return sums / (rows / height * columns / width)


def gray(pixels: np.ndarray) -> np.ndarray:
    return pixels.mean(axis=2, dtype=np.float64) if pixels.ndim == 3 else pixels.astype(np.float64)


def difference_hash(pixels: np.ndarray, side: int = 8) -> str:
    """A bit for each step to the right that gets brighter, on side x (side + 1) means."""
    small = np.rint(area_resize(gray(pixels), side, side + 1) * 256)
    return np.packbits(small[:, 1:] > small[:, :-1]).tobytes().hex()


def npy_tiles(pixels: np.ndarray, side: int) -> Iterator[tuple[int, int, bytes]]:
    """(row, column, NPY bytes) of tiles, smaller at the lower and right borders."""
    for top in range(0, pixels.shape[0], side):
        for left in range(0, pixels.shape[1], side):
            out = io.BytesIO()
            np.save(out, np.ascontiguousarray(pixels[top : top + side, left : left + side]), allow_pickle=False)
            yield top // side, left // side, out.getvalue()


def decode(data: bytes) -> np.ndarray:
    """An array of a Netpbm or BMP image; what is none, or is cut short, is a ValueError."""
    try:
        return decode_bmp(data) if data[:2] == b"BM" else decode_netpbm(data)
    except (IndexError, OverflowError, TypeError, struct.error, MemoryError) as why:
        raise ValueError(str(why)) from why


def stored_tiles(pixels: np.ndarray, side: int = SIDE) -> bytes:
    """The NPY tiles one behind the other, row by row."""
    return b"".join(tile for _, _, tile in npy_tiles(pixels, side))


def read_tiles(stored: bytes, width: int) -> np.ndarray:
    """The image that ``stored_tiles`` stored, of ``width`` pixels a row."""
    source, bands, row = io.BytesIO(stored), [], []
    while source.tell() < len(stored):
        row.append(np.lib.format.read_array(source, allow_pickle=False))
        if sum(tile.shape[1] for tile in row) >= width:
            bands.append(np.concatenate(row, axis=1) if len(row) > 1 else row[0])
            row = []
    return np.concatenate(bands) if len(bands) > 1 else bands[0]


def tiled(pixels: np.ndarray, height: int = SMALL[0], width: int = SMALL[1], side: int = SMALL[2]) -> tuple[str, list[tuple[int, int, bytes]]]:
    """The difference hash, and the NPY tiles of the image resized by area."""
    small = np.rint(area_resize(pixels, height, width)).astype(pixels.dtype)
    return difference_hash(pixels), list(npy_tiles(small, side))


def media_tiles(images: DataFrame, height: int = SMALL[0], width: int = SMALL[1], side: int = SMALL[2]) -> DataFrame:
    """(media_id, tile_row, tile_column, npy, dhash, error) of images (media_id, content).

    Images are decoded, resized by area to height x width, and cut. One that is
    null or can't be decoded gives one row that says so in ``error``.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows: list[tuple] = []
            for key, content in zip(batch["media_id"], batch["content"], strict=True):
                try:
                    mark, tiles = tiled(decode(b"" if content is None else bytes(content)), height, width, side)
                    rows += [(key, r, c, tile, mark, None) for r, c, tile in tiles]
                except ValueError as why:
                    rows.append((key, None, None, None, None, str(why)[:200]))
            yield pd.DataFrame(rows, columns=["media_id", "tile_row", "tile_column", "npy", "dhash", "error"])

    return images.select("media_id", "content").mapInPandas(
        run, "media_id long, tile_row int, tile_column int, npy binary, dhash string, error string"
    )


def text_to_media(text: str) -> tuple[int, bytes]:
    """UTF-8 bytes, and an image of them padded with spaces to whole rows (one at least): P6, or BMP if its rows are odd in number."""
    raw = text.encode("utf-8")
    rows = max(1, -(-len(raw) // ROW_BYTES))
    pixels = np.frombuffer(raw.ljust(rows * ROW_BYTES, b" "), np.uint8).reshape(rows, ROW_PIXELS, 3)
    return len(raw), encode_bmp(pixels) if rows % 2 else encode_ppm(pixels)


def describe(text: str) -> tuple:
    """What ``media_report`` tells of a text, but for its id."""
    n, image = text_to_media(text)
    stored = stored_tiles(decode(image))
    pixels = read_tiles(stored, ROW_PIXELS)
    back = pixels.tobytes()
    mark, tiles = tiled(pixels)
    small = hashlib.sha256(b"".join(tile for _, _, tile in tiles)).hexdigest()
    return n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), mark, small


def media_report(docs: DataFrame) -> DataFrame:
    """Takes each whole text as an image, stores its samples as NPY tiles, and describes what is read back from those.

    ``media_bytes`` and ``media_sha256`` are those of the stored tiles, one
    behind the other; ``feature`` is the 64-bit difference hash in hex,
    ``small_sha256`` the digest of the NPY tile of the image resized by area. A
    null text is empty, an empty one a row of spaces; null and repeated ids are
    handed through; an empty table gives no rows; other columns are not read.
    """
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, small_sha256 string"

    def run(batches):
        import pyarrow as pa

        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
        names = [x.split()[0] for x in schema.split(", ")]
        for batch in batches:
            out = [describe(text) for text in batch.column("text").to_pylist()]
            columns = list(zip(*out, strict=True)) if out else [[]] * 8
            arrays = [batch.column("doc_id"), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.selectExpr("cast(doc_id AS long) AS doc_id", "coalesce(text, '') AS text").mapInArrow(run, schema)
