"""TIFF as a media column: walk image directories, undo compression and prediction, one row per page.

The reader takes both byte orders, any number of directories, strips and tiles, chunky and planar samples of 8, 16, 32 or
64 bits, no compression, PackBits, LZW and deflate, and the predictors "none", "horizontal" and "floating point". The writer makes
files of the same kinds, for tests and for storing payloads. Strips and tiles are decoded one at a time.

Defined cases of the column operators: null or empty bytes and files that are no TIFF give one row with ``error`` and no page;
a page that cannot be decoded gives its row with ``error``, and the walk goes on; a directory met before ends the walk; one that cannot
be read ends it with a row with ``error`` behind the pages before it. Sizes are checked against what the stored bytes can hold before memory
is asked for, and decompression ends at the size that a strip or tile must have.
``stored_payloads`` takes a null text as empty; equal texts give equal files; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.shared import as_bytes, slices

# Tag numbers, field types and their sizes, compression and predictor codes.
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC = 256, 257, 258, 259, 262
STRIP_OFFSETS, SAMPLES, ROWS_PER_STRIP, STRIP_COUNTS, PLANAR = 273, 277, 278, 279, 284
PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_OFFSETS, TILE_COUNTS, SAMPLE_FORMAT = 317, 322, 323, 324, 325, 339
TYPES = {1: "B", 2: "s", 3: "H", 4: "I", 5: "II", 6: "b", 7: "s", 8: "h", 9: "i", 10: "ii", 11: "f", 12: "d"}
NONE, LZW, DEFLATE, PACKBITS, OLD_DEFLATE = 1, 5, 8, 32773, 32946
HORIZONTAL, FLOATING = 2, 3


#: At most so many bytes come of a stored byte: for LZW a code of 9 bits or more that stands for 4,096 bytes or fewer.
GROWTH = {NONE: 1, PACKBITS: 64, DEFLATE: 1040, OLD_DEFLATE: 1040, LZW: 3700}
PAGE_BYTES = 1 << 30


class TiffError(ValueError):
    pass


def unpack_bits(data: bytes, most: int = 1 << 62) -> bytes:
    out, i = bytearray(), 0
    while i < len(data) and len(out) < most:
        n = data[i]
        if n < 128:
            out += data[i + 1 : i + 2 + n]
            i += n + 2
        elif n > 128:
            out += data[i + 1 : i + 2] * (257 - n)
            i += 2
        else:
            i += 1
    return bytes(out)


def pack_bits(data: bytes) -> bytes:
    out, i = bytearray(), 0
    while i < len(data):
        run = 1
        while run < 128 and i + run < len(data) and data[i + run] == data[i]:
            run += 1
        if run > 1:
            out += bytes([257 - run, data[i]])
            i += run
            continue
        j = i + 1
        while j < len(data) and j - i < 128 and not (j + 1 < len(data) and data[j] == data[j + 1]):
            j += 1
        out += bytes([j - i - 1]) + data[i:j]
        i = j
    return bytes(out)


def lzw_decode(data: bytes, most: int = 1 << 62) -> bytes:
    """Codes of 9 to 12 bits, most significant bit first, one code early at each change of width; ends at ``most`` bytes."""
    table: list[bytes] = []
    made = 0
    out, acc, have, width, last = [], 0, 0, 9, b""
    for byte in data:
        acc, have = (acc << 8 | byte) & 0xFFFFFF, have + 8
        if have < width:
            continue
        have -= width
        code = acc >> have & (1 << width) - 1
        if code == 257:
            break
        if code == 256 or not table:
            if not table or code == 256:
                table = [bytes([i]) for i in range(256)] + [b"", b""]
                width, last = 9, b""
            if code == 256:
                continue
        if not last:
            if code >= len(table):
                raise TiffError("LZW code out of range")
            entry = table[code]
        else:
            if code > len(table):
                raise TiffError("LZW code out of range")
            entry = table[code] if code < len(table) else last + last[:1]
            table.append(last + entry[:1])
            if len(table) >= 511:
                width = 10 if len(table) < 1023 else 11 if len(table) < 2047 else 12
        out.append(entry)
        last = entry
        made += len(entry)
        if made >= most:
            break
    return b"".join(out)


def lzw_encode(data: bytes) -> bytes:
    out, acc, have, width = bytearray(), 0, 0, 9

    def put(code: int) -> None:
        nonlocal acc, have
        acc, have = acc << width | code, have + width
        while have >= 8:
            have -= 8
            out.append(acc >> have & 255)
        acc &= (1 << have) - 1

    put(256)
    table, prefix = {bytes([i]): i for i in range(256)}, b""
    size = 258
    for i in range(len(data)):
        longer = prefix + data[i : i + 1]
        if longer in table:
            prefix = longer
            continue
        put(table[prefix])
        table[longer] = size
        size += 1
        prefix = data[i : i + 1]
        if size == 4094:
            put(256)
            table, size, width = {bytes([j]): j for j in range(256)}, 258, 9
        else:
            width = 9 if size < 511 + 1 else 10 if size < 1023 + 1 else 11 if size < 2047 + 1 else 12
    if prefix:
        put(table[prefix])
        size += 1
        width = 9 if size < 511 + 1 else 10 if size < 1023 + 1 else 11 if size < 2047 + 1 else 12
    put(257)
    if have:
        out.append(acc << (8 - have) & 255)
    return bytes(out)


def _inflate(data: bytes, code: int, need: int) -> bytes:
    """At least ``need`` bytes, if there are as many, and not many more."""
    if code == NONE:
        return data
    if code in (DEFLATE, OLD_DEFLATE):
        return zlib.decompressobj().decompress(data, need)
    if code == PACKBITS:
        return unpack_bits(data, need)
    if code == LZW:
        return lzw_decode(data, need)
    raise TiffError(f"compression {code}")


def _deflate(data: bytes, code: int, level: int) -> bytes:
    if code == NONE:
        return data
    if code in (DEFLATE, OLD_DEFLATE):
        return zlib.compress(data, level)
    return pack_bits(data) if code == PACKBITS else lzw_encode(data)


@dataclass
class Page:
    """tags: values of the directory's fields by tag; pixels: (height, width, samples)."""

    number: int
    tags: dict[int, tuple]
    pixels: np.ndarray | None = None
    error: str | None = None

    def one(self, tag: int, default: int | None = None) -> int:
        value = self.tags.get(tag)
        if not value:
            if default is None:
                raise TiffError(f"tag {tag} is missing")
            return default
        if not isinstance(value[0], int) or value[0] < 0:
            raise TiffError(f"tag {tag} is no count")
        return value[0]

    def counts(self, tag: int) -> tuple[int, ...]:
        value = self.tags.get(tag, ())
        if any(not isinstance(x, int) or x < 0 for x in value):
            raise TiffError(f"tag {tag} holds no counts")
        return value


def directories(data: bytes) -> Iterator[tuple[str, dict[int, tuple]]]:
    """Byte order and fields of each image directory, in the order of their links."""
    order = {b"II": "<", b"MM": ">"}.get(data[:2])
    if order is None or len(data) < 8 or struct.unpack_from(order + "H", data, 2)[0] != 42:
        raise TiffError("no TIFF")
    at, seen = struct.unpack_from(order + "I", data, 4)[0], set()
    while at and at not in seen:
        seen.add(at)
        if at + 2 > len(data):
            raise TiffError("a directory lies outside the file")
        n = struct.unpack_from(order + "H", data, at)[0]
        if at + 2 + 12 * n + 4 > len(data):
            raise TiffError("a directory lies outside the file")
        tags = {}
        for i in range(n):
            tag, kind, count = struct.unpack_from(order + "HHI", data, at + 2 + 12 * i)
            if kind not in TYPES:
                continue
            form = TYPES[kind]
            size = count * struct.calcsize("=" + form)
            place = at + 2 + 12 * i + 8 if size <= 4 else struct.unpack_from(order + "I", data, at + 2 + 12 * i + 8)[0]
            if place + size > len(data):
                raise TiffError(f"the values of tag {tag} lie outside the file")
            tags[tag] = (data[place : place + size],) if form == "s" else struct.unpack_from(f"{order}{count * len(form)}{form[0]}", data, place)
        yield order, tags
        at = struct.unpack_from(order + "I", data, at + 2 + 12 * n)[0]


def _decode(data: bytes, order: str, page: Page) -> np.ndarray:
    width, height = page.one(WIDTH), page.one(HEIGHT)
    samples, planar = page.one(SAMPLES, 1), page.one(PLANAR, 1)
    bits, form, predictor = page.one(BITS, 1), page.one(SAMPLE_FORMAT, 1), page.one(PREDICTOR, 1)
    if bits not in (8, 16, 32, 64) or any(b != bits for b in page.counts(BITS)):
        raise TiffError(f"samples of {page.tags.get(BITS, (1,))} bits")
    kind = {1: "u", 2: "i", 3: "f"}.get(form, "u") + str(bits // 8)
    if kind == "f1":
        raise TiffError("floating samples of 8 bits")
    stored = np.dtype(kind).newbyteorder(order)
    tiled = TILE_OFFSETS in page.tags
    w, h = (page.one(TILE_WIDTH), page.one(TILE_HEIGHT)) if tiled else (width, min(page.one(ROWS_PER_STRIP, height), height) or height)
    if not width or not height or not samples or not w or not h:
        raise TiffError("a size of zero")
    offsets, counts = (page.counts(t) for t in ((TILE_OFFSETS, TILE_COUNTS) if tiled else (STRIP_OFFSETS, STRIP_COUNTS)))
    across, down = -(-width // w), -(-height // h)
    planes, depth = (samples, 1) if planar == 2 else (1, samples)
    if len(offsets) != across * down * planes or len(counts) != len(offsets):
        raise TiffError("the strips or tiles do not cover the page")
    code, size = page.one(COMPRESSION, NONE), width * height * samples * stored.itemsize
    if code not in GROWTH:
        raise TiffError(f"compression {code}")
    if size > PAGE_BYTES or size > GROWTH[code] * sum(min(n, len(data)) for n in counts):
        raise TiffError(f"{size} bytes are more than the page can hold")
    out = np.zeros((height, width, samples), np.dtype(kind))
    for i, (at, n) in enumerate(zip(offsets, counts, strict=True)):
        plane, row, col = i // (across * down), i // across % down, i % across
        rows = h if tiled else min(h, height - row * h)
        need = rows * w * depth * stored.itemsize
        if need > GROWTH[code] * n:
            raise TiffError("a strip or tile is too short")
        raw = _inflate(data[at : at + n], code, need)
        if len(raw) < need:
            raise TiffError("a strip or tile is too short")
        if predictor == FLOATING:
            lanes = np.cumsum(np.frombuffer(raw, np.uint8, need).reshape(rows, -1, depth), axis=1, dtype=np.uint8)
            block = lanes.reshape(rows, stored.itemsize, w * depth).transpose(0, 2, 1).copy().view(np.dtype(kind).newbyteorder(">")).reshape(rows, w, depth)
        else:
            block = np.frombuffer(raw, stored, rows * w * depth).reshape(rows, w, depth).astype(np.dtype(kind))
            if predictor == HORIZONTAL:
                block = np.cumsum(block.view(f"u{stored.itemsize}"), axis=1, dtype=f"u{stored.itemsize}").view(np.dtype(kind))
            elif predictor != 1:
                raise TiffError(f"predictor {predictor}")
        top, left = row * h, col * w
        part = out[top : top + rows, left : left + w]
        part[:, :, plane : plane + depth] = block[: part.shape[0], : part.shape[1]]
    return out


def pages(data: bytes) -> Iterator[Page]:
    """Every page that the directories lead to; one without tags stands for a directory that cannot be read and is the last."""
    number, walk = 0, directories(data)
    while True:
        try:
            order, tags = next(walk)
        except StopIteration:
            return
        except (TiffError, struct.error) as e:
            if not number:
                raise
            yield Page(number, {}, error=f"{type(e).__name__}: {e}")
            return
        page = Page(number, tags)
        try:
            page.pixels = _decode(data, order, page)
        except (ValueError, zlib.error, struct.error, IndexError, OverflowError, MemoryError) as e:
            page.error = f"{type(e).__name__}: {e}"
        yield page
        number += 1


def write(images: list[np.ndarray], *, compression: int = DEFLATE, predictor: int = 1, order: str = "<", tile: tuple[int, int] | None = None, rows_per_strip: int = 0, planar: int = 1, level: int = 1) -> bytes:
    """A file of one page per image (height, width[, samples]); tile: height and width."""
    out = bytearray((b"II" if order == "<" else b"MM") + struct.pack(order + "HI", 42, 0))
    link = 4
    for image in images:
        image = image if image.ndim == 3 else image[:, :, None]
        height, width, samples = image.shape
        h, w = tile or (min(rows_per_strip or height, height), width)
        places, counts = [], []
        for plane in range(samples if planar == 2 else 1):
            part = image[:, :, plane : plane + 1] if planar == 2 else image
            for top in range(0, height, h):
                for left in range(0, width, w):
                    block = part[top : top + h, left : left + w]
                    if tile:
                        block = np.pad(block, ((0, h - block.shape[0]), (0, w - block.shape[1]), (0, 0)))
                    coded = _deflate(_predicted(block, predictor, order), compression, level)
                    places.append(len(out))
                    counts.append(len(coded))
                    out += coded
        kind = {"u": 1, "i": 2, "f": 3}[image.dtype.kind]
        fields = {WIDTH: (4, [width]), HEIGHT: (4, [height]), BITS: (3, [image.dtype.itemsize * 8] * samples), COMPRESSION: (3, [compression]), PHOTOMETRIC: (3, [2 if samples == 3 else 1]), SAMPLES: (3, [samples]), PLANAR: (3, [planar]), PREDICTOR: (3, [predictor]), SAMPLE_FORMAT: (3, [kind] * samples)}
        fields |= {TILE_WIDTH: (4, [w]), TILE_HEIGHT: (4, [h]), TILE_OFFSETS: (4, places), TILE_COUNTS: (4, counts)} if tile else {ROWS_PER_STRIP: (4, [h]), STRIP_OFFSETS: (4, places), STRIP_COUNTS: (4, counts)}
        entries = []
        for tag, (kind_, values) in sorted(fields.items()):
            packed = struct.pack(f"{order}{len(values)}{TYPES[kind_]}", *values)
            if len(packed) > 4:
                out += b"\0" * (len(out) % 2)
                where = struct.pack(order + "I", len(out))
                out += packed
            else:
                where = packed.ljust(4, b"\0")
            entries.append(struct.pack(order + "HHI", tag, kind_, len(values)) + where)
        out += b"\0" * (len(out) % 2)
        struct.pack_into(order + "I", out, link, len(out))
        out += struct.pack(order + "H", len(entries)) + b"".join(entries)
        link = len(out)
        out += b"\0" * 4
    return bytes(out)


def _predicted(block: np.ndarray, predictor: int, order: str) -> bytes:
    size = block.dtype.itemsize
    if predictor == HORIZONTAL:
        flat = np.ascontiguousarray(block).view(f"u{size}")
        flat = np.concatenate([flat[:, :1], flat[:, 1:] - flat[:, :-1]], axis=1)
        return flat.astype(np.dtype(f"u{size}").newbyteorder(order)).tobytes()
    if predictor == FLOATING:
        rows, w, depth = block.shape
        lanes = np.ascontiguousarray(block.astype(block.dtype.newbyteorder(">"))).view(np.uint8).reshape(rows, w * depth, size).transpose(0, 2, 1).reshape(rows, -1, depth)
        lanes = np.concatenate([lanes[:, :1], lanes[:, 1:] - lanes[:, :-1]], axis=1)
        return np.ascontiguousarray(lanes).tobytes()
    return np.ascontiguousarray(block).astype(block.dtype.newbyteorder(order)).tobytes()


_PAGE = "page int, n_pages int, width int, height int, samples int, bits int, compression int, predictor int, tiled boolean, pixels binary, error string"


def _page_rows(data: bytes | None) -> list[dict]:
    empty = dict.fromkeys(("page", "n_pages", "width", "height", "samples", "bits", "compression", "predictor", "tiled", "pixels", "error"))
    rows = []
    try:
        for p in pages(data or b""):
            first = lambda tag, default=None, p=p: next((x for x in p.tags.get(tag, ())[:1] if isinstance(x, int) and -(1 << 31) <= x < 1 << 31), default)
            own = {"page": p.number, "error": p.error}
            if p.tags:
                own |= {"width": first(WIDTH), "height": first(HEIGHT), "samples": first(SAMPLES, 1), "bits": first(BITS, 1), "compression": first(COMPRESSION, 1), "predictor": first(PREDICTOR, 1), "tiled": TILE_OFFSETS in p.tags, "pixels": None if p.pixels is None else p.pixels.tobytes()}
            rows.append(empty | own)
    except (TiffError, struct.error) as e:
        return [empty | {"n_pages": 0, "error": f"{type(e).__name__}: {e}"}]
    for row in rows:
        row["n_pages"] = len(rows)
    return rows or [empty | {"n_pages": 0, "error": "TiffError: no page"}]


def tiff_pages(files: DataFrame, key: str, content: str) -> DataFrame:
    """files (key, content binary) -> (key, page, ..., pixels): one row per page, samples as native little-endian bytes."""
    kind = files.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = {"boolean": pa.bool_(), "binary": pa.binary(), "string": pa.string(), "int": pa.int32()}
        fields = [f.strip().split() for f in _PAGE.split(",")]
        for b in batches:
            for i in range(b.num_rows):
                rows = _page_rows(b.column(1)[i].as_py())
                arrays = [pa.array([b.column(0)[i].as_py()] * len(rows), b.schema.types[0])]
                arrays += [pa.array([r[n] for r in rows], kinds[k]) for n, k in fields]
                yield pa.RecordBatch.from_arrays(arrays, [key, *[n for n, _ in fields]])

    return files.select(key, content).mapInArrow(run, f"`{key}` {kind}, {_PAGE}")


PAGE_ROWS = 1 << 15  # of 64 samples: 2 MB a page


def payload_file(text: bytes) -> bytes:
    """The text, padded with zeros to a positive multiple of 64, as grey pages 64 samples wide."""
    padded = text + b"\0" * (-len(text) % 64 or (0 if text else 64))
    grey = np.frombuffer(padded, np.uint8).reshape(-1, 64)
    return write([grey[i : i + PAGE_ROWS] for i in range(0, len(grey), PAGE_ROWS)], predictor=HORIZONTAL, rows_per_strip=1024)


def _features(payload: np.ndarray, n_pages: int) -> str:
    """Of the samples read back: pages, rows, mean, deviation and a histogram in eight bins, in thousandths."""
    bins = np.bincount(payload >> 5, minlength=8) * 1000 // len(payload)
    total, squares = int(payload.sum(dtype=np.int64)), int((payload.astype(np.int64) ** 2).sum())
    mean = total / len(payload)
    return f"p{n_pages};r{len(payload) // 64};m{mean:.3f};d{max(0.0, squares / len(payload) - mean * mean) ** 0.5:.3f};h{','.join(map(str, bins.tolist()))}"


def stored_payloads(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) -> (doc_id, n_bytes, payload digests, media digests, feature), files kept inside their task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for big in batches for part in slices(big, 1)):
            out: dict[str, list] = {k: [] for k in ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")}
            for text in as_bytes(b.column(1)).to_pylist():
                media = payload_file(text)
                parts = list(pages(media))
                if any(p.error for p in parts):
                    raise TiffError(next(p.error for p in parts if p.error))
                samples = np.concatenate([p.pixels.reshape(-1) for p in parts])
                back = samples.tobytes()
                for k, v in zip(out, (len(text), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(media), hashlib.sha256(media).hexdigest(), _features(samples, len(parts))), strict=True):
                    out[k].append(v)
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(v, pa.string() if k.endswith("256") or k == "feature" else pa.int64()) for k, v in out.items()]], ["doc_id", *out])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def op4_tiff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored_payloads(spark.read.parquet(f"{sf_dir}/documents.parquet"))
