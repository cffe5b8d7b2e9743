"""Media columns: TIFF files in binary columns, one row per page.

The reader walks the image directories, decodes PackBits, LZW, deflate and plain strips and tiles, undoes
the horizontal predictor and returns the samples. The writer stores 8-bit samples losslessly.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.llm.common import map_texts

# Fixed values of the file format: tags, compression codes and field widths.
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC, STRIP_AT, SAMPLES, STRIP_ROWS, STRIP_BYTES = 256, 257, 258, 259, 262, 273, 277, 278, 279
PLANAR, PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_AT, TILE_BYTES = 284, 317, 322, 323, 324, 325
PLAIN, LZW, DEFLATE, OLD_DEFLATE, PACKBITS = 1, 5, 8, 32946, 32773
FIELD_BYTES = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 6: 1, 7: 1, 8: 2, 9: 4, 10: 8, 11: 4, 12: 8}
FIELD_CODE = {1: "B", 3: "H", 4: "I", 6: "b", 8: "h", 9: "i"}
#: Bytes that a strip holds before compression.
STRIP = 1 << 16
ROW = 64
#: Rows of a stored text's page; longer texts take several pages.
PAGE_ROWS = 4096
#: Bytes that one page may have unpacked; a page that claims more gives a row with an error.
MOST_BYTES = 1 << 30
#: No coding makes more bytes of one than this; a page that claims more than its strips can hold is broken.
_GROWTH = {PLAIN: 1, LZW: 4096, DEFLATE: 1040, OLD_DEFLATE: 1040, PACKBITS: 64}


def unpack_bits(data: bytes) -> bytes:
    out, i, n = bytearray(), 0, len(data)
    while i < n:
        c = data[i]
        if c < 128:
            out += data[i + 1 : i + 2 + c]
            i += 2 + c
        else:
            if c > 128 and i + 1 < n:
                out += data[i + 1 : i + 2] * (257 - c)
            i += 1 if c == 128 else 2
    return bytes(out)


def pack_bits(data: bytes) -> bytes:
    out, i, n = bytearray(), 0, len(data)
    while i < n:
        run = 1
        while run < 128 and i + run < n and data[i + run] == data[i]:
            run += 1
        if run > 1:
            out += bytes((257 - run, data[i]))
            i += run
            continue
        j = i + 1
        while j < n and j - i < 128 and not (j + 1 < n and data[j] == data[j + 1]):
            j += 1
        out.append(j - i - 1)
        out += data[i:j]
        i = j
    return bytes(out)


def unpack_lzw(data: bytes, most: int = MOST_BYTES) -> bytes:
    """Codes of 9 to 12 bits, most significant first, widening one code early; 256 clears, 257 ends, as do `most` bytes."""
    table: list[bytes] = []
    out, width, held, have, last, made = [], 9, 0, 0, b"", 0
    for byte in data:
        held, have = (held << 8) | byte, have + 8
        if have < width:
            continue
        have -= width
        code = held >> have
        held &= (1 << have) - 1
        if code == 257:
            break
        if code == 256:
            table, width, last = [bytes((i,)) for i in range(256)] + [b"", b""], 9, b""
            continue
        if not table:
            table = [bytes((i,)) for i in range(256)] + [b"", b""]
        if last:
            piece = table[code] if code < len(table) else last + last[:1]
            table.append(last + piece[:1])
        else:
            piece = table[code]
        out.append(piece)
        made += len(piece)
        if made >= most:
            break
        last = piece
        if len(table) >= (1 << width) - 1 and width < 12:
            width += 1
    return b"".join(out)


def pack_lzw(data: bytes) -> bytes:
    out, held, have = bytearray(), 0, 0
    start = {bytes((i,)): i for i in range(256)}
    table, width, nxt, word = dict(start), 9, 258, b""

    def put(code: int) -> None:
        nonlocal held, have
        held, have = (held << width) | code, have + width
        while have >= 8:
            have -= 8
            out.append(held >> have & 255)
        held &= (1 << have) - 1

    put(256)
    for i in range(len(data)):
        longer = word + data[i : i + 1]
        if longer in table:
            word = longer
            continue
        put(table[word])
        table[longer], nxt, word = nxt, nxt + 1, data[i : i + 1]
        if nxt == 4095:
            put(256)
            table, width, nxt = dict(start), 9, 258
        elif nxt > (1 << width) - 1:
            width += 1
    if word:
        put(table[word])
        if nxt + 1 > (1 << width) - 1 and width < 12:
            width += 1
    put(257)
    if have:
        out.append(held << (8 - have) & 255)
    return bytes(out)


def _inflate(data: bytes, most: int) -> bytes:
    return zlib.decompressobj().decompress(data, max(1, most))


#: Decoders of a strip's bytes, given how many bytes are wanted.
_DECODE: dict[int, Callable[[bytes, int], bytes]] = {PLAIN: lambda data, most: data, LZW: unpack_lzw, DEFLATE: _inflate, OLD_DEFLATE: _inflate, PACKBITS: lambda data, most: unpack_bits(data)}
_ENCODE: dict[int, Callable[[bytes], bytes]] = {PLAIN: bytes, LZW: pack_lzw, DEFLATE: lambda x: zlib.compress(x, 1), PACKBITS: pack_bits}


def write_page(samples: np.ndarray, at: int, compression: int = DEFLATE, predictor: int = 2, tile: int | None = None, rows: int | None = None) -> bytes:
    """The bytes of one directory and its strips or square tiles, to stand at offset `at`; the next directory is 0."""
    high, wide = samples.shape[:2]
    deep = samples.shape[2] if samples.ndim == 3 else 1
    cube = samples.reshape(high, wide, deep).astype(np.uint8)
    if tile:
        blocks = [np.zeros((tile, tile, deep), np.uint8) for _ in range(-(-high // tile) * -(-wide // tile))]
        for k, block in enumerate(blocks):
            y, x = k // -(-wide // tile) * tile, k % -(-wide // tile) * tile
            part = cube[y : y + tile, x : x + tile]
            block[: part.shape[0], : part.shape[1]] = part
    else:
        rows = rows or max(1, STRIP // max(1, wide * deep))
        blocks = [cube[y : y + rows] for y in range(0, high, rows)]
    if predictor == 2:
        blocks = [np.concatenate((b[:, :1], np.diff(b, axis=1)), axis=1) for b in blocks]
    coded = [_ENCODE[compression](b.tobytes()) for b in blocks]
    tags = {WIDTH: [wide], HEIGHT: [high], BITS: [8] * deep, COMPRESSION: [compression], PHOTOMETRIC: [2 if deep == 3 else 1], SAMPLES: [deep], PLANAR: [1], PREDICTOR: [predictor]}
    tags |= {TILE_WIDTH: [tile], TILE_HEIGHT: [tile], TILE_AT: [], TILE_BYTES: [len(c) for c in coded]} if tile else {STRIP_ROWS: [rows], STRIP_AT: [], STRIP_BYTES: [len(c) for c in coded]}
    where = TILE_AT if tile else STRIP_AT
    tags[where] = [0] * len(coded)
    table = 2 + 12 * len(tags) + 4
    extra = at + table
    body = extra + sum(4 * len(v) for v in tags.values() if len(v) > 1)
    tags[where] = (body + np.concatenate(([0], np.cumsum([len(c) for c in coded])[:-1]))).astype(int).tolist()
    head, tail = [struct.pack("<H", len(tags))], []
    for tag in sorted(tags):
        values = tags[tag]
        if len(values) == 1:
            head.append(struct.pack("<HHII", tag, 4, 1, values[0]))
        else:
            head.append(struct.pack("<HHII", tag, 4, len(values), extra))
            tail.append(struct.pack(f"<{len(values)}I", *values))
            extra += 4 * len(values)
    return b"".join([*head, b"\0\0\0\0", *tail, *coded])


def write(pages: list[np.ndarray], **how) -> bytes:
    """A little-endian file with one directory per page."""
    out, link = bytearray(b"II*\0\0\0\0\0"), 4
    for page in pages:
        out += b"\0" * (len(out) % 2)
        struct.pack_into("<I", out, link, len(out))
        at = len(out)
        out += write_page(page, at, **how)
        link = at + 2 + 12 * struct.unpack_from("<H", out, at)[0]
    return bytes(out)


def directories(data: bytes) -> Iterator[dict[int, list[int]]]:
    """The tags of each page; a directory that was seen before or lies outside the file ends the walk."""
    order = {b"II": "<", b"MM": ">"}.get(data[:2])
    if order is None or len(data) < 8 or struct.unpack_from(order + "H", data, 2)[0] != 42:
        raise ValueError("not a TIFF file")
    at, seen = struct.unpack_from(order + "I", data, 4)[0], set()
    while at and at not in seen and at + 2 <= len(data):
        seen.add(at)
        count = struct.unpack_from(order + "H", data, at)[0]
        tags = {}
        for k in range(count):
            tag, kind, n = struct.unpack_from(order + "HHI", data, at + 2 + 12 * k)
            size = FIELD_BYTES.get(kind, 1) * n
            place = at + 10 + 12 * k if size <= 4 else struct.unpack_from(order + "I", data, at + 10 + 12 * k)[0]
            if kind in FIELD_CODE:
                tags[tag] = list(struct.unpack_from(f"{order}{n}{FIELD_CODE[kind]}", data, place))
        tags[-1] = [order == ">"]
        yield tags
        at = struct.unpack_from(order + "I", data, at + 2 + 12 * count)[0]


def samples_of(data: bytes, tags: dict[int, list[int]]) -> np.ndarray:
    """The page's samples as rows x columns x channels."""
    one = lambda tag, default: tags.get(tag, [default])[0]
    wide, high, deep = one(WIDTH, 0), one(HEIGHT, 0), one(SAMPLES, 1)
    bits, predictor = set(tags.get(BITS, [1])), one(PREDICTOR, 1)
    if bits not in ({8}, {16}) or one(PLANAR, 1) != 1 or predictor not in (1, 2) or one(COMPRESSION, 1) not in _DECODE:
        raise ValueError("unsupported layout")
    kind = np.dtype(np.uint8 if bits == {8} else (">u2" if tags[-1][0] else "<u2"))
    decode, tiled = _DECODE[one(COMPRESSION, 1)], TILE_WIDTH in tags
    bw, bh = (one(TILE_WIDTH, 0), one(TILE_HEIGHT, 0)) if tiled else (wide, min(one(STRIP_ROWS, high), high))
    size = high * wide * deep * kind.itemsize
    stored = sum(len(data[at : at + n]) for at, n in zip(tags[TILE_AT if tiled else STRIP_AT], tags[TILE_BYTES if tiled else STRIP_BYTES]))
    if min(high, wide, deep, bw, bh) < 0 or size > MOST_BYTES or bw * bh * deep * kind.itemsize > MOST_BYTES or size > _GROWTH[one(COMPRESSION, 1)] * stored:
        raise ValueError(f"a page of {wide} x {high} x {deep} samples does not fit {stored} stored bytes, or the limit")
    out = np.zeros((high, wide, deep), kind.newbyteorder("="))
    across = -(-wide // bw) if bw else 0
    for k, (at, size) in enumerate(zip(tags[TILE_AT if tiled else STRIP_AT], tags[TILE_BYTES if tiled else STRIP_BYTES])):
        y, x = k // across * bh, k % across * bw
        rows = bh if tiled else min(bh, high - y)
        if y >= high:
            break
        wanted = rows * bw * deep
        block = np.frombuffer(decode(data[at : at + size], wanted * kind.itemsize), kind, wanted).reshape(rows, bw, deep)
        if predictor == 2:
            block = np.cumsum(block, axis=1, dtype=out.dtype)
        out[y : y + rows, x : x + bw] = block[: high - y, : wide - x]
    return out


def pages_of(data: bytes) -> list[tuple]:
    """(page, width, height, channels, bits, compression, samples, error) of each page; a broken file gives one row with its error."""
    out: list[tuple] = []
    try:
        for n, tags in enumerate(directories(data)):
            got = samples_of(data, tags)
            out.append((n, got.shape[1], got.shape[0], got.shape[2], got.dtype.itemsize * 8, tags.get(COMPRESSION, [1])[0], got.tobytes(), None))
    except (ValueError, KeyError, IndexError, OverflowError, MemoryError, struct.error, zlib.error, ZeroDivisionError) as e:
        out.append((len(out), None, None, None, None, None, None, f"{type(e).__name__}: {e}"[:200]))
    return out


_PAGE = "page int, width int, height int, channels int, bits int, compression int, samples binary, error string"


def read_pages(files: DataFrame, id_col: str, media_col: str) -> DataFrame:
    """One row per page of each TIFF file; null or broken files give one row that has an error and no samples."""
    read = map_texts(files, lambda: lambda data: (pages_of(data),), f"pages array<struct<{_PAGE.replace(' ', ':').replace(',:', ',')}>>", (id_col,), media_col)
    return read.select(id_col, F.explode("pages").alias("_p")).select(id_col, "_p.*")


def to_payload(text: bytes) -> bytes:
    return text + b"\0" * (-len(text) % ROW or (0 if text else ROW))


def feature_of(samples: np.ndarray) -> str:
    """Mean, deviation, entropy in bits, distinct values and mean step of the samples."""
    flat = samples.ravel()
    share = np.bincount(flat, minlength=256) / max(1, len(flat))
    some = share[share > 0]
    mean = float(share @ np.arange(256))
    spread = float(share @ (np.arange(256) - mean) ** 2) ** 0.5
    step = float(np.abs(np.diff(flat.astype(np.int16))).mean()) if len(flat) > 1 else 0.0
    return f"mean={mean:.4f};sd={spread:.4f};entropy={-float(some @ np.log2(some)):.4f};distinct={len(some)};step={step:.4f}"


def layout_of(payload: bytes) -> dict:
    """How a payload is stored: by its checksum, one of the codings, in strips or tiles, with the predictor or without."""
    choice = xxhash.xxh32_intdigest(payload) & 7
    if choice < 4:
        return {"compression": DEFLATE, "predictor": 2 if choice & 1 else 1, "tile": 64 if choice & 2 else None}
    return {"compression": PACKBITS if choice < 6 else LZW, "predictor": 2 if choice & 1 else 1, "tile": None}


def stored(text: bytes) -> bytes:
    """The text's payload as pages of 64 columns and up to PAGE_ROWS rows; equal texts are stored alike."""
    payload = to_payload(text)
    samples = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    return write([samples[i : i + PAGE_ROWS] for i in range(0, len(samples), PAGE_ROWS)], **layout_of(payload))


def digest(text: bytes) -> tuple:
    """n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature; read back from the stored form."""
    media = stored(text)
    pages = pages_of(media)
    if pages[-1][-1]:
        raise ValueError(pages[-1][-1])
    payload = b"".join(p[6] for p in pages)
    return (len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(media), hashlib.sha256(media).hexdigest(), feature_of(np.frombuffer(payload, np.uint8)))


def text_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, media) per row: each text, null as empty, stored as a TIFF file."""
    return map_texts(docs, lambda: lambda text: (stored(text),), "media binary", (id_col,), text_col)


def text_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The stored form's digest per row; equal texts give equal rows. The file itself stays in the task."""
    fields = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_texts(docs, lambda: digest, fields, (id_col,), text_col)
