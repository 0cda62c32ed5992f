"""TIFF pages as rows: a reader for image directories, strips and tiles, and the writer that its round trip needs.

The reader walks the chain of image directories (both byte orders, classic and big files, loops end the walk), decodes
stored, PackBits, LZW and deflate strips or tiles, undoes the horizontal predictor (8 and 16 bits) and emits one row
per page with its samples as bytes. A page that can't be decoded gives a row with null samples and the reason.

Defined cases: null bytes give no page rows; bytes that are not TIFF give one row with an error; null or empty text is
stored as one line of padding; equal texts give equal files; rows with equal ids are read each for itself.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from webcorpus.llm.common import over_texts

# Fixed values of the format.
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC, STRIP_AT, SAMPLES, STRIP_ROWS, STRIP_BYTES = 256, 257, 258, 259, 262, 273, 277, 278, 279
PLANAR, PREDICTOR, TILE_W, TILE_H, TILE_AT, TILE_BYTES = 284, 317, 322, 323, 324, 325
RAW, LZW, DEFLATE, OLD_DEFLATE, PACKBITS = 1, 5, 8, 32946, 32773
FIELD = {1: "B", 2: "s", 3: "H", 4: "I", 6: "b", 7: "s", 8: "h", 9: "i", 13: "I", 16: "Q", 17: "q", 18: "Q"}

#: The text payload: samples per line, lines per page, lines per strip, tile size.
LINE, PAGE_LINES, STRIP_LINES, TILE = 576, 64, 16, (192, 16)

# ---------------------------------------------------------------- codecs

_RUN = re.compile(rb"(.)\1{2,127}", re.DOTALL)


def packbits_encode(data: bytes) -> bytes:
    out, at = bytearray(), 0

    def literal(a: int, b: int) -> None:
        for i in range(a, b, 128):
            piece = data[i : min(i + 128, b)]
            out.append(len(piece) - 1)
            out.extend(piece)

    for m in _RUN.finditer(data):
        literal(at, m.start())
        out.append(257 - (m.end() - m.start()))
        out.append(data[m.start()])
        at = m.end()
    literal(at, len(data))
    return bytes(out)


def packbits_decode(data: bytes) -> bytes:
    out, at, n = [], 0, len(data)
    while at < n:
        head = data[at]
        if head < 128:
            out.append(data[at + 1 : at + 2 + head])
            at += head + 2
        else:
            if head > 128:
                out.append(data[at + 1 : at + 2] * (257 - head))
            at += 2 if head > 128 else 1
    return b"".join(out)


#: Codes that follow a clear code before the table is full and cleared again.
_FULL = 4094 - 258
_BITS = np.arange(16)


def _widths(n: int) -> np.ndarray:
    """Widths of the first n codes after a clear code: 9 to 12 bits, widened one code early."""
    known = 258 + np.arange(n)
    return 9 + (known >= 512) + (known >= 1024) + (known >= 2048)


_MASKS = _BITS >= 16 - _widths(_FULL + 1)[:, None]
_ENDS = np.concatenate([[0], np.cumsum(_widths(8192))])


def lzw_encode(data: bytes) -> bytes:
    """Most significant bit first, codes of 9 to 12 bits that widen one code early."""
    codes: list[int] = []
    put, table, following, w = codes.append, {}, 258, -1
    known = table.get  # a string by its prefix's code and last byte
    for c in data:
        key = w << 8 | c
        code = known(key) if w >= 0 else c
        if code is not None:
            w = code
            continue
        put(w)
        table[key] = following
        following += 1
        w = c
        if following == 4094:
            put(256)
            table.clear()
            following = 258
    if w >= 0:
        put(w)
    put(257)
    bits = np.unpackbits(np.array([256, *codes], ">u2").view(np.uint8)).reshape(-1, 16)
    # the clear code at the start has 9 bits; from there on widths repeat with every clear code
    masks = [_BITS[None] >= 7, *[_MASKS] * (len(codes) // len(_MASKS)), _MASKS[: len(codes) % len(_MASKS)]]
    return np.packbits(bits[np.concatenate(masks)]).tobytes()


def lzw_decode(data: bytes) -> bytes:
    base = [bytes([i]) for i in range(256)] + [b"", b""]
    x = np.frombuffer(data + b"\0\0\0", np.uint8).astype(np.uint32)
    window = x[:-2] << 16 | x[1:-1] << 8 | x[2:]  # 24 bits from every byte on
    start, total, out = 0, 8 * len(data), []
    while True:
        # from a clear code on, the place of a code says where its bits are: they are cut out in growing runs
        table, before, done, many = list(base), None, 0, 1024
        while True:
            ends = _ENDS if done + many < len(_ENDS) else np.concatenate([[0], np.cumsum(_widths(done + many))])
            n = min(int(np.searchsorted(ends[: done + many + 1], total - start, "right")) - 1 - done, many)
            if n <= 0:
                return b"".join(out)
            at, width = start + ends[done : done + n], np.diff(ends[done : done + n + 1])
            codes = window[at >> 3] >> (24 - (at & 7) - width) & ((1 << width) - 1)
            stops = np.flatnonzero((codes == 256) | (codes == 257))
            some = codes[: stops[0] if len(stops) else n].tolist()
            if before is None and some:
                before = table[some.pop(0)]
                out.append(before)
            size = len(table)
            for code in some:
                if code < size:
                    word = table[code]
                elif code == size:
                    word = before + before[:1]
                else:
                    raise ValueError("LZW code out of order")
                table.append(before + word[:1])
                size += 1
                out.append(word)
                before = word
            if len(stops):
                break
            done, many = done + n, 2 * many
        if codes[stops[0]] == 257:
            return b"".join(out)
        start += int(ends[done + stops[0] + 1])


def compress(data: bytes, scheme: int, line: int) -> bytes:
    if scheme == PACKBITS:
        return b"".join(packbits_encode(data[i : i + line]) for i in range(0, len(data), line))
    return {RAW: lambda x: x, LZW: lzw_encode, DEFLATE: lambda x: zlib.compress(x, 1)}[scheme](data)


def decompress(data: bytes, scheme: int) -> bytes:
    if scheme == RAW:
        return data
    if scheme in (DEFLATE, OLD_DEFLATE):
        return zlib.decompressobj().decompress(data)
    if scheme == LZW:
        return lzw_decode(data)
    if scheme == PACKBITS:
        return packbits_decode(data)
    raise ValueError(f"compression {scheme} is not supported")


# ---------------------------------------------------------------- writer


def _directory(fields: dict[int, list[int]], at: int, last: bool) -> bytes:
    """A little-endian image directory at ``at`` with its long values behind it; the next one follows directly."""
    head, tail = b"", b""
    values_at = at + 2 + 12 * len(fields) + 4
    for tag, values in sorted(fields.items()):
        raw = struct.pack(f"<{len(values)}I", *values)
        if len(values) > 1:
            raw, tail = struct.pack("<I", values_at + len(tail)), tail + raw
        head += struct.pack("<HHI", tag, 4, len(values)) + raw
    after = values_at + len(tail)
    return struct.pack("<H", len(fields)) + head + struct.pack("<I", 0 if last else after) + tail


def write_tiff(pages: list[tuple[np.ndarray, int, int, bool]]) -> bytes:
    """Pages of 8-bit samples: (lines x samples, compression, predictor, tiled)."""
    chunks, at, plans = [], 8, []
    for image, scheme, predictor, tiled in pages:
        h, w = image.shape
        if tiled:
            tw, th = TILE
            padded = np.zeros((-(-h // th) * th, -(-w // tw) * tw), np.uint8)
            padded[:h, :w] = image
            blocks = [padded[y : y + th, x : x + tw] for y in range(0, h, th) for x in range(0, w, tw)]
        else:
            blocks = [image[y : y + STRIP_LINES] for y in range(0, h, STRIP_LINES)]
        places, sizes = [], []
        for block in blocks:
            if predictor == 2:
                block = np.diff(block, axis=1, prepend=np.uint8(0))
            data = compress(block.tobytes(), scheme, block.shape[1])
            places.append(at), sizes.append(len(data)), chunks.append(data)
            at += len(data)
        fields = {WIDTH: [w], HEIGHT: [h], BITS: [8], COMPRESSION: [scheme], PHOTOMETRIC: [1], SAMPLES: [1], PREDICTOR: [predictor]}
        fields |= {TILE_W: [TILE[0]], TILE_H: [TILE[1]], TILE_AT: places, TILE_BYTES: sizes} if tiled else {STRIP_AT: places, STRIP_ROWS: [STRIP_LINES], STRIP_BYTES: sizes}
        plans.append(fields)
    pad = -at % 2
    body, at = b"".join(chunks) + b"\0" * pad, at + pad
    out = [struct.pack("<2sHI", b"II", 42, at), body]
    for i, fields in enumerate(plans):
        raw = _directory(fields, at, i == len(plans) - 1)
        out.append(raw)
        at += len(raw)
    return b"".join(out)


# ---------------------------------------------------------------- reader


@dataclass
class Page:
    index: int
    width: int | None = None
    height: int | None = None
    bits: int | None = None
    samples: int | None = None
    compression: int | None = None
    predictor: int | None = None
    data: bytes | None = None
    error: str | None = None


def _directories(raw: bytes):
    order = {b"II": "<", b"MM": ">"}.get(raw[:2])
    if order is None or len(raw) < 8:
        raise ValueError("no TIFF header")
    kind = struct.unpack_from(order + "H", raw, 2)[0]
    if kind not in (42, 43):
        raise ValueError("no TIFF header")
    word, count, entry = (("I", "H", 12), ("Q", "Q", 20))[kind == 43]
    inline = struct.calcsize("=" + word)
    at, seen = struct.unpack_from(order + word, raw, 4 if kind == 42 else 8)[0], set()
    while at and at not in seen:
        seen.add(at)
        n = struct.unpack_from(order + count, raw, at)[0]
        pos, fields = at + struct.calcsize("=" + count), {}
        for _ in range(n):
            tag, form, many = struct.unpack_from(order + "HH" + word, raw, pos)
            if form in FIELD:
                letter = FIELD[form]
                size = struct.calcsize("=" + letter) * many
                where = pos + 4 + inline
                if size > inline:
                    where = struct.unpack_from(order + word, raw, where)[0]
                if letter != "s":
                    fields[tag] = list(struct.unpack_from(f"{order}{many}{letter}", raw, where))
            pos += entry
        yield order, fields
        at = struct.unpack_from(order + word, raw, pos)[0]


def _samples(raw: bytes, order: str, f: dict[int, list[int]], page: Page) -> bytes:
    one = lambda tag, default=None: f.get(tag, [default])[0]
    w, h = page.width, page.height
    if not w or not h or page.bits not in (8, 16) or one(PLANAR, 1) != 1 or page.predictor not in (1, 2):
        raise ValueError("this layout of samples is not supported")
    size, per = page.bits // 8, page.samples
    kind = np.dtype(f"{order}u{size}")
    tiled = TILE_AT in f
    bw, bh = (one(TILE_W), one(TILE_H)) if tiled else (w, min(one(STRIP_ROWS, h), h))
    places, sizes = (f[TILE_AT], f[TILE_BYTES]) if tiled else (f[STRIP_AT], f[STRIP_BYTES])
    image, across = np.zeros((h, w, per), kind), -(-w // bw)
    for i, (at, n) in enumerate(zip(places, sizes, strict=True)):
        y, x = i // across * bh, i % across * bw
        lines = bh if tiled else min(bh, h - y)
        if lines <= 0 or at + n > len(raw):
            raise ValueError("block outside the page or file")
        data = decompress(raw[at : at + n], page.compression)
        if len(data) < lines * bw * per * size:
            raise ValueError("block is too short")
        block = np.frombuffer(data, kind, lines * bw * per).reshape(lines, bw, per)
        if page.predictor == 2:
            block = np.cumsum(block.astype(kind.newbyteorder("=")), axis=1, dtype=f"u{size}").astype(kind)
        image[y : y + lines, x : x + bw] = block[: h - y, : w - x]
    return image.tobytes()


def read_tiff(raw: bytes) -> list[Page]:
    pages: list[Page] = []
    try:
        for order, f in _directories(raw):
            page = Page(len(pages), *(f.get(t, [d])[0] for t, d in ((WIDTH, None), (HEIGHT, None), (BITS, 1), (SAMPLES, 1), (COMPRESSION, 1), (PREDICTOR, 1))))
            pages.append(page)
            try:
                page.data = _samples(raw, order, f, page)
            except (ValueError, KeyError, IndexError, TypeError, zlib.error) as e:
                page.error = f"{type(e).__name__}: {e}"
    except (ValueError, struct.error, MemoryError) as e:
        pages.append(Page(len(pages), error=f"{type(e).__name__}: {e}"))
    return pages


# ---------------------------------------------------------------- text as pages


def payload_of(text: str) -> tuple[int, bytes]:
    data = text.encode("utf-8", "surrogatepass")
    return len(data), data + b"\xff" * (LINE - len(data) if not data else -len(data) % LINE)


def text_pages(payload: bytes) -> list[tuple[np.ndarray, int, int, bool]]:
    """Every codec and layout takes its turn, by the page's number and number of lines."""
    image = np.frombuffer(payload, np.uint8).reshape(-1, LINE)
    pages = []
    for i, y in enumerate(range(0, len(image), PAGE_LINES)):
        lines = image[y : y + PAGE_LINES]
        codec = ((LZW, 2, False), (DEFLATE, 2, False), (DEFLATE, 1, True), (PACKBITS, 1, False), (LZW, 1, False))[(len(lines) + i) % 5]
        pages.append((lines, *codec))
    return pages


def features(payload: bytes, pages: list[Page]) -> str:
    x = np.frombuffer(payload, np.uint8)
    hist = np.bincount(x >> 4, minlength=16)
    step = int(np.abs(np.diff(x.reshape(-1, LINE).astype(np.int16), axis=1)).sum(dtype=np.int64))
    shares = ".".join(str(v) for v in (hist * 1000 // len(x)).tolist())
    return f"pages={len(pages)};lines={len(x) // LINE};sum={int(x.sum(dtype=np.int64))};step={step};hist={shares}"


def tiff_pages(df: DataFrame, bytes_col: str = "content", id_col: str = "doc_id") -> DataFrame:
    """One row per page of each file: (id, page, width, height, bits, samples, compression, predictor, data, error)."""
    names = [id_col, "page", "width", "height", "bits", "samples", "compression", "predictor", "data", "error"]
    kinds = [None, *[pa.int32()] * 7, pa.binary(), pa.string()]

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):  # a file's pages leave before the next file is read
                raw = b.column(1)[i].as_py()
                found = [] if raw is None else read_tiff(raw)
                rows = list(zip(*((p.index, p.width, p.height, p.bits, p.samples, p.compression, p.predictor, p.data, p.error) for p in found)))
                if rows:
                    ids = b.column(0).take(pa.array([i] * len(found), pa.int64()))
                    yield pa.RecordBatch.from_arrays([ids, *(pa.array(c, k) for c, k in zip(rows, kinds[1:]))], names=names)

    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"{id_col} {id_type}, " + ", ".join(f"`{n}` int" for n in names[1:8]) + ", data binary, error string"
    return df.select(df[id_col].alias("_id"), df[bytes_col].cast("binary").alias("_b")).mapInArrow(run, schema)


def texts_to_tiff(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Rows (id, n_bytes, content): each text stored losslessly as a TIFF file."""

    def run(texts, part):
        made = [(n, write_tiff(text_pages(p))) for n, p in map(payload_of, texts)]
        return [part.column(0), pa.array([n for n, _ in made], pa.int64()), pa.array([c for _, c in made], pa.binary())]

    return over_texts(df, text_col, [id_col], f"{id_col} {df.schema[id_col].dataType.simpleString()}, n_bytes bigint, content binary", run)


def media_digest(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Per text: sizes and digests of its payload as read back from the stored file, and features of the samples."""

    def one(text: str) -> tuple:
        n, payload = payload_of(text)
        stored = write_tiff(text_pages(payload))
        pages = read_tiff(stored)
        if any(p.error for p in pages):
            raise ValueError(next(p.error for p in pages if p.error))
        back = b"".join(p.data for p in pages)
        return n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), features(back, pages)

    def run(texts, part):
        columns = list(zip(*map(one, texts)))
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        return [part.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds))]

    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"{id_col} {id_type}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    return over_texts(df, text_col, [id_col], schema, run)
