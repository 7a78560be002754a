"""GIF columns: byte payloads as 64-sample rows in GIF89a files, and a decoder with timed frames and histograms.

The decoder reads any GIF: LZW code streams with growing code widths, local and global palettes, interlacing,
disposal and transparency. Payloads use a grey ramp, so a sample is its palette index and the round trip is exact.
A null or empty text is one row of zeros; long ones take several frames (a frame has at most 65535 rows). Each frame's
start, length, size and 64-colour histogram stand in the column `frames`. Equal texts give equal files and features;
repeated rows give repeated rows; other columns are ignored, so their names can't clash; an empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from lexassoc.llm.common import slices, texts

WIDTH, MAX_ROWS = 64, 65535
CLEAR, END, FIRST, MOST = 256, 257, 258, 4096

#: Code widths of an 8-bit stream, by place after a clear code: the table grows by one a code from the second on.
_WIDTHS = np.array([max(9, min(12, (FIRST - 1 + i).bit_length())) for i in range(MOST)], np.uint8)
_RAMP = np.repeat(np.arange(256, dtype=np.uint8), 3).tobytes()


@dataclass(frozen=True)
class Frame:
    """One frame as shown: delay in ms and the whole canvas as RGB, with what the file had for it."""

    delay_ms: int
    canvas: np.ndarray
    indices: np.ndarray
    palette: np.ndarray


def _codes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """LZW codes of bytes, and each code's width; a clear code comes whenever the table is full."""
    out: list[int] = [CLEAR]
    ends: list[int] = []
    put, table, top = out.append, {}, FIRST
    get = table.get
    current = data[0]
    for b in data[1:]:
        key = current << 8 | b
        known = get(key)
        if known is not None:
            current = known
            continue
        put(current)
        current = b
        table[key] = top
        top += 1
        if top == MOST:
            put(CLEAR)
            ends.append(len(out))
            table.clear()
            top = FIRST
    put(current)
    put(END)
    codes = np.array(out, np.uint16)
    starts = np.array([1, *ends, len(out)], np.int64)
    place = np.arange(len(out)) - np.repeat(starts[:-1], np.diff(starts, prepend=0)[1:] + (np.arange(len(starts) - 1) == 0))
    return codes, _WIDTHS[np.maximum(place, 0)]


def lzw_encode(data: bytes) -> bytes:
    codes, width = _codes(data)
    bits = np.unpackbits(codes.view(np.uint8).reshape(-1, 2), axis=1, bitorder="little")
    return np.packbits(bits[np.arange(16) < width[:, None]], bitorder="little").tobytes()


def _read_segment(bits: np.ndarray, at: int, size: int, full: bool) -> tuple[np.ndarray, np.ndarray]:
    """A bounded number of codes from bit `at` on, after a clear code or with a full table, and the bit after each."""
    clear = 1 << size
    top = np.full(4096, MOST - 1) if full else np.minimum(np.arange(MOST - clear - 2 + 4096) + clear + 1, MOST - 1)
    width = np.maximum(size + 1, np.ceil(np.log2(top + 1)).astype(np.int64))
    ends = at + np.cumsum(width)
    n = int(np.searchsorted(ends, len(bits), side="right"))
    width, ends = width[:n], ends[:n]
    codes = np.zeros(n, np.int64)
    for w in range(size + 1, 13):
        own = np.flatnonzero(width == w)
        if len(own):
            begin = ends[own[0]] - w
            block = bits[begin : begin + w * len(own)].reshape(-1, w)
            codes[own] = block @ (1 << np.arange(w))
    return codes, ends


def lzw_decode(packed: bytes, size: int = 8) -> bytes:
    """The samples of an LZW stream whose samples have `size` bits; ends at the end code or where the bits end.

    Codes keep width 12 once the table is full and no clear code comes, as the format allows.
    """
    clear, end = 1 << size, (1 << size) + 1
    bits = np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little")
    roots = [bytes([i]) for i in range(clear)] + [b"", b""]
    parts: list[bytes] = []
    put, at, full, table, last = parts.append, 0, False, list(roots), b""
    while True:
        codes, ends = _read_segment(bits, at, size, full)
        if not len(codes):
            break
        stops = np.flatnonzero((codes == clear) | (codes == end))
        n = int(stops[0]) if len(stops) else len(codes)
        if not full:
            table, last = list(roots), b""
        grow = table.append
        for code in codes[:n].tolist():
            if code < len(table):
                piece = table[code]
                if last and len(table) < MOST:
                    grow(last + piece[:1])
            elif code == len(table) and last and code < MOST:
                piece = last + last[:1]
                grow(piece)
            else:
                raise ValueError("a code points beyond the table")
            put(piece)
            last = piece
        if len(stops) and codes[n] == end:
            break
        full = not len(stops)
        at = int(ends[-1 if full else n])
    return b"".join(parts)


def _blocks(data: bytes) -> bytes:
    whole = len(data) // 255
    out = b""
    if whole:
        full = np.frombuffer(data, np.uint8)[: whole * 255].reshape(-1, 255)
        out = np.hstack([np.full((whole, 1), 255, np.uint8), full]).tobytes()
    rest = data[whole * 255 :]
    return out + (bytes([len(rest)]) + rest if rest else b"") + b"\0"


def _unblock(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while n := data[at]:
        parts.append(data[at + 1 : at + 1 + n])
        at += 1 + n
    return b"".join(parts), at + 1


def encode_payload(payload: bytes, delay_ms: int = 100) -> bytes:
    """A GIF of the payload, 64 samples a row; its length must be a positive multiple of 64."""
    rows = len(payload) // WIDTH
    if not rows or len(payload) % WIDTH:
        raise ValueError("a payload has whole rows of 64 bytes")
    out = [b"GIF89a", struct.pack("<HHBBB", WIDTH, min(rows, MAX_ROWS), 0xF7, 0, 0), _RAMP]
    for top in range(0, rows, MAX_ROWS):
        part = payload[top * WIDTH : (top + MAX_ROWS) * WIDTH]
        out.append(b"\x21\xf9\x04" + struct.pack("<BHB", 1 << 2, delay_ms // 10, 0) + b"\0")
        out.append(b"\x2c" + struct.pack("<HHHHB", 0, 0, WIDTH, len(part) // WIDTH, 0) + b"\x08" + _blocks(lzw_encode(part)))
    return b"".join([*out, b"\x3b"])


def _deinterlaced(rows: np.ndarray) -> np.ndarray:
    out, at = np.empty_like(rows), 0
    for start, step in ((0, 8), (4, 8), (2, 4), (1, 2)):
        n = len(range(start, len(rows), step))
        out[start::step] = rows[at : at + n]
        at += n
    return out


def decode(data: bytes) -> list[Frame]:
    """The frames of a GIF as shown one after another."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise ValueError("not a GIF")
    width, height, flags, back, _ = struct.unpack_from("<HHBBB", data, 6)
    at, common = 13, None
    if flags & 0x80:
        n = 2 << (flags & 7)
        common = np.frombuffer(data, np.uint8, n * 3, at).reshape(-1, 3)
        at += n * 3
    ground = common[back] if common is not None and back < len(common) else np.zeros(3, np.uint8)
    canvas = np.broadcast_to(ground, (height, width, 3)).copy()
    frames: list[Frame] = []
    disposal, delay, clear = 0, 0, None
    while at < len(data) and data[at] != 0x3B:
        if data[at] == 0x21:
            label = data[at + 1]
            body, at = _unblock(data, at + 2)
            if label == 0xF9 and len(body) >= 4:
                own, pause, index = struct.unpack_from("<BHB", body)
                disposal, delay, clear = own >> 2 & 7, pause * 10, index if own & 1 else None
            continue
        if data[at] != 0x2C:
            raise ValueError("unknown block")
        left, top, w, h, own = struct.unpack_from("<HHHHB", data, at + 1)
        at += 10
        palette = common
        if own & 0x80:
            n = 2 << (own & 7)
            palette = np.frombuffer(data, np.uint8, n * 3, at).reshape(-1, 3)
            at += n * 3
        if palette is None:
            palette = np.frombuffer(_RAMP, np.uint8).reshape(-1, 3)
        size = data[at]
        packed, at = _unblock(data, at + 1)
        samples = np.frombuffer(lzw_decode(packed, size), np.uint8)
        indices = np.zeros(w * h, np.uint8)
        indices[: min(len(samples), w * h)] = samples[: w * h]
        indices = indices.reshape(h, w)
        if own & 0x40:
            indices = _deinterlaced(indices)
        before = canvas.copy() if disposal == 3 else None
        seen = indices[: max(0, height - top), : max(0, width - left)]
        region = canvas[top : top + seen.shape[0], left : left + seen.shape[1]]
        colours = palette[np.minimum(seen, len(palette) - 1)]
        if clear is None:
            region[:] = colours
        else:
            drawn = seen != clear
            region[drawn] = colours[drawn]
        frames.append(Frame(delay, canvas.copy(), indices, palette))
        if disposal == 2:
            region[:] = ground
        elif disposal == 3:
            canvas = before
        disposal, delay, clear = 0, 0, None
    return frames


def histogram(canvas: np.ndarray) -> np.ndarray:
    """Counts of 64 colours: two bits of each channel."""
    code = (canvas[..., 0] >> 6).astype(np.int64) * 16 + (canvas[..., 1] >> 6) * 4 + (canvas[..., 2] >> 6)
    return np.bincount(code.ravel(), minlength=64)


def payload_of(text: str) -> tuple[bytes, int]:
    raw = text.encode("utf-8", "surrogatepass")
    return raw + b"\0" * (max(1, -(-len(raw) // WIDTH)) * WIDTH - len(raw)), len(raw)


def _stored(text: str) -> tuple:
    payload, n = payload_of(text)
    media = encode_payload(payload)
    frames = decode(media)
    read = b"".join(f.indices.tobytes() for f in frames)
    timed, start = [], 0
    for f in frames:
        rows, width = f.indices.shape
        timed.append({"start_ms": start, "delay_ms": f.delay_ms, "width": width, "height": rows, "histogram": histogram(f.canvas[:rows]).tolist()})
        start += f.delay_ms
    seen = np.sum([t["histogram"] for t in timed], axis=0)
    filled = ",".join(f"{i}:{c}" for i, c in enumerate(seen.tolist()) if c)
    mean = sum(int(f.canvas[: f.indices.shape[0], :, 0].sum(dtype=np.int64)) for f in frames) / len(read)
    feature = f"frames={len(frames)};ms={start};mean={mean:.4f};hist={filled}"
    digest = hashlib.sha256
    return n, len(read), digest(read).hexdigest(), zlib.crc32(read[-64:]), len(media), digest(media).hexdigest(), feature, timed


FRAME = pa.struct([("start_ms", pa.int64()), ("delay_ms", pa.int64()), ("width", pa.int64()), ("height", pa.int64()), ("histogram", pa.list_(pa.int64()))])
SCHEMA = (
    "{id} long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, "
    "frames array<struct<start_ms:long,delay_ms:long,width:long,height:long,histogram:array<long>>>"
)


def store_texts(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Each text as a GIF, read back: sizes, digests of what was read and of the file, and colour features."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            cols = list(zip(*map(_stored, texts(batch, "text")), strict=True))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(FRAME)]
            arrays = [batch.column("id"), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, names)

    schema = SCHEMA.format(id=id_col)
    names = [x.split()[0] for x in schema.split(", ")]
    return df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text")).mapInArrow(rows, schema)


def frame_table(df: DataFrame, media_col: str = "media", id_col: str = "doc_id") -> DataFrame:
    """One row per frame of GIF files (binary): number, start and length in ms, size, and a 64-colour histogram.

    A null or unreadable file gives one row with null frame and the reason in `error`.
    """

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for key, media in zip(batch.column("id").to_pylist(), batch.column("media").to_pylist(), strict=True):
                try:
                    start = 0
                    for k, f in enumerate(decode(media or b"")):
                        out.append((key, k, start, f.delay_ms, f.canvas.shape[1], f.canvas.shape[0], histogram(f.canvas).tolist(), None))
                        start += f.delay_ms
                except (ValueError, IndexError, struct.error) as error:
                    out.append((key, None, None, None, None, None, None, str(error)))
            if out:
                cols = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names)

    names = [id_col, "frame", "start_ms", "delay_ms", "width", "height", "histogram", "error"]
    kinds = [pa.int64()] * 6 + [pa.list_(pa.int64()), pa.string()]
    schema = f"{id_col} long, frame long, start_ms long, delay_ms long, width long, height long, histogram array<long>, error string"
    return df.select(df[id_col].cast("long").alias("id"), df[media_col].cast("binary").alias("media")).mapInArrow(rows, schema)
