"""Media columns in GIF form.

`encode_payload` stores bytes losslessly as 8-bit samples of an animated GIF (64 samples a row, an injective grey
palette); `parse` decodes any GIF87a/89a (LZW code streams, global and local palettes, interlace, graphic control);
`compose` applies palettes, transparency and the disposal rules and yields timed frames.

Defined results: null text is the empty text; an empty text is one row of zero samples; equal texts give equal values;
repeated rows stay repeated; an empty table gives an empty table; media that is null, no GIF, or of a canvas or frame of more than
MOST_PIXELS pixels has no frames; further columns of the input are not read. A code stream that ends early leaves index 0 in what it doesn't cover.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import arrow

ROW = 64
FRAME_ROWS = 1024
DELAY_CS = 4
_MAX_CODE = 4096
#: A canvas or a frame of more pixels (32 million) is rejected: a few bytes can announce four thousand million.
MOST_PIXELS = 1 << 25


def _widths(first_free: int, n: int) -> np.ndarray:
    """Bits of the i-th code after a clear code: they follow from how many entries the reader's table has by then."""
    free = np.minimum(first_free + np.maximum(np.arange(n) - 1, 0), _MAX_CODE - 1)
    return np.floor(np.log2(free)).astype(np.int64) + 1


_WIDTH8 = _widths(258, 3900)


def lzw_pack(data: bytes) -> bytes:
    """LZW codes of 8-bit samples, a clear code whenever the table is full."""
    out, starts = [256], [0]
    table: dict[int, int] = {}
    get, free, emit = table.get, 258, out.append
    if data:
        walk = iter(data)
        prefix = next(walk)
        for b in walk:
            key = prefix << 8 | b
            code = get(key)
            if code is not None:
                prefix = code
                continue
            emit(prefix)
            if free < _MAX_CODE:
                table[key] = free
                free += 1
            else:
                starts.append(len(out))
                emit(256)
                table.clear()
                free = 258
            prefix = b
        emit(prefix)
    emit(257)
    codes = np.array(out, dtype=np.int64)
    # position of each code since the last clear; the clear code itself still belongs to the cycle it ends
    since = np.arange(len(codes)) - 1
    begin = np.array(starts)
    since -= begin[np.maximum(np.searchsorted(begin, np.arange(len(codes)), side="left") - 1, 0)]
    since[0] = 0
    width = _WIDTH8[since]
    bits = (codes[:, None] >> np.arange(12)) & 1
    return np.packbits(bits.astype(np.uint8)[np.arange(12) < width[:, None]], bitorder="little").tobytes()


def lzw_unpack(stream: bytes, min_size: int, n: int) -> bytes:
    """At most n samples. Codes between two clear codes are cut out of the bits at once, since their widths are known."""
    clear, stop = 1 << min_size, (1 << min_size) + 1
    roots = [bytes([i]) for i in range(clear)] + [b"", b""]
    raw = np.frombuffer(stream + b"\0\0\0", dtype=np.uint8).astype(np.uint32)
    total, at, out, size = len(stream) * 8, 0, [], 0
    block = 4096
    table, prev, index, limit = list(roots), b"", 0, clear + 2
    while at < total and size < n:
        free = np.minimum(limit + np.maximum(np.arange(index, index + block) - 1, 0), _MAX_CODE - 1)
        width = np.floor(np.log2(free)).astype(np.int64) + 1
        ends = np.cumsum(width)
        offset = at + ends - width
        keep = offset + width <= total
        offset, width, ends = offset[keep], width[keep], ends[keep]
        if not len(offset):
            break
        byte = offset >> 3
        codes = ((raw[byte] | raw[byte + 1] << 8 | raw[byte + 2] << 16) >> (offset & 7).astype(np.uint32)) & ((1 << width) - 1).astype(np.uint32)
        special = np.flatnonzero((codes == clear) | (codes == stop))
        upto = int(special[0]) if len(special) else len(codes)
        for c in codes[:upto].tolist():
            if not index:
                if c >= clear:
                    return b"".join(out)
                prev = roots[c]
            else:
                if c < len(table):
                    entry = table[c]
                elif c == len(table) and len(table) < _MAX_CODE:
                    entry = prev + prev[:1]
                else:
                    return b"".join(out)  # broken stream
                if len(table) < _MAX_CODE:
                    table.append(prev + entry[:1])
                prev = entry
            index += 1
            out.append(prev)
            size += len(prev)
        if not len(special):
            at += int(ends[-1])
            continue
        if codes[upto] == stop:
            break
        at += int(ends[upto])
        table, prev, index = list(roots), b"", 0
    return b"".join(out)[:n]


def _blocks(data: bytes) -> bytes:
    return b"".join(bytes([len(data[i : i + 255])]) + data[i : i + 255] for i in range(0, len(data), 255)) + b"\0"


_GREY = bytes(v for i in range(256) for v in (i, i, i))


def encode_payload(payload: bytes) -> bytes:
    """payload: a positive multiple of 64 bytes. Each byte is one sample; 1024 rows a frame, shown one after another."""
    rows = len(payload) // ROW
    out = [b"GIF89a", struct.pack("<HHBBB", ROW, min(rows, FRAME_ROWS), 0xF7, 0, 0), _GREY]
    for top in range(0, rows, FRAME_ROWS):
        part = payload[top * ROW : (top + FRAME_ROWS) * ROW]
        out += [
            b"\x21\xf9\x04" + struct.pack("<BHBB", 1 << 2, DELAY_CS, 0, 0),
            b"\x2c" + struct.pack("<HHHHB", 0, 0, ROW, len(part) // ROW, 0),
            b"\x08", _blocks(lzw_pack(part)),
        ]
    return b"".join([*out, b"\x3b"])


@dataclass
class Frame:
    left: int
    top: int
    width: int
    height: int
    codes: bytes
    min_size: int
    interlaced: bool
    palette: np.ndarray
    transparent: int | None = None
    disposal: int = 0
    delay_ms: int = 0

    @property
    def indices(self) -> np.ndarray:
        """The samples, decoded when asked for and not kept: a GIF takes the memory of its codes, one frame and the canvas."""
        w, h = self.width, self.height
        flat = np.zeros(w * h, dtype=np.uint8)
        got = np.frombuffer(lzw_unpack(self.codes, self.min_size, w * h), dtype=np.uint8)
        flat[: len(got)] = got
        lines = flat.reshape(h, w)
        if not self.interlaced:
            return lines
        straight = np.empty_like(lines)
        straight[np.concatenate([np.arange(a, h, s) for a, s in ((0, 8), (4, 8), (2, 4), (1, 2))])] = lines
        return straight


@dataclass
class Gif:
    width: int
    height: int
    loops: int | None = None
    frames: list[Frame] = field(default_factory=list)


def parse(data: bytes) -> Gif:
    if data[:6] not in (b"GIF87a", b"GIF89a") or len(data) < 13:
        raise ValueError("not a GIF")
    width, height, flags, _, _ = struct.unpack_from("<HHBBB", data, 6)
    if width * height > MOST_PIXELS:
        raise ValueError(f"a canvas of {width} x {height} pixels")
    at, gif = 13, Gif(width, height)

    def palette(at: int, flags: int) -> tuple[np.ndarray, int]:
        size = 3 << ((flags & 7) + 1)
        return np.frombuffer(data, dtype=np.uint8, count=size, offset=at).reshape(-1, 3), at + size

    def blocks(at: int) -> tuple[bytes, int]:
        out = []
        while at < len(data) and data[at]:
            out.append(data[at + 1 : at + 1 + data[at]])
            at += 1 + data[at]
        return b"".join(out), at + 1

    shared = np.repeat(np.arange(256, dtype=np.uint8)[:, None], 3, axis=1)
    if flags & 0x80:
        shared, at = palette(at, flags)
    control = (None, 0, 0)
    while at < len(data) and data[at] != 0x3B:
        kind = data[at]
        if kind == 0x21:
            label = data[at + 1]
            body, at = blocks(at + 2)
            if label == 0xF9 and len(body) >= 4:
                packed, delay, index = struct.unpack_from("<BHB", body)
                control = (index if packed & 1 else None, packed >> 2 & 7, delay * 10)
            elif label == 0xFF and body[:11] == b"NETSCAPE2.0" and len(body) >= 14:
                gif.loops = struct.unpack_from("<H", body, 12)[0]
        elif kind == 0x2C:
            left, top, w, h, flags = struct.unpack_from("<HHHHB", data, at + 1)
            at += 10
            colours = shared
            if flags & 0x80:
                colours, at = palette(at, flags)
            min_size = data[at]
            body, at = blocks(at + 1)
            if not 2 <= min_size <= 8 or w * h > MOST_PIXELS:
                raise ValueError(f"a frame of {w} x {h} pixels of {min_size} bits")
            gif.frames.append(Frame(left, top, w, h, body, min_size, bool(flags & 0x40), colours, *control))
            control = (None, 0, 0)
        else:
            break
    return gif


def compose(gif: Gif) -> Iterator[tuple[Frame, int, np.ndarray]]:
    """(frame, its start in ms, the RGBA canvas while it is shown). The canvas is valid until the next step."""
    canvas, start = np.zeros((gif.height, gif.width, 4), dtype=np.uint8), 0
    for f in gif.frames:
        before = canvas.copy() if f.disposal == 3 else None
        box = canvas[f.top : f.top + f.height, f.left : f.left + f.width]
        seen = f.indices[: box.shape[0], : box.shape[1]]
        table = np.full((256, 4), 255, dtype=np.uint8)
        table[:, :3] = 0
        table[: len(f.palette), :3] = f.palette
        if f.transparent is None:
            box[...] = table[seen]
        else:
            opaque = seen != f.transparent
            box[opaque] = table[seen[opaque]]
        yield f, start, canvas
        start += f.delay_ms
        if f.disposal == 2:
            box[...] = 0
        elif f.disposal == 3:
            canvas = before


def _histogram(channel: np.ndarray) -> np.ndarray:
    return np.bincount(channel.ravel() >> 5, minlength=8)


FRAME_SCHEMA = "frame int, start_ms long, duration_ms long, disposal int, left int, top int, width int, height int, red array<long>, green array<long>, blue array<long>, covered long"


def frames(df: DataFrame, key: str, media: str = "media") -> DataFrame:
    """One row a timed frame: key, its clock, rectangle and 8-bin histograms of each channel over the covered canvas."""
    kind = df.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            rows = []
            for k, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                try:
                    gif = parse(bytes(m or b""))
                except (ValueError, IndexError, struct.error):
                    continue
                for i, (f, start, canvas) in enumerate(compose(gif)):
                    shown = canvas[canvas[..., 3] > 0]
                    rows.append((k, i, start, f.delay_ms, f.disposal, f.left, f.top, f.width, f.height, *(_histogram(shown[:, c]).tolist() for c in range(3)), len(shown)))
            cols = list(zip(*rows, strict=True)) or [[] for _ in range(13)]
            types = [batch.schema.field(0).type, pa.int32(), pa.int64(), pa.int64(), *[pa.int32()] * 5, *[pa.list_(pa.int64())] * 3, pa.int64()]
            names = [key, *(x.split(" ")[0] for x in FRAME_SCHEMA.split(", "))]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=names)

    return arrow(df.select(key, media), run, f"`{key}` {kind}, {FRAME_SCHEMA}")


def payload_of(text: str | None) -> tuple[bytes, int]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b"\0" * (-len(raw) % ROW or (ROW if not raw else 0)), len(raw)


def store(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_bytes (unpadded) and media, the stored form."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            sizes, media = [], []
            for t in batch.column(1):
                payload, size = payload_of(t.as_py())
                sizes.append(size)
                media.append(encode_payload(payload))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=[key, "n_bytes", "media"])

    return arrow(docs.select(key, text), run, f"`{key}` {kind}, n_bytes long, media binary")


def restore(media: bytes) -> tuple[bytes, str]:
    """The payload read back through palette and canvas, and the feature string."""
    parts, bins, shown, end = [], np.zeros(8, dtype=np.int64), 0, 0
    for f, start, canvas in compose(parse(media)):
        red = canvas[f.top : f.top + f.height, f.left : f.left + f.width, 0]
        parts.append(red.tobytes())
        bins += _histogram(red)
        shown, end = shown + 1, start + f.delay_ms
    return b"".join(parts), f"frames={shown};ms={end};grey8={','.join(map(str, bins))}"


def digests(stored: DataFrame, key: str = "doc_id") -> DataFrame:
    """Reads the stored bytes back; see the module's text for what the columns hold."""
    kind = stored.schema[key].dataType.simpleString()
    schema = f"`{key}` {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def run(batches):
        for batch in batches:
            rows = []
            for m in batch.column(2):
                media = m.as_py()
                payload, feature = restore(media)
                rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(media), hashlib.sha256(media).hexdigest(), feature))
            cols = list(zip(*rows, strict=True)) or [[] for _ in range(6)]
            types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], names=[key, *(x.split(" ")[0] for x in schema.split(", ")[1:])])

    return arrow(stored.select(key, "n_bytes", "media"), run, schema)
