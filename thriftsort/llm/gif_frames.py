"""GIF media columns: an encoder and a full decoder in numpy and plain Python.

The decoder reads the stored bytes: LZW code streams (any minimum code size, clear codes
anywhere, the code that is used before it is defined, a full table), interlacing, local
and global palettes, transparent indices and the three disposal rules. It yields timed
frames: raw samples, the composed RGB canvas, delay, place, and colour histograms
(LEVELS of red, green and blue each).

Code widths depend only on how many codes came since the last clear code, so all codes up
to the next clear code are unpacked in one vectorised step; only the expansion of codes
to strings is a loop.

Edge cases: a null text counts as empty and has one block of zero bytes; equal texts give
equal values; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from thriftsort.llm import common as C

WIDTH = 64
FRAME_ROWS = 256
#: Levels of red, green and blue that a colour histogram tells apart.
LEVELS = 4
#: The palette of stored samples: three bits of red, three of green, two of blue.
_PALETTE = bytes(x for i in range(256) for x in ((i >> 5) * 255 // 7, (i >> 2 & 7) * 255 // 7, (i & 3) * 85))


def _widths(n: int, low: int) -> np.ndarray:
    """Bits of the first n codes after a clear code, for a minimum code size of low."""
    size = (1 << low) + 2 + np.maximum(np.arange(n) - 1, 0)  # entries when the code is read
    return np.minimum(np.maximum(np.floor(np.log2(np.maximum(size, 1))).astype(np.int64) + 1, low + 1), 12)


_WIDTHS = {low: _widths(4096 + 2, low) for low in range(2, 9)}


def lzw_encode(data: bytes, low: int = 8) -> bytes:
    """The code stream of data, without sub-block framing."""
    clear, top = 1 << low, 4096
    codes, segments, table, free = [], [], {}, clear + 2
    put, get = codes.append, table.get
    prefix = -1
    for b in data:
        if prefix < 0:
            prefix = b
            continue
        key = prefix << 8 | b
        code = get(key)
        if code is not None:
            prefix = code
            continue
        put(prefix)
        if free < top - 1:
            table[key] = free
            free += 1
        else:
            put(clear)
            segments.append(len(codes))
            table.clear()
            free = clear + 2
        prefix = b
    if prefix >= 0:
        put(prefix)
    put(clear + 1)
    segments.append(len(codes))
    w = _WIDTHS[low]
    widths = np.concatenate([w[:1], *(w[: b - a] for a, b in zip([0, *segments], segments))])
    codes = np.array([clear, *codes], np.int64)
    # A clear code starts a segment; the widths of a segment include the code that ends it.
    ends = np.cumsum(widths)
    at = ends - widths
    shifted, byte = codes << (at & 7), at >> 3
    # No two codes share a bit, so sums of their bytes are their union.
    n = (int(ends[-1]) + 7) // 8
    out = sum(np.bincount(byte + k, (shifted >> 8 * k) & 255, n + 3) for k in range(3))
    return out[:n].astype(np.uint8).tobytes()


def lzw_codes(stream: bytes, low: int):
    """Runs of codes between clear codes; the vectorised part of decoding."""
    data = np.frombuffer(stream + b"\0\0\0", np.uint8).astype(np.int64)
    clear, at, n = 1 << low, 0, 8 * len(stream)
    while at < n:
        w = _WIDTHS[low]
        ends = at + np.cumsum(w)
        # Beyond a full table codes stay 12 bits wide, as far as the stream goes.
        more = (n - int(ends[-1])) // 12 if ends[-1] < n else 0
        if more > 0:
            w = np.append(w, np.full(more, 12))
            ends = at + np.cumsum(w)
        k = int(np.searchsorted(ends, n, "right"))
        if not k:
            return
        w, ends = w[:k], ends[:k]
        begin = ends - w
        byte = begin >> 3
        three = data[byte] | data[byte + 1] << 8 | data[byte + 2] << 16
        values = three >> (begin & 7) & ((1 << w) - 1)
        stop = np.flatnonzero((values == clear) | (values == clear + 1))
        if not len(stop):
            yield values.tolist()
            return
        yield values[: stop[0]].tolist()
        if values[stop[0]] == clear + 1:
            return
        at = int(ends[stop[0]])


def lzw_decode(stream: bytes, low: int) -> bytes:
    base = [bytes([i]) for i in range(1 << low)] + [b"", b""]
    out: list[bytes] = []
    for codes in lzw_codes(stream, low):
        if not codes:
            continue
        table = base.copy()
        grow, put = table.append, out.append
        last = table[codes[0]]
        put(last)
        size = len(table)
        for code in codes[1:]:
            if code < size:
                word = table[code]
                if size < 4096:
                    grow(last + word[:1])
                    size += 1
            elif code == size and size < 4096:
                word = last + last[:1]
                grow(word)
                size += 1
            else:
                raise ValueError(f"code {code} comes before it is defined")
            put(word)
            last = word
    return b"".join(out)


def _blocks(data: bytes) -> bytes:
    """Framing into sub-blocks of at most 255 bytes."""
    return b"".join(bytes([len(data[i : i + 255])]) + data[i : i + 255] for i in range(0, len(data), 255)) + b"\0"


def encode(payload: bytes, width: int = WIDTH, rows: int = FRAME_ROWS, delay_cs: int = 4) -> bytes:
    """An animation whose frames, one after the other, hold payload's bytes as samples."""
    if not payload or len(payload) % width:
        raise ValueError("the payload must be a positive multiple of the width")
    lines = len(payload) // width
    out = [b"GIF89a", struct.pack("<HHBBB", width, min(lines, rows), 0xF7, 0, 0), _PALETTE]
    out.append(b"\x21\xff\x0bNETSCAPE2.0\x03\x01\0\0\0")
    for top in range(0, lines, rows):
        part = payload[top * width : (top + rows) * width]
        out.append(struct.pack("<BBBBHBB", 0x21, 0xF9, 4, 1 << 2, delay_cs, 0, 0))
        out.append(struct.pack("<BHHHHB", 0x2C, 0, 0, width, len(part) // width, 0))
        out.append(b"\x08" + _blocks(lzw_encode(part)))
    return b"".join(out) + b"\x3b"


@dataclass
class Frame:
    samples: np.ndarray
    canvas: np.ndarray
    left: int
    top: int
    delay_cs: int
    disposal: int
    transparent: int
    histogram: list[int] = field(default_factory=list)


def _deinterlace(img: np.ndarray) -> np.ndarray:
    h = len(img)
    out = np.empty_like(img)
    out[np.concatenate([np.arange(s, h, k) for s, k in ((0, 8), (4, 8), (2, 4), (1, 2))])] = img
    return out


def colours(canvas: np.ndarray) -> np.ndarray:
    """How many points have each of LEVELS^3 colours, red first."""
    c = canvas.reshape(-1, 3) // (256 // LEVELS)
    return np.bincount((c[:, 0] * LEVELS + c[:, 1]) * LEVELS + c[:, 2], minlength=LEVELS**3)


def decode(data: bytes) -> list[Frame]:
    return [replace(f, canvas=f.canvas.copy()) for f in read_frames(data)]


def read_frames(data: bytes) -> Iterator[Frame]:
    """The frames in order; a frame's canvas holds until the next one is asked for."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise ValueError("not a GIF")
    width, height, flags, back, _ = struct.unpack_from("<HHBBB", data, 6)
    at = 13
    shared = None
    if flags & 0x80:
        n = 3 << (flags & 7) + 1
        shared = np.frombuffer(data, np.uint8, n, at).reshape(-1, 3)
        at += n
    canvas = np.zeros((height, width, 3), np.uint8)
    delay, disposal, clear = 0, 0, -1

    def sub(at: int) -> tuple[bytes, int]:
        parts = []
        while n := data[at]:
            parts.append(data[at + 1 : at + 1 + n])
            at += n + 1
        return b"".join(parts), at + 1

    while at < len(data) and data[at] != 0x3B:
        if data[at] == 0x21:
            body, nxt = sub(at + 2)
            if data[at + 1] == 0xF9:
                packed, delay, index = struct.unpack("<BHB", body[:4])
                disposal, clear = packed >> 2 & 7, index if packed & 1 else -1
            at = nxt
            continue
        if data[at] != 0x2C:
            raise ValueError(f"unknown block {data[at]:#x}")
        left, top, w, h, local = struct.unpack_from("<HHHHB", data, at + 1)
        at += 10
        palette = shared
        if local & 0x80:
            n = 3 << (local & 7) + 1
            palette = np.frombuffer(data, np.uint8, n, at).reshape(-1, 3)
            at += n
        low = data[at]
        stream, at = sub(at + 1)
        raw = np.frombuffer(lzw_decode(stream, low), np.uint8)
        if len(raw) < w * h:
            raise ValueError("the code stream ends early")
        img = raw[: w * h].reshape(h, w)
        if local & 0x40:
            img = _deinterlace(img)
        before = canvas.copy() if disposal == 3 else None
        y, x = min(h, max(0, height - top)), min(w, max(0, width - left))
        seen = img[:y, :x]
        if palette is None:
            palette = np.repeat(np.arange(256, dtype=np.uint8)[:, None], 3, 1)
        colour = palette[np.minimum(seen, len(palette) - 1)]
        place = canvas[top : top + y, left : left + x]
        canvas[top : top + y, left : left + x] = np.where((seen == clear)[..., None], place, colour)
        yield Frame(img, canvas, left, top, delay, disposal, clear, colours(canvas).tolist())
        if disposal == 2:
            ground = shared[back] if shared is not None and back < len(shared) else 0
            canvas[top : top + y, left : left + x] = ground
        elif disposal == 3:
            canvas = before
        delay, disposal, clear = 0, 0, -1


_FRAME = "struct<frame:int,delay_ms:int,left:int,top:int,width:int,height:int,disposal:int,transparent:int,histogram:array<int>>"


def media_columns(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_media: bool = False, width: int = WIDTH, rows: int = FRAME_ROWS) -> DataFrame:
    """Stores each text as a GIF, reads it back and lists its timed frames.

    media (the stored bytes) and frames are kept if asked for; feature sums the frames'
    histograms: number of frames, length of the animation and the points of each of 64 colours. Of a
    text one composed canvas exists at a time.
    """
    C.ship(docs.sparkSession)
    source = dict(docs.dtypes)[id_col]
    schema = f"doc_id {source}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string" + f", media binary, frames array<{_FRAME}>" * keep_media
    kinds = pa.struct([("frame", pa.int32()), ("delay_ms", pa.int32()), ("left", pa.int32()), ("top", pa.int32()), ("width", pa.int32()), ("height", pa.int32()), ("disposal", pa.int32()), ("transparent", pa.int32()), ("histogram", pa.list_(pa.int32()))])
    kinds = pa.list_(kinds)

    def one(text: str | None) -> tuple:
        raw = (text or "").encode()
        payload = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
        media = encode(payload, width, rows)
        digest, tail, size, hist, shown = hashlib.sha256(), b"", 0, np.zeros(LEVELS**3, np.int64), []
        for i, f in enumerate(read_frames(media)):
            samples = f.samples.tobytes()
            digest.update(samples)
            tail, size = (tail + samples[-64:])[-64:], size + len(samples)
            hist += f.histogram
            shown.append(dict(frame=i, delay_ms=f.delay_cs * 10, left=f.left, top=f.top, width=f.samples.shape[1], height=f.samples.shape[0], disposal=f.disposal, transparent=f.transparent, histogram=f.histogram))
        if size != len(payload):
            raise ValueError("the stored form doesn't hold the payload")
        feature = f"frames={len(shown)};ms={sum(f['delay_ms'] for f in shown)};hist=" + ",".join(map(str, hist.tolist()))
        return len(raw), size, digest.hexdigest(), zlib.crc32(tail), len(media), hashlib.sha256(media).hexdigest(), feature, *((media, shown) if keep_media else ())

    def run(batches):
        names = [x.split()[0] for x in schema.split(", ")][:8] + ["media", "frames"] * keep_media
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), kinds]
        for batch in batches:
            for at, n in C.text_slices(batch.column(1), 1 << 20):
                part = batch.slice(at, n)
                cols = list(zip(*map(one, part.column(1).to_pylist()), strict=True))
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, k) for x, k in zip(cols, types, strict=False))], names)

    return docs.select(id_col, text_col).mapInArrow(run, schema)
