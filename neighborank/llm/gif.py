"""Media columns: GIF frames stored and read back as typed columns.

``decode`` reads GIF87a/89a: colour tables, graphic control extensions, interlacing, LZW code streams with
early or deferred clear codes, disposal (keep, background, previous) and transparency; it yields composed
frames with their delays. ``encode`` writes bytes losslessly as palette indices, one frame for each block of
rows. ``with_frames`` adds the timed frames of each file as a column: place, start, delay, the colours that the
frame's own area shows once composed, and a histogram of each colour channel; ``media_rows`` gives a row a frame.

Cases: a null or empty payload is stored as 64 zero bytes; equal payloads give equal bytes; a truncated or
foreign file raises ValueError; long payloads become several frames.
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
from pyspark.sql import functions as F

from .common import cut, raw_texts, slices, text_or_empty

WIDTH = 64
FRAME_ROWS = 4096
DELAY = 4  # hundredths of a second
BINS = 8
MOST_CODES = 4096
GREY = bytes(np.repeat(np.arange(256, dtype=np.uint8), 3))


def _layout(bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Width and bit offset of each code after a clear code, until the table is full. Every code but the
    first adds an entry; a code is one bit wider once the reader's table has outgrown the width."""
    n = MOST_CODES - (1 << bits) - 2
    entries = (1 << bits) + 2 + np.maximum(np.arange(n + 1) - 1, 0)
    widths = np.minimum(12, np.maximum(bits + 1, np.floor(np.log2(np.maximum(entries, 1))).astype(np.int64) + 1))
    return widths, np.concatenate(([0], np.cumsum(widths)))


class LzwWriter:
    """Greedy LZW encoder. Its table is a flat list by (prefix code, next byte), of which only the used
    places are emptied at a clear code."""

    def __init__(self, bits: int = 8):
        self.bits = bits
        self.table = [0] * (MOST_CODES << 8)
        self.widths, _ = _layout(bits)

    def lives(self, data: bytes) -> list[list[int]]:
        """Codes of the data, a list for each life of the table."""
        table, first, full = self.table, (1 << self.bits) + 2, MOST_CODES
        out: list[list[int]] = []
        rest = iter(data)
        prefix = next(rest, -1)
        while prefix >= 0:
            free, codes, used = first, [], []
            put, mark = codes.append, used.append
            for c in rest:
                key = prefix << 8 | c
                code = table[key]
                if code:
                    prefix = code
                else:
                    put(prefix)
                    table[key] = free
                    mark(key)
                    free += 1
                    prefix = c
                    if free == full:
                        break
            else:
                put(prefix)
                prefix = -1
            for key in used:
                table[key] = 0
            out.append(codes)
        return out

    def encode(self, data: bytes) -> bytes:
        """Code stream (not yet in sub-blocks): a clear code before each life of the table, a stop code."""
        clear, stop = 1 << self.bits, (1 << self.bits) + 1
        codes, widths, width = [], [], self.bits + 1
        for life in self.lives(data) or [[]]:
            codes += [[clear], life]
            widths += [[width], self.widths[: len(life)]]
            width = int(self.widths[len(life)])
        return pack_codes(np.concatenate([*codes, [stop]]).astype(np.uint32), np.concatenate([*widths, [width]]).astype(np.int64))


def pack_codes(codes: np.ndarray, widths: np.ndarray) -> bytes:
    ends = np.cumsum(widths)
    at = ends - widths
    byte, value = at >> 3, codes.astype(np.int64) << (at & 7)
    size = int(ends[-1] + 7) >> 3
    # the codes' bits are disjoint, so sums put them together
    return sum(np.bincount(byte + k, value >> 8 * k & 255, minlength=size + 3) for k in range(3)).astype(np.uint8)[:size].tobytes()


def _expand(codes: np.ndarray, first: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, start, length of each code) of codes read with an empty table. The entry made after code k is
    that code's bytes and the one that follows, so a code that names it copies from where code k began;
    lengths and sources of such copies are chains that halve with each look-up."""
    n = len(codes)
    literal = codes < first - 2
    parent = np.where(literal, np.arange(n), codes.astype(np.int64) - first)
    if ((parent >= np.arange(n)) & ~literal).any():
        raise ValueError("code beyond the table")
    up, depth = parent, (~literal).astype(np.int64)
    while (more := depth[up]).any():
        depth = depth + more
        up = up[up]
    length = depth + 1
    start = np.cumsum(length) - length
    source = np.arange(int(length.sum())) + np.repeat(start[parent] - start, length)
    while not np.array_equal(deeper := source[source], source):
        source = deeper
    values = np.zeros(len(source), np.uint8)
    values[start[literal]] = codes[literal]
    return values[source], start, length


def lzw_decode(stream: bytes, bits: int, expected: int) -> bytes:
    """The indices of a code stream. Codes are unpacked a table's life at a time: their widths are fixed by
    how many codes came since the last clear code."""
    clear, stop = 1 << bits, (1 << bits) + 1
    widths, offsets = _layout(bits)
    padded = np.frombuffer(stream + b"\0\0\0\0", np.uint8).astype(np.uint32)
    total, bit, size, ended = 8 * len(stream), 0, 0, False
    out: list[bytes] = []
    while not ended and size < expected and bit + bits + 1 <= total:
        n = min(int(np.searchsorted(offsets[1:] + bit, total, side="right")), len(widths))
        at = offsets[:n] + bit
        byte = at >> 3
        word = padded[byte] | padded[byte + 1] << 8 | padded[byte + 2] << 16
        codes = (word >> (at & 7).astype(np.uint32)) & ((1 << widths[:n]) - 1).astype(np.uint32)
        special = np.flatnonzero((codes == clear) | (codes == stop))
        used = int(special[0]) if len(special) else n
        if used:
            values, start, length = _expand(codes[:used].astype(np.int64), clear + 2)
            out.append(values.tobytes())
            size += len(values)
        if len(special):
            ended = int(codes[used]) == stop
            bit += int(offsets[used] + widths[used])
        elif n < len(widths):
            break  # the stream ends without a stop code
        else:  # the table is full and no clear code came: codes stay 12 bits wide and add nothing
            bit, life = bit + int(offsets[n]), out[-1]
            while bit + 12 <= total and size < expected:
                code = int.from_bytes(stream[bit >> 3 : (bit >> 3) + 3], "little") >> (bit & 7) & (MOST_CODES - 1)
                bit += 12
                if code in (clear, stop):
                    ended = code == stop
                    break
                k = code - clear - 2
                out.append(bytes([code]) if code < clear else life[start[k] : start[k] + length[k] + 1])
                size += len(out[-1])
    return b"".join(out)[:expected]


@dataclass
class Frame:
    index: int
    delay: int
    left: int
    top: int
    width: int
    height: int
    rgb: np.ndarray  # screen height x width x 3, as composed
    indices: bytes  # of the frame itself


def _blocks(data: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while (n := data[at]) > 0:
        parts.append(data[at + 1 : at + 1 + n])
        at += 1 + n
    return b"".join(parts), at + 1


def _interlaced(rows: int) -> np.ndarray:
    return np.concatenate([np.arange(a, rows, b) for a, b in ((0, 8), (4, 8), (2, 4), (1, 2))])


def decode(data: bytes) -> list[Frame]:
    """Frames of a GIF, composed on its screen."""
    if data[:6] not in (b"GIF87a", b"GIF89a"):
        raise ValueError("not a GIF")
    try:
        return list(_decode(data))
    except (IndexError, struct.error) as e:
        raise ValueError("truncated GIF") from e


def _decode(data: bytes) -> Iterator[Frame]:
    width, height, packed, background, _ = struct.unpack_from("<HHBBB", data, 6)
    at, common = 13, None
    if packed & 0x80:
        n = 3 << ((packed & 7) + 1)
        common, at = np.frombuffer(data[at : at + n], np.uint8).reshape(-1, 3), at + n
    blank = np.zeros((height, width, 3), np.uint8)
    if common is not None and background < len(common):
        blank[:] = common[background]
    screen = blank.copy()
    delay = disposal = count = 0
    clear_index = None
    while True:
        kind = data[at]
        at += 1
        if kind == 0x3B:
            return
        if kind == 0x21:
            label = data[at]
            body, at = _blocks(data, at + 1)
            if label == 0xF9:
                flags, delay, index = struct.unpack_from("<BHB", body)
                disposal, clear_index = flags >> 2 & 7, index if flags & 1 else None
        elif kind == 0x2C:
            x, y, w, h, flags = struct.unpack_from("<HHHHB", data, at)
            at += 9
            palette = common
            if flags & 0x80:
                n = 3 << ((flags & 7) + 1)
                palette, at = np.frombuffer(data[at : at + n], np.uint8).reshape(-1, 3), at + n
            bits = data[at]
            stream, at = _blocks(data, at + 1)
            indices = lzw_decode(stream, bits, w * h)
            if len(indices) < w * h:
                raise ValueError("frame has too few pixels")
            grid = np.frombuffer(indices, np.uint8).reshape(h, w)
            if flags & 0x40:
                ordered = np.empty_like(grid)
                ordered[_interlaced(h)] = grid
                grid = ordered
            if palette is None or not len(palette):
                raise ValueError("frame without a palette")
            before = screen.copy() if disposal == 3 else None
            place = screen[y : y + h, x : x + w]
            part = grid[: place.shape[0], : place.shape[1]]
            colours = palette[np.minimum(part, len(palette) - 1)]
            if clear_index is None:
                place[:] = colours
            else:
                shown = part != clear_index
                place[shown] = colours[shown]
            yield Frame(count, delay, x, y, w, h, screen.copy(), grid.tobytes())
            count += 1
            if disposal == 2:
                screen[y : y + h, x : x + w] = blank[y : y + h, x : x + w]
            elif disposal == 3:
                screen = before
            delay, disposal, clear_index = 0, 0, None
        else:
            raise ValueError(f"unknown block {kind:#x}")


def encode(payload: bytes, writer: LzwWriter, width: int = WIDTH, rows: int = FRAME_ROWS, delay: int = DELAY) -> bytes:
    """``payload`` (a positive multiple of ``width`` bytes) as grey frames of at most ``rows`` rows."""
    if not payload or len(payload) % width:
        raise ValueError("payload is not whole rows")
    tall = min(rows, len(payload) // width)
    out = [b"GIF89a", struct.pack("<HHBBB", width, tall, 0xF7, 0, 0), GREY]
    for at in range(0, len(payload), width * rows):
        block = payload[at : at + width * rows]
        out += [b"\x21\xf9\x04", struct.pack("<BHB", 4, delay, 0), b"\0\x2c", struct.pack("<HHHHB", 0, 0, width, len(block) // width, 0), b"\x08"]
        stream = writer.encode(block)
        out += [x for k in range(0, len(stream), 255) for x in (bytes([len(stream[k : k + 255])]), stream[k : k + 255])]
        out.append(b"\0")
    return b"".join([*out, b"\x3b"])


def histogram(channel: np.ndarray) -> np.ndarray:
    return np.bincount(channel.ravel() >> 5, minlength=BINS)


def padded(raw: bytes, unit: int = WIDTH) -> bytes:
    return raw + b"\0" * (-len(raw) % unit if raw else unit)


FRAME = "frame:int,starts:int,delay:int,left:int,top:int,width:int,height:int,red:array<bigint>,green:array<bigint>,blue:array<bigint>,shown:binary"
_BARS = pa.list_(pa.int64())
_FRAME = pa.struct([*((n, pa.int32()) for n in ("frame", "starts", "delay", "left", "top", "width", "height")), ("red", _BARS), ("green", _BARS), ("blue", _BARS), ("shown", pa.binary())])


def frame_rows(data: bytes) -> list[dict]:
    """The frames of a file as FRAME values, in order; ``starts`` sums the delays before, in hundredths of a
    second. Histograms have 8 bins and count the whole composed screen; ``shown`` holds the frame's own area
    as red bytes where all its colours are grey, else as red, green, blue triples."""
    starts, rows = 0, []
    for f in decode(data):
        area = f.rgb[f.top : f.top + f.height, f.left : f.left + f.width]
        red, green, blue = (f.rgb[:, :, c] for c in range(3))
        bars = [histogram(red)]
        grey = np.array_equal(red, green) and np.array_equal(red, blue)
        bars += [bars[0], bars[0]] if grey else [histogram(green), histogram(blue)]
        shown = np.ascontiguousarray(area[:, :, 0] if grey else area).tobytes()
        rows.append(dict(zip(_FRAME.names, (f.index, starts, f.delay, f.left, f.top, f.width, f.height, *(b.tolist() for b in bars), shown), strict=True)))
        starts += f.delay
    return rows


def with_frames(files: DataFrame, data: str = "data") -> DataFrame:
    """``files`` with a column ``frames`` in the place of ``data``, and the stored form's size and digest
    (media_bytes, media_sha256). Null and empty files have no frames."""
    keep = [c for c in files.columns if c != data]
    schema = ", ".join(f"`{c}` {files.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches):
        for batch in batches:
            for a, b in slices(batch.column(len(keep)), 1 << 20):
                part = batch.slice(a, b - a)
                files_ = [x or b"" for x in part.column(len(keep)).to_pylist()]
                frames = pa.array([frame_rows(x) if x else [] for x in files_], pa.list_(_FRAME))
                arrays = [*part.columns[: len(keep)], frames, pa.array(map(len, files_), pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in files_], pa.string())]
                yield pa.RecordBatch.from_arrays(arrays, [*keep, "frames", "media_bytes", "media_sha256"])

    return files.select(*keep, data).mapInArrow(run, f"{schema + ', ' if keep else ''}frames array<struct<{FRAME}>>, media_bytes bigint, media_sha256 string")


def media_rows(files: DataFrame) -> DataFrame:
    """A row a frame of each GIF in ``files`` (media_id, data binary)."""
    return with_frames(files.select("media_id", "data")).select("media_id", F.inline("frames"))


def stored(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and data (the GIF) of every text."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        writer = LzwWriter()
        for batch in batches:
            for a, b in slices(batch.column(1), 1 << 20):
                raw = raw_texts(batch.column(1).slice(a, b - a))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(map(len, raw), pa.int64()), pa.array([encode(padded(x), writer) for x in raw], pa.binary())], ["doc_id", "n_bytes", "data"])

    return docs.select("doc_id", text_or_empty().alias("text")).mapInArrow(run, f"doc_id {kind}, n_bytes bigint, data binary")


def read_back(media: DataFrame) -> DataFrame:
    """Digests and histogram features of stored grey GIFs, from their frame rows: the payload is what the
    frames' own areas show, one after the other."""
    kind = media.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            told = []
            for shown in batch.column(2):
                payload = b"".join(x.as_py() for x in shown)
                told.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])))
            arrays = [*batch.columns[:2], *(pa.array([t[i] for t in told], k) for i, k in enumerate((pa.int64(), pa.string(), pa.int64()))), *batch.columns[3:]]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    def bars(colour: str):
        zeros = F.array_repeat(F.lit(0).cast("long"), BINS)
        return F.array_join(F.aggregate("frames", zeros, lambda acc, f: F.zip_with(acc, f[colour], lambda x, y: x + y)), "/")

    last = F.element_at("frames", -1)
    feature = F.format_string("frames=%d;centiseconds=%d;red=%s;green=%s;blue=%s", F.size("frames"), last["starts"] + last["delay"], *(bars(c) for c in ("red", "green", "blue")))
    rows = media.select("doc_id", "n_bytes", F.col("frames.shown").alias("shown"), "media_bytes", "media_sha256", feature.alias("feature"))
    return rows.mapInArrow(run, f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string")


def op6_gif(spark, sf_dir: str) -> DataFrame:
    return read_back(cut(with_frames(stored(spark.read.parquet(f"{sf_dir}/documents.parquet"))), "gif-frames"))
