"""AVI motion-JPEG columns: RIFF index parsing, intra-frame decoding, shots by adaptive histogram differences.

Files are read from a binary column. Frames may be baseline JPEG (Huffman-coded discrete cosine blocks, grey or colour) or
lossless JPEG (predictive, one component), which keeps 8-bit samples exactly. Lossless frames written here choose their
code lengths so that a code and its extra bits always take nine bits together: a category of s extra bits gets a code of
9 - s bits (0 <= s <= 8), which fills the code space but for the all-ones word that the format reserves. Frames can
then be written and read as whole arrays.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from pathviews.llm.common import documents, extended

UNIT = 64
WIDTH = 64
HEIGHT = 64
FRAME_MICROSECONDS = 40_000
BINS = 32
#: A shot begins where the histogram difference exceeds its running mean by so many deviations, and at least so much.
DEVIATIONS = 3.0
LEAST_CHANGE = 0.15
WINDOW = 8

# Fixed values of the formats: AVI header flag for an index, chunk flag for a key frame, JPEG zig-zag order.
AVIF_HASINDEX = 0x10
AVIIF_KEYFRAME = 0x10
ZIGZAG = np.array([
    0, 1, 8, 16, 9, 2, 3, 10, 17, 24, 32, 25, 18, 11, 4, 5, 12, 19, 26, 33, 40, 48, 41, 34, 27, 20, 13, 6, 7, 14, 21, 28,
    35, 42, 49, 56, 57, 50, 43, 36, 29, 22, 15, 23, 30, 37, 44, 51, 58, 59, 52, 45, 38, 31, 39, 46, 53, 60, 61, 54, 47, 55, 62, 63,
])


class MediaError(ValueError):
    """A file that is no AVI of motion-JPEG, or a frame that can't be decoded."""


# --- lossless frames -------------------------------------------------------------------------------------------------


def _lossless_codes() -> tuple[np.ndarray, np.ndarray]:
    """(nine-bit word for each difference + 255, difference for each nine-bit word)."""
    words = np.zeros(511, np.int64)
    for d in range(-255, 256):
        s = abs(d).bit_length()
        extra = d if d >= 0 else d + (1 << s) - 1
        code = (1 << (9 - s)) - 2  # lengths 1 .. 9 in canonical order: 0, 10, 110, ...
        words[d + 255] = code << s | extra
    back = np.zeros(512, np.int64)
    back[words] = np.arange(-255, 256)
    return words, back


WORDS, DIFFERENCES = _lossless_codes()


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def lossless_head(height: int, width: int) -> bytes:
    """Everything before the coded samples of a one-component lossless frame with the left-neighbour predictor."""
    lengths = bytes([1] * 9 + [0] * 7)
    table = b"\x00" + lengths + bytes(range(8, -1, -1))
    frame = struct.pack(">BHHB", 8, height, width, 1) + bytes([1, 0x11, 0])
    scan = bytes([1, 1, 0x00, 1, 0, 0])
    return b"\xff\xd8" + _segment(0xC3, frame) + _segment(0xC4, table) + _segment(0xDA, scan)


def encode_lossless(samples: np.ndarray) -> bytes:
    """A lossless JPEG of a two-dimensional array of bytes."""
    height, width = samples.shape
    x = samples.astype(np.int64)
    d = np.empty_like(x)
    d[:, 1:] = x[:, 1:] - x[:, :-1]
    d[1:, 0] = x[1:, 0] - x[:-1, 0]
    d[0, 0] = x[0, 0] - 128
    words = WORDS[d.ravel() + 255]
    bits = np.zeros(-(-len(words) * 9 // 8) * 8, np.uint8)
    bits[: len(words) * 9] = ((words[:, None] >> np.arange(8, -1, -1)) & 1).ravel()
    bits[len(words) * 9 :] = 1
    coded = np.packbits(bits)
    return lossless_head(height, width) + stuffed(coded).tobytes() + b"\xff\xd9"


def stuffed(coded: np.ndarray) -> np.ndarray:
    """A zero byte after each byte of ones."""
    return np.insert(coded, np.flatnonzero(coded == 255) + 1, 0)


def unstuffed(coded: np.ndarray) -> np.ndarray:
    keep = np.ones(len(coded), bool)
    keep[np.flatnonzero(coded[:-1] == 255) + 1] = False
    return coded[keep]


# --- JPEG parsing ----------------------------------------------------------------------------------------------------


@dataclass
class Frame:
    kind: int = 0
    height: int = 0
    width: int = 0
    parts: list[tuple[int, int, int, int]] = field(default_factory=list)  # id, horizontal, vertical, quantiser
    quantisers: dict[int, np.ndarray] = field(default_factory=dict)
    tables: dict[int, tuple[bytes, bytes]] = field(default_factory=dict)  # class << 4 | id: lengths, symbols
    restart: int = 0
    scan: bytes = b""
    coded: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint8))


def parse_jpeg(raw: bytes) -> Frame:
    if raw[:2] != b"\xff\xd8":
        raise MediaError("no JPEG start")
    f, at = Frame(), 2
    while at + 4 <= len(raw):
        marker, size = raw[at + 1], struct.unpack_from(">H", raw, at + 2)[0]
        body = raw[at + 4 : at + 2 + size]
        at += 2 + size
        if marker in (0xC0, 0xC1, 0xC3):
            f.kind = marker
            _, f.height, f.width, n = struct.unpack_from(">BHHB", body)
            f.parts = [(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)]
        elif marker == 0xDB:
            while body:
                wide = body[0] >> 4
                f.quantisers[body[0] & 15] = np.frombuffer(body, ">u2" if wide else "u1", 64, 1).astype(np.int64)
                body = body[1 + 64 * (1 + wide) :]
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                f.tables[body[0]] = (body[1:17], body[17 : 17 + n])
                body = body[17 + n :]
        elif marker == 0xDD:
            f.restart = struct.unpack(">H", body)[0]
        elif marker == 0xDA:
            f.scan = body
            end = raw.rfind(b"\xff\xd9")
            f.coded = np.frombuffer(raw, np.uint8)[at : end if end >= at else len(raw)]
            return f
        elif 0xC2 <= marker <= 0xCF and marker != 0xC8:
            raise MediaError(f"frame type {marker:#x} is not supported")
    raise MediaError("no scan")


def canonical(lengths: bytes, symbols: bytes) -> dict[tuple[int, int], int]:
    out, code, i = {}, 0, 0
    for n in range(1, 17):
        for _ in range(lengths[n - 1]):
            out[n, code] = symbols[i]
            code, i = code + 1, i + 1
        code <<= 1
    return out


class Bits:
    """A bit reader over entropy-coded bytes (stuffing removed)."""

    def __init__(self, coded: np.ndarray):
        self.bits = np.unpackbits(coded).tolist()
        self.at = 0

    def take(self, n: int) -> int:
        out = 0
        for b in self.bits[self.at : self.at + n]:
            out = out << 1 | b
        self.at += n
        return out

    def symbol(self, table: dict[tuple[int, int], int]) -> int:
        code = 0
        for n in range(1, 17):
            if self.at >= len(self.bits):
                raise MediaError("coded data ends early")
            code = code << 1 | self.bits[self.at]
            self.at += 1
            if (n, code) in table:
                return table[n, code]
        raise MediaError("no such code")

    def value(self, size: int) -> int:
        v = self.take(size)
        return v if size == 0 or v >> (size - 1) else v - (1 << size) + 1


_COSINES = np.array([[np.cos((2 * x + 1) * u * np.pi / 16) * (np.sqrt(0.125) if u == 0 else 0.5) for u in range(8)] for x in range(8)])


def decode(raw: bytes) -> np.ndarray:
    """The frame's samples: height x width for one component, height x width x 3 (red, green, blue) for three."""
    f = parse_jpeg(raw)
    if f.kind == 0xC3:
        return _decode_lossless(f)
    if f.kind in (0xC0, 0xC1):
        return _decode_baseline(f)
    raise MediaError("no frame header")


def _decode_lossless(f: Frame) -> np.ndarray:
    if len(f.parts) != 1 or f.restart or f.scan[3] != 1:
        raise MediaError("lossless frames have one component and the left-neighbour predictor here")
    coded, n = unstuffed(f.coded), f.height * f.width
    lengths, symbols = f.tables[0]
    if tuple(lengths) == (1,) * 9 + (0,) * 7 and symbols == bytes(range(8, -1, -1)):
        bits = np.unpackbits(coded)[: 9 * n]
        if len(bits) < 9 * n:
            raise MediaError("coded data ends early")
        words = bits.reshape(n, 9).astype(np.int64) @ (1 << np.arange(8, -1, -1))
        d = DIFFERENCES[words].reshape(f.height, f.width)
    else:
        bits, table = Bits(coded), canonical(lengths, symbols)
        d = np.array([bits.value(bits.symbol(table)) for _ in range(n)]).reshape(f.height, f.width)
    d[0, 0] += 128
    d[:, 0] = np.cumsum(d[:, 0])
    return (np.cumsum(d, axis=1) & 255).astype(np.uint8)


def _decode_baseline(f: Frame) -> np.ndarray:
    tables = {k: canonical(*v) for k, v in f.tables.items()}
    chosen = {f.scan[1 + 2 * i]: f.scan[2 + 2 * i] for i in range(f.scan[0])}
    most_h, most_v = max(p[1] for p in f.parts), max(p[2] for p in f.parts)
    across, down = -(-f.width // (8 * most_h)), -(-f.height // (8 * most_v))
    marks = np.flatnonzero((f.coded[:-1] == 255) & (f.coded[1:] >= 0xD0) & (f.coded[1:] <= 0xD7)) if f.restart else []
    cuts = [0, *(int(m) for m in marks), len(f.coded)]
    stretches = [unstuffed(f.coded[a + 2 * (a > 0) : b]) for a, b in zip(cuts, cuts[1:], strict=False)]
    planes = [np.zeros((down * p[2] * 8, across * p[1] * 8)) for p in f.parts]
    bits, unit, before = Bits(stretches[0]), 0, [0] * len(f.parts)
    for y in range(down):
        for x in range(across):
            if f.restart and unit and unit % f.restart == 0:
                bits, before = Bits(stretches[unit // f.restart]), [0] * len(f.parts)
            unit += 1
            for k, (ident, h, v, q) in enumerate(f.parts):
                dc, ac = tables[chosen[ident] >> 4], tables[0x10 | chosen[ident] & 15]
                for by in range(v):
                    for bx in range(h):
                        flat = np.zeros(64)
                        before[k] += bits.value(bits.symbol(dc))
                        flat[0] = before[k]
                        i = 1
                        while i < 64:
                            s = bits.symbol(ac)
                            if s == 0:
                                break
                            i += s >> 4
                            if s & 15:
                                flat[ZIGZAG[i]] = bits.value(s & 15)
                            i += 1
                        scale = np.zeros(64)
                        scale[ZIGZAG] = f.quantisers[q]
                        block = _COSINES @ (flat * scale).reshape(8, 8) @ _COSINES.T + 128
                        top, left = (y * v + by) * 8, (x * h + bx) * 8
                        planes[k][top : top + 8, left : left + 8] = block
    full = [np.repeat(np.repeat(p, most_v // part[2], 0), most_h // part[1], 1)[: f.height, : f.width] for p, part in zip(planes, f.parts, strict=True)]
    if len(full) == 1:
        return np.clip(np.rint(full[0]), 0, 255).astype(np.uint8)
    y, cb, cr = full[0], full[1] - 128, full[2] - 128
    colour = np.stack([y + 1.402 * cr, y - 0.344136 * cb - 0.714136 * cr, y + 1.772 * cb], axis=-1)
    return np.clip(np.rint(colour), 0, 255).astype(np.uint8)


# --- AVI -------------------------------------------------------------------------------------------------------------


def _chunk(name: bytes, body: bytes) -> bytes:
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) & 1)


def write_avi(frames: list[bytes], width: int, height: int, microseconds: int = FRAME_MICROSECONDS, note: bytes = b"") -> bytes:
    """An AVI file with one motion-JPEG stream, an index, and ``note`` in the stream's private data."""
    most = max((len(f) for f in frames), default=0)
    main = struct.pack("<14I", microseconds, 0, 0, AVIF_HASINDEX, len(frames), 0, 1, most, width, height, 0, 0, 0, 0)
    stream = b"vidsMJPG" + struct.pack("<IHHIIIIIIIIHHHH", 0, 0, 0, 0, microseconds, 1_000_000, 0, len(frames), most, 0xFFFFFFFF, 0, 0, 0, width, height)
    bitmap = struct.pack("<IiiHH4sIiiII", 40, width, height, 1, 24, b"MJPG", width * height * 3, 0, 0, 0, 0)
    private = _chunk(b"strd", note) if note else b""
    header = b"hdrl" + _chunk(b"avih", main) + _chunk(b"LIST", b"strl" + _chunk(b"strh", stream) + _chunk(b"strf", bitmap) + private)
    index, at, movie = b"", 4, []
    for f in frames:
        index += b"00dc" + struct.pack("<III", AVIIF_KEYFRAME, at, len(f))
        movie.append(_chunk(b"00dc", f))
        at += len(movie[-1])
    return _chunk(b"RIFF", b"AVI " + _chunk(b"LIST", header) + _chunk(b"LIST", b"movi" + b"".join(movie)) + _chunk(b"idx1", index))


@dataclass
class Movie:
    microseconds: int
    width: int
    height: int
    note: bytes
    frames: list[bytes]


def read_avi(raw: bytes) -> Movie:
    """Frames by the file's index; by walking the movie list where there is none. Video chunks of the first stream only."""
    if raw[:4] != b"RIFF" or raw[8:12] != b"AVI ":
        raise MediaError("no RIFF AVI")
    found: dict[str, tuple] = {}
    note = b""

    def walk(at: int, end: int) -> None:
        nonlocal note
        while at + 8 <= end:
            name, size = raw[at : at + 4], struct.unpack_from("<I", raw, at + 4)[0]
            body = at + 8
            if name == b"LIST":
                if raw[body : body + 4] == b"movi":
                    found["movi"] = (body, body + size)
                else:
                    walk(body + 4, min(end, body + size))
            elif name == b"avih":
                found["avih"] = struct.unpack_from("<14I", raw, body)
            elif name == b"strd":
                note = raw[body : body + size]
            elif name == b"idx1":
                found["idx1"] = tuple(struct.unpack_from("<4sIII", raw, body + 16 * i) for i in range(size // 16))
            at = body + size + (size & 1)

    walk(12, len(raw))
    if "avih" not in found or "movi" not in found:
        raise MediaError("no header or no movie list")
    begin, end = found["movi"]
    frames = []
    for name, _, offset, size in found.get("idx1", ()):
        if name[2:] in (b"dc", b"db"):
            # offsets count from the list's type or from the file's start
            at = begin + offset if raw[begin + offset : begin + offset + 4] == name else offset
            frames.append(raw[at + 8 : at + 8 + size])
    if "idx1" not in found:
        at = begin + 4
        while at + 8 <= end:
            size = struct.unpack_from("<I", raw, at + 4)[0]
            if raw[at + 2 : at + 4] in (b"dc", b"db"):
                frames.append(raw[at + 8 : at + 8 + size])
            at += 8 + size + (size & 1)
    head = found["avih"]
    return Movie(head[0], head[8], head[9], note, frames)


# --- shots -----------------------------------------------------------------------------------------------------------


def histogram(frame: np.ndarray) -> np.ndarray:
    grey = frame if frame.ndim == 2 else frame @ np.array([0.299, 0.587, 0.114])
    return np.bincount((grey.astype(np.int64) * BINS >> 8).ravel(), minlength=BINS) / max(1, grey.size)


def shots(histograms: list[np.ndarray]) -> list[tuple[int, int, float]]:
    """(first frame, end frame, peak difference at its start) of the shots.

    A cut is where half the absolute histogram difference exceeds both a floor and the mean plus some deviations of the
    differences in the window before it, so the threshold follows the scene's own motion.
    """
    cuts, recent = [(0, 0.0)], []
    for i in range(1, len(histograms)):
        change = float(np.abs(histograms[i] - histograms[i - 1]).sum() / 2)
        mean, spread = (float(np.mean(recent)), float(np.std(recent))) if recent else (0.0, 0.0)
        if change > max(LEAST_CHANGE, mean + DEVIATIONS * spread):
            cuts.append((i, change))
            recent = []
        else:
            recent = [*recent[-WINDOW + 1 :], change]
    ends = [c[0] for c in cuts[1:]] + [len(histograms)]
    return [(a, b, p) for (a, p), b in zip(cuts, ends, strict=True) if b > a]


def clips(media: DataFrame, content: str = "content", keep: list[str] | None = None) -> DataFrame:
    """Timed clip rows of a column of AVI files: the kept columns, clip number, frames, seconds, peak change, mean grey.

    A null, empty or broken file, whatever is broken in it, gives one row with clip -1 and its error, so nothing is lost
    silently and no file stops the job. Files are decoded frame by frame.
    """
    keep = [c for c in media.columns if c != content] if keep is None else keep
    schema = extended(media.select(*keep), "clip int, first_frame int, end_frame int, start_s double, end_s double, change double, grey double, error string")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [f.name for f in schema.fields][len(keep) :]
        kinds = [pa.int32()] * 3 + [pa.float64()] * 4 + [pa.string()]
        for batch in batches:
            rows, out = [], []
            for i, raw in enumerate(batch.column(content)):
                try:
                    movie = read_avi(raw.as_py() or b"")
                    bars, greys = [], []
                    for f in movie.frames:
                        frame = decode(f)
                        bars.append(histogram(frame))
                        greys.append(float(frame.mean()))
                    step = movie.microseconds / 1e6
                    found = [(k, a, b, a * step, b * step, p, float(np.mean(greys[a:b])), None) for k, (a, b, p) in enumerate(shots(bars))]
                except Exception as e:  # a broken file may fail at any step of parsing or decoding
                    found = [(-1, None, None, None, None, None, None, f"{type(e).__name__}: {e}")]
                rows += [i] * len(found)
                out += found
            taken = [batch.column(c).take(pa.array(rows, pa.int64())) for c in keep]
            columns = list(zip(*out, strict=True)) if out else [[] for _ in names]
            yield pa.RecordBatch.from_arrays([*taken, *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=[*keep, *names])

    return media.mapInArrow(work, schema)


# --- payloads --------------------------------------------------------------------------------------------------------


def store_payload(payload: bytes) -> bytes:
    """Bytes (a positive multiple of 64) as lossless frames of 64 samples a row; rows beyond the payload are zero, and
    the number of its rows stands in the stream's private data."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    height = min(HEIGHT, len(rows))
    short = -len(rows) % height
    if short:
        rows = np.concatenate((rows, np.zeros((short, WIDTH), np.uint8)))
    frames = [encode_lossless(rows[i : i + height]) for i in range(0, len(rows), height)]
    return write_avi(frames, WIDTH, height, note=struct.pack("<Q", len(payload) // WIDTH))


def read_payload(stored: bytes) -> tuple[bytes, Movie, list[np.ndarray]]:
    """The payload read back from a stored file, with the file's frames as samples."""
    movie = read_avi(stored)
    frames = [decode(f) for f in movie.frames]
    count = struct.unpack("<Q", movie.note)[0]
    return np.concatenate(frames)[:count].tobytes(), movie, frames


def payload_features(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Each text as UTF-8, padded with zero bytes to a positive multiple of 64, stored, read back, and its shots described.

    Null and empty texts are 64 zero bytes. Repeated rows give repeated rows. Only id and text are read. A task holds
    one file at a time.
    """
    schema = extended(docs.select(id_col), "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, frames long, clips long")

    def one(raw: bytes) -> tuple:
        payload = raw + b"\0" * (-len(raw) % UNIT or (0 if raw else UNIT))
        stored = store_payload(payload)
        back, movie, frames = read_payload(stored)
        found = shots([histogram(f) for f in frames])
        step = movie.microseconds / 1e6
        feature = ";".join(f"{a * step:.2f}-{b * step:.2f}@{p:.4f}" for a, b, p in found)
        grey = sum(int(f.sum()) for f in frames) / sum(f.size for f in frames)
        return len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-UNIT:]), len(stored), hashlib.sha256(stored).hexdigest(), f"grey={grey:.3f};{feature}", len(frames), len(found)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = schema.fieldNames()
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64()]
        for batch in batches:
            rows = [one((t.as_py() or "").encode("utf-8", "surrogatepass")) for t in batch.column(text)]
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in kinds]
            yield pa.RecordBatch.from_arrays([batch.column(id_col), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=names)

    return docs.select(id_col, text).mapInArrow(work, schema)


def op5_motion_jpeg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return payload_features(documents(spark, sf_dir, "doc_id", "text"))
