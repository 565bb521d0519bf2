"""Media columns: AVI files with motion-JPEG frames, written, indexed, decoded and cut into timed clips.

Frames are single-component lossless JPEG (process 14, predictor 1 with the upper sample at a row's start), 8 bits a sample. Their Huffman table gives
difference category c a code of 9 - c bits, so that a code and its extra bits always take 9 bits, which numpy packs
and unpacks in bulk; the table is an ordinary one that any decoder of lossless JPEG reads. Frames with other tables, and
baseline DCT frames with one component, are decoded symbol by symbol.

A shot starts where the distance between the histograms of neighbouring frames is above an adaptive threshold: the mean of
the last distances plus a multiple of their deviation. Each shot is a clip row with its first and last time.

Defined results: null is the empty payload, stored as 64 zero bytes; a file without an index is read by walking
its chunks; a truncated or foreign file raises ValueError in parse() and gives a row with an error and no clips in clips().
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text

WIDTH, HEIGHT, FPS = 64, 64, 25
BINS, WINDOW, DEVIATIONS, LEAST_DISTANCE = 16, 8, 3.0, 0.25
#: Code and extra bits of a sample together.
BITS = 9


def segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def fixed_table() -> bytes:
    """DHT: one code of each length 1..9, for categories 8 down to 0."""
    return segment(0xC4, bytes([0]) + bytes([1] * BITS + [0] * (16 - BITS)) + bytes(range(BITS - 1, -1, -1)))


HEADER_TABLE = fixed_table()


def encode_frame(samples: np.ndarray) -> bytes:
    """A 2-d array of uint8 as a lossless JPEG."""
    rows, cols = samples.shape
    x = samples.astype(np.int16)
    diff = np.empty_like(x)
    diff[:, 1:] = x[:, 1:] - x[:, :-1]
    diff[1:, 0] = x[1:, 0] - x[:-1, 0]
    diff[0, 0] = x[0, 0] - 128
    d = diff.ravel()
    size = np.abs(d)
    category = np.zeros(len(d), np.int16)
    for c in range(8):
        category += size >= 1 << c
    # category c: 8 - c ones and a zero, then c bits of the difference, negative ones less one
    extra = np.where(d < 0, d + (1 << category) - 1, d)
    word = (((1 << (9 - category)) - 2) << category) | extra
    bits = (word[:, None] >> np.arange(8, -1, -1)) & 1
    pad = -bits.size % 8
    packed = np.packbits(np.concatenate([bits.ravel().astype(np.uint8), np.ones(pad, np.uint8)])).tobytes()
    head = b"\xff\xd8" + segment(0xC3, struct.pack(">BHHB3B", 8, rows, cols, 1, 1, 0x11, 0)) + HEADER_TABLE
    return head + segment(0xDA, bytes([1, 1, 0, 1, 0, 0])) + packed.replace(b"\xff", b"\xff\x00") + b"\xff\xd9"


def codes_of(counts: bytes, symbols: bytes) -> dict[tuple[int, int], int]:
    """(length, code) to symbol."""
    out, code, at = {}, 0, 0
    for length, n in enumerate(counts, 1):
        for _ in range(n):
            out[length, code] = symbols[at]
            code, at = code + 1, at + 1
        code <<= 1
    return out


@dataclass
class Frame:
    kind: int = 0
    rows: int = 0
    cols: int = 0
    predictor: int = 1
    scan: bytes = b""
    dht: bytes = b""


def read_frame(data: bytes) -> tuple[Frame, dict[int, dict], dict[int, np.ndarray]]:
    """Headers, Huffman tables by class and number, quantisation tables."""
    if data[:2] != b"\xff\xd8":
        raise ValueError("no JPEG frame")
    frame, tables, quant, at = Frame(), {}, {}, 2
    while at + 4 <= len(data):
        marker, length = data[at + 1], struct.unpack(">H", data[at + 2 : at + 4])[0]
        body = data[at + 4 : at + 2 + length]
        at += 2 + length
        if marker in (0xC0, 0xC3):
            _, frame.rows, frame.cols, parts = struct.unpack(">BHHB", body[:6])
            frame.kind = marker
            if parts != 1:
                raise ValueError("only frames of one component")
        elif marker == 0xC4:
            frame.dht = data[at - 2 - length : at]
            while body:
                n = sum(body[1:17])
                tables[body[0]] = codes_of(body[1:17], body[17 : 17 + n])
                body = body[17 + n :]
        elif marker == 0xDB:
            while body:
                wide = body[0] >> 4
                n = 64 * (1 + wide)
                quant[body[0] & 15] = np.frombuffer(body[1 : 1 + n], ">u2" if wide else np.uint8).astype(np.int64)
                body = body[1 + n :]
        elif marker == 0xDA:
            frame.predictor = body[3]
            end = data.rfind(b"\xff\xd9")
            frame.scan = data[at : end if end >= at else len(data)].replace(b"\xff\x00", b"\xff")
            return frame, tables, quant
    raise ValueError("no scan in the frame")


def decode_frame(data: bytes) -> np.ndarray:
    frame, tables, quant = read_frame(data)
    if frame.kind == 0xC3:
        n = frame.rows * frame.cols
        if frame.dht == HEADER_TABLE:
            bits = np.unpackbits(np.frombuffer(frame.scan, np.uint8))
            if len(bits) < n * BITS:
                raise ValueError("truncated frame")
            diff = fixed_differences(bits[: n * BITS].reshape(n, BITS))
        else:
            diff = plain_differences(frame.scan, tables[0], n)
        return undo(diff.reshape(frame.rows, frame.cols), frame.predictor)
    if frame.kind == 0xC0:
        return decode_baseline(frame, tables, quant)
    raise ValueError("only lossless and baseline frames")


POWERS = (1 << np.arange(BITS - 1, -1, -1)).astype(np.int32)


def _difference_table() -> np.ndarray:
    """Difference of every 9-bit word: leading ones give the category."""
    out = np.zeros(1 << BITS, np.int32)
    for word in range(1 << BITS):
        ones = 0
        while ones < BITS and word >> (BITS - 1 - ones) & 1:
            ones += 1
        c = max(0, 8 - ones)
        extra = word & ((1 << c) - 1)
        out[word] = extra if c and extra >> (c - 1) else extra - (1 << c) + 1
    return out


DIFFERENCES = _difference_table()


def fixed_differences(bits: np.ndarray) -> np.ndarray:
    return DIFFERENCES[bits.astype(np.int32) @ POWERS]


def undo(diff: np.ndarray, predictor: int) -> np.ndarray:
    if predictor != 1:
        raise ValueError("only predictor 1")
    diff = diff.astype(np.int64)
    diff[0, 0] += 128
    diff[:, 0] = np.cumsum(diff[:, 0])
    return (np.cumsum(diff, axis=1) & 0xFF).astype(np.uint8)


class Bits:
    def __init__(self, data: bytes):
        self.value, self.left = int.from_bytes(data, "big"), len(data) * 8

    def take(self, n: int) -> int:
        self.left -= n
        if self.left < 0:
            raise ValueError("truncated frame")
        return self.value >> self.left & ((1 << n) - 1)

    def symbol(self, codes: dict) -> int:
        code = 0
        for length in range(1, 17):
            code = code << 1 | self.take(1)
            if (length, code) in codes:
                return codes[length, code]
        raise ValueError("no such code")

    def signed(self, n: int) -> int:
        v = self.take(n) if n else 0
        return v if not n or v >> (n - 1) else v - (1 << n) + 1


def plain_differences(scan: bytes, codes: dict, n: int) -> np.ndarray:
    bits = Bits(scan)
    return np.array([bits.signed(bits.symbol(codes)) for _ in range(n)], np.int32)


def zigzag() -> list[int]:
    """Places of the 64 coefficients in row order, by walking the diagonals."""
    cells = [(r, c) for r in range(8) for c in range(8)]
    cells.sort(key=lambda x: (sum(x), x[0] if sum(x) % 2 else x[1]))
    return [8 * r + c for r, c in cells]


ZIGZAG = zigzag()
COSINE = np.array([[(np.sqrt(0.125) if u == 0 else 0.5) * np.cos((2 * x + 1) * u * np.pi / 16) for x in range(8)] for u in range(8)])


def decode_baseline(frame: Frame, tables: dict, quant: dict) -> np.ndarray:
    """One-component baseline DCT."""
    bits, last = Bits(frame.scan), 0
    down, over = -(-frame.rows // 8), -(-frame.cols // 8)
    out = np.zeros((8 * down, 8 * over))
    scale = quant.get(0, np.ones(64, np.int64))
    for r in range(down):
        for c in range(over):
            block = np.zeros(64)
            last += bits.signed(bits.symbol(tables[0x00]))
            block[0] = last * scale[0]
            k = 1
            while k < 64:
                rs = bits.symbol(tables[0x10])
                if rs == 0:
                    break
                k += rs >> 4
                if rs & 15:
                    block[ZIGZAG[k]] = bits.signed(rs & 15) * scale[k]
                k += 1
            out[8 * r : 8 * r + 8, 8 * c : 8 * c + 8] = COSINE.T @ block.reshape(8, 8) @ COSINE
    return np.clip(np.rint(out + 128), 0, 255).astype(np.uint8)[: frame.rows, : frame.cols]


def chunk(name: bytes, body: bytes) -> bytes:
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) % 2)


def write_avi(frames: list[bytes], cols: int, rows: int, note: str = "", fps: int = FPS) -> bytes:
    """An AVI file of ready frames with an idx1 index; note goes to the comment of its INFO list."""
    most = max(map(len, frames), default=0)
    avih = struct.pack("<14I", 1_000_000 // fps, most * fps, 0, 0x10, len(frames), 0, 1, most, cols, rows, 0, 0, 0, 0)
    strh = struct.pack("<4s4sIHHIIIIIIII4H", b"vids", b"MJPG", 0, 0, 0, 0, 1, fps, 0, len(frames), most, 10_000, 0, 0, 0, cols, rows)
    strf = struct.pack("<IiiHH4sIiiII", 40, cols, rows, 1, 8, b"MJPG", cols * rows, 0, 0, 0, 0)
    header = chunk(b"LIST", b"hdrl" + chunk(b"avih", avih) + chunk(b"LIST", b"strl" + chunk(b"strh", strh) + chunk(b"strf", strf)))
    info = chunk(b"LIST", b"INFO" + chunk(b"ICMT", note.encode() + b"\0"))
    movi, index = [b"movi"], []
    at = 4
    for frame in frames:
        index.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(frame)))
        movi.append(chunk(b"00dc", frame))
        at += len(movi[-1])
    body = b"AVI " + header + info + chunk(b"LIST", b"".join(movi)) + chunk(b"idx1", b"".join(index))
    return b"RIFF" + struct.pack("<I", len(body)) + body


@dataclass
class Video:
    cols: int
    rows: int
    frame_us: int
    note: str
    frames: list[bytes]


def chunks(data: bytes, at: int, end: int):
    while at + 8 <= end:
        name, size = data[at : at + 4], struct.unpack("<I", data[at + 4 : at + 8])[0]
        if at + 8 + size > end:
            raise ValueError("truncated file")
        yield name, at + 8, size
        at += 8 + size + size % 2


def parse(data: bytes) -> Video:
    """Headers and the frames in index order."""
    if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
        raise ValueError("no AVI file")
    video, movi, index = Video(0, 0, 0, "", []), None, None
    for name, at, size in chunks(data, 12, len(data)):
        if name == b"LIST" and data[at : at + 4] == b"hdrl":
            for inner, a, n in chunks(data, at + 4, at + size):
                if inner == b"avih":
                    head = struct.unpack("<14I", data[a : a + 56])
                    video.frame_us, video.cols, video.rows = head[0], head[8], head[9]
        elif name == b"LIST" and data[at : at + 4] == b"INFO":
            for inner, a, n in chunks(data, at + 4, at + size):
                if inner == b"ICMT":
                    video.note = data[a : a + n].rstrip(b"\0").decode()
        elif name == b"LIST" and data[at : at + 4] == b"movi":
            movi = (at, size)
        elif name == b"idx1":
            index = [struct.unpack("<4sIII", data[at + k : at + k + 16]) for k in range(0, size - 15, 16)]
    if movi is None:
        raise ValueError("no frames")
    if index is None:
        video.frames = [data[a : a + n] for name, a, n in chunks(data, movi[0] + 4, sum(movi)) if name[2:] in (b"dc", b"db")]
    else:
        base = movi[0] if not index or data[movi[0] + index[0][2] : movi[0] + index[0][2] + 4] == index[0][0] else 0
        video.frames = [data[base + at + 8 : base + at + 8 + n] for name, _, at, n in index if name[2:] in (b"dc", b"db")]
    return video


def store(payload: bytes) -> bytes:
    """A payload (a positive multiple of 64 bytes) as an AVI file of 64-column frames of even height, the last one padded by zero rows."""
    rows = len(payload) // WIDTH
    high = -(-rows // -(-rows // HEIGHT))
    padded = np.frombuffer(payload + bytes(-rows % high * WIDTH), np.uint8).reshape(-1, high, WIDTH)
    return write_avi([encode_frame(f) for f in padded], WIDTH, high, f"rows={rows}")


def load(data: bytes) -> tuple[bytes, list[np.ndarray]]:
    """The payload and the frames of a stored file."""
    video = parse(data)
    frames = [decode_frame(f) for f in video.frames]
    rows = int(video.note.removeprefix("rows="))
    return b"".join(f.tobytes() for f in frames)[: rows * WIDTH], frames


def histogram(frame: np.ndarray) -> np.ndarray:
    return np.bincount(frame.ravel() >> 4, minlength=BINS) / max(1, frame.size)


def shots(frames: list[np.ndarray]) -> tuple[list[tuple[int, int]], list[float]]:
    """(first, last) frame of each shot, and the distances between neighbours."""
    hist = [histogram(f) for f in frames]
    gaps = [float(np.abs(a - b).sum() / 2) for a, b in zip(hist, hist[1:], strict=False)]
    starts, recent = [0], []
    for k, gap in enumerate(gaps, 1):
        held = np.array(recent[-WINDOW:] or [0.0])
        if gap > max(LEAST_DISTANCE, held.mean() + DEVIATIONS * held.std()):
            starts.append(k)
            recent = []
        else:
            recent.append(gap)
    return [(a, b - 1) for a, b in zip(starts, [*starts[1:], len(frames)], strict=True)] if frames else [], gaps


def features(frames: list[np.ndarray]) -> str:
    found, gaps = shots(frames)
    pixels = sum(f.size for f in frames)
    mean = sum(int(f.sum()) for f in frames) / max(1, pixels)
    return f"frames={len(frames)};shots={len(found)};mean={mean:.3f};motion={sum(gaps) / max(1, len(gaps)):.4f}"


def digest(text: str | None) -> dict:
    raw = (text or "").encode("utf-8", "surrogatepass")
    media = store(raw + bytes(-len(raw) % WIDTH or (0 if raw else WIDTH)))
    payload, frames = load(media)
    return {
        "n_bytes": len(raw),
        "payload_bytes": len(payload),
        "payload_sha256": hashlib.sha256(payload).hexdigest(),
        "tail_crc32": zlib.crc32(payload[-WIDTH:]),
        "media_bytes": len(media),
        "media_sha256": hashlib.sha256(media).hexdigest(),
        "feature": features(frames),
    }


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    kind = docs.schema[id_col].dataType.simpleString()
    names = ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")

    def work(texts: list) -> dict:
        made = [digest(t) for t in texts]
        return {k: [m[k] for m in made] for k in names}

    schema = f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), schema, work)


def stored(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, media: the AVI files themselves."""
    kind = docs.schema[id_col].dataType.simpleString()

    def one(text: str | None) -> bytes:
        raw = (text or "").encode("utf-8", "surrogatepass")
        return store(raw + bytes(-len(raw) % WIDTH or (0 if raw else WIDTH)))

    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), f"doc_id {kind}, media binary", lambda texts: {"media": [one(t) for t in texts]})


def clips(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Timed clip rows of AVI files: id, clip, first_frame, last_frame, start_ms, end_ms, mean, error; an unreadable file gives one row with its error."""
    kind = media.schema[id_col].dataType.simpleString()
    clip = "array<struct<clip int, first_frame int, last_frame int, start_ms double, end_ms double, mean double, error string>>"

    def one(data: bytes | None) -> list[dict]:
        try:
            video = parse(bytes(data or b""))
            frames = [decode_frame(f) for f in video.frames]
        except (ValueError, KeyError, IndexError, struct.error) as e:
            return [{"clip": None, "first_frame": None, "last_frame": None, "start_ms": None, "end_ms": None, "mean": None, "error": str(e)[:200]}]
        ms = video.frame_us / 1000
        return [{"clip": k, "first_frame": a, "last_frame": b, "start_ms": a * ms, "end_ms": (b + 1) * ms, "mean": float(np.mean([frames[i].mean() for i in range(a, b + 1)])), "error": None} for k, (a, b) in enumerate(shots(frames)[0])]

    rows = by_text(media.select(F.col(id_col).alias("doc_id"), F.col(media_col)), f"doc_id {kind}, clips {clip}", lambda files: {"clips": [one(x) for x in files]})
    return rows.select("doc_id", F.inline("clips"))


def query(spark, sf_dir: str) -> DataFrame:
    return digests(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
