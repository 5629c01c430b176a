"""Motion-JPEG in AVI: lossless intra frames, RIFF index parsing, shot detection, timed clip rows.

A payload is stored as 24 x 24 grey frames of 8-bit samples, one lossless JPEG (ITU-T T.81, process 14, left
predictor) per frame. The frame's Huffman table gives difference class s a code of 9 - s bits, so that code and
magnitude always take nine bits: encoding and decoding are table look-ups on whole arrays instead of a bit loop.
Byte stuffing, markers, the RIFF chunks and the idx1 index are as the formats ask.

Reading back goes through the index: hdrl for size and rate, idx1 for the frames' places in movi, then the JPEG
markers of each frame. Shots end where the L1 difference of 16-bin histograms of neighbouring frames exceeds the
mean plus three standard deviations of the eight differences before it (and a floor); each shot is a clip row.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm.common import table

SIDE = 24
FRAME = SIDE * SIDE
PAD = 255
RATE = 25
BINS = 16
HISTORY, DEVIATIONS, FLOOR = 8, 3.0, 0.25

#: Markers of a lossless JPEG frame (SOI, DHT with one table, SOF3, SOS with predictor 1).
_SOI, _EOI = b"\xff\xd8", b"\xff\xd9"
_DHT = b"\xff\xc4" + struct.pack(">HB", 2 + 1 + 16 + 9, 0) + bytes([1] * 9 + [0] * 7) + bytes(range(8, -1, -1))
_SOF = b"\xff\xc3" + struct.pack(">HBHHB", 11, 8, SIDE, SIDE, 1) + bytes([1, 0x11, 0])
_SOS = b"\xff\xda" + struct.pack(">HB", 8, 1) + bytes([1, 0, 1, 0, 0])
_HEAD = _SOI + _DHT + _SOF + _SOS


def _codes() -> np.ndarray:
    """Nine-bit word of every difference -255..255: class code (8 - s ones and, but for s = 0, a zero), magnitude."""
    out = np.empty(511, np.uint16)
    for d in range(-255, 256):
        s = abs(d).bit_length()
        code, bits = ((0b111111110, 9) if s == 0 else (((1 << (9 - s)) - 2), 9 - s))
        out[d + 255] = (code << (9 - bits)) | ((d if d > 0 else d - 1) & ((1 << s) - 1) if s else 0)
    return out


_WORD = _codes()
_DIFF = np.zeros(512, np.int16)
_DIFF[_WORD] = np.arange(-255, 256)


def encode_frames(samples: np.ndarray) -> list[bytes]:
    """JPEG files of frames given as an array (frames, 24, 24) of uint8."""
    x = samples.astype(np.int16)
    pred = np.empty_like(x)
    pred[:, :, 1:] = x[:, :, :-1]
    pred[:, 1:, 0] = x[:, :-1, 0]
    pred[:, 0, 0] = 128
    words = _WORD[(x - pred).reshape(-1, 8) + 255].astype(np.uint16)
    packed = np.empty((len(words), 9), np.uint8)
    # eight nine-bit words fill nine bytes: byte i takes the low i bits of word i - 1 and the high 8 - i + 1 bits of word i
    packed[:, 0] = words[:, 0] >> 1
    for i in range(1, 8):
        packed[:, i] = ((words[:, i - 1] << (8 - i)) & 0xFF) | (words[:, i] >> (i + 1))
    packed[:, 8] = words[:, 7] & 0xFF
    scans = packed.reshape(len(samples), -1)
    stuffed = (scans == 0xFF).any(axis=1)
    raw = scans.tobytes()
    n = scans.shape[1]
    out = []
    for i in range(len(samples)):
        scan = raw[i * n : (i + 1) * n]
        out.append(_HEAD + (scan.replace(b"\xff", b"\xff\x00") if stuffed[i] else scan) + _EOI)
    return out


def _scan_of(jpeg: memoryview) -> tuple[int, int, bytes]:
    """Height, width and unstuffed scan of a lossless frame, by its markers."""
    if bytes(jpeg[:2]) != _SOI:
        raise ValueError("not a JPEG frame")
    at, shape = 2, None
    while True:
        if jpeg[at] != 0xFF:
            raise ValueError("a marker is missing")
        kind, size = jpeg[at + 1], struct.unpack_from(">H", jpeg, at + 2)[0]
        if kind == 0xC3:
            _, high, wide, parts = struct.unpack_from(">BHHB", jpeg, at + 4)
            if parts != 1:
                raise ValueError("only single-component frames are decoded")
            shape = high, wide
        elif kind == 0xC4 and bytes(jpeg[at : at + 2 + size]) != _DHT:
            raise ValueError("the Huffman table is not the fixed-length one")
        elif kind in (0xC0, 0xC1, 0xC2):
            raise ValueError("a lossy frame")
        at += 2 + size
        if kind == 0xDA:
            break
    if shape is None:
        raise ValueError("no frame header")
    return (*shape, bytes(jpeg[at : len(jpeg) - 2]).replace(b"\xff\x00", b"\xff"))


def decode_frames(jpegs: list[memoryview]) -> np.ndarray:
    """Samples (frames, height, width) of lossless frames of one size."""
    scans = [_scan_of(j) for j in jpegs]
    if not scans:
        return np.zeros((0, SIDE, SIDE), np.uint8)
    high, wide, _ = scans[0]
    if any(s[:2] != (high, wide) for s in scans):
        raise ValueError("frames of different sizes")
    b = np.frombuffer(b"".join(s[2] for s in scans), np.uint8).reshape(-1, 9).astype(np.uint16)
    words = np.empty((len(b), 8), np.uint16)
    for i in range(8):
        words[:, i] = ((b[:, i] << (i + 1)) | (b[:, i + 1] >> (7 - i))) & 0x1FF
    diff = _DIFF[words].reshape(len(scans), high, wide)
    diff[:, 0, 0] += 128
    first = np.cumsum(diff[:, :, 0], axis=1, dtype=np.int16)
    diff[:, :, 0] = first
    return np.cumsum(diff, axis=2, dtype=np.int16).astype(np.uint8)


def _chunk(name: bytes, data: bytes) -> bytes:
    return name + struct.pack("<I", len(data)) + data + b"\0" * (len(data) % 2)


def write_avi(frames: list[bytes], side: int = SIDE, rate: int = RATE) -> bytes:
    """An AVI file with one video stream and an idx1 index."""
    largest = max(map(len, frames), default=0)
    avih = struct.pack("<14I", 1_000_000 // rate, largest * rate, 0, 0x10, len(frames), 0, 1, largest, side, side, 0, 0, 0, 0)
    strh = struct.pack("<4s4sIHHIIIIIIIIHHHH", b"vids", b"MJPG", 0, 0, 0, 0, 1, rate, 0, len(frames), largest, 0xFFFFFFFF, 0, 0, 0, side, side)
    strf = struct.pack("<IiiHH4sIiiII", 40, side, side, 1, 8, b"MJPG", side * side, 0, 0, 0, 0)
    strl = _chunk(b"LIST", b"strl" + _chunk(b"strh", strh) + _chunk(b"strf", strf))
    hdrl = _chunk(b"LIST", b"hdrl" + _chunk(b"avih", avih) + strl)
    parts, index, at = [], [], 4
    for f in frames:
        c = _chunk(b"00dc", f)
        parts.append(c)
        index.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(f)))
        at += len(c)
    movi = _chunk(b"LIST", b"movi" + b"".join(parts))
    return _chunk(b"RIFF", b"AVI " + hdrl + movi + _chunk(b"idx1", b"".join(index)))


def read_avi(data: bytes) -> tuple[dict, list[memoryview]]:
    """Header facts and the frames' bytes, found through idx1 (by walking movi if there is no index)."""
    view = memoryview(data)
    if bytes(view[:4]) != b"RIFF" or bytes(view[8:12]) != b"AVI ":
        raise ValueError("not an AVI file")
    facts, movi, index = {}, None, None

    def walk(at: int, end: int) -> None:
        nonlocal movi, index
        while at + 8 <= end:
            name, size = bytes(view[at : at + 4]), struct.unpack_from("<I", view, at + 4)[0]
            body = at + 8
            if name == b"LIST":
                kind = bytes(view[body : body + 4])
                if kind == b"movi":
                    movi = body, body + size
                else:
                    walk(body + 4, body + size)
            elif name == b"avih":
                v = struct.unpack_from("<10I", view, body)
                facts.update(frame_us=v[0], frames=v[4], width=v[8], height=v[9])
            elif name == b"idx1":
                index = body, size
            at = body + size + size % 2

    walk(12, min(len(view), 8 + struct.unpack_from("<I", view, 4)[0]))
    if movi is None:
        raise ValueError("no movi list")
    frames = []
    if index:
        base = movi[0]
        for name, _, at, size in struct.iter_unpack("<4sIII", view[index[0] : index[0] + index[1] // 16 * 16]):
            if name[2:] in (b"dc", b"db"):
                frames.append(view[base + at + 8 : base + at + 8 + size])
    else:
        at = movi[0] + 4
        while at + 8 <= movi[1]:
            name, size = bytes(view[at : at + 4]), struct.unpack_from("<I", view, at + 4)[0]
            if name[2:] in (b"dc", b"db"):
                frames.append(view[at + 8 : at + 8 + size])
            at += 8 + size + size % 2
    return facts, frames


def histogram_differences(samples: np.ndarray) -> np.ndarray:
    """L1 differences (0..2) of the normalised 16-bin histograms of neighbouring frames."""
    n, size = len(samples), samples[0].size if len(samples) else 1
    bins = (samples.reshape(n, -1) >> 4).astype(np.int64) + BINS * np.arange(n)[:, None]
    hist = np.bincount(bins.ravel(), minlength=BINS * n).reshape(n, BINS)
    return np.abs(np.diff(hist, axis=0)).sum(axis=1) / size


def shots(samples: np.ndarray) -> list[tuple[int, int]]:
    """First frame and end of every shot; cuts by the adaptive threshold on histogram differences."""
    d = histogram_differences(samples)
    n = len(d)
    c1, c2 = np.concatenate([[0], np.cumsum(d)]), np.concatenate([[0], np.cumsum(d * d)])
    i = np.arange(n)
    lo = np.maximum(i - HISTORY, 0)
    k = np.maximum(i - lo, 1)
    mean = (c1[i] - c1[lo]) / k
    dev = np.sqrt(np.maximum((c2[i] - c2[lo]) / k - mean * mean, 0))
    cut = (d > np.maximum(mean + DEVIATIONS * dev, FLOOR)) & (i > 0) if n else np.zeros(0, bool)
    edges = [0, *(np.flatnonzero(cut) + 1).tolist(), len(samples)]
    return [(a, b) for a, b in zip(edges, edges[1:]) if b > a]


def payload_of(text: str | None) -> tuple[bytes, int]:
    raw = b"" if text is None else text.encode("utf-8", "replace")
    full = max(FRAME, -(-len(raw) // FRAME) * FRAME)
    return raw + bytes([PAD]) * (full - len(raw)), len(raw)


def to_media(payload: bytes) -> bytes:
    return write_avi(encode_frames(np.frombuffer(payload, np.uint8).reshape(-1, SIDE, SIDE)))


def from_media(media: bytes) -> tuple[dict, np.ndarray]:
    facts, frames = read_avi(media)
    return facts, decode_frames(frames)


def _columns(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def media_column(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media (the AVI file). Null and empty texts give one frame of padding; repeated rows repeat."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 64):
                part = batch.slice(i, 64)
                made = [payload_of(t) for t in part.column(1).to_pylist()]
                arrays = [part.column(0), pa.array([n for _, n in made], pa.int64()), pa.array([to_media(p) for p, _ in made], pa.binary())]
                yield pa.RecordBatch.from_arrays(arrays, schema=schema)

    return _columns(docs).mapInArrow(run, "doc_id long, n_bytes long, media binary")


def clips(media: DataFrame) -> DataFrame:
    """Timed clip rows of a media column: doc_id, clip, first_frame, frames, start_s, end_s, mean, sha256 of samples."""
    names = ["doc_id", "clip", "first_frame", "frames", "start_s", "end_s", "mean", "sha256"]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.string()]
    schema = pa.schema(list(zip(names, types)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                if data is None:
                    continue
                facts, samples = from_media(data)
                tick = facts["frame_us"] / 1e6
                for k, (a, b) in enumerate(shots(samples)):
                    part = samples[a:b]
                    rows.append((doc_id, k, a, b - a, round(a * tick, 6), round(b * tick, 6), float(part.mean()), hashlib.sha256(part.tobytes()).hexdigest()))
            cols = list(zip(*rows)) or [[] for _ in names]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], schema=schema)

    return media.select("doc_id", "media").mapInArrow(run, "doc_id long, clip long, first_frame long, frames long, start_s double, end_s double, mean double, sha256 string")


_DIGEST = [
    ("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()),
    ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string()),
]


def digests(docs: DataFrame) -> DataFrame:
    """Per document: store the text as a film, read the film back, describe both (see the module's text).

    feature: frames, shots, the first three shot ends in seconds and the mean sample. Null text is an empty one.
    """

    def one(doc_id, text):
        payload, n = payload_of(text)
        media = to_media(payload)
        facts, samples = from_media(media)
        back = samples.tobytes()
        parts = shots(samples)
        tick = facts["frame_us"] / 1e6
        ends = "/".join(f"{b * tick:.2f}" for _, b in parts[:3])
        feature = f"frames={len(samples)};shots={len(parts)};ends={ends};mean={samples.mean():.3f}"
        return doc_id, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 500):
                part = batch.slice(i, 500)
                rows = [one(*r) for r in zip(part.column(0).to_pylist(), part.column(1).to_pylist())]
                cols = list(zip(*rows)) or [[] for _ in _DIGEST]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(cols, _DIGEST)], schema=pa.schema(_DIGEST))

    return _columns(docs).mapInArrow(
        run,
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string",
    )


def op4_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents", "doc_id", "text"))
