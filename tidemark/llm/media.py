"""Media columns: AVI with intra-coded JPEG frames, its index, and shots by adaptive histogram differences.

Frames are lossless JPEG (the sequential predictive process), 8 bits a sample, 64 by 16, predicted
from the left. Differences of 8-bit samples have categories 0 to 8, a code of 9 - s bits for category s and
s more bits: 9 bits a sample whatever the sample. That is a complete canonical Huffman table, so any decoder of
that process reads the frames, and ours can read all samples of a frame at once. Frames of other writers, of any size, baseline
or lossless, are decoded by `jpeg`; files are read through their RIFF index, or chunk by chunk where they have none.

Defined results: a null text counts as empty; the payload is padded with zero bytes to a positive multiple of 64, the
last frame with zero samples (the payload's length stands in the stream's data chunk; files of other writers have none, and no payload). Equal texts give equal
media, digests and features; repeated rows give repeated rows, an empty table none; other columns pass through, but for those named like an
output, which are replaced. Damaged media raise ValueError, as does a text of more than 1.9 GB: its file would be longer than
a binary column's value can be.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm import jpeg
from tidemark.llm.common import documents, in_workers, schema_plus, schema_with, slices, texts_of, with_column

UNIT, WIDTH, HEIGHT, RATE = 64, 64, 16, 25
FRAME = WIDTH * HEIGHT
_CODED = FRAME * 9 // 8
MOST_BYTES = 1_900_000_000


def _codes() -> np.ndarray:
    """The 9-bit code of each difference, at difference + 255."""
    out = np.zeros(511, np.uint16)
    for d in range(-255, 256):
        s = abs(d).bit_length()
        out[d + 255] = (((1 << (8 - s)) - 1) << 1) << s | (d if d >= 0 else d + (1 << s) - 1)
    return out


CODE = _codes()
DIFFERENCE = np.full(512, 1 << 14, np.int16)
DIFFERENCE[CODE] = np.arange(-255, 256)

#: Parts of a frame before its samples: start, Huffman table (one code of each length 1 to 9, for categories 8 to 0), frame, scan.
_HEAD = (
    b"\xff\xd8"
    + b"\xff\xc4" + struct.pack(">HB", 2 + 17 + 9, 0) + bytes([1] * 9 + [0] * 7) + bytes(range(8, -1, -1))
    + b"\xff\xc3" + struct.pack(">HBHHBBBB", 11, 8, HEIGHT, WIDTH, 1, 1, 0x11, 0)
    + b"\xff\xda" + struct.pack(">HBBBBBB", 8, 1, 1, 0x00, 1, 0, 0)
)


def encode_frames(samples: np.ndarray) -> list[bytes]:
    """JPEG images of (frames, HEIGHT, WIDTH) samples."""
    s = samples.astype(np.int16)
    d = np.empty_like(s)
    d[:, :, 1:] = s[:, :, 1:] - s[:, :, :-1]
    d[:, 1:, 0] = s[:, 1:, 0] - s[:, :-1, 0]
    d[:, 0, 0] = s[:, 0, 0] - 128
    c = CODE[d.reshape(-1, 8) + 255]
    out = np.empty((len(c), 9), np.uint8)
    out[:, 0] = c[:, 0] >> 1
    for j in range(1, 8):
        out[:, j] = (c[:, j - 1] << (8 - j)) & 0xFF | c[:, j] >> (j + 1)
    out[:, 8] = c[:, 7] & 0xFF
    raw = out.tobytes()
    return [_HEAD + raw[i : i + _CODED].replace(b"\xff", b"\xff\x00") + b"\xff\xd9" for i in range(0, len(raw), _CODED)]


def decode_frames(images: list[bytes]) -> np.ndarray:
    """Samples (frames, rows, columns) of JPEG images of one size; those that `encode_frames` made are read all at once."""
    if not all(i.startswith(_HEAD) for i in images):
        frames = [jpeg.decode(i) for i in images]
        if len({f.shape for f in frames}) > 1:
            raise ValueError("frames of several sizes")
        return np.stack(frames)
    raw = []
    for image in images:
        if image[-2:] != b"\xff\xd9":
            raise ValueError("not a whole JPEG image")
        data = image[len(_HEAD) : -2].replace(b"\xff\x00", b"\xff")
        if len(data) != _CODED:
            raise ValueError("a JPEG image with too few or too many samples")
        raw.append(data)
    b = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, 9).astype(np.uint16)
    c = np.empty((len(b), 8), np.uint16)
    for k in range(8):
        c[:, k] = ((b[:, k] << 8 | b[:, k + 1]) >> (7 - k)) & 0x1FF
    d = DIFFERENCE[c].reshape(-1, HEIGHT, WIDTH)
    if (d == 1 << 14).any():
        raise ValueError("a code that the table lacks")
    d[:, 0, 0] += 128
    d[:, :, 0] = np.cumsum(d[:, :, 0], axis=1, dtype=np.int16)
    return np.cumsum(d, axis=2, dtype=np.int16).astype(np.uint8)


def _chunk(name: bytes, body: bytes) -> bytes:
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) & 1)


def payload_of(text: str) -> bytes:
    raw = text.encode("utf-8", "surrogatepass")
    return raw + b"\0" * (UNIT * max(1, -(-len(raw) // UNIT)) - len(raw))


def write_avi(payload: bytes) -> bytes:
    """An AVI file with one video stream that holds the payload."""
    if len(payload) > MOST_BYTES:
        raise ValueError("a payload whose file would not fit a binary column")
    n = -(-len(payload) // FRAME)
    samples = np.zeros(n * FRAME, np.uint8)
    samples[: len(payload)] = np.frombuffer(payload, np.uint8)
    images = encode_frames(samples.reshape(n, HEIGHT, WIDTH))
    most = max(map(len, images))
    main = struct.pack("<14I", 1_000_000 // RATE, most * RATE, 0, 0x10, n, 0, 1, most, WIDTH, HEIGHT, 0, 0, 0, 0)
    stream = struct.pack("<4s4sIHHIIIIIIIIHHHH", b"vids", b"MJPG", 0, 0, 0, 0, 1, RATE, 0, n, most, 0xFFFFFFFF, 0, 0, 0, WIDTH, HEIGHT)
    picture = struct.pack("<IiiHH4sIiiII", 40, WIDTH, HEIGHT, 1, 8, b"MJPG", FRAME, 0, 0, 0, 0)
    streams = _chunk(b"LIST", b"strl" + _chunk(b"strh", stream) + _chunk(b"strf", picture) + _chunk(b"strd", struct.pack("<Q", len(payload))))
    body, index, at = [], [], 4
    for image in images:
        index.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(image)))
        body.append(_chunk(b"00dc", image))
        at += len(body[-1])
    inside = _chunk(b"LIST", b"hdrl" + _chunk(b"avih", main) + streams) + _chunk(b"LIST", b"movi" + b"".join(body)) + _chunk(b"idx1", b"".join(index))
    return b"RIFF" + struct.pack("<I", 4 + len(inside)) + b"AVI " + inside


def parse_avi(media: bytes) -> tuple[int | None, float, list[bytes]]:
    """(payload length, frames a second, images of the first video stream), found through the file's chunks and index. Files of other writers hold no payload length."""
    if media[:4] != b"RIFF" or media[8:12] != b"AVI " or struct.unpack_from("<I", media, 4)[0] != len(media) - 8:
        raise ValueError("not a whole AVI file")
    length = rate = movie = index = video = None
    at, streams, end = 12, 0, len(media)
    while at + 8 <= end:
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if at + 8 + size > end:
            raise ValueError("an AVI file with a chunk beyond its end")
        if name == b"LIST" and media[at + 8 : at + 12] in (b"hdrl", b"strl"):
            at += 12  # its parts follow
            continue
        if name == b"LIST" and media[at + 8 : at + 12] == b"movi":
            movie = (at + 8, at + 8 + size)
        elif name == b"avih" and size >= 4:
            rate = 1e6 / max(1, struct.unpack_from("<I", media, at + 8)[0])
        elif name == b"strh":
            if media[at + 8 : at + 12] == b"vids" and video is None:
                video = streams
            streams += 1
        elif name == b"strd" and size == 8 and video == streams - 1:
            (length,) = struct.unpack_from("<Q", media, at + 8)
        elif name == b"idx1":
            index = np.frombuffer(media, "<u4", size // 16 * 4, at + 8).reshape(-1, 4)
        at += 8 + size + (size & 1)
    if None in (rate, movie, video):
        raise ValueError("an AVI file without header, video stream or frames")
    names = [f"{video:02d}{kind}".encode() for kind in ("dc", "db")]
    if index is None:
        spans = list(_chunks_of(media, *movie, names))
    else:
        own = index[np.isin(index[:, 0], [int.from_bytes(n, "little") for n in names])]
        # Places count from the list of frames, with some writers from the file's start.
        base = 0 if len(own) and own[0, 2] >= movie[0] and media[own[0, 2] : own[0, 2] + 4] in names else movie[0]
        spans = [(base + o + 8, base + o + 8 + n) for o, n in own[:, 2:].tolist()]
    if any(b > movie[1] for _, b in spans) or not spans:
        raise ValueError("an AVI file whose index does not fit its frames")
    return length, rate, [media[a:b] for a, b in spans if b > a]


def _chunks_of(media: bytes, start: int, end: int, names: list[bytes]) -> Iterator[tuple[int, int]]:
    """(start, end) of the named chunks in a list, and in lists inside it."""
    at = start + 4
    while at + 8 <= end:
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"LIST":
            at += 12
            continue
        if name in names:
            yield at + 8, at + 8 + size
        at += 8 + size + (size & 1)


def cuts(samples: np.ndarray, window: int = 8, factor: float = 1.5, least: float = 0.08) -> tuple[np.ndarray, np.ndarray]:
    """(first frames of shots, histograms): a shot starts where the histogram moves by more than what the frames before it did.

    The threshold adapts: `factor` times the mean difference over the last `window` frames, `least` at least.
    """
    n = len(samples)
    place = np.arange(n, dtype=np.int64)[:, None] * 16 + (samples.reshape(n, -1) >> 4)
    histograms = np.bincount(place.ravel(), minlength=16 * n).reshape(n, 16)
    if n < 2:
        return np.zeros(1, np.int64), histograms
    moved = np.abs(np.diff(histograms, axis=0)).sum(1) / (2 * samples[0].size)
    total = np.concatenate([[0.0], np.cumsum(moved)])
    i = np.arange(len(moved))
    first = np.maximum(0, i - window)
    before = np.where(i > first, (total[i] - total[first]) / np.maximum(1, i - first), 0.0)
    return np.concatenate([[0], 1 + np.flatnonzero(moved > np.maximum(least, factor * before))]), histograms


def to_media(df: DataFrame, text: str = "text", out: str = "media") -> DataFrame:
    """Adds `out`, the AVI file of each text's payload, in place of the text."""
    shape = schema_with(df, out, "binary", drop=text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text, 4 << 20):
            made = pa.array([write_avi(payload_of(t)) for t in texts_of(batch, text)], pa.binary())
            yield with_column(batch, out, made).select(shape.names)

    return in_workers(df, run, shape)


_CLIP = pa.list_(pa.struct([("clip", pa.int32()), ("start_s", pa.float64()), ("end_s", pa.float64()), ("frames", pa.int32())]))


def read_media(df: DataFrame, media: str = "media") -> DataFrame:
    """Adds `payload`, `feature` and `clips` (an array of timed shots) read from the stored bytes; a null file gives nulls."""
    shape = schema_plus(df.schema, {"payload": "binary", "feature": "string", "clips": "array<struct<clip:int,start_s:double,end_s:double,frames:int>>"})

    def one(file: bytes | None):
        if file is None:
            return None, None, None
        length, rate, images = parse_avi(file)
        samples = decode_frames(images)
        starts, histograms = cuts(samples)
        ends = [*starts[1:].tolist(), len(samples)]
        clips = [{"clip": k, "start_s": a / rate, "end_s": b / rate, "frames": b - a} for k, (a, b) in enumerate(zip(starts.tolist(), ends))]
        mark = hashlib.md5(histograms.astype("<i4").tobytes()).hexdigest()[:16]
        return None if length is None else samples.tobytes()[:length], f"frames={len(samples)};shots={len(clips)};longest={max(c['frames'] for c in clips)};histogram={mark}", clips

    def run(batches):
        for batch in slices(batches, media, 4 << 20):
            rows = [one(f) for f in batch.column(batch.schema.get_field_index(media)).to_pylist()]
            for k, (name, kind) in enumerate((("payload", pa.binary()), ("feature", pa.string()), ("clips", _CLIP))):
                batch = with_column(batch, name, pa.array([r[k] for r in rows], kind))
            yield batch.select(shape.names)

    return in_workers(df, run, shape)


def clips(df: DataFrame) -> DataFrame:
    """One row for each shot of `read_media`'s files: clip, start_s, end_s, frames."""
    kept = [c for c in df.columns if c not in ("clips", "payload", "media", "feature", "clip", "start_s", "end_s", "frames")]
    return df.select(*kept, F.explode("clips").alias("one")).select(*kept, "one.*")


def op5_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text stored as an AVI file, read back, with its features."""
    docs = documents(spark, sf_dir, "doc_id", "text").withColumn("n_bytes", F.octet_length("text").cast("long"))
    read = read_media(to_media(docs))
    return read.select(
        "doc_id", "n_bytes", F.length("payload").cast("long").alias("payload_bytes"), F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(payload, length(payload) - 63, 64)")).alias("tail_crc32"), F.length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"), "feature",
        F.size("clips").cast("long").alias("n_clips"),
    )
