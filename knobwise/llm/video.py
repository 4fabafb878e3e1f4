"""Media columns: AVI files of motion-JPEG frames, their index, frames and shots.

Any bytes can be kept as a video without loss: each byte is the luma sample of one
8 x 8 block of constant brightness, whose only coefficient is the DC term at a
quantiser step of 8, so that it decodes to the very sample. A row of 64 blocks ends
in a restart marker; rows therefore decode independently of each other, and the
reader decodes all rows of many frames in lockstep on arrays.

Reading goes by the RIFF index: the frames are found by ``idx1``, their headers are
parsed for size, tables and restart interval, and shots are cut where the histogram
difference of consecutive frames exceeds an adaptive threshold.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table

COLUMNS, ROWS = 64, 16
MICROS = 40_000
BLOCK_ROWS = 1 << 15
SLICE_BYTES = 4 << 20
#: Code lengths of the DC categories 0 to 8 in the Huffman table of the frames; codes follow in order.
DC_LENGTHS = (2, 3, 3, 3, 3, 3, 4, 5, 6)


def _dc_codes() -> list[int]:
    code, out, before = 0, [], DC_LENGTHS[0]
    for n in DC_LENGTHS:
        code <<= n - before
        out.append(code)
        code, before = code + 1, n
    return out


@lru_cache(maxsize=1)
def _write_tables() -> tuple[np.ndarray, np.ndarray]:
    """For differences -255 to 255: the bits of category, magnitude and end of block, and how many they are."""
    bits, size = np.zeros(511, np.uint32), np.zeros(511, np.int64)
    codes = _dc_codes()
    for d in range(-255, 256):
        cat = abs(d).bit_length()
        extra = d if d >= 0 else d + (1 << cat) - 1
        bits[d + 255] = ((codes[cat] << cat) | extra) << 1
        size[d + 255] = DC_LENGTHS[cat] + cat + 1
    return bits, size


@lru_cache(maxsize=16)
def _read_tables(dht: bytes) -> tuple[np.ndarray, np.ndarray]:
    """For each window of 16 bits: difference and length of the block that starts there (length 0: not such a block).

    From the DHT segments of a frame. Blocks must have no AC coefficients: any other
    content is not what this column type stores.
    """
    codes: dict[int, dict[int, tuple[int, int]]] = {0: {}, 1: {}}
    at = 0
    while at < len(dht):
        kind, counts = dht[at] >> 4, dht[at + 1 : at + 17]
        at += 17
        code = 0
        for n, k in enumerate(counts, 1):
            for _ in range(k):
                codes[kind][dht[at]] = (code, n)
                code, at = code + 1, at + 1
            code <<= 1
    end, end_len = codes[1][0]
    diff, length = np.zeros(1 << 16, np.int16), np.zeros(1 << 16, np.uint8)
    for cat, (code, n) in codes[0].items():
        total = n + cat + end_len
        if total > 16:
            continue
        for extra in range(1 << cat):
            value = extra if cat == 0 or extra >> (cat - 1) else extra - (1 << cat) + 1
            start = ((((code << cat) | extra) << end_len) | end) << (16 - total)
            diff[start : start + (1 << (16 - total))] = value
            length[start : start + (1 << (16 - total))] = total
    return diff, length


@lru_cache(maxsize=64)
def _frame_head(rows: int) -> bytes:
    """Markers before the entropy-coded rows: quantiser, size, Huffman tables, restart interval, scan."""
    segment = lambda marker, body: struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body
    counts = bytes(DC_LENGTHS.count(n) for n in range(1, 17))
    return b"".join((
        b"\xff\xd8",
        segment(0xDB, bytes([0, 8]) + bytes([1]) * 63),
        segment(0xC0, struct.pack(">BHHB", 8, rows * 8, COLUMNS * 8, 1) + bytes([1, 0x11, 0])),
        segment(0xC4, bytes([0x00]) + counts + bytes(range(9)) + bytes([0x10, 1]) + bytes(15) + bytes([0])),
        segment(0xDD, struct.pack(">H", COLUMNS)),
        segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0])),
    ))


def encode_rows(samples: np.ndarray, nth: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entropy-coded bytes of all rows (n, 64) in a row, and their lengths.

    ``nth`` is a row's place in its frame; a restart marker follows each row but the ``last`` of a frame.
    """
    n = len(samples)
    code_bits, code_size = _write_tables()
    level = samples.astype(np.int16) - 128
    d = np.empty((n, COLUMNS), np.int16)
    d[:, 0] = level[:, 0]
    d[:, 1:] = np.diff(level, axis=1)
    d += 255
    bits, size = code_bits[d], code_size[d]
    ends = np.cumsum(size, axis=1)
    width = int((ends[:, -1].max() + 7) // 8) + 5
    out = np.zeros((n, width), np.uint8)
    flat, base = out.reshape(-1), np.arange(n, dtype=np.int64) * width
    for j in range(COLUMNS):
        at = ends[:, j] - size[:, j]
        word = bits[:, j] << (24 - size[:, j] - (at & 7)).astype(np.uint32)
        to = base + (at >> 3)
        flat[to] |= (word >> 16).astype(np.uint8)
        flat[to + 1] |= (word >> 8).astype(np.uint8)
        flat[to + 2] |= word.astype(np.uint8)
    used = (ends[:, -1] + 7) // 8
    rest = (used * 8 - ends[:, -1]).astype(np.int64)
    flat[base + used - 1] |= ((1 << rest) - 1).astype(np.uint8)  # filled up with ones
    cols = np.arange(width)
    data = cols < used[:, None]
    mark = ~last
    flat[(base + used)[mark]] = 0xFF
    flat[(base + used)[mark] + 1] = 0xD0 + (nth[mark] & 7)
    keep = cols < (used + 2 * mark)[:, None]
    stuffed = (data & (out == 0xFF))[keep]
    body = out[keep]
    rep = 1 + stuffed.astype(np.int64)
    wide = np.repeat(body, rep)
    wide[np.cumsum(rep)[stuffed] - 1] = 0
    lengths = used + 2 * mark + (data & (out == 0xFF)).sum(axis=1)
    return wide, lengths


def write_avi(frames: list[bytes], heights: list[int], n_bytes: int) -> bytes:
    """RIFF file of the frames with main and stream headers, the frames, an index, and the number of bytes kept as a comment."""
    chunk = lambda name, body: name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) & 1)
    listed = lambda name, body: chunk(b"LIST", name + body)
    biggest, height = max(map(len, frames)), max(heights)
    main = struct.pack("<14I", MICROS, biggest * 25, 0, 0x10, len(frames), 0, 1, biggest, COLUMNS * 8, height, 0, 0, 0, 0)
    stream = b"vids" + b"MJPG" + struct.pack("<10I4H", 0, 0, 0, MICROS, 1_000_000, 0, len(frames), biggest, 10_000, 0, 0, 0, COLUMNS * 8, height)
    form = struct.pack("<IiiHH4sIiiII", 40, COLUMNS * 8, height, 1, 24, b"MJPG", COLUMNS * 8 * height * 3, 0, 0, 0, 0)
    body, index, at = [], [], 4
    for f in frames:
        index.append(struct.pack("<4sIII", b"00dc", 0x10, at, len(f)))
        body.append(chunk(b"00dc", f))
        at += len(body[-1])
    inside = b"AVI " + listed(b"hdrl", chunk(b"avih", main) + listed(b"strl", chunk(b"strh", stream) + chunk(b"strf", form)))
    inside += listed(b"INFO", chunk(b"ICMT", str(n_bytes).encode())) + listed(b"movi", b"".join(body)) + chunk(b"idx1", b"".join(index))
    return chunk(b"RIFF", inside)


def read_index(media: bytes) -> tuple[list[tuple[int, int]], int | None, int]:
    """Offset and length of each frame by the index, the number of bytes kept, and microseconds per frame."""
    if media[:4] != b"RIFF" or media[8:12] != b"AVI ":
        raise ValueError("not an AVI file")
    at, stop = 12, min(len(media), 8 + struct.unpack_from("<I", media, 4)[0])
    movi, index, kept, micros = None, [], None, MICROS
    while at + 8 <= stop:
        name, size = struct.unpack_from("<4sI", media, at)
        kind = media[at + 8 : at + 12]
        if name == b"LIST" and kind == b"movi":
            movi = at + 8
        elif name == b"LIST" and kind == b"hdrl":
            micros = struct.unpack_from("<I", media, at + 20)[0]
        elif name == b"LIST" and kind == b"INFO":
            n = struct.unpack_from("<I", media, at + 16)[0]
            kept = int(media[at + 20 : at + 20 + n])
        elif name == b"idx1":
            index = [(o, n) for c, _, o, n in struct.iter_unpack("<4sIII", media[at + 8 : at + 8 + size]) if c == b"00dc"]
        at += 8 + size + (size & 1)
    if movi is None:
        raise ValueError("an AVI file without frames")
    return [(movi + o + 8, n) for o, n in index], kept, micros


@lru_cache(maxsize=256)
def _parse_head(head: bytes) -> tuple[int, int, int, bytes, int]:
    """Height and width in blocks, restart interval, DHT bodies, DC step of a frame from its markers up to the scan."""
    at, rows, cols, restart, dht, step = 2, 0, 0, 0, b"", 0
    while at < len(head):
        marker, size = head[at + 1], struct.unpack_from(">H", head, at + 2)[0]
        body = head[at + 4 : at + 2 + size]
        if marker == 0xC0:
            _, h, w, n = struct.unpack_from(">BHHB", body)
            if n != 1:
                raise ValueError("frames must be of one component")
            rows, cols = (h + 7) // 8, (w + 7) // 8
        elif marker == 0xDB:
            step = body[1]
        elif marker == 0xC4:
            dht += body
        elif marker == 0xDD:
            restart = struct.unpack(">H", body)[0]
        at += 2 + size
    return rows, cols, restart, dht, step


def _head_end(media: bytes, at: int) -> int:
    """Where the entropy-coded data of the frame at ``at`` starts."""
    at += 2
    while True:
        size = struct.unpack_from(">H", media, at + 2)[0]
        scan, at = media[at + 1] == 0xDA, at + 2 + size
        if scan:
            return at


def decode_frames(frames: list[bytes]) -> list[np.ndarray]:
    """Samples (rows, columns) of each frame; all rows of frames with the same tables are decoded together."""
    out: list = [None] * len(frames)
    groups: dict = {}
    for i, f in enumerate(frames):
        end = _head_end(f, 0)
        rows, cols, restart, dht, step = _parse_head(f[:end])
        if restart != cols or step != 8:
            raise ValueError("rows must end in restart markers, and the DC step be 8")
        groups.setdefault((dht, cols), []).append((i, rows, f[end:-2]))
    for (dht, cols), some in groups.items():
        run, held = [], 0
        for item in some:
            run.append(item)
            held += item[1]
            if held >= BLOCK_ROWS:
                _decode_run(run, dht, cols, out)
                run, held = [], 0
        _decode_run(run, dht, cols, out)
    return out


def _decode_run(run: list[tuple[int, int, bytes]], dht: bytes, cols: int, out: list) -> None:
    if not run:
        return
    diff, length = _read_tables(dht)
    # a frame's last row gets a marker too, so that every row ends in one
    raw = np.frombuffer(b"".join(x for _, _, f in run for x in (f, b"\xff\xd7")), np.uint8)
    after = np.append(raw[1:], 0)
    is_ff = raw == 0xFF
    marks = np.flatnonzero(is_ff & (after >= 0xD0) & (after <= 0xD7))
    drop = np.zeros(len(raw), bool)
    drop[np.flatnonzero(is_ff[:-1] & (raw[1:] == 0)) + 1] = True  # stuffed zeros
    where = np.cumsum(~drop) - 1
    data = raw[~drop]
    starts = np.concatenate([[0], where[marks[:-1]] + 2])
    if len(starts) != sum(r for _, r, _ in run):
        raise ValueError("a frame lacks rows")
    padded = np.concatenate([data, np.zeros(8, np.uint8)]).astype(np.uint32)
    word = (padded[:-3] << np.uint32(24)) | (padded[1:-2] << np.uint32(16)) | (padded[2:-1] << np.uint32(8)) | padded[3:]
    at = starts.astype(np.int64) * 8
    level = np.zeros(len(starts), np.int16)
    samples = np.empty((len(starts), cols), np.uint8)
    bad = np.zeros(len(starts), bool)
    for j in range(cols):
        key = ((word[at >> 3] << (at & 7).astype(np.uint32)) >> np.uint32(16)).astype(np.int64)
        level += diff[key]
        step = length[key]
        bad |= step == 0
        at += step
        samples[:, j] = (level + 128).astype(np.uint8)
    if bad.any():
        raise ValueError("a block that is not of constant brightness")
    first = 0
    for i, rows, _ in run:
        out[i] = samples[first : first + rows]
        first += rows


def to_media(payloads: list[bytes]) -> list[bytes]:
    """An AVI file for each payload, padded with bytes 0 to a positive multiple of 64."""
    padded = [p + b"\0" * (-len(p) % COLUMNS if p else COLUMNS) for p in payloads]
    flat = np.frombuffer(b"".join(padded), np.uint8).reshape(-1, COLUMNS)
    counts = np.array([len(p) // COLUMNS for p in padded])
    place = np.arange(len(flat)) - np.repeat(np.cumsum(counts) - counts, counts)
    last = (place % ROWS == ROWS - 1) | (place == np.repeat(counts, counts) - 1)
    bodies, lengths = [], []
    for k in range(0, len(flat), BLOCK_ROWS):
        some = slice(k, k + BLOCK_ROWS)
        body, size = encode_rows(flat[some], place[some] % ROWS, last[some])
        bodies.append(body.tobytes())
        lengths.append(size)
    body = b"".join(bodies)
    ends = np.cumsum(np.concatenate(lengths)) if lengths else np.array([], np.int64)
    out, row, begin = [], 0, 0
    for p, n in zip(payloads, counts.tolist(), strict=True):
        frames, heights = [], []
        for r in range(0, n, ROWS):
            rows = min(ROWS, n - r)
            end = int(ends[row + r + rows - 1])
            frames.append(_frame_head(rows) + body[begin:end] + b"\xff\xd9")
            heights.append(rows * 8)
            begin = end
        row += n
        out.append(write_avi(frames, heights, len(p)))
    return out


def shot_cuts(histograms: np.ndarray, window: int = 12, spread: float = 2.0, least: float = 0.12) -> tuple[np.ndarray, np.ndarray]:
    """Histogram difference of each frame to the one before (0 for the first), and the frames that start a shot.

    A cut needs a difference of at least ``least`` that exceeds the mean of the last
    ``window`` differences by ``spread`` standard deviations; the frames before
    there are two differences go by ``least`` doubled.
    """
    n = len(histograms)
    diffs = np.zeros(n)
    if n > 1:
        diffs[1:] = np.abs(np.diff(histograms, axis=0)).sum(axis=1) / 2
    s1, s2 = np.concatenate([[0], np.cumsum(diffs)]), np.concatenate([[0], np.cumsum(diffs**2)])
    i = np.arange(n)
    low = np.maximum(1, i - window)
    k = np.maximum(i - low, 0)
    mean = (s1[i] - s1[np.minimum(low, i)]) / np.maximum(k, 1)
    dev = np.sqrt(np.maximum((s2[i] - s2[np.minimum(low, i)]) / np.maximum(k, 1) - mean**2, 0))
    limit = np.where(k >= 2, np.maximum(least, mean + spread * dev), 2 * least)
    cuts = np.flatnonzero((diffs > limit) & (i > 0))
    return diffs, np.concatenate([[0], cuts]) if n else cuts


class Clips:
    """What a media value holds: its payload, and its shots."""

    def __init__(self, media: list[bytes]):
        where = [read_index(m) for m in media]
        frames = [m[o : o + n] for m, (index, _, _) in zip(media, where, strict=True) for o, n in index]
        samples = decode_frames(frames)
        counts = [len(index) for index, _, _ in where]
        owner = np.repeat(np.arange(len(frames)), [s.size for s in samples]) if frames else np.array([], np.int64)
        flat = np.concatenate([s.reshape(-1) for s in samples]) if frames else np.array([], np.uint8)
        hist = np.bincount(owner * 32 + (flat >> 3), minlength=len(frames) * 32).reshape(-1, 32).astype(np.float64)
        hist /= np.maximum(hist.sum(axis=1, keepdims=True), 1)
        self.payloads, self.shots, self.kept, self.micros = [], [], [k for _, k, _ in where], [u for _, _, u in where]
        at = 0
        for n in counts:
            self.payloads.append(b"".join(s.tobytes() for s in samples[at : at + n]))
            self.shots.append((n, *shot_cuts(hist[at : at + n])))
            at += n


def with_media(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id_col and media binary: the UTF-8 of each text as an AVI file; null as an empty text."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                media = to_media([(t or "").encode() for t in batch.column("text").to_pylist()])
                yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(media, pa.binary())], ["id", "media"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(work, f"id {kind}, media binary").withColumnRenamed("id", id_col)


def clip_rows(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Timed clips of a media column: id_col, clip, first_frame, frames, start_ms, end_ms, change.

    One row per shot; ``change`` is the histogram difference at its start. Null media
    give no rows; bytes that are no such AVI file raise an error.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["id", "clip", "first_frame", "frames", "start_ms", "end_ms", "change"]
        for whole in batches:
            for batch in slices(whole, "media", SLICE_BYTES):
                have = [i for i, m in enumerate(batch.column("media").to_pylist()) if m is not None]
                clips = Clips([batch.column("media")[i].as_py() for i in have])
                rows: list = [[] for _ in names]
                for i, (n, diffs, starts), micros in zip(have, clips.shots, clips.micros, strict=True):
                    for k, (a, b) in enumerate(zip(starts.tolist(), [*starts.tolist()[1:], n], strict=True)):
                        for col, v in zip(rows, (i, k, a, b - a, a * micros // 1000, b * micros // 1000, float(diffs[a])), strict=True):
                            col.append(v)
                ids = batch.column("id").take(pa.array(rows[0], pa.int64()))
                kinds = (pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.float64())
                yield pa.RecordBatch.from_arrays([ids, *[pa.array(r, k) for r, k in zip(rows[1:], kinds, strict=True)]], names)

    kind = df.schema[id_col].dataType.simpleString()
    out = df.select(F.col(id_col).alias("id"), F.col(media_col).alias("media")).mapInArrow(work, f"id {kind}, clip int, first_frame int, frames int, start_ms long, end_ms long, change double")
    return out.withColumnRenamed("id", id_col)


def stored_texts(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """id_col and text read back from a media column; null media give null."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "media", SLICE_BYTES):
                media = batch.column("media").to_pylist()
                clips = Clips([m for m in media if m is not None])
                got = iter([p[:k].decode() for p, k in zip(clips.payloads, clips.kept, strict=True)])
                yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([None if m is None else next(got) for m in media], pa.string())], ["id", "text"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col).alias("id"), F.col(media_col).alias("media")).mapInArrow(work, f"id {kind}, text string").withColumnRenamed("id", id_col)


def media_digests(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store each text as an AVI file, read the file back, and describe both; see op4_video_media.

    Null and empty texts are a payload of 64 zero bytes. Equal texts give equal
    values. Rows are independent of each other; no shuffle.
    """
    names = ["id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                texts = [(t or "").encode() for t in batch.column("text").to_pylist()]
                media = to_media(texts)
                clips = Clips(media)
                sha = lambda xs: pa.array([hashlib.sha256(x).hexdigest() for x in xs], pa.string())
                longs = lambda xs: pa.array(list(xs), pa.int64())
                said = [f"frames={n};shots={len(s)};starts_ms={','.join(str(x * u // 1000) for x in s.tolist())};change={d.sum():.4f}" for (n, d, s), u in zip(clips.shots, clips.micros, strict=True)]
                cols = [batch.column("id"), longs(map(len, texts)), longs(map(len, clips.payloads)), sha(clips.payloads), longs(zlib.crc32(p[-64:]) for p in clips.payloads), longs(map(len, media)), sha(media), pa.array(said, pa.string())]
                yield pa.RecordBatch.from_arrays(cols, names)

    kind = df.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(work, schema).withColumnRenamed("id", id_col)


def op4_video_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text as the samples of a motion-JPEG AVI, read back: sizes, digests and a feature; null counts as the empty text."""
    return media_digests(table(spark, sf_dir, "documents"))
