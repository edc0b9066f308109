"""Media columns in Matroska: elements, clusters, lacing and cues, written and parsed back.

``store`` turns bytes into a file with one audio track of 8-bit samples: frames of 192
samples (24 ms at 8 kHz), laced into blocks, blocks into clusters, a cue per cluster.
``parse`` walks any such file: variable-length ids and sizes (unknown sizes included),
both block kinds, all four lacing modes, and returns a table of packets with track,
timestamp and byte range, besides tracks and cues.  ``packets`` does it for a column.

Defined cases: null text is empty; the payload is never empty (one frame of blanks);
equal texts give equal bytes; texts of any length are stored whole; repeated rows and
null ids pass through; an empty table gives no rows; a damaged file raises ``MediaError`` and
nothing else, whatever its bytes.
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
from pyspark.sql import functions as F

from . import shared

FRAME, RATE, FRAMES_PER_BLOCK, BLOCKS_PER_CLUSTER = 192, 8000, 64, 16
FRAME_MS = FRAME * 1000 // RATE

#: Element ids of the container format.
EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0x1F43B675, 0x1C53BB6B
EBML_VERSION, EBML_READ_VERSION, MAX_ID, MAX_SIZE, DOC_TYPE, DOC_VERSION, DOC_READ_VERSION = 0x4286, 0x42F7, 0x42F2, 0x42F3, 0x4282, 0x4287, 0x4285
SCALE, DURATION, MUXER, WRITER = 0x2AD7B1, 0x4489, 0x4D80, 0x5741
TRACK, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC, LACING_FLAG, AUDIO, FREQUENCY, CHANNELS, DEPTH = 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x9C, 0xE1, 0xB5, 0x9F, 0x6264
CLUSTER_TIME, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK = 0xE7, 0xA3, 0xA0, 0xA1
CUE_POINT, CUE_TIME, CUE_PLACES, CUE_TRACK, CUE_CLUSTER = 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
NESTED = {EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES, TRACK, AUDIO, BLOCK_GROUP, CUE_POINT, CUE_PLACES}
#: What cannot be inside a segment or cluster of unknown size, and so ends it.
SEEK_HEAD, TAGS, CHAPTERS, ATTACHMENTS = 0x114D9B74, 0x1254C367, 0x1043A770, 0x1941A469
ENDS = {SEGMENT: {EBML, SEGMENT}, CLUSTER: {EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES, SEEK_HEAD, TAGS, CHAPTERS, ATTACHMENTS}}
NO_LACING, XIPH, FIXED, EBML_LACING = 0, 1, 2, 3


class MediaError(ValueError):
    """The bytes are not a file this reader can follow."""


def size_code(n: int, width: int = 0) -> bytes:
    """A variable-length size; the all-ones value of each width is kept for 'unknown'."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(ident: int, body: bytes) -> bytes:
    return ident.to_bytes((ident.bit_length() + 7) // 8, "big") + size_code(len(body)) + body


def number(ident: int, value: int) -> bytes:
    return element(ident, value.to_bytes(max(1, (value.bit_length() + 7) // 8), "big"))


def laced(frames: list[bytes], mode: int) -> bytes:
    """Body of a block after its header, under a lacing mode."""
    if mode == NO_LACING:
        return frames[0]
    head = bytes([len(frames) - 1])
    sizes = [len(f) for f in frames]
    if mode == XIPH:
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif mode == EBML_LACING:
        head += size_code(sizes[0])
        for before, now in zip(sizes, sizes[1:-1]):
            width = next(w for w in range(1, 9) if abs(now - before) < (1 << 7 * w - 1) - 1)
            head += size_code(now - before + (1 << 7 * width - 1) - 1, width)
    elif len(set(sizes)) > 1:
        raise MediaError("fixed lacing needs frames of one size")
    return head + b"".join(frames)


def block(track: int, relative_ms: int, frames: list[bytes], mode: int) -> bytes:
    return element(SIMPLE_BLOCK, size_code(track) + struct.pack(">hB", relative_ms, 0x80 | mode << 1) + laced(frames, mode))


def padded(data: bytes) -> bytes:
    return data + b" " * (-len(data) % FRAME if data else FRAME)


def store(payload: bytes, mode: int = FIXED) -> bytes:
    """A whole file with ``payload`` (a positive multiple of ``FRAME``) as 8-bit samples."""
    header = element(
        EBML,
        number(EBML_VERSION, 1) + number(EBML_READ_VERSION, 1) + number(MAX_ID, 4) + number(MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + number(DOC_VERSION, 4) + number(DOC_READ_VERSION, 2),
    )
    total = len(payload) // FRAME
    info = element(INFO, number(SCALE, 1_000_000) + element(DURATION, struct.pack(">d", total * FRAME_MS)) + element(MUXER, b"wavefront") + element(WRITER, b"wavefront"))
    audio = element(AUDIO, element(FREQUENCY, struct.pack(">d", RATE)) + number(CHANNELS, 1) + number(DEPTH, 8))
    tracks = element(TRACKS, element(TRACK, number(TRACK_NUMBER, 1) + number(TRACK_UID, 1) + number(TRACK_TYPE, 2) + number(LACING_FLAG, 1) + element(CODEC, b"A_PCM/INT/LIT") + audio))
    body, cues = [info, tracks], []
    at = len(info) + len(tracks)
    step = FRAME * FRAMES_PER_BLOCK
    for begin in range(0, len(payload), step * BLOCKS_PER_CLUSTER):
        start_ms = begin // FRAME * FRAME_MS
        blocks = [number(CLUSTER_TIME, start_ms)]
        for a in range(begin, min(begin + step * BLOCKS_PER_CLUSTER, len(payload)), step):
            frames = [payload[i : i + FRAME] for i in range(a, min(a + step, len(payload)), FRAME)]
            blocks.append(block(1, (a - begin) // FRAME * FRAME_MS, frames, mode if len(frames) > 1 else NO_LACING))
        cluster = element(CLUSTER, b"".join(blocks))
        cues.append(element(CUE_POINT, number(CUE_TIME, start_ms) + element(CUE_PLACES, number(CUE_TRACK, 1) + number(CUE_CLUSTER, at))))
        body.append(cluster)
        at += len(cluster)
    return header + element(SEGMENT, b"".join(body) + element(CUES, b"".join(cues)))


@dataclass
class Parsed:
    """Packets as (track, timestamp_ms, first byte, bytes, cluster, keyframe); cues as (ms, track, first byte of the cluster)."""

    packets: list[tuple[int, int, int, int, int, bool]] = field(default_factory=list)
    tracks: dict[int, dict] = field(default_factory=dict)
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    doc_type: str = ""
    clusters: int = 0
    blocks: int = 0


def _width(data: bytes, at: int) -> int:
    if at >= len(data) or not data[at]:
        raise MediaError(f"no variable-length number at byte {at}")
    return 9 - data[at].bit_length()


def read_size(data: bytes, at: int) -> tuple[int | None, int]:
    """(value or None for unknown, next byte)."""
    w = _width(data, at)
    value = int.from_bytes(data[at : at + w], "big") & (1 << 7 * w) - 1
    return (None if value == (1 << 7 * w) - 1 else value), at + w


def lace_sizes(data: bytes, at: int, end: int, mode: int) -> tuple[list[int], int]:
    if mode == NO_LACING:
        return [end - at], at
    count = data[at] + 1
    at += 1
    sizes: list[int] = []
    if mode == FIXED:
        if (end - at) % count:
            raise MediaError("fixed lacing does not divide the block")
        return [(end - at) // count] * count, at
    for k in range(count - 1):
        if mode == XIPH:
            n = 0
            while data[at] == 255:
                n, at = n + 255, at + 1
            sizes.append(n + data[at])
            at += 1
        else:
            w = _width(data, at)
            raw, at = read_size(data, at)
            raw = (1 << 7 * w) - 1 if raw is None else raw
            sizes.append(raw if not k else sizes[-1] + raw - ((1 << 7 * w - 1) - 1))
    return [*sizes, end - at - sum(sizes)], at


def parse(data: bytes) -> Parsed:
    """Tracks, cues and packets of a file; ``MediaError`` if its bytes cannot be followed.

    Open elements are kept on a list, so depth costs no call.  An element of unknown size ends with its parent or at the
    first element that cannot be inside it, as live files have it.
    """
    try:
        return _Walk(data).out
    except MediaError:
        raise
    except (IndexError, KeyError, ValueError, ArithmeticError, struct.error) as fault:
        raise MediaError(f"the file is damaged: {fault!r}") from fault


class _Walk:
    def __init__(self, data: bytes):
        self.data, self.out = data, Parsed()
        self.scale, self.time, self.segment = 1_000_000, 0, 0
        self.cue, self.track = [0, 0, 0], {}
        held: list[tuple[int, int, bool]] = []  # (id, end, of unknown size)
        at = 0
        while at < len(data):
            while held and at >= held[-1][1]:
                self.close(held.pop()[0])
            w = _width(data, at)
            ident, (length, begin) = int.from_bytes(data[at : at + w], "big"), read_size(data, at + w)
            while held and held[-1][2] and ident in ENDS.get(held[-1][0], ()):
                self.close(held.pop()[0])
            end = held[-1][1] if held else len(data)
            stop = end if length is None else begin + length
            if stop > end or begin > end:
                raise MediaError(f"element {ident:x} at byte {at} ends beyond its parent")
            if ident in NESTED:
                self.open(ident, begin)
                held.append((ident, stop, length is None))
                at = begin
            else:
                self.leaf(ident, begin, stop)
                at = stop
        while held:
            self.close(held.pop()[0])
        if self.out.doc_type not in ("matroska", "webm"):
            raise MediaError("no document type of this format")

    def open(self, ident: int, begin: int) -> None:
        if ident == SEGMENT:
            self.segment = begin
        elif ident == CLUSTER:
            self.out.clusters += 1
        elif ident == TRACK:
            self.track = {}
        elif ident == CUE_POINT:
            self.cue = [0, 0, 0]

    def close(self, ident: int) -> None:
        if ident == TRACK:
            kept = self.track
            self.out.tracks[kept[TRACK_NUMBER]] = {"type": kept.get(TRACK_TYPE), "codec": kept.get("codec"), "rate": kept.get("rate", RATE), "channels": kept.get(CHANNELS, 1), "depth": kept.get(DEPTH)}
        elif ident == CUE_POINT:
            ms, track, place = self.cue
            self.out.cues.append((ms * self.scale // 1_000_000, track, self.segment + place))

    def leaf(self, ident: int, begin: int, stop: int) -> None:
        if ident in (SIMPLE_BLOCK, BLOCK):
            self.packets_of(begin, stop, ident)
            return
        body = self.data[begin:stop] if stop - begin <= 64 else b""
        if ident == DOC_TYPE:
            self.out.doc_type = body.decode("ascii")
        elif ident == SCALE:
            self.scale = int.from_bytes(body, "big")
        elif ident == CLUSTER_TIME:
            self.time = int.from_bytes(body, "big")
        elif ident == CODEC:
            self.track["codec"] = body.decode("ascii")
        elif ident in (TRACK_NUMBER, TRACK_TYPE, CHANNELS, DEPTH):
            self.track[ident] = int.from_bytes(body, "big")
        elif ident == FREQUENCY:
            self.track["rate"] = struct.unpack(">d" if len(body) == 8 else ">f", body)[0]
        elif ident in (CUE_TIME, CUE_TRACK, CUE_CLUSTER):
            self.cue[(CUE_TIME, CUE_TRACK, CUE_CLUSTER).index(ident)] = int.from_bytes(body, "big")

    def packets_of(self, begin: int, stop: int, ident: int) -> None:
        out = self.out
        out.blocks += 1
        track, at = read_size(self.data, begin)
        if at + 3 > stop:
            raise MediaError(f"the block at byte {begin} has no header")
        relative, flags = struct.unpack_from(">hB", self.data, at)
        sizes, at = lace_sizes(self.data, at + 3, stop, flags >> 1 & 3)
        if min(sizes) < 0 or at + sum(sizes) > stop:
            raise MediaError(f"the lacing of the block at byte {begin} does not fit it")
        about = out.tracks.get(track, {})
        bytes_per_s = (about.get("rate") or RATE) * about.get("channels", 1) * (about.get("depth") or 8) / 8
        first, begun = (self.time + relative) * self.scale // 1_000_000, at
        if not -(1 << 62) < first < 1 << 62 or not 0 < bytes_per_s < 1e18:
            raise MediaError(f"the block at byte {begin} has no usable time")
        for n in sizes:
            out.packets.append((track, first + int((at - begun) * 1000 // bytes_per_s), at, n, out.clusters - 1, bool(flags & 0x80) and ident == SIMPLE_BLOCK))
            at += n


def samples(data: bytes, parsed: Parsed, track: int = 1) -> bytes:
    """The stored bytes of a track, read back through its packet table."""
    return b"".join([data[at : at + n] for t, _, at, n, _, _ in parsed.packets if t == track])


def features(data: bytes, parsed: Parsed, payload: bytes) -> str:
    """Container and signal features, all integers, so equal everywhere."""
    level = np.frombuffer(payload, np.uint8).astype(np.int64)
    above = level >= 64
    cued = sum(data[at : at + 4] == CLUSTER.to_bytes(4, "big") for _, _, at in parsed.cues)
    track = parsed.tracks[1]
    return (
        f"codec={track['codec']};rate={int(track['rate'])};depth={track['depth']};packets={len(parsed.packets)};blocks={parsed.blocks};clusters={parsed.clusters};cues={cued};"
        f"last_ms={parsed.packets[-1][1]};sum={int(level.sum())};energy={int((level * level).sum())};crossings={int((above[1:] != above[:-1]).sum())};peak={int(level.max())}"
    )


def media_column(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", mode: int = FIXED) -> DataFrame:
    """(id, media): each text stored as a file."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([store(padded((t.as_py() or "").encode()), mode) for t in batch.column(1)], pa.binary())], ["key", "media"])

    shared.modest_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text")).mapInArrow(run, f"key {kind}, media binary").withColumnRenamed("key", id_col)


def packets(stored: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Packet table of a media column: one row per frame; a null file has none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, data in enumerate(batch.column(1)):
                if data.is_valid and (found := parse(data.as_py()).packets):
                    track, ms, at, n, cluster, key = zip(*found)
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(pa.array([row] * len(found))), pa.array(range(len(found)), pa.int64()), *(pa.array(x, pa.int64()) for x in (track, ms, at, n, cluster)), pa.array(key)],
                        ["key", "packet", "track", "timestamp_ms", "first_byte", "n_bytes", "cluster", "keyframe"],
                    )

    kind = stored.schema[id_col].dataType.simpleString()
    return stored.select(F.col(id_col).alias("key"), F.col(media_col).alias("media")).mapInArrow(run, f"key {kind}, packet long, track long, timestamp_ms long, first_byte long, n_bytes long, cluster long, keyframe boolean").withColumnRenamed("key", id_col)


def round_trips(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", mode: int = FIXED) -> DataFrame:
    """Store, read back through the packet table and describe every text, one row in memory at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text in batch.column(1):
                raw = (text.as_py() or "").encode()
                data = store(padded(raw), mode)
                parsed = parse(data)
                back = samples(data, parsed)
                rows.append((len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(data), hashlib.sha256(data).hexdigest(), features(data, parsed, back)))
            columns = list(zip(*rows)) or [()] * 7
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(c, pa.string() if k in (2, 5, 6) else pa.int64()) for k, c in enumerate(columns))],
                ["key", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"],
            )

    shared.modest_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    return (
        docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text"))
        .mapInArrow(run, f"key {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
        .withColumnRenamed("key", id_col)
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trips(shared.table(spark, sf_dir, "documents"))
