"""Media columns: Matroska containers read into packet tables, and written.

Elements are EBML: a variable-length id, a variable-length size, then data or child elements. The
reader walks segments, tracks, clusters, simple blocks and block groups, undoes all four kinds of
lacing, and keeps cues; it yields one row per packet with track, timestamp and byte range in the
stored file, so the data needn't be copied. Elements of unknown size end where an element that
can't be their child begins. Voids, checksums and unknown elements are skipped.

Defined cases: a null or empty column value has no packets; a file cut short yields the packets
that are whole; data that isn't EBML raises ValueError in `parse`, and gives no rows in `packets`
(with the error in `summaries`); ties cannot arise; repeated rows get equal results; a very long
value is held by one task as a whole; only the named columns are read, so others may have any name.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .spark_util import documents, keyed, map_batches

# Element ids of the format.
EBML, DOC_TYPE, SEGMENT, INFO, SCALE, DURATION = 0x1A45DFA3, 0x4282, 0x18538067, 0x1549A966, 0x2AD7B1, 0x4489
TRACKS, ENTRY, NUMBER, UID, KIND, CODEC, AUDIO, RATE, CHANNELS, DEPTH, DEFAULT_DURATION = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0xE1, 0xB5, 0x9F, 0x6264, 0x23E383
CLUSTER, TIME, SIMPLE, GROUP, BLOCK, BLOCK_DURATION, REFERENCE = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1, 0x9B, 0xFB
CUES, POINT, CUE_TIME, POSITIONS, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
_TOP = {EBML, SEGMENT}
_LEVEL1 = _TOP | {INFO, TRACKS, CLUSTER, CUES, 0x114D9B74, 0x1941A469, 0x1043A770, 0x1254C367}
LACING = {"none": 0, "xiph": 1, "fixed": 2, "ebml": 3}
UNKNOWN = -1


@dataclass
class Container:
    doc_type: str = ""
    scale: int = 1_000_000
    tracks: dict[int, dict] = field(default_factory=dict)
    #: track, cluster, block, lace, timestamp in ns, key frame, byte offset, size
    packets: list[tuple[int, int, int, int, int, bool, int, int]] = field(default_factory=list)
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    complete: bool = True


def read_id(data: bytes, at: int) -> tuple[int, int]:
    """Element id and the place after it; the length marker belongs to the id."""
    width = 9 - data[at].bit_length()
    if width > 4 or at + width > len(data):
        raise ValueError("no element id here")
    return int.from_bytes(data[at : at + width], "big"), at + width


def read_number(data: bytes, at: int) -> tuple[int, int]:
    """Variable-length number without its marker, and the place after it; all ones mean unknown."""
    first = data[at]
    width = 9 - first.bit_length()
    if width > 8 or at + width > len(data):
        raise ValueError("no number here")
    value = int.from_bytes(data[at : at + width], "big") ^ (1 << 7 * width)
    return (UNKNOWN if value == (1 << 7 * width) - 1 else value), at + width


def write_number(value: int, width: int = 0) -> bytes:
    width = width or next(w for w in range(1, 9) if value < (1 << 7 * w) - 1)
    return (value | 1 << 7 * width).to_bytes(width, "big")


def element(kind: int, data: bytes) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big") + write_number(len(data)) + data


def _unsigned(kind: int, value: int) -> bytes:
    return element(kind, value.to_bytes(max(1, (value.bit_length() + 7) // 8), "big"))


def _elements(data: bytes, at: int, end: int, ends_at: set[int], file: Container):
    """id, start of data, end of data of each child until end, or until an element that may not be a child."""
    while at < end:
        try:
            kind, body = read_id(data, at)
            size, body = read_number(data, body)
        except (ValueError, IndexError):
            file.complete = False
            return
        if kind in ends_at:
            return
        stop = end if size == UNKNOWN else body + size
        if stop > end:
            file.complete, stop = False, end
        yield kind, body, stop, size == UNKNOWN
        if size == UNKNOWN:
            stop = _end_of_unknown(data, kind, body, end)
        at = stop


def _end_of_unknown(data: bytes, kind: int, at: int, end: int) -> int:
    stops = _TOP if kind == SEGMENT else _LEVEL1
    while at < end:
        try:
            child, body = read_id(data, at)
            size, body = read_number(data, body)
        except (ValueError, IndexError):
            return end
        if child in stops:
            return at
        at = _end_of_unknown(data, child, body, end) if size == UNKNOWN else min(body + size, end)
    return end


def _lace_sizes(data: bytes, at: int, end: int, lacing: int) -> tuple[list[int], int]:
    """Sizes of a block's frames and the place of the first."""
    if lacing == 0:
        return [end - at], at
    frames, at = data[at] + 1, at + 1
    if lacing == LACING["fixed"]:
        if (end - at) % frames:
            raise ValueError("frames of fixed lacing have unequal sizes")
        return [(end - at) // frames] * frames, at
    sizes: list[int] = []
    for k in range(frames - 1):
        if lacing == LACING["xiph"]:
            size = 0
            while data[at] == 255:
                size, at = size + 255, at + 1
            size, at = size + data[at], at + 1
        else:
            begin = at
            value, at = read_number(data, at)
            size = value if k == 0 else sizes[-1] + value - ((1 << 7 * (at - begin) - 1) - 1)
        sizes.append(size)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("lace sizes exceed the block")
    return sizes, at


def _block(file: Container, data: bytes, at: int, end: int, cluster: int, number: int, time: int, key: bool | None) -> None:
    try:
        track, at = read_number(data, at)
        relative, flags = struct.unpack_from(">hB", data, at)
        sizes, at = _lace_sizes(data, at + 3, end, flags >> 1 & 3)
    except (ValueError, IndexError, struct.error):
        file.complete = False
        return
    start = (time + relative) * file.scale
    step = file.tracks.get(track, {}).get("frame_ns", 0)
    key = bool(flags & 0x80) if key is None else key
    put = file.packets.append
    for k, size in enumerate(sizes):
        put((track, cluster, number, k, start + k * step, key, at, size))
        at += size


def parse(data: bytes) -> Container:
    file = Container()
    number = lambda a, b: int.from_bytes(data[a:b], "big")
    real = lambda a, b: struct.unpack(">f" if b - a == 4 else ">d", data[a:b])[0] if b - a in (4, 8) else 0.0
    cluster = -1
    if not data:
        return file
    if data[:4] != EBML.to_bytes(4, "big"):
        raise ValueError("this is not an EBML file")
    for top, a, b, _ in _elements(data, 0, len(data), set(), file):
        if top == EBML:
            for kind, c, d, _ in _elements(data, a, b, set(), file):
                if kind == DOC_TYPE:
                    file.doc_type = data[c:d].rstrip(b"\0").decode("ascii", "replace")
        elif top == SEGMENT:
            segment = a
            for part, c, d, open_end in _elements(data, a, b, _TOP, file):
                if part == INFO:
                    for kind, e, f, _ in _elements(data, c, d, _LEVEL1, file):
                        if kind == SCALE:
                            file.scale = number(e, f)
                elif part == TRACKS:
                    for kind, e, f, _ in _elements(data, c, d, _LEVEL1, file):
                        if kind == ENTRY:
                            _track(file, data, e, f, number, real)
                elif part == CLUSTER:
                    cluster += 1
                    _cluster(file, data, c, d, cluster, _LEVEL1 if open_end else set(), number)
                elif part == CUES:
                    for kind, e, f, _ in _elements(data, c, d, _LEVEL1, file):
                        if kind == POINT:
                            _cue(file, data, e, f, number, segment)
    return file


def _track(file: Container, data: bytes, a: int, b: int, number, real) -> None:
    track = {"kind": 0, "codec": "", "rate": 0.0, "channels": 1, "depth": 0, "frame_ns": 0}
    which = 0
    for kind, c, d, _ in _elements(data, a, b, set(), file):
        if kind == NUMBER:
            which = number(c, d)
        elif kind == KIND:
            track["kind"] = number(c, d)
        elif kind == CODEC:
            track["codec"] = data[c:d].decode("ascii", "replace")
        elif kind == DEFAULT_DURATION:
            track["frame_ns"] = number(c, d)
        elif kind == AUDIO:
            for inner, e, f, _ in _elements(data, c, d, set(), file):
                if inner == RATE:
                    track["rate"] = real(e, f)
                elif inner == CHANNELS:
                    track["channels"] = number(e, f)
                elif inner == DEPTH:
                    track["depth"] = number(e, f)
    file.tracks[which] = track


def _cluster(file: Container, data: bytes, a: int, b: int, cluster: int, ends_at: set[int], number) -> None:
    time = block = 0
    for kind, c, d, _ in _elements(data, a, b, ends_at, file):
        if kind == TIME:
            time = number(c, d)
        elif kind == SIMPLE:
            _block(file, data, c, d, cluster, block, time, None)
            block += 1
        elif kind == GROUP:
            inner = list(_elements(data, c, d, set(), file))
            key = all(k != REFERENCE for k, *_ in inner)
            for k, e, f, _ in inner:
                if k == BLOCK:
                    _block(file, data, e, f, cluster, block, time, key)
                    block += 1


def _cue(file: Container, data: bytes, a: int, b: int, number, segment: int) -> None:
    time, places = 0, []
    for kind, c, d, _ in _elements(data, a, b, set(), file):
        if kind == CUE_TIME:
            time = number(c, d)
        elif kind == POSITIONS:
            found = {k: number(e, f) for k, e, f, _ in _elements(data, c, d, set(), file)}
            places.append((found.get(CUE_TRACK, 0), segment + found.get(CUE_CLUSTER, 0)))
    file.cues += [(time * file.scale, track, at) for track, at in places]


def _laced(frames: list[bytes], lacing: str) -> bytes:
    if lacing == "none" or len(frames) == 1:
        return b"".join(frames)
    head = bytes([len(frames) - 1])
    sizes = [len(f) for f in frames]
    if lacing == "xiph":
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif lacing == "ebml":
        head += write_number(sizes[0])
        for before, n in zip(sizes, sizes[1:-1], strict=False):
            change = n - before
            width = next(w for w in range(1, 9) if abs(change) < (1 << 7 * w - 1) - 1)
            head += write_number(change + (1 << 7 * width - 1) - 1, width)
    elif len(set(sizes)) > 1:
        raise ValueError("fixed lacing needs frames of one size")
    return head + b"".join(frames)


def write_pcm(payload: bytes, frame: int = 192, rate: int = 8000, lacing: str = "ebml", frames_per_block: int = 8, blocks_per_cluster: int = 16) -> bytes:
    """An 8-bit mono PCM file: frames of `frame` samples, laced blocks, clusters, and a cue for each cluster."""
    frame_ms = frame * 1000 // rate
    if lacing == "none":
        frames_per_block = 1
    entry = _unsigned(NUMBER, 1) + _unsigned(UID, 1) + _unsigned(KIND, 2) + element(CODEC, b"A_PCM/INT/LIT") + _unsigned(DEFAULT_DURATION, frame_ms * 1_000_000)
    entry += element(AUDIO, element(RATE, struct.pack(">d", rate)) + _unsigned(CHANNELS, 1) + _unsigned(DEPTH, 8))
    frames = -(-len(payload) // frame)
    info = element(INFO, _unsigned(SCALE, 1_000_000) + element(DURATION, struct.pack(">d", frames * frame_ms)))
    parts = [info, element(TRACKS, element(ENTRY, entry))]
    at, cues = sum(map(len, parts)), []
    per_cluster = frames_per_block * blocks_per_cluster
    for first in range(0, frames, per_cluster):
        blocks = [_unsigned(TIME, first * frame_ms)]
        for k in range(first, min(first + per_cluster, frames), frames_per_block):
            last = min(k + frames_per_block, first + per_cluster, frames)
            inside = [payload[i * frame : (i + 1) * frame] for i in range(k, last)]
            flags = 0x80 | (LACING[lacing] << 1 if len(inside) > 1 else 0)
            blocks.append(element(SIMPLE, b"\x81" + struct.pack(">hB", (k - first) * frame_ms, flags) + _laced(inside, lacing)))
        cues.append(element(POINT, _unsigned(CUE_TIME, first * frame_ms) + element(POSITIONS, _unsigned(CUE_TRACK, 1) + _unsigned(CUE_CLUSTER, at))))
        parts.append(element(CLUSTER, b"".join(blocks)))
        at += len(parts[-1])
    head = element(EBML, _unsigned(0x4286, 1) + _unsigned(0x42F7, 1) + _unsigned(0x42F2, 4) + _unsigned(0x42F3, 8) + element(DOC_TYPE, b"matroska") + _unsigned(0x4287, 4) + _unsigned(0x4285, 2))
    return head + element(SEGMENT, b"".join([*parts, element(CUES, b"".join(cues))]))


def packets(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row per packet: doc_id, track, cluster, block, lace, timestamp_ns, keyframe, byte_offset, n_bytes."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for doc, data in zip(batch.column("doc_id").to_pylist(), batch.column("media"), strict=True):
            try:
                rows += [(doc, *p) for p in parse(data.as_py() or b"").packets]
            except ValueError:
                continue
        kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()]
        names = ["doc_id", "track", "cluster", "block", "lace", "timestamp_ns", "keyframe", "byte_offset", "n_bytes"]
        columns = list(zip(*rows, strict=True)) if rows else [[] for _ in kinds]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=names)

    chosen = media.select(F.col(id_col).cast("long").alias("doc_id"), F.col(media_col).cast("binary").alias("media"))
    return map_batches(chosen, run, "doc_id long, track int, cluster int, block int, lace int, timestamp_ns long, keyframe boolean, byte_offset long, n_bytes long")


def encode_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", unit: int = 192, lacing: str = "ebml") -> DataFrame:
    """doc_id, n_bytes, media: each text's UTF-8 bytes, padded with spaces to a positive multiple of unit, as a Matroska file."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        raw = [x.as_buffer().to_pybytes() if x.is_valid else b"" for x in batch.column("text")]
        files = [write_pcm(r + b" " * (max(unit, -(-len(r) // unit) * unit) - len(r)), unit, lacing=lacing) for r in raw]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([len(r) for r in raw], pa.int64()), pa.array(files, pa.binary())], names=["doc_id", "n_bytes", "media"])

    return map_batches(keyed(docs, id_col, text_col), run, "doc_id long, n_bytes long, media binary")


def payload_of(data: bytes, file: Container) -> bytes:
    """The packets' bytes, in the order of time and place."""
    return b"".join([data[p[6] : p[6] + p[7]] for p in sorted(file.packets, key=lambda p: (p[4], p[6]))])


def features(file: Container, payload: bytes) -> str:
    """Packets, clusters, key frames, cues, duration and simple signal statistics of 8-bit samples."""
    samples = np.frombuffer(payload, np.uint8).astype(np.int32) - 128
    crossings = int(np.count_nonzero(np.diff(np.signbit(samples)))) if len(samples) else 0
    energy = int((samples.astype(np.int64) ** 2).sum())
    step = max((t["frame_ns"] for t in file.tracks.values()), default=0)
    end = max((p[4] for p in file.packets), default=-step) + step
    clusters = file.packets[-1][1] + 1 if file.packets else 0
    return f"packets={len(file.packets)};clusters={clusters};keyframes={sum(p[5] for p in file.packets)};cues={len(file.cues)};ms={end // 1_000_000};crossings={crossings};energy={energy}"


def summaries(media: DataFrame) -> DataFrame:
    """doc_id, n_bytes and what the stored file holds once read back: digests, features, error."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = []
        for column in batch.column("media"):
            data = column.as_py() or b""
            try:
                file = parse(data)
                payload, error = payload_of(data, file), None if file.complete else "cut short"
            except ValueError as e:
                file, payload, error = Container(), b"", str(e)
            out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(data), hashlib.sha256(data).hexdigest(), features(file, payload), error))
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
        columns = zip(*out, strict=True) if out else [[] for _ in kinds]
        names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "error"]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), *[pa.array(c, k) for c, k in zip(columns, kinds, strict=True)]], names=names)

    return map_batches(media, run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, error string")


def op1_matroska(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summaries(encode_texts(documents(spark, sf_dir))).drop("error")
