"""Matroska media columns: texts stored as 8-bit PCM in Matroska files, and files read into packet tables.

The reader parses variable-length EBML elements, clusters of known or unknown size, SimpleBlocks and
BlockGroups, the four lacings (none, Xiph, fixed, EBML) and cues. A packet row names its track, its timestamp
and the byte range in the file.

Cases: null text counts as empty; the payload is padded with bytes 0 to a positive multiple of 64, so every
text has a file; null media gives no packets and nulls; a file cut short or not Matroska gives nulls and an error that
says why (parse raises ValueError); repeated rows give equal rows; an empty table gives an empty one; a very long text
is one file of many clusters, read whole; extra columns are ignored by the writer and kept by the reader.
"""

from __future__ import annotations

import struct
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import arrow_map, text_of

# Element ids of the public Matroska and EBML specifications.
EBML, SEGMENT, SEEK_HEAD, INFO, TRACKS, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x114D9B74, 0x1549A966, 0x1654AE6B, 0x1F43B675, 0x1C53BB6B
EBML_VERSION, EBML_READ_VERSION, EBML_MAX_ID, EBML_MAX_SIZE, DOC_TYPE, DOC_VERSION, DOC_READ_VERSION = 0x4286, 0x42F7, 0x42F2, 0x42F3, 0x4282, 0x4287, 0x4285
TIMESTAMP_SCALE, DURATION, MUXER, WRITER = 0x2AD7B1, 0x4489, 0x4D80, 0x5741
TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, FLAG_LACING, CODEC_ID, AUDIO, SAMPLING, CHANNELS, BIT_DEPTH, FRAME_DURATION = 0xAE, 0xD7, 0x73C5, 0x83, 0x9C, 0x86, 0xE1, 0xB5, 0x9F, 0x6264, 0x23E383
TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, REFERENCE = 0xE7, 0xA3, 0xA0, 0xA1, 0xFB
CUE_POINT, CUE_TIME, CUE_POSITIONS, CUE_TRACK, CUE_CLUSTER = 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
VOID, CRC = 0xEC, 0xBF

RATE, FRAME, LACE, BLOCKS = 8000, 512, 8, 8  # samples a second, samples a frame, frames a block, blocks a cluster
LACING_NAMES = ("none", "xiph", "fixed", "ebml")


def size_bytes(n: int, width: int = 0) -> bytes:
    """A length as an EBML variable-length integer; the value of all ones is reserved for unknown sizes."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(key: int, body: bytes) -> bytes:
    return key.to_bytes((key.bit_length() + 7) // 8, "big") + size_bytes(len(body)) + body


def number(key: int, n: int) -> bytes:
    return element(key, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def lace(frames: list[bytes], kind: int) -> bytes:
    """Head of a laced block: the count, then the sizes of all frames but the last."""
    sizes = [len(f) for f in frames]
    head = bytes([len(frames) - 1])
    if kind == 1:
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif kind == 3:
        head += size_bytes(sizes[0])
        for a, b in zip(sizes, sizes[1:-1], strict=False):
            width = next(w for w in range(1, 9) if abs(b - a) < (1 << 7 * w - 1) - 1)
            head += size_bytes(b - a + (1 << 7 * width - 1) - 1, width)
    return head + b"".join(frames)


def store(payload: bytes) -> bytes:
    """A Matroska file with the payload as one 8-bit PCM track. The lacing kind goes by the block's place and sizes."""
    frames = [payload[i : i + FRAME] for i in range(0, len(payload), FRAME)]
    clusters, cues, at = [], [], 0
    info = element(INFO, number(TIMESTAMP_SCALE, 1_000_000) + element(DURATION, struct.pack(">d", len(payload) * 1000 / RATE)) + element(MUXER, b"ng") + element(WRITER, b"ng"))
    track = number(TRACK_NUMBER, 1) + number(TRACK_UID, 1) + number(TRACK_TYPE, 2) + number(FLAG_LACING, 1) + element(CODEC_ID, b"A_PCM/INT/LIT")
    audio = element(AUDIO, element(SAMPLING, struct.pack(">d", RATE)) + number(CHANNELS, 1) + number(BIT_DEPTH, 8))
    head = info + element(TRACKS, element(TRACK_ENTRY, track + audio))
    at = len(head)
    for c in range(0, len(frames), LACE * BLOCKS):
        start = c * FRAME * 1000 // RATE
        body = [number(TIMESTAMP, start)]
        for b in range(c, min(c + LACE * BLOCKS, len(frames)), LACE):
            own = frames[b : b + LACE]
            even = len(own[-1]) == len(own[0])
            kind = 0 if len(own) == 1 else (2 if even else (1, 3)[b // LACE % 2])
            block = b"\x81" + struct.pack(">hB", b * FRAME * 1000 // RATE - start, 0x80 | kind << 1) + (own[0] if kind == 0 else lace(own, kind))
            body.append(element(SIMPLE_BLOCK, block))
        cluster = element(CLUSTER, b"".join(body))
        cues.append(element(CUE_POINT, number(CUE_TIME, start) + element(CUE_POSITIONS, number(CUE_TRACK, 1) + number(CUE_CLUSTER, at))))
        clusters.append(cluster)
        at += len(cluster)
    ebml = element(EBML, number(EBML_VERSION, 1) + number(EBML_READ_VERSION, 1) + number(EBML_MAX_ID, 4) + number(EBML_MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + number(DOC_VERSION, 4) + number(DOC_READ_VERSION, 2))
    return ebml + element(SEGMENT, head + b"".join(clusters) + element(CUES, b"".join(cues)))


def read_id(data: bytes, at: int, end: int) -> tuple[int, int]:
    first = data[at]
    width = 9 - first.bit_length()
    if not first or width > 4 or at + width > end:
        raise ValueError(f"no element id at byte {at}")
    return int.from_bytes(data[at : at + width], "big"), at + width


def read_size(data: bytes, at: int, end: int) -> tuple[int | None, int]:
    first = data[at] if at < end else 0
    width = 9 - first.bit_length()
    if not first or at + width > end:
        raise ValueError(f"no element size at byte {at}")
    value = int.from_bytes(data[at : at + width], "big") & (1 << 7 * width) - 1
    return (None if value == (1 << 7 * width) - 1 else value), at + width


@dataclass
class Media:
    """Packets as (cluster, track, timestamp in ms, start byte, end byte, lacing, key frame); tracks and cues as read."""

    packets: list[tuple[int, int, int, int, int, int, bool]] = field(default_factory=list)
    tracks: dict[int, dict] = field(default_factory=dict)
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    clusters: list[int] = field(default_factory=list)
    scale: int = 1_000_000
    duration: float = 0.0
    segment: int = 0


_TOP = {CLUSTER, CUES, INFO, TRACKS, SEEK_HEAD}


def elements(data: bytes, at: int, end: int, stop: frozenset[int] | set[int] = frozenset()):
    """(id, start of element, start of body, end of body); an unknown size ends before an id in stop, or at the end."""
    while at < end:
        start = at
        key, at = read_id(data, at, end)
        n, at = read_size(data, at, end)
        if n is None:
            stops = _TOP if key == CLUSTER else stop
            body_end = at
            while body_end < end:
                inner, _ = read_id(data, body_end, end)
                if inner in stops and key != SEGMENT:
                    break
                _, body = read_id(data, body_end, end)
                m, body = read_size(data, body, end)
                body_end = end if m is None else body + m
        else:
            body_end = at + n
        if body_end > end:
            raise ValueError(f"the element at byte {start} is cut short")
        yield key, start, at, body_end
        at = body_end


def _int(data: bytes, a: int, b: int) -> int:
    return int.from_bytes(data[a:b], "big")


def _float(data: bytes, a: int, b: int) -> float:
    return struct.unpack(">d" if b - a == 8 else ">f", data[a:b])[0] if b > a else 0.0


def _block(media: Media, data: bytes, a: int, b: int, base: int, key: bool | None) -> None:
    track, at = read_size(data, a, b)
    offset, flags = struct.unpack_from(">hB", data, at)
    at, kind = at + 3, flags >> 1 & 3
    sizes: list[int] = []
    if kind:
        count, at = data[at] + 1, at + 1
        if kind == 1:
            for _ in range(count - 1):
                n = 0
                while data[at] == 255:
                    n, at = n + 255, at + 1
                n, at = n + data[at], at + 1
                sizes.append(n)
        elif kind == 3 and count > 1:
            n, at = read_size(data, at, b)
            sizes.append(n)
            for _ in range(count - 2):
                before = at
                raw, at = read_size(data, at, b)
                width = at - before
                raw = (1 << 7 * width) - 1 if raw is None else raw
                n += raw - ((1 << 7 * width - 1) - 1)
                sizes.append(n)
        elif kind == 2:
            sizes = [(b - at) // count] * (count - 1)
    sizes.append(b - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError(f"the block at byte {a} has wrong frame sizes")
    # frames of a lace follow one another by the track's frame duration, or by the samples that a PCM frame holds
    own = media.tracks.get(track, {})
    nanos = own.get("frame", 0)
    a_second = own.get("rate", 0.0) * own.get("channels", 1) * own.get("bits", 0) / 8 if own.get("codec", "").startswith("A_PCM") else 0.0
    start, lead = (base + offset) * media.scale, 0
    for i, n in enumerate(sizes):
        later = i * nanos if nanos else int(lead * 1_000_000_000 // a_second) if a_second else 0
        media.packets.append((len(media.clusters) - 1, track, (start + later) // 1_000_000, at, at + n, kind, bool(flags & 0x80) if key is None else key))
        at, lead = at + n, lead + n


def parse(data: bytes) -> Media:
    media, found = Media(), False
    for key, _, a, b in elements(data, 0, len(data)):
        if key == EBML:
            found = any(k == DOC_TYPE and data[x:y] in (b"matroska", b"webm") for k, _, x, y in elements(data, a, b))
        if key != SEGMENT:
            continue
        if not found:
            raise ValueError("not a Matroska file")
        media.segment = a
        for k, start, x, y in elements(data, a, b):
            if k == INFO:
                for kk, _, p, q in elements(data, x, y):
                    if kk == TIMESTAMP_SCALE:
                        media.scale = _int(data, p, q)
                    elif kk == DURATION:
                        media.duration = _float(data, p, q)
            elif k == TRACKS:
                for kk, _, p, q in elements(data, x, y):
                    if kk == TRACK_ENTRY:
                        _track(media, data, p, q)
            elif k == CLUSTER:
                media.clusters.append(start)
                base = 0
                for kk, _, p, q in elements(data, x, y):
                    if kk == TIMESTAMP:
                        base = _int(data, p, q)
                    elif kk == SIMPLE_BLOCK:
                        _block(media, data, p, q, base, None)
                    elif kk == BLOCK_GROUP:
                        inside = list(elements(data, p, q))
                        whole = all(k3 != REFERENCE for k3, *_ in inside)  # a block that refers to no other is a key frame
                        for k3, _, r, s in inside:
                            if k3 == BLOCK:
                                _block(media, data, r, s, base, whole)
            elif k == CUES:
                for kk, _, p, q in elements(data, x, y):
                    if kk == CUE_POINT:
                        _cue(media, data, p, q)
    if not found:
        raise ValueError("not a Matroska file")
    return media


def _track(media: Media, data: bytes, a: int, b: int) -> None:
    own = {"number": 0, "codec": "", "type": 0, "rate": 0.0, "channels": 1, "bits": 0, "frame": 0}
    for key, _, p, q in elements(data, a, b):
        if key == TRACK_NUMBER:
            own["number"] = _int(data, p, q)
        elif key == TRACK_TYPE:
            own["type"] = _int(data, p, q)
        elif key == FRAME_DURATION:
            own["frame"] = _int(data, p, q)
        elif key == CODEC_ID:
            own["codec"] = data[p:q].rstrip(b"\0").decode("ascii", "replace")
        elif key == AUDIO:
            for k, _, r, s in elements(data, p, q):
                if k == SAMPLING:
                    own["rate"] = _float(data, r, s)
                elif k == CHANNELS:
                    own["channels"] = _int(data, r, s)
                elif k == BIT_DEPTH:
                    own["bits"] = _int(data, r, s)
    media.tracks[own["number"]] = own


def _cue(media: Media, data: bytes, a: int, b: int) -> None:
    time = track = cluster = 0
    for key, _, p, q in elements(data, a, b):
        if key == CUE_TIME:
            time = _int(data, p, q)
        elif key == CUE_POSITIONS:
            for k, _, r, s in elements(data, p, q):
                if k == CUE_TRACK:
                    track = _int(data, r, s)
                elif k == CUE_CLUSTER:
                    cluster = _int(data, r, s)
    media.cues.append((time, track, media.segment + cluster))


def payload_of(text: str) -> bytes:
    data = text.encode("utf-8")
    return data + bytes(-len(data) % 64 if data else 64)


def read_back(data: bytes) -> tuple[bytes, str, list[tuple]]:
    """The samples of all packets in order, features of the container and of the signal, and the packets."""
    media = parse(data)
    payload = b"".join([data[p[3] : p[4]] for p in media.packets])
    sample = np.frombuffer(payload, np.uint8)
    level = sample.astype(np.float32) - 128
    share = np.bincount(sample, minlength=256) / max(1, len(sample))
    share = share[share > 0]
    lacings = "/".join(str(sum(p[5] == k for p in media.packets)) for k in range(4))
    sound = all(c[2] in media.clusters for c in media.cues)
    return payload, (
        f"tracks={len(media.tracks)};clusters={len(media.clusters)};packets={len(media.packets)};lacing={lacings};cues={len(media.cues)};cues_sound={int(sound)}"
        f";ms={len(sample) * 1000 // RATE};mean={float(level.mean()) if len(level) else 0:.4f};rms={float(np.sqrt((level * level).mean())) if len(level) else 0:.4f}"
        f";crossings={int((np.diff(level >= 0)).sum())};bits={float(-(share * np.log2(share)).sum()):.4f}"
    ), media.packets


def store_texts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of df as (id_col, n_bytes long, media binary): each whole text as a Matroska file."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = [x.as_py() for x in batch.column(1)]
            sizes = pa.array([len(x.encode("utf-8")) for x in texts], pa.int64())
            return pa.RecordBatch.from_arrays([batch.column(0), sizes, pa.array([store(payload_of(x)) for x in texts], pa.binary())], [id_col, "n_bytes", "media"])

        return step

    kind = df.schema[id_col].dataType.simpleString()
    return arrow_map(df.select(F.col(id_col), text_of(text_col).alias("text")), make, f"`{id_col}` {kind}, n_bytes bigint, media binary")


#: A packet's columns in read_media and packet_table.
PACKET = {"cluster": "int", "track": "int", "timestamp_ms": "bigint", "byte_start": "bigint", "byte_end": "bigint", "lacing": "string", "key_frame": "boolean"}
_READ = ("payload", "feature", "packets", "error")


def _packet_arrays(found: list[list[tuple] | None]) -> pa.ListArray:
    """The packets of each file as list<struct>; None gives null."""
    flat = [p for ps in found for p in ps or ()]
    columns = list(zip(*flat, strict=True)) or [[]] * 7
    kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_())
    lacing = np.array(LACING_NAMES, object)[np.array(columns[5], int)].tolist()
    parts = [pa.array(lacing if n == "lacing" else c, k) for n, c, k in zip(PACKET, columns, kinds, strict=True)]
    ends = np.cumsum([0, *[len(ps or ()) for ps in found]])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.StructArray.from_arrays(parts, list(PACKET)), mask=pa.array([ps is None for ps in found]))


def read_media(df: DataFrame, media_col: str = "media") -> DataFrame:
    """df with payload binary, feature string, packets array<struct> and error string, read from its files."""

    def read(data: bytes | None) -> tuple:
        try:
            return (None, None, None, None) if data is None else (*read_back(data), None)
        except (ValueError, IndexError, struct.error) as e:
            return None, None, None, str(e) or "cut short"

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = list(zip(*[read(m.as_py()) for m in batch.column(names.index(media_col))], strict=True)) or [[]] * 4
            read_columns = [pa.array(found[0], pa.binary()), pa.array(found[1], pa.string()), _packet_arrays(list(found[2])), pa.array(found[3], pa.string())]
            return pa.RecordBatch.from_arrays([*batch.columns, *read_columns], [*names, *_READ])

        return step

    df = df.drop(*_READ)
    names = df.columns
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    packet = ", ".join(f"{n}: {k}" for n, k in PACKET.items())
    return arrow_map(df, make, f"{schema}, payload binary, feature string, packets array<struct<{packet}>>, error string")


def packet_table(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row for each packet: file id, number, cluster, track, timestamp in ms, byte range, lacing, key frame."""
    read = read_media(df.select(id_col, media_col), media_col)
    return read.select(id_col, F.posexplode("packets").alias("packet", "p")).select(id_col, "packet", "p.*")
