"""Matroska columns: texts stored as 8-bit PCM tracks, and containers parsed into packet tables."""

from __future__ import annotations

import hashlib
import struct
import zlib
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, utf8

#: Fixed values of the format: element ids.
EBML, SEGMENT, INFO, TRACKS, TRACK, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0xAE, 0x1F43B675, 0x1C53BB6B
SCALE, NUMBER, UID, KIND, CODEC, AUDIO, RATE, CHANNELS, DEPTH = 0x2AD7B1, 0xD7, 0x73C5, 0x83, 0x86, 0xE1, 0xB5, 0x9F, 0x6264
TIMESTAMP, SIMPLE, GROUP, BLOCK, CUE, CUE_TIME, CUE_PLACES, CUE_TRACK, CUE_AT = 0xE7, 0xA3, 0xA0, 0xA1, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
DOCTYPE, DOCVERSION, DOCREADVERSION = 0x4282, 0x4287, 0x4285
MASTERS = {SEGMENT, INFO, TRACKS, TRACK, AUDIO, CLUSTER, GROUP, CUES, CUE, CUE_PLACES, EBML}
#: What begins a file or its segment, and the parts of a segment (seek head, chapters, attachments and tags besides the above).
HEADS, PARTS = {EBML, SEGMENT}, {0x114D9B74, INFO, TRACKS, CLUSTER, CUES, 0x1043A770, 0x1941A469, 0x1254C367}
#: Ours: samples a second, samples of a frame, frames of a laced block, blocks of a cluster.
HZ, FRAME, LACED, BLOCKS = 8000, 512, 8, 16
PAD = 64


class Packet(NamedTuple):
    track: int
    timestamp: int  # nanoseconds
    offset: int
    size: int
    keyframe: bool
    lacing: str


def size_of(n: int, width: int = 0) -> bytes:
    """A variable-length size: as short as it can be, or of a given width."""
    w = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * w).to_bytes(w, "big")


def element(key: int, body: bytes) -> bytes:
    return key.to_bytes((key.bit_length() + 7) // 8, "big") + size_of(len(body)) + body


def number(key: int, value: int) -> bytes:
    return element(key, value.to_bytes(max(1, (value.bit_length() + 7) // 8), "big"))


def block(track: int, delta: int, frames: list[bytes]) -> bytes:
    """A simple block; equal frames use fixed lacing, others EBML or, with large differences, Xiph lacing."""
    flags, lace = 0x80, b""
    sizes = [len(x) for x in frames]
    if len(frames) > 1:
        if len(set(sizes)) == 1:
            flags |= 0x04
            lace = bytes([len(frames) - 1])
        elif max(sizes) - min(sizes) < 256:
            flags |= 0x06
            lace = bytes([len(frames) - 1]) + size_of(sizes[0])
            for a, b in zip(sizes, sizes[1:-1], strict=False):
                w = 1 if abs(b - a) < 63 else 2
                lace += size_of(b - a + (1 << 7 * w - 1) - 1, w)
        else:
            flags |= 0x02
            lace = bytes([len(frames) - 1]) + b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    return element(SIMPLE, size_of(track) + struct.pack(">hB", delta, flags) + lace + b"".join(frames))


def mux(payload: bytes) -> bytes:
    """A container with one track of 8-bit samples: the payload's bytes."""
    head = element(EBML, element(DOCTYPE, b"matroska") + number(DOCVERSION, 4) + number(DOCREADVERSION, 2))
    info = element(INFO, number(SCALE, 1_000_000))
    audio = element(AUDIO, element(RATE, struct.pack(">d", HZ)) + number(CHANNELS, 1) + number(DEPTH, 8))
    tracks = element(TRACKS, element(TRACK, number(NUMBER, 1) + number(UID, 1) + number(KIND, 2) + element(CODEC, b"A_PCM/INT/LIT") + audio))
    parts, cues, at = [info, tracks], [], len(info) + len(tracks)
    per_block, per_cluster = FRAME * LACED, FRAME * LACED * BLOCKS
    for lo in range(0, len(payload), per_cluster):
        t = lo * 1000 // HZ
        body = [number(TIMESTAMP, t)]
        for b in range(lo, min(lo + per_cluster, len(payload)), per_block):
            frames = [payload[i : i + FRAME] for i in range(b, min(b + per_block, len(payload)), FRAME)]
            body.append(block(1, b * 1000 // HZ - t, frames))
        cluster = element(CLUSTER, b"".join(body))
        cues.append(element(CUE, number(CUE_TIME, t) + element(CUE_PLACES, number(CUE_TRACK, 1) + number(CUE_AT, at))))
        at += len(cluster)
        parts.append(cluster)
    parts.append(element(CUES, b"".join(cues)))
    return head + element(SEGMENT, b"".join(parts))


def vint(data: bytes, at: int, keep: bool = False) -> tuple[int, int, bool]:
    """(value, next place, unknown size) of a variable-length number; keep leaves the marker, as in element ids."""
    if at >= len(data) or not data[at]:
        raise ValueError(f"no variable-length number at byte {at}")
    w = 9 - data[at].bit_length()
    raw = int.from_bytes(data[at : at + w], "big")
    if at + w > len(data):
        raise ValueError("the data ends in a number")
    full = (1 << 7 * w) - 1
    return (raw, at + w, False) if keep else (raw & full, at + w, raw & full == full)


def walk(data: bytes, at: int = 0, end: int | None = None):
    """Yield (id, body start, body end, depth) of the elements, masters before what they hold.

    A master of unknown size, as live recordings have, ends where an element begins that it cannot hold: a cluster at
    the next part of the segment, a segment at the next file header. Its body end is yielded as its parent's.
    """
    end = len(data) if end is None else end
    parents: list[tuple[int, int, bool]] = []  # (id, body end, whether that is not known)
    while at < end:
        while parents and at >= parents[-1][1]:
            parents.pop()
        key, at, _ = vint(data, at, True)
        while parents and parents[-1][2] and (key in HEADS or key in PARTS and parents[-1][0] != SEGMENT):
            parents.pop()
        size, at, unknown = vint(data, at)
        within = parents[-1][1] if parents else end
        stop = within if unknown else at + size
        if stop > within:
            raise ValueError(f"element {key:x} runs over its parent")
        yield key, at, stop, len(parents)
        if key in MASTERS:
            parents.append((key, stop, unknown))
        else:
            at = stop


def frames(data: bytes, at: int, stop: int) -> tuple[int, int, int, list[tuple[int, int]]]:
    """(track, time delta, flags, (offset, size) of each frame) of a block's body."""
    track, at, _ = vint(data, at)
    delta, flags = struct.unpack_from(">hB", data, at)
    at += 3
    mode = flags >> 1 & 3
    if not mode:
        return track, delta, flags, [(at, stop - at)]
    n, at = data[at] + 1, at + 1
    sizes: list[int] = []
    if mode == 1:
        for _ in range(n - 1):
            size = 0
            while data[at] == 255:
                size, at = size + 255, at + 1
            sizes.append(size + data[at])
            at += 1
    elif mode == 3 and n > 1:
        first, at, _ = vint(data, at)
        sizes.append(first)
        for _ in range(n - 2):
            before = at
            raw, at, _ = vint(data, at)
            sizes.append(sizes[-1] + raw - (1 << 7 * (at - before) - 1) + 1)
    if mode == 2:
        if (stop - at) % n:
            raise ValueError("fixed lacing of unequal frames")
        sizes = [(stop - at) // n] * n
    else:
        sizes.append(stop - at - sum(sizes))
    out = []
    for s in sizes:
        if s < 0 or at + s > stop:
            raise ValueError("lacing runs over its block")
        out.append((at, s))
        at += s
    return track, delta, flags, out


def packets(data: bytes) -> tuple[list[Packet], dict[int, dict], list[tuple[int, int, int]]]:
    """(packets in file order, tracks by number, cues as (nanoseconds, track, byte of the cluster))."""
    out: list[Packet] = []
    tracks: dict[int, dict] = {}
    cues: list[tuple[int, int, int]] = []
    scale, base, time, place, track, now = 1_000_000, 0, 0, 0, 0, {}
    as_int = lambda a, b: int.from_bytes(data[a:b], "big")
    for key, a, b, _ in walk(data):
        if key == SEGMENT:
            base = a
        elif key == SCALE:
            scale = as_int(a, b)
        elif key == TRACK:
            now = {}
        elif key == NUMBER:
            tracks[as_int(a, b)] = now
        elif key == CODEC:
            now["codec"] = data[a:b].decode()
        elif key == RATE:
            now["rate"] = struct.unpack(">d" if b - a == 8 else ">f", data[a:b])[0]
        elif key in (CHANNELS, DEPTH):
            now["channels" if key == CHANNELS else "depth"] = as_int(a, b)
        elif key in (TIMESTAMP, CUE_TIME):
            time = as_int(a, b)
        elif key == CUE_TRACK:
            track = as_int(a, b)
        elif key == CUE_AT:
            cues.append((time * scale, track, base + as_int(a, b)))
        elif key in (SIMPLE, BLOCK):
            n, delta, flags, found = frames(data, a, b)
            rate, t = tracks.get(n, {}).get("rate"), (time + delta) * scale
            lacing = ("none", "xiph", "fixed", "ebml")[flags >> 1 & 3]
            for at, size in found:
                out.append(Packet(n, t, at, size, key == SIMPLE and bool(flags & 0x80), lacing))
                if rate and len(found) > 1:
                    t += int(size * 1e9 / rate)
    return out, tracks, cues


def demux(data: bytes, track: int = 1) -> bytes:
    """A track's frames, in file order."""
    return b"".join([data[p.offset : p.offset + p.size] for p in packets(data)[0] if p.track == track])


def padded(raw: bytes) -> bytes:
    return raw + bytes(max(PAD, -(-len(raw) // PAD) * PAD) - len(raw))


def features(samples: bytes, found: list[Packet]) -> str:
    """Integers only, so equal samples give equal text: packets, clusters' span, mean, power, crossings, sixteen bins."""
    x = np.frombuffer(samples, np.uint8).astype(np.int64) - 128
    bins = np.bincount((x + 128) >> 4, minlength=16)
    crossings = int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))
    return f"p{len(found)};t{found[-1].timestamp if found else 0};m{int(x.sum()) * 1000 // len(x)};e{int((x * x).sum()) // len(x)};z{crossings};b{','.join(map(str, bins.tolist()))}"


def media_column(df: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id_col, n_bytes, media): every whole text as UTF-8 bytes (null: empty), padded with zeros, in a container.

    Repeated rows give repeated results, an empty table gives none; no other columns are read, so their names cannot clash.
    """
    schema = pa.schema([(id_col, pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                raw = [utf8(t) for t in part.column(1).to_pylist()]
                yield batch({id_col: part.column(0), "n_bytes": [len(x) for x in raw], "media": [mux(padded(x)) for x in raw]}, schema)

    return df.select(F.col(id_col).cast("long"), F.col(text)).mapInArrow(run, f"`{id_col}` long, n_bytes long, media binary")


def packet_table(df: DataFrame, id_col: str = "doc_id", media: str = "media") -> DataFrame:
    """A row for each packet: id_col, packet, track, timestamp_ns, byte_offset, byte_size, keyframe, lacing, codec.

    Null media have none; null or repeated ids stay as they are. Only the two columns are read.
    """
    schema = pa.schema([(id_col, pa.int64()), ("packet", pa.int32()), ("track", pa.int32()), ("timestamp_ns", pa.int64()), ("byte_offset", pa.int64()), ("byte_size", pa.int64()), ("keyframe", pa.bool_()), ("lacing", pa.string()), ("codec", pa.string())])

    def run(batches):
        for b in batches:
            for key, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if (raw := data.as_py()) is None:
                    continue
                found, tracks, _ = packets(raw)
                for lo in range(0, len(found), 50_000):
                    rows = [(key, lo + i, *p, tracks.get(p.track, {}).get("codec")) for i, p in enumerate(found[lo : lo + 50_000])]
                    yield batch(dict(zip(schema.names, zip(*rows, strict=True), strict=True)), schema)

    return df.select(F.col(id_col).cast("long"), F.col(media)).mapInArrow(run, f"`{id_col}` long, packet int, track int, timestamp_ns long, byte_offset long, byte_size long, keyframe boolean, lacing string, codec string")


def media_features(df: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id_col, n_bytes, media) -> sizes, digests and features of what the stored bytes hold, a row for each row; null media have nulls."""
    schema = pa.schema([(id_col, pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string()), ("n_packets", pa.int64())])

    def run(batches):
        for b in batches:
            rows = []
            for key, n, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                media = data.as_py()
                if media is None:
                    rows.append((key, n, *[None] * 7))
                    continue
                found, _, _ = packets(media)
                back = b"".join([media[p.offset : p.offset + p.size] for p in found if p.track == 1])
                rows.append((key, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-PAD:]), len(media), hashlib.sha256(media).hexdigest(), features(back, found), len(found)))
            if rows:
                yield batch(dict(zip(schema.names, zip(*rows, strict=True), strict=True)), schema)

    return df.select(id_col, "n_bytes", "media").mapInArrow(run, f"`{id_col}` long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_packets long")


def op6_matroska(spark, sf_dir: str) -> DataFrame:
    """Every document through a container."""
    return media_features(media_column(spark.read.parquet(f"{sf_dir}/documents.parquet")))
