"""Matroska files: writing and parsing of EBML elements, clusters, lacing and cues.

The parser walks variable-length elements (known and unknown sizes) and yields one packet for
each laced frame: track, timestamp, place and length in the file, key flag.  All three
kinds of lacing and blocks inside groups are understood.  The writer stores a payload
losslessly as packets of 8-bit samples in one audio track.

Defined cases: null and empty payloads are padded to one packet; truncated or foreign files
give the packets that are whole; equal payloads give equal files.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from keyset.llm.words import id_text

# Element ids of the published format (fixed values).
EBML, EBML_VERSION, EBML_READ_VERSION, EBML_MAX_ID, EBML_MAX_SIZE = 0x1A45DFA3, 0x4286, 0x42F7, 0x42F2, 0x42F3
DOC_TYPE, DOC_TYPE_VERSION, DOC_TYPE_READ_VERSION = 0x4282, 0x4287, 0x4285
SEGMENT, INFO, TIMESTAMP_SCALE, MUXING_APP, WRITING_APP, DURATION = 0x18538067, 0x1549A966, 0x2AD7B1, 0x4D80, 0x5741, 0x4489
TRACKS, TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC_ID, FLAG_LACING = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x9C
AUDIO, SAMPLING_FREQUENCY, CHANNELS, BIT_DEPTH, DEFAULT_DURATION = 0xE1, 0xB5, 0x9F, 0x6264, 0x23E383
CLUSTER, TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, REFERENCE_BLOCK = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1, 0xFB
CUES, CUE_POINT, CUE_TIME, CUE_TRACK_POSITIONS, CUE_TRACK, CUE_CLUSTER_POSITION = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
TOP_LEVEL = {CLUSTER, CUES, INFO, TRACKS, 0x114D9B74, 0x1941A469, 0x1043A770, 0x1254C367}

PACKET, LACED, CLUSTER_BYTES, RATE = 192, 128, 1 << 18, 8000


def number(n: int) -> bytes:
    """Shortest unsigned number."""
    return n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big")


def size_of(n: int, width: int = 0) -> bytes:
    """Variable-length size; the all-ones value of a width is kept for "unknown"."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(eid: int, body: bytes) -> bytes:
    return number(eid) + size_of(len(body)) + body


def lace_sizes(sizes: list[int], kind: int) -> bytes:
    """The sizes of all frames but the last: kind 1 Xiph, 2 fixed, 3 EBML."""
    if kind == 1:
        return b"".join(b"\xff" * (s // 255) + bytes([s % 255]) for s in sizes[:-1])
    if kind == 2:
        return b""
    out = size_of(sizes[0])
    for a, b in zip(sizes, sizes[1:-1], strict=False):
        width = next(w for w in range(1, 9) if abs(b - a) < (1 << 7 * w - 1) - 1)
        out += size_of(b - a + (1 << 7 * width - 1) - 1, width)
    return out


def block(track: int, offset: int, frames: list[bytes], kind: int = 2, key: bool = True, simple: bool = True) -> bytes:
    """One block; several frames are laced."""
    kind = kind if len(frames) > 1 else 0
    head = size_of(track) + struct.pack(">hB", offset, (0x80 if key and simple else 0) | kind << 1)
    laces = bytes([len(frames) - 1]) + lace_sizes([len(f) for f in frames], kind) if kind else b""
    return element(SIMPLE_BLOCK if simple else BLOCK, head + laces + b"".join(frames))


def write(payload: bytes, rate: int = RATE) -> bytes:
    """A file with the payload as 8-bit samples of one track, PACKET bytes a frame."""
    head = element(EBML, b"".join((element(EBML_VERSION, b"\1"), element(EBML_READ_VERSION, b"\1"), element(EBML_MAX_ID, b"\4"), element(EBML_MAX_SIZE, b"\x08"),
                                   element(DOC_TYPE, b"matroska"), element(DOC_TYPE_VERSION, b"\4"), element(DOC_TYPE_READ_VERSION, b"\2"))))
    ms = PACKET * 1000 // rate  # of one frame
    info = element(INFO, element(TIMESTAMP_SCALE, number(1_000_000)) + element(DURATION, struct.pack(">d", len(payload) * 1000 / rate)) + element(MUXING_APP, b"keyset") + element(WRITING_APP, b"keyset"))
    audio = element(AUDIO, element(SAMPLING_FREQUENCY, struct.pack(">d", float(rate))) + element(CHANNELS, b"\1") + element(BIT_DEPTH, b"\x08"))
    tracks = element(TRACKS, element(TRACK_ENTRY, element(TRACK_NUMBER, b"\1") + element(TRACK_UID, b"\1") + element(TRACK_TYPE, b"\2") + element(FLAG_LACING, b"\1")
                                     + element(DEFAULT_DURATION, number(ms * 1_000_000)) + element(CODEC_ID, b"A_PCM/INT/LIT") + audio))
    body, cues = [info, tracks], []
    at, frame = len(info) + len(tracks), 0
    per_cluster = max(LACED, min(CLUSTER_BYTES // PACKET, 32767 // ms) // LACED * LACED)
    count = len(payload) // PACKET
    while frame < count:
        start, parts = frame * ms, [element(TIMESTAMP, number(frame * ms))]
        end = min(count, frame + per_cluster)
        while frame < end:
            n = min(LACED, end - frame)
            parts.append(block(1, frame * ms - start, [payload[(frame + i) * PACKET : (frame + i + 1) * PACKET] for i in range(n)]))
            frame += n
        cluster = element(CLUSTER, b"".join(parts))
        cues.append(element(CUE_POINT, element(CUE_TIME, number(start)) + element(CUE_TRACK_POSITIONS, element(CUE_TRACK, b"\1") + element(CUE_CLUSTER_POSITION, number(at)))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return head + element(SEGMENT, b"".join(body))


def vint(data: bytes, at: int, keep: bool = False) -> tuple[int, int]:
    """(value, width) of a variable-length number; value -1 says unknown size; width 0 says broken."""
    if at >= len(data) or not data[at]:
        return 0, 0
    width = 9 - data[at].bit_length()
    if at + width > len(data):
        return 0, 0
    raw = int.from_bytes(data[at : at + width], "big")
    if keep:
        return raw, width
    value = raw & ((1 << 7 * width) - 1)
    return (-1 if value == (1 << 7 * width) - 1 else value), width


def elements(data: bytes, lo: int, hi: int, inside: int = 0) -> Iterator[tuple[int, int, int]]:
    """(id, start, end of the body) of the elements in a range of the file.

    A body of unknown size ends where an element begins that cannot be its child.
    """
    at = lo
    while at < hi:
        eid, w = vint(data, at, keep=True)
        size, v = vint(data, at + w) if w else (0, 0)
        if not w or not v:
            return
        start = at + w + v
        if size >= 0:
            end = min(hi, start + size)
        elif eid == CLUSTER:
            end = start
            while end < hi:
                child, cw = vint(data, end, keep=True)
                n, cv = vint(data, end + cw) if cw else (0, 0)
                if not cw or not cv or child in TOP_LEVEL:
                    break
                end = min(hi, end + cw + cv + max(n, 0))
        else:
            end = hi
        yield eid, start, end
        at = end


def uint(data: bytes, lo: int, hi: int) -> int:
    return int.from_bytes(data[lo:hi], "big")


def frames_of(data: bytes, lo: int, hi: int) -> tuple[int, int, int, list[tuple[int, int]]] | None:
    """(track, relative time, flags, [(start, length)]) of a block's body."""
    track, w = vint(data, lo)
    if not w or lo + w + 3 > hi:
        return None
    offset, flags = struct.unpack(">hB", data[lo + w : lo + w + 3])
    at, kind = lo + w + 3, flags >> 1 & 3
    if not kind:
        return track, offset, flags, [(at, hi - at)]
    if at >= hi:
        return None
    n, at, sizes = data[at] + 1, at + 1, []
    if kind == 1:
        for _ in range(n - 1):
            s = 0
            while at < hi and data[at] == 255:
                s, at = s + 255, at + 1
            if at >= hi:
                return None
            s, at = s + data[at], at + 1
            sizes.append(s)
    elif kind == 3 and n > 1:
        s, w = vint(data, at)
        if not w:
            return None
        sizes, at = [s], at + w
        for _ in range(n - 2):
            d, w = vint(data, at)
            if not w:
                return None
            s, at = s + d - ((1 << 7 * w - 1) - 1), at + w
            sizes.append(s)
    elif kind == 2:
        sizes = [(hi - at) // n] * (n - 1)
    sizes.append(hi - at - sum(sizes))
    if min(sizes) < 0:
        return None
    out = []
    for s in sizes:
        out.append((at, s))
        at += s
    return track, offset, flags, out


def parse(data: bytes) -> dict:
    """Tracks, cues and the packet table of a file: (track, time in ns, start, length, key, cluster, block)."""
    out = {"scale": 1_000_000, "tracks": {}, "cues": [], "packets": [], "clusters": 0, "blocks": 0}
    for eid, lo, hi in elements(data, 0, len(data)):
        if eid != SEGMENT:
            continue
        for kind, a, b in elements(data, lo, hi, SEGMENT):
            if kind == INFO:
                for e, x, y in elements(data, a, b):
                    if e == TIMESTAMP_SCALE:
                        out["scale"] = uint(data, x, y)
            elif kind == TRACKS:
                for e, x, y in elements(data, a, b):
                    if e == TRACK_ENTRY:
                        own = {k: data[p:q] for k, p, q in elements(data, x, y)}
                        out["tracks"][int.from_bytes(own.get(TRACK_NUMBER, b""), "big")] = {"codec": own.get(CODEC_ID, b"").decode("ascii", "replace"), "type": int.from_bytes(own.get(TRACK_TYPE, b""), "big"), "duration": int.from_bytes(own.get(DEFAULT_DURATION, b""), "big")}
            elif kind == CUES:
                for _, x, y in elements(data, a, b):
                    own = {k: (p, q) for k, p, q in elements(data, x, y)}
                    where = {k: uint(data, p, q) for k, p, q in elements(data, *own.get(CUE_TRACK_POSITIONS, (x, x)))}
                    out["cues"].append((uint(data, *own.get(CUE_TIME, (x, x))), where.get(CUE_TRACK, 0), lo + where.get(CUE_CLUSTER_POSITION, 0)))
            elif kind == CLUSTER:
                out["clusters"] += 1
                base = 0
                for e, x, y in elements(data, a, b):
                    key = True
                    if e == TIMESTAMP:
                        base = uint(data, x, y)
                        continue
                    if e == BLOCK_GROUP:
                        own = {k: (p, q) for k, p, q in elements(data, x, y)}
                        key = REFERENCE_BLOCK not in own
                        got = frames_of(data, *own[BLOCK]) if BLOCK in own else None
                    elif e == SIMPLE_BLOCK:
                        got = frames_of(data, x, y)
                        key = bool(got and got[2] & 0x80)
                    else:
                        continue
                    if got is None:
                        continue
                    out["blocks"] += 1
                    track, offset, _, frames = got
                    step = out["tracks"].get(track, {}).get("duration", 0)
                    first = (base + offset) * out["scale"]
                    out["packets"] += [(track, first + i * step, p, n, key, out["clusters"] - 1, out["blocks"] - 1) for i, (p, n) in enumerate(frames)]
    return out


def read(data: bytes, track: int = 1) -> tuple[bytes, dict]:
    """The bytes of one track's packets in time order, and what was parsed."""
    made = parse(data)
    return b"".join(data[p : p + n] for t, _, p, n, *_ in sorted(made["packets"], key=lambda x: (x[1], x[2])) if t == track), made


def padded(text: str) -> bytes:
    raw = text.encode("utf-8", "surrogatepass")
    return raw + b" " * (max(1, -(-len(raw) // PACKET)) * PACKET - len(raw))


def features(samples: bytes, made: dict) -> str:
    """Counts, length and a few statistics of the samples, as one text."""
    a = np.frombuffer(samples, np.uint8)
    total, squares, turns = 0, 0, 0
    for k in range(0, len(a), 1 << 20):
        part = a[k : k + (1 << 20) + 1]
        own = part[: 1 << 20].astype(np.int64)
        total, squares = total + int(own.sum()), squares + int((own * own).sum())
        turns += int(((part[1:] >= 128) != (part[:-1] >= 128)).sum())
    n = max(1, len(a))
    return f"packets={len(made['packets'])};blocks={made['blocks']};clusters={made['clusters']};cues={len(made['cues'])};mean={total / n:.4f};rms={(squares / n) ** 0.5:.4f};turns={turns}"


def media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, media binary): a file for every whole text."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for k in range(0, len(f), 64):
                part = f.iloc[k : k + 64]
                yield pd.DataFrame({id_col: part[id_col], "media": [write(padded(t)) for t in part[text_col]]})

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, media binary")


def packets(files: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """The packet table of a column of files."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = ["track", "time_ns", "start", "length", "key", "cluster", "block"]
        for f in frames:
            for doc, data in zip(f[id_col], f[media_col], strict=True):
                out = pd.DataFrame(parse(bytes(data or b""))["packets"], columns=names)
                out.insert(0, id_col, doc)
                out.insert(1, "packet", np.arange(len(out)))
                yield out

    return files.select(id_col, media_col).mapInPandas(run, f"{id_col} long, packet long, track long, time_ns long, start long, length long, key boolean, cluster long, block long")


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each text stored as media, read back from the stored bytes, and described."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
        for f in frames:
            rows = []
            for t in f[text_col]:
                stored = write(padded(t))
                back, made = read(stored)
                rows.append((len(t.encode("utf-8", "surrogatepass")), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), features(back, made)))
            out = pd.DataFrame(rows, columns=names)
            out.insert(0, id_col, f[id_col].to_numpy())
            yield out

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
