"""Media columns in Matroska (operator 4): an EBML writer, a reader to packet tables, and features of the samples.

`mux` stores bytes as 8-bit PCM frames of 192 samples: header, segment information, one track, clusters of
SimpleBlocks, and cues that give each cluster's time and place. `packets` parses any such file: variable-length ids and
sizes (also unknown sizes of segments and clusters), SimpleBlocks and BlockGroups, and no, Xiph, fixed-size and EBML
lacing; each packet has track, timestamp, and byte range. `cues` reads the index.

Edge cases: a null or empty text is one frame of blanks; equal texts give equal files (no dates, no random ids);
texts of any length are stored whole; repeated rows give repeated rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .common import per_text, table

FRAME = 192
RATE = 8000
LACED = 32  # frames in a block
BLOCKS = 16  # blocks in a cluster

# Element ids of the container format.
EBML, VERSION, READ_VERSION, MAX_ID, MAX_SIZE, DOC_TYPE, DOC_VERSION, DOC_READ = 0x1A45DFA3, 0x4286, 0x42F7, 0x42F2, 0x42F3, 0x4282, 0x4287, 0x4285
SEGMENT, INFO, SCALE, MUXER, WRITER, DURATION = 0x18538067, 0x1549A966, 0x2AD7B1, 0x4D80, 0x5741, 0x4489
TRACKS, TRACK, NUMBER, UID, KIND, LACING, CODEC, AUDIO, FREQUENCY, CHANNELS, DEPTH = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x9C, 0x86, 0xE1, 0xB5, 0x9F, 0x6264
CLUSTER, TIME, SIMPLE, GROUP, BLOCK = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1
CUES, CUE, CUE_TIME, CUE_POSITIONS, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
PARENTS = {SEGMENT, CLUSTER, GROUP, CUES, CUE, CUE_POSITIONS, TRACKS, TRACK, INFO, AUDIO}


def vint(n: int, width: int = 0) -> bytes:
    """A size: the first set bit gives the width; all ones are reserved for unknown."""
    w = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * w).to_bytes(w, "big")


def element(id_: int, body: bytes) -> bytes:
    return id_.to_bytes((id_.bit_length() + 7) // 8, "big") + vint(len(body)) + body


def number(id_: int, n: int) -> bytes:
    return element(id_, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


_HEAD = element(EBML, number(VERSION, 1) + number(READ_VERSION, 1) + number(MAX_ID, 4) + number(MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + number(DOC_VERSION, 4) + number(DOC_READ, 2))
_TRACKS = element(TRACKS, element(TRACK, number(NUMBER, 1) + number(UID, 1) + number(KIND, 2) + number(LACING, 1) + element(CODEC, b"A_PCM/INT/LIT") + element(AUDIO, element(FREQUENCY, struct.pack(">d", RATE)) + number(CHANNELS, 1) + number(DEPTH, 8))))


def mux(payload: bytes, frame: int = FRAME) -> bytes:
    """A file of the payload, whose length is a multiple of the frame; a tick is a millisecond (24 a frame)."""
    tick = frame * 1000 // RATE
    frames = len(payload) // frame
    info = element(INFO, number(SCALE, 1_000_000) + element(DURATION, struct.pack(">d", frames * tick)) + element(MUXER, b"corpus") + element(WRITER, b"corpus"))
    body, index = [info, _TRACKS], []
    at = len(info) + len(_TRACKS)
    for c in range(0, frames, LACED * BLOCKS):
        blocks = [number(TIME, c * tick)]
        for b in range(c, min(c + LACED * BLOCKS, frames), LACED):
            n = min(LACED, frames - b)
            head = vint(1) + struct.pack(">h", (b - c) * tick) + (b"\x80" if n == 1 else b"\x84" + bytes([n - 1]))
            blocks.append(element(SIMPLE, head + payload[b * frame : (b + n) * frame]))
        cluster = element(CLUSTER, b"".join(blocks))
        index.append(element(CUE, number(CUE_TIME, c * tick) + element(CUE_POSITIONS, number(CUE_TRACK, 1) + number(CUE_CLUSTER, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(index)))
    return _HEAD + element(SEGMENT, b"".join(body))


def _vint(data: bytes, at: int, marker: bool) -> tuple[int, int]:
    first = data[at]
    if not first:
        raise ValueError(f"no variable-length integer at {at}")
    w = 9 - first.bit_length()
    n = int.from_bytes(data[at : at + w], "big")
    if not marker:
        n &= (1 << 7 * w) - 1
        n = -1 if n == (1 << 7 * w) - 1 else n
    return n, at + w


def elements(data: bytes, at: int = 0, end: int | None = None):
    """(id, first byte of the body, end of the body), depth first; parents come before their children."""
    end = len(data) if end is None else end
    while at < end:
        id_, at = _vint(data, at, True)
        size, at = _vint(data, at, False)
        stop = end if size < 0 else at + size
        if stop > end:
            raise ValueError(f"element {id_:#x} ends at {stop}, after {end}")
        yield id_, at, stop
        if id_ in PARENTS:
            yield from elements(data, at, stop)
        at = stop


def lace(data: bytes, at: int, end: int) -> tuple[int, int, int, list[tuple[int, int]]]:
    """(track, relative time, flags, byte ranges of the frames) of a block."""
    track, at = _vint(data, at, False)
    time, flags = struct.unpack_from(">hB", data, at)
    at += 3
    kind = flags >> 1 & 3
    if not kind:
        return track, time, flags, [(at, end)]
    n = data[at] + 1
    at += 1
    if kind == 2:
        each = (end - at) // n
        sizes = [each] * n
    elif kind == 1:
        sizes = []
        for _ in range(n - 1):
            s = 0
            while data[at] == 255:
                s, at = s + 255, at + 1
            sizes.append(s + data[at])
            at += 1
        sizes.append(end - at - sum(sizes))
    else:
        sizes, before = [], 0
        for i in range(n - 1):
            first = at
            v, at = _vint(data, at, False)
            before = v if i == 0 else before + v - ((1 << 7 * (at - first) - 1) - 1)
            sizes.append(before)
        sizes.append(end - at - sum(sizes))
    out = []
    for s in sizes:
        out.append((at, at + s))
        at += s
    return track, time, flags, out


def packets(data: bytes) -> list[tuple[int, int, int, int, bool]]:
    """(track, timestamp of its block, first byte, end, key) of each packet in file order."""
    out, base = [], 0
    for id_, a, b in elements(data):
        if id_ == TIME:
            base = int.from_bytes(data[a:b], "big")
        elif id_ in (SIMPLE, BLOCK):
            track, time, flags, ranges = lace(data, a, b)
            out += [(track, base + time, x, y, id_ == SIMPLE and flags >= 128) for x, y in ranges]
    return out


def cues(data: bytes) -> list[tuple[int, int, int]]:
    """(time, track, first byte of the cluster in the file)."""
    out, start, time, track = [], 0, 0, 0
    for id_, a, b in elements(data):
        if id_ == SEGMENT:
            start = a
        elif id_ == CUE_TIME:
            time = int.from_bytes(data[a:b], "big")
        elif id_ == CUE_TRACK:
            track = int.from_bytes(data[a:b], "big")
        elif id_ == CUE_CLUSTER:
            out.append((time, track, start + int.from_bytes(data[a:b], "big")))
    return out


def payload_of(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b" " * (-len(raw) % FRAME or (0 if raw else FRAME))


def feature(samples: np.ndarray, n_packets: int) -> str:
    """Packets, mean level, energy around the middle, crossings of it, and 8 spectral bands of the mean frame."""
    x = samples.astype(np.float64) - 128
    bands = np.abs(np.fft.rfft(x.reshape(-1, FRAME).mean(0)))[1:97].reshape(8, 12).mean(1)
    crossings = int(np.count_nonzero((samples[1:] >= 128) != (samples[:-1] >= 128)))
    return f"{n_packets};{x.mean():.4f};{(x * x).mean():.3f};{crossings};" + ",".join(f"{v:.2f}" for v in bands)


def media_columns(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media BINARY: the stored files."""

    def run(texts):
        return [[len(t.encode("utf-8", "surrogatepass")) for t in texts], [mux(payload_of(t)) for t in texts]]

    return per_text(docs.select("doc_id", "text"), run, "n_bytes bigint, media binary")


def describe(media: DataFrame) -> DataFrame:
    """What the stored files hold, read from their packets."""

    def run(files):
        rows = []
        for data in files:
            table_ = packets(data)
            back = b"".join([data[a:b] for _, _, a, b, _ in table_])
            rows.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(data), hashlib.sha256(data).hexdigest(), feature(np.frombuffer(back, np.uint8), len(table_))))
        return [list(x) for x in zip(*rows)]

    return per_text(media, run, "payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string", "media")


def op4_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return describe(media_columns(table(spark, sf_dir, "documents")))
