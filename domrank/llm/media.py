"""Media columns: ISO media containers written losslessly, and read without decoding payloads.

A payload is stored as uncompressed 8-bit video: frames of 8 x 8 pixels of three bytes, 192 bytes a sample, a sync sample
every `KEY_EVERY` frames. `boxes` walks nested boxes (32-bit, 64-bit and to-the-end sizes); `track_tables` decodes
stsd, mdhd, stts, stss, stsc, stsz and stco or co64, and the runs of fragments (trex, tfhd, trun), from which
`media_columns` gives codec, duration and the byte ranges of keyframes, of each track and of the main one (the first video
track, else the first). Only headers and tables are read; sample bytes are touched only when a caller asks for them.

Defined results: null text is empty and stores one frame of blanks; a file that can't be read (a box that claims more than its
parent holds, boxes nested deeper than `MAX_DEPTH`, a missing or contradictory table, no track, null) raises ValueError in
the parser and gives null columns in `media_columns`; equal texts give equal bytes; repeated rows give repeated results;
a text of any length up to Spark's 2 GB a value is one file; extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import narrowed

FRAME = 192
SIDE = 8
RATE = 25
KEY_EVERY = 12
CHUNK_FRAMES = 64
MAX_DEPTH = 32
NOT_SYNC = 0x10000
HOLDERS = frozenset((b"moov", b"trak", b"edts", b"mdia", b"minf", b"dinf", b"stbl", b"mvex", b"moof", b"traf", b"udta"))
_UNITY = struct.pack(">9I", 0x10000, 0, 0, 0, 0x10000, 0, 0, 0, 0x40000000)


def padded(text: str | None, unit: int = FRAME) -> tuple[bytes, int]:
    """The UTF-8 bytes with blanks up to a positive multiple of `unit`, and their length without them."""
    data = (text or "").encode()
    return data + b" " * (max(1, -(-len(data) // unit)) * unit - len(data)), len(data)


def _box(kind: bytes, *parts: bytes) -> bytes:
    body = b"".join(parts)
    return struct.pack(">I4s", len(body) + 8, kind) + body


def _full(kind: bytes, flags: int, *parts: bytes) -> bytes:
    return _box(kind, struct.pack(">I", flags), *parts)


def container(payload: bytes) -> bytes:
    """An ISO media file of one raw video track with `payload` as its samples."""
    frames = len(payload) // FRAME
    if frames * FRAME != len(payload) or not frames:
        raise ValueError("a payload is a positive number of whole frames")
    keys = np.arange(1, frames + 1, KEY_EVERY, dtype=">u4")
    chunks, last = -(-frames // CHUNK_FRAMES), frames % CHUNK_FRAMES
    runs = [(1, min(frames, CHUNK_FRAMES), 1)] + ([(chunks, last, 1)] if last and chunks > 1 else [])
    entry = _box(b"raw ", b"\0" * 6, struct.pack(">H16xHHIIIH32sHh", 1, SIDE, SIDE, 0x480000, 0x480000, 0, 1, b"", 24, -1))
    ftyp = _box(b"ftyp", b"isom", struct.pack(">I", 0x200), b"isomqt  ")

    def moov(base: int, wide: bool) -> bytes:
        offsets = base + np.arange(chunks, dtype=np.uint64) * np.uint64(CHUNK_FRAMES * FRAME)
        places = _full(b"co64", 0, struct.pack(">I", chunks), offsets.astype(">u8").tobytes()) if wide else _full(b"stco", 0, struct.pack(">I", chunks), offsets.astype(">u4").tobytes())
        table = _box(
            b"stbl", _full(b"stsd", 0, struct.pack(">I", 1), entry), _full(b"stts", 0, struct.pack(">III", 1, frames, 1)), _full(b"stss", 0, struct.pack(">I", len(keys)), keys.tobytes()),
            _full(b"stsc", 0, struct.pack(">I", len(runs)), *(struct.pack(">III", *r) for r in runs)), _full(b"stsz", 0, struct.pack(">II", FRAME, frames)), places,
        )
        media = _box(b"minf", _full(b"vmhd", 1, b"\0" * 8), _box(b"dinf", _full(b"dref", 0, struct.pack(">I", 1), _full(b"url ", 1))), table)
        mdia = _box(b"mdia", _full(b"mdhd", 0, struct.pack(">IIIIHH", 0, 0, RATE, frames, 0x55C4, 0)), _full(b"hdlr", 0, struct.pack(">I4s12x", 0, b"vide"), b"frames\0"), media)
        trak = _box(b"trak", _full(b"tkhd", 7, struct.pack(">IIIII8xHHHH", 0, 0, 1, 0, frames, 0, 0, 0, 0), _UNITY, struct.pack(">II", SIDE << 16, SIDE << 16)), mdia)
        return _box(b"moov", _full(b"mvhd", 0, struct.pack(">IIIIIH10x", 0, 0, RATE, frames, 0x10000, 0x100), _UNITY, b"\0" * 24, struct.pack(">I", 2)), trak)

    head = len(payload) + 8 >= 1 << 32
    wide = len(payload) + 65536 + 16 * chunks >= 1 << 32
    base = len(ftyp) + len(moov(0, wide)) + (16 if head else 8)
    mdat = struct.pack(">I4sQ", 1, b"mdat", len(payload) + 16) if head else struct.pack(">I4s", len(payload) + 8, b"mdat")
    return b"".join((ftyp, moov(base, wide), mdat, payload))


def boxes(data) -> Iterator[tuple[tuple[bytes, ...], int, int, int]]:
    """(path of kinds, box start, body start, end) of each box, holders before what they hold."""
    stack: list[tuple[int, int, tuple[bytes, ...]]] = [(0, len(data), ())]
    while stack:
        start, end, path = stack.pop()
        if start >= end:
            continue
        if end - start < 8:
            raise ValueError("a box header is cut short")
        size, kind = struct.unpack_from(">I4s", data, start)
        body = start + 8
        if size == 1:
            if end - start < 16:
                raise ValueError("a box header is cut short")
            (size,) = struct.unpack_from(">Q", data, body)
            body += 8
        elif size == 0:
            size = end - start
        if size < body - start or start + size > end:
            raise ValueError("a box doesn't fit its parent")
        here = (*path, kind)
        yield here, start, body, start + size
        stack.append((start + size, end, path))
        if kind in HOLDERS:
            if len(here) >= MAX_DEPTH:
                raise ValueError("boxes nest too deeply")
            stack.append((body, start + size, here))


def _numbers(data, at: int, count: int, kind: str, end: int) -> np.ndarray:
    if at + count * np.dtype(kind).itemsize > end:
        raise ValueError("a table is cut short")
    return np.frombuffer(data, kind, count, at).astype(np.int64)


def _fields(data, at: int, end: int, flags: int, masks: tuple[tuple[int, str], ...]) -> dict[int, int]:
    """The optional fields whose flags are set, in their order."""
    out = {}
    for mask, kind in masks:
        if flags & mask:
            if at + struct.calcsize(kind) > end:
                raise ValueError("a fragment header is cut short")
            (out[mask],) = struct.unpack_from(kind, data, at)
            at += struct.calcsize(kind)
    out[0] = at
    return out


def _same(n: int, size: int, most: int) -> np.ndarray:
    """n samples of one size, no more than the file has bytes for."""
    if n * max(size, 1) > most:
        raise ValueError("more samples than the file holds")
    return np.full(n, size, np.int64)


class _Fragments:
    """Runs of samples of movie fragments, by track id."""

    def __init__(self):
        self.defaults: dict[int, tuple[int, int, int]] = {}
        self.runs: dict[int, list[tuple[np.ndarray, ...]]] = {}
        self.moof = self.after = 0

    def header(self, data, a: int, b: int) -> None:
        flags, self.track = struct.unpack_from(">II", data, a)
        got = _fields(data, a + 8, b, flags, ((0x1, ">Q"), (0x2, ">I"), (0x8, ">I"), (0x10, ">I"), (0x20, ">I")))
        known = self.defaults.get(self.track, (0, 0, 0))
        self.own = tuple(got.get(m, k) for m, k in zip((0x8, 0x10, 0x20), known, strict=True))
        self.base = got.get(0x1, self.moof)
        self.after = self.base

    def run(self, data, a: int, b: int) -> None:
        flags, n = struct.unpack_from(">II", data, a)
        got = _fields(data, a + 8, b, flags, ((0x1, ">i"), (0x4, ">I")))
        columns = [m for m in (0x100, 0x200, 0x400, 0x800) if flags & m]
        table = _numbers(data, got[0], n * len(columns), ">u4", b).reshape(n, len(columns)) if columns else None
        column = lambda mask, default: table[:, columns.index(mask)] if mask in columns else _same(n, default, max(len(data), n * default))
        sizes = column(0x200, self.own[1]) if 0x200 in columns else _same(n, self.own[1], len(data))
        marks = column(0x400, self.own[2]).copy()
        if 0x4 in got and n:
            marks[0] = got[0x4]
        start = self.base + got[0x1] if 0x1 in got else self.after
        ends = start + np.cumsum(sizes)
        self.after = int(ends[-1]) if n else start
        self.runs.setdefault(self.track, []).append((ends - sizes, sizes, column(0x100, self.own[0]), (marks & NOT_SYNC) == 0))


def track_tables(data) -> list[dict]:
    """For each track: codec, handler, timescale, duration, sample sizes, offsets and durations, and its sync samples."""
    tracks, fragments = [], _Fragments()
    for path, start, a, b in boxes(data):
        kind = path[-1]
        if kind == b"trak":
            tracks.append({})
        elif kind == b"moof":
            fragments.moof = start
        elif kind == b"tfhd":
            fragments.header(data, a, b)
        elif kind == b"trun" and hasattr(fragments, "track"):
            fragments.run(data, a, b)
        elif kind == b"trex":
            track, _, *defaults = struct.unpack_from(">5I", data, a + 4)
            fragments.defaults[track] = tuple(defaults)
        if path[:2] != (b"moov", b"trak"):
            continue
        t = tracks[-1]
        if kind == b"tkhd":
            (t["id"],) = struct.unpack_from(">I", data, a + (20 if data[a] else 12))
        elif kind == b"mdhd":
            t["timescale"], t["duration"] = struct.unpack_from(">IQ", data, a + 20) if data[a] else struct.unpack_from(">II", data, a + 12)
        elif kind == b"hdlr":
            t["handler"] = bytes(data[a + 8 : a + 12]).decode("latin-1")
        elif kind == b"stsd":
            t["codec"] = bytes(data[a + 12 : a + 16]).decode("latin-1")
        elif kind in (b"stts", b"stsc"):
            (n,) = struct.unpack_from(">I", data, a + 4)
            width = 2 if kind == b"stts" else 3
            t[kind] = _numbers(data, a + 8, n * width, ">u4", b).reshape(-1, width)
        elif kind == b"stss":
            t["keys"] = _numbers(data, a + 8, struct.unpack_from(">I", data, a + 4)[0], ">u4", b) - 1
        elif kind == b"stsz":
            size, n = struct.unpack_from(">II", data, a + 4)
            t["sizes"] = _same(n, size, len(data)) if size else _numbers(data, a + 12, n, ">u4", b)
        elif kind in (b"stco", b"co64"):
            t["chunks"] = _numbers(data, a + 8, struct.unpack_from(">I", data, a + 4)[0], ">u4" if kind == b"stco" else ">u8", b)
    if not tracks:
        raise ValueError("a file without tracks")
    for t in tracks:
        _sampled(t, fragments.runs.get(t.get("id"), []))
    return tracks


def _sampled(t: dict, runs: list[tuple[np.ndarray, ...]]) -> None:
    """Offsets, sizes, durations and sync samples of a track, its fragments' last."""
    if missing := {"timescale", "codec", b"stts", b"stsc", "sizes", "chunks"} - set(t):
        raise ValueError(f"a track lacks {sorted(map(str, missing))}")
    places, chunks, sizes, spent = t[b"stsc"], t["chunks"], t["sizes"], t[b"stts"]
    spans = np.diff(np.append(places[:, 0], len(chunks) + 1)) if len(places) else np.zeros(0, np.int64)
    if (spans < 0).any():
        raise ValueError("chunks and samples disagree")
    per_chunk = np.repeat(places[:, 1], spans)
    if per_chunk.sum() != len(sizes) or spent[:, 0].sum() != len(sizes):
        raise ValueError("chunks and samples disagree")
    total = np.cumsum(sizes) - sizes
    held = per_chunk > 0
    first = (np.cumsum(per_chunk) - per_chunk)[held]
    t["offsets"] = np.repeat(chunks[: len(per_chunk)], per_chunk) + total - np.repeat(total[first], per_chunk[held])
    t["durations"] = np.repeat(spent[:, 1], spent[:, 0])
    keys = t.get("keys", np.arange(len(sizes)))
    if len(keys) and (keys.min() < 0 or keys.max() >= len(sizes)):
        raise ValueError("a sync sample that isn't there")
    for offsets, more, times, sync in runs:
        keys = np.concatenate((keys, len(t["sizes"]) + np.flatnonzero(sync)))
        t["offsets"], t["sizes"], t["durations"] = (np.concatenate(x) for x in ((t["offsets"], offsets), (t["sizes"], more), (t["durations"], times)))
    t["keys"] = keys


def sample_bytes(data: bytes, track: dict) -> bytes:
    """The stored samples in order, read by their table; neighbours are read together."""
    offsets, sizes = track["offsets"], track["sizes"]
    if not len(offsets):
        return b""
    ends = offsets + sizes
    cut = np.flatnonzero(np.concatenate(([True], offsets[1:] != ends[:-1])))
    last = np.append(cut[1:], len(offsets)) - 1
    return b"".join(data[a:b] for a, b in zip(offsets[cut].tolist(), ends[last].tolist(), strict=True))


def _described(track: dict) -> tuple[str, float, np.ndarray]:
    keys = track["keys"]
    return track["codec"], float(track["durations"].sum()) / max(1, track["timescale"]), np.stack((track["offsets"][keys], track["sizes"][keys]), axis=1)


_RANGES = "array<struct<start:long,size:long>>"
_RANGE_TYPE = pa.list_(pa.struct([("start", pa.int64()), ("size", pa.int64())]))
_TRACK_TYPE = pa.list_(pa.struct([("handler", pa.string()), ("codec", pa.string()), ("seconds", pa.float64()), ("samples", pa.int64()), ("keyframes", _RANGE_TYPE)]))


def _tracks(data) -> list[dict] | None:
    """What each track of a file is, the main one first; None where the file can't be read."""
    try:
        tracks = track_tables(data)
        out = []
        for t in sorted(tracks, key=lambda t: t.get("handler") != "vide"):
            codec, seconds, ranges = _described(t)
            out.append({"handler": t.get("handler"), "codec": codec, "seconds": seconds, "samples": len(t["sizes"]), "keyframes": [{"start": a, "size": b} for a, b in ranges.tolist()]})
        return out
    except (ValueError, struct.error, IndexError, OverflowError, MemoryError):
        return None


def media_columns(files: DataFrame, key: str = "doc_id", column: str = "media") -> DataFrame:
    """(key, codec, seconds, samples, keyframes array of {start, size}, tracks) of a binary column, without its payloads."""

    def run(batches):
        for batch in batches:
            found = [_tracks(memoryview(d.as_buffer())) if d.is_valid else None for d in batch.column(1)]
            main = lambda name: [None if f is None else f[0][name] for f in found]
            kinds = (pa.string(), pa.float64(), pa.int64(), _RANGE_TYPE)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(main(n), t) for n, t in zip(("codec", "seconds", "samples", "keyframes"), kinds, strict=True)), pa.array(found, _TRACK_TYPE)], names=[key, "codec", "seconds", "samples", "keyframes", "tracks"])

    table = narrowed(files, key, column)
    return table.mapInArrow(run, f"{key} {table.schema[key].dataType.simpleString()}, codec string, seconds double, samples long, keyframes {_RANGES}, tracks array<struct<handler:string,codec:string,seconds:double,samples:long,keyframes:{_RANGES}>>")


def stored_media(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each whole text as an ISO media file."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                made = [padded(t) for t in batch.column(1).slice(at, 512).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, 512).cast(pa.int64()), pa.array([n for _, n in made], pa.int64()), pa.array([container(p) for p, _ in made], pa.binary())], names=["doc_id", "n_bytes", "media"])

    return narrowed(docs, "doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, media binary")


def _digests(batches):
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), _RANGE_TYPE)
    for batch in batches:
        rows = []
        for doc, n, media in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            data = media.as_py()
            track = track_tables(data)[0]
            codec, seconds, ranges = _described(track)
            back = sample_bytes(data, track)
            ends = f"{ranges[0, 0]}+{ranges[0, 1]}..{ranges[-1, 0]}+{ranges[-1, 1]}"
            feature = f"codec={codec};seconds={seconds:.2f};samples={len(track['sizes'])};keyframes={len(ranges)};ranges={ends};crc={zlib.crc32(ranges.tobytes()):08x}"
            rows.append((doc, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(data), hashlib.sha256(data).hexdigest(), feature, [{"start": a, "size": b} for a, b in ranges.tolist()]))
        cols = zip(*rows, strict=True) if rows else ([],) * len(kinds)
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, kinds, strict=True)], names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "keyframes"])


def op2_media_columns(spark, sf_dir: str) -> DataFrame:
    files = stored_media(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return files.mapInArrow(_digests, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, keyframes " + _RANGES)
