"""Removal of repeated byte strings: longest previous factors from suffix order, keeping each string's first document.

A byte goes if a string of `LENGTH` bytes that covers it also starts in a document with a smaller doc_id. Suffix order
needs equal strings side by side, not the whole corpus in one array, so the corpus is cut into buckets in which equal
strings are sure to meet: every window of LENGTH bytes belongs to the k-gram with the least hash inside it (its anchor),
equal windows have equal anchors, and the anchor's hash names the bucket.

1. `_anchor_batches` finds the anchors of whole texts with numpy; per Arrow batch each anchor hash is sent with two
   documents at most (least and greatest doc_id), since two already prove that it is shared; the batch's other holders
   are passed on directly. A hash held by a third of all rows costs its bucket two entries a batch.
2. `_shared_anchors` keeps hashes that two documents hold.
3. `_snippet_batches` cuts the windows of shared anchors out of the texts. Equal snippets of a batch send the smallest
   doc_id only; the batch's later holders are already decided (those have a previous factor as long as themselves; the batch
   sends less), and their spans go along to any bucket, so that texts are cut once and snippets aren't stored.
4. `_suffix_order` sorts the suffixes of a bucket's snippets to LENGTH bytes, ties by document and position, and takes the
   common lengths of neighbours. `previous_factors` walks from each suffix to the previous and the next one of a smaller
   document in this order: the longest previous factor is the longer of the two least common lengths on the way. It is
   taken up to LENGTH bytes, as all that removal asks is whether it reaches LENGTH.
5. Spans are merged per document.

`longest_previous_factors` is the full array for one text (previous and next smaller positions, exact lengths).

Defined results: null text is empty; texts under LENGTH bytes lose nothing; rows that repeat a doc_id count as one
document (equal doc_ids are never "smaller"); a row without doc_id is left whole; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import buckets_for, fresh_name, narrowed, resident, text_bytes

LENGTH = 50
GRAM = 24
_REACH = LENGTH - GRAM + 1
_POSITION_BITS = 20
_STEP = (1 << _POSITION_BITS) - 128
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]
_ENTRIES_A_BATCH = 2_000_000


def _words_at(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, as one integer."""
    n = len(data) - 7
    out = np.empty(n, np.uint64)
    for r in range(min(8, n)):
        part = data[r : r + (len(data) - r) // 8 * 8].view("<u8") if (len(data) - r) >= 8 else np.zeros(0, np.uint64)
        out[r::8] = part[: len(out[r::8])]
    return out


def _gram_hashes(data: np.ndarray) -> np.ndarray:
    words = _words_at(np.ascontiguousarray(data))
    n = len(data) - GRAM + 1
    out = words[:n] * _ODD[0]
    out ^= out >> np.uint64(32)
    out += words[8 : 8 + n]
    out *= _ODD[1]
    out ^= out >> np.uint64(29)
    out += words[16 : 16 + n]
    out *= _ODD[2]
    out ^= out >> np.uint64(32)
    out *= _ODD[3]
    out ^= out >> np.uint64(31)
    return out


def anchors(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of consecutive windows with one anchor: (row, first window's start in `flat`, windows, anchor hash).

    Each window of LENGTH bytes within a text is in exactly one run; long texts are taken in overlapping slices."""
    found: list[tuple[np.ndarray, ...]] = []
    mask = np.uint64((1 << _POSITION_BITS) - 1)
    back = np.arange(1, LENGTH)
    for at in range(0, max(0, len(flat) - LENGTH + 1), _STEP):
        data = flat[at : at + _STEP + LENGTH - 1]
        hashes = _gram_hashes(data)
        keys = (hashes & ~mask) | np.arange(len(hashes), dtype=np.uint64)
        least, width = keys, 1
        while width < _REACH:
            step = min(width, _REACH - width)
            least = np.minimum(least[:-step], least[step:])
            width += step
        inside = np.ones(len(least), bool)
        ends = offsets[1:][(offsets[1:] > at) & (offsets[1:] < at + len(data))] - at
        crossing = (ends[:, None] - back).ravel()
        inside[crossing[(crossing >= 0) & (crossing < len(inside))]] = False
        starts = np.flatnonzero(inside)
        if not len(starts):
            continue
        grams = (least[starts] & mask).astype(np.int64)
        cut = np.flatnonzero(np.concatenate(([True], (grams[1:] != grams[:-1]) | (starts[1:] != starts[:-1] + 1))))
        counts = np.diff(np.append(cut, len(starts)))
        first = starts[cut] + at
        found.append((np.searchsorted(offsets, first, "right") - 1, first, counts, hashes[grams[cut]]))
    if not found:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(np.uint64)
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _sliced(batch: pa.RecordBatch, most: int = 16 << 20):
    """Pieces of a batch of about `most` text bytes (a longer text is a piece by itself)."""
    sizes = np.array(pa.compute.fill_null(pa.compute.binary_length(batch.column(1)), 0), np.int64)
    part = np.cumsum(sizes) // most
    for a in (cuts := np.concatenate(([0], np.flatnonzero(np.diff(part)) + 1, [len(sizes)])).astype(int))[:-1]:
        b = cuts[np.searchsorted(cuts, a, "right")]
        if b > a:
            yield batch.slice(a, b - a)


def _route(hashes: np.ndarray, n: int) -> np.ndarray:
    """Key of an anchor: its bucket is the key modulo n."""
    return ((hashes // np.uint64(n) & np.uint64(0xFFFFFFFF)) * np.uint64(n) + hashes % np.uint64(n)).astype(np.int64)


def _short(keys: np.ndarray, n: int) -> np.ndarray:
    """Keys without their buckets: with two anchors of a text that are alike in these 32 bits, one more snippet is sent."""
    return (keys // n).astype(np.uint32).view(np.int32)


def _packed(*arrays: np.ndarray) -> bytes:
    head = np.array([len(arrays[0])], np.int64).tobytes()
    return zstandard.ZstdCompressor(level=3).compress(head + b"".join(a.tobytes() for a in arrays))


def _per_bucket(buckets: np.ndarray):
    """(bucket, indexes in their order) for each bucket that occurs."""
    order = np.argsort(buckets, kind="stable")
    cuts = np.flatnonzero(np.diff(buckets[order])) + 1
    for part in np.split(order, cuts):
        if len(part):
            yield int(buckets[part[0]]), part


def _rows(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int8(), pa.binary()), strict=True)], names=["bucket", "kind", "payload"])


def _anchor_batches(n: int):
    def run(batches):
        resident()
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def flush():
            docs, keys = np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held])
            held.clear()
            order = np.lexsort((docs, keys))
            docs, keys = docs[order], keys[order]
            new = np.concatenate(([True], (keys[1:] != keys[:-1]) | (docs[1:] != docs[:-1])))
            docs, keys, order = docs[new], keys[new], order[new]
            first = np.concatenate(([True], keys[1:] != keys[:-1]))
            outer = first | np.concatenate((first[1:], [True]))
            sent = np.flatnonzero(outer)[np.argsort(order[outer], kind="stable")]
            rows = []
            for bucket, part in _per_bucket(keys[sent] % n):
                at = sent[part]
                rows.append((bucket, 0, _packed(np.diff(docs[at], prepend=0), (keys[at] // n).astype(np.uint32))))
            inner = np.flatnonzero(~outer)
            for k, at in enumerate(range(0, len(inner), 1 << 16)):
                part = inner[at : at + (1 << 16)]
                rows.append(((int(keys[part[0]]) + k) % n, 1, _packed(docs[part], keys[part])))
            return _rows(rows)

        size = 0
        for batch in batches:
            for piece in _sliced(batch.filter(batch.column(0).is_valid())):
                row, _, _, hashes = anchors(*text_bytes(piece.column(1)))
                if len(row):
                    held.append((np.asarray(piece.column(0), np.int64)[row], _route(hashes, n)))
                    size += len(row)
                if size >= _ENTRIES_A_BATCH:
                    yield flush()
                    size = 0
        if held:
            yield flush()

    return run


def _shared_anchors(n: int):
    def run(key, table):
        docs, keys, ready = [], [], []
        for kind, payload in zip(table.column("kind").to_pylist(), table.column("payload"), strict=True):
            raw = zstandard.ZstdDecompressor().decompress(payload.as_py())
            m = int(np.frombuffer(raw, np.int64, 1)[0])
            ids = np.frombuffer(raw, np.int64, m, 8)
            if kind:
                ready.append((ids, np.frombuffer(raw, np.int64, m, 8 + 8 * m)))
            else:
                docs.append(np.cumsum(ids))
                keys.append(np.frombuffer(raw, np.uint32, m, 8 + 8 * m))
        if keys:
            d, k = np.concatenate(docs), np.concatenate(keys)
            order = np.argsort(k, kind="stable")
            d, k = d[order], k[order]
            cut = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
            several = np.minimum.reduceat(d, cut) != np.maximum.reduceat(d, cut)
            mine = np.repeat(several, np.diff(np.append(cut, len(k))))
            ready.append((d[mine], k[mine].astype(np.int64) * n + key[0].as_py()))
        d, k = (np.concatenate(x) for x in zip(*ready, strict=True))
        return pa.table({"doc_id": pa.array(d, pa.int64()), "key": pa.array(_short(k, n), pa.int32())})

    return run


def _snippet_batches(n: int, dealt: int):
    def run(batches):
        for batch in _texts_back(batches):
            for piece in _sliced(batch):
                sent = []
                ids = np.asarray(piece.column(0), np.int64)
                flat, offsets = text_bytes(piece.column(1))
                row, start, count, hashes = anchors(flat, offsets)
                lists = piece.column(2)
                wanted = np.repeat(np.arange(len(ids)), np.diff(np.asarray(lists.offsets))) if len(ids) else row
                mix = lambda r, k: r.astype(np.uint64) * _ODD[0] + k.astype(np.uint64) * _ODD[1]
                keys = _route(hashes, n)
                kept = np.isin(mix(row, _short(keys, n)), mix(wanted, np.asarray(lists.flatten(), np.int32)))
                row, start, count, keys = row[kept], start[kept], count[kept], keys[kept]
                whole, least = flat.tobytes(), {}
                cuts = [whole[a:b] for a, b in zip(start.tolist(), (start + count + LENGTH - 1).tolist(), strict=True)]
                docs, local = ids[row], start - offsets[row]
                for cut, doc in zip(cuts, docs.tolist(), strict=True):
                    if least.setdefault(cut, doc) > doc:
                        least[cut] = doc
                first = docs == np.fromiter(map(least.get, cuts), np.int64, len(cuts))
                late = np.flatnonzero(~first)
                if len(late):
                    # runs of a row lie in order: those that touch are sent as one span
                    low, high = local[late], local[late] + count[late] + LENGTH - 1
                    head = np.flatnonzero(np.concatenate(([True], (row[late[1:]] != row[late[:-1]]) | (low[1:] > high[:-1]))))
                    sent.append((int(docs[late[0]] % dealt), 1, _packed(docs[late[head]], low[head], high[np.append(head[1:], len(late)) - 1])))
                at = np.flatnonzero(first)
                for bucket, part in _per_bucket(keys[at] % dealt):
                    i = at[part]
                    body = b"".join(map(cuts.__getitem__, i.tolist()))
                    sent.append((bucket, 0, _packed(np.diff(docs[i], prepend=0), local[i], count[i].astype(np.int64), np.frombuffer(body, np.uint8))))
                if sent:
                    yield _rows(sent)

    return run


def _previous_smaller(owner: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each rank, the nearest earlier rank with a smaller owner (-1: none), and the least of the common lengths on the way.

    common[r] is what the suffixes of ranks r - 1 and r share. A rank points to the one before it; while its target's owner
    isn't smaller it takes over its target's pointer, all ranks in step, so that pointers double. A way whose common length
    is down to zero leads nowhere and ends."""
    at, share = np.arange(-1, len(owner) - 1), common.copy()
    share[:1] = 0
    live = np.flatnonzero(share > 0)
    live = live[owner[at[live]] >= owner[live]]
    while len(live):
        over = at[live]
        share[live], at[live] = np.minimum(share[live], share[over]), at[over]
        live = live[share[live] > 0]
        live = live[owner[at[live]] >= owner[live]]
    at[share == 0] = -1
    return at, share


def previous_factors(text: np.ndarray, at: np.ndarray, owner: np.ndarray, place: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """For each suffix text[at:], the longest factor, up to `length` bytes, that a suffix of a smaller owner starts with too.

    Suffixes are sorted to `length` bytes, ties by owner and place: by their first eight bytes as a number, then those with
    unlike suffixes of the same eight bytes in full. In this order only the previous and the next smaller owner can give the
    best earlier match, with the least common length of neighbours on the way; neighbours are compared eight bytes at once."""
    if not len(at):
        return np.zeros(0, np.int64)
    rising = (owner[1:] > owner[:-1]) | (owner[1:] == owner[:-1]) & (place[1:] >= place[:-1])
    if not rising.all():
        by, out = np.lexsort((place, owner)), np.empty(len(at), np.int64)
        out[by] = previous_factors(text, at[by], owner[by], place[by], length)
        return out
    words = _words_at(np.concatenate((text, np.zeros(8, np.uint8))))
    steps = [*range(0, length - 8, 8), length - 8] if length > 8 else [0]
    mask = np.uint64((1 << 8 * min(length, 8)) - 1)
    order = np.argsort((words[at] & mask).byteswap())

    def unlike(i: int) -> np.ndarray:
        part = words[at[order] + i] & mask
        return part[1:] != part[:-1]

    differ = [unlike(i) for i in steps]
    mixed = np.cumsum(np.append(True, differ[0])) - 1
    mixed = np.flatnonzero(np.bincount(mixed[1:], ~differ[0] & np.logical_or.reduce(differ), mixed[-1] + 1)[mixed])
    if len(mixed):
        some = np.lib.stride_tricks.sliding_window_view(text, length)[at[order[mixed]]]
        order[mixed] = order[mixed[np.argsort(some.view(f"S{length}").ravel(), kind="stable")]]
        del some
        differ[1:] = [unlike(i) for i in steps[1:]]
    common, same = np.full(len(at), length, np.int64), np.ones(len(at) - 1, bool)
    common[0] = 0
    for i, other in zip(steps, differ, strict=True):
        r = np.flatnonzero(other & same)
        same[r] = False
        low = (words[at[order[r]] + i] ^ words[at[order[r + 1]] + i]) & mask
        common[r + 1] = i + (np.log2((low & -low).astype(np.float64)).astype(np.int64) >> 3)
    del words
    group = np.cumsum(common < length) * len(at)
    order = np.sort(group + order) - group
    mine = owner[order]
    _, before = _previous_smaller(mine, common)
    _, after = _previous_smaller(mine[::-1], np.concatenate(([0], common[:0:-1])))
    out = np.empty(len(at), np.int64)
    out[order] = np.maximum(before, after[::-1])
    return out


def _suffix_order(key, table):
    """Spans of a bucket's snippets, and those that came decided."""
    resident()
    docs, local, count, body, ready = [], [], [], [], []
    for kind, payload in zip(table.column("kind").to_pylist(), table.column("payload"), strict=True):
        raw = zstandard.ZstdDecompressor().decompress(payload.as_py())
        m = int(np.frombuffer(raw, np.int64, 1)[0])
        first, second, third = np.frombuffer(raw, np.int64, 3 * m, 8).reshape(3, m)
        if kind:
            ready.append((first, second, third))
            continue
        docs.append(np.cumsum(first))
        local.append(second)
        count.append(third)
        body.append(np.frombuffer(raw, np.uint8, offset=8 + 24 * m))
    if docs:
        ready.append(_found(docs, local, count, body))
    return pa.table({name: pa.array(np.concatenate(x), pa.int64()) for name, x in zip(("doc_id", "start", "end"), zip(*ready, strict=True), strict=True)})


def _found(docs: list, local: list, count: list, body: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, start, end) of the windows with a previous factor as long as themselves, side by side ones joined."""
    docs, local, count, text = (np.concatenate(x) for x in (docs, local, count, body))
    base = np.cumsum(count + LENGTH - 1) - (count + LENGTH - 1)
    by = np.lexsort((local, docs))
    docs, local, count, base = docs[by], local[by], count[by], base[by]
    entry = np.repeat(np.arange(len(docs)), count)
    step = np.arange(len(entry)) - np.repeat(np.cumsum(count) - count, count)
    place = local[entry] + step
    gone = np.flatnonzero(previous_factors(text, base[entry] + step, docs[entry], place) >= LENGTH)
    cut = np.flatnonzero(np.concatenate(([True], (np.diff(gone) != 1) | (entry[gone[1:]] != entry[gone[:-1]])))) if len(gone) else gone
    last = np.append(cut[1:], len(gone)) - 1 if len(gone) else gone
    return docs[entry[gone[cut]]], place[gone[cut]], place[gone[last]] + LENGTH


def _compressed(batches):
    resident()
    squeeze = zstandard.ZstdCompressor(level=1).compress
    for batch in batches:
        data = [squeeze((t or "").encode()) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(data, pa.binary())], names=["doc_id", "data"])


def _compressed_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, data): whole texts compressed for a shuffle."""
    return narrowed(docs, "doc_id", "text").mapInArrow(_compressed, "doc_id long, data binary")


def _texts_back(batches):
    """The second column from compressed bytes back to text, in pieces."""
    resident()
    for batch in batches:
        for at in range(0, batch.num_rows, 4096):
            part = batch.slice(at, 4096)
            texts = [zstandard.ZstdDecompressor().decompress(x.as_py()).decode() for x in part.column(1)]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(texts, pa.string()), *part.columns[2:]], names=["doc_id", "text", *part.schema.names[2:]])


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, spans array of {start, end}) for the documents that lose bytes; spans may touch or overlap.

    Snippets are dealt to half as many buckets as anchors: a task sends each bucket a row, and fewer ones are packed better."""
    n = buckets_for(docs.sparkSession)
    texts = narrowed(docs, "doc_id", "text").where(F.col("doc_id").isNotNull())
    shared = texts.mapInArrow(_anchor_batches(n), "bucket int, kind byte, payload binary").groupBy("bucket").applyInArrow(_shared_anchors(n), "doc_id long, key int")
    wanted = shared.groupBy("doc_id").agg(F.collect_list("key").alias("keys"))
    cut = _compressed_texts(texts).join(wanted, "doc_id").select("doc_id", "data", "keys").mapInArrow(_snippet_batches(n, n // 2), "bucket int, kind byte, payload binary")
    found = cut.groupBy("bucket").applyInArrow(_suffix_order, "doc_id long, start long, end long")
    # one number a span in the shuffle: a text is under 2 GB
    packed = found.select("doc_id", (F.shiftleft("start", 32) + F.col("end") - F.col("start")).alias("span"))
    unpacked = lambda x: F.struct(F.shiftright(x, 32).alias("start"), (F.shiftright(x, 32) + x.bitwiseAND(F.lit((1 << 32) - 1))).alias("end"))
    return packed.groupBy("doc_id").agg(F.collect_list("span").alias("spans")).select("doc_id", F.transform("spans", unpacked).alias("spans"))


def _merged(spans: list[dict] | None, size: int) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted((x["start"], min(x["end"], size)) for x in spans or ()):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        elif a < b:
            out.append((a, b))
    return out


def _without(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    edges = [0, *(x for s in spans for x in s), len(data)]
    return b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True))


def whole_characters(data: bytes, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans shrunk to whole UTF-8 characters."""
    out = []
    for a, b in spans:
        while a < b and data[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(data) and data[b] & 0xC0 == 0x80:
            b -= 1
        if a < b:
            out.append((a, b))
    return out


def _digest_batches(batches):
    for batch in _texts_back(batches):
        rows = []
        for doc, text, spans in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            data = (text or "").encode()
            gone = _merged(spans, len(data))
            rows.append((doc, len(data), sum(b - a for a, b in gone), len(gone), hashlib.sha256(_without(data, gone)).hexdigest()))
        cols = zip(*rows, strict=True) if rows else ([], [], [], [], [])
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (*[pa.int64()] * 4, pa.string()), strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _kept_batches(batches):
    resident()
    for batch in batches:
        texts = []
        for text, spans in zip(batch.column("text").to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
            data = (text or "").encode()
            texts.append(_without(data, whole_characters(data, _merged(spans, len(data)))).decode() if spans else text)
        text = pa.array(texts, pa.string())
        names = batch.schema.names[:-1]
        cols = [text if x == "text" else batch.column(x) for x in names]
        yield pa.RecordBatch.from_arrays(cols, names=names)


def op10_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    joined = _compressed_texts(docs).join(repeated_spans(docs), "doc_id", "left").select("doc_id", "data", "spans")
    return joined.mapInArrow(_digest_batches, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def stage_suffix_dedup(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with the repeated spans cut out of their texts at whole characters; n_chars follows; no row goes."""
    name = fresh_name(docs, "spans")
    joined = docs.join(repeated_spans(docs).withColumnRenamed("spans", name), "doc_id", "left").select(*docs.columns, name)
    kept = joined.mapInArrow(_kept_batches, docs.schema)
    if "n_chars" not in docs.columns:
        return kept
    return kept.withColumn("n_chars", F.length(F.coalesce("text", F.lit(""))).cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def longest_previous_factors(data: bytes) -> tuple[list[int], list[int]]:
    """(length, earlier position or -1) at each position of one text: the longest factor that also starts earlier.

    The suffix array comes from prefix doubling; the previous and next smaller positions in suffix order are the only
    candidates for the best earlier match."""
    n = len(data)
    rank, width = np.frombuffer(data, np.uint8).astype(np.int64), 1
    order = np.argsort(rank, kind="stable")
    while n > 1:
        tail = np.concatenate((rank[width:], np.full(min(width, n), -1)))[:n]
        order = np.lexsort((tail, rank))
        step = (rank[order][1:] != rank[order][:-1]) | (tail[order][1:] != tail[order][:-1])
        rank = np.empty(n, np.int64)
        rank[order] = np.concatenate(([0], np.cumsum(step)))
        if rank[order[-1]] == n - 1:
            break
        width *= 2
    sa = order.tolist()
    before, after, stack = [-1] * n, [-1] * n, []
    for p in sa:
        while stack and stack[-1] > p:
            after[stack.pop()] = p
        before[p] = stack[-1] if stack else -1
        stack.append(p)

    lengths, sources = [0] * n, [-1] * n
    low, high = 0, 0
    for i in range(n):
        low, high = max(low - 1, 0), max(high - 1, 0)
        best = []
        for j, known in ((before[i], low), (after[i], high)):
            size = known if j >= 0 else 0
            while j >= 0 and i + size < n and data[i + size] == data[j + size]:
                size += 1
            best.append(size)
        low, high = best
        if max(best):
            lengths[i], sources[i] = max(best), before[i] if low >= high else after[i]
    return lengths, sources
