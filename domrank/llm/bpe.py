"""Byte-level BPE encoding and decoding.

A piece (one match of the splitting pattern) is merged with a segment tree over its byte positions: a leaf holds the
rank of the pair that starts there, each inner node the least rank below it, leftmost on ties. The root names the next
merge; a merge changes three leaves (the pair, its swallowed right half, the pair before it), each a logarithmic update,
so a piece of n bytes takes O(n log n) whatever its length. Pieces repeat, so each worker keeps a bounded memo of them.

Defined results: null text is empty; an empty text has no ids (their digest is that of the empty string); no special
tokens; repeated rows give repeated results; pairs of one rank merge leftmost first; a long text is split into pieces like
any other, and a long piece costs n log n; extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import itertools

import numpy as np
from domrank import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrowed, resident

RANK_FILE = "byte_bpe_multi_50k.tiktoken"
MEMO_PIECES = 600_000
_NONE = 1 << 62


def merged_ids(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one piece."""
    if (whole := ranks.get(piece)) is not None:
        return [whole]
    n = len(piece)
    after, before = list(range(1, n + 2)), list(range(-1, n))
    size = 1 << (n - 1).bit_length() if n > 1 else 1
    bits, place, get = n.bit_length(), (1 << n.bit_length()) - 1, ranks.get
    tree = [_NONE] * size
    tree += [_NONE if (r := get(piece[i : i + 2])) is None else r << bits | i for i in range(n - 1)]
    tree += [_NONE] * (2 * size - len(tree))
    for node in range(size - 1, 0, -1):
        a, b = tree[2 * node], tree[2 * node + 1]
        tree[node] = a if a < b else b
    while (least := tree[1]) != _NONE:
        i = least & place
        j = after[i]
        after[i] = end = after[j]
        node, value = size + j, _NONE
        tree[node] = value
        while node > 1:
            if (low := tree[node ^ 1]) < value:
                value = low
            node >>= 1
            if tree[node] == value:
                break
            tree[node] = value
        value = _NONE
        if end < n:
            before[end] = i
            if (rank := get(piece[i : after[end]])) is not None:
                value = rank << bits | i
        node = size + i
        tree[node] = value
        while node > 1:
            if (low := tree[node ^ 1]) < value:
                value = low
            node >>= 1
            if tree[node] == value:
                break
            tree[node] = value
        if i:
            h = before[i]
            value = _NONE if (rank := get(piece[h:end])) is None else rank << bits | h
            node = size + h
            if tree[node] != value:
                tree[node] = value
                while node > 1:
                    if (low := tree[node ^ 1]) < value:
                        value = low
                    node >>= 1
                    if tree[node] == value:
                        break
                    tree[node] = value
    ids, i = [], 0
    while i < n:
        ids.append(ranks[piece[i : after[i]]])
        i = after[i]
    return ids


class Coder:
    """Encoder and decoder over one rank file (a path that every executor can open) and one splitting pattern."""

    def __init__(self, rank_file: str, pattern: str = _tokenizer_assets.PATTERN, memo: int = MEMO_PIECES):
        with open(rank_file, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f) if a}
        self.tokens = {v: k for k, v in self.ranks.items()}
        self.named = {str(v): k for k, v in self.ranks.items()}
        self.pieces = regex.compile(pattern).findall
        self.text_memo = _Memo(self, memo, lambda ids: ",".join(map(str, ids)))
        self.flat_memo = _Memo(self, memo, lambda ids: np.array(ids, np.uint16 if len(self.ranks) < 65536 else np.uint32).tobytes())

    def encode(self, text: str) -> list[int]:
        return list(itertools.chain.from_iterable(merged_ids(p.encode(), self.ranks) for p in self.pieces(text)))

    def joined(self, text: str) -> str:
        """Decimal ids joined by commas."""
        return ",".join(map(self.text_memo.__getitem__, self.pieces(text)))

    def flat(self, text: str) -> bytes:
        """Ids as little-endian integers of fixed width."""
        return b"".join(map(self.flat_memo.__getitem__, self.pieces(text)))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


class _Memo(dict):
    def __init__(self, coder: Coder, most: int, form):
        super().__init__()
        self.coder, self.most, self.form = coder, most, form

    def __missing__(self, piece: str):
        form = self.form(merged_ids(piece.encode(), self.coder.ranks))
        if len(piece) < 64:
            if len(self) >= self.most:
                self.clear()
            self[piece] = form
        return form


def coder(rank_file: str) -> Coder:
    """One coder for each worker, of the file that it last encoded by."""
    return resident(("bpe", rank_file), lambda: Coder(rank_file))


def _round_trips(rank_file: str):
    def run(batches):
        c = coder(rank_file)
        for batch in batches:
            rows = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                joined = c.joined(text or "")
                ids = joined.split(",") if joined else []
                back = b"".join(map(c.named.__getitem__, ids))
                rows.append((doc, len(ids), hashlib.sha256(joined.encode()).hexdigest(), hashlib.sha256(back).hexdigest()))
            cols = zip(*rows, strict=True) if rows else ([],) * 4
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, (pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def round_trip(docs: DataFrame, rank_file: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): every whole text encoded, its ids decoded again."""
    path = rank_file or _tokenizer_assets.path(RANK_FILE)
    return narrowed(docs, "doc_id", "text").mapInArrow(_round_trips(path), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encoded(docs: DataFrame, rank_file: str | None = None) -> DataFrame:
    """(doc_id, ids array): the ids themselves."""
    path = rank_file or _tokenizer_assets.path(RANK_FILE)

    def run(batches):
        c = coder(path)
        for batch in batches:
            ids = [list(map(int, filter(None, c.joined(t or "").split(",")))) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return narrowed(docs, "doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>")


def decoded(ids: DataFrame, rank_file: str | None = None) -> DataFrame:
    """(doc_id, data binary) of (doc_id, ids); a null list is empty."""
    path = rank_file or _tokenizer_assets.path(RANK_FILE)

    def run(batches):
        c = coder(path)
        for batch in batches:
            data = [c.decode(x or []) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(data, pa.binary())], names=["doc_id", "data"])

    return narrowed(ids, "doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def op8_bpe_round_trip(spark, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage_bpe(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The last stage: what the query returns for each kept document, and whether decoding gave its text back."""
    original = narrowed(docs, "doc_id", "text").mapInArrow(_round_trips_checked(_tokenizer_assets.path(RANK_FILE)), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, exact boolean")
    return original.select(F.col("doc_id"), "n_tokens", "ids_sha256", "decoded_sha256", "exact")


def _round_trips_checked(rank_file: str):
    inner = _round_trips(rank_file)

    def run(batches):
        for batch in batches:
            (out,) = inner([batch])
            sums = [hashlib.sha256((t or "").encode()).hexdigest() for t in batch.column(1).to_pylist()]
            exact = [a == b for a, b in zip(sums, out.column("decoded_sha256").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*out.columns, pa.array(exact, pa.bool_())], names=[*out.schema.names, "exact"])

    return run
