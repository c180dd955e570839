"""run() held against a plain rendering of each stage on a small corpus with planted cases."""

import hashlib
import zlib

import pytest
import tiktoken
import base64
import numpy as np
from domrank import _tokenizer_assets

import corpus_pipeline
from domrank.llm import bpe, decontaminate, quality, simhash
from test_operators import prose

PASSAGE = prose(700, 30)


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("corpus"))
    item = prose(900, 30)
    edited = " ".join(w if k % 9 else "other" for k, w in enumerate(item.split()))
    texts = {i: prose(i, 60) for i in range(40)}
    texts |= {100 + i: prose(i, 40).upper() + " !! !!" for i in range(40)}
    texts |= {200: texts[3], 201: texts[3], 202: prose(11_202, 40) + " " + PASSAGE, 203: PASSAGE + " " + prose(11_203, 40), 204: prose(11_204, 30) + " " + item, 205: edited + " " + prose(11_205, 20), 206: "é漢" * 60 + prose(11_206, 30), 207: prose(11_207, 30) + "x漢é" * 50}
    rows = [(i, t, "en", "s", len(t)) for i, t in texts.items()]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, int(i < 100), 0) for i in texts if i < 200], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(0, item), (1, prose(901, 30))], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return folder


def plain(texts, accepted, items):
    """doc_id to final text."""
    docs = {i: t for i, t in sorted(texts.items()) if accepted[i]}
    prints = {i: simhash.fingerprint(t) for i, t in docs.items()}
    root = {i: i for i in docs}
    changed = True
    while changed:
        changed = False
        for a in docs:
            for b in docs:
                if (prints[a] ^ prints[b]).bit_count() <= 2 and root[a] != root[b]:
                    root[a] = root[b] = min(root[a], root[b])
                    changed = True
    docs = {i: t for i, t in docs.items() if root[i] == i}
    first, cut = {}, {}
    for i, t in docs.items():
        data = t.encode()
        mask = bytearray(len(data))
        for p in range(len(data) - 49):
            if first.setdefault(data[p : p + 50], i) < i:
                mask[p : p + 50] = b"\1" * 50
        at, kept = 0, []
        for c in t:  # a character goes if all its bytes do
            size = len(c.encode())
            if not all(mask[at : at + size]):
                kept.append(c)
            at += size
        cut[i] = "".join(kept)
    codes = {}
    ids = lambda t: np.array([codes.setdefault(w, len(codes) + 1) for w in decontaminate.words_of(t)])
    leaked = {i for i, t in cut.items() for x in items if decontaminate.alignment(ids(x), ids(t))[0] >= decontaminate.THRESHOLD * decontaminate.MATCH * len(decontaminate.words_of(x))}
    return {i: t for i, t in cut.items() if i not in leaked}


def test_run(spark, sf_dir):
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality.train(docs, labels)
    texts = {r.doc_id: r.text for r in docs.collect()}
    score = model.scorer()
    accepted = {i: score(t) >= quality.THRESHOLD for i, t in texts.items()}
    assert all(accepted[i] == (i < 100) for i in texts if i < 200 and zlib.crc32(str(i).encode()) % 5 == 0)
    want = plain(texts, accepted, [r.text for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()])
    with open(_tokenizer_assets.path(bpe.RANK_FILE), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, sf_dir).collect()}
    assert set(got) == set(want)
    for i, t in want.items():
        ids = encoding.encode_ordinary(t)
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
        assert got[i].exact
    assert {200, 201} & set(got) == set() and 204 not in got and len(want) > 30


def test_stages_keep_the_columns(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, sf_dir).columns == docs.columns
        assert stage(spark, docs.limit(0), sf_dir).count() == 0
