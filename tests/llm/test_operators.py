"""Brute force, round trips and edge cases for the pipeline operators."""

import base64
import hashlib
import random
import struct
import time
import zlib

import numpy as np
import pyarrow as pa
from domrank import _tokenizer_assets
import pytest
import tiktoken

from domrank.llm import bpe, decontaminate, html_text, licenses, media, quality, simhash, suffix_dedup, token_counts, url_filter

DOCS = "doc_id long, text string, extra string"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau".split()


def prose(seed, n):
    rnd = random.Random(seed)
    return " ".join(rnd.choice(WORDS) + str(rnd.randint(0, 99)) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    shared = prose(99, 60)
    rows = [(1, prose(1, 80) + " " + shared), (2, prose(2, 50) + " " + shared + " tail"), (3, prose(1, 80) + " " + shared), (4, None), (5, ""), (6, "x"), (7, "é" * 80), (8, "é" * 90), (9, prose(1, 80) + " " + shared + " end"), (None, shared), (10, "a" * 500)]
    return spark.createDataFrame([(i, t, "e") for i, t in rows], DOCS)


def local(docs):
    return [(r.doc_id, r.text or "") for r in docs.collect()]


def test_suffix_dedup(spark, docs):
    rows = [r for r in local(docs) if r[0] is not None]
    first = {}
    for i, t in sorted(rows):
        data = t.encode()
        for p in range(len(data) - 49):
            first.setdefault(data[p : p + 50], i)
    spans = {r.doc_id: suffix_dedup._merged([s.asDict() for s in r.spans], 10**9) for r in suffix_dedup.repeated_spans(docs).collect()}
    for i, t in rows:
        data, mask = t.encode(), bytearray(len(t.encode()))
        for p in range(len(data) - 49):
            if first[data[p : p + 50]] < i:
                mask[p : p + 50] = b"\1" * 50
        want = bytes(c for c, m in zip(data, mask, strict=True) if not m)
        assert suffix_dedup._without(data, spans.get(i, [])) == want
    kept = suffix_dedup.stage_suffix_dedup(spark, docs.withColumn("n_chars", docs.doc_id * 0), "")
    assert {r.doc_id: r.text for r in kept.collect()}[3] == ""
    assert suffix_dedup.repeated_spans(docs.limit(0)).count() == 0


def test_suffix_dedup_query_columns(spark, docs, tmp_path):
    docs.where("doc_id IS NOT NULL").write.parquet(str(tmp_path / "documents.parquet"))
    rows = sorted(r for r in local(docs) if r[0] is not None)
    first = {}
    for i, t in rows:
        for p in range(len(t.encode()) - 49):
            first.setdefault(t.encode()[p : p + 50], i)
    got = {r.doc_id: r for r in suffix_dedup.op10_suffix_dedup(spark, str(tmp_path)).collect()}
    assert len(got) == len(rows)
    for i, t in rows:
        data, mask = t.encode(), bytearray(len(t.encode()))
        for p in range(len(data) - 49):
            if first[data[p : p + 50]] < i:
                mask[p : p + 50] = b"\1" * 50
        kept = bytes(c for c, m in zip(data, mask, strict=True) if not m)
        runs = sum(m and not before for before, m in zip(b"\0" + bytes(mask), mask))
        assert (got[i].n_bytes, got[i].n_removed, got[i].n_spans, got[i].kept_sha256) == (len(data), sum(mask), runs, hashlib.sha256(kept).hexdigest())


def test_factors_of_smaller_owners():
    rnd = random.Random(1)
    for _ in range(60):
        n, length = rnd.randint(6, 60), rnd.choice([2, 3, 5])
        data = bytes(rnd.choice(b"ab") for _ in range(n))
        at = np.array(sorted(rnd.sample(range(n - length + 1), rnd.randint(1, n - length + 1))))
        owner = np.array([rnd.randint(0, 4) for _ in at])
        want = [max([0] + [next((k for k in range(length) if data[a + k] != data[b + k]), length) for b, p in zip(at, owner) if p < o]) for a, o in zip(at, owner)]
        assert suffix_dedup.previous_factors(np.frombuffer(data, np.uint8), at, owner, at, length).tolist() == want
    assert len(suffix_dedup.previous_factors(np.zeros(9, np.uint8), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64))) == 0


def test_factors_of_long_suffixes():
    rnd = random.Random(2)
    for _ in range(40):
        length = rnd.choice([7, 8, 9, 12, 16, 17, 50])
        data = b"".join(rnd.choice([b"abcdefgh", b"abcdefgh\0", b"\xff\x80", b"b" * 20]) for _ in range(30)) + bytes(length)
        at = np.array(rnd.sample(range(len(data) - length + 1), 60))
        owner, place = np.array([rnd.randint(0, 4) for _ in at]), np.array(rnd.sample(range(100), 60))
        want = [max([0] + [next((k for k in range(length) if data[a + k] != data[b + k]), length) for b, p in zip(at, owner) if p < o]) for a, o in zip(at, owner)]
        assert suffix_dedup.previous_factors(np.frombuffer(data, np.uint8), at, owner, place, length).tolist() == want


def test_spans_decided_in_a_batch_are_sent_merged():
    n, text = 16, prose(5, 300)
    batch = pa.RecordBatch.from_arrays([pa.array([3, 8, 8], pa.int64()), pa.array([text, text, text])], names=["doc_id", "text"])
    (anchored,) = suffix_dedup._anchor_batches(n)(iter([batch]))
    rows = pa.Table.from_batches([anchored])
    shared = [suffix_dedup._shared_anchors(n)((b,), rows.filter(pa.compute.equal(rows["bucket"], b))) for b in pa.compute.unique(rows["bucket"])]
    keys = pa.concat_tables(shared)["key"].to_pylist()
    (packed,) = suffix_dedup._compressed(iter([batch]))
    asked = pa.RecordBatch.from_arrays([*packed.columns, pa.array([keys] * 3, pa.list_(shared[0]["key"].type))], names=["doc_id", "data", "keys"])
    (sent,) = suffix_dedup._snippet_batches(n, n // 2)(iter([asked]))
    (at,) = np.flatnonzero(np.asarray(sent["kind"]))
    late = pa.Table.from_batches([sent.slice(at, 1)])
    assert suffix_dedup._suffix_order(None, late).to_pylist() == [{"doc_id": 8, "start": 0, "end": len(text)}] * 2


def test_stages_with_clashing_names(spark, docs):
    clashing = docs.withColumn("n_chars", docs.doc_id * 0).withColumn("spans", docs.extra).withColumn("copy", docs.extra).withColumn("fp", docs.extra)
    for stage in (suffix_dedup.stage_suffix_dedup, simhash.stage_simhash):
        out = stage(spark, clashing, "")
        assert out.columns == clashing.columns and {r.spans for r in out.collect()} == {"e"}


def test_previous_factors():
    rnd = random.Random(0)
    for _ in range(50):
        d = bytes(rnd.choice(b"ab") for _ in range(rnd.randint(0, 30)))
        want = [max([0] + [next((k for k in range(len(d) - i) if d[i + k] != d[j + k]), len(d) - i) for j in range(i)]) for i in range(len(d))]
        assert suffix_dedup.longest_previous_factors(d)[0] == want


@pytest.mark.parametrize("cap", [1, 64])
def test_simhash(docs, cap):
    rows = local(docs)
    prints = [simhash.fingerprint(t) for _, t in rows]
    root = list(range(len(rows)))
    for _ in rows:
        for a in range(len(rows)):
            for b in range(len(rows)):
                if (prints[a] ^ prints[b]).bit_count() <= 2:
                    root[a] = root[b] = min(root[a], root[b])
    least = {}
    for k, (i, _) in enumerate(rows):
        least[root[k]] = min(x for x in (least.get(root[k]), i) if x is not None) if i is not None or root[k] in least else None
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs, cap).collect()}
    for k, (i, _) in enumerate(rows):
        assert got[i][0] == f"{prints[k]:016x}"
        if i is not None:
            assert got[i][1] == min(j for n, (j, _) in enumerate(rows) if root[n] == root[k] and j is not None)


def test_bpe(docs):
    path = _tokenizer_assets.path(bpe.RANK_FILE)
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own, c = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}), bpe.coder(path)
    rnd = random.Random(2)
    for _ in range(200):
        s = "".join(rnd.choice("abé 漢the.\n\t9'") for _ in range(rnd.randint(0, 50)))
        assert c.encode(s) == own.encode_ordinary(s)
        assert c.decode(c.encode(s)) == s.encode()
    got = {r.doc_id: r for r in bpe.round_trip(docs).collect()}
    for i, t in local(docs):
        ids = own.encode_ordinary(t)
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    back = {r.doc_id: bytes(r.data) for r in bpe.decoded(bpe.encoded(docs)).collect()}
    assert back == {i: t.encode() for i, t in local(docs)}


def test_token_counts(spark, docs):
    c = bpe.coder(_tokenizer_assets.path(bpe.RANK_FILE))
    want = sorted((len(c.encode(t)) for _, t in local(docs)))
    blocks = token_counts.token_blocks(docs, block_ids=7).where("kind = 0").select("file", "place", "payload")
    assert sorted(r.n_tokens for r in token_counts.document_lengths(blocks, span_blocks=2).collect()) == want
    assert sorted(r.n_tokens for r in token_counts.token_counts(docs).collect()) == want
    assert token_counts.token_counts(docs.limit(0)).count() == 0
    many = spark.createDataFrame([(i % 50, prose(i, i % 50 * 7), "e") for i in range(100)] + [(99, "word " * 30_000, "e")], "doc_id long, text string, n_tokens string").repartition(3)
    got = sorted((r.doc_id, r.n_tokens) for r in token_counts.token_counts(many).collect())
    assert got == sorted((r.doc_id, len(c.encode(r.text))) for r in many.collect())


def test_flat_files(spark, tmp_path):
    np.array([5, 6, 50256, 50256, 7], np.uint16).tofile(tmp_path / "a.bin")
    got = token_counts.document_lengths(token_counts.read_flat_files(spark, str(tmp_path), 4)).orderBy("ordinal").collect()
    assert [(r.n_tokens, r.terminated) for r in got] == [(2, True), (0, True), (1, False)]


def test_media(docs):
    for n in (1, 63, 64, 65, 130):
        payload = bytes(random.Random(n).randbytes(192 * n))
        data = media.container(payload)
        (track,) = media.track_tables(data)
        assert media.sample_bytes(data, track) == payload
        assert len(track["keys"]) == -(-n // media.KEY_EVERY)
    with pytest.raises(ValueError):
        list(media.boxes(data[:-1]))
    got = {r.doc_id: r for r in media.media_columns(media.stored_media(docs)).collect()}
    assert got[4].samples == 1 and got[4].codec == "raw "


def test_media_query_columns(spark, docs, tmp_path):
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.doc_id: r for r in media.op2_media_columns(spark, str(tmp_path)).collect()}
    for i, t in [(r.doc_id, r.text or "") for r in docs.collect()]:
        data = t.encode()
        payload = data + b" " * (max(1, -(-len(data) // 192)) * 192 - len(data))
        stored, r = media.container(payload), got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert (r.media_bytes, r.media_sha256) == (len(stored), hashlib.sha256(stored).hexdigest())
        assert [stored[k.start : k.start + k.size] for k in r.keyframes] == [payload[k : k + 192] for k in range(0, len(payload), 192 * media.KEY_EVERY)]
    assert media.media_columns(media.stored_media(docs.limit(0))).count() == 0


def test_media_odd_files(spark):
    box, full = media._box, media._full
    good = media.container(b"x" * 192 * 30)
    table = lambda sync, n, size=192: box(b"stbl", full(b"stsd", 0, b"\0\0\0\1" + box(b"raw ", b"\0" * 8)), full(b"stts", 0, struct.pack(">III", 1, n, 1)), full(b"stss", 0, struct.pack(">II", 1, sync)), full(b"stsc", 0, struct.pack(">IIII", 1, 1, n, 1)), full(b"stsz", 0, struct.pack(">II", size, n)), full(b"stco", 0, struct.pack(">II", 1, 100)))
    track = lambda body, number=1, handler=b"vide": box(b"trak", full(b"tkhd", 0, struct.pack(">III", 0, 0, number)), box(b"mdia", full(b"mdhd", 0, struct.pack(">IIII", 0, 0, 10, 0)), full(b"hdlr", 0, struct.pack(">I4s", 0, handler)), box(b"minf", body)))
    deep = b""
    for _ in range(3000):
        deep = box(b"moov", deep)
    empty = box(b"stbl", full(b"stsd", 0, b"\0\0\0\1" + box(b"avc1", b"\0" * 8)), full(b"stts", 0, b"\0" * 4), full(b"stsc", 0, b"\0" * 4), full(b"stsz", 0, b"\0" * 8), full(b"stco", 0, b"\0" * 4))
    moov = box(b"moov", track(empty, 7), box(b"mvex", full(b"trex", 0, struct.pack(">5I", 7, 1, 5, 0, media.NOT_SYNC))))
    run = lambda at: box(b"moof", box(b"traf", full(b"tfhd", 0x20000, struct.pack(">I", 7)), full(b"trun", 0x205, struct.pack(">IiIIII", 3, at, 0, 4, 5, 6)), full(b"trun", 0x200, struct.pack(">II", 1, 2))))
    moof = run(len(run(0)) + 8)
    pieces = moov + moof + box(b"mdat", b"AAAABBBBBCCCCCCDD")
    two = box(b"moov", track(table(1, 2), 1, b"soun"), track(table(2, 3), 2)) + b"\0\0\0\0mdat" + b"z" * 900
    files = [good, box(b"moov", track(table(9, 2))) + bytes(600), deep, box(b"moov", track(table(1, 1 << 31))), b"", b"abc", None, pieces, two, box(b"moov")]
    got = {r.doc_id: r for r in media.media_columns(spark.createDataFrame([(i, f, "e") for i, f in enumerate(files)], "doc_id long, media binary, codec string")).collect()}
    assert [i for i in got if got[i].codec is None] == [1, 2, 3, 4, 5, 6, 9]
    assert got[0].samples == 30 and len(got[0].keyframes) == 3
    assert (got[7].codec, got[7].samples, got[7].seconds) == ("avc1", 4, 2.0)
    start = len(moov) + len(moof) + 8
    assert [(k.start, k.size) for k in got[7].keyframes] == [(start, 4)]
    assert media.sample_bytes(pieces, media.track_tables(pieces)[0]) == b"AAAABBBBBCCCCCCDD"
    assert [t.handler for t in got[8].tracks] == ["vide", "soun"] and got[8].keyframes[0].start == 100 + 192 and got[8].samples == 3


def test_html():
    page = "<html><body><nav><a>Menu</a></nav><div class='ad'>Buy</div><article><h1>A &amp; B</h1><p>one<br>two<p><b>three</b> four</p><div class='comments'><p>nice</p></div></article><footer>x</footer>"
    assert html_text.main_text(page) == "A & B\none two\nthree four"
    assert html_text.main_text(page, "html/body/article") == "A & B\none two\nthree four"
    assert html_text.main_text(None) == "" and html_text.main_text("<") == "<"


def test_html_names():
    page = "<html><body><div {}><p>The whole article, at some length.</p><p class='notice'>A note <span class='comment'>aside</span></p><div class='cookie-banner'>Agree</div></div><div class='sidebar'><p>Other</p></div></body></html>"
    for name in ("class='content with-sidebar'", "class='no-sidebar'", "class='elementor-widget'", "id='page-widget'", "class='post-header'", "class='widget'"):
        assert html_text.main_text(page.format(name)) == "The whole article, at some length.\nA note aside"


def test_html_all_containers_vote():
    page = "<html><body><article>" + "".join(f"<section><p>{'words ' * 5}{k:02}</p></section>" for k in range(12)) + "</article></body></html>"
    (got,) = html_text._votes([pa.RecordBatch.from_arrays([pa.array(["h"]), pa.array([page])], names=["host", "html"])])
    votes = {r["path_key"] % (1 << 64): r["votes"] for r in got.to_pylist()}
    assert votes[html_text.key_of("html/body/article/section")] > votes[html_text.key_of("html/body/article")]


def test_html_odd_markup():
    for page, want in (
        ("<p>a<p>b</p>c<x y", "a\nb\nc<x y"), ("<ul><li>a<ul><li>b</ul><li>c</ul>", "a\nb\nc"), ("<table><tr><td>a<td>b<tr><td>c</table>d", "a\nb\nc\nd"), ("a<!-- x > y -->b<!doctype z>c<? d ?>e", "abce"),
        ("<b><p>x</b>y</p>z", "x\nyz"), ("<a title='1 > 0'>t</a> <i x=\"it's\">u</i>", "t u"), ("<p x=\">lost <p>kept</p>", "<p x=\">lost\nkept"), ("<dl><dt>a<dd>b<dt>c</dl>", "a\nb\nc"), ("</div></p>x", "x"), ("1 < 2 <3", "1 < 2 <3"), ("<textarea>a</textarea>b<title>c", "b"), ("", ""),
    ):
        assert "\n".join(html_text.block_texts(html_text.parse(page))) == want, page


def test_html_time_grows_with_length():
    for part in ("<a ", '<p x="', "<div>t", "<!", "<b><div></div>", "<li><div>", "</x><i>", "<p \"'", "<!--", "<p>"):
        began = time.process_time()
        html_text.main_text(part * (300_000 // len(part)))
        assert time.process_time() - began < 20, part


def test_html_edges(spark):
    schema = "page_id long, url string, html string, path string, host string"
    pages = spark.createDataFrame([(1, "http://a/1", "<p>x</p>", "p", "h"), (1, "http://a/1", "<p>x</p>", "p", "h"), (None, None, None, None, None), (2, "no url", "", "p", "h")], schema)
    got = sorted((r.page_id or 0, r.text, r.n_chars) for r in html_text.extracted(pages).collect())
    assert got == [(0, "", 0), (1, "x", 1), (1, "x", 1), (2, "", 0)]
    assert html_text.extracted(pages.limit(0)).count() == 0


def test_html_votes(spark):
    body = "<html><body><div class='post'><p>{}</p></div><div class='box'><p>{}</p></div></body></html>"
    rows = [(i, f"http://a.b/{i}", body.format("long text here " * 9, "short"), "e") for i in range(4)] + [(9, "http://a.b/9", body.format("brief", "noise " * 90), "e"), (10, None, None, "e")]
    got = {r.page_id: r.text for r in html_text.extracted(spark.createDataFrame(rows, "page_id long, url string, html string, extra string")).collect()}
    assert got[9] == "brief" and got[10] == ""


def test_urls(spark):
    urls = ["http://www.Example.com/en/x?q", "https://a.net/es/1", "http://net/es/", "x", None, "http://evil.org/a.com/", "ftp://b.com", "http://com/", "http://example.com/en", "http://a.net/es#/"]
    got = [(r.rule, r.verdict) for r in url_filter.judged(spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")).orderBy("page_id").collect()]
    assert got == [("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/es/", "block"), (None, "allow"), (None, "allow"), (None, "allow"), (None, "allow"), ("com/", "allow"), ("com/", "allow"), (None, "allow")]
    machine = url_filter.Automaton([f"h{i}.org/?b*" for i in range(40)])
    data = [b"h7.org/abcd", b"h39.org/xb", b"h7.org/a/b", b""]
    offsets = np.cumsum([0, *map(len, data)])
    assert machine.first(np.frombuffer(b"".join(data), np.uint8), offsets).tolist() == [7, 39, -1, -1]


def test_licenses(spark):
    text = prose(4, 30) + " " + licenses.TEMPLATES["ISC-grant"].upper() + " " + prose(5, 30)
    rows = [(1, text), (2, "Released under the MIT License."), (3, None), (4, "nothing of the kind in here at all"), (5, "")]
    got = {(r.doc_id, r.license) for r in licenses.license_matches(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(1, "ISC-grant"), (2, "MIT")}


def test_licenses_against_plain_containment(spark):
    rnd = random.Random(6)
    rows = [(1, None, "e"), (2, "", "e"), (None, licenses.TEMPLATES["MIT-grant"], "e"), (3, "a b c", "e")]
    for i in range(40):
        name = rnd.choice(sorted(licenses.TEMPLATES))
        words = licenses.TEMPLATES[name].split()
        for _ in range(rnd.choice([0, 0, 1, 3])):
            words[rnd.randrange(len(words))] = "other"
        rows.append((10 + i % 35, prose(i, rnd.choice([0, 3, 400])) + " " + " ".join(words) + " " + prose(50 + i, 5), "e"))
    docs = spark.createDataFrame(rows, "doc_id long, text string, license string")
    texts = {}
    for i, t, _ in rows:
        words = licenses._words(t or "")
        texts.setdefault(i, set()).update(" ".join(words[k : k + 5]) for k in range(len(words) - 4))
    want = {(i, n, len(set(x) & held), len(x)) for i, held in texts.items() for n, x in licenses.template_shingles(licenses.TEMPLATES).items() if len(set(x) & held) >= 0.8 * len(x)}
    assert len(want) > 30
    assert {tuple(r) for r in licenses.license_matches(docs).collect()} == want
    assert licenses.license_matches(docs.limit(0)).count() == licenses.license_matches(docs, {}).count() == 0


def test_license_bands_collide_as_stated():
    rnd, factors, mask = random.Random(7), licenses.band_factors(), (1 << licenses.CODE_BITS) - 1
    missed = 0
    for _ in range(3000):
        window = [rnd.getrandbits(31) for _ in range(licenses.WINDOW)]
        missed += not any(min(c * f & mask for c in window) == window[0] * f & mask for f in factors)
    assert missed <= 5


def test_decontamination(spark):
    items = [(i, prose(100 + i, 40)) for i in range(6)] + [(7, None), (8, "one two")]
    words = items[2][1].split()
    edited = " ".join(w if k % 7 else "changed" for k, w in enumerate(words))
    rows = [(1, prose(1, 60)), (2, prose(2, 30) + " " + items[0][1] + " " + prose(3, 30)), (3, prose(5, 20) + " " + edited), (4, None), (5, " ".join(words[:9]))]
    got = {(r.doc_id, r.item_id) for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), block_items=3).collect()}
    assert got == {(2, 0), (3, 2)}


def test_decontamination_cuts_latin_words_by_table():
    rnd = random.Random(7)
    signs = [chr(c) for c in range(256)]
    for more in ([], ["\u0130", "\u2014", "\u4e2d", "\u0307"]):
        for _ in range(500):
            text = "".join(rnd.choices(signs + more, k=rnd.randrange(40)))
            assert decontaminate.words_of(text) == decontaminate._WORDS(text.lower())
    block = decontaminate._Block([(1, "one two three four"), (2, "five six seven")], 0.5)
    assert block.holders.dtype == np.uint16 and [(i, s) for i, s, _, _ in block.leaks("x Five, SIX seven y", np.zeros(8, bool))] == [(2, 1.0)]
    assert decontaminate._SPACED[0xE9] == 0xE9 and decontaminate._SPACED[0xAB] == 32


def test_decontamination_keys_and_short_items(spark):
    items = [(1, prose(300, 30)), (1, prose(301, 30)), (None, prose(302, 30)), (5, "Two words"), (5, "Two words")]
    rows = [(1, prose(300, 30)), (2, "x " + prose(301, 30)), (3, prose(302, 30) + " y"), (4, "two, words!"), (5, "two words more"), (None, prose(301, 30)), (6, ""), (7, None), (6, prose(1, 9))]
    docs = spark.createDataFrame([(*r, "e") for r in rows], "doc_id long, text string, item_id string")
    benchmark = spark.createDataFrame([(*r, 1) for r in items], "item_id long, text string, doc_id long")
    got = {(r.doc_id, r.item_id): (r.score, r.seeds, r.end_word) for r in decontaminate.leaks(docs, benchmark, block_items=2).collect()}
    assert set(got) == {(1, 1), (2, 1), (3, None), (4, 5), (None, 1)}
    assert got[2, 1][0] == got[4, 5][0] == 1.0 and got[2, 1][2] == 31 and got[4, 5][1:] == (2, 2)
    assert decontaminate.leaks(docs.limit(0), benchmark).count() == decontaminate.leaks(docs, benchmark.limit(0)).count() == 0


def test_decontamination_finds_all_above_the_threshold(spark):
    items = [(i, " ".join(f"{w}{100 * i + k}" if k % 4 else w for k, w in enumerate((WORDS * 3)[: 40 - i]))) for i in range(20)] + [(90, "alpha beta gamma"), (91, "the rho the tau the mu")]
    words = items[3][1].split()
    half = len(words) // 2 + 1
    edits = [" ".join(w if (k + 1) % n else "changed" for k, w in enumerate(words)) for n in (2, 3, 4, 5, 6)]
    edits += [" ".join(words[:half]), " ".join(words[-half:]), " ".join(f"{w} foreign{k}" for k, w in enumerate(words)), " ".join(words[:half] + ["between"] * 34 + words[half:]), " ".join(words[:9]), "beta gamma"]
    texts = [prose(800 + k, 50 * (k % 3)) + " " + e + " " + prose(900 + k, 50) for k, e in enumerate(edits)]
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    codes = {}
    ids = lambda t: np.array([codes.setdefault(w, len(codes) + 1) for w in decontaminate.words_of(t)])
    scores = {(k, i): decontaminate.alignment(ids(x), ids(t))[0] / (2 * len(x.split())) for k, t in enumerate(texts) for i, x in items}
    want = {pair: s for pair, s in scores.items() if s >= decontaminate.THRESHOLD}
    assert {(k, 3) for k in (1, 2, 3, 4, 5, 6, 7, 8)} <= set(want)
    for copies in (0, 200):
        rows = [*enumerate(texts), *((1000 + c, items[3][1]) for c in range(copies))]
        got = {(r.doc_id, r.item_id): r.score for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), benchmark).collect()}
        assert {p: s for p, s in got.items() if p[0] < 1000} == want
        assert sum(p[0] >= 1000 and p[1] == 3 for p in got) == copies


def test_alignment_scores():
    a = np.array([1, 2, 3, 4, 5])
    assert decontaminate.alignment(a, np.array([0, 1, 2, 3, 4, 5, 0]))[0] == 10
    assert decontaminate.alignment(a, np.array([1, 2, 4, 5]))[0] == 7
    assert decontaminate.alignment(a, np.array([1, 2, 9, 3, 4, 5]))[0] == 9


def test_quality(spark):
    good, bad = [(i, prose(i, 40)) for i in range(60)], [(100 + i, prose(i, 40).upper() + " !!") for i in range(60)]
    docs = spark.createDataFrame([*good, *bad, (500, None), (501, "same same same same")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1) for i, _ in good] + [(i, 0) for i, _ in bad], "doc_id long, quality int")
    model = quality.train(docs, labels)
    got = {r.doc_id: r for r in quality.scored(docs, model).collect()}
    held = [i for i in got if zlib.crc32(str(i).encode()) % 5 == 0 and i < 500]
    assert held and all(got[i].predicted == int(i < 100) for i in held)
    assert 0 <= got[500].score <= 1
    assert {r.score for r in quality.scored(docs, quality.train(docs, labels.limit(0))).collect()} == {0.5}
    assert quality.scored(docs.limit(0), model).count() == 0
    twice = quality.train(docs.union(docs.where("doc_id < 3")), labels.union(labels.limit(5)))
    assert (twice.logits == model.logits).all()


def test_long_words_give_all_their_grams(monkeypatch):
    monkeypatch.setattr(quality, "SLICE", 50, raising=False)
    word = "".join(chr(0x4E00 + k * 37 % 5000) for k in range(300))
    data = f"<{word}>"
    want = [data, *(data[i : i + n] for n in quality.GRAMS for i in range(len(data) - n + 1))]
    parts = [p for some in quality.word_parts(word) for p in ([some] if isinstance(some, str) else some)]
    assert sorted(parts) == sorted(want)
    counts = np.bincount([quality.bucket(p) for p in want], minlength=quality.TABLE) * 2.0
    counts += np.bincount(quality.word_grams([zlib.crc32(w.encode()) for w in (word, "x", word)]), minlength=quality.TABLE)
    assert counts[quality.BUCKETS :].sum() == 3
    batch = pa.RecordBatch.from_arrays([pa.array([1], pa.int64()), pa.array([f"{word} x {word}"])], names=["doc_id", "text"])
    counts[quality.bucket("<x>")] += 2  # the word and its one 3-gram
    (got,) = quality._counted([batch])
    seen = np.zeros(quality.TABLE)
    seen[np.frombuffer(got.column(1)[0].as_py(), np.int32)] = np.frombuffer(got.column(2)[0].as_py(), np.float32)
    assert (seen == counts).all()
    logits = np.random.default_rng(1).normal(size=quality.TABLE)
    score = quality.Model(logits, 0.25)._fresh_scorer()(f"{word} x {word}")
    assert score == pytest.approx(1 / (1 + np.exp(-(logits @ counts / counts.sum() + 0.25))))
