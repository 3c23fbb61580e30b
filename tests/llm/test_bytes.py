"""Archives, packing and media: exact round trips."""

import struct
import zlib
from hashlib import sha1, sha256

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from edgeloom.llm import files, ogg, packing, warc

PAGES = "page_id long, url string, html string, payload string"


def test_warc_round_trip(spark):
    long = "<p>" + "word é " * 400
    rows = [(1, "http://a/1", long, "x"), (5, None, long, "x"), (3, "http://a/3", long, "x"), (None, "http://a/n", long, "x"), (7, "u", None, "x"), (8, "u", "", "x"), (9, "u", "short", "x"), (10, "u", "short", "x"), (11, "u", "z" * 3_000_000, "x")]
    out = {r.page_id: r for r in warc.archive_pages(spark.createDataFrame(rows, PAGES)).collect()}
    assert len(out) == len(rows)
    for page_id, _, html, _ in rows:
        data = (html or "").encode()
        assert out[page_id].payload_bytes == len(data) and out[page_id].payload_digest == sha1(data).hexdigest()
    assert {k: (r.record_type, r.refers_to) for k, r in out.items()} == {1: ("revisit", 5), 3: ("revisit", 5), None: ("revisit", 5), 5: ("response", None), 7: ("response", None), 8: ("response", None), 9: ("response", None), 10: ("response", None), 11: ("response", None)}
    assert warc.archive_pages(spark.createDataFrame([], PAGES)).count() == 0


def test_warc_frames(tmp_path):
    uri = f"file://{tmp_path}/a.warc.zst"
    records = [warc.record(i, f"http://x/{i}", b"<html>" * i, sha1(b"<html>" * i).hexdigest()) for i in range(300)]
    writer = warc.ArchiveWriter(uri, warc.build_dictionary(records, 4096))
    for r in records:
        writer.add(r)
    writer.close()
    raw = files.open_input(uri).read()
    assert struct.unpack("<I", raw[:4])[0] == 0x184D2A5D
    for chunk in (1, 1000, 1 << 20):
        assert list(warc.read_records(uri, chunk)) == records
    assert warc.parse(records[3])["payload"] == b"<html>" * 3


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 300), max_size=40), st.sampled_from([8, 64]))
def test_pack_holds_each_token_once(lengths, capacity):
    out = packing.pack(lengths, capacity)
    seen = [[] for _ in lengths]
    for row in out:
        total = sum(n for _, _, n in row)
        assert total == capacity or total & (total - 1) == 0
        for doc, start, n in row:
            seen[doc] += range(start, start + n)
    assert all(sorted(s) == list(range(n)) for s, n in zip(seen, lengths))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 64), max_size=60))
def test_tournament_is_first_fit_decreasing(sizes):
    free, want = [], [0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        k = next((k for k, f in enumerate(free) if f >= sizes[i]), len(free))
        if k == len(free):
            free.append(64)
        free[k] -= sizes[i]
        want[i] = k
    assert packing.first_fit_decreasing(sizes, 64) == want


def test_packing_query(spark, data):
    from edgeloom import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{data}/documents.parquet")
    extra = spark.createDataFrame([(10**9, None), (10**9 + 1, ""), (10**9 + 2, "日本語 текст <|endoftext|> ok")], "doc_id long, text string")
    docs = docs.select("doc_id", "text").union(extra)
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {r.doc_id: [*(tokenizer.encode(r.text, add_special_tokens=False).ids if r.text else []), 1] for r in docs.collect()}
    rows = packing.pack_documents(docs, group_bytes=100_000).collect()
    seen, fill = {k: 0 for k in want}, {}
    for r in sorted(rows, key=lambda r: (r.doc_id, r.start)):
        ids = want[r.doc_id]
        assert r.start == seen[r.doc_id] and r.doc_tokens == len(ids)
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes())
        seen[r.doc_id] += r.length
        fill.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert seen == {k: len(v) for k, v in want.items()}
    for pieces in fill.values():
        at = 0
        for offset, n in sorted(pieces):
            assert offset == at
            at += n
        assert at <= 2048 and at & (at - 1) == 0
    assert packing.pack_documents(docs.limit(0)).count() == 0


def _slow_crc(data):
    crc = 0
    for b in data:
        crc ^= b << 24
        for _ in range(8):
            crc = ((crc << 1) ^ 0x04C11DB7 if crc & 0x80000000 else crc << 1) & 0xFFFFFFFF
    return crc


@given(st.binary(max_size=200))
def test_ogg_checksum(data):
    assert ogg.checksum(data) == _slow_crc(data)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(0, 70_000), min_size=1, max_size=6), min_size=1, max_size=3))
def test_ogg_streams(shape):
    streams = {7 + i: [bytes([i]) * n for n in sizes] for i, sizes in enumerate(shape)}
    data = ogg.multiplex([ogg.stream_pages(s, packets, list(range(len(packets)))) for s, packets in streams.items()])
    assert {s: x.packets for s, x in ogg.demultiplex(data).items()} == streams
    with pytest.raises(ogg.OggError):
        ogg.demultiplex(data[:30] + bytes([data[30] ^ 1]) + data[31:] if len(data) > 30 else data[:-1])


def test_ogg_query(spark):
    texts = [None, "", "abc", "abc", "é" * 100_000, "x" * 64]
    docs = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, media int")
    rows = {r.doc_id: r for r in ogg.media_features(ogg.to_media(docs)).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        payload = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        r = rows[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
        assert f"seconds={len(payload) / 8000:.6f}" in r.feature
    assert rows[2].media_sha256 == rows[3].media_sha256 and rows[0].media_sha256 == rows[1].media_sha256
    assert ogg.media_features(ogg.to_media(docs.limit(0))).count() == 0
