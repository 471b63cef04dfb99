"""Ogg and BPE: exact round trips, against the library and against damage."""

import hashlib
import random
import zlib

import pytest
from tests.llm.conftest import ROWS

from grovewalk.llm import bpe_codec, ogg_media
from grovewalk.llm.queries import tokenizer_path


def test_checksum_is_the_slow_one():
    def slow(data):
        crc = 0
        for b in data:
            crc ^= b << 24
            for _ in range(8):
                crc = (crc << 1 ^ 0x04C11DB7 if crc & 0x80000000 else crc << 1) & 0xFFFFFFFF
        return crc

    for n in (0, 1, 27, 300):
        data = random.Random(n).randbytes(n)
        assert ogg_media.checksum(data) == slow(data)


@pytest.mark.parametrize("n", [0, 1, 64, 254, 255, 256, 4095, 4096, 4097, 8192, 65_025, 70_000, 300_001])
def test_pack_and_unpack(n):
    payload = random.Random(n).randbytes(n)
    read = ogg_media.unpack(ogg_media.pack(payload))
    assert ogg_media.samples(read) == payload
    assert read.bad_checksums == read.skipped_bytes == 0 and not any(s.faults for s in read.streams.values())
    if n:
        assert f"us={n * 1_000_000 // 8000};" in ogg_media.features(read, payload)


@pytest.mark.parametrize("n", [10, 255, 510, 65_025, 65_026, 200_000])
def test_packets_may_span_pages(n):
    data = random.Random(n).randbytes(n)
    s = ogg_media.Stream(5)
    pages = ogg_media.write_pages(s, [(b"head", 0), (data, 77), (b"", 78)], True)
    got = ogg_media.unpack(b"".join(pages)).streams[5]
    assert [p for p, _ in got.packets] == [b"head", data, b""] and got.packets[-1][1] == 78 and not got.faults


def test_damage_is_found_and_contained():
    payload = bytes(range(256)) * 800
    media = bytearray(ogg_media.pack(payload))
    media[40_000] ^= 1
    read = ogg_media.unpack(bytes(media))
    assert read.bad_checksums >= 1 and any("gap" in f for s in read.streams.values() for f in s.faults)
    assert ogg_media.samples(read) != payload
    assert ogg_media.unpack(b"").streams == {} and ogg_media.unpack(b"no ogg at all" * 9).pages == 0
    cut = ogg_media.unpack(ogg_media.pack(payload)[:-10])
    assert "no last page" in [f for s in cut.streams.values() for f in s.faults]


def test_op3_contract(odd, none):
    rows = ogg_media.read_back(ogg_media.store(odd)).collect()
    assert len(rows) == len(ROWS)
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    for i, t in ((r[0], r[1]) for r in ROWS):
        raw = (t or "").encode()
        pay = raw + b"\0" * (-len(raw) % 64 if raw else 64)
        want = (len(raw), len(pay), hashlib.sha256(pay).hexdigest(), zlib.crc32(pay[-64:]))
        assert want in [(r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in by[i]]
    assert len({tuple(r)[1:] for i in (5, 6, 7) for r in by[i]}) == 1
    assert ogg_media.read_back(ogg_media.store(none)).count() == 0
    packets = ogg_media.demultiplex(ogg_media.store(odd))
    assert packets.where("size(faults) > 0").count() == 0 and packets.select("serial").distinct().count() == 2


def library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    t.no_truncation()
    t.no_padding()
    return t


def test_op8_is_the_library(odd, none, docs):
    t = library()
    for df in (odd, docs):
        for r in bpe_codec.encode_decode(df, tokenizer_path()).join(bpe_codec.token_digests(df, tokenizer_path()).dropDuplicates(["doc_id"]), "doc_id").collect():
            assert r["ids_sha256"] and r["n_tokens"] >= 0
        texts = sorted({r["text"] or "" for r in df.collect()})
        want = {hashlib.sha256(",".join(map(str, e.ids)).encode()).hexdigest() + hashlib.sha256(t.decode(e.ids, skip_special_tokens=False).encode()).hexdigest() for e in t.encode_batch(texts, add_special_tokens=False)}
        assert {r["ids_sha256"] + r["decoded_sha256"] for r in bpe_codec.token_digests(df, tokenizer_path()).collect()} == want
    assert bpe_codec.token_digests(none, tokenizer_path()).count() == 0
    assert bpe_codec.token_digests(odd, tokenizer_path()).count() == len(ROWS)


def test_pair_index_on_hard_texts():
    t, codec = library(), bpe_codec.PairIndexBpe(bpe_codec.read_spec(tokenizer_path()))
    rng = random.Random(3)
    hard = ["a" * 1000, "aaab" * 300, " " * 77, "\n\n \t x", "abababa", "don't we'll I'd", "<|endoftext|><|endoftext|>", "a<|endoftext|>b", "é" * 50, "\U0001f600" * 9, "".join(chr(rng.choice([*range(32, 127), 0xE9, 0x4E2D, 0x1F600])) for _ in range(4000))]
    for text, ids in zip(hard, codec.encode_batch(hard)):
        assert ids == t.encode(text, add_special_tokens=False).ids
        assert codec.decode(ids) == t.decode(ids, skip_special_tokens=False)


def test_decode_ids(spark):
    ids = library().encode("Hello there").ids
    df = spark.createDataFrame([(1, ids, "old"), (2, [], "old"), (3, None, "old")], "doc_id long, ids array<int>, text string")
    assert {r["doc_id"]: r["text"] for r in bpe_codec.decode_ids(df, tokenizer_path()).collect()} == {1: "Hello there", 2: "", 3: None}
