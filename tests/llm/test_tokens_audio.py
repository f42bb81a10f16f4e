"""Round trips and comparisons with the library."""

import hashlib
import random
import struct
import zlib

import numpy as np
import pytest
import sentencepiece

from pathplan.llm import piece_codec, queries, telephony, token_counts

ODD = [None, "", " ", "   a", "a  b   ", "▁", "▁▁ a▁b", "\n", "日本語テキスト😀😀", "aaaaaaaa" * 300, "ababab" * 50, " " * 900 + "x", "</s> <s> <0x41>", "\x00a", "=====-----====", "repeated", "repeated"]
SCHEMA = "doc_id long, text string, n_tokens string, payload int"


@pytest.fixture(scope="module")
def library():
    return sentencepiece.SentencePieceProcessor(model_file=queries.model_path())


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i if i != 3 else None, t, "clash", 1) for i, t in enumerate(ODD)], SCHEMA)


def test_codec_equals_library(library):
    rng = random.Random(5)
    parts = ["a", "b", "e", "t", "▁", " ", "  ", "\n", "=", "-", "é", "日", "😀", "in", "the", "ing", "  x"]
    batch = [t or "" for t in ODD] + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 500))) for _ in range(800)]
    codec = piece_codec.PieceCodec(queries.model_path())
    mine = codec.encode(batch)
    assert [x.tolist() for x in mine] == library.encode(batch, add_eos=True, num_threads=1)
    assert [codec.decode(x) for x in mine] == [library.decode(x.tolist()) for x in mine]
    codec.CACHE = 10
    for i in range(0, len(batch), 40):
        assert [x.tolist() for x in codec.encode(batch[i : i + 40])] == [x.tolist() for x in mine[i : i + 40]]


def test_rounds_equal_heap():
    v = piece_codec.PieceVocabulary(queries.model_path())
    rng = random.Random(6)
    words = ["▁" + "".join(rng.choice("abtehino n▁") for _ in range(rng.randint(1, 40))).replace(" ", "") for _ in range(500)]
    sym, cut = v._merge_rounds(words)
    assert [sym[a:b].tolist() for a, b in zip(cut, cut[1:], strict=False)] == [v._merge_heap(v._symbols(w)) for w in words]


def test_round_trip_query(spark, odd, library):
    rows = piece_codec.digest(piece_codec.round_trip(odd, queries.model_path())).collect()
    assert len(rows) == len(ODD)
    want = sorted((len(ids := library.encode(t or "", add_eos=True)), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids).encode()).hexdigest()) for t in ODD)
    assert sorted((r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in rows) == want
    assert piece_codec.round_trip(odd.limit(0), queries.model_path()).count() == 0


@pytest.mark.parametrize(("chunk", "overlap"), [(64, 1), (64, 8), (200, 40), (1000, 100)])
def test_spliced_counts(library, chunk, overlap):
    counter = token_counts.SplicingCounter(queries.model_path(), chunk, overlap)
    rng = random.Random(chunk)
    batch = [t or "" for t in ODD] + ["".join(rng.choice(["abc", " ", "the", "\n", "日本", "aaaa", "====", "  "]) for _ in range(rng.randint(1, 900))) for _ in range(60)]
    assert counter.count_all(batch) == [len(library.encode(t)) for t in batch]


def test_count_query(spark, odd, library):
    rows = token_counts.count_tokens(odd, queries.model_path(), limit=10).collect()
    assert sorted((r.n_bytes, r.n_tokens, r.over_limit) for r in rows) == sorted((len((t or "").encode()), n := len(library.encode(t or "")), n > 10) for t in ODD)


def test_companding_tables():
    assert telephony.MULAW[[0, 127, 128, 255]].tolist() == [-32124, 0, 32124, 0]
    assert telephony.ALAW[[0x55, 0xD5, 0x2A, 0xAA]].tolist() == [-8, 8, -32256, 32256]
    assert len(set(telephony.ALAW.tolist())) == 256 and len(set(telephony.MULAW.tolist())) == 255


def plain_adpcm(block):
    value, index, out = int.from_bytes(block[:2], "little", signed=True), min(block[2], 88), []
    out.append(value)
    for byte in block[4:]:
        for n in (byte & 15, byte >> 4):
            step = int(telephony.STEPS[index])
            d = (step >> 3) + (step >> 2) * (n & 1) + (step >> 1) * (n >> 1 & 1) + step * (n >> 2 & 1)
            value = max(-32768, min(32767, value - d if n & 8 else value + d))
            index = max(0, min(88, index + int(telephony.MOVES[n & 7])))
            out.append(value)
    return out


def test_adpcm_blocks():
    raw = np.random.default_rng(3).integers(0, 256, (20, telephony.UNIT), np.uint8)
    assert telephony.decode_adpcm(raw).tolist() == [plain_adpcm(bytes(b)) for b in raw]
    tone = np.rint(8000 * np.sin(np.arange(5 * telephony.BLOCK_SAMPLES) / 9)).astype(np.int16).reshape(5, -1)
    back = telephony.decode_adpcm(telephony.encode_adpcm(tone))
    assert np.abs(back.astype(int) - tone)[:, 40:].max() < 1500


def test_resampling_by_signal():
    rng = np.random.default_rng(4)
    size = np.array([1, 2, 3, 7, 50])
    start = np.r_[0, np.cumsum(size)[:-1]]
    x = rng.integers(-32768, 32768, size.sum()).astype(np.int16)
    got = telephony.resample_double(x, start, size)
    for a, n in zip(start, size, strict=True):
        s = [int(v) for v in x[a : a + n]]
        at = lambda i, s=s: s[max(0, min(len(s) - 1, i))]
        want = [v for i in range(n) for v in (s[i], max(-32768, min(32767, (9 * (at(i) + at(i + 1)) - at(i - 1) - at(i + 2) + 8) >> 4)))]
        assert got[2 * a : 2 * (a + n)].tolist() == want


def plain_feature(pad):
    """Feature and PCM of a payload, sample by sample."""
    linear = [int(telephony.MULAW[b]) for b in pad]
    at = lambda i: linear[max(0, min(len(linear) - 1, i))]
    pcm = [v for i in range(len(pad)) for v in (linear[i], max(-32768, min(32767, (9 * (at(i) + at(i + 1)) - at(i - 1) - at(i + 2) + 8) >> 4)))]
    raw = struct.pack(f"<{len(pcm)}h", *pcm)
    rms = int((sum(v * v for v in linear) / len(linear)) ** 0.5)
    changes = sum((a < 0) != (b < 0) for a, b in zip(linear, linear[1:], strict=False))
    loud = [abs(v) for i in range(0, len(pad), 192) for v in plain_adpcm(pad[i : i + 192])]
    peak = max(abs(int(telephony.ALAW[b])) for b in pad)
    return f"rms={rms};changes={changes};alaw_peak={peak};adpcm_mean={sum(loud) // len(loud)};pcm16k={zlib.crc32(raw):08x}", raw


def test_stored_media_features(spark, odd, tmp_path):
    long_text = "long text é" * 20_000
    docs = odd.select("doc_id", "text").unionByName(spark.createDataFrame([(900, long_text)], "doc_id long, text string"))
    rows = telephony.digest(telephony.read_media(telephony.write_media(telephony.store_media(docs), str(tmp_path / "media")))).collect()
    want = []
    for t in [*ODD, long_text]:
        raw = (t or "").encode()
        want.append((len(raw), *plain_feature(raw.ljust(max(192, -(-len(raw) // 192) * 192)))))
    assert sorted((r.n_bytes, r.feature, bytes(r.pcm)) for r in rows) == sorted(want)
    assert telephony.write_media(telephony.store_media(odd.limit(0)), str(tmp_path / "none")).count() == 0


def test_registered_media_query(spark, sf_dir):
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    rows = queries.op1_telephony_audio(spark, sf_dir).collect()
    assert len(rows) == len(docs)
    for r in rows:
        raw = docs[r.doc_id].encode()
        pad = raw.ljust(max(192, -(-len(raw) // 192) * 192))
        assert (r.payload_sha256, r.payload_bytes, zlib.crc32(r.pcm)) == (hashlib.sha256(pad).hexdigest(), len(pad), int(r.feature[-8:], 16))


def test_media_query(spark, odd):
    rows = telephony.digest(telephony.read_media(telephony.store_media(odd))).collect()
    want = []
    for t in ODD:
        raw = (t or "").encode()
        pad = raw.ljust(max(192, -(-len(raw) // 192) * 192))
        want.append((len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-16:]), hashlib.sha256(telephony.wav_bytes(pad)).hexdigest()))
    assert sorted((r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.media_sha256) for r in rows) == sorted(want)
    assert all(telephony.read_wav(telephony.wav_bytes(b"x" * 192, c)) == (c, b"x" * 192) for c in telephony.FORMATS)
    assert telephony.read_media(telephony.store_media(odd.limit(0))).count() == 0
