import zlib
from hashlib import sha256

import numpy as np
import pytest

from privmargins.llm import media
from privmargins.llm.common import read_table


def slow_adpcm(data, block):
    out = []
    for a in range(0, len(data), block):
        b = data[a : a + block]
        value, index = int.from_bytes(b[:2], "little", signed=True), min(b[2], 88)
        out.append(value)
        for byte in b[4:]:
            for code in (byte & 15, byte >> 4):
                step = int(media.STEPS[index])
                change = step >> 3
                for bit, part in ((1, step >> 2), (2, step >> 1), (4, step)):
                    change += part if code & bit else 0
                value = max(-32768, min(32767, value - change if code & 8 else value + change))
                index = max(0, min(88, index + int(media.MOVES[code])))
                out.append(value)
    return out


def test_tables():
    mu, a = media.mulaw_table(), media.alaw_table()
    assert (mu[0], mu[0x7F], mu[0x80], mu[0xFF]) == (-32124, 0, 32124, 0)
    assert (a[0xD5], a[0x55], a[0xAA], a[0x2A]) == (8, -8, 32256, -32256)
    assert len(set(a.tolist())) == 256 and len(set(mu.tolist())) == 255
    for table in (mu, a):
        assert (table[media.compand(table, table)] == table).all()


@pytest.mark.parametrize("size", [0, 3, 4, 100, 256, 257, 259, 260, 700])
def test_adpcm_blocks(size):
    data = np.random.default_rng(size).integers(0, 256, size, dtype=np.uint8).tobytes()
    whole = size // 256 * 256 + (size % 256 if size % 256 >= 4 else 0)
    assert media.decode_adpcm(data, 256).tolist() == slow_adpcm(data[:whole], 256)


def test_adpcm_follows_a_tone():
    tone = (8000 * np.sin(np.arange(4000) / 9)).astype(np.int16)
    back = media.decode_adpcm(media.encode_adpcm(tone, 256), 256)[: len(tone)]
    assert np.abs(back.astype(int) - tone)[50:].mean() < 400


@pytest.mark.parametrize("codec", ["mulaw", "alaw", "pcm", "ima_adpcm"])
def test_files_keep_every_byte(codec):
    for n in (0, 1, 191, 192, 1000):
        payload = bytes(i * 7 % 256 for i in range(n))
        assert media.unwrap(media.wrap(payload, codec)) == (codec, 8000, {"pcm": 2, "ima_adpcm": 256}.get(codec, 1), payload)
    with pytest.raises(ValueError):
        media.unwrap(b"no file")


def test_double_rate_keeps_samples_and_slopes():
    x = np.arange(-400, 400, 7, dtype=np.int16)
    y = media.double_rate(x, media.half_band())
    assert (y[::2] == x).all() and np.abs(y[9:-9:2] - (x[4:-5] + 3.5)).max() <= 1


def test_whole_table(spark, tiny_dir):
    docs = read_table(spark, tiny_dir, "documents")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = media.read_features(media.store_bytes(docs)).collect()
    assert len(got) == len(texts)
    for r in got:
        raw = texts[r["doc_id"]].encode()
        payload = raw.ljust(max(1, -(-len(raw) // 192)) * 192)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert r["media_sha256"] == sha256(media.wrap(payload, "mulaw")).hexdigest()


def test_every_codec_and_the_stored_pcm(spark, tiny_dir):
    docs = read_table(spark, tiny_dir, "documents").limit(30)
    stored = media.store_bytes(docs)
    got = {r["doc_id"]: r for r in media.read_features(stored, ("alaw", "ima_adpcm", "pcm")).collect()}
    files = {r["doc_id"]: bytes(r["media"]) for r in media.resample(stored).collect()}
    expander = media.Expander()
    for r in docs.collect():
        raw = r["text"].encode()
        payload = raw.ljust(max(1, -(-len(raw) // 192)) * 192)
        row = got[r["doc_id"]]
        a, p = media.alaw_table()[np.frombuffer(payload, np.uint8)], np.array(slow_adpcm(payload, 192), np.int16)
        assert row["alaw_feature"] == media.feature_text(a, a, 8000) and row["ima_adpcm_feature"] == media.feature_text(p, p, 8000)
        assert (row["pcm_bytes"], row["pcm_sha256"]) == (len(files[r["doc_id"]]), sha256(files[r["doc_id"]]).hexdigest())
        codec, rate, _, samples = media.unwrap(files[r["doc_id"]])
        assert (codec, rate) == ("pcm", 16000) and (np.frombuffer(samples, "<i2")[::2] == expander.pcm("mulaw", 1, payload)).all()


def test_very_long_and_repeated_texts(spark):
    text = "é" * 1_500_000
    docs = spark.createDataFrame([(1, text), (2, text), (2, text), (3, "")], "doc_id bigint, text string")
    got = media.read_features(media.store_bytes(docs), ("ima_adpcm",)).collect()
    long = [r for r in got if r["doc_id"] != 3]
    assert len(got) == 4 and len({tuple(r)[1:] for r in long}) == 1 and long[0]["n_bytes"] == 3_000_000 and long[0]["payload_bytes"] == 3_000_000


def test_edge_tables(spark):
    docs = spark.createDataFrame([(1, None, "m"), (None, "é", None), (1, None, "m")], "doc_id bigint, text string, media string")
    stored = media.store_bytes(docs)
    got = media.read_features(stored).collect()
    assert sorted(r["payload_bytes"] for r in got) == [192] * 3 and sorted(r["n_bytes"] for r in got) == [0, 0, 2]
    assert media.read_features(stored.limit(0)).count() == 0
    files = media.resample(stored).collect()
    assert {media.unwrap(bytes(r["media"]))[:2] for r in files} == {("pcm", 16000)}
    assert media.read_features(spark.createDataFrame([(1, 2, None)], "doc_id bigint, n_bytes bigint, media binary")).first()["feature"] is None
