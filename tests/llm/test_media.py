import hashlib
import pathlib
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from ivskyline.llm import media
from ivskyline.llm.common import shared_path


@pytest.mark.parametrize("up, down", [(1, 2), (2, 3), (3, 2), (1, 1), (5, 4)])
def test_polyphase_equals_zero_stuffing(up, down):
    x = np.random.default_rng(0).normal(size=777).astype(np.float32)
    h = media.lowpass(up, down).astype(float)
    z = np.zeros(len(x) * up)
    z[::up] = x
    want = np.convolve(z, h)[len(h) // 2 :: down][: -(-len(x) * up // down)]
    assert np.abs(media.resampled(x, up, down) - want).max() < 1e-5


def test_a_tone_shows_in_its_band():
    t = np.arange(8000) / 8000
    mel = media.log_mel(np.sin(2 * np.pi * 1000 * t).astype(np.float32), 8000)
    bands = media.mel_bands(8000)
    assert mel.mean(axis=0).argmax() == bands[round(1000 * media.FFT / 8000)].argmax()


def test_hysteresis():
    e = np.array([0, 0, 1, 0.5, 0.5, 1, 0.3, 0, 0.5, 0.5, 0, 1, 1, 1, 1], dtype=float)
    assert media.segments(e) == [(2, 6), (11, 15)]
    assert media.segments(np.zeros(4)) == [(0, 4)]


def test_wave_files_round_trip():
    for n in (0, 1, 63, 64, 65, 1000):
        data = media.padded(bytes(range(256)) * 4)[:n] if n else b""
        p = media.padded(data)
        assert len(p) % 64 == 0 and len(p) > 0 and p.startswith(data)
        assert media.samples_of(media.wav(p)) == (media.RATE, p)
    with pytest.raises(ValueError):
        media.samples_of(b"nothing")


def plain_feature(text):
    """The feature string in double precision from the definitions: direct convolution, one window at a time, a loop for the segments."""
    p = media.padded(text.encode("utf-8", "surrogatepass"))
    x = (np.frombuffer(p, dtype=np.uint8).astype(float) - 128) / 128
    h = media.lowpass(media.UP, media.DOWN).astype(float)
    y = np.convolve(x, h)[len(h) // 2 :: media.DOWN][: -(-len(x) // media.DOWN)]
    rate, mel = media.RATE // media.DOWN, []
    for a in range(0, max(1, len(y) - media.WINDOW + media.HOP), media.HOP):
        window = np.zeros(media.WINDOW)
        own = y[a : a + media.WINDOW]
        window[: len(own)] = own
        mel.append(np.log(np.abs(np.fft.rfft(window * np.hanning(media.WINDOW + 2)[1:-1], media.FFT)) ** 2 @ media.mel_bands(rate).astype(float) + 1e-6))
    mel = np.array(mel)
    energy, on, spans = mel.mean(axis=1), False, []
    low, high = energy.min(), energy.max()
    for k, e in enumerate(energy):
        if not on and e >= low + 0.6 * (high - low):
            on, start = True, k
        elif on and e < low + 0.4 * (high - low):
            on = False
            spans.append((start, k))
    spans = [(a, b) for a, b in spans + ([(start, len(energy))] if on else []) if b - a >= 3]
    if high - low < 1e-9:
        spans = [(0, len(energy))]
    return len(mel), [(a * 10, b * 10) for a, b in spans], mel.mean(axis=0)


def parsed(feature):
    f = dict(x.split("=", 1) for x in feature.split(";"))
    return int(f["frames"]), [tuple(map(int, s.split("-"))) for s in f["spans"].split()], np.array([float(v) for v in f["mel"].split()])


def test_whole_table_features_against_a_plain_version(spark, sf):
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = media.op5_media(spark, sf).collect()
    assert sorted(r.doc_id for r in got) == sorted(texts)
    same = many = 0
    for r in got:
        frames, spans, means = parsed(r.feature)
        n, want, plain = plain_feature(texts[r.doc_id])
        assert frames == n and np.abs(means - plain).max() < 0.06
        same += spans == want  # single precision may move an edge of a frame that stands just on a level
        many += len(spans) > 8
    assert same >= 0.98 * len(got) and many > 0


def test_every_sample_counts():
    base = bytes(2400)
    for at in (0, 1199, 2300, 2399):
        changed = base[:at] + b"\xff" + base[at + 1 :]
        assert not np.array_equal(media.features(media.wav(base))[0], media.features(media.wav(changed))[0])
    assert media.frames_in(64) == 1 and media.frames_in(400) == 1 and media.frames_in(402) == 2
    for n in (64, 400, 448, 2432, 200_000):
        assert len(media.features(media.wav(bytes(n)))[0]) == media.frames_in(n)


def test_blocks_do_not_show():
    x = np.random.default_rng(1).integers(0, 255, 40_000).astype(np.uint8)
    assert np.array_equal(media.resampled(x), np.concatenate([media.resampled(x, start=a, stop=a + 777) for a in range(0, 20_000, 777)])[:20_000])


def test_digests_and_tensors(spark, odd_docs, no_docs):
    texts = {r.doc_id: r.text or "" for r in odd_docs.collect()}
    uri = shared_path(spark, "media")
    got = media.described(odd_docs, uri=uri).collect()
    assert len(got) == 9
    for r in got:
        data = texts[r.doc_id].encode()
        p = media.padded(data)
        assert (r.n_bytes, r.payload_bytes) == (len(data), len(p))
        assert r.payload_sha256 == hashlib.sha256(p).hexdigest() and r.tail_crc32 == zlib.crc32(p[-64:])
        assert r.media_sha256 == hashlib.sha256(media.wav(p)).hexdigest()
    by = {r.doc_id: r.feature for r in got}
    assert by[1] == by[5] and by[1] != by[7]
    assert len({r.feature for r in got if r.doc_id == 7}) == 1
    assert media.described(no_docs).count() == 0
    files = {r.doc_id: bytes(r.media) for r in media.stored_media(spark, uri).collect()}
    assert files[6] == media.wav(media.padded(texts[6].encode()))
    rows = media.stored_patches(spark, uri).where("doc_id = 6").orderBy("patch").collect()
    mel, spans, _ = media.features(files[6])
    assert {len(r.tensor) for r in rows} == {media.PATCH * media.MELS} and [r.patch for r in rows] == list(range(-(-len(mel) // media.PATCH)))
    assert np.array_equal(np.concatenate([np.reshape(r.tensor, (media.PATCH, media.MELS))[: r.frames] for r in rows]).astype(np.float32), mel)
    assert [(s.start_frame, s.end_frame) for r in rows for s in r.active] == spans
    assert all(r.start_s < r.end_s for r in rows)
    stored = sorted(pathlib.Path(uri.removeprefix("file://")).glob("tensors-*.parquet"))
    kind = pq.read_schema(stored[0]).field("tensor").type
    assert isinstance(kind, pa.FixedShapeTensorType) and kind.shape == [media.PATCH, media.MELS]


def test_files_roll(spark):
    docs = spark.createDataFrame([(k, f"text {k} " * 40) for k in range(60)], "doc_id long, text string").coalesce(2)
    uri = shared_path(spark, "media")
    assert media.store_media(docs, uri, group=500, roll=2000).count() > 6
    media.store_tensors(spark, uri)
    rows = media.digests(spark, uri).collect()
    assert sorted(r.doc_id for r in rows) == list(range(60))


def test_the_store_is_packed_closely(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").coalesce(1)
    media.store_media(docs, f"file://{tmp_path}/m")
    files = sorted(tmp_path.glob("m/media-*.parquet"))
    whole = pa.concat_tables([pq.read_table(f) for f in files])
    pq.write_table(whole, tmp_path / "fast.parquet", compression="zstd", compression_level=1, use_dictionary=False, write_statistics=False)
    assert sum(f.stat().st_size for f in files) < 0.85 * (tmp_path / "fast.parquet").stat().st_size
