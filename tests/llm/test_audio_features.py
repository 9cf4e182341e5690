import struct

import numpy as np
import pyarrow.parquet as pq
import pytest

from sketchpress.llm import audio_features as A
from sketchpress.llm import catalog


def wav(samples: np.ndarray, rate: int, channels: int = 1) -> bytes:
    data = samples.astype("<i2").tobytes()
    head = struct.pack("<IHHIIHH", 16, 1, channels, rate, rate * channels * 2, channels * 2, 16)
    return b"RIFF" + struct.pack("<I", 36 + len(data)) + b"WAVEfmt " + head + b"data" + struct.pack("<I", len(data)) + data


@pytest.mark.parametrize("rate", [8_000, 11_025, 16_000, 22_050, 44_100])
def test_resampling_same_as_direct_sum_and_keeps_a_tone(rate):
    x = np.sin(2 * np.pi * 440 * np.arange(rate // 2) / rate).astype(np.float32)
    y = A.resample(x, rate)
    assert len(y) == -(-len(x) * A.RATE // rate)
    tone = np.sin(2 * np.pi * 440 * np.arange(len(y)) / A.RATE)
    assert np.abs(y - tone)[200:-200].max() < 0.02
    if rate != A.RATE:
        up, down, taps = A._filter(rate)
        for n in (0, 1, 777, len(y) - 1):
            place, phase = divmod(n * down, up)
            want = sum(float(taps[phase, k]) * float(x[i]) for k in range(A.TAPS) if 0 <= (i := place + k - (A.TAPS // 2 - 1)) < len(x))
            assert y[n] == pytest.approx(want, abs=1e-5)


def test_features_same_as_plain_transform():
    x = np.random.default_rng(0).standard_normal(1234).astype(np.float32)
    mel, energy = A.features(x)
    assert len(mel) == 7
    for i in (0, 3, 6):
        frame = np.zeros(A.FRAME)
        part = x[i * A.HOP : i * A.HOP + A.FRAME]
        frame[: len(part)] = part
        hann = 0.5 - 0.5 * np.cos(2 * np.pi * np.arange(A.FRAME) / A.FRAME)
        waves = np.exp(-2j * np.pi * np.outer(np.arange(A.TRANSFORM // 2 + 1), np.arange(A.FRAME)) / A.TRANSFORM)
        want = np.log(np.abs(waves @ (frame * hann)) ** 2 @ A.mel_bands() + 1e-12)
        assert np.allclose(mel[i], want, atol=1e-3)
        assert energy[i] == pytest.approx(10 * np.log10((frame**2).mean()), abs=1e-3)


def test_hysteresis_same_as_a_loop():
    rng = np.random.default_rng(1)
    for _ in range(50):
        energy = rng.uniform(-40, 0, 60)
        on, want = False, []
        for e in energy:
            on = e >= energy.max() - A.BEGIN_DB or (on and e >= energy.max() - A.END_DB)
            want.append(on)
        assert A.sounding(energy).tolist() == want


def test_rows_tensors_and_edge_cases(spark, tmp_path):
    burst = np.concatenate([np.zeros(8000), 20_000 * np.sin(np.arange(8000)), np.zeros(8000)])
    stereo = np.stack([burst, burst], axis=1).reshape(-1)
    rows = [(1, wav(burst, 16_000)), (2, wav(stereo, 16_000, 2)), (3, None), (4, b""), (5, b"RIFF junk"), (6, wav(burst[:0], 16_000)), (None, wav(burst[:9], 8_000)), (7, wav(burst, 16_000)), (7, wav(burst, 16_000)), (8, wav(np.tile(burst, 40), 44_100))]
    media = spark.createDataFrame([(i, None if b is None else bytearray(b), "x") for i, b in rows], "doc_id long, audio binary, log_mel string")
    out = A.log_mel(media)
    got = out.collect()
    assert {r.doc_id for r in got} == {1, 2, None, 7, 8}
    one = sorted((r for r in got if r.doc_id == 1), key=lambda r: r.chunk)
    assert [r.log_mel for r in one] == [r.log_mel for r in sorted((r for r in got if r.doc_id == 2), key=lambda r: r.chunk)]
    assert one[-1].end_s == 1.5 and one[0].start_s == 0 and len(one[0].log_mel) == A.FRAMES * A.BANDS
    for r in one:
        if not (0.45 < r.end_s < 0.55 or 0.95 < r.start_s < 1.05):
            assert r.sounding == (r.end_s > 0.5 and r.start_s < 1.0)
    found = [(r.start_s, r.end_s) for r in A.segments(media).where("doc_id = 1").collect()]
    assert len(found) == 1 and found[0] == (pytest.approx(0.5, abs=0.03), pytest.approx(1.0, abs=0.03))
    assert A.write_tensors(out, f"file://{tmp_path}/t") == len(got)
    table = pq.read_table(f"{tmp_path}/t")
    assert str(table.schema.field("log_mel").type).startswith("extension<arrow.fixed_shape_tensor")
    assert table.column("log_mel").combine_chunks().to_numpy_ndarray().shape == (len(got), A.FRAMES, A.BANDS)
    assert A.log_mel(media.limit(0)).count() == 0


def test_text_as_sound(spark):
    docs = spark.createDataFrame([("aé" * 70_000,), (None,)], "text string")
    row = docs.select(A.wav_bytes(docs.text.cast("binary"), 22_050).alias("w")).collect()
    x, rate = A.decode_wav(bytes(row[0].w))
    assert rate == 22_050 and row[1].w is None
    assert np.allclose(x, (np.frombuffer(("aé" * 70_000).encode(), np.uint8).astype(float) - 128) / 128)


def test_query_stores_tensors_and_returns_them_with_segments(spark, tiny, tmp_path, monkeypatch):
    monkeypatch.setattr(catalog, "shared_folder", lambda _: f"file://{tmp_path}")
    got = catalog.op2_audio_features(spark, tiny).collect()
    (folder,) = tmp_path.glob("tensors-*")
    table = pq.read_table(folder)
    assert str(table.schema.field("log_mel").type).startswith("extension<arrow.fixed_shape_tensor")
    assert len(table) == len(got) > 0 and all(len(r.log_mel) == A.FRAMES * A.BANDS for r in got)
    docs = spark.read.parquet(f"{tiny}/documents.parquet").where("text <> ''")
    media = docs.select("doc_id", A.wav_bytes(docs.text.cast("binary"), 22_050).alias("audio"))
    want = {(r.doc_id, r.start_s, r.end_s) for r in A.segments(media).collect()}
    assert {(r.doc_id, s.start_s, s.end_s) for r in got for s in r.segments} == want
    assert all(bool(r.segments) == r.sounding for r in got)
    plain = {(r.doc_id, r.chunk): r.log_mel for r in A.log_mel(media).collect()}
    assert {(r.doc_id, r.chunk): r.log_mel for r in got} == plain
