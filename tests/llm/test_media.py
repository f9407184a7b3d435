import hashlib
import io
import wave
import zlib

import numpy as np
from progagg.llm import media


def test_payload_is_lossless(odd_docs, no_docs, odd_rows):
    rows = media.media_features(odd_docs).collect()
    assert sorted((r.doc_id is not None, r.doc_id or 0, r.n_bytes) for r in rows) == sorted((x[0] is not None, x[0] or 0, len((x[1] or "").encode())) for x in odd_rows)
    by_text = {}
    for x in odd_rows:
        data = (x[1] or "").encode()
        padded = data + b" " * ((-len(data)) % 192 or (192 if not data else 0))
        out = io.BytesIO()
        with wave.open(out, "wb") as w:
            w.setparams((1, 1, media.RATE, 0, "NONE", ""))
            w.writeframes(padded)
        r = next(r for r in rows if r.doc_id == x[0] and r.n_bytes == len(data))
        assert r.payload_bytes == len(padded) and r.payload_bytes % 192 == 0
        assert r.payload_sha256 == hashlib.sha256(padded).hexdigest() and r.tail_crc32 == zlib.crc32(padded[-16:])
        assert r.media_sha256 == hashlib.sha256(out.getvalue()).hexdigest() and r.media_bytes == len(out.getvalue())
        assert by_text.setdefault(x[1] or "", r.feature) == r.feature
    assert media.media_features(no_docs).count() == 0


def test_peaks_find_tones():
    n = np.arange(192 * 20)
    tone = (128 + 60 * np.sin(2 * np.pi * 20 * n / 256) + 30 * np.sin(2 * np.pi * 90 * n / 256)).astype(np.uint8).tobytes()
    peaks = media.spectral_peaks(tone)
    assert (peaks[:-1] == [20, 90]).all()
    hashes = media.peak_pairs(peaks)
    assert (hashes[1:] >= hashes[:-1]).all() and len(hashes) > 60


def test_stripes_do_not_change_peaks(monkeypatch):
    data = np.random.default_rng(0).integers(0, 256, 192 * 50).astype(np.uint8).tobytes()
    whole = media.spectral_peaks(data)
    monkeypatch.setattr(media, "STRIPE", 7)
    assert np.array_equal(media.spectral_peaks(data), whole)


def test_shifted_copy_shares_pairs():
    rng = np.random.default_rng(1)
    body = rng.integers(0, 256, 192 * 60).astype(np.uint8).tobytes()
    a, b = (media.peak_pairs(media.spectral_peaks(x)) for x in (body, rng.integers(0, 256, 192 * 5).astype(np.uint8).tobytes() + body))
    strip = lambda h: set((h & 0xFFFFFFFF).tolist())
    assert len(strip(a) & strip(b)) > 0.9 * len(strip(a))


def brute_hashes(payload):
    """Peaks by a Fourier sum written out (no FFT), pairs by plain loops."""
    x = list(payload) + [32] * 256
    n, k = np.arange(256), np.arange(128)
    wave_table = np.exp(-2j * np.pi * np.outer(k, n) / 256)
    taper = 0.5 - 0.5 * np.cos(2 * np.pi * n / 255)
    peaks = []
    for frame in range(max(1, len(payload) // 192)):
        y = np.array(x[frame * 192 : frame * 192 + 256], float)
        power = np.abs(wave_table @ ((y - y.mean()) * taper))
        for lo, hi in ((1, 64), (64, 128)):
            top = sorted(power[lo:hi])[-2:]
            sure = top[1] - top[0] > 1e-3 * top[1] and top[1] > 1e-3
            peaks.append((frame, lo + int(power[lo:hi].argmax()), sure))
    out = []
    for a in range(len(peaks)):
        for b in range(a + 1, min(a + 4, len(peaks))):
            if peaks[b][0] - peaks[a][0] <= 15:
                out.append((peaks[a][0] << 32 | peaks[a][1] << 20 | peaks[b][1] << 8 | (peaks[b][0] - peaks[a][0]), peaks[a][2] and peaks[b][2]))
    return sorted(out)


def test_query_features_equal_brute_force(spark, sf):
    from progagg.llm.queries import queries

    rows = {r.doc_id: r for r in queries()["op9_wav_fingerprints"](spark, sf).collect()}
    checked = 0
    for d in spark.read.parquet(f"{sf}/documents.parquet").collect():
        payload = media.pad_payload((d.text or "").encode())
        want = brute_hashes(payload)
        r = rows[d.doc_id]
        assert r.feature == f"stft256/192:{len(want)}:" + hashlib.sha256(np.array(r.hashes, "<i8").tobytes()).hexdigest()
        if all(sure for _, sure in want):  # no two bins nearly as strong
            assert r.hashes == [h for h, _ in want]
            checked += 1
        sure = {h for h, s in want if s}
        assert sure <= set(r.hashes) and len(r.hashes) == len(want)
    assert checked > 20
