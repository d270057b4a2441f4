"""Audio: lossless storage, resampling against direct convolution, spans, tensors."""

import numpy as np

from eventstates.llm import media_audio as A

SPEC = A.AudioSpec()


def test_storage_is_lossless():
    for raw in (b"", b"a", b"x" * 64, bytes(range(256)) * 3):
        rate, back = A.wav_samples(A.wav_bytes(A.padded(raw), SPEC.stored_rate))
        assert rate == SPEC.stored_rate and len(back) % 64 == 0 and len(back) > 0
        assert back[: len(raw)] == raw and not any(back[len(raw) :])


def test_resampling_equals_the_direct_sum_and_keeps_a_tone():
    x = np.random.default_rng(1).normal(size=300).astype(np.float32)
    up, down = SPEC.ratio
    whole = A.resample(x, SPEC, 0, 190)
    half = SPEC.taps // 2
    for n in range(190):
        at, phase = n * down // up, n * down % up
        direct = sum(SPEC.phases[phase][k] * (x[i] if 0 <= (i := at - half + k) < len(x) else 0) for k in range(SPEC.taps))
        assert abs(direct - whole[n]) < 1e-4
    parts = np.concatenate([A.resample(x, SPEC, a, 19) for a in range(0, 190, 19)])
    assert np.allclose(parts, whole, atol=1e-5)
    tone = np.sin(2 * np.pi * 440 * np.arange(24000) / 24000).astype(np.float32)
    spectrum = np.abs(np.fft.rfft(A.resample(tone, SPEC, 0, 16000)))
    assert spectrum.argmax() == 440 and spectrum[440] > 0.98 * 8000


def test_blocks_do_not_change_the_frames():
    payload = A.padded(np.random.default_rng(2).bytes(30000))
    a, b = A.log_mel(payload, SPEC), A.log_mel(payload, A.AudioSpec(block_frames=7))
    assert a[0].shape == (A.frame_count(len(payload), SPEC), SPEC.mels)
    assert np.abs(a[0] - b[0]).max() < 0.02 and np.abs(a[1] - b[1]).max() < 0.11


def test_hysteresis_equals_a_step_by_step_machine():
    energy = np.random.default_rng(3).normal(size=500).cumsum().astype(np.float32)
    ranked = sorted(energy.tolist())
    low, high = ranked[499 // 10], ranked[499 * 9 // 10]
    on, off = low + SPEC.switch_on * (high - low), low + SPEC.switch_off * (high - low)
    state, states = False, []
    for e in energy:
        state = True if e >= on else False if e < off else state
        states.append(state)
    found = np.zeros(500, bool)
    for a, b in A.segments(energy, SPEC):
        found[a:b] = True
    assert found.tolist() == states


def test_tensors_have_one_shape_and_time_spans():
    mel, _ = A.log_mel(A.padded(b"ab" * 40000), SPEC)
    table = A.read_tensors(A.tensor_stream(mel, SPEC))
    tensors = table["mel"].combine_chunks().to_numpy_ndarray()
    assert tensors.shape[1:] == (SPEC.tensor_frames, SPEC.mels)
    assert np.array_equal(tensors.reshape(-1, SPEC.mels)[: len(mel)], mel)
    assert table["start_ms"].to_pylist()[:2] == [0, 1000] and table["end_ms"].to_pylist()[-1] == len(mel) * 10
