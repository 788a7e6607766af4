"""Features are of the whole sound."""
import numpy as np
import pytest

from geotwin.llm import media


@pytest.mark.parametrize("n", [64, 256, 448, 1024, 6400])
def test_the_last_bytes_count(n):
    a = bytes(range(32, 96)) * (n // 64)
    b = a[:-2] + b"~!"
    x, y = (media.features(media.to_wav(s)) for s in (a, b))
    assert x["frames"] == y["frames"] and not np.array_equal(x["tensors"], y["tensors"])


@pytest.mark.parametrize("n, frames", [(1, 1), (150, 1), (151, 2), (210, 2), (211, 3)])
def test_frames_cover_every_sample(n, frames):
    mel, energy = media.log_mel(np.ones(n, np.float32), 6000)
    assert len(mel) == len(energy) == frames
