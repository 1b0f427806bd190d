"""The frames of a file reach to its last sample."""

import numpy as np


def test_tail_is_in_a_frame():
    from heavysets.llm.media import FRAME, HOP, UNIT, fingerprint, spectra

    for n in (UNIT, FRAME, 2 * UNIT, 3 * UNIT, 7 * UNIT):
        a, b = np.full(n, 128, dtype=np.uint8), np.full(n, 128, dtype=np.uint8)
        a[-20:], b[-20:] = 100 + 60 * (np.arange(20) % 2), 100 + 60 * (np.arange(20) // 4 % 2)
        one, two = (np.concatenate(list(spectra(x))) for x in (a, b))
        assert one.shape == two.shape == (max(0, -(-(n - FRAME) // HOP)) + 1, FRAME // 2 + 1)
        assert not np.allclose(one[-1], two[-1])
        assert not np.array_equal(fingerprint(a), fingerprint(b))
