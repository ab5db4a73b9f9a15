"""What the cuts before the exact verification may lose at the threshold."""

from math import ceil, comb

from treecorr.llm import minhash


def test_the_register_estimate_loses_less_than_the_bands():
    m, s = minhash.BANDS * minhash.ROWS, minhash.THRESHOLD
    least = ceil((s - minhash.SLACK) * m - 1e-9)
    estimate = sum(comb(m, k) * s**k * (1 - s) ** (m - k) for k in range(least))
    bands = (1 - s**minhash.ROWS) ** minhash.BANDS
    assert estimate < 0.01 * bands and 1 - bands - estimate > 0.99993
