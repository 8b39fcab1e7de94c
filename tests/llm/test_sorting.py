import numpy as np
import pytest

from shelljoin.llm import sorting

rng = np.random.default_rng(5)
CASES = {
    "none": np.zeros(0, np.int64),
    "few": rng.integers(0, 9, 100),
    "one value": np.full(5000, 1 << 62),
    "16 bits": rng.integers(0, 1 << 16, 5000),
    "over 16 bits": rng.integers(0, 3000, 5000) * 70_000,
    "bytes": rng.integers(0, 200, 5000).astype(np.uint8),
    "hashes": rng.integers(0, 1 << 64, 4000, np.uint64)[rng.integers(0, 4000, 9000)],
    "hashes that differ at their ends": np.uint64(1 << 63) + rng.integers(0, 50, 9000).astype(np.uint64),
}


@pytest.mark.parametrize("x", CASES.values(), ids=CASES)
def test_like_numpys(x):
    assert sorting.order_of(x).tolist() == np.argsort(x, kind="stable").tolist()
    assert sorting.distinct(x).tolist() == np.unique(x).tolist()
    for own, theirs in zip(sorting.distinct_at(x), np.unique(x, return_index=True, return_inverse=True), strict=True):
        assert own.tolist() == theirs.tolist()
    assert sorting.distinct(x).dtype == sorting.distinct_at(x)[0].dtype == x.dtype
