import numpy as np
import pytest

from shelljoin.llm import suffixdedup

rng = np.random.default_rng(11)
CASES = {
    "equal": [b"abcabcabc"] * 5,
    "one within another": [b"aaaaaaaa", b"aaaa", b"baaaa", b"aaaab", b"a"],
    "short": [b"", b"a", b"ab"],
    "long": [bytes(rng.integers(97, 99, 400).astype(np.uint8)) for _ in range(6)],
    "two letters": [bytes(rng.integers(97, 99, n).astype(np.uint8)) for n in rng.integers(0, 60, 200)],
    "all bytes": [bytes(rng.integers(0, 245, n).astype(np.uint8)) for n in rng.integers(0, 30, 400)],
}


@pytest.mark.parametrize("strings", CASES.values(), ids=CASES)
@pytest.mark.parametrize("most", [64 << 20, 0], ids=["memory", "files"])
def test_suffixes_come_in_order_and_classes_share_bytes(strings, most, monkeypatch):
    monkeypatch.setattr(suffixdedup, "SORT_BYTES", most)
    string, offset, klass = (x.tolist() for x in suffixdedup.column_sort(strings, 4))
    suffixes = [strings[s][o:] for s, o in zip(string, offset, strict=True)]
    assert suffixes == sorted(x[i:] for x in strings for i in range(max(0, len(x) - 3)))
    assert len(set(zip(string, offset, strict=True))) == len(suffixes)
    starts = [x[:4] for x in suffixes]
    assert klass == [sorted(set(starts)).index(x) for x in starts]
