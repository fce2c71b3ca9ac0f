import numpy as np

from nested_boxes.sources import features


def test_bytes_are_counted_as_characters():
    rng = np.random.default_rng(2)
    letters = list(features.ALPHABET) + list("ÿĀ字😀\u0000Ãþ")
    texts = ["", *("".join(rng.choice(letters, n)) for n in (1, 7, 300, 5000)), "é", "ß", "字字", ""]
    want = [[t.count(c) / max(1, len(t)) for c in features.ALPHABET] for t in texts]
    assert features.histograms(texts).tolist() == want
    raw = "".join(texts).encode()
    ends = np.cumsum([0, *(len(t.encode()) for t in texts)])
    assert features.byte_histograms(np.frombuffer(raw, np.uint8), ends[3:6]).tolist() == want[3:5]
