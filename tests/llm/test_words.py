import random

import numpy as np
import pyarrow as pa

from chunkgraph.llm import _words


def test_words_of_batches(monkeypatch):
    rnd = random.Random(1)
    texts = ["".join(rnd.choice("ab Cé\t\n\x0b\x1c\xa0") for _ in range(rnd.randrange(40))) for _ in range(300)] + [None, "", "x" * 500, " ", "end"]
    rnd.shuffle(texts)
    for size in (1 << 19, 64, 7):
        monkeypatch.setattr(_words, "SLICE", size)
        for fold in (False, True):
            column = pa.array(["skipped", *texts])[1:]
            got = list(_words.texts(column, fold))
            seen = {}
            for t, h in zip(texts, got, strict=True):
                words = (t or "").encode().split()
                words = [w.lower() for w in words] if fold else words
                assert len(words) == len(h)
                for w, v in zip(words, h.tolist(), strict=True):
                    assert seen.setdefault(w, v) == v
            assert len(set(seen.values())) == len(seen)


def test_runs_and_minima():
    x = np.random.default_rng(0).integers(0, 1 << 60, 50).astype(np.uint64)
    for w in (1, 2, 5, 13, 50):
        assert _words.sliding_min(x, w).tolist() == [x[i : i + w].min() for i in range(51 - w)]
        assert len(_words.runs(x, w)) == 51 - w
    assert len(_words.runs(x, 51)) == 0
    assert _words.runs(np.concatenate([x, x]), 5)[0] == _words.runs(np.concatenate([x, x]), 5)[50]
