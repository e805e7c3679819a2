"""Batches of the language network: large ones, in little memory."""

import tracemalloc

import numpy as np
import pyarrow as pa

from prefsearch.llm import langid


def _texts(n):
    rng = np.random.default_rng(3)
    return ["".join(map(chr, rng.integers(97, 123, langid.WINDOW))) for _ in range(n)]


def test_many_windows_at_once_in_little_memory(monkeypatch):
    model = langid.ByteTagger(["a", "b", "c", "d", langid.OTHER])
    rows, plain = [], model.labelled
    monkeypatch.setattr(model, "labelled", lambda x: rows.append(len(x)) or plain(x))
    texts = _texts(1024)
    tracemalloc.start()
    sums = model.pooled(texts)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == [1024]
    assert peak < 18e6
    x = np.frombuffer("".join(texts[:8]).encode(), np.uint8).reshape(8, -1)
    assert np.allclose(model.probabilities(x)[0].sum(axis=0), sums[:8, :-1], atol=1e-2)


def test_slices_are_bounded():
    column = pa.array(["x" * 10] * 5 + [None, "y" * 100, "z"])
    assert langid.slices(column, 3, 1000) == [(0, 3), (3, 3), (6, 2)]
    assert langid.slices(column, 100, 30) == [(0, 3), (3, 3), (6, 1), (7, 1)]
    assert langid.slices(pa.array([], pa.string())) == []
