"""The exact layer over texts."""

import numpy as np

from simreuse.functions.numbers import weights
from simreuse.plans import layers
from simreuse.sources import inputs


def test_equal_patches_are_multiplied_once_and_lost_ones_anew(monkeypatch):
    rng, w = np.random.default_rng(5), weights(40, 7)
    texts = ["".join(rng.choice(list("abc "), 700)) for _ in range(9)] * 3
    _, packed = inputs.grams(texts)
    want = np.maximum(inputs.gram_cells(packed) @ w, 0).sum(1)
    rows, product = [], layers.product
    monkeypatch.setattr(layers, "product", lambda x, y: rows.append(len(x)) or product(x, y))
    assert (layers.Sums(w).of(packed) == want).all() and sum(rows) == len(np.unique(packed))
    small = layers.Sums(w, 4)
    assert all((small.of(part) == of).all() for part, of in zip(np.array_split(packed, 11), np.array_split(want, 11)))
