"""Mixtures of all languages, and secrets that contain a card number."""

import numpy as np
import pyarrow as pa

from walkcover.llm import bytescan as bs
from walkcover.llm import langmix, personal


def test_texts_may_mix_all_languages_and_short_passages():
    rng = np.random.default_rng(4)
    table = rng.dirichlet(np.full(langmix.CELLS, 0.05), 4)
    shares = [[0.4, 0.3, 0.2, 0.1], [0.99, 0, 0.01, 0], [1, 0, 0, 0], [0.97, 0.01, 0.01, 0.01]]
    count = np.array([sum(rng.multinomial(int(20_000 * s), p) for s, p in zip(own, table)) for own in shares], dtype=np.float32)
    table = np.maximum(table, 1e-9)
    _, chosen = langmix.mixture(count, (table / table.sum(axis=1, keepdims=True)).astype(np.float32))
    assert [set(np.flatnonzero(c)) for c in chosen] == [{0, 1, 2, 3}, {0, 2}, {0}, {0, 1, 2, 3}]
    assert np.allclose(chosen, shares, atol=0.01)


def test_a_secret_around_a_card_number_is_masked_whole():
    class Field:
        def decode(self, shapes, first):
            return np.array([0, 1, 0])

    text = "key AB-4111111111111111-ZZTOP end"
    (_, a, data, offsets) = next(iter(bs.slices(pa.array([text]))))
    ((_, base, every),) = personal.find(data, offsets, Field())
    assert base and len(every) == len(base) + 1
    assert personal.masked(text, every).startswith("key <") and personal.masked(text, every).endswith("> end") and "ZZ" not in personal.masked(text, every)
