"""Pair replacement goes on until no pair is frequent."""

from __future__ import annotations

import numpy as np
import pytest

from cohesion.llm import token_files

RNG = np.random.default_rng(3)
COPIES = np.tile(np.append(RNG.integers(2, 5000, 300), token_files.END_ID), 200)


@pytest.mark.parametrize("ids", [COPIES, np.minimum(RNG.zipf(1.3, 60_000), 60_000) + 1])
def test_no_frequent_pair_is_left(ids):
    base, rules, _, rounds, symbols = token_files.compress(ids.astype(np.uint32))
    assert (token_files.expand(symbols, rules, rounds, base) == ids).all()
    pairs = np.stack([symbols[:-1], symbols[1:]], axis=1)
    pairs = pairs[(pairs != token_files.END_ID).all(axis=1)]
    same = pairs[1:][(pairs[1:] == pairs[:-1]).all(axis=1)]
    assert not len(pairs) or np.unique(pairs, axis=0, return_counts=True)[1].max() < token_files.LEAST_COUNT + len(same)


def test_copies_shrink_beyond_eight_ids_a_symbol():
    assert len(token_files.compress(COPIES.astype(np.uint32))[4]) < len(COPIES) / 20


def test_ids_beyond_sixteen_bits():
    ids = np.tile(np.array([70_000, 65_536, 1 << 30, 65_537], dtype=np.uint32), 500)
    base, rules, lengths, rounds, symbols = token_files.compress(ids)
    assert base == (1 << 30) + 1 and len(rules) and (token_files.expand(symbols, rules, rounds, base) == ids).all()
    with pytest.raises(ValueError):
        token_files.compress(np.array([0xFFFFFFFF, 5], dtype=np.uint32))
    assert token_files.compress(np.zeros(0, dtype=np.uint32))[0] == 0
