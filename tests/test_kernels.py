"""Masks, ranks, modes, metadata and the mapper's driver side, against brute force."""

import numpy as np
import pytest

from chunkgrid.functions import bitmask, chunk, mapper
from chunkgrid.plans.spec import ArraySpec, DimSpec


@pytest.mark.parametrize("n", [1, 63, 64, 65, 67, 4096, 4097, 65536])
@pytest.mark.parametrize("kind", ["empty", "full", "ends", "random", "sign"])
def test_ranks_agree(n, kind):
    rng = np.random.default_rng(n)
    off = {"empty": np.zeros(0, int), "full": np.arange(n), "ends": np.unique([0, n - 1]), "random": np.flatnonzero(rng.random(n) < 0.1), "sign": np.array([min(63, n - 1)])}[kind]
    words = bitmask.pack(off, n)
    assert (bitmask.unpack(words, n) == off).all() and bitmask.popcount(words) == len(off)
    at = np.unique(np.r_[0, n - 1, rng.integers(0, n, 50)])
    want = np.searchsorted(off, at)
    assert (bitmask.rank_vectorised(words, at) == want).all()
    assert (bitmask.rank_vectorised(words, at, bitmask.milestones(words)) == want).all()
    assert [bitmask.rank_naive(words, int(p))[0] for p in at] == want.tolist()
    upper, some = bitmask.to_super(words)
    assert [bitmask.rank_super(upper, some, int(p)) for p in at] == want.tolist()
    assert (bitmask.from_super(upper, some, n) == words).all()
    assert all(bitmask.select(words, k) == off[k] for k in range(0, len(off), 97))


@pytest.mark.parametrize("mode", [0, 1, 2, 3])
def test_modes_keep_cells(mode):
    off = np.array([0, 5, 63, 64, 70, 127, 190])
    row = chunk.encode(off, off * 10, 200, mode)
    got, values = chunk.decode(row)
    assert (got == off).all() and (values == off * 10).all()
    assert (chunk.decode(chunk.encode(off, None, 200, mode))[0] == off).all()


def test_sixty_seventh_cell_counts_two_words():
    assert bitmask.rank_naive(bitmask.pack(np.arange(67), 67), 66)[1] == 2


def test_spec_and_box():
    spec = ArraySpec((DimSpec("x", -3, 5, 2), DimSpec("y", 0, 6, 2)), (("a", "long"),)).validate()
    assert ArraySpec.from_json(spec.to_json()) == spec
    assert mapper.chunks_in_box(spec, {"x": -1, "y": 2}, {"x": 1, "y": 5}) == [(4, 5), (7, 8)]
    assert mapper.chunks_in_box(spec, {"x": 9}, {"x": 12}) == []
    assert spec.join(spec).attrs == (("a", "long"), ("a_r", "long"))
    with pytest.raises(ValueError):
        ArraySpec((DimSpec("x", 0, 1 << 40, 1), DimSpec("y", 0, 1 << 40, 1)), ()).validate()


def test_box_mask():
    bits = bitmask.unpack(bitmask.box_mask([4, 3], [1, 0], [2, 1]), 12)
    assert bits.tolist() == [1, 2, 5, 6]
