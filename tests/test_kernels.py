"""Kernels against plain loops."""

from __future__ import annotations

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from regroup.config import OPEN_REGIONS, REGION_BYTES
from regroup.functions import codecs, delta, kernels, varint
from regroup.functions.sqlfeatures import match_probability
from regroup.operators.cluster import greedy_loop
from regroup.operators.components import settle
from regroup.operators.recipe import pack_recipe, unpack_recipe
from regroup.plans import costmodel


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=600))
def test_codecs_and_transforms_give_back_their_input(data):
    for name in codecs.LEVELS:
        codec = codecs.Codec(name)
        assert codec.decode(codec.encode(data)) == data
    assert codecs.ibwt(*codecs.bwt(data)) == data
    assert codecs.long_range_decode(codecs.long_range_encode(data * 3)) == data * 3


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=300), st.binary(max_size=300))
def test_delta_patches_exactly(base, target):
    for t in (target, base + target, base[: len(base) // 2] + target + base[len(base) // 2 :]):
        assert delta.delta_decode(base, delta.delta_encode(base, t)) == t
        assert delta.primed_decode(base, delta.primed_encode(base, t)) == t


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(-(2**50), 2**50), max_size=50))
def test_varint_recipe(values):
    x = np.array(values, np.int64)
    back = varint.decode_recipe(varint.encode_recipe([x, x[::-1]]))
    assert (back[0] == x).all() and (back[1] == x[::-1]).all()


def test_window_hash_is_the_rolling_polynomial():
    raw = np.random.default_rng(0).integers(0, 256, 200).astype(np.uint8)
    short, long = kernels.window_hashes(raw)
    table = kernels.byte_table(17)
    for i in (0, 5, 40, 199):
        for width, got in ((32, short), (64, long)):
            want = sum(int(table[raw[i - j]]) * pow(kernels._ODD, j, 2**32) for j in range(min(width, i + 1))) % 2**32
            assert want == int(got[i])


def test_variable_cuts_resynchronise_after_an_insertion_and_fixed_ones_do_not():
    raw = np.random.default_rng(1).integers(0, 256, 60_000).astype(np.uint8)
    moved = np.concatenate((np.array([7], np.uint8), raw))
    parts = lambda r, ends: {r[a:b].tobytes() for a, b in zip([0, *ends[:-1]], ends, strict=True)}
    cut = lambda r: parts(r, kernels.cuts_variable(kernels.window_hashes(r)[1], 128, 512, 2048).tolist())
    assert len(cut(raw) - cut(moved)) <= 3
    fixed = lambda r: parts(r, kernels.cuts_fixed(len(r), 512).tolist())
    assert len(fixed(raw) & fixed(moved)) <= 1


def test_features_do_not_cross_chunk_borders():
    rng = np.random.default_rng(2)
    chunk = rng.integers(0, 256, 300).astype(np.uint8)
    for before in (0, 50):
        raw = np.concatenate((rng.integers(0, 256, before).astype(np.uint8), chunk))
        f = kernels.features(kernels.window_hashes(raw)[0], np.array([before]), np.array([before + 300]), 16)
        if before == 0:
            first = f
    assert (first == f).all()
    assert kernels.super_features(f, 4).shape == (1, 4)


def test_greedy_rule_fixtures():
    assert greedy_loop([(0, [1, 9]), (1, [2, 8]), (2, [1, 8]), (3, [3, 8])]) == [(0, 0, None), (1, 1, None), (2, 0, 1), (3, 1, 2)]
    assert greedy_loop([(0, [1, 9]), (1, [1, 7]), (2, [2, 7])])[2] == (2, 2, None)
    assert greedy_loop([(0, [5, 1]), (1, [6, 2]), (2, [7, 1]), (3, [7, 3])])[2:] == [(2, 0, 2), (3, 3, None)]


def test_cost_model_worked_example():
    size, band = 15 * 2**30, 100 * 2**20
    assert abs(costmodel.cost_multipass(size, 3, band) - 460.8) < 1e-9
    assert abs(costmodel.cost_per_chunk(size, 8192, 100) - 19660.8) < 1e-9
    assert abs(costmodel.breakeven_fraction(3, 100, 8192, band) - 16 / 1024) < 1e-12
    assert costmodel.choose_mover(size, 8192, 64 * 2**30, band, 100)[0] == "memory"
    assert costmodel.choose_mover(size, 8192, 8 * 2**30, band, 100)[0] == "multipass"
    assert REGION_BYTES * OPEN_REGIONS == 6 * 2**30


def test_match_probability_is_met_by_sampling():
    rng = np.random.default_rng(3)
    hits = (rng.random((40_000, 4, 4)) < 0.8).all(axis=2).any(axis=1).mean()
    assert abs(hits - match_probability(0.8, 4, 4)) < 0.01


def test_block_recipe_is_smaller_and_both_decode():
    length = np.full(1000, 512)
    length[[249, 999]] = 100, 7  # the last blocks of two stripes
    no = np.random.default_rng(4).permutation(1000)
    by_block = np.empty(1000, np.int64)
    by_block[no] = length
    off = (np.cumsum(by_block) - by_block)[no]
    chunk, stripe = np.arange(5, 1005), np.repeat([3, 4], [250, 750])
    blocks, offsets = pack_recipe(chunk, stripe, off, length, 512), pack_recipe(chunk, stripe, off, length)
    for kind, raw in (("blocks", blocks), ("offsets", offsets)):
        for got, want in zip(unpack_recipe(kind, raw), (chunk, stripe, off, length), strict=True):
            assert (got == want).all()
    assert len(blocks) < 0.6 * len(offsets)


def test_components_against_union_find():
    rng = np.random.default_rng(5)
    for _ in range(100):
        a, b = rng.integers(0, 30, (2, 25))
        nodes, least = settle(a, b)
        p = {int(n): int(n) for n in nodes}

        def root(x, p=p):
            while p[x] != x:
                x = p[x]
            return x

        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            x, y = root(x), root(y)
            p[max(x, y)] = min(x, y)
        assert [root(int(n)) for n in nodes] == least.tolist()
