"""Pairs of long lists: shorter ones are looked up in the others, noisy lists are made as tiles, and classes of pairs are summed where they meet."""

from math import comb

import numpy as np
import pyarrow as pa
import pytest

from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, pairs, vertex_side
from edgeveil.operators import estimators as est
from edgeveil.sources.graphs import BipartiteGraph, released


def graph(spark, n1=150, n2=130, share=0.1):
    cells = np.random.default_rng(5).random((n1, n2)) < share
    cells[[0, 70, n1 - 1]] = False
    return BipartiteGraph(spark.createDataFrame([(int(u), int(v)) for u, v in zip(*cells.nonzero())], "u long, v long"), n1, n2), cells


def packed(cells):
    return np.packbits(cells, axis=1, bitorder="little").view(np.int64)


@pytest.mark.parametrize("n", [(150, 131, 10), (70, 64, 3), (33, 100, 70)])
def test_looked_up_cells_are_counted_as_products_are(monkeypatch, n):
    rng, (n1, n2, words) = np.random.default_rng(1), n
    some = [rng.random((k, words * 64)) < rng.random((k, 1)) * share for k in (n1, n2) for share in (0.05, 1.0)]
    some[0][3], some[2][0] = False, False
    want = [x.astype(int) @ y.astype(int).T for x, y in ((some[0], some[3]), (some[1], some[2]), (some[1], some[3]))]
    keep = lambda x: pairs.opened(pa.py_buffer(pairs.stored(packed(x))), len(x), words)
    for make in (packed, keep):
        for least in (0, 16, 1 << 40):  # lists always where they are shorter, by their cost, never
            monkeypatch.setattr(pairs, "LISTED", least)
            left, right = (pairs.Tile(a, {"t": make(x), "a1": make(y)}, {}) for a, x, y in ((0, *some[:2]), (1000, *some[2:])))
            names = [(["t"], ["a1"]), (["a1"], ["t"]), (["a1"], ["a1"]), (["t"], ["t", "a1"])]
            got = pairs.shared(left, right, slice(5, n1 - 2), names)
            for x, y in zip(got, [*want, want[0] + some[0].astype(int) @ some[2].astype(int).T], strict=True):
                assert (x == y[5 : n1 - 2]).all()
            assert (left.degrees("t") == some[0].sum(axis=1)).all()


def test_noisy_lists_made_as_tiles_are_those_of_words(spark):
    g, cells = graph(spark)
    noise = Noise((4, 11), "xxhash64")
    want = {(r["seed"], r["u"], r["blk"]): (r["a1"], r["a2"]) for r in vertex_side.randomize(g, 1.3, noise, 2).collect()}
    degrees = released(est.noisy_degrees(g, 0.1, noise), "degrees")
    tile, found = pairs.tile_of(150, 130, 3, 2), {}
    for r in vertex_side.noisy_tiles(g, 1.3, noise, 2, degrees).collect():
        lists = {c: pairs.Tile(0, {c: pairs.opened(pa.py_buffer(bytes(r[c])), min(tile, 150 - r["tile"] * tile), 3)}, {}).packed(c) for c in ("a1", "a2", "t")}
        for i, (x, y) in enumerate(zip(lists["a1"].tolist(), lists["a2"].tolist(), strict=True)):
            found |= {(r["seed"], r["tile"] * tile + i, b): (x[b], y[b]) for b in range(3)}
        bits = np.unpackbits(lists["t"].view(np.uint8), axis=1, bitorder="little")[:, :130]
        assert (bits == cells[r["tile"] * tile :][: len(bits)]).all()
    assert found == want
    sent = vertex_side.noisy_tiles(g, 1.3, noise)
    assert sent.columns == ["seed", "tile", "a1"] and {(r["seed"]) for r in sent.collect()} == {4, 11}


@pytest.mark.parametrize("kind", ["md5", "xxhash64"])
def test_sums_of_powers_hold_the_histogram_of_classes(spark, monkeypatch, kind):
    """No class of pairs is a row: with many cells there are about as many of them as pairs."""
    g, _ = graph(spark)
    noise = Noise((1, 2), kind)
    noisy, qs = released(est.randomize(g, 1.0, noise), "noisy"), [1, 2, 3, 4, 7]
    classes = released(curator.tuple_classes(noisy, 2, 150, 130, seeds=2), "classes")
    want = curator.whole_histograms(curator.motif_histogram(classes, 2, qs), 2)
    moments = curator.pair_moments(noisy, 150, 130, 7, seeds=2)
    assert {(s, q): curator.pair_histogram(moments[s], 130, q) for s in (1, 2) for q in qs} == want
    plugged = {(r["seed"], r["q"]): r["estimate"] for r in curator.plugged_in(classes, noise.runs(spark), 2, qs).collect()}
    assert {(s, q): curator.pair_plugged_in(moments[s], q) for s in (1, 2) for q in qs} == pytest.approx(plugged)
    monkeypatch.setattr(curator, "pair_classes", lambda *a, **k: pytest.fail("classes of pairs are rows"))
    found = {(r["seed"], r["method"], r["q"]): r["estimate"] for r in est.estimates(g, 2, qs, Budget(), noise, ["noisy_plugin", "one_round_debias"]).collect()}
    assert len(found) == 20 and {k[::2]: x for k, x in found.items() if k[1] == "noisy_plugin"} == pytest.approx(plugged)


def test_power_sums_are_exact_whatever_their_size():
    rng = np.random.default_rng(2)
    powers = [(a, b) for a in range(8) for b in range(8 - a)]
    for most in (3, 1 << 11, 1 << 18):
        x, y = rng.integers(-most, most, 999), rng.integers(-most, most, 999)
        assert curator._power_sums(x, y, powers) == {(a, b): sum(i**a * j**b for i, j in zip(x.tolist(), y.tolist())) for a, b in powers}


def test_a_falling_product_counts_sets():
    assert [sum(x * 6**a for (a, _), x in curator._falling({(1, 0): 1}, k).items()) for k in range(4)] == [1, 6, 30, 6 * comb(6, 3)]
