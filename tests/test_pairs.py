from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeveil.functions import keyed
from edgeveil.functions.channel import Budget, Channel
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, exact, pairs, vertex_side
from edgeveil.operators import estimators as est
from edgeveil.operators.blocks import pack
from edgeveil.sources.graphs import BipartiteGraph, released, shared_dir


def graph(spark, n1=150, n2=130, seed=2):
    """Ids of one to three digits, more than a tile of 64, and vertices without edges."""
    cells = np.random.default_rng(seed).random((n1, n2)) < 0.2
    cells[[3, 70, n1 - 1]] = False
    return BipartiteGraph(spark.createDataFrame([(int(u), int(v)) for u, v in zip(*cells.nonzero())], "u long, v long"), n1, n2), cells


@pytest.mark.parametrize("kind", ["md5", "xxhash64"])
def test_draws_over_arrays_are_those_of_columns(spark, kind):
    x, y = np.array([0, 7, 9, 10, 99, 100, 12345]), np.array([1, 8, 11, 456, 99999, 100000])
    rows = spark.createDataFrame([(17, int(a), int(b)) for a in x for b in y], "seed long, a long, b long")
    two, one = (Noise(17, kind).laplace(2.0, "report", *k) for k in ((F.col("a"), F.col("b")), (F.col("a"),)))
    got = rows.select(two.alias("two"), one.alias("one")).collect()
    assert np.allclose([r["two"] for r in got], keyed.laplace(kind, 2.0, 17, "report", x, y).ravel(), atol=1e-12)
    assert np.allclose([r["one"] for r in got], np.repeat(keyed.laplace(kind, 2.0, 17, "report", x), len(y)), atol=1e-12)


def test_a_long_stream_name_gives_the_same_draws():
    x, stream = np.array([5, 123456789]), "s" * 40
    from hashlib import md5

    want = [[(int(md5(f"1|{stream}|{a}|{b}".encode()).hexdigest()[:13], 16) + 0.5) / (1 << 52) for b in x.tolist()] for a in x.tolist()]
    assert keyed.uniform("md5", 1, stream, x, x).tolist() == want


def test_pairs_by_tiles_equal_tuples_by_joins(spark, monkeypatch):
    """All methods and options, several runs; and no report of a pair becomes a table."""
    g, _ = graph(spark)
    kinds = {"single_centre": est.Method("single"), "degree": est.Method("single", centre="min_noisy_degree"), "copies": est.Method("single", 2), "all": est.Method("average"), "dual": est.Method("average", 2)}
    run = lambda: {(r["seed"], r["method"], r["q"]): (r["estimate"], r["var"]) for r in est.estimates(g, 2, [2, 4], Budget(), Noise((1, 2), "xxhash64"), {"noisy_plugin": None, "one_round_debias": None} | kinds, variance=True).collect()}
    with monkeypatch.context() as m:
        m.setattr(pairs, "fits", lambda n2: False)
        joined = run()
    monkeypatch.setattr(vertex_side, "reports", lambda *a, **k: pytest.fail("reports of pairs are kept"))
    monkeypatch.setattr(curator, "tuple_sums", lambda *a, **k: pytest.fail("pairs are shuffled"))
    tiled = run()
    assert tiled.keys() == joined.keys()
    for k, (a, var) in joined.items():
        assert tiled[k][0] == pytest.approx(a, rel=1e-9) and tiled[k][1] == (None if var is None else pytest.approx(var, rel=1e-9))
    monkeypatch.setattr(est, "MOVED", 1)  # a pass for each run
    assert {k: v[0] for k, v in run().items()} == pytest.approx({k: v[0] for k, v in tiled.items()})


def test_classes_and_common_neighbours_move_no_pair(spark):
    g, cells = graph(spark)
    want = {(i, j): int((cells[i] & cells[j]).sum()) for j in range(150) for i in range(j)}
    found = exact.common_neighbours(g, 2)
    assert {(r["x1"], r["x2"]): r["w"] for r in found.collect()} == want
    assert "HashAggregate" not in found._jdf.queryExecution().executedPlan().toString()
    assert {(r["x1"], r["x2"]): r["w"] for r in exact.exact_by_tuple(g, 2, 7).collect()} == {k: w for k, w in want.items() if w >= 7}
    noisy = released(est.randomize(g, 30.0, Noise(1)), "noisy")
    classes = curator.tuple_classes(noisy, 2, 150, 130)
    assert {(r["s0"] + r["s1"] + r["s2"]) for r in classes.collect()} == {130}
    assert classes.agg(F.sum(F.col("s2") * F.col("n"))).first()[0] == sum(want.values())


def test_runs_with_graphs_of_their_own(spark):
    (a, x), (b, y) = graph(spark, 90, 70, 1), graph(spark, 90, 70, 4)
    both = a.edges.withColumn("seed", F.lit(5).cast("long")).unionByName(b.edges.withColumn("seed", F.lit(6).cast("long")))
    found = {(r["seed"], r["x1"], r["x2"]): r["w"] for r in exact.exact_by_tuple(BipartiteGraph(both, 90, 70), 2, 2).collect()}
    assert found == {(s, i, j): w for s, c in ((5, x), (6, y)) for j in range(90) for i in range(j) if (w := int((c[i] & c[j]).sum())) >= 2}


def test_options_over_arrays_equal_those_of_columns(spark, monkeypatch):
    g, _ = graph(spark)
    some = {"full": est.Method("single", subsets="full", clip_variance=True), "dual": est.Method("average", 2, subsets="full")}
    cases = ({"moments": "printed", "q": [1, 4]}, {"degree_var_fix": True, "q": [4, 5], "nonneg": True}, {"cumulant_fix": True, "q": 3}, {"scale_exponent": "printed", "q": 2})
    run = lambda **o: {(r["method"], r["q"]): r["estimate"] for r in est.estimates(g, 2, o.pop("q"), Budget(), Noise(3, "xxhash64"), some, **o).collect()}
    tiled = [run(**dict(o)) for o in cases]
    monkeypatch.setattr(pairs, "fits", lambda n2: False)
    for o, got in zip(cases, tiled, strict=True):
        assert got == pytest.approx(run(**dict(o)), rel=1e-9)


def test_pairs_leave_their_tasks_as_sums(spark, monkeypatch):
    """11,175 pairs; neither they nor their tiles stay."""
    g, _ = graph(spark)
    real, rows = pairs.pair_rows, []

    def counted(*a, **k):
        out = real(*a, **k)
        rows.append(out.count())
        return out

    monkeypatch.setattr(pairs, "pair_rows", counted)
    held = lambda: {p.name for p in Path(shared_dir(spark).removeprefix("file:")).glob("tiles-*")}
    before = held()
    est.estimates(g, 2, 2, Budget(), Noise(1), {"dual": est.Method("average", 2)}).collect()
    assert len(rows) == 1 and rows[0] < 100 and held() == before


def test_cells_drawn_at_once_are_those_of_words(spark, monkeypatch):
    g, _ = graph(spark, 90, 130)
    monkeypatch.setattr(vertex_side, "DRAWS", 64)
    noise = Noise((4, 11))
    got = {(r["seed"], r["u"], r["blk"]): (r["a1"], r["a2"]) for r in vertex_side.randomize(g, 1.0, noise, 2).collect()}
    flips = [noise.flip_word(Channel(1.0).flip, s, F.col("u"), F.col("blk")).bitwiseXOR(F.col("t")).alias(s) for s in ("upper", "lower")]
    mask = lambda x, blk: x & (-1 if blk < 2 else 3)
    want = {(r["seed"], r["u"], r["blk"]): tuple(mask(r[s], r["blk"]) for s in ("upper", "lower")) for r in pack(g, noise.runs(spark)).select("seed", "u", "blk", *flips).collect()}
    assert got == want and len(got) == 2 * 90 * 3


def test_wide_lists_do_not_stay_unpacked(monkeypatch):
    """Their parts may be small, but there are many of them."""
    packed = np.random.default_rng(1).integers(-(2**63), 2**63 - 1, (20, 40))
    left, right = pairs.Tile(0, {"t": packed}, {}), pairs.Tile(20, {"t": packed[::-1].copy()}, {})
    want = np.bitwise_count((packed[:, None] & packed[::-1][None]).view(np.uint64)).sum(axis=2)
    monkeypatch.setattr(pairs, "CELLS", 256)
    for most, kept in ((1 << 20, True), (100_000, False)):
        monkeypatch.setattr(pairs, "UNPACKED", most)
        left._bits.clear(), right._bits.clear()
        assert (pairs.shared(left, right, slice(0, 20), [(["t"], ["t"])])[0] == want).all()
        assert bool(left._bits) == kept


def test_few_large_tiles_are_worked_on_in_parts(spark, monkeypatch):
    """Lists are moved a few times, not once for every part; a task has as many tiles to meet as any other."""
    assert pairs.moved(90_000, 720, 1) < 150e6  # 389 MB with a tile for every part
    g, cells = graph(spark, 300)
    w = cells.astype(int) @ cells.T.astype(int)
    monkeypatch.setattr(pairs, "tile_of", lambda *a: 128)
    monkeypatch.setattr(pairs, "PART", 50)
    found = exact.common_neighbours(g, 2)
    assert sorted((r["x1"], r["x2"], r["w"]) for r in found.collect()) == [(i, j, w[i, j]) for i in range(300) for j in range(i + 1, 300)]
    sizes = [n for n in found.rdd.mapPartitions(lambda rows: [sum(1 for _ in rows)]).collect()]
    assert len(sizes) == 6 and min(sizes) > 0
    noisy = released(est.randomize(g, 30.0, Noise(1)), "noisy")
    assert curator.tuple_classes(noisy, 2, 300, 130).agg(F.sum("n"), F.sum(F.col("s2") * F.col("n"))).first()[:] == (300 * 299 // 2, int(np.triu(w, 1).sum()))


def test_counts_leave_python_as_lists(spark, monkeypatch):
    """11,175 pairs, a row for every vertex and part of a tile."""
    g, cells = graph(spark)
    real, rows = pairs.pair_rows, []

    def counted(*a, **k):
        out = real(*a, **k)
        rows.append(out.count())
        return out

    monkeypatch.setattr(pairs, "pair_rows", counted)
    w = cells.astype(int) @ cells.T.astype(int)
    found = {(r["x1"], r["x2"]): r["w"] for r in exact.common_pairs(g, 7).collect()}
    assert found == {(i, j): w[i, j] for i in range(150) for j in range(i + 1, 150) if w[i, j] >= 7}
    assert len(rows) == 1 and rows[0] <= 3 * 150
