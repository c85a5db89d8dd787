"""What replaying SQL cannot see: means and variances over many runs, and printed variants that must fail."""

from math import comb

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeveil.functions.channel import Budget, Channel, likelihood_ratio, printed_variance_3, reports_of, sensitivity, tuple_variance
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, measures, vertex_side
from edgeveil.operators import estimators as est
from edgeveil.operators.estimators import Method
from edgeveil.operators.exact import brute_force_histogram, common_neighbours, exact
from edgeveil.sources.graphs import BipartiteGraph, released

RUNS = Noise(tuple(range(1, 401)), "xxhash64")
BUDGET = Budget(3.0)


@pytest.fixture(scope="module")
def graph(spark):
    rng = np.random.default_rng(5)
    edges = {(u, v) for u in range(7) for v in range(40) if rng.random() < 0.3}
    return BipartiteGraph(spark.createDataFrame(sorted(edges), "u long, v long").cache(), 7, 40), edges


def fair(rows, truth, by=4):
    x = np.array([r["estimate"] for r in rows])
    return abs(x.mean() - truth) < by * x.std(ddof=1) / np.sqrt(len(x))


@pytest.mark.parametrize("p,q", [(2, 2), (2, 3), (3, 2), (4, 2)])
def test_methods_are_unbiased(graph, p, q):
    g, _ = graph
    truth = float(exact(g, p, q, "upper").first()["n"])
    methods = ["one_round_debias", "all_centre", "all_centre_dual"] if q == 2 else ["one_round_debias"]
    rows = est.estimates(g, p, q, BUDGET, RUNS, methods).collect()
    for m in methods:
        mine = [r for r in rows if r["method"] == m]
        assert len(mine) == 400 and fair(mine, truth), (m, truth, np.mean([r["estimate"] for r in mine]))
    if p == 2:
        fixed = est.estimates(g, 2, q, BUDGET, RUNS, {"m": Method("single")}, cumulant_fix=q == 3).collect()
        assert fair(fixed, truth)


def test_the_plug_in_counts_what_is_expected_of_it(graph):
    g, edges = graph
    h = brute_force_histogram(edges, 7, 12, 2, 2)
    small = BipartiteGraph(g.edges.where("v < 12"), 7, 12)
    rows = est.estimates(small, 2, 2, Budget(1.0), RUNS, ["noisy_plugin"]).collect()
    assert fair(rows, curator.plugin_expectation(h, 2, 2, 1.0)) and not fair(rows, h[-1])


def test_histogram_equals_set_by_set(graph, spark):
    g, _ = graph
    small = BipartiteGraph(g.edges.where("v < 12"), 7, 12)
    noisy = released(est.randomize(small, 1.0, Noise(3)), "noisy")
    edges = {(r["u"], r["v"]) for r in est.noisy_edges(noisy).collect()}
    for p, q in ((2, 3), (3, 2)):
        found = curator.whole_histograms(curator.motif_histogram(curator.tuple_classes(noisy, p, 7, 12), p, [q]), p)[3, q]
        assert found == brute_force_histogram(edges, 7, 12, p, q)


def test_reports_have_the_claimed_mean_and_variance(graph, spark):
    g, edges = graph
    ch = Channel(BUDGET.parts[1])
    for p, copies in ((2, 1), (2, 2), (3, 1)):
        noisy = released(est.randomize(g, BUDGET.parts[1], RUNS, copies), "noisy")
        r = vertex_side.reports(g, noisy, p, BUDGET, RUNS, (1,), (p - 1,))
        others = "".join(str(i) for i in range(2, p + 1))
        seen = r.where(" AND ".join(f"x{i + 1} = {i}" for i in range(p))).agg(F.avg(f"r_1_{others}_{copies}").alias("m"), F.var_samp(f"r_1_{others}_{copies}").alias("v")).first()
        lists = [{v for u, v in edges if u == i} for i in range(p)]
        common = len(set.intersection(*lists))
        theta = ch.theta / copies
        variance = 2 * ch.gamma ** (2 * p - 2) / BUDGET.parts[2] ** 2 + theta ** (p - 1) * len(lists[0])
        if p == 3:
            variance += theta * (len(lists[0] & lists[1]) + len(lists[0] & lists[2]))
        assert abs(seen["m"] - common) < 4 * np.sqrt(variance / 400)
        assert 0.75 < seen["v"] / variance < 1.3


def test_laplace_scale_and_flip_rate(spark):
    noise = Noise(7, "xxhash64")
    d = spark.range(20_000).withColumn("seed", F.lit(7).cast("long")).select(noise.laplace(2.0, "x", F.col("id")).alias("x")).agg(F.avg("x").alias("m"), F.var_samp("x").alias("v"), F.avg(F.abs("x")).alias("a")).first()
    assert abs(d["m"]) < 0.09 and abs(d["v"] / 8 - 1) < 0.08 and abs(d["a"] / 2 - 1) < 0.05


def test_printed_variants_fail(graph, spark):
    """The exponent's sign, moments from q = 4 on, the variance for q = 3, and a centre chosen by the degree that also gives its variance."""
    g, edges = graph
    truth = float(exact(g, 2, 2, "upper").first()["n"])
    mu = np.exp(-1.0)
    small = BipartiteGraph(g.edges.where("v < 12"), 7, 12)
    classes = curator.tuple_classes(released(est.randomize(small, 1.0, RUNS), "noisy"), 2, 7, 12)
    h = curator.whole_histograms(curator.motif_histogram(classes, 2, [2]), 2)
    wrong = [{"estimate": sum(x * (-mu) ** i for i, x in enumerate(counts)) / (1 - mu) ** 4} for counts in h.values()]
    inside = brute_force_histogram({e for e in edges if e[1] < 12}, 7, 12, 2, 2)
    assert fair(wrong, inside[0]) and not fair(wrong, inside[-1])  # it counts the empty sets
    four, off = float(exact(g, 2, 4, "upper").first()["n"]), {}
    for moments in ("hermite", "printed"):
        x = np.array([r["estimate"] for r in est.estimates(g, 2, 4, Budget(1.0), RUNS, {"m": Method("average")}, moments=moments).collect()])
        off[moments] = x.mean() - four
    assert off["printed"] < -4 * x.std() / 20 and abs(off["printed"]) > 3 * abs(off["hermite"])
    assert printed_variance_3(1.5, 1.0) < 0 < tuple_variance(1.5, 1.0, 3)
    low, by_degree = ([r["estimate"] for r in est.estimates(g, 2, 2, Budget(1.0), RUNS, {"m": Method("single", centre=c)}).collect()] for c in ("lowest_id", "min_noisy_degree"))
    assert abs(np.mean(low) - truth) < 4 * np.std(low) / 20 and np.isfinite(by_degree).all()


def test_order_of_errors(graph):
    g, _ = graph
    truth = float(exact(g, 2, 2, "upper").first()["n"])
    rows = est.estimates(g, 2, 2, Budget(1.0), RUNS).collect()
    error = {m: np.mean([abs(r["estimate"] - truth) for r in rows if r["method"] == m]) for m in est.METHODS}
    assert error["all_centre_dual"] < error["all_centre"] < error["single_centre"] and error["all_centre_dual"] < error["noisy_plugin"]
    better = est.estimates(g, 2, 2, Budget(2.0), RUNS, ["all_centre_dual"]).collect()
    assert np.mean([abs(r["estimate"] - truth) for r in better]) < error["all_centre_dual"]


def test_edge_cases(spark):
    g = BipartiteGraph(spark.createDataFrame([(0, 0), (0, 1), (0, 2)], "u long, v long"), 3, 65)
    loud = Budget(1e5)
    noise = Noise(1, "xxhash64")
    assert est.single_centre(g, 1, 2, loud, noise).first()[0] == pytest.approx(3, abs=0.1)  # stars
    assert est.all_centre(g, 2, 1, loud, noise).first()[0] == pytest.approx(0, abs=0.1)
    assert est.all_centre(g, 4, 1, loud, noise).first()[0] == 0.0
    none = BipartiteGraph(g.edges.limit(0), 3, 65)
    assert est.noisy_plugin(none, 2, 2, 30.0, noise).first()[0] == 0.0 and exact(none, 2, 2).first()["n"] == 0
    for bad in (lambda: est.all_centre(g, 0, 2, loud, noise), lambda: est.all_centre(g, 2, 0, loud, noise), lambda: Noise(1, "other")):
        with pytest.raises(ValueError):
            bad()
    whole = BipartiteGraph(spark.createDataFrame([(u, v) for u in range(5) for v in range(70)], "u long, v long"), 5, 70)
    assert int(exact(whole, 2, 3).first()["n"]) == comb(5, 2) * comb(70, 3)
    wide = BipartiteGraph(spark.createDataFrame([(u, v) for u in range(2) for v in range(50)], "u long, v long"), 2, 50_693)
    assert exact(wide, 2, 10, "upper").first()["n"] == pytest.approx(comb(50, 10))


def test_sides_and_samples(graph):
    g, _ = graph
    loud, noise = Budget(1e5), Noise(1, "xxhash64")
    truth = float(exact(g, 3, 2, "upper").first()["n"])
    for side in ("upper", "lower", "auto"):
        assert est.all_centre_dual(g, 3, 2, loud, noise, side=side).first()[0] == pytest.approx(truth, abs=0.5)
    assert est.all_centre(g, 3, 2, loud, noise, tau=20, sample="vertices").first()[0] == pytest.approx(truth, rel=0.6)
    assert est.combine_sides(g, 2, 2, loud, noise).first()["estimate"] == pytest.approx(float(exact(g, 2, 2).first()["n"]), rel=0.01)
    report = est.local_count_report(g, 2, loud, noise, 30).first()["estimate"]
    assert report == pytest.approx(float(exact(g, 2, 2).first()["n"]), rel=0.05)


def test_tiles_change_nothing(graph):
    from edgeveil.operators import blocks

    g, _ = graph
    noisy = released(est.randomize(g, 1.0, Noise((1, 2))), "noisy")
    wide = released(blocks.widen(noisy, 3), "wide")
    sums = {"n": [("a1", 1), ("a1", 2), ("a1", 3)]}
    one, many = (sorted(map(tuple, blocks.tuple_sums(wide, 3, sums, 7, tile=t).collect())) for t in (64, 2))
    assert one == many and len(one) == 2 * comb(7, 3)
    plan = blocks.tuple_sums(wide, 3, sums, 7, tile=2)._jdf.queryExecution().optimizedPlan().toString()
    assert "tile1" in plan and "Cartesian" not in blocks.tuple_sums(wide, 3, sums, 7, tile=2)._jdf.queryExecution().sparkPlan().toString()


def test_curator_reads_no_edges(graph, spark, tmp_path):
    """The curator's plans end at released tables, which hold no true bits."""
    g, _ = graph
    g.edges.write.parquet(f"{tmp_path}/edges")
    h = BipartiteGraph(spark.read.parquet(f"{tmp_path}/edges"), 7, 40)
    noise = Noise(1, "xxhash64")
    noisy, degrees = released(est.randomize(h, 1.0, noise, 2), "noisy"), released(est.noisy_degrees(h, 0.5, noise), "degrees")
    sent = vertex_side.reports(h, noisy, 2, Budget(), noise, (1, 2), (1,))
    assert sorted(noisy.columns) == ["a1", "a2", "blk", "seed", "u"] and not [c for c in sent.columns if c.startswith(("n_", "t"))]
    for df in (curator.tuple_classes(noisy, 2, 7, 40), curator.tuple_estimates(sent, degrees, 2, Budget(), "average", 2), curator.noisy_edges(noisy)):
        assert df.inputFiles() and not [f for f in df.inputFiles() if "edges" in f or "private" in f]


def test_privacy_of_the_mechanisms(spark):
    for eps in (0.3, 1.0, 2.0):
        assert likelihood_ratio("flip", eps) == pytest.approx(np.exp(eps)) and likelihood_ratio("laplace", eps) <= np.exp(eps) + 1e-9
    gamma = Channel(0.6).gamma
    rng = np.random.default_rng(1)
    for p in (2, 3):  # one more neighbour moves a report by at most the sensitivity, which is attained
        moves = [abs(np.prod(np.where(rng.random(p - 1) < 0.5, gamma, 1 - gamma))) for _ in range(200)]
        assert max(moves) <= sensitivity("report", gamma, p) + 1e-12 and max(moves) == pytest.approx(sensitivity("report", gamma, p))
    assert sensitivity("degree", gamma) == 1 and sensitivity("report", gamma, 2, "printed") == pytest.approx(gamma**2)
    rows = {(r["owner"], r["kind"]): r for r in measures.ledger(spark, 10, 2, Budget(), "all_centre_dual").collect()}
    assert rows["all", "parallel"]["eps"] == pytest.approx(1.0) and rows["all", "one secret"]["eps"] == pytest.approx(1.65)
    assert rows["upper", "sequential"]["strict_eps"] == pytest.approx(0.65 + 0.35 * 9) and rows["curator", "post"]["eps"] == 0
    assert reports_of(9, 3) == 1 + 8 + 28 and reports_of(9, 3, "all_centre") == 36
    strict = Budget().strict(10, 2, "all_centre_dual")
    assert {(r["owner"], r["kind"]): r for r in measures.ledger(spark, 10, 2, strict, "all_centre_dual").collect()}["upper", "sequential"]["strict_eps"] == pytest.approx(1.0)


def test_common_neighbours_and_lower_bound(graph, spark):
    g, edges = graph
    rows = {(r["x1"], r["x2"]): r["w"] for r in common_neighbours(g, 2).collect()}
    assert rows == {(a, b): len({v for u, v in edges if u == a} & {v for u, v in edges if u == b}) for a in range(7) for b in range(a + 1, 7)}
    loss = measures.least_loss(g, 2, BUDGET, 1).first()["loss"]
    seen = np.var([r["estimate"] for r in est.estimates(g, 2, 2, BUDGET, RUNS, ["all_centre"]).collect()], ddof=1)
    assert seen > 0.8 * loss


def test_rand_noise_and_errors(graph, spark):
    g, _ = graph
    n = est.noisy_edges(est.randomize(g, 1.0, Noise(5, "rand"))).count()
    assert 60 < n < 160
    runs = spark.createDataFrame([("m", 3.0, 2.0), ("m", 1.0, 2.0), ("z", 1.0, 0.0)], "method string, estimate double, truth double")
    rows = {r["method"]: r for r in measures.errors(runs).collect()}
    assert rows["m"]["rel_err"] == 0.5 and rows["m"]["bias"] == 0 and rows["m"]["l2"] == 1 and rows["z"]["rel_err"] is None
