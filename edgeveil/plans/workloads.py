"""The registered queries of the counting methods, with SQL that replays the same noise, and the experiment grids."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from math import comb

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.functions.channel import Budget, Channel, choose_float, transition_matrix, unflipped_histogram
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, diagnostics, exact, measures, sampling, vertex_side
from edgeveil.operators import estimators as est
from edgeveil.operators.estimators import METHODS, Method
from edgeveil.plans import replay
from edgeveil.sources import graphs
from edgeveil.sources.graphs import DUCK, BipartiteGraph, load, stats

NOISE, BUDGET, FAST = Noise(1), Budget(), "xxhash64"
#: The budgets and shares of the experiments, and their default method list.
SWEEP = tuple(round(0.4 + 0.2 * i, 1) for i in range(7))
SHARES = tuple(round(0.1 * i, 1) for i in range(1, 10))
ALL, ROUNDS = tuple(METHODS), tuple(m for m, how in METHODS.items() if how)
QUERIES, SQL = {}, {}


def _add(name, run, sql=None):
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def rounded(x: Column) -> list[Column]:
    """lead and power: six decimals of the leading digit, and the power of ten."""
    power = F.floor(F.log10(F.abs(x)))
    return [F.when(x == 0, 0.0).otherwise(F.round(x / F.pow(F.lit(10.0), power), 6)).alias("lead"), F.when(x == 0, 0).otherwise(power).cast("long").alias("power")]


def budget_of(share: float, eps: float = 1.0) -> Budget:
    return Budget(eps, (0.05, share, round(0.95 - share, 10)))


def sweep(graph: BipartiteGraph, p: int, qs: Sequence[int], budgets: Sequence[Budget], methods: Sequence[str] = ALL, seeds: Sequence[int] = (1,), kind: str = "md5", **options) -> DataFrame:
    """eps, graph_share, method, seed, q, estimate: seeds, methods and q of a budget share their passes, and all budgets the edges."""
    graph = BipartiteGraph(graphs.released(graph.edges, "edges"), graph.n1, graph.n2)
    one = lambda b: est.estimates(graph, p, qs, b, Noise(tuple(seeds), kind), methods, **options).withColumns({"eps": F.lit(b.eps), "graph_share": F.lit(b.shares[1])})
    return reduce(lambda a, b: a.unionByName(b), [one(b) for b in budgets]).select("eps", "graph_share", "method", "seed", "q", "estimate")


def errors_of(runs: DataFrame, graph: BipartiteGraph, p: int, by: Sequence[str] = ("eps", "graph_share", "method", "q")) -> DataFrame:
    """runs with their truth -> rel_err, bias, bias_se, l2, runs by the given columns."""
    spark = graph.edges.sparkSession
    qs = [r["q"] for r in runs.select("q").distinct().collect()]
    truth = spark.createDataFrame([(q, float(exact.exact(graph, p, q).first()["n"])) for q in qs], "q int, truth double")
    return measures.errors(runs.join(F.broadcast(truth), "q"), tuple(by))


# graphs and exact counts
for _r in DUCK:
    _sql, _n1, _n2 = DUCK[_r]
    _add(f"graph_stats_{_r}", lambda s, d, r=_r: stats(load(s, d, r)), f"""WITH e AS ({_sql}), u AS (SELECT count(*) AS c FROM e GROUP BY u), v AS (SELECT count(*) AS c FROM e GROUP BY v),
k AS (SELECT CAST(({_n1}) AS BIGINT) AS n1, CAST(({_n2}) AS BIGINT) AS n2, (SELECT count(*) FROM e) AS m)
SELECT n1, n2, m, m / CAST(n1 * n2 AS DOUBLE) AS density, (SELECT count(*) FROM u) AS seen_u, (SELECT count(*) FROM v) AS seen_v, (SELECT max(c) FROM u) AS max_u, (SELECT max(c) FROM v) AS max_v FROM k""")

for _r, _p, _q, _side in (
    ("bulk", 2, 2, "auto"), ("ret", 2, 2, "auto"), ("ret", 2, 3, "upper"), ("ret", 2, 4, "upper"), ("hour", 3, 3, "upper"), ("hour", 3, 4, "upper"), ("nation", 2, 2, "upper"), ("day", 2, 2, "lower"),
    ("prop", 2, 2, "upper"), ("link", 2, 2, "upper"), ("type", 2, 2, "upper"), ("brand", 2, 2, "lower"), ("doc", 2, 2, "upper"), ("conv", 2, 2, "upper"), ("literal", 2, 3, "upper"), ("literal_more", 2, 3, "lower"),
):
    _add(f"exact_{_p}{_q}_{_r}_{_side}", lambda s, d, r=_r, p=_p, q=_q, side=_side: est.exact(load(s, d, r), p, q, side).select(F.col("n").cast("long").alias("n")), replay.exact(_r, _p, _q))
_add("exact_by_tuple_23_hour", lambda s, d: est.exact_by_tuple(load(s, d, "hour"), 2, 3), f"WITH e AS ({DUCK['hour'][0]}) SELECT a.u AS x1, b.u AS x2, count(*) AS w FROM e a JOIN e b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2 HAVING count(*) >= 3")
_add("common_neighbours_hour", lambda s, d: exact.common_neighbours(load(s, d, "hour"), 2).drop("seed"), f"{replay.cells('hour', 1.0)} SELECT a.u AS x1, b.u AS x2, CAST(sum(a.t * b.t) AS BIGINT) AS w FROM cell a JOIN cell b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2")
_add("top_pairs_ret", lambda s, d: exact.top_pairs(load(s, d, "ret"), 20), f"WITH e AS ({DUCK['ret'][0]}) SELECT a.u AS x1, b.u AS x2, count(*) AS w FROM e a JOIN e b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2 ORDER BY w DESC, x1, x2 LIMIT 20")

# every method, one run
for _r, _p, _q in (("ret", 2, 2), ("ret", 2, 3), ("hour", 2, 2), ("nation", 3, 2), ("nation", 3, 3)):
    for _m in ALL:
        _add(f"{_m}_{_p}{_q}_{_r}", lambda s, d, r=_r, p=_p, q=_q, m=_m: est.estimates(load(s, d, r), p, q, BUDGET, NOISE, [m]).select(F.round("estimate", 1).alias("estimate")),
             f"SELECT round(estimate, 1) AS estimate FROM ({replay.estimates(_r, _m, _p, [_q], BUDGET)})")


def _lead(runs: DataFrame) -> DataFrame:
    return runs.select("method", "q", *rounded(F.col("estimate")))


def _lead_sql(recipe: str, p: int, qs, methods, budget: Budget = BUDGET) -> str:
    return " UNION ALL ".join(f"SELECT '{m}' AS method, CAST(q AS INT) AS q, {replay.rounded('estimate')} FROM ({replay.estimates(recipe, m, p, qs, budget)})" for m in methods)


# p = 1 and q = 1, q = 4..10 at p = 2 and 3, and p = 4
for _r, _p, _qs, _ms in (("hour", 2, (1, 2, 3, 4, 5, 6, 7, 8, 9, 10), ("noisy_plugin", *ROUNDS)), ("nation", 2, (4, 5, 10), ("noisy_plugin", *ROUNDS)), ("nation", 3, (4, 5, 10), ("noisy_plugin", *ROUNDS)), ("hour", 1, (1, 2, 3), ("noisy_plugin", "single_centre", "all_centre")), ("nation", 4, (2, 4), ("noisy_plugin", *ROUNDS)), ("nation", 2, (4,), ("one_round_debias",))):
    _add(f"methods_{_p}q_{_r}" + ("" if len(_qs) > 1 else f"_{_ms[0]}_{_qs[0]}"), lambda s, d, r=_r, p=_p, qs=_qs, ms=_ms: _lead(est.estimates(load(s, d, r), p, qs, BUDGET, NOISE, ms)), _lead_sql(_r, _p, _qs, _ms))

# options
_OPTIONS = {
    "single_centre_two_copies_22_hour": ("hour", 2, 2, Method("single", 2), {}, {}),
    "single_centre_min_degree_22_hour": ("hour", 2, 2, Method("single", centre="min_noisy_degree"), {}, {}),
    "single_centre_lowest_id_32_nation": ("nation", 3, 2, Method("single", centre="lowest_id"), {}, {}),
    "all_centre_no_covariance_32_nation": ("nation", 3, 2, Method("average", covariance=False), {}, {}),
    "cumulant_fix_single_23_hour": ("hour", 2, 3, Method("single"), {"cumulant_fix": True}, {"fix": True}),
    "cumulant_fix_dual_23_hour": ("hour", 2, 3, Method("average", 2), {"cumulant_fix": True}, {"fix": True}),
    "printed_moments_24_hour": ("hour", 2, 4, Method("average"), {"moments": "printed"}, {"printed": True}),
}
for _name, (_r, _p, _q, _how, _o, _so) in _OPTIONS.items():
    _add(_name, lambda s, d, r=_r, p=_p, q=_q, how=_how, o=_o: est.estimates(load(s, d, r), p, q, BUDGET, NOISE, {"m": how}, **o).select(*rounded(F.col("estimate"))), f"SELECT {replay.rounded('estimate')} FROM ({replay.rounds(_r, _how, _p, [_q], BUDGET, 1, **_so)})")
_add("strict_budget_22_hour", lambda s, d: (lambda g: est.estimates(g, 2, 2, BUDGET.strict(g.n1, 2, "all_centre"), NOISE, ["all_centre"]))(load(s, d, "hour")).select(*rounded(F.col("estimate"))))
_add("lower_side_22_day", lambda s, d: _lead(est.estimates(load(s, d, "day"), 2, 2, BUDGET, NOISE, ("noisy_plugin", *ROUNDS), side="lower")))
_add("combined_sides_22_day", lambda s, d: est.combine_sides(load(s, d, "day"), 2, 2, BUDGET, NOISE))
_add("degree_var_fix_24_hour", lambda s, d: _lead(est.estimates(load(s, d, "hour"), 2, 4, BUDGET, NOISE, ROUNDS, degree_var_fix=True, nonneg=True)))
_add("local_count_report_22_hour", lambda s, d: est.local_count_report(load(s, d, "hour"), 2, BUDGET, Noise(1, FAST), 128))

# what is released, and steps of the methods
_add("noisy_edges_hour", lambda s, d: est.noisy_edges(est.randomize(load(s, d, "hour"), 1.0, NOISE)).drop("seed"), f"{replay.cells('hour', 1.0)} SELECT u, v FROM cell WHERE a1 = 1")
_add("noisy_edges_lower_hour", lambda s, d: est.noisy_edges(est.randomize(load(s, d, "hour"), 1.0, NOISE, 2), 2).drop("seed"), f"{replay.cells('hour', 1.0, 2)} SELECT u, v FROM cell WHERE a2 = 1")
_add("noisy_degrees_ret", lambda s, d: est.noisy_degrees(load(s, d, "ret"), BUDGET.parts[0], NOISE).select("u", F.round("d", 6).alias("d")),
     f"{replay.cells('ret', 1.0)} SELECT u, round(sum(t) + {replay.laplace(1, 1 / BUDGET.parts[0], 'degree', 'u')}, 6) AS d FROM cell GROUP BY u")
_classes = """SELECT sum(CASE WHEN a.a1 + b.a1 = 0 THEN 1 ELSE 0 END) AS s0, sum(CASE WHEN a.a1 + b.a1 = 1 THEN 1 ELSE 0 END) AS s1, sum(a.a1 * b.a1) AS s2
FROM cell a JOIN cell b ON a.v = b.v AND a.u < b.u GROUP BY a.u, b.u"""
_add("tuple_classes_ret", lambda s, d: est.tuple_classes(load(s, d, "ret"), 2, 1.0, NOISE).drop("seed"),
     f"{replay.cells('ret', 1.0)}, p AS ({_classes}) SELECT CAST(s0 AS BIGINT) AS s0, CAST(s1 AS BIGINT) AS s1, CAST(s2 AS BIGINT) AS s2, count(*) AS n FROM p GROUP BY s0, s1, s2")


def _histogram(spark, g, q):
    h = curator.whole_histograms(curator.motif_histogram(est.tuple_classes(g, 2, 1.0, NOISE), 2, [q]), 2)[1, q]
    return h, unflipped_histogram(h, 2, q, 1.0)


_add("motif_histogram_23_hour", lambda s, d: s.createDataFrame([(i, str(n)) for i, n in enumerate(_histogram(s, load(s, d, "hour"), 3)[0])], "i long, n string"),
     f"{replay.cells('hour', 1.0)}, p AS ({_classes}), m AS ({' UNION ALL '.join(f'SELECT {i} AS i, ' + ' + '.join(f'sum(CAST(1 AS HUGEINT) * ' + ' * '.join({0: '1', 1: f's{k}', 2: f'(s{k} * (s{k} - 1) // 2)', 3: f'(s{k} * (s{k} - 1) * (s{k} - 2) // 6)'}[x] for k, x in enumerate((3 - b - c, b, c))) + ')' for b in range(4) for c in range(4 - b) if b + 2 * c == i) + ' AS n FROM p' for i in range(7))}) SELECT CAST(i AS BIGINT) AS i, CAST(n AS VARCHAR) AS n FROM m")
_add("unflipped_histogram_23_hour", lambda s, d: s.createDataFrame(list(enumerate(_histogram(s, load(s, d, "hour"), 3)[1])), "i long, n double"))
_add("plugin_expectation_23_hour", lambda s, d: s.createDataFrame([(curator.plugin_expectation(curator.whole_histograms(curator.motif_histogram(est.tuple_classes(load(s, d, "hour"), 2, 40.0, NOISE), 2, [3]), 2)[1, 3], 2, 3, 1.0),)], "expected double").select(*rounded(F.col("expected"))),
     f"""{replay.cells('hour', 1.0)}, x AS (SELECT a.u AS ua, b.u AS ub, sum(CASE WHEN a.t + b.t = 2 THEN 1 ELSE 0 END) AS s2, sum(CASE WHEN a.t + b.t = 1 THEN 1 ELSE 0 END) AS s1, sum(CASE WHEN a.t + b.t = 0 THEN 1 ELSE 0 END) AS s0 FROM cell a JOIN cell b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2),
y AS (SELECT {' + '.join(f'{replay.choose("s0", a) if a else "1"} * {replay.choose("s1", b) if b else "1"} * {replay.choose("s2", 3 - a - b) if 3 - a - b else "1"} * {replay.d(Channel(1.0).flip ** (2 * a + b) * (1 - Channel(1.0).flip) ** (6 - 2 * a - b))}' for a in range(4) for b in range(4 - a))} AS w FROM x)
SELECT {replay.rounded('n')} FROM (SELECT sum(w) AS n FROM y)""")


def _reports(s, g, p, method, copies=1):
    how = METHODS[method]
    noisy = graphs.released(est.randomize(g, BUDGET.parts[1], NOISE, copies), "noisy")
    centres, sizes = vertex_side.needed(p, how.kind, how.by_degree(p))
    sent = vertex_side.reports(g, noisy, p, BUDGET, NOISE, centres, sizes)
    return sent, graphs.released(est.noisy_degrees(g, BUDGET.parts[0], NOISE), "degrees")


def _tuple_estimates(s, d, recipe, p, method):
    how = METHODS[method]
    sent, degrees = _reports(s, load(s, d, recipe), p, method, how.copies)
    return curator.tuple_estimates(sent, degrees, p, BUDGET, how.kind, how.copies)


for _r, _p, _m in (("ret", 2, "single_centre"), ("ret", 2, "all_centre_dual"), ("nation", 3, "single_centre"), ("nation", 3, "all_centre")):
    _xs = [f"x{i}" for i in range(1, _p + 1)]
    _add(f"tuple_estimates_{_p}_{_r}_{_m}", lambda s, d, r=_r, p=_p, m=_m, xs=_xs: _tuple_estimates(s, d, r, p, m).select(*xs, F.round("f", 6).alias("f"), F.round("s2", 6).alias("s2")),
         f"{replay.tuples(_r, METHODS[_m], _p, BUDGET)} SELECT {', '.join(_xs)}, round(f, 6) AS f, round(s2, 6) AS s2 FROM fs")

_add("sampled_tuples_3_ret", lambda s, d: sampling.sample_tuples(s, load(s, d, "ret").n1, 3, 2000, NOISE))
_add("sampled_vertices_ret", lambda s, d: sampling.sample_vertices(load(s, d, "ret").n1, 7, NOISE, s), f"SELECT u FROM (SELECT unnest(range(CAST((SELECT count(*) FROM supplier) AS BIGINT))) AS u) ORDER BY {replay.uniform(1, 'vertices', 'u')}, u LIMIT 7")
for _mode in ("tuples", "vertices"):
    _add(f"sampled_{_mode}_33_ret", lambda s, d, mode=_mode: _lead(est.estimates(load(s, d, "ret"), 3, 3, BUDGET, NOISE, ROUNDS, tau=10_000, sample=mode)))
_add("channel_table", lambda s, d: (lambda eps: graphs.read(s, d, "lineitem").select(F.round(0.4 + 0.2 * (F.col("l_linenumber") - 1), 1).alias("eps")).distinct().select("eps", *[F.round(c, 9).alias(n) for n, c in (("flip", 1 / (1 + F.exp(eps))), ("gamma", F.exp(eps) / (F.exp(eps) - 1)), ("theta", F.exp(eps) / ((F.exp(eps) - 1) * (F.exp(eps) - 1))))]))(F.col("eps")),
     "SELECT eps, round(1 / (1 + exp(eps)), 9) AS flip, round(exp(eps) / (exp(eps) - 1), 9) AS gamma, round(exp(eps) / ((exp(eps) - 1) * (exp(eps) - 1)), 9) AS theta FROM (SELECT DISTINCT round(CAST(0.4 AS DOUBLE) + CAST(0.2 AS DOUBLE) * (l_linenumber - 1), 1) AS eps FROM lineitem)")
_add("transition_matrix_23", lambda s, d: s.createDataFrame([(i, j, x) for i, row in enumerate(transition_matrix(2, 3, Channel(1.0).flip)) for j, x in enumerate(row)], "i long, j long, prob double").join(graphs.read(s, d, "lineitem").select((F.col("l_linenumber") - 1).cast("long").alias("i")).distinct(), "i").select("i", "j", F.round("prob", 12).alias("prob")),
     f"""WITH k(n, k, c) AS (VALUES {', '.join(f'({n}, {k}, {comb(n, k)})' for n in range(7) for k in range(n + 1))})
SELECT i, j, round(sum(a.c * b.c * power(r, 2 * x + j - i) * power(1 - r, 6 - 2 * x - j + i)), 12) AS prob
FROM (SELECT DISTINCT CAST(l_linenumber - 1 AS BIGINT) AS i FROM lineitem), (SELECT unnest(range(7)) AS j), (SELECT unnest(range(7)) AS x), (SELECT 1 / (1 + exp(CAST(1 AS DOUBLE))) AS r), k a, k b
WHERE a.n = i AND a.k = x AND b.n = 6 - i AND b.k = j - i + x GROUP BY i, j""")

# measures


def _load_sql(budget: Budget) -> str:
    """method, mean_bits, max_bits at p = 2 of FX ret."""
    r, r1 = Channel(budget.eps).flip, Channel(budget.parts[1]).flip
    size = lambda x, rate, cells: f"({x} * {replay.d(1 - rate)} + ({cells} - {x}) * {replay.d(rate)}) * bits"
    rows = []
    for m in ALL:
        rate, copies, down = (r, 1, 0) if METHODS[m] is None else (r1, METHODS[m].copies, METHODS[m].copies)
        mean, top = ("0", "0") if METHODS[m] is None else ("(n1 - 1) / 2 * 64", "(n1 - 1) * 64") if m == "single_centre" else ("(n1 - 1) * 64", "(n1 - 1) * 64")
        whole = size("m", rate, "n1 * n2")
        rows.append(f"SELECT '{m}' AS method, {whole} * {copies} / n1 + {down} * {whole} + {mean} AS mean_bits, {size('dm', rate, 'n2')} * {copies} + {down} * {whole} + {top} AS max_bits FROM k")
    return f"""WITH e AS ({DUCK['ret'][0]}), k AS (SELECT CAST(({DUCK['ret'][1]}) AS DOUBLE) AS n1, CAST(({DUCK['ret'][2]}) AS DOUBLE) AS n2, (SELECT CAST(count(*) AS DOUBLE) FROM e) AS m, (SELECT CAST(max(c) AS DOUBLE) FROM (SELECT count(*) AS c FROM e GROUP BY u)) AS dm,
log2(CAST(({DUCK['ret'][1]}) AS DOUBLE) * ({DUCK['ret'][2]})) AS bits) {' UNION ALL '.join(rows)}"""


_bits = lambda df, *more: df.select(*more, "method", F.round("mean_bits", 2).alias("mean_bits"), F.round("max_bits", 2).alias("max_bits"))
_add("communication_ret", lambda s, d: _bits(measures.communication(load(s, d, "ret"), BUDGET)), f"SELECT method, round(mean_bits, 2) AS mean_bits, round(max_bits, 2) AS max_bits FROM ({_load_sql(BUDGET)})")
_add("communication_sweep_ret", lambda s, d: reduce(DataFrame.unionByName, [_bits(measures.communication(load(s, d, "ret"), Budget(e)).withColumn("eps", F.lit(e)), "eps") for e in SWEEP]),
     " UNION ALL ".join(f"SELECT {replay.d(e)} AS eps, method, round(mean_bits, 2) AS mean_bits, round(max_bits, 2) AS max_bits FROM ({_load_sql(Budget(e))})" for e in SWEEP))
_add("communication_p3_nation", lambda s, d: _bits(measures.communication(load(s, d, "nation"), BUDGET, 3)))
_e0, _e1, _e2 = BUDGET.parts
_round = lambda df: df.select("owner", "phase", "kind", *[F.round(c, 6).alias(c) for c in ("eps", "scale", "strict_eps")], "n_releases")
_add("ledger_dual", lambda s, d: _round(measures.ledger(s, load(s, d, "ret").n1, 2, BUDGET, "all_centre_dual")),
     f"""WITH n AS (SELECT count(*) - 1 AS k FROM supplier), r AS (SELECT 'upper' AS owner, 'degrees' AS phase, 'laplace' AS kind, {replay.d(_e0)} AS eps, 1 AS n_releases, {replay.d(1 / _e0)} AS scale, {replay.d(_e0)} AS strict_eps
UNION ALL SELECT 'lower', 'degrees', 'laplace', {replay.d(_e0)}, 1, {replay.d(1 / _e0)}, {replay.d(_e0)} UNION ALL SELECT 'upper', 'noisy graph', 'flip', {replay.d(_e1)}, 1, 0, {replay.d(_e1)}
UNION ALL SELECT 'lower', 'noisy graph', 'flip', {replay.d(_e1)}, 1, 0, {replay.d(_e1)} UNION ALL SELECT 'upper', 'reports', 'laplace', {replay.d(_e2)}, k, exp({replay.d(_e1)}) / (exp({replay.d(_e1)}) - 1) / {replay.d(_e2)}, {replay.d(_e2)} * k FROM n),
o AS (SELECT owner, sum(eps) AS eps, sum(strict_eps) AS strict_eps FROM r GROUP BY owner),
a AS (SELECT * FROM r UNION ALL SELECT 'curator', 'estimate', 'post', 0, 1, 0, 0 UNION ALL SELECT owner, 'total', 'sequential', eps, 0, 0, strict_eps FROM o
UNION ALL SELECT 'all', 'total', 'parallel', max(eps), 0, 0, max(strict_eps) FROM o UNION ALL SELECT 'all', 'total', 'one secret', sum(eps), 0, 0, sum(strict_eps) FROM o)
SELECT owner, phase, kind, round(eps, 6) AS eps, round(scale, 6) AS scale, round(strict_eps, 6) AS strict_eps, CAST(n_releases AS BIGINT) AS n_releases FROM a""")
_add("ledger_methods_p3", lambda s, d: reduce(DataFrame.unionByName, [_round(measures.ledger(s, load(s, d, "nation").n1, 3, BUDGET, m)).withColumn("method", F.lit(m)) for m in ALL]))
for _q in (2, 3):
    _ch = Channel(_e1)
    _s2 = f"({replay.d(_ch.theta / 2)} * (d1 + d2) / 4 + {replay.d(_ch.gamma**2 / _e2**2)})"
    _loss = {2: f"power(w - {replay.d(0.5)}, 2) * s2 + s2 * s2 / 2", 3: f"power((3 * w * w - 6 * w + 2) / {replay.d(6)}, 2) * s2 + power(w - 1, 2) * s2 * s2 / 2 + s2 * s2 * s2 / 6"}[_q]
    _add(f"least_loss_2{_q}_ret", lambda s, d, q=_q: measures.least_loss(load(s, d, "ret"), q, BUDGET, 2).select(*rounded(F.col("loss"))),
         f"{replay.cells('ret', 1.0)}, dg AS (SELECT u, sum(t) AS d FROM cell GROUP BY u), w AS (SELECT a.u AS x1, b.u AS x2, CAST(sum(a.t * b.t) AS DOUBLE) AS w FROM cell a JOIN cell b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2), s AS (SELECT w, {_s2} AS s2 FROM (SELECT w.*, g1.d AS d1, g2.d AS d2 FROM w JOIN dg g1 ON g1.u = x1 JOIN dg g2 ON g2.u = x2)) SELECT {replay.rounded('loss')} FROM (SELECT sum({_loss}) AS loss FROM s)")
_add("density_ratio_hour", lambda s, d: measures.density_ratio(load(s, d, "hour"), 1.0, NOISE).select("m", "noisy_m", F.round("ratio", 6).alias("ratio"), F.round("expected", 6).alias("expected")),
     f"{replay.cells('hour', 1.0)}, k AS (SELECT CAST(sum(t) AS BIGINT) AS m, CAST(sum(a1) AS BIGINT) AS noisy_m, count(*) AS n FROM cell) SELECT m, noisy_m, round(noisy_m / CAST(m AS DOUBLE), 6) AS ratio, round({replay.d(1 - Channel(1.0).flip)} + (n / CAST(m AS DOUBLE) - 1) * {replay.d(Channel(1.0).flip)}, 6) AS expected FROM k")
_add("time_cost_ret", lambda s, d: (lambda g: s.createDataFrame([(p, m, float(x)) for p in (2, 3) for m, x in measures.time_cost(p, 3, g.n1, g.n2, g.edges.count(), BUDGET).items()], "p int, method string, steps double"))(load(s, d, "ret")))

# experiments
for _r in ("hour", "nation"):
    _add(f"eps_sweep_2q_{_r}", lambda s, d, r=_r: sweep(load(s, d, r), 2, (2, 3, 4), [Budget(e) for e in SWEEP], ALL).select("eps", "graph_share", "method", "seed", "q", *rounded(F.col("estimate"))), replay.grid(_r, 2, (2, 3, 4), [Budget(e) for e in SWEEP], ALL))
for _r in ("hour", "nation", "bulk", "ret"):
    _add(f"eps_errors_2q_{_r}", lambda s, d, r=_r: (lambda g: errors_of(sweep(g, 2, (2, 3, 4), [Budget(e) for e in SWEEP], ALL, range(1, 6), FAST), g, 2))(load(s, d, r)))
for _r in ("nation", "hour", "ret"):
    _ms = ("noisy_plugin", *ROUNDS)
    _add(f"eps_sweep_3q_{_r}", lambda s, d, r=_r, ms=_ms: sweep(load(s, d, r), 3, (3, 4), [Budget(e) for e in SWEEP], ms, kind="md5" if r == "nation" else FAST, tau=None if r == "nation" else 20_000).select("eps", "graph_share", "method", "seed", "q", *rounded(F.col("estimate"))),
         replay.grid("nation", 3, (3, 4), [Budget(e) for e in SWEEP], _ms) if _r == "nation" else None)
for _r in ("bulk", "ret", "doc"):
    _add(f"share_sweep_2q_{_r}", lambda s, d, r=_r: sweep(load(s, d, r), 2, (2, 3), [budget_of(a) for a in SHARES], ROUNDS, kind="md5" if r == "bulk" else FAST).select("eps", "graph_share", "method", "seed", "q", *rounded(F.col("estimate"))),
         replay.grid("bulk", 2, (2, 3), [budget_of(a) for a in SHARES], ROUNDS) if _r == "bulk" else None)
for _r in ("hour", "nation", "bulk", "ret", "prop", "day", "link", "doc"):
    _add(f"errors_2q_{_r}", lambda s, d, r=_r: (lambda g: errors_of(sweep(g, 2, (2, 3), [BUDGET], ALL, range(1, 11), FAST), g, 2))(load(s, d, r)))
for _r in ("ret", "doc"):
    _add(f"large_q_{_r}", lambda s, d, r=_r: (lambda g: reduce(DataFrame.unionByName, [errors_of(sweep(g, p, range(4, 11), [BUDGET], ("noisy_plugin", *ROUNDS), range(1, 4), FAST, tau=None if p == 2 else 20_000), g, p).withColumn("p", F.lit(p)) for p in (2, 3)]))(load(s, d, r)))
_add("dense_graph_nation", lambda s, d: (lambda g: reduce(DataFrame.unionByName, [errors_of(sweep(g, p, range(4, 11), [Budget(1.0), Budget(2.0)], ("noisy_plugin", *ROUNDS), (1, 2), FAST), g, p).withColumn("p", F.lit(p)) for p in (3, 4)]))(load(s, d, "nation")))


def density_sweep(spark: SparkSession, n1: int, n2: int, densities: Sequence[float], graph_seeds: int, runs: int, methods: Sequence[str] = ALL) -> DataFrame:
    """n1, n2, density, method, errors over random graphs at p = 2, q = 3: every graph and run is a seed of one pass."""
    seeds = {(i * graph_seeds + g) * runs + r: x for i, x in enumerate(densities) for g in range(graph_seeds) for r in range(runs)}
    g = graphs.random_graphs(spark, n1, n2, seeds, FAST, runs)
    g = BipartiteGraph(graphs.released(g.edges, "random"), n1, n2)
    # dense graphs: pairs over words instead of paths
    truth = exact.common_neighbours(g, 2).groupBy("seed").agg(F.sum(choose_float(F.col("w"), 3)).alias("truth"))
    found = est.estimates(g, 2, 3, BUDGET, Noise(tuple(seeds), FAST), methods).join(truth, "seed", "left").fillna(0.0, ["truth"])
    density = spark.createDataFrame([(s, float(x)) for s, x in seeds.items()], "seed long, density double")
    return measures.errors(found.join(F.broadcast(density), "seed"), ("density", "method")).withColumns({"n1": F.lit(n1), "n2": F.lit(n2)})


_add("density_sweep_23", lambda s, d: reduce(DataFrame.unionByName, [density_sweep(s, n1, n2, SHARES + (1.0,), 5, 10) for n1, n2 in ((100, 200), (150, 300))]))
_add("random_graph_stats", lambda s, d: (lambda g: g.edges.groupBy("seed").agg(F.count("*").alias("m"), F.countDistinct("u").alias("seen_u"), F.sum("v").alias("sum_v")))(graphs.random_graphs(s, 60, 80, {1: 0.1, 2: 0.5, 3: 0.9}, "md5", cells=graphs.read(s, d, "orders").select((F.col("o_custkey") % 60).alias("u"), (F.col("o_orderkey") % 80).alias("v")).distinct())),
     f"""SELECT s AS seed, count(*) AS m, count(DISTINCT u) AS seen_u, CAST(sum(v) AS BIGINT) AS sum_v FROM (SELECT CAST(unnest([1, 2, 3]) AS BIGINT) AS s, unnest([{replay.d(0.1)}, {replay.d(0.5)}, {replay.d(0.9)}]) AS x),
(SELECT DISTINCT o_custkey % 60 AS u, o_orderkey % 80 AS v FROM orders) WHERE (CAST(('0x' || substr(md5(s || '|graph|' || u || '|' || v), 1, 13)) AS BIGINT) + {replay.d(0.5)}) / {replay.d(1 << 52)} < x GROUP BY s""")


def normality(s: SparkSession, d: str, recipe: str = "ret", method: str = "all_centre", buckets: int = 4) -> DataFrame:
    """bucket, z: standardised reports of pairs, by quarter of the summed degrees."""
    g = load(s, d, recipe)
    t = _tuple_estimates(s, d, recipe, 2, method)
    truth = exact.common_neighbours(g, 2).drop("seed")
    degree = s.range(g.n1).select(F.col("id").alias("u")).join(g.edges.groupBy("u").agg(F.count("*").alias("d")), "u", "left").fillna(0, ["d"])
    z = diagnostics.standardised(t, truth, 2)
    for i in (1, 2):
        z = z.join(F.broadcast(degree.select(F.col("u").alias(f"x{i}"), F.col("d").alias(f"d{i}"))) if g.n1 <= 1 << 20 else degree.select(F.col("u").alias(f"x{i}"), F.col("d").alias(f"d{i}")), f"x{i}")
    top = 2 * int(degree.agg(F.max("d")).first()[0] or 0) + 1
    return z.select(F.floor((F.col("d1") + F.col("d2")) * buckets / top).alias("bucket"), "z")


_add("normality_shape_ret", lambda s, d: diagnostics.shape(normality(s, d)).where("n >= 30").select("bucket", "n", *[F.round(c, 5).alias(c) for c in ("mean", "sd", "skew", "excess")]),
     f"""{replay.tuples('ret', METHODS['all_centre'], 2, BUDGET)}, deg AS (SELECT u, sum(t) AS d FROM cell GROUP BY u), tw AS (SELECT a.u AS x1, b.u AS x2, sum(a.t * b.t) AS w FROM cell a JOIN cell b ON a.v = b.v AND a.u < b.u GROUP BY 1, 2),
z AS (SELECT CAST(floor((g1.d + g2.d) * 4 / CAST((SELECT 2 * max(d) + 1 FROM deg) AS DOUBLE)) AS BIGINT) AS bucket, (f - w) / sqrt(s2) AS z FROM fs JOIN tw ON fs.x1 = tw.x1 AND fs.x2 = tw.x2 JOIN deg g1 ON g1.u = fs.x1 JOIN deg g2 ON g2.u = fs.x2 WHERE s2 > 0),
c AS (SELECT z.bucket, z.z - m.mean AS y, m.mean FROM z JOIN (SELECT bucket, avg(z) AS mean FROM z GROUP BY bucket) m ON m.bucket = z.bucket)
SELECT bucket, count(*) AS n, round(max(mean), 5) AS mean, round(sqrt(sum(y * y) / (count(*) - 1)), 5) AS sd, round(avg(y * y * y) / power(avg(y * y), {replay.d(1.5)}), 5) AS skew, round(avg(power(y, 4)) / power(avg(y * y), 2) - 3, 5) AS excess FROM c GROUP BY bucket HAVING count(*) >= 30""")
_add("normality_quantiles_ret", lambda s, d: diagnostics.quantiles(normality(s, d)))
