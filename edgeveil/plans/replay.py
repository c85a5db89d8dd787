"""DuckDB SQL that replays the md5 noise cell by cell and works every method out the long way, as the registered queries' oracle."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations, product
from math import comb, factorial

from edgeveil.functions.channel import Budget, Channel, falling_coefficients
from edgeveil.operators.estimators import METHODS, Method
from edgeveil.operators.vertex_side import STREAMS, needed
from edgeveil.sources.graphs import DUCK


def d(x: float) -> str:
    return f"CAST({float(x)!r} AS DOUBLE)"


def uniform(seed: int, stream: str, *keys: str) -> str:
    text = " || '|' || ".join([f"'{seed}|{stream}'", *[f"CAST({k} AS VARCHAR)" for k in keys]])
    return f"((CAST(('0x' || substr(md5({text}), 1, 13)) AS BIGINT) + {d(0.5)}) / {d(1 << 52)})"


def laplace(seed: int, scale: float, stream: str, *keys: str) -> str:
    u = f"({uniform(seed, stream, *keys)} - {d(0.5)})"
    return f"(-{d(scale)} * sign{u} * ln(1 - 2 * abs{u}))"


def rounded(x: str) -> str:
    """Six decimals of the leading digit and the power of ten, whatever the size."""
    return f"CASE WHEN {x} = 0 THEN {d(0)} ELSE round({x} / power({d(10)}, floor(log10(abs({x})))), 6) END AS lead, CASE WHEN {x} = 0 THEN 0 ELSE CAST(floor(log10(abs({x}))) AS BIGINT) END AS power"


def cells(recipe: str, eps: float, copies: int = 1, seed: int = 1) -> str:
    """CTEs e(u, v), us(u), vs(v), cell(u, v, t, a1[, a2])."""
    sql, n1, n2 = DUCK[recipe]
    flips = ", ".join(f"xor(t, CASE WHEN {uniform(seed, s, 'u', 'v')} < {d(Channel(eps).flip)} THEN 1 ELSE 0 END) AS a{i}" for i, s in enumerate(STREAMS[:copies], 1))
    return f"""WITH e AS ({sql}), us AS (SELECT unnest(range(CAST(({n1}) AS BIGINT))) AS u), vs AS (SELECT unnest(range(CAST(({n2}) AS BIGINT))) AS v),
g AS (SELECT us.u, vs.v, CASE WHEN e.u IS NULL THEN 0 ELSE 1 END AS t FROM us CROSS JOIN vs LEFT JOIN e ON e.u = us.u AND e.v = vs.v),
cell AS MATERIALIZED (SELECT *, {flips} FROM g)"""


def choose(x: str, q: int) -> str:
    return "(" + " * ".join(f"({x} - {k}) / {d(k + 1)}" for k in range(q)) + ")" if q else d(1)


def joined(table: str, p: int) -> str:
    return " JOIN ".join([f"{table} c1"] + [f"{table} c{i} ON c{i}.v = c1.v AND c{i - 1}.u < c{i}.u" for i in range(2, p + 1)])


def one_round(recipe: str, method: str, p: int, qs: Sequence[int], eps: float, seed: int = 1) -> str:
    """q, estimate of the methods on one noisy graph."""
    ch, keys = Channel(eps), ", ".join(f"c{i}.u" for i in range(1, p + 1))
    links = " + ".join(f"c{i}.a1" for i in range(1, p + 1))
    s = f"SELECT {', '.join(f'CAST(sum(CASE WHEN {links} = {k} THEN 1 ELSE 0 END) AS DOUBLE) AS s{k}' for k in range(p + 1))} FROM {joined('cell', p)} GROUP BY {keys}"
    out = []
    for q in qs:
        if method == "noisy_plugin":
            x = choose(f"s{p}", q)
        else:
            ways = [w for w in product(range(q + 1), repeat=p + 1) if sum(w) == q]
            weight = lambda w: ch.gamma ** sum(k * x for k, x in enumerate(w)) * (1 - ch.gamma) ** (p * q - sum(k * x for k, x in enumerate(w)))
            x = " + ".join(f"{d(weight(w))} * {' * '.join(choose(f's{k}', n) for k, n in enumerate(w) if n)}" for w in ways)
        out.append(f"SELECT {q} AS q, coalesce(sum({x}), 0) AS estimate FROM cs")
    return f"{cells(recipe, eps, 1, seed)}, cs AS MATERIALIZED ({s}) {' UNION ALL '.join(out)}"


def tuples(recipe: str, how: Method, p: int, budget: Budget, seed: int = 1, fix: bool = False) -> str:
    """CTEs up to fs(x1.., f, s2[, cum3]): a multi-round method's report and variance of every tuple."""
    e0, e1, e2 = budget.parts
    ch, places = Channel(e1), range(1, p + 1)
    theta, gamma = ch.theta / how.copies, ch.gamma
    mean = "a1" if how.copies == 1 else "(a1 + a2) / CAST(2 AS DOUBLE)"
    head = f"""{cells(recipe, e1, how.copies, seed)}, ph AS MATERIALIZED (SELECT u, v, t, {d(1 - gamma)} + {d(2 * gamma - 1)} * {mean} AS f FROM cell),
dg AS (SELECT u, sum(t) + {laplace(seed, 1 / e0, 'degree', 'u')} AS d FROM cell GROUP BY u)"""
    centres, sizes = needed(p, how.kind, how.by_degree(p))
    others = {c: [j for j in places if j != c] for c in places}
    sets = {c: [y for k in sizes for y in combinations(others[c], k)] for c in centres}
    name = lambda c, y: f"r{c}_{''.join(map(str, sorted(y)))}"
    sums = [f"sum({' * '.join([f'c{c}.t', *[f'c{j}.f' for j in y]])}) AS {name(c, y)}" for c in centres for y in sets[c]]
    t = f"SELECT {', '.join(f'c{i}.u AS x{i}' for i in places)}, {', '.join(sums)} FROM {joined('ph', p)} GROUP BY {', '.join(f'c{i}.u' for i in places)}"
    noisy = [f"{name(c, y)} + {laplace(seed, gamma ** len(y) / e2, 'report', f'x{c}', *[f'x{j}' for j in y])} AS {name(c, y)}" for c in centres for y in sets[c]]
    joins = " ".join(f"JOIN dg g{c} ON g{c}.u = t.x{c}" for c in centres)
    rep = f"SELECT {', '.join(f'x{i}' for i in places)}, {', '.join(noisy)}, {', '.join(f'g{c}.d AS d{c}' for c in centres)} FROM ({t}) t {joins}"
    degree = lambda c: name(c, ()) if how.by_degree(p) else f"d{c}"
    var = {c: "(" + " + ".join([d(2 * gamma ** (2 * p - 2) / e2**2), *[f"{d(theta ** (p - 1 - k))} * {degree(c) if k == 0 else name(c, y)}" for k in range(p - 1) for y in combinations(others[c], k)]]) + ")" for c in centres}
    full = {c: name(c, others[c]) for c in centres}
    if how.kind == "single":
        if how.by_degree(p):
            least = f"least({', '.join(f'd{k}' for k in places)})"
            f, s2 = ("CASE " + " ".join(f"WHEN d{c} = {least} THEN {m[c]}" for c in places) + " END" for m in (full, var))
        else:
            f, s2 = full[1], var[1]
    else:
        f, cov = f"({' + '.join(full.values())}) / {p}", []
        if how.covariance:
            for i, j in combinations(places, 2):
                for k in range(p - 2):
                    for y in combinations([x for x in places if x not in (i, j)], k):
                        group = sorted((i, j, *y))
                        cov.append(f"{d(2 * theta ** (p - 2 - k) / len(group))} * ({' + '.join(name(c, [x for x in group if x != c]) for c in group)})")
        s2 = f"({' + '.join([*var.values(), *cov])}) / {p * p}"
    more = ""
    if fix:
        th = ch.theta / how.copies**2
        cum = {c: f"{d(th)} * (d{c} - 2 * {full[c]})" for c in centres}
        more = f", {cum[1] if how.kind == 'single' else f'({cum[1]} + {cum[2]}) / 8'} AS cum3"
    return f"{head}, rep AS ({rep}), fs AS MATERIALIZED (SELECT {', '.join(f'x{i}' for i in places)}, {f} AS f, {s2} AS s2{more} FROM rep)"


def moments(qs: Sequence[int], printed: bool = False) -> str:
    """SELECT list h1.. and k<q> over fs."""
    out = ["f AS h1", "CAST(1 AS DOUBLE) AS h0"]
    for k in range(1, max(qs)):
        n = k + 1
        if printed:
            out.append(" ".join([f"power(f, {n})", *[f"- {d(comb(n, 2 * i) * factorial(2 * i) / (2**i * factorial(i)))} * power(f, {n - 2 * i}) * power(s2, {i})" for i in range(1, n // 2 + 1)]]) + f" AS h{n}")
        else:
            out.append(f"f * h{k} - {k} * s2 * h{k - 1} AS h{n}")
    return ", ".join(out + [" + ".join(f"{d(a)} * h{i}" for i, a in enumerate(falling_coefficients(q)) if i) + f" AS k{q}" for q in qs])


def rounds(recipe: str, method: str | Method, p: int, qs: Sequence[int], budget: Budget, seed: int = 1, printed: bool = False, fix: bool = False) -> str:
    """q, estimate of a multi-round method."""
    how = METHODS[method] if isinstance(method, str) else method
    total = " UNION ALL ".join(f"SELECT {q} AS q, coalesce(sum(k{q}{' - cum3 / 6' if fix else ''}), 0) AS estimate FROM ks" for q in qs)
    return f"{tuples(recipe, how, p, budget, seed, fix)}, ks AS (SELECT *, {moments(qs, printed)} FROM fs) {total}"


def estimates(recipe: str, method: str, p: int, qs: Sequence[int], budget: Budget, seed: int = 1) -> str:
    return one_round(recipe, method, p, qs, budget.eps, seed) if METHODS[method] is None else rounds(recipe, method, p, qs, budget, seed)


def exact(recipe: str, p: int, q: int, number: str = "BIGINT") -> str:
    c = " * ".join(f"(w - {k})" for k in range(q))
    w = f"SELECT CAST(count(*) AS HUGEINT) AS w FROM {joined('e', p)} GROUP BY {', '.join(f'c{i}.u' for i in range(1, p + 1))}"
    return f"WITH e AS ({DUCK[recipe][0]}) SELECT CAST(coalesce(sum({c} // {factorial(q)}), 0) AS {number}) AS n FROM ({w}) WHERE w >= {q}"


def grid(recipe: str, p: int, qs: Sequence[int], budgets: Sequence[Budget], methods: Sequence[str], seeds: Sequence[int] = (1,)) -> str:
    """eps, graph_share, method, seed, q, lead, power of every run."""
    one = lambda b, m, s: f"SELECT {d(b.eps)} AS eps, {d(b.shares[1])} AS graph_share, '{m}' AS method, CAST({s} AS BIGINT) AS seed, q, estimate FROM ({estimates(recipe, m, p, qs, b, s)})"
    return f"SELECT eps, graph_share, method, seed, CAST(q AS INT) AS q, {rounded('estimate')} FROM ({' UNION ALL '.join(one(b, m, s) for b in budgets for m in methods for s in seeds)})"

