"""SQL twins of the registered queries for DuckDB: fragments and generators of their text."""

from __future__ import annotations

from collections.abc import Sequence

CENTS = "CAST(round({}*100) AS BIGINT)"
PRICE, OFF, TAX = (CENTS.format(c) for c in ("l_extendedprice", "l_discount", "l_tax"))
QUANTITY = "CAST(round(l_quantity) AS BIGINT)"
DELAY = "greatest(0, date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)))"

#: CTE ``grid`` (src, dst, c1..c5).
GRID = """gp AS (SELECT p_partkey AS k, CAST(p_size AS BIGINT) AS size, p_type FROM part),
gw AS (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM gp),
gn AS (SELECT k, size, k % w AS x, k // w AS y, w FROM gp, gw),
gm AS (SELECT * FROM (VALUES (1, 0), (-1, 0), (0, 1), (0, -1)) AS t(dx, dy)),
ge AS (SELECT gn.k AS src, gn.size AS u, (y + dy) * w + x + dx AS dst FROM gn, gm WHERE x + dx >= 0 AND x + dx < w),
g0 AS (SELECT ge.src, ge.dst, ge.u, gp.size AS v, gp.p_type AS tv, 100 + (7 * (ge.u + gp.size)) % 97 AS length FROM ge JOIN gp ON gp.k = ge.dst),
g1 AS (SELECT *, (12 * length) // (10 * (1 + (u + v) % 4)) + 1 AS time, CASE WHEN v % 3 <> 0 THEN 1 ELSE 0 END AS crossings FROM g0),
grid AS MATERIALIZED (SELECT src, dst, CAST(time AS BIGINT) AS c1, CAST(length AS BIGINT) AS c2, CAST(crossings AS BIGINT) AS c3,
  CAST(time + crossings * (CASE WHEN regexp_extract(tv, '^[A-Z]+') IN ('PROMO', 'ECONOMY') THEN 30 ELSE 15 END) AS BIGINT) AS c4,
  CAST(greatest(0, length // 10 + v - u) AS BIGINT) AS c5 FROM g1)"""

#: CTE ``ring`` (src, dst, c1..c5).
RING = f"""rj AS (SELECT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst, {PRICE} * (100 - {OFF}) AS p, {QUANTITY} AS q, {TAX} AS x, {DELAY} AS y
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  WHERE (c_nationkey - s_nationkey + 25) % 25 IN (1, 2, 5, 23, 24)),
ring AS MATERIALIZED (SELECT src, dst, CAST(sum(p) // (100 * count(*)) AS BIGINT) AS c1, CAST(100 * sum(q) // count(*) AS BIGINT) AS c2, CAST(1 AS BIGINT) AS c3,
  CAST(100 * sum(x) // count(*) AS BIGINT) AS c4, CAST(100 * sum(y) // count(*) AS BIGINT) AS c5 FROM rj GROUP BY src, dst)"""


def cols(d: int, prefix: str = "c") -> list[str]:
    return [f"{prefix}{i + 1}" for i in range(d)]


def beats(a: str, b: str, names: Sequence[str], keys: Sequence[str] = ()) -> str:
    """Row ``a`` dominates row ``b`` of the same keys."""
    same = [f"{a}.{k} = {b}.{k}" for k in keys]
    return " AND ".join([*same, *(f"{a}.{c} <= {b}.{c}" for c in names), "(" + " OR ".join(f"{a}.{c} < {b}.{c}" for c in names) + ")"])


def pareto(source: str, names: Sequence[str], keys: Sequence[str] = ()) -> str:
    """SELECT of the distinct undominated vectors of ``source``; the first criterion is reduced by group first."""
    head = ", ".join([*keys, *names])
    rest = ", ".join([*keys, *names[1:]])
    reduced = f"SELECT {rest}{', ' if rest else ''}min({names[0]}) AS {names[0]} FROM {source}" + (f" GROUP BY {rest}" if rest else "")
    return f"WITH pr AS MATERIALIZED ({reduced}) SELECT {head} FROM pr a WHERE NOT EXISTS (SELECT 1 FROM pr b WHERE {beats('b', 'a', names, keys)})"


def pareto_paths(network: str, d: int, doublings: int = 3) -> str:
    """CTEs ending in ``reach`` (src, dst, c1..cd): pareto costs of all walks of up to 2**doublings edges."""
    c = cols(d)
    sel = ", ".join(["src", "dst", *c])
    ctes = [f"reach0 AS MATERIALIZED ({pareto(network, c, ('src', 'dst'))})"]
    for k in range(doublings):
        longer = f"SELECT {sel} FROM reach{k} UNION SELECT a.src, b.dst, " + ", ".join(f"a.{x} + b.{x}" for x in c) + f" FROM reach{k} a JOIN reach{k} b ON a.dst = b.src WHERE a.src <> b.dst"
        ctes += [f"all{k} AS MATERIALIZED ({longer})", f"reach{k + 1} AS MATERIALIZED ({pareto(f'all{k}', c, ('src', 'dst'))})"]
    return ",\n".join([*ctes, f"reach AS (SELECT * FROM reach{doublings})"])


def linear(source: str, d: int, keys: Sequence[str] = ()) -> str:
    """CTEs ending in ``members`` for two or three criteria. Every extreme weight vector for which a vector is best is
    orthogonal to d - 1 differences or axes; a vector is a member if the sum of those at it is met by it alone."""
    c, k = cols(d), list(keys)
    kp = "".join(f"p.{x}, " for x in k)
    on = lambda a, b: " AND ".join([f"{a}.{x} = {b}.{x}" for x in k]) or "TRUE"
    big = lambda e: f"CAST({e} AS HUGEINT)"
    pts = f"lp AS MATERIALIZED ({pareto(source, c, keys)})"
    w = cols(d, "w")
    kd = "".join(f"{x}, " for x in k)
    axes = [f"SELECT DISTINCT {kd}" + ", ".join(f"{big(int(i == j))} AS {w[j]}" for j in range(d)) + " FROM lp" for i in range(d)]
    if d == 2:
        other = [f"SELECT {kp}{big('q.c2 - p.c2')}, {big('p.c1 - q.c1')} FROM lp p JOIN lp q ON {on('p', 'q')} WHERE q.c2 > p.c2 AND p.c1 > q.c1"]
    else:
        diff = lambda a, b: [big(f"{a}.{x} - {b}.{x}") for x in c]
        u = diff("p", "q")
        sides = []
        for i in range(3):  # one axis weight is zero
            a, b = [j for j in range(3) if j != i]
            v = ["CAST(0 AS HUGEINT)"] * 3
            v[a], v[b] = u[b], f"-({u[a]})"
            sides.append(f"SELECT {kp}" + ", ".join(v) + f" FROM lp p JOIN lp q ON {on('p', 'q')}")
        v = diff("p", "r")
        cross = [f"{u[1]} * {v[2]} - {u[2]} * {v[1]}", f"{u[2]} * {v[0]} - {u[0]} * {v[2]}", f"{u[0]} * {v[1]} - {u[1]} * {v[0]}"]
        other = [*sides, f"SELECT {kp}" + ", ".join(cross) + f" FROM lp p JOIN lp q ON {on('p', 'q')} JOIN lp r ON {on('p', 'r')}"]
    positive = " AND ".join(f"{x} >= 0" for x in w) + " AND (" + " OR ".join(f"{x} > 0" for x in w) + ")"
    value = " + ".join(f"w.{a} * p.{b}" for a, b in zip(w, c, strict=True))
    total = " + ".join(f"s.s{a} * p.{b}" for a, b in zip(w, c, strict=True))
    group_w = ", ".join([*(f"w.{x}" for x in k), *(f"w.{x}" for x in w)])
    return ",\n".join([
        pts,
        f"lw AS MATERIALIZED (SELECT DISTINCT {kd}{', '.join(w)} FROM ({' UNION ALL '.join([*axes, *other])}) WHERE {positive})",
        f"lm AS MATERIALIZED (SELECT {group_w}, min({value}) AS m FROM lw w JOIN lp p ON {on('w', 'p')} GROUP BY {group_w})",
        f"ls AS MATERIALIZED (SELECT {kp}{', '.join(f'p.{x}' for x in c)}, {', '.join(f'sum(w.{x}) AS s{x}' for x in w)} FROM lm w JOIN lp p ON {on('w', 'p')} WHERE {value} = w.m GROUP BY {kp}{', '.join(f'p.{x}' for x in c)})",
        f"members AS (SELECT {kd}{', '.join(c)} FROM ls s WHERE {' AND '.join(f's{x} > 0' for x in w)} AND NOT EXISTS (SELECT 1 FROM lp p WHERE {on('p', 's')} AND ({' OR '.join(f'p.{x} <> s.{x}' for x in c)}) AND {total} <= {' + '.join(f's.s{a} * s.{b}' for a, b in zip(w, c, strict=True))}))",
    ])


def shortest(network: str, names: Sequence[str], doublings: int = 5) -> str:
    """CTEs ending in ``short`` (src, dst, <names>): least sum per column over walks of up to 2**doublings edges."""
    sel = ", ".join(f"min({c}) AS {c}" for c in names)
    zero = ", ".join(f"CAST(0 AS BIGINT) AS {c}" for c in names)
    ctes = [f"sh0 AS MATERIALIZED (SELECT src, dst, {sel} FROM (SELECT src, dst, {', '.join(names)} FROM {network} UNION ALL SELECT DISTINCT src, src, {zero} FROM {network} UNION ALL SELECT DISTINCT dst, dst, {zero} FROM {network}) GROUP BY src, dst)"]
    for k in range(doublings):
        ctes.append(f"sh{k + 1} AS MATERIALIZED (SELECT a.src, b.dst, {', '.join(f'CAST(min(a.{c} + b.{c}) AS BIGINT) AS {c}' for c in names)} FROM sh{k} a JOIN sh{k} b ON a.dst = b.src GROUP BY a.src, b.dst)")
    return ",\n".join([*ctes, f"short AS (SELECT * FROM sh{doublings})"])


def search_bound_sql(k: str, d: int) -> str:
    """k + C(k - ceil(d/2), floor(d/2)) + C(k - floor(d/2) - 1, ceil(d/2) - 1) as arithmetic."""
    lo, hi = d // 2, -(-d // 2)

    def choose(n: str, r: int) -> str:
        if r == 0:
            return "1"
        f = 1
        for i in range(2, r + 1):
            f *= i
        return "(" + " * ".join(f"({n} - {i})" for i in range(r)) + f") // {f}"

    return f"{k} + {choose(f'({k} - {hi})', lo)} + {choose(f'({k} - {lo} - 1)', hi - 1)}"


def stage_bound_sql(k: str, d: int) -> str:
    r, f = d - 1, 1
    for i in range(2, r + 1):
        f *= i
    return f"{k} + (" + " * ".join(f"({k} - {i})" for i in range(r)) + f") // {f}"
