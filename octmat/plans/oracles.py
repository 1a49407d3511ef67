"""SQL that computes the workloads' results on the same tables, level by level."""

from __future__ import annotations

from octmat.functions.threshold import FACTORS, PROPS, Thresholds
from octmat.functions.zcode import level_bits
from octmat.operators.lookup import INCREMENT, MODULUS, MULTIPLIER

#: Depth of the grids at sf0.01, where the SQL is compared.
D = 5


def num(x: float) -> str:
    return f"CAST('{x!r}' AS DOUBLE)"


def interleaved(cols, depth: int) -> str:
    n = len(cols)
    return "CAST(" + " + ".join(f"(((({c}) >> {b}) & 1) << {n * b + n - 1 - a})" for b in range(depth) for a, c in enumerate(cols)) + " AS BIGINT)"


def coord(z: str, axis: int, depth: int, dims: int = 3) -> str:
    return "(" + " + ".join(f"(((({z}) >> {dims * b + dims - 1 - axis}) & 1) << {b})" for b in range(depth)) + ")"


def grid(depth: int = D) -> str:
    n3 = 8**depth
    return f"g AS (SELECT CAST(range AS BIGINT) AS z, {', '.join(f'CAST({coord('range', a, depth)} AS BIGINT) AS {c}' for a, c in enumerate('ijk'))} FROM range({n3}))"


def basin(name: str = "smp", src: str = "g", depth: int = D) -> str:
    n = 1 << depth
    value = lambda a, b, c, d: f"CAST(CASE WHEN k < bowl THEN {a} + {b} * k // {n} ELSE {c} + {d} * k // {n} END AS DOUBLE)"
    return f"""{name}_b AS (SELECT *, greatest(0, ({n * n} - (2 * i - {n}) * (2 * i - {n}) - (2 * j - {n}) * (2 * j - {n})) * {n} // {4 * n * n}) AS bowl FROM {src}),
{name} AS (SELECT * EXCLUDE (bowl), {value(1500, 600, 4200, 1800)} AS vp, {value(300, 800, 2300, 900)} AS vs, {value(1800, 200, 2500, 250)} AS rho FROM {name}_b)"""


def items(depth: int = D) -> str:
    n = 1 << depth
    day = "date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE))"
    return f"""e AS (SELECT max(l_partkey) AS p, max(l_suppkey) AS s, min({day}) AS d0, max({day}) AS d1 FROM lineitem),
it AS (SELECT l_partkey * {n} // (p + 1) AS i, l_suppkey * {n} // (s + 1) AS j, ({day} - d0) * {n} // (d1 - d0 + 1) AS k,
       CAST(round(l_extendedprice) AS BIGINT) AS vp, CAST(round(l_quantity * 100) AS BIGINT) AS vs, CAST(round(l_discount * 10000) + 1000 AS BIGINT) AS rho
FROM lineitem, e)"""


def blend(name: str = "smp", src: str = "g", depth: int = D, top: int = 4) -> str:
    n = 1 << depth
    out = [items(depth), f"iz AS (SELECT *, {interleaved('ijk', depth)} AS z FROM it)"]
    for g in range(top + 1):
        out.append(f"a{g} AS (SELECT z >> {3 * (depth - g)} AS a, {', '.join(f'CAST(sum({p}) AS BIGINT) // count(*) AS {p}' for p in PROPS)} FROM iz GROUP BY ALL)")
    most = f"CASE WHEN k < {n // 8} THEN 4 WHEN k < {n // 4} THEN 3 WHEN k < {n // 2} THEN 2 ELSE 1 END"
    joins = " ".join(f"LEFT JOIN a{g} ON a{g}.a = {src}.z >> {3 * (depth - g)}" for g in range(top + 1))
    value = lambda p: f"CAST((8 * a0.{p} + 4 * (" + " + ".join(f"CASE WHEN {most} >= {g} THEN coalesce(a{g}.{p}, a0.{p}) ELSE a0.{p} END" for g in range(1, top + 1)) + ")) // 24 AS DOUBLE)"
    out.append(f"{name} AS (SELECT {src}.*, {', '.join(f'{value(p)} AS {p}' for p in PROPS)} FROM {src} {joins})")
    return ",\n".join(out)


def build(name: str = "oct", samples: str = "smp", depth: int = D, th: Thresholds = Thresholds(), dims: int = 3, mixed: bool = False, stop: int = 0, value: str = "mean", own: str | None = None) -> str:
    """CTEs that end in ``name`` (z, level, vp, vs, rho); ``mixed`` samples bring a level of their own."""
    fan = 2**dims
    at = lambda level: f"SELECT z, vp, vs, rho FROM {samples}" + (f" WHERE level = {level}" if mixed else "")
    out = [f"{name}_n{depth} AS ({at(depth)})"]
    parts = []
    for level in range(depth, stop, -1):
        s = dims * (depth - level + 1)
        test = " AND ".join(f"count({p}) = {fan} AND max({p}) - sum({p}) / {fan}.0 <= abs(sum({p}) / {fan}.0) * {num(th.of(p))} AND sum({p}) / {fan}.0 - min({p}) <= abs(sum({p}) / {fan}.0) * {num(th.of(p))}" for p in PROPS)
        test = test if own is None else own
        one = {"mean": f"sum({{p}}) / {fan}.0", "min": "min({p})", "max": "max({p})", "first": "arg_min({p}, z)"}[value]
        out.append(f"{name}_m{level - 1} AS (SELECT (z >> {s}) << {s} AS z, {', '.join(f'{one.format(p=p)} AS {p}' for p in PROPS)} FROM {name}_n{level} GROUP BY (z >> {s}) << {s} HAVING count(*) = {fan} AND {test})")
        out.append(f"{name}_n{level - 1} AS (SELECT * FROM {name}_m{level - 1}" + (f" UNION ALL {at(level - 1)}" if mixed else "") + ")")
        parts.append(f"SELECT z, {level} AS level, vp, vs, rho FROM {name}_n{level} WHERE (z >> {s}) << {s} NOT IN (SELECT z FROM {name}_m{level - 1})")
    parts.append(f"SELECT z, {stop} AS level, vp, vs, rho FROM {name}_n{stop}")
    out.append(f"{name} AS ({' UNION ALL '.join(parts)})")
    return ",\n".join(out)


OCT = "CAST(z AS BIGINT) AS z, CAST(level AS INTEGER) AS level, vp, vs, rho"


def octants(model=blend, th: Thresholds = Thresholds()) -> str:
    return f"WITH {grid()}, {model()}, {build(th=th)}"


def covering(points: str, store: str = "oct", depth: int = D) -> str:
    return f"{points} q JOIN {store} o ON q.z >= o.z AND q.z < o.z + (1 << (3 * ({depth} - o.level)))"


def measures(samples: str, store: str, depth: int = D, weight: str = "1") -> str:
    """Decibels of each property; samples have z. ``weight`` is an expression of a sample q."""
    cols = []
    for p in PROPS:
        e = f"sum({weight} * (o.{p} - q.{p}) * (o.{p} - q.{p})) / sum({weight})"
        cols += [f"round(coalesce({e}, 0), 6) AS mse_{p}", f"round(10 * log10(sum({weight} * q.{p} * q.{p}) / sum({weight}) / nullif({e}, 0)), 6) AS snr_{p}", f"round(10 * log10(max(q.{p} * q.{p}) / nullif({e}, 0)), 6) AS psnr_{p}"]
    return f"SELECT count(*) AS samples, {', '.join(cols)} FROM {covering(samples, store, depth)}"


def sweep(model=blend) -> str:
    builds = ", ".join(build(f"o{x}", th=Thresholds().scale(f)) for x, f in enumerate(FACTORS))
    return f"WITH {grid()}, {model()}, {builds} " + " UNION ALL ".join(f"SELECT {num(f)} AS factor, count(*) AS stored FROM o{x}" for x, f in enumerate(FACTORS))


def decibels(model=blend) -> str:
    builds = ", ".join(build(f"o{x}", th=Thresholds().scale(f)) for x, f in enumerate(FACTORS))
    return f"WITH {grid()}, {model()}, {builds} " + " UNION ALL ".join(f"SELECT {num(f)} AS factor, * FROM ({measures('smp', f'o{x}')})" for x, f in enumerate(FACTORS))


def seeds(depth: int = D, paths: int = 18) -> str:
    return f"sd AS (SELECT n_nationkey AS path_id, ((CAST(n_nationkey AS BIGINT) + 1) * {MULTIPLIER} + {INCREMENT}) % {MODULUS} % {8**depth} AS z0 FROM nation WHERE n_nationkey < {paths})"


def points(kind: str, n: int, depth: int = D) -> str:
    if kind == "path":
        z = f"(z0 + seq) % {8**depth}"
    else:
        x = f"((CAST(path_id AS BIGINT) * {n} + seq + 1) * {MULTIPLIER} + {INCREMENT}) % {MODULUS}"
        x = f"((({x}) >> 7) * {MULTIPLIER} + {INCREMENT}) % {MODULUS}"
        z = f"(({x}) >> 3) % {8**depth}"
    return f"{seeds(depth)}, pt AS (SELECT path_id, CAST(range AS BIGINT) AS seq, CAST({z.replace('seq', 'range')} AS BIGINT) AS z FROM sd, range({n}))"


def code(z: str, level: str, depth: int = D) -> str:
    return f"CAST(({z} << {level_bits(depth)}) + {level} AS BIGINT)"
