"""Pieces of the SQL that results are compared with; written apart from the column expressions on purpose."""

from __future__ import annotations

STEP_US = 17280000000


def interleave(axes: list[str], bits: int = 21) -> str:
    """Sum of bits times powers; the first axis is highest in each group."""
    k = len(axes)
    terms = [f"(({a}) // {1 << b}::BIGINT % 2) * {1 << (k * b + k - 1 - i)}::BIGINT" for b in range(bits) for i, a in enumerate(axes)]
    return "(" + " + ".join(terms) + ")"


CONSTANTS = {"x": (1103515245, 12345, 214013, 2531011), "y": (22695477, 1, 1103515245, 12345), "z": (69069, 1, 22695477, 1)}


def fraction(key: str, axis: str) -> str:
    a, b, c, d = CONSTANTS[axis]
    low = f"((({key})::BIGINT % 2147483648) * {a} + {b}) % 2147483648"
    turned = f"(({low}) // 32768 + (({low}) % 32768) * 65536) % 2147483648"
    return f"(((({turned}) * {c} + {d}) % 2147483648)::DOUBLE / 2147483648.0)"


def uniform(table: str, key: str, extent: str, more: str = "") -> str:
    cols = ", ".join(f"{fraction(key, a)} * ({extent}) AS {a}" for a in "xyz")
    return f"SELECT {key}::BIGINT AS pid{', ' + more if more else ''}, {cols} FROM {table}"


SIDE = "side AS (SELECT CASE WHEN count(*) < 20000 THEN 8 WHEN count(*) < 200000 THEN 16 ELSE 32 END AS n FROM lineitem)"
N = "(SELECT n FROM side)"
VOXELS = f"""{SIDE}, have AS (
  SELECT year(l_shipdate) - 1995 AS step, l_orderkey % {N} AS x, l_partkey % {N} AS y, (l_suppkey * 7 + l_linenumber) % {N} AS z,
         sum(l_quantity) AS u, sum(round(l_discount * 100)) AS v, sum(round(l_tax * 100)) AS w, count(*)::DOUBLE AS p
  FROM lineitem GROUP BY ALL
), ax AS (SELECT unnest(range(0, {N})) AS i), voxels AS (
  SELECT s.step::INT AS step, a.i::INT AS x, b.i::INT AS y, c.i::INT AS z, coalesce(u, 0.0) AS u, coalesce(v, 0.0) AS v, coalesce(w, 0.0) AS w, coalesce(p, 0.0) AS p
  FROM (SELECT unnest(range(0, 7)) AS step) s CROSS JOIN ax a CROSS JOIN ax b CROSS JOIN ax c
  LEFT JOIN have h ON h.step = s.step AND h.x = a.i AND h.y = b.i AND h.z = c.i
)"""


def order_points(extent: str = N) -> str:
    return "pts AS (" + uniform("orders", "o_orderkey", extent, "(year(o_orderdate) - 1995)::INT AS step") + ")"


def offsets(order: int) -> list[int]:
    return [0] if order == 1 else list(range(1 - order // 2, order // 2 + 1))


def weight(s: int, order: int, f: str, derivative: int = 0) -> str:
    """Closed form of a Lagrange weight or its derivative, written out."""
    rest = [r for r in offsets(order) if r != s]
    den = 1
    for r in rest:
        den *= s - r

    def product(rs: list[int]) -> str:
        return " * ".join(f"({f} - ({r}))" for r in rs) or "1"

    if derivative == 0:
        return f"({product(rest)}) / {den}.0"
    if derivative == 1:
        return "(" + " + ".join(product(rest[:i] + rest[i + 1 :]) for i in range(len(rest))) + f") / {den}.0"
    pairs = [[r for k, r in enumerate(rest) if k not in (i, j)] for i in range(len(rest)) for j in range(len(rest)) if i != j]
    return "(" + " + ".join(map(product, pairs)) + f") / {den}.0"


def choose(order: int, f: str, s: str, derivative: int = 0) -> str:
    return "CASE " + s + " " + " ".join(f"WHEN {k} THEN {weight(k, order, f, derivative)}" for k in offsets(order)) + " END"


def stencil(points: str, order: int, derivative: int = 0, voxels: str = "voxels", out: str = "st", n: str = N, h: str = "1.0") -> str:
    """CTEs: located points, their stencil (weights per axis, derivative weights too), joined to voxels."""
    loc = ", ".join(f"({a} - floor({a} / ({n} * {h})) * ({n} * {h})) / {h} AS g{a}" for a in "xyz")
    if order == 1:
        cells = ", ".join(f"(floor(g{a} + 0.5)::INT % {n})::INT AS i{a}, 0.0 AS f{a}" for a in "xyz")
    else:
        cells = ", ".join(f"(floor(g{a})::INT % {n})::INT AS i{a}, g{a} - floor(g{a}) AS f{a}" for a in "xyz")
    off = ", ".join(map(str, offsets(order)))
    w = ", ".join(f"{choose(order, f'f{a}', f's{a}.s')} AS c{a}" for a in "xyz") if order > 1 else "1.0 AS cx, 1.0 AS cy, 1.0 AS cz"
    d = ", " + ", ".join(f"({choose(order, f'f{a}', f's{a}.s', derivative)}) / ({h} ^ {derivative}) AS d{a}" for a in "xyz") if derivative else ""
    at = ", ".join(f"(i{a} + s{a}.s + {n}) % {n} AS v{a}" for a in "xyz")
    return f"""{out}_l AS (SELECT pid, step, {loc} FROM {points}), {out}_c AS (SELECT pid, step, {cells} FROM {out}_l), {out}_o AS (SELECT unnest([{off}]) AS s), {out} AS (
  SELECT q.pid, q.step, q.cx, q.cy, q.cz{', q.dx, q.dy, q.dz' if derivative else ''}, t.u, t.v, t.w, t.p FROM (
    SELECT pid, step, {at}, {w}{d} FROM {out}_c CROSS JOIN {out}_o sx CROSS JOIN {out}_o sy CROSS JOIN {out}_o sz
  ) q JOIN {voxels} t ON t.step = q.step AND t.x = q.vx AND t.y = q.vy AND t.z = q.vz)"""


def values(src: str = "st", digits: int | None = 6) -> str:
    rd = (lambda e: f"round({e}, {digits}) + 0.0") if digits else (lambda e: e)
    return "SELECT pid, step, " + ", ".join(f"{rd(f'sum(cx * cy * cz * {f})')} AS {f}" for f in "uvwp") + f" FROM {src} GROUP BY pid, step"


GRAD_COLUMNS = [(i, f, j, a) for i, f in enumerate("uvw", 1) for j, a in enumerate("xyz", 1)]


def grad(src: str = "st") -> str:
    mix = {"x": "dx * cy * cz", "y": "cx * dy * cz", "z": "cx * cy * dz"}
    return "SELECT pid, step, " + ", ".join(f"sum({mix[a]} * {f}) AS a{i}{j}" for i, f, j, a in GRAD_COLUMNS) + f" FROM {src} GROUP BY pid, step"


def rounded(columns: list[str], digits: int = 6) -> str:
    return ", ".join(f"round({c}, {digits}) + 0.0 AS {c}" for c in columns)


def skewed(extent: int = 1024, centre: int = 160) -> str:
    def c(a: str) -> str:
        v = f"({centre} + value * (2 * {fraction('event_id', a)} - 1))"
        return f"{v} - floor({v} / {extent}) * {extent} AS {a}"

    return "SELECT event_id::BIGINT AS pid, " + ", ".join(map(c, "xyz")) + " FROM events"


TRACE = lambda n: uniform("events", "event_id", str(n), f"((epoch_us(ts) - 1704067200000000) // {STEP_US})::INT AS step, event_id::BIGINT AS seq")


def atom(cells: list[str], atom_side: int) -> str:
    return interleave([f"({c} // {atom_side})::BIGINT" for c in cells], 7)


MODES = """modes AS (
  SELECT kx, ky, kz, e0 - al * kx AS ax, e1 - al * ky AS ay, e2 - al * kz AS az, 2 * pi() * e3 AS phi, 2 * pi() * e4 AS omega FROM (
    SELECT *, (e0 * kx + e1 * ky + e2 * kz) / (kx * kx + ky * ky + kz * kz) AS al FROM (
      SELECT (vec_id % 5 - 2)::DOUBLE AS kx, ((vec_id // 5) % 5 - 2)::DOUBLE AS ky, ((vec_id // 25) % 5 - 2)::DOUBLE AS kz,
        embedding[1]::DOUBLE AS e0, embedding[2]::DOUBLE AS e1, embedding[3]::DOUBLE AS e2, embedding[4]::DOUBLE AS e3, embedding[5]::DOUBLE AS e4
      FROM embeddings WHERE vec_id < 125 AND vec_id <> 62)))"""


def wave_grid(n: int, gain: str = "1.0") -> str:
    """Velocities of the waves on n**3 places at time 0."""
    h = f"(2 * pi() / {n})"
    ph = f"cos(kx * x * {h} + ky * y * {h} + kz * z * {h} + phi)"
    return f"SELECT 0 AS step, x, y, z, sum(ax * {gain} * {ph}) AS u, sum(ay * {gain} * {ph}) AS v, sum(az * {gain} * {ph}) AS w FROM (SELECT unnest(range(0, {n}))::INT AS x) CROSS JOIN (SELECT unnest(range(0, {n}))::INT AS y) CROSS JOIN (SELECT unnest(range(0, {n}))::INT AS z) CROSS JOIN modes GROUP BY x, y, z"
