"""The same definitions restated in DuckDB SQL over global window functions or brute force; shares no code path with the engine's plans."""

from __future__ import annotations

from ..functions.grid import PointSpec
from ..sources.fixtures import PointSet


def values(rows) -> str:
    return ", ".join("(" + ", ".join(f"{int(v)}::BIGINT" for v in r) + ")" for r in rows)


def key(cols: list[str], bits: int) -> str:
    d = len(cols)
    kind = "BIGINT" if d * bits <= 62 else "HUGEINT"
    if d == 1:
        return f"CAST({cols[0]} AS BIGINT)"
    return "(" + " + ".join(f"(CAST((({c}) >> {b}) & 1 AS {kind}) << {b * d + d - 1 - axis})" for axis, c in enumerate(cols) for b in range(bits)) + ")"


def dist2(spec: PointSpec) -> str:
    return " + ".join(f"({x} - {y}) * ({x} - {y})" for x, y in zip(spec.queries, spec.coords))


def xs(spec: PointSpec, prefix: str = "") -> str:
    return ", ".join(prefix + x for x in spec.queries)


def ys(spec: PointSpec, prefix: str = "") -> str:
    return ", ".join(prefix + y for y in spec.coords)


def points(ps: PointSet, where: str = "TRUE") -> str:
    return f"p AS (SELECT * FROM ({ps.duck}) WHERE {where})"


#: Offset of the query numbers of a set's own rows, above those of the given queries.
OWN = 1_000_000


def asked(spec: PointSpec, rows, own: str | None = None) -> str:
    """Given queries and, from the SELECT ``own``, every row of the set whose id is divisible by 100."""
    more = f" UNION ALL SELECT {OWN} + pid, {ys(spec)} FROM ({own}) WHERE pid % 100 = 0" if own else ""
    return f"q(qid, {xs(spec)}) AS (SELECT * FROM (VALUES {values(rows)}){more})"


def hilbert(spec: PointSpec, of: str) -> str:
    """Recursion over the bits of plane cells (kind, run, id, x, y): CTE hk(kind, run, id, z)."""
    return f"""hs AS (SELECT kind, run, id, x, y, {spec.key_bits - 1} AS b, CAST(0 AS BIGINT) AS h FROM ({of})
UNION ALL SELECT kind, run, id, CASE WHEN ry = 0 THEN ty ELSE tx END, CASE WHEN ry = 0 THEN tx ELSE ty END, b - 1, (h << 2) | xor(3 * rx, ry)
FROM (SELECT *, CASE WHEN ry = 0 AND rx = 1 THEN m - (x & m) ELSE x & m END AS tx, CASE WHEN ry = 0 AND rx = 1 THEN m - (y & m) ELSE y & m END AS ty
      FROM (SELECT *, (x >> b) & 1 AS rx, (y >> b) & 1 AS ry, (CAST(1 AS BIGINT) << b) - 1 AS m FROM hs WHERE b >= 0))),
hk AS (SELECT kind, run, id, h AS z FROM hs WHERE b < 0)"""


def runs(ps: PointSet, vectors, rows, gamma: int, where: str = "TRUE", chosen=None, curve_: str = "z") -> str:
    """CTEs p, q, sh, pr (rows with pos), w (windows) and c (candidates)."""
    spec, bits = ps.spec, ps.spec.key_bits
    vs = ", ".join(f"v{j}" for j in range(1, spec.d + 1))
    kept = [(i, *v) for i, v in enumerate(vectors) if chosen is None or i in chosen]
    moved_p = key([f"({y} + v{j})" for j, y in enumerate(spec.coords, 1)], bits)
    moved_q = key([f"(greatest(0, least({x}, {spec.top})) + v{j})" for j, x in enumerate(spec.queries, 1)], bits)
    pz = f"pz AS (SELECT run, pid, {ys(spec)}, {moved_p} AS z FROM p, sh)"
    qz = f"qz AS (SELECT qid, {xs(spec)}, run, {vs}, {moved_q} AS zq FROM q, sh)"
    if curve_ == "hilbert":
        clamped = ", ".join(f"greatest(0, least({x}, {spec.top})) + v{j}" for j, x in enumerate(spec.queries, 1))
        moved = ", ".join(f"{y} + v{j}" for j, y in enumerate(spec.coords, 1))
        cells = f"SELECT kind, CAST(run AS INTEGER) AS run, id, x, y FROM (SELECT 0 AS kind, run, pid AS id, {moved} FROM p, sh UNION ALL SELECT 1, run, qid, {clamped} FROM q, sh) AS c(kind, run, id, x, y)"
        pz = f"{hilbert(spec, cells)}, pz AS (SELECT hk.run, pid, {ys(spec)}, z FROM p JOIN hk ON hk.kind = 0 AND hk.id = pid)"
        qz = f"qz AS (SELECT qid, {xs(spec)}, hk.run, {vs}, z AS zq FROM q JOIN hk ON hk.kind = 1 AND hk.id = qid JOIN sh ON sh.run = hk.run)"
    return f"""{points(ps, where)},
{asked(spec, rows, ps.duck)},
sh(run, {vs}) AS (SELECT * FROM (VALUES {values(kept)})),
{pz},
pr AS (SELECT *, row_number() OVER (PARTITION BY run ORDER BY z, pid) - 1 AS pos, count(*) OVER (PARTITION BY run) AS total FROM pz),
{qz},
rk AS (SELECT qz.qid, qz.run, {xs(spec, 'qz.')}, any_value(pr.total) AS total, count(*) FILTER (WHERE pr.z < qz.zq) AS below FROM qz JOIN pr ON pr.run = qz.run GROUP BY ALL),
w AS (SELECT qid, run, {xs(spec)}, total, least(below, total - 1) AS s, greatest(least(least(below, total - 1) - {gamma}, total - 1 - 2 * {gamma}), 0) AS a FROM rk),
c AS (SELECT w.qid, w.run, pr.pid, pr.pos, pr.z, w.a, least(w.total - 1, w.a + 2 * {gamma}) AS b, w.total, {xs(spec, 'w.')}, {ys(spec, 'pr.')}, {dist2(spec)} AS dist2
      FROM w JOIN pr ON pr.run = w.run AND pr.pos BETWEEN w.a AND least(w.total - 1, w.a + 2 * {gamma}))"""


def top(source: str, k: int) -> str:
    return f"SELECT qid, pid, dist2, sqrt(dist2) AS dist, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist2, pid) AS rank FROM ({source})) WHERE rank <= {k}"


def curve(ps: PointSet, vectors, rows, k: int, gamma: int, where: str = "TRUE", chosen=None, keep: str = "TRUE", curve_: str = "z") -> str:
    return f"WITH {'RECURSIVE ' * (curve_ == 'hilbert')}{runs(ps, vectors, rows, gamma, where, chosen, curve_)} {top(f'SELECT qid, pid, min(dist2) AS dist2 FROM c WHERE {keep} GROUP BY qid, pid', k)}"


def brute(ps: PointSet, rows, k: int, where: str = "TRUE", keep: str = "TRUE") -> str:
    return f"WITH {points(ps, where)}, {asked(ps.spec, rows, ps.duck)} {top(f'SELECT qid, pid, {dist2(ps.spec)} AS dist2 FROM q, p WHERE {keep}', k)}"


def intervals(ps: PointSet, vectors, rows, k: int, gamma: int) -> str:
    """CTEs of `runs`, then iv: box corners, key interval and positions for each query and run."""
    spec = ps.spec
    top_cell = (1 << spec.key_bits) - 1
    root = "CASE WHEN (r0 - 1) * (r0 - 1) >= far THEN r0 - 1 WHEN r0 * r0 >= far THEN r0 ELSE r0 + 1 END"
    lo = ", ".join(f"greatest(0, least({x} + v{j} - r, {top_cell})) AS lo{j}" for j, x in enumerate(spec.queries, 1))
    hi = ", ".join(f"greatest(0, least({x} + v{j} + r, {top_cell})) AS hi{j}" for j, x in enumerate(spec.queries, 1))
    names = ", ".join(f"{s}{j}" for s in ("lo", "hi") for j in range(1, spec.d + 1))
    return f"""{runs(ps, vectors, rows, gamma)},
own AS (SELECT qid, run, max(dist2) AS far, any_value(a) AS a, any_value(b) AS b FROM (SELECT *, row_number() OVER (PARTITION BY qid, run ORDER BY dist2, pid) AS r FROM c) WHERE r <= {k} GROUP BY qid, run),
rad AS (SELECT *, {root} AS r FROM (SELECT *, CAST(floor(sqrt(far)) AS BIGINT) AS r0 FROM own)),
bx AS (SELECT rad.qid, rad.run, rad.a, rad.b, r, {lo}, {hi} FROM rad JOIN qz ON qz.qid = rad.qid AND qz.run = rad.run),
bk AS (SELECT *, {key([f'lo{j}' for j in range(1, spec.d + 1)], spec.key_bits)} AS z_lo, {key([f'hi{j}' for j in range(1, spec.d + 1)], spec.key_bits)} AS z_hi FROM bx),
iv AS (SELECT bk.qid, bk.run, bk.a, bk.b, bk.r, {names}, z_lo, z_hi, any_value(pr.total) AS total, count(*) FILTER (WHERE pr.z < z_lo) AS p_lo, count(*) FILTER (WHERE pr.z <= z_hi) AS p_hi FROM bk JOIN pr ON pr.run = bk.run GROUP BY ALL)"""
