"""Textual forms: views of an index, and search statements that Spark plans like the rest."""

from __future__ import annotations

from collections.abc import Sequence

from ..functions import zorder
from ..operators.index import CurveIndex


def register(idx: CurveIndex, name: str) -> None:
    """Temp views <name>_runs (rows with pos), <name>_directory and <name>_base."""
    idx.positions().createOrReplaceTempView(f"{name}_runs")
    idx.directory.createOrReplaceTempView(f"{name}_directory")
    idx.base().createOrReplaceTempView(f"{name}_base")


def curve_knn_sql(idx: CurveIndex, name: str, point: Sequence[int], k: int, gamma: int | None = None, where: str = "TRUE") -> str:
    """A statement over the registered views: for each run the rows within gamma positions of the successor, then the k nearest."""
    gamma = 2 * k if gamma is None else gamma
    spec = idx.spec
    if not zorder.fits(spec.d, spec.key_bits):
        raise ValueError("the textual form needs keys of one word")
    own = [max(0, min(int(x), spec.top)) for x in point]
    keys = ", ".join(f"({run}, {zorder.encode_int([x + s for x, s in zip(own, v)], spec.key_bits)}L)" for run, v in enumerate(idx.vectors))
    far = " + ".join(f"({c} - {int(x)}L) * ({c} - {int(x)}L)" for c, x in zip(spec.coords, point))
    return f"""
WITH asked (run, zq) AS (VALUES {keys}),
     place AS (SELECT a.run, least(count_if(r.z < a.zq), count(*) - 1) AS s, count(*) AS n FROM asked a JOIN {name}_runs r ON r.run = a.run GROUP BY a.run, a.zq),
     win AS (SELECT run, greatest(0, least(s - {gamma}, n - 1 - 2 * {gamma})) AS a, n FROM place),
     near AS (SELECT DISTINCT r.pid, {far} AS dist2 FROM win JOIN {name}_runs r ON r.run = win.run AND r.pos BETWEEN win.a AND least(win.n - 1, win.a + 2 * {gamma}) WHERE {where})
SELECT pid, dist2, sqrt(dist2) AS dist FROM near ORDER BY dist2, pid LIMIT {k}"""
