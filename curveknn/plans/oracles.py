"""DuckDB SQL for the registered queries. E: brute force, without any curve logic. S: the same definition over global windows."""

from __future__ import annotations

from ..functions import shifts
from ..operators import baseline
from ..sources import fixtures as fx
from . import duck
from .queries import _CUT, ASKED, GAMMA, K, asked

O, E, L, P, C, D = fx.ORDERS, fx.EVENTS, fx.LINEITEM, fx.PART, fx.CUSTOMER, fx.DOCS
E2, E4 = fx.embeddings(2), fx.embeddings(4)


def vectors(ps: fx.PointSet, alpha: int | None = None):
    return shifts.make(ps.spec.d, ps.spec.bits, shifts.default_alpha(ps.spec.d) if alpha is None else alpha)


def curve(ps: fx.PointSet, alpha=None, gamma=GAMMA, **kw) -> str:
    return duck.curve(ps, vectors(ps, alpha), ASKED[ps.name], K, gamma, **kw)


def brute(ps: fx.PointSet, rows=None, **kw) -> str:
    return duck.brute(ps, rows or ASKED[ps.name], K, **kw)


def part(ps: fx.PointSet, alpha: int, select: str) -> str:
    return f"WITH {duck.runs(ps, vectors(ps, alpha), ASKED[ps.name], GAMMA)} {select}"


def flags(ps: fx.PointSet, select: str) -> str:
    """by_keys needs the end keys of each window."""
    ends = "we AS (SELECT qid, run, min(z) AS z_a, max(z) AS z_b FROM c GROUP BY qid, run)"
    return f"WITH {duck.intervals(ps, vectors(ps, 2), ASKED[ps.name], K, GAMMA)}, {ends}, fl AS (SELECT iv.*, p_hi - p_lo AS l, a <= p_lo AND p_hi - 1 <= b AS by_count, (a = 0 OR z_a < z_lo) AND (b = total - 1 OR z_b > z_hi) AS by_interval FROM iv JOIN we USING (qid, run)) {select}"




POINT = ASKED["orders2d"][3][1:]
ORDER_Q = f"SELECT pid AS qid, y1 AS x1, y2 AS x2 FROM ({O.duck}) WHERE pid % 100 = 0"
EVENT_Q = f"SELECT pid AS qid, y1 AS x1, y2 AS x2 FROM ({E.duck}) WHERE pid % 100 = 0"
EVENT_ALL = f"SELECT pid AS qid, y1 AS x1, y2 AS x2 FROM ({E.duck})"


def with_queries(sql: str, ps: fx.PointSet, source: str) -> str:
    """The statement with its query rows taken from a SELECT instead of literals."""
    literal = duck.asked(ps.spec, ASKED[ps.name], ps.duck)
    assert literal in sql
    return sql.replace(literal, f"q AS ({source})")


def measure_sql(ps: fx.PointSet, how: str) -> str:
    d = ps.spec.d
    terms = [f"abs(x{j} - y{j})" for j in range(1, d + 1)]
    value = " + ".join(terms) if how == "l1" else f"greatest({', '.join(terms)})"
    return f"WITH {duck.points(ps)}, {duck.asked(ps.spec, ASKED[ps.name], ps.duck)} SELECT qid, pid, m AS measure, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY m, pid) AS rank FROM (SELECT qid, pid, {value} AS m FROM q, p)) WHERE rank <= {K}"


def within(ps: fx.PointSet, theta: int, source: str, select: str) -> str:
    q = f"q AS ({source})" if source else duck.asked(ps.spec, ASKED[ps.name], ps.duck)
    return f"WITH {duck.points(ps)}, {q}, pairs AS (SELECT qid, pid, {duck.dist2(ps.spec)} AS dist2 FROM q, p WHERE {duck.dist2(ps.spec)} <= {theta * theta}) {select}"


def rankagg(stop: str) -> str:
    rows = asked(E, edges=False)
    if stop == "threshold":
        return f"SELECT qid, pid, dist2, dist, rank FROM ({brute(E, rows)})"
    vs = baseline.projection_vectors(2)
    need = min(int(len(vs) * 0.5) + 1, len(vs))
    gaps = [f"(({' + '.join(f'y{i} * ({w})' for i, w in enumerate(v, 1))}) - ({' + '.join(f'x{i} * ({w})' for i, w in enumerate(v, 1))}))" for v in vs]
    # from the query's place both ways, the nearer row first; at equal gaps the lower side, then the nearer place
    ranks = ", ".join(f"row_number() OVER (PARTITION BY qid ORDER BY abs({g}), CASE WHEN {g} < 0 THEN -pid - 1 ELSE pid END) AS r{j}" for j, g in enumerate(gaps))
    listed = ", ".join(f"r{j}" for j in range(len(vs)))
    return f"""WITH {duck.points(E)}, {duck.asked(E.spec, rows, E.duck)}, r AS (SELECT qid, pid, {duck.dist2(E.spec)} AS dist2, {ranks} FROM q, p),
s AS (SELECT qid, pid, dist2, CAST(list_sort([{listed}])[{need}] AS INTEGER) AS score FROM r)
SELECT qid, pid, dist2, sqrt(dist2) AS dist, CAST(rank AS INTEGER) AS rank, score FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score, pid) AS rank FROM s) WHERE rank <= {K}"""


def ratios(alpha: int, ks: tuple[int, ...]) -> str:
    parts = [f"SELECT {alpha} AS alpha, {k} AS k, e.qid, CASE WHEN e.dist2 = 0 AND a.dist2 = 0 THEN 1.0 ELSE sqrt(a.dist2) / sqrt(nullif(e.dist2, 0)) END AS ratio FROM (SELECT * FROM ex WHERE rank = {k}) e LEFT JOIN (SELECT * FROM ap WHERE rank = {k}) a USING (qid)" for k in ks]
    return f"WITH ap AS ({curve(O, alpha)}), ex AS ({brute(O)}) " + " UNION ALL ".join(parts)


def theory_sql() -> str:
    """Products of misses by recursion over the levels; observed: the bits in which the corners of boxes of 256 cells differ."""
    e = fx.embeddings(4)
    terms = [f"xor(y{i}, y{i} + 255)" for i in (1, 2, 3, 4)]
    top = [terms[0], *(f"greatest({', '.join(terms[:i])})" for i in (2, 3, 4))]
    boxes = " UNION ALL ".join(f"SELECT {i} AS d, length(bin({t})) - 8 AS level FROM ({e.duck})" for i, t in enumerate(top, 1))
    share = f"(SELECT d, level, floor(n / sum(n) OVER (PARTITION BY d) * 1e6 + 0.5) / 1e6 AS observed FROM (SELECT d, level, count(*) AS n FROM ({boxes}) GROUP BY ALL))"
    return f"SELECT law.*, coalesce(observed, 0.0) AS observed FROM ({_LAW}) law LEFT JOIN {share} o ON o.d = law.d AND o.level = law.level"


_LAW = """WITH RECURSIVE base AS (SELECT CAST(d AS INTEGER) AS d, CAST(j AS INTEGER) AS j, pow(1 - pow(2.0, -j), d) AS inside FROM (SELECT unnest([1, 2, 3, 4]) AS d), (SELECT unnest(range(1, 9)) AS j)),
m AS (SELECT d, 1 AS j, CAST(1.0 AS DOUBLE) AS miss FROM (SELECT DISTINCT d FROM base) UNION ALL SELECT m.d, m.j + 1, m.miss * (1 - b.inside) FROM m JOIN base b ON b.d = m.d AND b.j = m.j WHERE m.j < 8)
SELECT b.d, b.j AS level, 'retoss' AS model, floor(m.miss * b.inside * 1e6 + 0.5) / 1e6 AS p FROM base b JOIN m ON m.d = b.d AND m.j = b.j
UNION ALL SELECT a.d, a.j, 'nested', floor((a.inside - coalesce(b.inside, 0)) * 1e6 + 0.5) / 1e6 FROM base a LEFT JOIN base b ON b.d = a.d AND b.j = a.j - 1"""


def wide_words() -> str:
    ps = fx.embeddings(10)
    order = [(axis, b) for b in range(16, -1, -1) for axis in range(10)]
    words = []
    for w, at in enumerate(range(0, len(order), 62)):
        terms = " + ".join(f"(CAST((y{axis + 1} >> {b}) & 1 AS BIGINT) << {61 - i})" for i, (axis, b) in enumerate(order[at : at + 62]))
        words.append(f"({terms}) AS w{w}")
    return f"SELECT pid, {', '.join(words)} FROM ({ps.duck})"


_SCALE = "least(CAST(floor((v - lo) / CASE WHEN hi = lo THEN 1.0 ELSE hi - lo END * 1048576.0) AS BIGINT), 1048575)"


def _scaled(c: str) -> str:
    return _SCALE.replace("(v - lo)", f"({c} - lo_{c})").replace("hi = lo", f"hi_{c} = lo_{c}").replace("hi - lo", f"hi_{c} - lo_{c}")


ORACLES = {
    "q_zorder_example": f"SELECT a, b, n, {duck.key(['a', 'b'], 3)} AS z, a AS back_a, b AS back_b FROM (SELECT y1 >> 23 AS a, y2 >> 23 AS b, count(*) AS n FROM ({O.duck}) GROUP BY ALL)",
    "q_zorder_orders": f"SELECT pid, {duck.key(['y1', 'y2'], 26)} AS z FROM ({O.duck})",
    "q_zorder_wide": wide_words(),
    "q_grid_unit_scale": f"SELECT pid, {_scaled('y1')} AS y1, {_scaled('y2')} AS y2 FROM (SELECT *, min(y1) OVER () AS lo_y1, max(y1) OVER () AS hi_y1, min(y2) OVER () AS lo_y2, max(y2) OVER () AS hi_y2 FROM (SELECT CAST(event_id AS BIGINT) AS pid, CAST(value AS DOUBLE) AS y1, CAST(user_id AS DOUBLE) AS y2 FROM events))",
    "q_shift_apply": part(E, 2, "SELECT CAST(run AS INTEGER) AS run, pid, z FROM pz"),
    "q_index_positions": part(O, 2, "SELECT CAST(run AS INTEGER) AS run, pid, z, pos FROM pr"),
    "q_directory": part(O, 2, "SELECT CAST(run AS INTEGER) AS run, count(*) AS n_rows FROM pr GROUP BY run"),
    "q_successor": part(O, 2, f"SELECT qid, CAST(run AS INTEGER) AS run, s, a, least(total - 1, a + {2 * GAMMA}) AS b, total FROM w"),
    "q_neighbourhood": part(O, 2, "SELECT qid, CAST(run AS INTEGER) AS run, pos, pid, dist2 FROM c"),
    "q_candidates": part(O, 2, "SELECT qid, pid, min(dist2) AS dist2 FROM c GROUP BY qid, pid"),
    "q_curve_knn_orders": curve(O),
    "q_curve_knn_events": curve(E),
    "q_curve_knn_lineitem": curve(L),
    "q_curve_knn_part_ties": curve(P),
    "q_curve_knn_customer": curve(C),
    "q_curve_knn_emb4": curve(E4),
    "q_curve_knn_alpha0": curve(O, 2, chosen=(0,)),
    "q_curve_knn_gamma_k": curve(O, 2, gamma=K, chosen=(1,)),
    "q_curve_knn_where": curve(E, where="event_type = 'click'"),
    "q_curve_knn_shuffle": curve(O),
    "q_curve_knn_sql": f"SELECT pid, dist2, dist FROM ({curve(O, 2)}) WHERE qid = 3",
    "q_curve_knn_staged": f"SELECT pid, dist2, dist FROM ({curve(O, 2)}) WHERE qid = 3",
    "q_exact_knn_orders": brute(O),
    "q_exact_knn_events": brute(E),
    "q_exact_knn_part": brute(P),
    "q_exact_knn_emb2": brute(E2),
    "q_exact_knn_emb4": brute(E4),
    "q_exact_certificate_interval": brute(O),
    "q_exact_always_repair": brute(O),
    "q_exact_merged_radius": brute(O),
    "q_exact_split_ranges": brute(O),
    "q_exact_shuffle": brute(O),
    "q_exact_l1": measure_sql(O, "l1"),
    "q_exact_linf": measure_sql(O, "linf"),
    "q_radius_scan": brute(O),
    "q_best_run": flags(E, "SELECT qid, CAST(run AS INTEGER) AS run, l, p_lo, p_hi FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY l, run) AS n FROM fl) WHERE n = 1"),
    "q_interval_sizes": flags(E, "SELECT qid, CAST(run AS INTEGER) AS run, r, p_lo, p_hi, l FROM fl"),
    "q_certificate_flags": flags(E, "SELECT qid, CAST(run AS INTEGER) AS run, by_count, by_interval FROM fl"),
    "q_curve_knn_join": with_queries(curve(O, 2), O, ORDER_Q),
    "q_curve_knn_join_shuffle": with_queries(curve(O, 2), O, ORDER_Q),
    "q_curve_knn_join_self": with_queries(curve(E, 2, gamma=GAMMA + 1, keep="pid <> qid"), E, EVENT_ALL),
    "q_exact_knn_join": with_queries(brute(O), O, ORDER_Q),
    "q_exact_knn_join_filtered": with_queries(brute(E, where="event_type = 'click'", keep="pid <> qid"), E, EVENT_Q),
    "q_within_join": within(E, 20_000, EVENT_Q, "SELECT * FROM pairs"),
    "q_within_count": within(E, 20_000, EVENT_Q, "SELECT q.qid, count(pairs.pid) AS n FROM q LEFT JOIN pairs USING (qid) GROUP BY q.qid"),
    "q_within_semi": within(E, 20_000, EVENT_Q, "SELECT DISTINCT qid FROM pairs"),
    "q_within_anti": within(P, 300, "", "SELECT qid FROM q WHERE qid NOT IN (SELECT qid FROM pairs)"),
    "q_knn_where_selective": brute(E, where="user_id = 7"),
    "q_knn_where_scan": brute(E, where="event_type = 'click'"),
    "q_knn_where_overscan": brute(E, where="event_type = 'click'"),
    "q_within_range": within(E, 60_000, "", "SELECT pid, dist2 FROM pairs WHERE qid = 3"),
    "q_topk_aggregate": f"SELECT qid, pid, dist2, rank FROM ({curve(O)})",
    "q_knn_where_json": brute(E, where="json_extract_string(props, '$.k') = '3'"),
    "q_knn_where_empty": brute(O, where="o_orderstatus = 'none'"),
    "q_exact_join_pair": f"WITH p AS ({E.duck}), q AS (SELECT pid AS qid, y1 AS x1, y2 AS x2, event_type AS own FROM ({E.duck}) WHERE pid % 100 = 0) {duck.top('SELECT qid, pid, ' + duck.dist2(E.spec) + ' AS dist2 FROM q, p WHERE own = event_type AND pid <> qid', K)}",
    "q_knn_where_rank": brute(E, where="event_type = 'click'"),
    "q_knn_where_widen": brute(E, where="event_type = 'click'"),
    "q_insert_into_empty": brute(E),
    "q_exact_knn_emb10": brute(fx.embeddings(10)),
    "q_hilbert_knn": duck.curve(O, shifts.diagonal(2, 26), ASKED["orders2d"], K, 2 * K, curve_="hilbert"),
    "q_rollup_report": f"SELECT event_type, user_group, count(*) AS n, CAST(grouping(event_type, user_group) AS INTEGER) AS level FROM (SELECT event_type, user_id % 3 AS user_group FROM ({brute(E)}) JOIN ({E.duck}) USING (pid)) GROUP BY ROLLUP (event_type, user_group)",
    "q_knn_pair_predicate": f"WITH p AS ({C.duck}), q AS (SELECT pid AS qid, y1 AS x1, s_nationkey FROM ({fx.SUPPLIER.duck})) {duck.top('SELECT qid, pid, (x1 - y1) * (x1 - y1) AS dist2 FROM q, p WHERE s_nationkey = c_nationkey', 3)}",
    "q_knn_docs_quality": brute(D, where="lang = 'en' AND pid IN (SELECT doc_id FROM labels WHERE quality = 1)"),
    "q_after_insert": brute(E),
    "q_after_delete": brute(E, where="pid % 7 <> 0"),
    "q_after_upsert": brute(E).replace(duck.points(E), f"p AS (SELECT pid, CASE WHEN pid % 5 = 0 THEN y1 + 1000 ELSE y1 END AS y1, y2 FROM ({E.duck}) WHERE y2 < {_CUT} OR pid % 5 = 0)"),
    "q_stream_insert_knn": brute(E),
    "q_scan_knn": f"SELECT pid, dist2, dist, rank FROM ({brute(O)}) WHERE qid = 3",
    "q_scan_knn_udf": f"SELECT pid, dist2, dist, rank FROM ({brute(O)}) WHERE qid = 3",
    "q_scan_knn_join": brute(O),
    "q_ring_knn": brute(O, asked(O, edges=False)),
    "q_ring_knn_join": brute(O, asked(O, edges=False)),
    "q_rankagg_majority": rankagg("majority"),
    "q_rankagg_threshold": rankagg("threshold"),
    "q_diag_shift_knn": duck.curve(O, shifts.diagonal(2, 26), ASKED["orders2d"], K, GAMMA),
    "q_ratio": f"SELECT qid, ratio FROM ({ratios(2, (K,))})",
    "q_ratio_summary": f"SELECT count(ratio) AS n, round(avg(ratio), 6) AS mean, round(quantile_cont(ratio, 0.05), 6) AS p5, round(quantile_cont(ratio, 0.95), 6) AS p95, round(max(ratio), 6) AS worst FROM ({ratios(2, (K,))})",
    "q_recall": f"WITH ap AS ({curve(O, 2)}), ex AS ({brute(O)}) SELECT ex.qid, count(ap.pid) / count(*) AS recall FROM ex LEFT JOIN ap ON ap.qid = ex.qid AND ap.pid = ex.pid GROUP BY ex.qid",
    "q_false_positives": flags(O, "SELECT fl.qid, CAST(fl.run AS INTEGER) AS run, count(*) AS l, count(*) FILTER (WHERE inb) AS in_box, count(*) FILTER (WHERE NOT inb) AS false_positives FROM (SELECT fl.qid, fl.run, y1 + v1 BETWEEN lo1 AND hi1 AND y2 + v2 BETWEEN lo2 AND hi2 AS inb FROM fl JOIN pr ON pr.run = fl.run AND pos >= p_lo AND pos < p_hi JOIN sh ON sh.run = fl.run) fl GROUP BY ALL"),
    "q_candidate_counts": part(O, 2, "SELECT qid, count(*) AS met, count(DISTINCT pid) AS points FROM c GROUP BY qid"),
    "q_certificate_rate": flags(O, "SELECT round(avg(CAST(c AS INTEGER)), 6) AS rate, count(*) AS n FROM (SELECT qid, bool_or(by_count) AS c FROM fl GROUP BY qid)"),
    "q_theory_levels": theory_sql(),
    "q_bench_cube": f"SELECT alpha, k, count(*) AS n, round(avg(ratio), 6) AS mean_ratio FROM (SELECT * FROM ({ratios(0, (1, K))}) UNION ALL SELECT * FROM ({ratios(2, (1, K))})) GROUP BY CUBE (alpha, k)",
}
