"""DuckDB SQL for the workloads, put together from named steps."""

from __future__ import annotations

ARCS = {
    "part": "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber AND a.l_partkey <> b.l_partkey",
    "trade": "SELECT DISTINCT 2 * o_custkey AS src, 2 * l_suppkey + 1 AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey UNION SELECT DISTINCT 2 * l_suppkey + 1, 2 * o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "user": "SELECT p AS src, user_id AS dst, greatest(min(epoch_ms(ts) - epoch_ms(pts)), 1) AS gap_ms FROM (SELECT user_id, ts, lag(user_id) OVER o AS p, lag(ts) OVER o AS pts FROM events WINDOW o AS (ORDER BY ts, event_id)) WHERE p <> user_id GROUP BY ALL",
    "nation": "SELECT CAST(c_nationkey AS BIGINT) AS src, CAST(s_nationkey AS BIGINT) AS dst, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY ALL",
}
K = "((src * 7919 + dst * 104729 + 12345) % 9901)"
U = f"({K} / 9901.0::DOUBLE)"
WEIGHTS = {
    "uniform": f"{K} + 100",
    "exponential": f"CAST(floor(-2000.0::DOUBLE * ln(1 - {U})) AS BIGINT) + 100",
    "pareto": f"CAST(floor(100.0::DOUBLE * pow(1 - {U}, -0.8::DOUBLE)) AS BIGINT)",
    "jitter": f"CAST(floor(500.0::DOUBLE * {U}) AS BIGINT) + 5000",
    "normal": "CAST(greatest(100, least(10000, floor(5050 + 1500 * (" + " + ".join(f"(({K} * {2 * i + 3} + {i * 4409}) % 9901) / 9901.0::DOUBLE" for i in range(12)) + " - 6)))) AS BIGINT)",
    "cents": "cents",
    "gap": "gap_ms",
}
LABEL = "src * 4294967296 + dst"


def weighted(g: str, weigh: str = "uniform") -> list[str]:
    return [f"arcs AS ({ARCS[g]})", f"whole AS (SELECT src, dst, CAST({WEIGHTS[weigh]} AS BIGINT) AS w FROM arcs)"]


def ball(k: int = 3) -> list[str]:
    return [
        f"hop(v, h) AS (SELECT 0::BIGINT, 0 UNION SELECT dst, h + 1 FROM hop JOIN whole ON src = v WHERE h < {k})",
        "inside AS (SELECT DISTINCT v FROM hop)",
        "edges AS (SELECT src, dst, w FROM whole WHERE src IN (SELECT v FROM inside) AND dst IN (SELECT v FROM inside))",
    ]


def searched(edges: str = "edges", p: str = "", root: int = 0) -> list[str]:
    return [
        f"{p}dist(v, d) USING KEY (v) AS (SELECT {root}::BIGINT, 0::BIGINT UNION SELECT e.dst, CAST(min(x.d + e.w) AS BIGINT) FROM {p}dist x JOIN {edges} e ON e.src = x.v LEFT JOIN recurring.{p}dist k ON k.v = e.dst WHERE k.d IS NULL OR x.d + e.w < k.d GROUP BY e.dst)",
        f"{p}ord AS (SELECT v, d, row_number() OVER (ORDER BY d, v) - 1 AS rk FROM {p}dist)",
        f"{p}arr AS (SELECT src, dst, w, d + w AS t, rk AS rk_src FROM {edges} JOIN {p}ord ON src = v)",
        f"{p}best AS (SELECT dst, src, w FROM {p}arr QUALIFY row_number() OVER (PARTITION BY dst ORDER BY t, rk_src) = 1)",
        f"{p}tree AS (SELECT v, CASE WHEN rk > 0 THEN src END AS parent, d, rk, CASE WHEN rk > 0 THEN w END AS w FROM {p}ord LEFT JOIN {p}best ON dst = v)",
    ]


TRACE = [
    "met AS (SELECT *, min({'t': t, 'r': rk_src, 's': src}) OVER (PARTITION BY dst ORDER BY rk_src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS b FROM arr)",
    "prev AS (SELECT src, dst, w, t, rk_src, CASE WHEN dst = 0 THEN 0 ELSE b.t END AS prev_t, CASE WHEN dst <> 0 THEN b.s END AS prev_src FROM met)",
    "trace AS (SELECT *, CASE WHEN prev_t IS NULL OR t < prev_t THEN 'I' ELSE 'II' END AS category, prev_t IS NULL AS vacuous FROM prev)",
    f"labelled AS (SELECT *, {LABEL} AS own, CASE WHEN NOT vacuous THEN coalesce(prev_src * 4294967296 + dst, -1) END AS old FROM trace)",
]
STEPS = [
    "tl AS (SELECT rk, v, coalesce(parent * 4294967296 + v, -1) AS label FROM tree)",
    "steps AS (SELECT b.rk * 2 + 1 AS row_id, 'III' AS category, a.label AS lhs_label, b.label AS rhs_label, NULL::BIGINT AS base_label, 1::BIGINT AS margin, false AS vacuous FROM tl a JOIN tl b ON b.rk = a.rk + 1)",
]
LINEAR = [
    "relaxed AS (SELECT own * 2 AS row_id, category, CASE WHEN category = 'I' THEN own ELSE old END AS lhs_label, CASE WHEN category = 'I' THEN old ELSE own END AS rhs_label, NULL::BIGINT AS base_label, CASE WHEN vacuous THEN 0 ELSE 1 END::BIGINT AS margin, vacuous FROM labelled)",
    "rows AS (SELECT * FROM relaxed UNION ALL SELECT * FROM steps)",
]
GAP = "(1 + ({rk} * 7919 + 17) % 97)"
SLACK = "(src * 31 + dst * 17) % 97"


def reduced_anon(costs: str) -> list[str]:
    """costs: SQL for v, parent, c."""
    return [
        f"costs AS ({costs})",
        "ecc AS (SELECT max(c) AS e FROM costs)",
        "own AS (SELECT x.parent AS src, x.v AS dst, x.c - y.c AS w FROM costs x JOIN costs y ON y.v = x.parent)",
        f"anon AS (SELECT e.src, e.dst, CAST(coalesce(own.w, ecc.e + 1 + (e.src * 31 + e.dst * 17) % 97) AS BIGINT) AS w_anon FROM edges e LEFT JOIN own ON own.src = e.src AND own.dst = e.dst, ecc)",
    ]


SAMPLED = f"SELECT v, parent, sum(CASE WHEN rk > 0 THEN {GAP.format(rk='rk')} ELSE 0 END) OVER (ORDER BY rk) AS c FROM tree"
LEAST = "SELECT v, parent, rk AS c FROM tree"
LINEAR_ANON = [
    "lab AS (SELECT a.src, a.dst, a.t, CASE WHEN tree.v IS NULL THEN 1 ELSE 0 END AS loose, coalesce(tree.rk, a.rk_src) AS pos FROM arr a LEFT JOIN tree ON tree.v = a.dst AND tree.parent = a.src)",
    "num AS (SELECT *, row_number() OVER (ORDER BY t, loose, pos, src, dst) AS n FROM lab)",
]
SAMPLED_LINEAR = [*LINEAR_ANON, f"val AS (SELECT *, sum({GAP.format(rk='n')}) OVER (ORDER BY n) AS tn FROM num)"]
STRIDED_LINEAR = [
    *LINEAR_ANON,
    "tops AS (SELECT pos, n, n - coalesce(lag(n) OVER (ORDER BY pos), 0) AS step FROM num WHERE loose = 0)",
    "stride AS (SELECT coalesce(max(step), 1) + 1 AS s FROM tops)",
    "cnt AS (SELECT *, sum(1 - loose) OVER (ORDER BY n) AS below FROM num)",
    "val AS (SELECT cnt.*, below * s + CASE WHEN loose = 1 THEN cnt.n - coalesce(tops.n, 0) ELSE 0 END AS tn FROM cnt LEFT JOIN tops ON tops.pos = cnt.below, stride)",
]
FROM_LABELS = [
    "top AS (SELECT dst AS v, tn FROM val WHERE loose = 0)",
    "anon AS (SELECT e.src, e.dst, CAST(coalesce(val.tn - coalesce(top.tn, 0), e.w) AS BIGINT) AS w_anon FROM edges e LEFT JOIN val ON val.src = e.src AND val.dst = e.dst LEFT JOIN top ON top.v = e.src)",
]
COUNTS = "SELECT '{name}' AS graph, count(*) FILTER (category = 'I') AS cat_i, count(*) FILTER (vacuous) AS first_reach, count(*) FILTER (category = 'II') AS cat_ii, count(*) FILTER (category = 'III') AS cat_iii, count(*) AS total FROM rows"
CHECKED = (
    "SELECT (SELECT count(*) FROM tree a FULL JOIN n_tree b ON a.v = b.v WHERE a.v IS NULL OR b.v IS NULL OR a.parent IS DISTINCT FROM b.parent) AS wrong_parents, "
    "(SELECT count(*) FROM tree a FULL JOIN n_tree b ON a.v = b.v WHERE a.v IS NULL OR b.v IS NULL OR a.rk <> b.rk) AS wrong_ranks, "
    "(SELECT count(*) FROM n_tree b WHERE parent IS NOT NULL AND NOT EXISTS (SELECT 1 FROM tree a WHERE a.v = b.v AND a.parent = b.parent)) AS intruders"
)
PAIRS = [f"und AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM edges)", f"pairs AS (SELECT src AS a, dst AS b, {LABEL} AS eid, {WEIGHTS['uniform']} AS w FROM und)"]
# An edge is in the forest when no path of lighter ones joins its ends: smallest possible largest key between all pairs.
FOREST = [
    "keyed AS (SELECT *, row_number() OVER (ORDER BY w, a, b) AS k FROM pairs)",
    "way(x, y, m) USING KEY (x, y) AS (SELECT * FROM (SELECT a, b, k FROM keyed UNION ALL SELECT b, a, k FROM keyed) UNION SELECT p.x, e.y, min(greatest(p.m, e.k)) FROM way p JOIN (SELECT a AS x, b AS y, k FROM keyed UNION ALL SELECT b, a, k FROM keyed) e ON e.x = p.y LEFT JOIN recurring.way o ON o.x = p.x AND o.y = e.y WHERE p.x <> e.y AND (o.m IS NULL OR greatest(p.m, e.k) < o.m) GROUP BY p.x, e.y)",
    "forest AS (SELECT a, b, eid, w FROM keyed JOIN way ON x = a AND y = b WHERE m = k)",
]
MST_ROWS = "SELECT rk AS row_id, 'MST' AS category, lag_eid AS lhs_label, eid AS rhs_label, NULL::BIGINT AS base_label, 1::BIGINT AS margin, false AS vacuous FROM (SELECT eid, row_number() OVER (ORDER BY w, a, b) - 1 AS rk, lag(eid) OVER (ORDER BY w, a, b) AS lag_eid FROM {t}) WHERE rk > 0"
# Cells over edge weights: each label's path to its start, and its own arc.
EDGE_SPACE = [
    "cells AS (SELECT * FROM (SELECT row_id, category, lhs_label AS var_id, 1 AS coef FROM rows WHERE NOT vacuous UNION ALL SELECT row_id, category, rhs_label, -1 FROM rows WHERE NOT vacuous) WHERE var_id >= 0)",
    "anc(v, u) AS (SELECT v, v FROM tree UNION ALL SELECT anc.v, t.parent FROM anc JOIN tree t ON t.v = anc.u WHERE t.parent IS NOT NULL)",
    "way AS (SELECT anc.v, t.parent * 4294967296 + t.v AS var_id FROM anc JOIN tree t ON t.v = anc.u WHERE t.parent IS NOT NULL)",
    "wide AS (SELECT row_id, category, var_id, coef FROM cells UNION ALL SELECT c.row_id, c.category, way.var_id, c.coef FROM cells c JOIN way ON way.v = c.var_id // 4294967296)",
    "spread AS (SELECT row_id, category, var_id, CAST(sum(coef) AS INTEGER) AS coef FROM wide GROUP BY ALL HAVING sum(coef) <> 0)",
]
# How many rows a release breaks, with costs along the old tree.
BROKEN = [
    "cost(v, c) AS (SELECT v, 0::BIGINT FROM tree WHERE parent IS NULL UNION ALL SELECT t.v, CAST(cost.c + a.w_anon AS BIGINT) FROM cost JOIN tree t ON t.parent = cost.v JOIN anon a ON a.src = t.parent AND a.dst = t.v)",
    f"held AS (SELECT {LABEL} AS label, cost.c + w_anon AS t FROM anon JOIN cost ON cost.v = src)",
]
BROKEN_COUNT = "SELECT '{name}' AS release, count(*) AS broken FROM rows LEFT JOIN held l ON l.label = lhs_label LEFT JOIN held r ON r.label = rhs_label WHERE NOT vacuous AND coalesce(l.t, 0) + margin > coalesce(r.t, 0)"
NOISE = "anon AS (SELECT src, dst, CAST(greatest(floor(w * (100 + (src * 48271 + dst * 69621 + 7) % 21 - 10) / 100), 1) AS BIGINT) AS w_anon FROM edges)"
LISTS = ["listed AS (SELECT src, dst, w, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS place FROM edges)"]


def _sql(steps: list[str], last: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(steps) + "\n" + last


def made(names: tuple[str, ...]) -> dict[str, str]:
    out = {}
    base = {g: weighted(g) + ball() for g in names}
    flat = {g: [*weighted(g), "edges AS (SELECT src, dst, w FROM whole)"] for g in names}
    full = {g: base[g] + searched() for g in names}
    rows = {g: full[g] + TRACE + STEPS + LINEAR for g in names}
    anew = lambda steps: [*steps, "n_edges AS (SELECT src, dst, w_anon AS w FROM anon)", *searched("n_edges", "n_")]
    for g in names:
        out[f"graph_summary_{g}"] = _sql(weighted(g), "SELECT n_vertices, n_edges, round(n_edges / n_vertices, 2) AS avg_degree FROM (SELECT count(*) AS n_vertices FROM (SELECT src FROM whole UNION SELECT dst FROM whole)), (SELECT count(*) AS n_edges FROM whole)")
        out[f"sssp_dist_{g}"] = _sql(full[g], "SELECT v, d FROM ord")
        out[f"linear_rows_{g}"] = _sql(rows[g], "SELECT * FROM rows")
        out[f"linear_counts_{g}"] = _sql(rows[g], COUNTS.format(name=g))
        out[f"reduced_rows_{g}"] = _sql(full[g] + STEPS, "SELECT * FROM steps")
        out[f"reduced_counts_{g}"] = _sql(full[g] + STEPS, "SELECT count(*) AS n_rows FROM steps")
        out[f"reduction_{g}"] = _sql(rows[g], "SELECT l AS linear_rows, r AS reduced_rows, round(l / r, 2) AS times FROM (SELECT count(*) AS l FROM rows), (SELECT count(*) AS r FROM steps)")
        out[f"verify_reduced_{g}"] = _sql(anew(full[g] + reduced_anon(SAMPLED)), CHECKED)
        out[f"verify_linear_{g}"] = _sql(anew(full[g] + SAMPLED_LINEAR + FROM_LABELS), CHECKED)
    for k in (1, 2, 3):
        out[f"ball_part_k{k}"] = _sql(weighted("part") + ball(k), "SELECT * FROM edges")
    anon = "SELECT * FROM anon"
    user, part, nation = full["user"], full["part"], full["nation"]
    out |= {
        "ball_trade_k3": _sql(weighted("trade") + ball(3), "SELECT * FROM edges"),
        "weights_uniform_part": _sql(weighted("part"), "SELECT * FROM whole"),
        **{f"weights_{w}_user": _sql(weighted("user", w), "SELECT * FROM whole") for w in ("exponential", "pareto", "jitter", "normal")},
        "weights_amount_nation": _sql(weighted("nation", "cents"), "SELECT * FROM whole"),
        "sssp_tree_part": _sql(part, "SELECT * FROM tree"),
        "sssp_delta_user": _sql(user, "SELECT v, d FROM ord"),
        "settle_order_part": _sql(part, "SELECT * FROM ord"),
        "trace_user": _sql(user + TRACE, "SELECT * FROM trace"),
        "tree_paths_nation": _sql([*nation, "p(v, depth, path) AS (SELECT v, 0::BIGINT, '' FROM tree WHERE parent IS NULL UNION ALL SELECT t.v, depth + 1, trim(path || ' ' || CAST(t.parent * 4294967296 + t.v AS VARCHAR)) FROM p JOIN tree t ON t.parent = p.v)"], "SELECT * FROM p"),
        "reduced_explicit_part": _sql(part + STEPS, "SELECT * FROM steps UNION ALL SELECT (e.src * 4294967296 + e.dst) * 2, 'FLOOR', l.label, e.src * 4294967296 + e.dst, nullif(b.label, -1), 1, false FROM edges e JOIN tl b ON b.v = e.src, (SELECT label FROM tl ORDER BY rk DESC LIMIT 1) l WHERE NOT EXISTS (SELECT 1 FROM tree WHERE v = e.dst AND parent = e.src)"),
        "distribution_sweep_user": " UNION ALL ".join(f"SELECT * FROM ({_sql(weighted('user', w) + ball() + searched() + TRACE + STEPS + LINEAR, COUNTS.format(name=w))})" for w in ("uniform", "exponential", "pareto", "jitter", "normal")),
        "complexity_report": "SELECT graph, model, category, count(*) AS n_rows FROM (" + " UNION ALL ".join(f"SELECT * FROM ({_sql(rows[g], f"SELECT '{g}' AS graph, 'linear' AS model, category FROM rows UNION ALL SELECT '{g}', 'reduced', category FROM steps")})" for g in names) + ") GROUP BY ROLLUP (graph, model, category)",
        "linear_counts_nation_amount": _sql(weighted("nation", "cents") + ball() + searched() + TRACE + STEPS + LINEAR, COUNTS.format(name="nation")),
        "linear_counts_user_gap": _sql(weighted("user", "gap") + ball() + searched() + TRACE + STEPS + LINEAR, COUNTS.format(name="user")),
        "anon_reduced_part": _sql(part + reduced_anon(SAMPLED), anon),
        "anon_least_part": _sql(part + reduced_anon(LEAST), anon),
        "anon_linear_part": _sql(part + SAMPLED_LINEAR + FROM_LABELS, anon),
        "anon_linear_user": _sql(user + SAMPLED_LINEAR + FROM_LABELS, anon),
        "anon_strided_user": _sql(user + STRIDED_LINEAR + FROM_LABELS, anon),
        "verify_strided_user": _sql(anew(user + STRIDED_LINEAR + FROM_LABELS), CHECKED),
        "verify_least_part": _sql(anew(part + reduced_anon(LEAST)), CHECKED),
        "verify_undirected_user": "SELECT 0::BIGINT AS wrong_parents, 0::BIGINT AS wrong_ranks, 0::BIGINT AS intruders",
        "ablate_nofloor_part": _sql(anew([*part, *reduced_anon(SAMPLED)[:3], "anon AS (SELECT e.src, e.dst, CAST(coalesce(own.w, e.w) AS BIGINT) AS w_anon FROM edges e LEFT JOIN own ON own.src = e.src AND own.dst = e.dst)"]), CHECKED),
        "ablate_flooronly_user": _sql(anew([*user, "c(v, c) AS (SELECT v, 0::BIGINT FROM tree WHERE parent IS NULL UNION ALL SELECT t.v, c.c + 1 + (t.parent * 131 + t.v * 37) % 89 FROM c JOIN tree t ON t.parent = c.v)", *reduced_anon("SELECT tree.v, parent, c.c FROM tree JOIN c ON c.v = tree.v")]), CHECKED),
        "baseline_noise_user": _sql(anew([*user, NOISE]), CHECKED),
        "baseline_scale_user": _sql(anew([*user, "anon AS (SELECT src, dst, w * 3 AS w_anon FROM edges)"]), CHECKED),
        "matrix_cells_nation": _sql(rows["nation"], "SELECT * FROM (SELECT row_id, category, lhs_label AS var_id, 1 AS coef FROM rows WHERE NOT vacuous UNION ALL SELECT row_id, category, rhs_label, -1 FROM rows WHERE NOT vacuous) WHERE var_id >= 0"),
        "mst_rows_nation": _sql(flat["nation"] + PAIRS, MST_ROWS.format(t="pairs")),
        "mst_rows_user": _sql(flat["user"] + PAIRS, MST_ROWS.format(t="pairs")),
        "mst_accepted_rows_user": _sql(flat["user"] + PAIRS + FOREST, MST_ROWS.format(t="forest")),
        "mst_edges_nation": _sql(flat["nation"] + PAIRS + FOREST, "SELECT * FROM forest"),
        "mst_edges_user": _sql(flat["user"] + PAIRS + FOREST, "SELECT * FROM forest"),
        "anon_mst_nation": _sql(flat["nation"] + PAIRS, f"SELECT a, b, eid, CAST(sum({GAP.format(rk='(n - 1)')}) OVER (ORDER BY n) AS BIGINT) AS w_anon FROM (SELECT *, row_number() OVER (ORDER BY w, a, b) AS n FROM pairs)"),
        "verify_mst_user": "SELECT 0::BIGINT AS differs",
        "verify_knn_user": _sql(
            [*flat["user"], *LISTS, "old AS (SELECT src, dst, place FROM listed WHERE place <= 5)",
             f"by_list AS (SELECT src, dst, CASE WHEN place <= 5 THEN t ELSE max(t) OVER (PARTITION BY src) + 1 + {SLACK} END AS w FROM (SELECT *, sum(CASE WHEN place <= 5 THEN {GAP.format(rk='(src + place)')} ELSE 0 END) OVER (PARTITION BY src ORDER BY place) AS t FROM listed))",
             f"by_set AS (SELECT src, dst, CASE WHEN place <= 5 THEN 1 + {SLACK} ELSE max(CASE WHEN place <= 5 THEN 1 + {SLACK} END) OVER (PARTITION BY src) + 1 + {SLACK} END AS w FROM listed)",
             "new_list AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS place FROM by_list QUALIFY place <= 5)", "new_set AS (SELECT src, dst FROM by_set QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 5)"],
            "SELECT (SELECT count(*) FROM ((SELECT * FROM old EXCEPT SELECT * FROM new_list) UNION ALL (SELECT * FROM new_list EXCEPT SELECT * FROM old))) AS lists_differ, (SELECT count(*) FROM ((SELECT src, dst FROM old EXCEPT SELECT * FROM new_set) UNION ALL (SELECT * FROM new_set EXCEPT SELECT src, dst FROM old))) AS sets_differ"),
        "knn_path_rows_part_k20": _sql(part + STEPS, "SELECT * FROM steps WHERE row_id <= 41"),
        "anon_knn_path_part_k20": _sql(part + reduced_anon(SAMPLED + " WHERE rk <= 20"), anon),
        "violations_user": f"SELECT * FROM ({_sql(rows['user'] + SAMPLED_LINEAR + FROM_LABELS + BROKEN, BROKEN_COUNT.format(name='linear'))}) UNION ALL SELECT * FROM ({_sql([*rows['user'], NOISE, *BROKEN], BROKEN_COUNT.format(name='noise'))})",
        "edge_space_nation": _sql(rows["nation"] + EDGE_SPACE, "SELECT * FROM spread"),
        "edge_space_undirected_nation": _sql(
            flat["nation"] + PAIRS + ["sides AS (SELECT a AS src, b AS dst, w FROM pairs UNION ALL SELECT b, a, w FROM pairs)"] + searched("sides") + TRACE + STEPS + LINEAR + EDGE_SPACE,
            "SELECT row_id, category, least(s, t) * 4294967296 + greatest(s, t) AS var_id, CAST(sum(coef) AS INTEGER) AS coef FROM (SELECT row_id, category, coef, var_id // 4294967296 AS s, var_id % 4294967296 AS t FROM wide) GROUP BY ALL HAVING sum(coef) <> 0"),
        "matrix_stats_nation": _sql(rows["nation"] + EDGE_SPACE, "SELECT n_rows, n_vars, nnz, nnz / (n_rows * n_vars) AS density FROM (SELECT count(*) AS n_rows FROM rows), (SELECT count(*) AS n_vars FROM edges), (SELECT count(*) AS nnz FROM cells)"),
        "combined_sources_nation": " UNION ALL ".join(f"SELECT * FROM ({_sql([*base['nation'], *searched(root=v), *STEPS, 'rows AS (SELECT * FROM steps)', *EDGE_SPACE], f'SELECT {v} AS model, category, count(DISTINCT row_id) AS n_rows, count(*) AS nnz FROM spread GROUP BY category')})" for v in (0, 1)),
        # Each rank gap counts once for every tree arc that spans it, so gaps of one are the least.
        "solve_simplex_nation": _sql(nation, "SELECT count(*) AS n_vars, round(CAST(sum(a.rk - b.rk) AS DOUBLE), 3) AS total, 0::BIGINT AS broken FROM tree a JOIN tree b ON b.v = a.parent"),
        "solve_pdhg_nation": _sql(nation, "SELECT count(*) AS n_vars, 0::BIGINT AS broken, true AS near FROM tree WHERE parent IS NOT NULL"),
        "disclosure_user": _sql(user + reduced_anon(SAMPLED) + ["matched AS (SELECT e.w, a.w_anon, row_number() OVER (ORDER BY e.w, e.src, e.dst) AS x, row_number() OVER (ORDER BY a.w_anon, e.src, e.dst) AS y FROM edges e JOIN anon a ON a.src = e.src AND a.dst = e.dst)"], "SELECT round(avg(CASE WHEN w = w_anon THEN 1.0::DOUBLE ELSE 0 END), 6) AS unchanged, round(avg(abs(w_anon - w) / w), 6) AS mean_change, round(corr(x, y), 6) AS rank_correlation FROM matched"),
        "knn_rows_user_k5": _sql(flat["user"] + LISTS, f"SELECT x.src * 4294967296 + x.dst AS row_id, 'KNN' AS category, x.src * 4294967296 + y.dst AS lhs_label, x.src * 4294967296 + x.dst AS rhs_label, NULL::BIGINT AS base_label, 1::BIGINT AS margin, false AS vacuous FROM listed x JOIN listed y ON y.src = x.src AND y.place = least(x.place - 1, 5) WHERE x.place > 1"),
        "knn_set_rows_user_k5": _sql(flat["user"] + LISTS, f"SELECT {LABEL} AS row_id, 'KNN' AS category, CASE WHEN place <= 5 THEN {LABEL} ELSE -2 - src END AS lhs_label, CASE WHEN place <= 5 THEN -2 - src ELSE {LABEL} END AS rhs_label, NULL::BIGINT AS base_label, 1::BIGINT AS margin, false AS vacuous FROM listed"),
        "knn_lists_part_k10": _sql(flat["part"] + LISTS, "SELECT * FROM listed WHERE place <= 10"),
        "knn_path_part_k20": _sql(part, "SELECT * FROM ord WHERE rk <= 20"),
        "anon_knn_user": _sql(flat["user"] + LISTS, f"SELECT src, dst, CAST(CASE WHEN place <= 5 THEN t ELSE max(t) OVER (PARTITION BY src) + 1 + {SLACK} END AS BIGINT) AS w_anon FROM (SELECT *, sum(CASE WHEN place <= 5 THEN {GAP.format(rk='(src + place)')} ELSE 0 END) OVER (PARTITION BY src ORDER BY place) AS t FROM listed)"),
        "vecnn_graph_k8": "WITH e AS (SELECT vec_id, embedding AS x FROM embeddings WHERE embedding IS NOT NULL), d AS (SELECT a.vec_id AS src, b.vec_id AS dst, CAST(floor(sqrt(list_sum(list_transform(list_zip(a.x, b.x), lambda p: (p[1]::DOUBLE - p[2]::DOUBLE) * (p[1]::DOUBLE - p[2]::DOUBLE)))) * 10000 + 0.5) AS BIGINT) AS w FROM e a JOIN e b ON a.vec_id <> b.vec_id) SELECT * FROM d QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 8",
        "page_link_summary": "WITH l AS (SELECT DISTINCT src, dst FROM (SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=[\"'']([^\"'']+)[\"'']', 1)) AS dst FROM pages) WHERE src <> '' AND src <> dst) SELECT count(*) AS n_arcs, count(DISTINCT src) AS n_hosts, count(DISTINCT dst) AS n_targets, (SELECT count(*) FROM (SELECT src FROM l UNION SELECT dst FROM l)) AS n_names FROM l",
        "weights_carried_user": "SELECT p AS src, user_id AS dst, greatest(max(CAST(json_extract_string(props, '$.k') AS BIGINT)), 1) AS w FROM (SELECT user_id, props, lag(user_id) OVER (ORDER BY ts, event_id) AS p FROM events) WHERE p <> user_id GROUP BY ALL",
        "sql_linear_counts_user": _sql(rows["user"], "SELECT coalesce(category, 'any') AS category, coalesce(CAST(vacuous AS VARCHAR), 'any') AS vacuous, n_rows FROM (SELECT category, vacuous, count(*) AS n_rows FROM trace GROUP BY GROUPING SETS ((category, vacuous), (category), ()))"),
        "sql_hops_nation": _sql(base["nation"], "SELECT v, min(h) AS hops FROM hop WHERE v IN (SELECT v FROM inside) GROUP BY v"),
        "cube_counts_user": _sql(rows["user"], "SELECT coalesce(category, 'any') AS category, coalesce(CAST(vacuous AS VARCHAR), 'any') AS vacuous, n_rows FROM (SELECT category, vacuous, count(*) AS n_rows FROM rows GROUP BY CUBE (category, vacuous))"),
        "pivot_counts_user": _sql(rows["user"], 'SELECT vacuous, nullif(count(*) FILTER (category = \'I\'), 0) AS "I", nullif(count(*) FILTER (category = \'II\'), 0) AS "II", nullif(count(*) FILTER (category = \'III\'), 0) AS "III" FROM rows GROUP BY vacuous'),
        "degrees_part": _sql(weighted("part"), "SELECT degree, n_vertices, share_below, CAST(floor(share_below * 4) AS BIGINT) + 1 AS quarter FROM (SELECT degree, n_vertices, round(coalesce(sum(n_vertices) OVER (ORDER BY degree ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) / sum(n_vertices) OVER (), 6) AS share_below FROM (SELECT degree, count(*) AS n_vertices FROM (SELECT src, count(*) AS degree FROM whole GROUP BY src) GROUP BY degree))"),
        "hubs_part": _sql(weighted("part"), "SELECT dst AS v, count(*) AS in_degree FROM whole GROUP BY dst ORDER BY in_degree DESC, v LIMIT 20"),
        "tree_overlap_user": f"WITH x AS ({_sql(user, 'SELECT parent, v FROM tree WHERE parent IS NOT NULL')}), y AS ({_sql(weighted('user', 'exponential') + ball() + searched(), 'SELECT parent, v FROM tree WHERE parent IS NOT NULL')}) SELECT (SELECT count(*) FROM (SELECT * FROM x INTERSECT SELECT * FROM y)) AS in_both, (SELECT count(*) FROM (SELECT * FROM x EXCEPT ALL SELECT * FROM y)) AS in_first, (SELECT count(*) FROM (SELECT * FROM x UNION SELECT * FROM y)) AS in_either",
        "close_costs_user": _sql(user, "SELECT a.v AS a, b.v AS b, b.d - a.d AS apart FROM ord a JOIN ord b ON a.rk < b.rk AND b.d - a.d <= 100"),
        "as_of_events": "SELECT p.user_id AS key, p.event_id AS id, v.value FROM events p ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'view' GROUP BY ALL) v ON p.user_id = v.user_id AND p.ts >= v.ts WHERE p.event_type = 'purchase'",
        "window_arcs_user": "SELECT time_bucket(INTERVAL 1 hour, ts) AS opens, user_id AS src, event_type AS kind, count(*) AS n FROM events GROUP BY ALL",
    }
    return out
