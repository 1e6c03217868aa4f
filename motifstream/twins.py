"""DuckDB text of the sampling methods: the same hashes and rates, so that estimates agree to the last digit shown."""

from __future__ import annotations

from .functions import hashing as H
from .operators.diamonds import levels
from .sources.graphs import EDGES_SQL
from .tuning import Tuning, detect_rate, level_schedule, prefix_rate, thinning, three_pass_rate

CODEGREE = "x AS MATERIALIZED (SELECT i.dst AS p, j.dst AS q, count(*) AS x FROM a i JOIN a j ON i.src = j.src AND i.dst < j.dst GROUP BY ALL)"
TRIANGLES = "t AS MATERIALIZED (SELECT i.u AS a, i.v AS b, j.v AS c FROM e i JOIN e j ON i.v = j.u JOIN e k ON k.u = i.u AND k.v = j.v)"
PER_EDGE = "te AS (SELECT u, v, count(*) AS t FROM (SELECT a AS u, b AS v FROM t UNION ALL SELECT a, c FROM t UNION ALL SELECT b, c FROM t) GROUP BY ALL)"
#: Four-cycles on each edge; needs CODEGREE.
CYCLES_ON = "ce AS MATERIALIZED (SELECT e.u, e.v, coalesce(sum(x.x - 1), 0) AS t FROM e LEFT JOIN a ON a.src = e.u AND a.dst <> e.v LEFT JOIN x ON x.p = least(a.dst, e.v) AND x.q = greatest(a.dst, e.v) GROUP BY e.u, e.v)"
#: Each four-cycle once: a the least vertex, c opposite, b < d.
FOUR_CYCLES = "f AS MATERIALIZED (SELECT i.src AS b, j.src AS d, i.dst AS a, k.dst AS c FROM a i JOIN a j ON i.dst = j.dst AND i.src < j.src AND i.dst < i.src JOIN a k ON k.src = i.src AND k.dst > i.dst JOIN a l ON l.src = j.src AND l.dst = k.dst)"


def with_edges(graph: str, *ctes: str) -> str:
    parts = [f"e AS MATERIALIZED ({EDGES_SQL[graph]})", "a AS MATERIALIZED (SELECT u AS src, v AS dst FROM e UNION ALL SELECT v, u FROM e)", *ctes]
    return "WITH " + ", ".join(parts) + " "


def sampled(expr: str, rate: float) -> str:
    return f"{expr} < {H.cut(rate)}"


def real(x: float) -> str:
    """A literal that DuckDB reads as a double."""
    return f"{x:.17e}"


def closed_wedges(name: str, arcs: str) -> str:
    """u, v, apex: wedges of some arcs that an edge closes."""
    return f"{name} AS MATERIALIZED (SELECT e.u, e.v, i.src AS apex FROM {arcs} i JOIN {arcs} j ON i.src = j.src AND i.dst < j.dst JOIN e ON e.u = i.dst AND e.v = j.dst)"


def heavy_in(rows: str, x: str, y: str, heavy: str = "heavy") -> str:
    return f"EXISTS (SELECT 1 FROM {heavy} h WHERE h.u = least({rows}{x}, {rows}{y}) AND h.v = greatest({rows}{x}, {rows}{y}))"


# ------------------------------------------------------------------ triangles


def tri_ctes(graph: str, *, tau: float, eps: float, n: int, tuning: Tuning, one_pass: bool, seed: int = 1, apex_mode: str = "apex", split_oracle: bool = False, m: int | None = None) -> list[str]:
    """CTEs of the triangle methods with the same hashes; m: exact prefix of a stream of so many edges."""
    schedule = level_schedule(tau, eps, n, tuning)
    r, p = prefix_rate(tau, eps, tuning), schedule[-1][2]
    pos = H.pair_hash_sql("u", "v", seed, "order")
    hv = H.vertex_hash_sql("src", seed, "level")
    lo = " + ".join(f"(CASE WHEN pos >= {H.cut(q)} THEN 1 ELSE 0 END)" for _, q, _ in schedule)
    top = " + ".join(f"(CASE WHEN hv < {H.cut(q)} THEN 1 ELSE 0 END)" for _, _, q in schedule)
    k = int(r * m) if m else 0
    scale = 3 * k * (k - 1) / (m * (m - 1)) if m else 3 * r * r
    own = f"true ORDER BY pos, u, v LIMIT {k}" if m else sampled("pos", r) if one_pass else sampled(H.pair_hash_sql("u", "v", seed, "two-pass"), r)
    return [
        f"st AS MATERIALIZED (SELECT u, v, pos, {lo} AS lo FROM (SELECT u, v, {pos} AS pos FROM e))",
        f"sa AS MATERIALIZED (SELECT src, dst, lo, hv, {top} - 1 AS top FROM (SELECT src, dst, lo, {hv} AS hv FROM (SELECT u AS src, v AS dst, lo FROM st UNION ALL SELECT v, u, lo FROM st)))",
        f"closed AS MATERIALIZED (SELECT e.u, e.v, i.src AS apex FROM sa i JOIN sa j ON i.src = j.src AND i.dst < j.dst JOIN e ON e.u = i.dst AND e.v = j.dst WHERE i.hv < {H.cut(p)})",
        *([] if apex_mode == "apex" else [
            f"touched AS (SELECT u, v FROM e WHERE {sampled(H.vertex_hash_sql('u', seed, 'level'), p)} OR {sampled(H.vertex_hash_sql('v', seed, 'level'), p)})",
            "tx AS MATERIALIZED (SELECT u AS src, v AS dst FROM touched UNION ALL SELECT v, u FROM touched)", closed_wedges("in_touched", "tx"),
        ]),
        f"heavy AS MATERIALIZED (SELECT u, v FROM {'closed' if apex_mode == 'apex' else 'in_touched'} GROUP BY ALL HAVING count(*) >= {real(p * tau**0.5)})",
        *([f"ma AS MATERIALIZED (SELECT src, dst FROM a WHERE {sampled(H.vertex_hash_sql('src', seed, 'measure'), p)})", closed_wedges("measured", "ma")] if split_oracle else ["measured AS (SELECT * FROM closed)"]),
        "pot AS MATERIALIZED (SELECT DISTINCT st.u, st.v FROM sa i JOIN sa j ON i.src = j.src AND i.dst < j.dst JOIN st ON st.u = i.dst AND st.v = j.dst WHERE i.lo <= i.top AND j.lo <= j.top AND greatest(i.lo, j.lo) <= least(i.top, st.lo - 1))",
        f"s AS MATERIALIZED (SELECT u, v FROM st WHERE {own})",
        "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)",
        "cl AS MATERIALIZED (SELECT e.u, e.v, i.src AS apex FROM sx i JOIN sx j ON i.src = j.src AND i.dst < j.dst JOIN e ON e.u = i.dst AND e.v = j.dst)",
    ]


def tri_sql(graph: str, *, tau: float, eps: float, n: int, tuning: Tuning, one_pass: bool, complete: bool, **more) -> str:
    """The estimate; complete: all heavy edges are kept."""
    r, p = prefix_rate(tau, eps, tuning), level_schedule(tau, eps, n, tuning)[-1][2]
    m = more.get("m")
    k = int(r * m) if m else 0
    scale = 3 * k * (k - 1) / (m * (m - 1)) if m else 3 * r * r
    kept = "" if complete else " AND EXISTS (SELECT 1 FROM pot WHERE pot.u = c.u AND pot.v = c.v)"
    light = " AND ".join(f"NOT {heavy_in('cl.', end, 'apex')}" for end in ("u", "v"))
    others = " + ".join(f"{heavy_in('c.', end, 'apex')}::INT" for end in ("u", "v"))
    return with_edges(
        graph,
        *tri_ctes(graph, tau=tau, eps=eps, n=n, tuning=tuning, one_pass=one_pass, **more),
        f"li AS (SELECT count(*) AS n FROM cl WHERE NOT EXISTS (SELECT 1 FROM heavy h WHERE h.u = cl.u AND h.v = cl.v) AND {light})",
        f"he AS (SELECT coalesce(sum(CASE k WHEN 0 THEN 6 WHEN 1 THEN 3 ELSE 2 END), 0) AS n FROM (SELECT {others} AS k FROM measured c WHERE EXISTS (SELECT 1 FROM heavy h WHERE h.u = c.u AND h.v = c.v){kept}))",
    ) + f"SELECT '{'triangles_random_order' if one_pass else 'triangles_two_pass'}' AS method, round((SELECT n FROM li) / {real(scale)} + (SELECT n FROM he) / {real(6 * p)}, 3) AS estimate, {1 if one_pass else 2} AS passes"


def wedge_sql(graph: str, rate: float, seed: int = 1) -> str:
    own = sampled(H.pair_hash_sql("u", "v", seed, "wedge"), rate)
    return with_edges(graph, f"s AS (SELECT u, v FROM e WHERE {own})", "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)") + f"SELECT 'triangles_wedge_sampling' AS method, round(count(*) / {real(3 * rate * rate)}, 3) AS estimate, 2 AS passes FROM sx i JOIN sx j ON i.src = j.src AND i.dst < j.dst JOIN e ON e.u = i.dst AND e.v = j.dst"


def triangles_capped(graph: str, *, tau: float, eps: float, tuning: Tuning, seed: int = 1, **_) -> str:
    r = prefix_rate(tau, eps, tuning)
    cap = max(1, int(r * r * tau**0.5))
    return with_edges(
        graph,
        f"s AS (SELECT u, v FROM e WHERE {sampled(H.pair_hash_sql('u', 'v', seed, 'order'), r)})",
        "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)",
        closed_wedges("c", "sx"),
    ) + f"SELECT 'triangles_prefix_capped' AS method, round(coalesce(sum(least(n, {cap})), 0) / {real(3 * r * r)}, 3) AS estimate, 1 AS passes FROM (SELECT count(*) AS n FROM c GROUP BY u, v)"


# ------------------------------------------------------------------ the weight subroutine


def bounded(keys: str, rate: str, threshold: str) -> list[str]:
    """CTEs from `pairs` (keys, side, sampled, other, weight, rs, ro) to `totals` (keys, w, rate); `limits` has keys, rate and threshold."""
    on = " AND ".join(f"{{0}}.{k} = {{1}}.{k}" for k in keys.split(", "))
    return [
        "told AS MATERIALIZED (SELECT *, (ro < rs OR (ro = rs AND other < sampled)) AS o FROM pairs)",
        f"heads AS (SELECT {keys}, other AS head, sum(CASE WHEN side = 1 THEN weight ELSE 0 END) AS w1, sum(CASE WHEN side = 2 THEN weight ELSE 0 END) AS w2 FROM told WHERE o GROUP BY ALL)",
        f"hot AS MATERIALIZED (SELECT heads.* FROM heads JOIN limits ON {on.format('heads', 'limits')} WHERE w1 >= {threshold})",
        f"own AS (SELECT {keys}, sampled AS head, sum(weight) AS w FROM told WHERE side = 2 AND NOT o GROUP BY ALL)",
        f"mass AS (SELECT {keys}, w FROM own WHERE NOT EXISTS (SELECT 1 FROM hot WHERE {on.format('hot', 'own')} AND hot.head = own.head) UNION ALL SELECT {keys}, w2 FROM hot)",
        f"totals AS MATERIALIZED (SELECT {', '.join('limits.' + k for k in keys.split(', '))}, coalesce(sum(mass.w), 0) / {rate} AS estimate FROM limits LEFT JOIN mass ON {on.format('limits', 'mass')} GROUP BY {', '.join('limits.' + k for k in keys.split(', '))}, rate)",
    ]


# ------------------------------------------------------------------ diamonds


def diamond_totals(graph: str, *, tau: float, eps: float, n: int, tuning: Tuning, seed: int = 1, weight: str = "biased") -> list[str]:
    """CTEs up to `shifts` (shift, estimate)."""
    grid = levels(eps, n, tau, tuning)
    most_v, most_e = max(g["p_v"] for g in grid), max(g["p_e"] for g in grid)
    sides = []
    for side in (1, 2):
        hv, he = H.vertex_hash_sql("src", seed, f"diamond{side}"), H.pair_hash_sql("src", "dst", seed, f"owned{side}")
        counts = ", ".join(f"count(*) FILTER (WHERE hv < {H.cut(g['p_v'])} AND he < {H.cut(g['p_e'])}) AS a{g['grp']}" for g in grid)
        sides.append(f"SELECT {side} AS side, o.src AS u, b.dst AS v, {counts} FROM (SELECT * FROM (SELECT src, dst, {hv} AS hv, {he} AS he FROM a) WHERE hv < {H.cut(most_v)} AND he < {H.cut(most_e)}) o JOIN a b ON b.src = o.dst AND b.dst <> o.src GROUP BY o.src, b.dst")
    rows = ", ".join(f"{{'grp': {g['grp']}, 'a': a{g['grp']}, 'p_e': {real(g['p_e'])}, 'size': {real(g['size'])}}}" for g in grid)
    w = "greatest(0, d * (d - 1) / 2)" if weight == "biased" else "greatest(0, a * (a - 1) / 2) / (p_e * p_e)"
    limits = ", ".join(f"({g['grp']}, {real(g['shift'])}, {real(float(g['p_v']))}, {real(float(g['p_v'] * (2 * tau * max(1.0, g['size'] * (g['size'] - 1) / 2)) ** 0.5))})" for g in grid)
    return [
        "counts AS MATERIALIZED (" + " UNION ALL ".join(sides) + ")",
        f"z AS (SELECT side, u, v, unnest([{rows}]) AS x FROM counts)",
        "y AS (SELECT side, u, v, x.grp AS grp, x.a AS a, x.p_e AS p_e, x.size AS size, x.a / x.p_e AS d FROM z WHERE x.a > 0)",
        f"pairs AS (SELECT grp, side, u AS sampled, v AS other, {w} AS weight, {H.vertex_hash_sql('u', seed, 'rank')} AS rs, {H.vertex_hash_sql('v', seed, 'rank')} AS ro FROM y WHERE d >= {real(1 + eps / 6)} * size AND d < {real(2 * (1 - eps / 6))} * size)",
        f"limits AS (SELECT * FROM (VALUES {limits}) l(grp, shift, rate, threshold))",
        *bounded("grp", "rate", "threshold"),
        "shifts AS MATERIALIZED (SELECT shift, sum(estimate) / 2 AS estimate FROM totals JOIN limits USING (grp) GROUP BY shift)",
    ]


def diamond_estimate(graph: str, *, eps: float, shift_mode: str = "max", **options) -> str:
    import math

    value = "max(estimate)" if shift_mode == "max" else f"avg(estimate) / {real(1 - math.log2((1 + eps / 6) / (1 - eps / 6)))}"
    return with_edges(graph, *diamond_totals(graph, eps=eps, **options)) + f"SELECT 'four_cycles_diamonds' AS method, round({value}, 3) AS estimate, 2 AS passes FROM shifts"


def diamond_losses(graph: str, eps: float, n: int) -> str:
    from .tuning import level_grid

    grid = level_grid(eps, n)
    inside = [" + ".join(f"(CASE WHEN x >= {real((1 + eps / 6) * z)} AND x < {real(2 * (1 - eps / 6) * z)} THEN 1 ELSE 0 END)" for j, _, z in grid if j == i) for i in sorted({i for i, _, _ in grid})]
    rows = " UNION ALL ".join(f"SELECT {i}::BIGINT AS shift, round(sum(x * (x - 1) * ({k})) / 4, 3) AS estimate, round(sum(x * (x - 1) * (1 - ({k}))) / 4, 3) AS loss FROM x WHERE x > 1" for i, k in enumerate(inside))
    return with_edges(graph, CODEGREE) + rows


# ------------------------------------------------------------------ moments


def probe_sums(reps: int, seed: int = 1, form: str = "square_then_halve") -> list[str]:
    """CTE `y` with one column s0, s1, ... for each probe."""
    one, two = (lambda r, p=p: H.sign_sql("dst", seed, p, r) for p in ("alpha", "beta"))
    sums = ", ".join(f"sum({one(r)})::DOUBLE AS a{r}, sum({two(r)})::DOUBLE AS b{r}, sum({one(r)} * {two(r)})::DOUBLE AS c{r}" for r in range(reps))
    inner = {"square_then_halve": "sum(a{r} * b{r} - c{r})", "halve_then_square": "sum(a{r} * b{r} - c{r}) / 2", "half_c": "sum(a{r} * b{r} - c{r} / 2)"}[form]
    return [f"z AS (SELECT src, {sums} FROM a GROUP BY src)", f"y AS (SELECT {', '.join(inner.format(r=r) + f' AS s{r}' for r in range(reps))} FROM z)"]


def probe_value(reps: int, groups: int = 1, form: str = "square_then_halve") -> str:
    """Median of the groups' means over CTE `y`."""
    half = 2 if form == "square_then_halve" else 1
    means = [" + ".join(f"s{r} * s{r} / {half}" for r in range(g, reps, groups)) for g in range(groups)]
    return f"list_median([{', '.join(f'({m}) / {len(range(g, reps, groups))}' for g, m in enumerate(means))}])"


def f2(graph: str, reps: int, *, groups: int = 1, form: str = "square_then_halve", seed: int = 1) -> str:
    return with_edges(graph, *probe_sums(reps, seed, form)) + f"SELECT round({probe_value(reps, groups, form)}, 3) AS f2 FROM y"


def truncated(rate: float, cap: int, seed: int = 1, pairs: str = "x") -> str:
    return f"(SELECT coalesce(sum(least(x, {cap})), 0) FROM {pairs} WHERE {sampled(H.pair_hash_sql('p', 'q', seed, 'pairs'), rate)}) / {real(rate)}"


def moments(graph: str, *, eps: float, reps: int, groups: int, rate: float = 1.0, seed: int = 1) -> str:
    return with_edges(graph, CODEGREE, *probe_sums(reps, seed)) + f"SELECT 'four_cycles_moments' AS method, round(({probe_value(reps, groups)} - {truncated(rate, int(1 / eps), seed)}) / 4, 3) AS estimate, 1 AS passes FROM y"


def l2(graph: str, draws: int, *, averaged: bool = True, seed: int = 1) -> str:
    key = [f"-ln((({H.pair_hash_sql('p', 'q', seed, 'l2', r)}) + 1) / 2147483648.0) / (x * x)" for r in range(draws)]
    picks = ", ".join(f"arg_min(x, {k}) AS x{r}" for r, k in enumerate(key))
    chance = [f"((x{r} - 1) / (4 * x{r}))" for r in range(draws)]
    if not averaged:
        chance = [f"(CASE WHEN {real(H.coefficients(seed, 'coin', r)[0] / 2147483648.0)} < {c} THEN 1.0 ELSE 0.0 END)" for r, c in enumerate(chance)]
    return with_edges(graph, CODEGREE, f"w AS (SELECT sum(x * x) AS f2, {picks} FROM x)") + f"SELECT 'four_cycles_l2' AS method, round(f2 * (({' + '.join(chance)}) / {draws}), 3) AS estimate, 1 AS passes FROM w"


# ------------------------------------------------------------------ three passes


def three_pass_ctes(*, tau: float, eps: float, n: int, eta: float, tuning: Tuning, seed: int = 1, classifier: str = "sampled", thin: bool = True) -> list[str]:
    """CTEs up to `paths` and `heavy`; the sampled classifier leaves its estimates in `totals` (gu, gv, estimate)."""
    p = three_pass_rate(tau, eps, n, tuning)
    ctes = [
        f"s AS (SELECT u, v FROM e WHERE {sampled(H.pair_hash_sql('u', 'v', seed, 'path'), p)})",
        "sx AS MATERIALIZED (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)",
        "paths AS MATERIALIZED (SELECT i.src AS a, i.dst AS x, j.dst AS y, k.dst AS b FROM sx i JOIN sx j ON j.src = i.dst AND j.dst <> i.src JOIN sx k ON k.src = j.dst AND k.dst > i.src AND k.dst <> i.dst JOIN e ON e.u = i.src AND e.v = k.dst)",
    ]
    if classifier == "exact":
        ctes += [CODEGREE, CYCLES_ON, f"heavy AS MATERIALIZED (SELECT u, v FROM ce WHERE t >= {real(eta * tau**0.5)})"]
    elif classifier == "none":
        ctes.append("heavy AS (SELECT u, v FROM e WHERE false)")
    else:
        independent = thin and p < 1
        q, survives = thinning(p)
        rate = survives if independent else p
        ctes.append("cand AS MATERIALIZED (SELECT DISTINCT least(i, j) AS u, greatest(i, j) AS v FROM (SELECT a AS i, x AS j FROM paths UNION ALL SELECT x, y FROM paths UNION ALL SELECT y, b FROM paths UNION ALL SELECT a, b FROM paths))")
        parts = []
        for side in (1, 2):
            own = sampled(H.vertex_hash_sql("dst", seed, f"nodes{side}"), min(p, 0.55) if independent else p)
            for slot, (end, far) in enumerate((("u", "v"), ("v", "u"))):
                low, high = (0.0, 0.4) if slot == 0 else (0.4, 0.8)
                h = H.pair_hash_sql("x", "u * 31 + v", seed, f"thin{side}")
                mine = f"((h >= {H.cut(low)} AND h < {int(high * H.PRIME)}) OR (h >= {int(0.8 * H.PRIME)} AND h < {int((0.8 + q) * H.PRIME)}))" if independent else "true"
                parts.append(
                    f"SELECT r.u AS gu, r.v AS gv, {side} AS side, r.x * 2 + {slot} AS sampled, b.dst * 2 + {1 - slot} AS other, 1 AS weight FROM (SELECT * FROM (SELECT u, v, x, {h} AS h FROM (SELECT c.u, c.v, o.dst AS x FROM cand c JOIN (SELECT src, dst FROM a WHERE {own}) o ON o.src = c.{end} AND o.dst <> c.{far})) WHERE {mine}) r "
                    f"JOIN a b ON b.src = r.{far} AND b.dst <> r.{end} AND b.dst <> r.x JOIN e ON e.u = least(r.x, b.dst) AND e.v = greatest(r.x, b.dst)"
                )
        ctes += [
            "raw AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")",
            f"pairs AS (SELECT *, {H.pair_hash_sql('sampled', 'gu', seed, 'arrival')} AS rs, {H.pair_hash_sql('other', 'gu', seed, 'arrival')} AS ro FROM raw)",
            f"limits AS (SELECT u AS gu, v AS gv, {real(rate)} AS rate, {real(rate * (eta * tau**0.5) ** 0.5)} AS threshold FROM cand)",
            *bounded("gu, gv", "rate", "threshold"),
            f"heavy AS MATERIALIZED (SELECT gu AS u, gv AS v FROM totals WHERE estimate >= {real(eta * tau**0.5)})",
        ]
    return ctes


def three_pass(graph: str, *, tau: float, eps: float, n: int, tuning: Tuning, classifier: str = "sampled", **more) -> str:
    p = three_pass_rate(tau, eps, n, tuning)
    light = " AND ".join(f"NOT {heavy_in('p.', x, y)}" for x, y in (("a", "x"), ("x", "y"), ("y", "b")))
    k = f"k AS (SELECT count(*) FILTER (WHERE NOT closing) AS none, count(*) FILTER (WHERE closing) AS closing FROM (SELECT {heavy_in('p.', 'a', 'b')} AS closing FROM paths p WHERE {light}))"
    return with_edges(graph, *three_pass_ctes(tau=tau, eps=eps, n=n, tuning=tuning, classifier=classifier, **more), k) + f"SELECT 'four_cycles_three_pass_{classifier}' AS method, round(none / {real(4 * p**3)} + closing / {real(p**3)}, 3) AS estimate, 3 AS passes FROM k"


def cycle_classes(graph: str, threshold: float) -> str:
    h = [f"{heavy_in('f.', x, y)}::INT AS h{i}" for i, (x, y) in enumerate((("a", "b"), ("b", "c"), ("c", "d"), ("a", "d")))]
    return with_edges(graph, CODEGREE, CYCLES_ON, FOUR_CYCLES, f"heavy AS MATERIALIZED (SELECT u, v FROM ce WHERE t >= {real(threshold)})", f"m AS (SELECT {', '.join(h)} FROM f)") + (
        "SELECT (h0 + h1 + h2 + h3)::INT AS heavy_edges, (h0 + h1 + h2 + h3 = 2 AND (h0 + h2 = 2 OR h1 + h3 = 2)) AS opposite, count(*)::BIGINT AS four_cycles FROM m GROUP BY 1, 2"
    )


def detect_kept(graph: str, tau: float, c: float, seed: int = 1) -> list[str]:
    own = sampled(H.pair_hash_sql("u", "v", seed, "detect"), detect_rate(tau, c))
    return [f"s AS (SELECT u, v FROM e WHERE {own})", "vs AS MATERIALIZED (SELECT u AS id FROM s UNION SELECT v FROM s)", "k AS MATERIALIZED (SELECT u, v FROM e WHERE u IN (SELECT id FROM vs) AND v IN (SELECT id FROM vs))", "ka AS MATERIALIZED (SELECT u AS src, v AS dst FROM k UNION ALL SELECT v, u FROM k)"]


def witness(graph: str, tau: float, c: float) -> str:
    return with_edges(graph, *detect_kept(graph, tau, c), FOUR_CYCLES.replace("FROM a i JOIN a j", "FROM ka i JOIN ka j").replace("JOIN a k", "JOIN ka k").replace("JOIN a l", "JOIN ka l")) + "SELECT a, b, c, d FROM f ORDER BY a, b, c, d LIMIT 1"


def edge_pairs(graph: str, rate: float, seed: int = 1) -> str:
    one, two = (sampled(H.pair_hash_sql("u", "v", seed, f"pairs{i}"), rate) for i in (1, 2))
    return with_edges(graph, f"i AS (SELECT u AS a, v AS b FROM e WHERE {one})", f"j AS (SELECT u AS c, v AS d FROM e WHERE {two} UNION ALL SELECT v, u FROM e WHERE {two})") + (
        f"SELECT 'four_cycles_edge_pairs' AS method, round(count(*) / {real(4 * rate * rate)}, 3) AS estimate, 4 AS passes FROM i JOIN a m ON m.src = i.b AND m.dst <> i.a JOIN j ON j.c = m.dst AND j.d <> i.a AND j.d <> i.b JOIN a l ON l.src = j.d AND l.dst = i.a"
    )


def drawn(graph: str, *, eps: float, reps: int, draws: int, groups: int, seed: int = 1) -> str:
    left, right = (f"{H.hash4_sql('i', H.coefficients(seed, side))} % (SELECT count(*) FROM ids)" for side in ("left", "right"))
    return with_edges(
        graph,
        "ids AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id) - 1 AS i FROM (SELECT DISTINCT src AS id FROM a))",
        f"picks AS (SELECT {left} AS l, {right} AS r FROM range({draws}) t(i))",
        "dp AS MATERIALIZED (SELECT DISTINCT least(x.id, y.id) AS p, greatest(x.id, y.id) AS q FROM picks JOIN ids x ON x.i = l JOIN ids y ON y.i = r WHERE x.id <> y.id)",
        "dx AS (SELECT count(*) AS x FROM dp JOIN a i ON i.dst = dp.p JOIN a j ON j.dst = dp.q AND j.src = i.src GROUP BY dp.p, dp.q)",
        "nn AS (SELECT count(*) AS n FROM ids)",
        *probe_sums(reps, seed),
    ) + f"SELECT 'four_cycles_drawn' AS method, round(({probe_value(reps, groups)} - (SELECT coalesce(sum(least(x, {int(1 / eps)})), 0) FROM dx) * (n * (n - 1) / 2) / (SELECT count(*) FROM dp)) / 4, 3) AS estimate, 1 AS passes FROM y, nn"


def l2_sketched(graph: str, *, draws: int, rows: int, buckets: int, reps: int, seed: int = 1) -> str:
    """Counters from codegrees here: the same numbers, as they are linear."""
    ctes, best = [CODEGREE], []
    for d in range(draws):
        root = f"sqrt(({H.pair_hash_sql('p', 'q', seed, 'l2', d)} + 1) / 2147483648e0)"
        keys = ", ".join(f"{H.pair_hash_sql('p', 'q', seed, f'l2-bucket{r}', d)} % {buckets} AS k{r}, 2 * ({H.pair_hash_sql('p', 'q', seed, f'l2-sign{r}', d)} % 2) - 1 AS g{r}" for r in range(rows))
        ctes.append(f"h{d} AS MATERIALIZED (SELECT x, {root} AS root, {keys} FROM x)")
        ctes += [f"c{d}_{r} AS MATERIALIZED (SELECT k{r} AS k, sum(x * g{r} / root) AS s FROM h{d} GROUP BY k{r})" for r in range(rows)]
        joins = " ".join(f"JOIN c{d}_{r} ON c{d}_{r}.k = h{d}.k{r}" for r in range(rows))
        z = f"list_sort([{', '.join(f'c{d}_{r}.s * g{r}' for r in range(rows))}])[{rows // 2 + 1}]"
        best.append(f"SELECT arg_max(round(z * root), z) AS x FROM (SELECT {z} AS z, root FROM h{d} {joins})")
    ctes += ["best AS MATERIALIZED (" + " UNION ALL ".join(best) + ")", *probe_sums(reps, seed)]
    return with_edges(graph, *ctes) + f"SELECT 'four_cycles_l2_sketched' AS method, round({probe_value(reps, 3)} * (SELECT avg((greatest(x, 1.0) - 1) / (4 * greatest(x, 1.0))) FROM best), 3) AS estimate, 2 AS passes FROM y"


def diamonds_near(graph: str, *, size: float, p_v: float, p_e: float, seed: int = 1) -> str:
    hv, he = H.vertex_hash_sql("src", seed, "diamond1"), H.pair_hash_sql("src", "dst", seed, "owned1")
    return with_edges(graph, f"c AS (SELECT o.src AS u, b.dst AS v, count(*) / {real(p_e)} AS d FROM (SELECT src, dst FROM a WHERE {sampled(hv, p_v)} AND {sampled(he, p_e)}) o JOIN a b ON b.src = o.dst AND b.dst <> o.src GROUP BY o.src, b.dst)") + f"SELECT u, v, round(d, 6) AS d FROM c WHERE d >= {real(size)} AND d < {real(2 * size)}"
