"""Cost and accuracy measures: space kept, passes, errors over seeds, success rates, and amplification."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import twins
from ..functions import hashing as H
from ..operators import exact, lemmas, moments, streams, threepass, triangles
from ..sources.graphs import GRAPHS
from ..sources.shared import settled
from ..tuning import BOUNDS, Tuning, level_schedule, prefix_rate, space_bound, three_pass_rate


def over_seeds(run: Callable[[int], DataFrame], seeds: range) -> DataFrame:
    """Estimates of independent copies, with their seed."""
    out = None
    for s in seeds:
        one = run(s).select(F.lit(s).alias("seed"), "method", "estimate", "passes")
        out = one if out is None else out.unionByName(one)
    return out


def accuracy(estimates: DataFrame, truth: DataFrame, eps: float) -> DataFrame:
    """Per method: mean ratio, relative bias and deviation, share within eps, worst factor; truth: one row `truth`."""
    r = estimates.crossJoin(F.broadcast(truth)).withColumn("ratio", F.col("estimate") / F.col("truth"))
    factor = F.greatest("ratio", 1 / F.greatest("ratio", F.lit(1e-9)))
    return r.groupBy("method").agg(F.count("*").alias("runs"), F.avg("ratio").alias("mean_ratio"), F.stddev("ratio").alias("deviation"), F.avg(F.abs(F.col("ratio") - 1)).alias("relative_error"), F.avg((F.abs(F.col("ratio") - 1) <= eps).cast("double")).alias("success"), F.max(factor).alias("worst_factor"), F.max("passes").alias("passes"))


def median_of_runs(estimates: DataFrame) -> DataFrame:
    return estimates.groupBy("method").agg(F.median("estimate").alias("estimate"))


def rounded(df: DataFrame, *keep: str, digits: int = 6) -> DataFrame:
    return df.select(*(F.col(c) if c in keep else F.round(F.col(c).cast("double"), digits).alias(c) for c in df.columns))


USER_SEQ = {"tau": 110_000.0, "eps": 0.2, "n": 150, "tuning": Tuning.practical(prefix=0.3, vertex_scale=60.0)}


def _user_seq_run(e: DataFrame) -> Callable[[int], DataFrame]:
    return lambda s: triangles.triangles_random_order(streams.random_order(e, s), seed=s, **USER_SEQ)


def triangle_accuracy(spark: SparkSession, d: str) -> DataFrame:
    e = settled(GRAPHS["user_seq"](spark, d))
    runs = over_seeds(_user_seq_run(e), range(1, 5)).unionByName(over_seeds(lambda s: triangles.triangles_wedge_sampling(e, rate=0.3, seed=s), range(1, 5)))
    return rounded(accuracy(runs, exact.triangles_exact(e).select(F.col("triangles").alias("truth")), 0.2), "method", "runs", "passes", digits=4)


_ACCURACY = "SELECT method, count(*)::BIGINT AS runs, round(avg(r), {digits}) AS mean_ratio, round(stddev(r), {digits}) AS deviation, round(avg(abs(r - 1)), {digits}) AS relative_error, round(avg((abs(r - 1) <= {eps})::INT), {digits}) AS success, round(max(greatest(r, 1 / greatest(r, 1e-9))), {digits}) AS worst_factor, max(passes) AS passes FROM ({runs}) GROUP BY method"


def _triangle_accuracy_sql() -> str:
    runs = [twins.tri_sql("user_seq", one_pass=True, complete=False, seed=s, **USER_SEQ) for s in range(1, 5)] + [twins.wedge_sql("user_seq", 0.3, s) for s in range(1, 5)]
    truth = twins.with_edges("user_seq", twins.TRIANGLES) + "SELECT count(*) AS n FROM t"
    return _ACCURACY.format(eps=0.2, digits=4, runs=f"SELECT method, passes, estimate / n AS r FROM ({' UNION ALL '.join(f'({x})' for x in runs)}), ({truth})")


#: Independent copies that one plan evaluates, each as a conditional sum over the same rows.
COPIES = 32


def _copies(sums: DataFrame, scale: float, truth: DataFrame, eps: float, method: str, passes: int) -> DataFrame:
    """accuracy() of the copies in columns h0, h1, ... of a one-row table."""
    runs = sums.select(F.explode(F.array(*(F.col(f"h{i}") for i in range(COPIES)))).alias("h")).select(F.lit(method).alias("method"), (F.col("h") / scale).alias("estimate"), F.lit(passes).alias("passes"))
    return rounded(accuracy(runs, truth, eps), "method", "runs", "passes")


def wedge_accuracy(spark: SparkSession, d: str, rate: float = 0.1) -> DataFrame:
    """Wedge sampling over COPIES seeds: every closed wedge counts in the copies that sample both of its edges."""
    e = settled(GRAPHS["user_seq"](spark, d))
    t = settled(exact.triangle_rows(e), "triangles")
    ends = F.explode(F.array(*(F.struct(F.col(x).alias("x"), F.col(y).alias("y"), F.col(z).alias("z")) for x, y, z in (("a", "b", "c"), ("b", "a", "c"), ("c", "a", "b")))))
    w = t.select(ends.alias("w")).select("w.*").select(F.least("x", "y").alias("u1"), F.greatest("x", "y").alias("v1"), F.least("x", "z").alias("u2"), F.greatest("x", "z").alias("v2"))
    both = [F.count(F.when((H.pair_hash("u1", "v1", s, "wedge") < H.cut(rate)) & (H.pair_hash("u2", "v2", s, "wedge") < H.cut(rate)), 1)).alias(f"h{s - 1}") for s in range(1, COPIES + 1)]
    return _copies(w.agg(*both), 3 * rate * rate, t.agg(F.count("*").alias("truth")), 0.2, "triangles_wedge_sampling", 2)


def _wedge_accuracy_sql(rate: float = 0.1) -> str:
    counts = [f"SELECT 'triangles_wedge_sampling' AS method, 2 AS passes, count(*) FILTER (WHERE {H.pair_hash_sql('u1', 'v1', s, 'wedge')} < {H.cut(rate)} AND {H.pair_hash_sql('u2', 'v2', s, 'wedge')} < {H.cut(rate)}) / {twins.real(3 * rate * rate)} / (SELECT count(*) FROM t) AS r FROM w" for s in range(1, COPIES + 1)]
    wedges = "w AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT least({x}, {y}) AS u1, greatest({x}, {y}) AS v1, least({x}, {z}) AS u2, greatest({x}, {z}) AS v2 FROM t" for x, y, z in (("a", "b", "c"), ("b", "a", "c"), ("c", "a", "b"))) + ")"
    return twins.with_edges("user_seq", twins.TRIANGLES, wedges) + _ACCURACY.format(eps=0.2, digits=6, runs=" UNION ALL ".join(counts))


def path_accuracy(spark: SparkSession, d: str, rate: float = 0.3) -> DataFrame:
    """Closed paths of three sampled edges over COPIES seeds, without classifier: every four-cycle has four of them."""
    f = settled(exact.four_cycle_rows(settled(GRAPHS["cust_part"](spark, d))), "four-cycles")
    sides = [F.struct(F.least(x, y).alias("u"), F.greatest(x, y).alias("v")).alias(f"e{i}") for i, (x, y) in enumerate((("a", "b"), ("b", "c"), ("c", "d"), ("a", "d")))]
    w = f.select(*sides)

    def paths(s: int):
        n = sum((F.when(H.pair_hash(f"e{i}.u", f"e{i}.v", s, "path") < H.cut(rate), 1).otherwise(0) for i in range(4)), F.lit(0))
        return F.sum(F.when(n == 4, 4).when(n == 3, 1).otherwise(0)).alias(f"h{s - 1}")

    return _copies(w.agg(*(paths(s) for s in range(1, COPIES + 1))), 4 * rate**3, f.agg(F.count("*").alias("truth")), 0.3, "closed_paths", 3)


def _path_accuracy_sql(rate: float = 0.3) -> str:
    def hits(s: int) -> str:
        return " + ".join(f"({H.pair_hash_sql(f'least({x}, {y})', f'greatest({x}, {y})', s, 'path')} < {H.cut(rate)})::INT" for x, y in (("a", "b"), ("b", "c"), ("c", "d"), ("a", "d")))

    runs = [f"SELECT 'closed_paths' AS method, 3 AS passes, sum(CASE {hits(s)} WHEN 4 THEN 4 WHEN 3 THEN 1 ELSE 0 END) / {twins.real(4 * rate**3)} / (SELECT count(*) FROM f) AS r FROM f" for s in range(1, COPIES + 1)]
    return twins.with_edges("cust_part", twins.FOUR_CYCLES) + _ACCURACY.format(eps=0.3, digits=6, runs=" UNION ALL ".join(runs))


def probe_moments(spark: SparkSession, d: str) -> DataFrame:
    """Mean and variance of the second-moment probe against F2: bias near 0, relative variance at most 8."""
    e = settled(GRAPHS["cosupplier"](spark, d))
    x = moments.probes(moments.sign_sums(e, COPIES, 1), COPIES)
    f2 = exact.codegree_counts(e).agg(F.sum(F.col("x") * F.col("x") * F.col("pairs")).alias("f2"))
    r = x.crossJoin(F.broadcast(f2)).select((F.col("x") / F.col("f2")).alias("r"))
    return rounded(r.agg(F.count("*").alias("probes"), F.avg("r").alias("mean_ratio"), F.var_samp("r").alias("relative_variance"), F.lit(8.0).alias("bound")), "probes")


def _probe_moments_sql() -> str:
    rows = " UNION ALL ".join(f"SELECT s{r} * s{r} / 2 AS x FROM y" for r in range(COPIES))
    return twins.with_edges("cosupplier", twins.CODEGREE, *twins.probe_sums(COPIES)) + f"SELECT count(*)::BIGINT AS probes, round(avg(r), 6) AS mean_ratio, round(var_samp(r), 6) AS relative_variance, 8.0::DOUBLE AS bound FROM (SELECT x / (SELECT sum(x * x) FROM x) AS r FROM ({rows}))"


_DENSITIES = ("cosupplier", "user_key", "cust_part")


def moment_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """Per graph: how the error grows as T / n^2 falls."""
    out = None
    for g in _DENSITIES:
        e = settled(GRAPHS[g](spark, d))
        truth = settled(exact.four_cycles_by_codegree(e), "truth")
        one = accuracy(moments.four_cycles_moments(e, eps=0.1, reps=24, groups=3), truth.select(F.col("four_cycles").alias("truth")), 0.5).select(F.lit(g).alias("graph"), "mean_ratio", "relative_error")
        one = one.crossJoin(truth.crossJoin(exact.graph_stats(e)).select((F.col("four_cycles") / (F.col("n") * F.col("n"))).alias("cycles_per_pair")))
        out = one if out is None else out.unionByName(one)
    return rounded(out, "graph")


def _moment_accuracy_sql() -> str:
    parts = []
    for g in _DENSITIES:
        exact_sql = twins.with_edges(g, twins.CODEGREE) + "SELECT sum(x * (x - 1)) // 4 AS t, (SELECT count(DISTINCT src) FROM a) AS n FROM x"
        parts.append(f"SELECT '{g}' AS graph, round(estimate / t, 6) AS mean_ratio, round(abs(estimate / t - 1), 6) AS relative_error, round(t / (n * n), 6) AS cycles_per_pair FROM ({twins.moments(g, eps=0.1, reps=24, groups=3)}), ({exact_sql})")
    return " UNION ALL ".join(parts)


def space_report(spark: SparkSession, d: str) -> DataFrame:
    """component, items, words: what the triangle method keeps, against storing everything."""
    e = settled(GRAPHS["user_seq"](spark, d))
    schedule, r = level_schedule(110_000.0, 0.2, 150, USER_SEQ["tuning"]), prefix_rate(110_000.0, 0.2, USER_SEQ["tuning"])
    stream = settled(streams.random_order(e, 1))
    sample = streams.prefix(stream, r)
    parts = {
        "prefix_family": triangles.retained_arcs(stream, schedule, 1), "rough_sample": sample, "closers": triangles.closing_rows(sample, e),
        "potentially_heavy": triangles.potentially_heavy(stream, schedule, 1), "oracle": streams.incident_edges(e, schedule[-1][2], 1, "level"), "all_edges": e,
    }
    out = None
    for name, df in parts.items():
        one = df.agg(F.lit(name).alias("component"), F.count("*").alias("items")).withColumn("words", F.col("items") * 2)
        out = one if out is None else out.unionByName(one)
    return out


def _space_sql() -> str:
    p = level_schedule(110_000.0, 0.2, 150, USER_SEQ["tuning"])[-1][2]
    parts = {"prefix_family": "sa WHERE lo <= top", "rough_sample": "s", "closers": "cl", "potentially_heavy": "pot", "oracle": f"sa WHERE hv < {H.cut(p)}", "all_edges": "e"}
    return twins.with_edges("user_seq", *twins.tri_ctes("user_seq", one_pass=True, **USER_SEQ)) + " UNION ALL ".join(f"SELECT '{k}' AS component, count(*)::BIGINT AS items, (2 * count(*))::BIGINT AS words FROM {v}" for k, v in parts.items())


def four_cycle_space(spark: SparkSession, d: str) -> DataFrame:
    """component, items of the four-cycle methods on one graph: diamonds, moments, three passes, presence test."""
    from ..operators import diamonds

    e = settled(GRAPHS["user_key"](spark, d))
    grid = diamonds.levels(0.3, 250, 3_113_180.0, Tuning.practical(diamond_vertex_scale=10.0, diamond_edge_scale=10.0))
    paths = settled(threepass.closed_paths(e, 0.1, 1), "paths")
    ends = streams.sample_edges(e, 4.0 / 3_113_180.0**0.5, 1, "detect").select(F.explode(F.array("u", "v")).alias("id")).distinct()
    parts = {"diamond_codegrees": diamonds.sampled_codegree(e, grid, 1), "moment_counters": exact.vertices(e), "path_sample": streams.sample_edges(e, 0.1, 1, "path"), "stored_cycles": paths, "classified_edges": threepass.candidate_edges(paths), "detect_kept": streams.induced(e, ends)}
    out = None
    for name, df in parts.items():
        one = df.agg(F.lit(name).alias("component"), F.count("*").alias("items"))
        out = one if out is None else out.unionByName(one)
    return out


def _four_cycle_space_sql() -> str:
    o = {"tau": 3_113_180.0, "eps": 0.3, "n": 250}
    ctes = twins.diamond_totals("user_key", tuning=Tuning.practical(diamond_vertex_scale=10.0, diamond_edge_scale=10.0), **o)[:1]
    cand = "cand AS (SELECT DISTINCT least(i, j) AS u, greatest(i, j) AS v FROM (SELECT a AS i, x AS j FROM paths UNION ALL SELECT x, y FROM paths UNION ALL SELECT y, b FROM paths UNION ALL SELECT a, b FROM paths))"
    three = twins.three_pass_ctes(eta=3.0, tuning=Tuning.practical(three_pass=0.1), classifier="none", **o)
    kept = [c.replace("s AS (", "ds AS (", 1).replace("FROM s ", "FROM ds ").replace("FROM s)", "FROM ds)") if c.startswith(("s AS", "vs AS")) else c for c in twins.detect_kept("user_key", 3_113_180.0, 4.0)]
    parts = {"diamond_codegrees": "counts", "moment_counters": "(SELECT DISTINCT src FROM a)", "path_sample": "s", "stored_cycles": "paths", "classified_edges": "cand", "detect_kept": "k"}
    return twins.with_edges("user_key", *ctes, *three, cand, *kept) + " UNION ALL ".join(f"SELECT '{k}' AS component, count(*)::BIGINT AS items FROM {v}" for k, v in parts.items())


def space_cap(spark: SparkSession, d: str, delta: float = 0.25) -> DataFrame:
    """Abort by Markov's inequality: closers kept against 1 / delta times the expected 3 r^2 T; stop beyond."""
    e = settled(GRAPHS["user_seq"](spark, d))
    r = prefix_rate(110_000.0, 0.2, USER_SEQ["tuning"])
    kept = triangles.closing_rows(streams.prefix(streams.random_order(e, 1), r), e).agg(F.count("*").alias("kept"))
    cap = F.round(3 * r * r * F.col("triangles") / delta, 3)
    return kept.crossJoin(exact.triangles_exact(e)).select("kept", cap.alias("cap"), (F.col("kept") > cap).alias("stop"))


def _space_cap_sql(delta: float = 0.25) -> str:
    r = prefix_rate(110_000.0, 0.2, USER_SEQ["tuning"])
    cap = f"round({twins.real(3 * r * r)} * (SELECT count(*) FROM t) / {delta}, 3)"
    return twins.with_edges("user_seq", twins.TRIANGLES.replace("t AS MATERIALIZED", "t AS MATERIALIZED"), f"s AS (SELECT u, v FROM e WHERE {twins.sampled(H.pair_hash_sql('u', 'v', 1, 'order'), r)})", "sx AS (SELECT u AS src, v AS dst FROM s UNION ALL SELECT v, u FROM s)", twins.closed_wedges("c", "sx")) + f"SELECT count(*)::BIGINT AS kept, {cap} AS cap, count(*) > {cap} AS stop FROM c"


#: Guesses of T for which the rough sample's size is taken.
_GUESSES = (1e4, 1e5, 1e6, 1e7)


def scaling_slope(spark: SparkSession, d: str) -> DataFrame:
    """Log-log slope of the retained edges against the guess of T: -1/2 for the rough sample, -1/4 for the paths' sample."""
    e = GRAPHS["cust_part"](spark, d)
    rates = {"rough_sample": lambda t: min(1.0, 20 / t**0.5), "path_sample": lambda t: min(1.0, 2 / t**0.25)}
    rows = []
    for name, rate in rates.items():
        rows += [F.struct(F.lit(name).alias("component"), F.lit(t).alias("guess"), F.count(F.when(H.pair_hash("u", "v", 1, name) < H.cut(rate(t)), 1)).alias("items")) for t in _GUESSES]
    items = e.agg(F.array(*rows).alias("r")).select(F.explode("r").alias("r")).select("r.*")
    return rounded(items.groupBy("component").agg(F.regr_slope(F.ln("items"), F.ln("guess")).alias("slope")), "component", digits=4)


def _scaling_slope_sql() -> str:
    rates = {"rough_sample": lambda t: min(1.0, 20 / t**0.5), "path_sample": lambda t: min(1.0, 2 / t**0.25)}
    rows = [f"SELECT '{name}' AS component, {twins.real(t)} AS guess, (SELECT count(*) FROM e WHERE {twins.sampled(H.pair_hash_sql('u', 'v', 1, name), rate(t))}) AS items" for name, rate in rates.items() for t in _GUESSES]
    return twins.with_edges("cust_part") + f"SELECT component, round(regr_slope(ln(items), ln(guess)), 4) AS slope FROM ({' UNION ALL '.join(rows)}) GROUP BY component"


_THREE = {"tau": 3_113_180.0, "eps": 0.3, "n": 250, "tuning": Tuning.practical(three_pass=0.15)}


def classifier_report(spark: SparkSession, d: str, eta: float = 1.0) -> DataFrame:
    """Candidates of the three-pass method by what the sampled classifier says, what is true, and whether the truth is within a factor of two of the threshold."""
    e, tau = settled(GRAPHS["user_key"](spark, d)), _THREE["tau"]
    p = three_pass_rate(tau, 0.3, 250, _THREE["tuning"])
    bar = eta * tau**0.5
    both = threepass.told_in_ranges(e, tau=tau, eta=eta, p=p, seed=1)
    return both.groupBy((F.col("about") >= bar).alias("said"), (F.col("t") >= bar).alias("heavy"), ((F.col("t") >= bar / 2) & (F.col("t") <= 2 * bar)).alias("grey")).agg(F.count("*").alias("edges"))


def _classifier_sql(eta: float = 1.0) -> str:
    bar = eta * _THREE["tau"] ** 0.5
    ctes = twins.three_pass_ctes(eta=eta, **_THREE)
    return twins.with_edges("user_key", twins.CODEGREE, twins.CYCLES_ON, *ctes) + f"SELECT estimate >= {twins.real(bar)} AS said, t >= {twins.real(bar)} AS heavy, t >= {twins.real(bar / 2)} AND t <= {twins.real(2 * bar)} AS grey, count(*)::BIGINT AS edges FROM totals JOIN ce ON ce.u = gu AND ce.v = gv GROUP BY 1, 2, 3"


_BOOKS = {"tau": 1_600.0, "eps": 0.2, "n": 1_630, "tuning": Tuning.practical(prefix=0.5, vertex_scale=10.0)}


def missed_mass(spark: SparkSession, d: str) -> DataFrame:
    """Triangles on edges that the oracle calls heavy and one pass has not kept."""
    stream = settled(streams.random_order(GRAPHS["geo_books"](spark, d), 1))
    schedule = level_schedule(_BOOKS["tau"], _BOOKS["eps"], _BOOKS["n"], _BOOKS["tuning"])
    e = stream.select("u", "v")
    heavy = triangles.heavy_edges(triangles.sampled_apexes(e, schedule[-1][2], 1, "level"), schedule[-1][2], _BOOKS["tau"])
    return lemmas.missed_mass(e, triangles.potentially_heavy(stream, schedule, 1), heavy)


def _missed_sql() -> str:
    return twins.with_edges("geo_books", twins.TRIANGLES, twins.PER_EDGE, *twins.tri_ctes("geo_books", one_pass=True, **_BOOKS)) + "SELECT coalesce((SELECT sum(te.t) FROM te JOIN heavy USING (u, v) WHERE NOT EXISTS (SELECT 1 FROM pot WHERE pot.u = te.u AND pot.v = te.v)), 0)::BIGINT AS missed, (SELECT count(*) FROM t)::BIGINT AS triangles"


def bounds_report(spark: SparkSession, d: str) -> DataFrame:
    """Every space formula on a graph's own numbers, smallest first in `place`."""
    e = settled(GRAPHS["user_key"](spark, d))
    s = exact.graph_stats(e).crossJoin(exact.four_cycles_exact(e)).first()
    rows = [(k, round(float(space_bound(k, m=s["m"], n=s["n"], t=max(1, s["four_cycles"]), max_degree=s["max_degree"])), 3)) for k in BOUNDS]
    rows = [(k, v, i + 1) for i, (k, v) in enumerate(sorted(rows, key=lambda x: (x[1], x[0])))]
    return spark.createDataFrame(rows, "result string, bound double, place int")


#: The space formulas at accuracy 1, in SQL.
_FORMULAS = {
    "triangles_random_order": "m / sqrt(t)", "triangles_earlier": "m / sqrt(t)", "triangles_lower": "m / sqrt(t)", "diamonds": "m / sqrt(t)", "adjacency_earlier": "m / pow(t, 0.375)", "moments": "pow(n, 4) / pow(t, 2)",
    "l2": "d + pow(n, 2) / t", "three_pass": "m / pow(t, 0.25)", "four_pass_earlier": "pow(m, 2) / t", "detect": "pow(m, 1.5) / pow(t, 0.75)", "counters": "n", "four_cycles_lower": "m / sqrt(t)",
}


def _bounds_sql() -> str:
    facts = "g AS (SELECT (SELECT count(*) FROM e)::DOUBLE AS m, (SELECT count(DISTINCT src) FROM a)::DOUBLE AS n, (SELECT max(k) FROM (SELECT count(*) AS k FROM a GROUP BY src))::DOUBLE AS d, (SELECT sum(x * (x - 1)) // 4 FROM x)::DOUBLE AS t)"
    rows = " UNION ALL ".join(f"SELECT '{k}' AS result, round({v}, 3) AS bound FROM g" for k, v in _FORMULAS.items())
    return twins.with_edges("user_key", twins.CODEGREE, facts) + f"SELECT result, bound, (row_number() OVER (ORDER BY bound, result))::INT AS place FROM ({rows})"


def gap_report(spark: SparkSession, d: str) -> DataFrame:
    """What the one-pass triangle method keeps against the lower bound m / sqrt(T)."""
    e = settled(GRAPHS["user_seq"](spark, d))
    bound = exact.graph_stats(e).crossJoin(exact.triangles_exact(e)).select((F.col("m") / F.sqrt(F.greatest("triangles", F.lit(1)))).alias("bound"))
    return space_report(spark, d).crossJoin(bound).select("component", "items", F.round("bound", 6).alias("bound"), F.round(F.col("items") / F.col("bound"), 6).alias("gap"))


def _gap_sql() -> str:
    bound = twins.with_edges("user_seq", twins.TRIANGLES) + "SELECT (SELECT count(*) FROM e) / sqrt(count(*)) AS bound FROM t"
    return f"SELECT component, items, round(bound, 6) AS bound, round(items / bound, 6) AS gap FROM ({_space_sql()}), ({bound})"


def amplified(spark: SparkSession, d: str) -> DataFrame:
    return rounded(median_of_runs(over_seeds(_user_seq_run(settled(GRAPHS["user_seq"](spark, d))), range(1, 6))), "method", digits=3)


def _amplified_sql() -> str:
    runs = " UNION ALL ".join(f"({twins.tri_sql('user_seq', one_pass=True, complete=False, seed=s, **USER_SEQ)})" for s in range(1, 6))
    return f"SELECT method, median(estimate) AS estimate FROM ({runs}) GROUP BY method"


_COPY = {"tau": 415_687.0, "eps": 0.3, "n": 3_500, "eta": 1.4, "tuning": Tuning.practical(three_pass=0.25), "classifier": "exact"}


def amplified_four_cycles(spark: SparkSession, d: str) -> DataFrame:
    """Median of copies of the three-pass method."""
    e = settled(GRAPHS["cust_part"](spark, d))
    heavy = settled(threepass.heavy_in_ranges(e, _COPY["eta"] * _COPY["tau"] ** 0.5), "heavy")
    return rounded(median_of_runs(over_seeds(lambda s: threepass.four_cycles_three_pass(e, seed=s, heavy=heavy, **_COPY), range(1, 6))), "method", digits=3)


def _amplified_four_cycles_sql() -> str:
    runs = " UNION ALL ".join(f"({twins.three_pass('cust_part', seed=s, **_COPY)})" for s in range(1, 6))
    return f"SELECT method, median(estimate) AS estimate FROM ({runs}) GROUP BY method"


def _guess(k: int) -> dict:
    tau = float(4**k)
    return {"tau": tau, "eps": 0.3, "n": 150, "tuning": Tuning.practical(prefix=min(1.0, 60 / tau**0.5), vertex_scale=40.0)}


def tau_search(spark: SparkSession, d: str) -> DataFrame:
    """The largest guess of T, among powers of four, that its own estimate confirms."""
    e = settled(GRAPHS["user_seq"](spark, d))
    for k in range(10, 4, -1):
        got = triangles.triangles_two_pass(e, **_guess(k)).first()["estimate"]
        if got >= 4**k:
            break
    return spark.createDataFrame([(float(4**k), round(float(got), 3))], "tau double, estimate double")


def _tau_search_sql() -> str:
    runs = " UNION ALL ".join(f"SELECT {twins.real(4.0**k)} AS tau, estimate FROM ({twins.tri_sql('user_seq', one_pass=False, complete=True, **_guess(k))})" for k in range(10, 4, -1))
    return f"SELECT tau, estimate FROM ({runs}) ORDER BY (estimate >= tau OR tau = {twins.real(4.0**5)}) DESC, tau DESC LIMIT 1"


_PROMISE = {"hierarchy": 3_600.0, "order_part": 3_578.0}


def detect_report(spark: SparkSession, d: str) -> DataFrame:
    """found by seed on both sides of the promise: share of yes, majority of the copies, and their logical or."""
    out = None
    for g, tau in _PROMISE.items():
        e = settled(GRAPHS[g](spark, d))
        for s in range(1, 6):
            one = threepass.four_cycle_presence(e, tau=tau, c=8.0, seed=s).select(F.lit(g).alias("graph"), "found")
            out = one if out is None else out.unionByName(one)
    yes = F.avg(F.col("found").cast("double"))
    return out.groupBy("graph").agg(F.count("*").alias("runs"), yes.alias("yes"), (yes >= 0.5).alias("majority"), F.bool_or("found").alias("any"))


def _detect_sql() -> str:
    runs = []
    for g, tau in _PROMISE.items():
        for s in range(1, 6):
            sql = twins.with_edges(g, *twins.detect_kept(g, tau, 8.0, s), "kx AS (SELECT count(*) AS x FROM ka i JOIN ka j ON i.src = j.src AND i.dst < j.dst GROUP BY i.dst, j.dst)")
            runs.append(f"(SELECT '{g}' AS graph, found FROM ({sql}SELECT coalesce((SELECT max(x) FROM kx), 0) > 1 AS found))")
    return f"SELECT graph, count(*)::BIGINT AS runs, avg(found::INT)::DOUBLE AS yes, avg(found::INT) >= 0.5 AS majority, bool_or(found) AS any FROM ({' UNION ALL '.join(runs)}) GROUP BY graph"


#: Measures with their DuckDB twins.
MEASURES = {
    "accuracy_triangles": (triangle_accuracy, _triangle_accuracy_sql()),
    "accuracy_wedge_copies": (wedge_accuracy, _wedge_accuracy_sql()),
    "accuracy_path_copies": (path_accuracy, _path_accuracy_sql()),
    "accuracy_probes": (probe_moments, _probe_moments_sql()),
    "accuracy_moments": (moment_accuracy, _moment_accuracy_sql()),
    "space_report": (space_report, _space_sql()),
    "space_four_cycles": (four_cycle_space, _four_cycle_space_sql()),
    "space_cap_user_seq": (space_cap, _space_cap_sql()),
    "scaling_slope": (scaling_slope, _scaling_slope_sql()),
    "classifier_report": (classifier_report, _classifier_sql()),
    "missed_mass_geo_books": (missed_mass, _missed_sql()),
    "bounds_report": (bounds_report, _bounds_sql()),
    "gap_report": (gap_report, _gap_sql()),
    "amplified_tri_user_seq": (amplified, _amplified_sql()),
    "amplified_c4_cust_part": (amplified_four_cycles, _amplified_four_cycles_sql()),
    "tau_search_user_seq": (tau_search, _tau_search_sql()),
    "detect_report": (detect_report, _detect_sql()),
}
