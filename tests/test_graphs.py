"""Closed forms, exactness at full rates, and the subroutine against its fold."""

import math
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from motifstream.functions import hashing as H
from motifstream.operators import baselines, bounded_weight, diamonds, exact, hard, lemmas, moments, streams, threepass, triangles
from motifstream.tuning import Tuning, cheapest_method, level_schedule, moment_budget, space_bound, thinning


def k(*parts):
    """Complete graph, or complete bipartite graph."""
    if len(parts) == 1:
        return [(i, j) for i in range(parts[0]) for j in range(i)]
    return [(i, parts[0] + j) for i in range(parts[0]) for j in range(parts[1])]


def book(pages):
    return [(0, 1)] + [(s, 2 + i) for i in range(pages) for s in (0, 1)]


CUBE = [(a, a ^ b) for a in range(8) for b in (1, 2, 4) if a < a ^ b]
PETERSEN = [(i, (i + 1) % 5) for i in range(5)] + [(5 + i, 5 + (i + 2) % 5) for i in range(5)] + [(i, 5 + i) for i in range(5)]
FORMS = {
    "c3": (k(3), 1, 0), "c4": ([(0, 1), (1, 2), (2, 3), (0, 3)], 0, 1), "k4": (k(4), 4, 3), "k5": (k(5), 10, 15), "k6": (k(6), 20, 45), "k2_7": (k(2, 7), 0, 21),
    "k3_4": (k(3, 4), 0, 18), "star": ([(0, i) for i in range(1, 6)], 0, 0), "book": (book(6), 6, 15), "friends": ([e for i in range(4) for e in ((0, 2 * i + 1), (0, 2 * i + 2), (2 * i + 1, 2 * i + 2))], 4, 0), "cube": (CUBE, 0, 6), "petersen": (PETERSEN, 0, 0),
}


def edges(spark, rows):
    return streams.as_edges(spark.createDataFrame(rows, "a bigint, b bigint"), "a", "b")


def one(df):
    return df.first()[0]


@pytest.mark.parametrize("name", ["k5", "k2_7", "book", "friends", "cube", "petersen"])
def test_closed_forms(spark, name):
    rows, t3, t4 = FORMS[name]
    e = edges(spark, rows)
    assert one(exact.triangles_exact(e)) == t3
    assert one(exact.four_cycles_exact(e)) == one(exact.four_cycles_by_codegree(e)) == exact.four_cycle_rows(e).count() == t4
    assert one(exact.four_cycles_per_edge(e).agg(F.sum("t"))) == 4 * t4


def test_canonical_edges(spark):
    got = edges(spark, [(1, 2), (2, 1), (3, 3), (None, 4), (2, 5)]).collect()
    assert sorted(map(tuple, got)) == [(1, 2), (2, 5)]
    assert edges(spark, [(1, 1)]).count() == 0 and one(exact.triangles_exact(edges(spark, [(1, 1)]))) == 0


def test_adjacency_streams(spark):
    good = [(0, 1, 2), (1, 1, 3), (2, 2, 1), (3, 2, 3), (4, 3, 1), (5, 3, 2)]
    bad = [(0, 1, 2), (1, 2, 1), (2, 1, 3), (3, 2, 3), (4, 3, 1), (5, 3, 2)]
    for rows, ok in ((good, True), (bad, False)):
        assert one(streams.is_adjacency_stream(spark.createDataFrame(rows, "pos bigint, src bigint, dst bigint"))) is ok


def test_hash_parity_and_samples(spark):
    got = spark.range(1000).select(F.sum(H.vertex_hash("id", 3, "x"))).first()[0]
    want = duckdb.sql(f"select sum({H.vertex_hash_sql('id', 3, 'x')})::bigint from (select range as id from range(1000))").fetchall()[0][0]
    assert got == want
    e = edges(spark, k(12))
    assert streams.sample_edges(e, 1.0, 1, "a").count() == 66
    parts = {streams.sample_edges(e.repartition(n), 0.4, 1, "a").count() for n in (1, 7)}
    assert len(parts) == 1


def test_triangle_methods_are_exact_at_full_rates(spark):
    e, full = edges(spark, k(7)), Tuning.practical(prefix=1.0, vertex_scale=1e9)
    o = {"tau": 35.0, "eps": 0.2, "n": 7, "tuning": full}
    for got in (triangles.triangles_random_order(streams.random_order(e, 1), **o), triangles.triangles_random_order(streams.random_order(e, 1), p_mode="all", **o), triangles.triangles_two_pass(e, **o), triangles.triangles_wedge_sampling(e, rate=1.0)):
        assert got.first()["estimate"] == pytest.approx(35)
    b = edges(spark, book(60))  # the spine is heavy
    assert triangles.triangles_two_pass(b, tau=60.0, eps=0.2, n=62, tuning=full).first()["estimate"] == pytest.approx(60)
    assert triangles.triangles_two_pass(b, tau=60.0, eps=0.2, n=62, tuning=full).first()["parts"]["heavy6"] > 0


def test_four_cycle_methods_are_exact_at_full_rates(spark):
    e = edges(spark, k(6))
    full = Tuning.practical(three_pass=1.0)
    for c in ("none", "exact"):
        assert threepass.four_cycles_three_pass(e, tau=45.0, eps=0.3, n=6, eta=50.0, tuning=full, classifier=c).first()["estimate"] == pytest.approx(45)
    t = threepass.edge_heaviness(e, e, tau=1e12, eta=1e6, p=1.0, seed=1)
    assert {r["t"] for r in t.collect()} == {12.0}
    assert baselines.four_cycles_sampled_wedges(e, rate=1.0).first()["estimate"] == 45
    assert baselines.four_cycles_edge_pairs(e, rate=1.0).first()["estimate"] == pytest.approx(45)
    assert baselines.four_cycles_plain_sampling(e, rate=1.0).first()["estimate"] == 45
    assert moments.four_cycles_moments_exact(e, 0.05).first()["estimate"] == 45
    star = edges(spark, FORMS["star"][0])
    assert not threepass.four_cycle_presence(star, tau=1.0).first()["found"] and threepass.four_cycle_presence(e, tau=1.0).first()["found"]
    assert threepass.witness(e, tau=1.0).count() == 1


def test_classifier_in_ranges_equals_its_plan(spark, monkeypatch):
    rng = random.Random(4)
    e = edges(spark, sorted({(min(a, b), max(a, b)) for a, b in ((rng.randrange(40), rng.randrange(40)) for _ in range(420)) if a != b}))
    true = {(r["u"], r["v"]): r["t"] for r in exact.four_cycles_per_edge(e).collect()}
    for p, cells in ((0.4, 1 << 21), (0.4, 50), (1.0, 1 << 21)):
        monkeypatch.setattr(threepass, "CELLS", cells)
        o = {"tau": 60.0, "eta": 1.0, "p": p, "seed": 1}
        want = {(r["u"], r["v"]): r["t"] for r in threepass.edge_heaviness(threepass.candidate_edges(threepass.closed_paths(e, p, 1)), e, **o).collect()}
        got = threepass.told_in_ranges(e, **o).collect()
        assert {(r["u"], r["v"]): r["about"] for r in got} == pytest.approx(want) and len(got) == len(want) > 50
        assert all(r["t"] == true[r["u"], r["v"]] for r in got)


def test_diamonds_lose_only_gaps(spark):
    e, o = edges(spark, k(2, 12)), {"tau": 66.0, "eps": 0.3, "n": 14, "tuning": Tuning.practical(diamond_vertex_scale=1e9, diamond_edge_scale=1e9)}
    want = exact_levels = diamonds.diamonds_levels_exact(e, 0.3, 14).agg(F.max("estimate")).first()[0]
    assert diamonds.four_cycles_diamonds(e, **o).first()["estimate"] == pytest.approx(want) and exact_levels > 0


def test_second_moment_probe(spark):
    e = edges(spark, k(9))
    x = one(exact.moments_exact(e, 100).select("f2"))
    got = {f: one(moments.median_of_means(moments.probes(moments.sign_sums(e, 150, 5), 150, f), 1)) / x for f in ("square_then_halve", "halve_then_square")}
    assert 0.6 < got["square_then_halve"] < 1.5 and got["halve_then_square"] == pytest.approx(got["square_then_halve"] / 2)
    gone = e.withColumn("delta", F.lit(1)).unionByName(e.filter("v = 8").withColumn("delta", F.lit(-1)))
    assert one(moments.f2_estimate(gone, reps=6)) == one(moments.f2_estimate(edges(spark, k(8)), reps=6))


def test_subroutine_equals_fold(spark):
    e = edges(spark, k(9)).withColumn("weight", F.col("u") + 1.0)
    both = streams.arcs(e, "weight")
    for rate, threshold in ((1.0, 1e9), (0.6, 4.0)):
        sides = [both.filter(H.vertex_hash("src", 1, f"s{s}") < H.cut(rate)).select(F.lit(0).alias("grp"), F.lit(s).alias("side"), F.col("src").alias("sampled"), F.col("dst").alias("other"), "weight") for s in (1, 2)]
        p = sides[0].unionByName(sides[1]).withColumn("r_sampled", H.vertex_hash("sampled", 1, "r").cast("double")).withColumn("r_other", H.vertex_hash("other", 1, "r").cast("double"))
        limits = spark.createDataFrame([(0, rate, threshold)], "grp int, rate double, threshold double")
        a, b = bounded_weight.bounded_weight(p, limits).first()["estimate"], bounded_weight.vertex_arrivals(p, limits).first()["estimate"]
        assert a == pytest.approx(b)
        if rate == 1.0:
            assert a == pytest.approx(one(e.agg(F.sum("weight"))))


def test_lemmas_and_hard_instances(spark):
    e = edges(spark, k(6))
    for check in (lemmas.diamond_identity, lemmas.f2_identity, lemmas.dense_graph, lemmas.pair_multiplicity, lambda x: lemmas.moment_sandwich(x, 0.5), lambda x: lemmas.bad_edge_share(x, 3.0, 45.0)):
        assert all(check(e).first())
    for bit in (0, 1):
        assert one(exact.triangles_exact(hard.hard_triangle_instance(spark, 6, 5, bit))) == 5 * bit
        assert one(exact.four_cycles_exact(hard.hard_four_cycle_instance(spark, 10, 4, bool(bit)))) == 6 * bit


def test_formulas():
    q, kept = thinning(0.3)
    assert q == pytest.approx(((1 - 0.24) - math.sqrt(1 - 0.48)) / 0.6) and kept == pytest.approx(0.3 * (0.4 + q))
    s = level_schedule(100, 0.2, 50, Tuning())
    assert s[-1][1] == 1.0 and [x[0] for x in s] == list(range(len(s)))
    assert space_bound("diamonds", m=100, n=10, t=25) == 20
    assert cheapest_method(1e6, 1e5, 10.0) == "three_pass" and cheapest_method(1e3, 1e3, 1e7) != "three_pass"
    assert moment_budget(0.1, 1e6, 10)[1] == 800


@pytest.mark.parametrize("seed", [1, 2])
def test_cycle_sums_equal_rows(spark, seed):
    """Sums over groups of wedges against the cycles themselves, on a random graph with heavy and sampled edges."""
    import random

    rng = random.Random(seed)
    rows = {(i, j) for i in range(14) for j in range(i) if rng.random() < 0.5}
    near = {v: {a for a, b in rows if b == v} | {b for a, b in rows if a == v} for v in range(14)}
    cycles = [(a, b, c, d) for a in range(14) for b in near[a] for c in near[b] for d in near[c] if a < b < d and a < c and d in near[a]]
    e = edges(spark, list(rows))
    assert sorted(map(tuple, exact.four_cycle_rows(e).collect())) == sorted(cycles)
    sides = [[tuple(sorted(x)) for x in ((a, b), (b, c), (c, d), (a, d))] for a, b, c, d in cycles]
    heavy = {tuple(sorted(x)) for x in rows if rng.random() < 0.4}
    want = {}
    for s in sides:
        h = [x in heavy for x in s]
        key = (sum(h), sum(h) == 2 and (h[0] and h[2] or h[1] and h[3]))
        want[key] = want.get(key, 0) + 1
    got = exact.four_cycle_classes(e, edges(spark, list(heavy))).collect()
    assert {(r["heavy_edges"], r["opposite"]): r["four_cycles"] for r in got} == want
    for r in exact.four_cycles_per_edge(e).collect():
        assert r["t"] == sum((r["u"], r["v"]) in s for s in sides)


def test_hubs_make_no_wedges(spark):
    """A hub of 60,000 leaves has 1.8 billion wedges, none of them on a cycle."""
    import time

    e = streams.as_edges(spark.range(60_000).selectExpr("0L as a", "id + 1 as b"), "a", "b").unionByName(edges(spark, [(-1, 1), (-1, 2)])).localCheckpoint()
    start = time.time()
    assert one(exact.four_cycles_per_edge(e).agg(F.sum("t"))) == 4
    assert exact.four_cycle_rows(e).count() == 1
    assert exact.four_cycle_classes(e, edges(spark, [(-1, 1)])).first()["four_cycles"] == 1
    for method, scale in ((baselines.four_cycles_sampled_wedges, 1), (baselines.four_cycles_edge_pairs, 1), (baselines.four_cycles_plain_sampling, 1)):
        assert method(e, rate=1.0).first()["estimate"] == scale
    assert time.time() - start < 90


def test_counts_in_blocks(spark, monkeypatch):
    """Counts by ranges, with few wedges at a time, against rows of wedges; no wedge is shuffled."""
    import random

    from motifstream.operators import blocks

    rng = random.Random(3)
    e = edges(spark, [(i * 7 - 90, j * 7 - 90) for i in range(40) for j in range(i) if rng.random() < 0.4] + [(1000 + i, 0) for i in range(60)])
    want = sorted(map(tuple, exact.codegree(e).collect()))
    tops = sorted(x for (x,) in exact.top_wedges(e).groupBy("top", "end").count().select("count").collect())
    for chunk, arcs in ((1 << 21, 1 << 20), (50, 30)):
        monkeypatch.setattr(blocks, "CHUNK", chunk)
        monkeypatch.setattr(blocks, "ARCS", arcs)
        assert sorted(map(tuple, exact.codegree_in_blocks(e).collect())) == want
        assert sum(r["x"] * r["pairs"] for r in blocks.codegree_counts(e).collect()) == sum(x for _, _, x in want)
        assert sorted(x for r in blocks.top_counts(e).collect() for x in [r["x"]] * r["pairs"]) == tops
    none = edges(spark, [(1, 1)])
    assert exact.codegree_in_blocks(none).count() == 0 and one(exact.four_cycles_exact(none)) == one(exact.four_cycles_by_codegree(none)) == 0
    got = diamonds.band_sets(none, 24.0, 0.3).first()
    assert set(got) == {0}


def test_counts_in_cells(spark, monkeypatch):
    """A graph in which every block needs every list: few copies of it are in shuffle files at once, and tables of 0 and 1 count as lists do."""
    import random

    from motifstream.operators import blocks

    rng = random.Random(9)
    e = edges(spark, [(i * 7 - 90, j * 7 - 90) for i in range(40) for j in range(i) if rng.random() < 0.5] + [(10**12 + i, 1) for i in range(60)]).localCheckpoint()
    want = sorted(map(tuple, exact.codegree(e).collect()))
    tops = sorted(x for (x,) in exact.top_wedges(e).groupBy("top", "end").count().select("count").collect())
    arcs, made = 2 * e.count(), []
    keep = blocks.settled
    monkeypatch.setattr(blocks, "settled", lambda df, *tag: made.append(keep(df, *tag)) or made[-1])
    monkeypatch.setattr(blocks, "SENT", 1)
    for products, wide, chunk in ((0, 1, 60), (1 << 40, 7, 60)):
        for name, value in (("PRODUCTS", products), ("WIDE", wide), ("CHUNK", chunk), ("PIECE", 50), ("BLOCK", arcs // 4)):
            monkeypatch.setattr(blocks, name, value)
        made.clear()
        assert sorted(map(tuple, exact.codegree_in_blocks(e).collect())) == want
        assert len(made) > 2  # the packed arcs, and a table for each turn
        assert sorted(x for r in blocks.top_counts(e).collect() for x in [r["x"]] * r["pairs"]) == tops


def test_codegrees_of_a_settled_table_are_counted_once(spark, monkeypatch):
    from motifstream.operators import blocks
    from motifstream.sources.shared import settled

    calls, count = [], blocks._blocked
    monkeypatch.setattr(blocks, "_blocked", lambda *a: calls.append(a) or count(*a))
    e, pairs = settled(edges(spark, k(7))), 7 * 6 // 2
    assert one(exact.four_cycles_by_codegree(e)) == 105
    assert one(moments.f1_truncated(e, rate=1.0, cap=3)) == 3 * pairs
    assert len(calls) == 1


@pytest.mark.parametrize("weight", ["biased", "unbiased"])
def test_diamond_sums_by_ranges(spark, monkeypatch, weight):
    """Sums by ranges, with few wedges at a time, against rows of pairs; estimates form no such rows."""
    import random

    from motifstream.operators import blocks

    rng = random.Random(5)
    e = edges(spark, [(i * 7 - 90, j * 7 - 90) for i in range(60) for j in range(i) if rng.random() < 0.5] + [(1000 + i, 0) for i in range(60)]).localCheckpoint()
    grid = diamonds.levels(0.3, 60, 4e4, Tuning.practical(diamond_vertex_scale=30.0, diamond_edge_scale=8.0))
    limits = spark.createDataFrame([(g["grp"], g["p_v"], 400.0 * g["p_v"]) for g in grid], "grp int, rate double, threshold double")
    pairs = diamonds.diamond_pairs(diamonds.sampled_codegree(e, grid, 1), grid, 0.3, 1, weight)
    want = {r["grp"]: r["estimate"] for r in bounded_weight.bounded_weight(pairs, limits).collect()}
    assert sum(x > 0 for x in want.values()) > 3

    def never(*_):
        raise AssertionError("all pairs")

    monkeypatch.setattr(diamonds, "sampled_codegree", never)
    for chunk, arcs in ((1 << 20, 1 << 20), (50, 30)):
        monkeypatch.setattr(diamonds, "CHUNK", chunk)
        monkeypatch.setattr(blocks, "ARCS", arcs)
        got = {r["grp"]: r["estimate"] for r in bounded_weight.bounded_sums(diamonds.level_sums(e, grid, 0.3, 1, weight), limits).collect()}
        assert got == pytest.approx(want)
    assert diamonds.four_cycles_diamonds(e, tau=4e4, eps=0.3, n=60, weight=weight).first()["estimate"] >= 0
    assert diamonds.four_cycles_diamonds(edges(spark, [(1, 1)]), tau=4e4, eps=0.3, n=60, weight=weight).first()["estimate"] == 0


def test_paths_and_heavy_edges_by_ranges(spark, monkeypatch):
    import random

    rng = random.Random(7)
    e = edges(spark, [(i * 7 - 90, j * 7 - 90) for i in range(30) for j in range(i) if rng.random() < 0.4]).localCheckpoint()
    monkeypatch.setattr(threepass, "CHUNK", 40)
    want = sorted(map(tuple, threepass.closed_paths(e, 0.6, 1).collect()))
    assert want and sorted(map(tuple, threepass.closed_paths_in_ranges(e, 0.6, 1).collect())) == want
    heavy = sorted(map(tuple, exact.four_cycles_per_edge(e).filter("t >= 40").select("u", "v").collect()))
    assert heavy and sorted(map(tuple, threepass.heavy_in_ranges(e, 40.0).collect())) == heavy
