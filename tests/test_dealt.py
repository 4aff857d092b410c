"""Queries whose segments are dealt by path, and joins whose few sites lie in one file; small data."""

import pytest
from pyspark.sql import functions as F

from detour import queries as Q
from detour.functions import geom
from detour.plans import brute, dealt, search
from detour.sources import fixtures as fx


@pytest.fixture
def small(monkeypatch):
    """No query is small enough to be gathered, and chunks hold few paths."""
    for name in ("MAX_GATHERED", "MAX_TASK_SEGMENTS"):
        monkeypatch.setattr(search, name, 0)
    monkeypatch.setattr(dealt, "CHUNK", 200)

    def refuse(*_, **__):
        raise AssertionError("segments were gathered")

    monkeypatch.setattr(search, "gather_query", refuse)
    monkeypatch.setattr(search, "_site_arrays", refuse)


def rows(df):
    return sorted((r.query_id, r["rank"], r.site_id, round(r.ad, 4)) for r in df.collect())


FREIGHT = [
    "divide_prune_freight", "divide_prune_topk", "divide_prune_alpha2", "divide_prune_sites_root", "divide_prune_no_boundary", "divide_prune_no_bound",
    "divide_prune_no_block_rule", "divide_prune_no_nest", "divide_prune_lazy_tree", "divide_prune_lazy_base", "divide_prune_eager_tree", "divide_prune_no_tree",
    "divide_prune_sparse_first", "divide_prune_inner_sides", "divide_prune_path_boxes", "divide_prune_paper_rules",
]


@pytest.mark.parametrize("name", FREIGHT)
def test_dealt_freight_keeps_answer_and_options(spark, sf, small, name):
    want = rows(brute.least_detour_naive(fx.sites_base(spark, sf), Q.freight(spark, sf), 10))
    got = rows(Q.QUERIES[name](spark, sf))
    assert got == want[: len(got)] and len(got) == (10 if name == "divide_prune_topk" else 1)


def test_dealt_counters(spark, sf, small):
    c = {r.counter: r.value for r in Q.QUERIES["cost_counters"](spark, sf).collect()}
    assert 0 < c["segment_tests"] < fx.sites_base(spark, sf).count() * Q.freight(spark, sf).count() and c["full"] > 0


@pytest.mark.parametrize("name", ["divide_prune_jump", "divide_prune_batch", "max_detour_groups", "weighted_groups", "weighted_divide_prune", "max_detour_answer"])
def test_dealt_groups_weights_and_how(spark, sf, name, monkeypatch):
    want = rows(Q.QUERIES[name](spark, sf))
    monkeypatch.setattr(search, "MAX_GATHERED", 0)
    monkeypatch.setattr(search, "MAX_TASK_SEGMENTS", 0)
    monkeypatch.setattr(dealt, "CHUNK", 200)
    assert rows(Q.QUERIES[name](spark, sf)) == want


def test_dealt_sites_at_one_place_and_ties(spark, sf, monkeypatch):
    # every site three times: the ids of a place all count, smaller ones first
    sites = fx.sites_base(spark, sf).select(F.explode(F.array(*[F.col("site_id") + i for i in (2, 0, 1)])).alias("site_id"), "x", "y")
    seg = Q.roam(spark, sf)
    want = rows(brute.least_detour_naive(sites, seg, 5))
    monkeypatch.setattr(dealt, "CHUNK", 100)
    assert rows(dealt.plan_dealt(sites, seg, seg.count(), k=5)) == want


def test_only_large_queries_are_dealt(spark, sf, monkeypatch):
    seg = Q.roam(spark, sf).withColumn("query_id", F.when(F.col("path_id") < 2, 1).otherwise(0).cast("long"))
    want = rows(brute.least_detour_naive(fx.sites_base(spark, sf), seg, 2))
    monkeypatch.setattr(search, "MAX_TASK_SEGMENTS", 200)
    assert rows(search.plan_groups(fx.sites_base(spark, sf), seg, k=2)) == want


def test_a_chunk_holds_whole_paths(spark, sf):
    from detour.plans.shared import Rounds

    seg = Q.freight(spark, sf)
    d = dealt.deal(Rounds(spark), seg, 10 * dealt.CHUNK).collect()
    assert sum(r.n for r in d) == seg.count() and len(d) > 1
    assert sum(len(set(memoryview(r.path).cast("q"))) for r in d) == seg.select("path_id").distinct().count()


def test_exhaustive_scans_dealt_by_path(spark, sf, small, monkeypatch):
    monkeypatch.setattr(brute, "MAX_GATHERED", 0)
    monkeypatch.setattr(brute, "gather_query", lambda *_: pytest.fail("segments were gathered"))
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    ads = brute.all_ads(sites, seg)
    assert rows(brute.top_k(dealt.all_ads(sites, seg), 500)) == rows(brute.top_k(ads, 500))
    for early in (True, False):
        assert rows(brute.least_detour_early_stop(sites, seg, 3, early_stop=early)) == rows(brute.top_k(ads, 3))
    c = {e: {r.counter: r.value for r in brute.least_detour_early_stop(sites, seg, early_stop=e, cost=True).collect()} for e in (True, False)}
    assert c[False] == {"segment_tests": 500 * seg.count(), "full": 500, "sites": 500}
    assert 0 < c[True]["full"] < 500


def test_group_nearest_site_sends_no_pairs(spark, sf):
    p = fx.paths_point(spark, sf)
    seg = p.select("query_id", "path_id", F.lit(1).cast("long").alias("seg_no"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    df = brute.group_nearest_site(fx.sites_base(spark, sf), p, 3)
    assert rows(df) == rows(brute.least_detour_naive(fx.sites_base(spark, sf), seg, 3))
    assert "NestedLoop" not in df._jdf.queryExecution().executedPlan().toString()


def test_few_sites_meet_segments_on_every_core(spark, sf, monkeypatch):
    monkeypatch.setattr(brute, "PART_SEGMENTS", 100)
    seg = Q.roam(spark, sf)
    assert Q.QUERIES["arrow_udf_distance"](spark, sf).count() == 500 * seg.select("path_id").distinct().count()
    plan = Q.QUERIES["arrow_udf_distance"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    # the sites lie in one file: they are what is broadcast, not what is divided
    assert f", {seg.count() // 100}), REPARTITION_BY_NUM" in plan


def test_block_bounds_leave_no_pairs(spark, sf):
    assert "NestedLoop" not in Q.QUERIES["block_lower_bounds"](spark, sf)._jdf.queryExecution().executedPlan().toString()


def test_weeks_by_the_nearest_second_and_repeated_ids(spark, tmp_path):
    import duckdb

    rows_of = [(1, "2024-01-03 23:59:59.4", 7, "view", 1.0), (2, "2024-01-03 23:59:59.6", 7, "view", 2.0), (2, "2024-01-04 12:00:00.5", 7, "view", 4.0), (3, "2024-01-04 12:00:01.5", 8, "error", 8.0)]
    e = spark.createDataFrame([(*r, '{"k": 1}') for r in rows_of], "event_id long, ts string, user_id long, event_type string, value double, props string")
    e.withColumn("ts", F.to_timestamp_ntz("ts")).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    for name in ("cube_event_level", "tumbling_paths"):
        want = con.execute(Q.SQL[name]).fetchall()
        assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in Q.QUERIES[name](spark, str(tmp_path)).collect()), name


def test_base_block_bound_leaves_no_pairs(spark, monkeypatch):
    import duckdb

    sf = "/root/testdata/sf0.01"
    monkeypatch.setattr(dealt, "CHUNK", 2000)
    con = duckdb.connect()
    for name in ("embeddings", "events"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{sf}/{name}.parquet'")
    want = dict(con.execute(Q.SQL["base_block_bound"]).fetchall())
    df = Q.QUERIES["base_block_bound"](spark, sf)
    got = {r.site_id: r.low for r in df.collect()}
    assert got.keys() == want.keys() and all(abs(got[v] - want[v]) < 2e-4 for v in want)
    # segments don't meet sites in a join: sums leave the tasks
    assert "x1" not in df._jdf.queryExecution().executedPlan().toString()


def test_rows_of_small_files_are_counted(spark, tmp_path):
    # 200,000 segments in a file of some KB: their plan-time size is far below what they take
    seg = spark.range(200_000).select(F.lit(0).cast("long").alias("query_id"), F.floor(F.col("id") / 50_000).alias("path_id"), *[F.lit(1.0).alias(c) for c in ("x1", "y1", "x2", "y2")])
    seg.coalesce(1).write.parquet(str(tmp_path / "seg"))
    seg = spark.read.parquet(str(tmp_path / "seg"))
    assert dealt.count_over(seg, 100_000) == 200_000 and dealt.count_over(seg, 200_000) == 0
    assert dealt.queries_over(seg, 100_000) == {0: 200_000}
    with pytest.raises(ValueError):
        brute.gather_query(seg, 100_000)


def test_arrow_udf_takes_packs_and_pieces(spark, sf, monkeypatch):
    monkeypatch.setattr(brute, "PACK_SITES", 100)
    monkeypatch.setattr(brute, "PIECE_SEGMENTS", 7)
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    # a row holds a pack of sites and a piece of a path, not one pair
    x = brute.met(sites.select("site_id", "x", "y"), seg)
    assert x.count() <= 10 * (seg.count() // 7 + 2 * seg.select("path_id").distinct().count())
    assert x.agg(F.sum(F.size("site_id") * F.size("x1"))).first()[0] == 500 * seg.count()
    got, want = ({(r.site_id, r.path_id): r.d for r in Q.QUERIES[n](spark, sf).collect()} for n in ("arrow_udf_distance", "path_distance"))
    assert got.keys() == want.keys() and all(abs(got[v] - want[v]) < 1.5e-4 for v in want)


def test_arrow_udf_in_sql(spark):
    from detour.functions.sqlapi import register

    register(spark)
    rows_of = spark.sql("SELECT segment_distance_arrow(x, 1D, 0D, 0D, 4D, 0D) AS d, segment_distance_arrow(x, 1D, 0D, 0D, 0D, 0D) AS p FROM VALUES (3D), (0D) AS t(x)").collect()
    assert sorted((round(r.d, 9), round(r.p, 9)) for r in rows_of) == [(1.0, 1.0), (1.0, round(10**0.5, 9))]


def test_large_files_are_dealt_before_they_are_counted(spark, sf, small, monkeypatch):
    monkeypatch.setattr(dealt, "LARGE_FILES", 0)
    monkeypatch.setattr(dealt, "LARGE_CHUNK", 700)
    monkeypatch.setattr(brute, "MAX_GATHERED", 0)
    monkeypatch.setattr(dealt, "count_over", lambda rows, limit: pytest.fail("counted") if "x1" in rows.columns else 0)
    sites, seg = fx.sites_base(spark, sf), Q.freight(spark, sf)
    n, packed = dealt.dealt_over(seg, 0)
    held = packed.collect()
    assert n == seg.count() == sum(r.n for r in held) and len({r.chunk for r in held}) == len(held) > 2
    assert sum(len(set(memoryview(r.path).cast("q"))) for r in held) == seg.select("path_id").distinct().count()
    want = rows(brute.least_detour_naive(sites, seg))
    for name in ("divide_prune_no_nest", "divide_prune_inner_sides"):
        assert rows(Q.QUERIES[name](spark, sf)) == want
    assert rows(brute.least_detour_early_stop(sites, seg)) == want


def test_early_stop_leaves_sites_after_many_waves(spark, small):
    sf = "/root/testdata/sf0.01"
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    tests = [{r.counter: r.value for r in dealt.scan_dealt(sites, seg, 10_000, cost=True, waves=w).collect()}["segment_tests"] for w in ((1 / 4, 1 / 2, 3 / 4, 1), dealt.WAVES)]
    assert tests[1] < tests[0] < 500 * seg.count()
