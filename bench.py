"""Headline timings: one JSON line with seconds per query and the work each method did.

BENCH_SF_DIR names the tables, BENCH_CPUS the threads, BENCH_DRAWS the draws of sites and paths per setting.
Sites are known beforehand, so their index is built and prepared before the clock starts; paths are the query itself and
are cached. A setting's seconds are the median over its draws; each draw has fresh paths, and fresh noise of the sites in one
setting of each sweep. ``dp`` is divide and prune, ``es`` exhaustion with early stop, ``pr`` divide and prune by the plain
rules alone (edge rule and ring bound, radius of the block just read, trees split on demand), ``bf`` plain
exhaustion, measured where it is small and scaled by its P x T x E distance computations elsewhere.
"""

from __future__ import annotations

import json
import math
import os
import statistics
import time

from pyspark.sql import DataFrame, SparkSession, functions as F

from detour.functions import geom
from detour.plans import brute, search
from detour.sources import fixtures as fx

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
DRAWS = int(os.environ.get("BENCH_DRAWS", "5"))
#: Slow methods take this many draws at most.
FEW = int(os.environ.get("BENCH_FEW", "1"))
PLAIN = {"rules": {"edge", "bound"}, "radius": "read", "tree": "lazy"}


def session() -> SparkSession:
    s = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def held(df: DataFrame) -> DataFrame:
    df = df.cache()
    df.count()
    return df


class Bench:
    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.times: dict[str, float] = {}
        self.draws: dict[str, int] = {}
        self.work: dict[str, dict[str, int]] = {}
        self.answers: dict[tuple, set] = {}
        self.shape: dict[str, int] = {}
        self.length: dict[str, float] = {}
        self.n_sites = fx.table(spark, SF, "embeddings").count() * fx.COPIES
        self.noisy = held(fx.sites_noisy(spark, SF).repartition(int(CPUS)))

    def sites(self, p: int, q: int = 0) -> search.SiteIndex:
        """A prepared index over p sites, built before the clock starts; q draws which."""
        raw = self.noisy if p >= self.n_sites else held(fx.sites_sample(self.noisy, p, q, self.n_sites).repartition(max(1, min(int(CPUS), p // 2000))))
        ix = search.as_index(raw)
        ix.sites = raw
        return search.prepare(ix, broadcast=True)

    def run(self, name: str, key: tuple, call) -> float:
        began = time.perf_counter()
        got = call(False).collect()
        took = time.perf_counter() - began
        self.answers.setdefault(key, set()).update((r.query_id, round(r.ad, 3)) for r in got if r["rank"] == 1)
        return took

    def setting(self, tag: str, p: int, draw, plain: bool = False, full: bool = False, early: int | None = None) -> None:
        """draw(q): the segments of draw q. Every draw is answered by each method; the first gives the counters."""
        index = self.sites(p)
        methods = {"dp": lambda s, cost: search.plan_groups(index, s, one_query=True, cost=cost)}
        methods["es"] = lambda s, cost: brute.least_detour_early_stop(index.sites, s, cost=cost)
        if plain:
            methods["pr"] = lambda s, cost: search.plan_groups(index, s, one_query=True, cost=cost, **PLAIN)
        if full:
            methods["bf"] = lambda s, cost: brute.least_detour_early_stop(index.sites, s, early_stop=False, cost=cost)
        seconds: dict[str, list[float]] = {m: [] for m in methods}
        for q in range(DRAWS):
            seg = held(draw(q))
            if not q:
                n, tall = seg.count(), seg.select("path_id").distinct().count()
                self.shape[tag] = p * n
                self.length[tag] = round(geom.path_length(seg).agg(F.avg("length")).first()[0], 1)
                assert tall
            for m, call in methods.items():
                if m != "dp" and q >= (DRAWS if early is None else early) or m in ("pr", "bf") and q >= FEW:
                    continue
                seconds[m].append(self.run(f"{m}_{tag}", (tag, q), lambda cost, c=call, s=seg: c(s, cost)))
                if not q and m in ("dp", "pr"):
                    counted = call(seg, True).collect()
                    self.work[f"{m}_{tag}"] = {r.counter: r.value for r in counted if r.counter in ("segment_tests", "full")}
            seg.unpersist()
        for m, took in seconds.items():
            self.times[f"{m}_{tag}"], self.draws[f"{m}_{tag}"] = round(statistics.median(took), 3), len(took)


def main() -> None:
    spark = session()
    b = Bench(spark)
    n_supp = fx.table(spark, SF, "lineitem").agg(F.count_distinct("l_suppkey")).first()[0]
    freight = held(fx.paths_freight(spark, SF))
    short = lambda q: geom.vertices_to_segments(fx.draw(freight, n_supp, 64, q)).where("seg_no <= 200")
    n_long = fx.paths_freight_long(spark, SF).select("path_id").distinct().count()
    long = held(geom.vertices_to_segments(fx.paths_freight_long(spark, SF)))
    many_v = fx.paths_freight_many(spark, SF)
    n_many = many_v.select("path_id").distinct().count()
    many = held(geom.vertices_to_segments(many_v).where("seg_no <= 200"))
    warm = b.sites(1024)
    for _ in range(3):
        search.plan_groups(warm, short(0), one_query=True).collect()
        brute.least_detour_early_stop(warm.sites, short(0)).collect()
    # number of sites
    for p in (128, 1024, 8192, 16000, 64000):
        b.setting(f"P{p}", p, short, plain=p <= 1024, full=p in (1024, 8192))
    # segments per path
    for e in (50, 200, 800, 1600):
        b.setting(f"E{e}", 16000, lambda q, e=e: fx.draw(long, n_long, 64, q).where(F.col("seg_no") <= e), early=None if e <= 200 else 2)
    # number of paths
    for t in (2, 16, 128, 512, 2048):
        b.setting(f"T{t}", 16000, lambda q, t=t: fx.draw(many, n_many, t, q), early=None if t <= 16 else 2 if t <= 128 else 1)
    # many queries at once
    index = b.sites(16000)
    for n in (32, 400):
        v = freight.drop("query_id").where("seq <= 201").crossJoin(F.broadcast(spark.range(n).withColumnRenamed("id", "query_id")))
        batch = geom.vertices_to_segments(v.where(F.pmod(F.col("path_id") * 7919 + F.col("query_id") * 104729, F.lit(n_supp)) < 64))
        batch = held(batch.repartition(int(CPUS) * 4, "query_id"))
        b.times[f"dp_batch{n}"] = round(b.run(f"dp_batch{n}", (f"batch{n}",), lambda cost, s=batch: search.plan_groups(index, s, cost=cost)), 3)
        b.draws[f"dp_batch{n}"] = n
    odd = [k for k, v in b.answers.items() if len({q for q, *_ in v}) != len(v)]
    ratio = {t: round(b.times[f"es_{t}"] / b.times[f"dp_{t}"], 2) for t in b.shape}
    # plain exhaustion: seconds per distance computation where it ran largest, times those of the setting
    rate = b.times["bf_P8192"] / b.shape["P8192"]
    speed_up = {t: round(math.log10(rate * n / b.times[f"dp_{t}"]), 2) for t, n in b.shape.items()}
    tests = {t: round(math.log10(n / b.work[f"dp_{t}"]["segment_tests"]), 2) for t, n in b.shape.items()}
    total = round(sum(v for k, v in b.times.items() if k.startswith("dp_")), 3)
    print(json.dumps({
        "metric": "divide_and_prune_total", "value": total, "unit": "sec", "queries": b.times, "sf": SF.rsplit("sf", 1)[-1], "draws": b.draws,
        "early_stop_over_divide_and_prune": ratio, "orders_of_magnitude_over_exhaustion": speed_up, "orders_of_magnitude_of_tests": tests,
        "mean_path_length": b.length, "work": b.work, "methods_disagree": [list(map(str, k)) for k in odd],
    }))


if __name__ == "__main__":
    main()
