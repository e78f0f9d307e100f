"""Headline timings: one JSON line. Builds, queries and rivals are timed apart."""

from __future__ import annotations

import json
import os

os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [os.path.dirname(os.path.abspath(__file__)), os.environ.get("PYTHONPATH")]))

from pyspark.sql import SparkSession  # noqa: E402

from cellpyramid.baselines import cf_tree, density_cluster, full_scan, medoid_search  # noqa: E402
from cellpyramid.measures import timed  # noqa: E402
from cellpyramid.plans import engine  # noqa: E402
from cellpyramid.plans.pyramid import Pyramid  # noqa: E402
from cellpyramid.sources import maps  # noqa: E402
from cellpyramid.spec import BuildOptions, Interval, RegionQuery  # noqa: E402


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    took: dict[str, float] = {}

    def keep(name: str, make):
        took[name], out = timed(make)
        return out

    for name in ("ds1", "ds2"):
        points = maps.points(spark, sf_dir, name).persist()
        n = points.count()
        spec, q = maps.square(maps.ds_levels(n)), maps.example_query(n)
        pyramid = Pyramid.build(points, spec, BuildOptions(("price",), {"price": "NORMAL"})).persist()
        keep(f"{name}_build", lambda p=pyramid: p.levels[1])
        pyramid.levels[1].count()
        engine.run(pyramid, q).result.collect()  # warm: the published times are of a running system
        keep(f"{name}_query", lambda p=pyramid, q=q: engine.run(p, q).result)
        keep(f"{name}_full_scan", lambda p=points, s=spec, q=q: full_scan.run(p, s, q)[1])
        pyramid.unpersist()
    for n in maps.SIZES:
        points = maps.points(spark, sf_dir, f"clusters{n}").persist()
        points.count()
        pyramid = Pyramid.build(points, maps.square(6)).persist()
        keep(f"sweep{n}_build", lambda p=pyramid: p.levels[1])
        q = RegionQuery(Interval(4.0 * n / 4096.0), (), Interval(8.0))
        engine.run(pyramid, q).result.collect()
        keep(f"sweep{n}_query", lambda p=pyramid, q=q: engine.run(p, q).result)
        keep(f"sweep{n}_density_cluster", lambda p=points, n=n: density_cluster.run(p, maps.eps_of(n), 4))
        keep(f"sweep{n}_cf_tree", lambda p=points: cf_tree.run(p, 6))
        pyramid.unpersist()
    points = maps.points(spark, sf_dir, f"clusters{maps.SIZES[0]}").persist()
    keep(f"sweep{maps.SIZES[0]}_medoid_search", lambda: medoid_search.run(points, 6, restarts=1))
    print(json.dumps({"metric": "sum_of_headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in took.items()}, "sf": sf_dir.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
