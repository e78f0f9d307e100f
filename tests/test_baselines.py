import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellpyramid import measures
from cellpyramid.baselines import cf_tree, density_blocks, density_cluster, medoid_search
from cellpyramid.operators import density, descend, grid, regions
from cellpyramid.plans import engine
from cellpyramid.sources import maps
from cellpyramid.spec import GridSpec
from cellpyramid.workloads import core


def test_feature_tree_is_balanced_additive_and_bounded():
    points = np.random.default_rng(1).random((4000, 2)) * 10
    tree = cf_tree.Tree(0.05, 300, 8)
    for x, y in points:
        tree.add(np.array([1.0, x, y, x * x + y * y]))
    rows = tree.features()
    assert len(rows) == tree.leaves <= 300 and tree.height() >= 2
    assert rows.sum(axis=0) == pytest.approx([4000, *points.sum(axis=0), (points**2).sum()])
    radius = rows[:, 3] / rows[:, 0] - ((rows[:, 1:3] / rows[:, :1]) ** 2).sum(axis=1)
    assert (radius <= tree.threshold**2 + 1e-9).all()

    def check(node):
        depths = set()
        for k, child in enumerate(node.children or ()):
            assert child.rows[: child.count].sum(axis=0) == pytest.approx(node.rows[k])  # features add up on every level
            depths |= {d + 1 for d in check(child)}
        return depths or {1}

    assert len(check(tree.root)) == 1


def test_merged_leaves_and_clusters(spark):
    p = maps.points(spark, "/root/testdata/sf0.01", "clusters3910").repartition(9)
    assert cf_tree.merged(p, most=100).count() <= 100
    found = cf_tree.run(p, 6)
    hit = {min(range(6), key=lambda k: (x - maps.CLUSTERS[k][0] - 3) ** 2 + (y - maps.CLUSTERS[k][1] - 3) ** 2) for x, y in found}
    assert len(found) == 6 and len(hit) >= 5
    assert cf_tree.run(p.limit(0), 6) == []


def test_swap_costs_match_brute_force(spark):
    rng = random.Random(2)
    points = [(rng.random() * 9, rng.random() * 9) for _ in range(200)]
    df = spark.createDataFrame(points, "x double, y double")
    own = points[:4]
    tries = [(rng.randrange(4), *rng.choice(points)) for _ in range(20)]
    for (i, x, y), c in zip(tries, medoid_search.swap_costs(df, own, tries)):
        new = [*own[:i], (x, y), *own[i + 1 :]]
        assert c == pytest.approx(sum(min(math.dist(p, m) for m in new) for p in points))
    start = medoid_search.cost(df, [own]).first()["cost"]
    best, least = medoid_search.run(df, 4, restarts=1, failures=40)
    assert least <= start and least == pytest.approx(medoid_search.cost(df, [best]).first()["cost"])
    assert medoid_search.published_failures(12512, 6) == math.ceil(0.0125 * 6 * 12506) and medoid_search.published_failures(1256, 6) == 250


def test_neighbours_of_an_optimum_take_few_jobs(spark, monkeypatch):
    rng, sizes = random.Random(4), []
    df = spark.createDataFrame([(rng.random(), rng.random()) for _ in range(300)] + [(None, 1.0)], "x double, y double")
    inner = medoid_search.swap_costs
    monkeypatch.setattr(medoid_search, "swap_costs", lambda p, own, tries: sizes.append(len(tries)) or inner(p, own, tries))
    best, least = medoid_search.run(df.where("x is not null"), 2, restarts=1, failures=6000)
    assert sum(sizes) >= 6000 and max(sizes) > 1000 and least == pytest.approx(medoid_search.cost(df, [best]).first()["cost"])
    assert inner(df, best, [(0, *best[0])]) == pytest.approx([least])


def test_bounded_search_prices_few_swaps_and_finds_the_same(spark, monkeypatch):
    rng, priced = random.Random(6), []
    places = [(rng.gauss(c, 1), rng.gauss(c, 1)) for c in (0, 9, 30) for _ in range(400)] + [(rng.random() * 40 - 4, rng.random() * 40 - 4) for _ in range(100)] + [(7.0, 7.0)] * 5
    df = spark.createDataFrame(places, "x double, y double").persist()
    own, bounded = places[:3], medoid_search.Bounded(df)
    tries = [(rng.randrange(3), *rng.choice(places)) for _ in range(300)]
    want = [sum(min(math.dist(p, m) for m in [*own[:i], (x, y), *own[i + 1 :]]) for p in places) for i, x, y in tries]
    for limit in (sorted(want)[0] * 1.0001, sorted(want)[20], sorted(want)[200]):
        bounded.limit = limit
        assert {k for k, c in enumerate(want) if c < limit} <= set(bounded.open(own, tries)) < set(range(300))
    one = medoid_search.Bounded(spark.createDataFrame([(1.0, 1.0), (None, 2.0)], "x double, y double"))
    one.limit = 0.5
    assert one.open([(1.0, 1.0)], [(0, 1.0, 1.0), (0, 3.0, 1.0)]) == [0] and medoid_search.Bounded(df.limit(0)).open([(0.0, 0.0)], [(0, 1.0, 1.0)]) == [0]
    inner = medoid_search._priced
    monkeypatch.setattr(medoid_search, "_priced", lambda p, own, tries: priced.append(len(tries)) or inner(p, own, tries))
    found = medoid_search.run(df, 3, restarts=1, failures=3000)
    assert sum(priced) < 300
    monkeypatch.setattr(medoid_search.Bounded, "open", lambda self, own, tries: list(range(len(tries))))  # price every one
    again = medoid_search.run(df, 3, restarts=1, failures=3000)
    assert again[0] == found[0] and again[1] == pytest.approx(found[1])


def test_blocks_cluster_as_pairs_do(spark, monkeypatch):
    rng = random.Random(8)
    rows = [(i, *(rng.choice([(rng.gauss(2, 0.5), rng.gauss(2, 0.5)), (rng.random() * 8, rng.random() * 8), (0.5 * rng.randrange(9), 7.0)]))) for i in range(700)]
    rows += rows[40:60] + rows[40:45] + [(900, None, 1.0), (901, 1.0, float("nan"))]  # repeated rows count as pairs do
    p = spark.createDataFrame(rows, "oid long, x double, y double").persist()
    monkeypatch.setattr(density_blocks, "BLOCK", 40)
    for eps, border in ((0.2, "smallest"), (0.5, "nearest")):
        got, want = (sorted(map(str, m.run(p, eps, 4, border).collect())) for m in (density_blocks, density_cluster))
        assert got == want and len({g for g in got if "is_core=False" in g}) > 5
    assert density_blocks.run(p.where("x is null"), 0.5, 4).collect() == [(900, None, False)]


def test_bruteforce_clusters_as_its_sql_at_another_size(spark, data):
    import duckdb

    con = duckdb.connect()
    con.sql(f"create view orders as select * from '{data}/orders.parquet'")
    want = con.sql(core.ORACLES["density_cluster_bruteforce"]).fetchall()
    assert sorted(map(str, map(tuple, core.QUERIES["density_cluster_bruteforce"](spark, data).collect()))) == sorted(map(str, want))


def test_grown_regions_match_brute_force(spark):
    rng = random.Random(3)
    spec = GridSpec((0.0, 0.0), (32.0, 32.0), 6)
    rows = {(rng.randrange(32), rng.randrange(32)): rng.randrange(1, 9) for _ in range(260)}
    bottom = spark.createDataFrame([(x, y, n) for (x, y), n in rows.items()], "ix long, iy long, n long")
    live = bottom.where("n >= 3")
    for d, c in ((2.3, 1.0), (3.0, 1.2)):
        got = {(r["ix"], r["iy"]): (r["region_id"], r["is_core"]) for r in regions.grow(live, bottom, spec, c, d).collect()}
        offsets = grid.cells_in_reach(d, spec.cell_side)
        cells = [k for k, n in rows.items() if n >= 3]
        core_ = {k for k in cells if sum(rows.get((k[0] + i, k[1] + j), 0) for i, j in offsets) >= c * len(offsets) - 1e-9}
        key = lambda k: sum(((k[0] >> j & 1) + 2 * (k[1] >> j & 1)) * 4**j for j in range(5))
        root = {k: k for k in core_}

        def find(k):
            while root[k] != k:
                k = root[k]
            return k

        for k in core_:
            for i, j in offsets:
                if (o := (k[0] + i, k[1] + j)) in core_:
                    root[find(o)] = find(k)
        least = {}
        for k in core_:
            least[find(k)] = min(least.get(find(k), 10**9), key(k))
        want = {k: (least[find(k)], True) for k in core_}
        for k in cells:
            if k not in core_ and (near := [least[find(o)] for i, j in offsets if (o := (k[0] + i, k[1] + j)) in core_]):
                want[k] = (min(near), False)
        assert got == want and core_ and len(want) > len(core_)


def test_granularity_towards_the_limit(spark):
    p = maps.points(spark, "/root/testdata/sf0.01", "clusters1256").persist()
    eps = maps.eps_of(1256)
    reference = density_cluster.run(p, eps, 4).persist()
    found = {r["factor"]: r["adjusted_rand"] for r in density.sweep(p, eps, 4, (2.0, 1.0, 0.5, 0.25), reference).collect()}
    assert found == pytest.approx({2.0: 0.801, 1.0: 0.946, 0.5: 0.998, 0.25: 1.0}, abs=2e-3)
    assert measures.adjusted_rand(reference.select("oid", "cluster_id"), reference.select("oid", "cluster_id")).first()[0] == 1.0


def test_many_queries_at_once_equal_one_after_the_other(spark, data):
    s = core.setting(spark, data)
    queries = {i: maps.example_query(s.n, c, beta, 100.0, conf, lo, hi) for i, (c, beta, conf, lo, hi) in enumerate(core.TEMPLATES[::9])}
    for start in (1, "auto"):
        got = {(r["query_id"], r["ix"], r["iy"]) for r in engine.run_many(s.pyramid, queries, start=start).collect()}
        assert got == {(k, r["ix"], r["iy"]) for k, q in queries.items() for r in descend.levelwise(s.pyramid, q, start=start).collect()}
    assert descend.auto_start(s.pyramid) == s.spec.levels


def test_region_engines_agree(spark, data):
    s = core.setting(spark, data)
    live = descend.flat(s.pyramid, s.q)
    sets = [{(r["ix"], r["iy"], r["region_id"], r["cell"]) for r in regions.contiguous(live, s.spec, "edge", e).collect()} for e in ("auto", "driver", "distributed")]
    assert sets[0] == sets[1] == sets[2] and sets[0]
    assert regions.contiguous(live.where(F.lit(False)), s.spec).count() == 0
