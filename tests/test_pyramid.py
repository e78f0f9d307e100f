import math
import shutil

import duckdb
import pytest
from pyspark.sql import functions as F

from cellpyramid import measures
from cellpyramid.operators import components, descend, label, regions, stats
from cellpyramid.plans import engine
from cellpyramid.plans.pyramid import Pyramid
from cellpyramid.sources import maps
from cellpyramid.spec import AttrCondition, BuildOptions, GridSpec, Interval, RegionQuery
from cellpyramid.workloads import core, relational  # noqa: F401


def children(spark, rows):
    c = core.children_frame(spark, rows).withColumn("p", stats.pooled(F.col("c")))
    return c.select("p.*", stats.parent_fit(F.col("c"), F.col("p")).alias("f")).first()


def test_worked_example(spark):
    r = children(spark, core.CHILDREN)
    assert r["n"] == 220 and r["m"] == pytest.approx(20.272727, abs=1e-6) and r["s"] == pytest.approx(2.347471, abs=1e-6)
    assert (r["min"], r["max"], r["f"]["fit"], r["f"]["conflict"]) == (3.8, 40.0, "NORMAL", 10)


def test_conflict_rules(spark):
    near, far = (20.0, 2.0, 0.0, 40.0), (30.0, 2.0, 0.0, 40.0)
    row = lambda n, s, fit: (n, *s, fit)
    assert children(spark, [row(95, near, "NORMAL"), row(5, near, "NONE")])["f"]["fit"] == "NORMAL"  # just at the limit
    assert children(spark, [row(94, near, "NORMAL"), row(6, near, "NONE")])["f"]["fit"] == "NONE"
    r = children(spark, [row(99, near, "NORMAL"), row(1, far, "NORMAL")])["f"]
    assert (r["conflict"], r["fit"]) == (100, "NONE")
    assert children(spark, [row(10, near, "UNIFORM"), row(10, near, "NORMAL")])["f"]["dominant"] == "NORMAL"  # tie: first law
    assert children(spark, [row(10, near, "NONE")])["f"]["fit"] == "NONE"


def test_interval_cases(spark):
    rows = [(30, 0.5), (31, 0.5), (100, 0.03), (100, 0.97), (20, 0.0), (20, 1.0), (100, 0.0), (100, 1.0)]
    df = spark.createDataFrame(rows, "n long, p double").withColumn("iv", F.expr(label.interval_given_share("n", "p", 0.1)))
    got = {(r["n"], r["p"]): r["iv"] for r in df.collect()}

    def quantile(pmf, t):
        total, k = 0.0, -1
        while total < t:
            k += 1
            total += pmf(k)
        return k

    b = lambda k: math.comb(30, k) * 0.5**30
    assert got[30, 0.5] == pytest.approx([quantile(b, 0.05) / 30, quantile(b, 0.95) / 30])
    assert got[31, 0.5] == pytest.approx([0.5 - 1.6448536 * math.sqrt(0.25 / 31), 0.5 + 1.6448536 * math.sqrt(0.25 / 31)])
    q = [quantile(lambda k: math.exp(-3) * 3**k / math.factorial(k), t) / 100 for t in (0.05, 0.95)]
    assert got[100, 0.03] == pytest.approx(q) and got[100, 0.97] == pytest.approx([1 - q[1], 1 - q[0]])
    assert got[20, 0.0] == got[100, 0.0] == [0, 0] and got[20, 1.0] == got[100, 1.0] == [1, 1]


def test_contiguity_and_components(spark):
    spec = GridSpec((0.0, 0.0), (8.0, 8.0), 4)
    live = spark.createDataFrame([(0, 0, 5), (1, 0, 5), (2, 1, 5), (3, 1, 5), (7, 7, 1)], "ix long, iy long, n long")
    sizes = lambda c, e: sorted(r["count"] for r in regions.contiguous(live, spec, c, e).groupBy("region_id").count().collect())
    for e in ("driver", "distributed"):
        assert sizes("edge", e) == [1, 2, 2] and sizes("corner", e) == [1, 4]
    cells = regions.contiguous(live, spec)
    assert regions.summarise(cells, spec, Interval(2.0)).count() == 2 and regions.summarise(cells, spec, Interval(2.0, lo_open=True)).count() == 0
    assert regions.boundary(cells, spec).count() == 4 + 6 + 6
    chain = spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    found = components.connected(spark.range(302).select(F.col("id").alias("node")), chain, "distributed")
    assert {r["component"] for r in found.where("node <= 300").collect()} == {0} and found.where("node = 301").first()["component"] == 301


def test_nulls_and_empty_tables(spark):
    spec = GridSpec((0.0, 0.0), (4.0, 4.0), 3)
    rows = spark.createDataFrame([(0.5, 0.5, 1.0), (0.5, 0.6, None), (None, 1.0, 2.0), (3.0, 3.0, float("nan")), (9.0, 9.0, 1.0)], "x double, y double, v double")
    p = Pyramid.build(rows, spec, BuildOptions(("v",), {"v": "NORMAL"}))
    root = p.levels[1].first()
    assert root["n"] == 3 and root["a_v"]["n"] == 1 and root["a_v"]["m"] == 1.0
    empty = Pyramid.build(rows.limit(0), spec, BuildOptions(("v",), {"v": "NORMAL"}))
    q = RegionQuery(Interval(1.0), (AttrCondition("v", Interval(0.0), Interval(0.5, 1.0)),), Interval(1.0))
    assert engine.run(empty, q).result.count() == 0


def test_store_load_merge(spark, data, tmp_path):
    points = maps.points(spark, data, "ds1").persist()
    spec = maps.square(5)
    o = BuildOptions(("price",), {"price": "NORMAL"})
    whole = Pyramid.build(points, spec, o)
    whole.write(str(tmp_path / "p"))
    back = Pyramid.load(spark, str(tmp_path / "p"))
    assert back.table().count() == whole.table().count() and back.spec == spec
    merged = Pyramid.build(points.where("oid % 2 = 0"), spec, o).merge(points.where("oid % 2 = 1"))
    a, b = (x.levels[1].first() for x in (merged, back))
    assert a["n"] == b["n"] and a["a_price"]["s"] == pytest.approx(b["a_price"]["s"])


def test_descent_is_within_flat_and_conservative_is_complete(spark, data):
    s = core.setting(spark, data, "ds2")
    flat = {(r["ix"], r["iy"]) for r in descend.flat(s.pyramid, s.q).collect()}
    down = {(r["ix"], r["iy"]) for r in descend.levelwise(s.pyramid, s.q).collect()}
    safe = {(r["ix"], r["iy"]) for r in descend.levelwise(s.pyramid, s.q, inner="conservative").collect()}
    assert down <= flat and safe <= flat
    need = s.q.threshold(s.q.conditions[0], s.spec.area)
    from cellpyramid.operators import grid

    true = grid.assign(s.points, s.spec).groupBy("ix", "iy").agg(F.count_if(F.col("price") >= 400000).alias("k")).where(F.col("k") >= need)
    assert {(r["ix"], r["iy"]) for r in true.collect()} & flat <= safe


def test_build_and_label_stay_in_the_jvm(spark, data):
    s = core.setting(spark, data)
    plan = descend.levelwise(s.pyramid, s.q)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan


@pytest.mark.parametrize("name", ["grid_assign", "guarantee_check", "sweep_n", "density_cluster", "op_join_asof", "udtf_disc", "stream_dedup"])
def test_queries_match_sql(spark, name):
    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    for t in ("events", "orders", "customer", "nation", "region", "lineitem", "part", "embeddings"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = core.QUERIES[name](spark, sf)
    found = con.execute(core.ORACLES[name])
    names = [c[0] for c in found.description]
    key = lambda r: tuple(map(repr, r))
    assert sorted(map(tuple, df.select(*names).collect()), key=key) == sorted(found.fetchall(), key=key)


@pytest.mark.parametrize("name", [
    "boundary_error", "bottom_stats", "cell_agreement", "conflict_limit_sweep", "ex2_range", "full_scan_regions", "grid_assign", "interval_chebyshev", "interval_chebyshev_one_sided",
    "interval_chebyshev_printed", "interval_coverage", "label_flat", "label_separate", "op_join_semi", "op_setops",
])
def test_queries_match_sql_at_another_size(spark, data, name):
    """The SQL has one grid and one query for tables of any size."""
    con = duckdb.connect()
    for t in ("events", "orders", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{data}/{t}.parquet')")
    order = lambda rows: sorted([tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows], key=repr)
    assert order(core.QUERIES[name](spark, data).collect()) == order(con.execute(core.ORACLES[name]).fetchall())


def test_maps_follow_their_tables(spark, data, tmp_path):
    """A table replaced within a session is read again; an unchanged one is not."""
    for sf in (data, "/root/testdata/sf0.01"):
        shutil.copyfile(f"{sf}/events.parquet", tmp_path / "events.parquet")
        rows = spark.read.parquet(f"{sf}/events.parquet").count()
        for m in ("ds1", "ds2"):
            s = core.twin(spark, str(tmp_path), m)
            assert s.points.count() == rows and core.twin(spark, str(tmp_path), m) is s
        assert core.QUERIES["grid_assign"](spark, str(tmp_path)).agg(F.sum("n")).first()[0] == rows


def test_agreement_with_an_empty_set(spark):
    """0 / 0 as in the SQL."""
    spec = GridSpec((0.0, 0.0), (8.0, 8.0), 4)
    some = spark.createDataFrame([(0, 0), (1, 0)], "ix long, iy long")
    value = lambda a, b: {r["metric"]: r["value"] for r in measures.cell_agreement(a, b, spec).collect()}
    nan, none = duckdb.connect().execute("SELECT 0::BIGINT / 0::BIGINT").fetchall()[0][0], some.limit(0)
    assert repr(value(some, none)) == repr({"jaccard": 0.0, "precision": 0.0, "recall": nan, "difference_area": 2.0})
    assert repr(value(none, some)) == repr({"jaccard": 0.0, "precision": nan, "recall": 0.0, "difference_area": 2.0})
    assert set(value(none, none).values()) == {None}


def test_coverage_without_cells_matches_sql(spark, data, tmp_path):
    con = duckdb.connect()
    con.execute(f"COPY (SELECT * FROM '{data}/events.parquet' WHERE false) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    found = core.QUERIES["interval_coverage"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, found)) == sorted(con.execute(core.ORACLES["interval_coverage"]).fetchall())


@pytest.mark.parametrize(("name", "table"), [("rollup_worked_example", "customer"), ("total_cells", "events"), ("guarantee_table", "events"), ("udtf_disc", "lineitem")])
def test_small_queries_read_a_table(spark, data, name, table):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{data}/{table}.parquet')")
    df = core.QUERIES[name](spark, data)
    assert [f.split(f"{data}/")[-1].split("/")[0] for f in df.inputFiles()] == [f"{table}.parquet"]
    found = con.execute(core.ORACLES[name])
    names = [c[0] for c in found.description]
    assert df.columns == names and sorted(map(tuple, df.collect()), key=repr) == sorted(found.fetchall(), key=repr)
