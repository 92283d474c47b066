import duckdb
import pytest

import __spark_entry__
from paircover import sqlapi, workloads
from paircover.operators import cover
from paircover.plans import strategy
from paircover.sources import points as ps
from paircover.spec import CoverSpec
from paircover.streaming import window_cover

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Kept short here; the rest is compared by the driver.
CHECKED = ["cover_customer_s1", "cover_customer_s8", "cover_by_nation", "cover_between_segments", "cover_homogeneous_customer", "compressed_tree_customer", "axis_rule_gap", "box_query_customer", "lazy_delete_view", "terrain_new_pairs_by_s", "all_nearest_customer", "streaming_window_cover"]


@pytest.fixture(scope="module")
def sql():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_queries_equal_their_sql(spark, sql, name):
    got = workloads.QUERIES[name](spark, SF)
    names = sorted(got.columns)
    found = sql.execute(workloads.SQL[name])
    at = [[d[0] for d in found.description].index(n) for n in names]
    round_ = lambda rows: sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=str)
    assert round_(tuple(r) for r in got.select(*names).collect()) == round_(tuple(r[i] for i in at) for r in found.fetchall())


@pytest.mark.parametrize("name", ["cover_customer_s1", "cover_customer_s8", "level_sets_customer", "node_boxes_customer", "oracle_customer", "postings_customer", "saving_customer", "box_query_customer", "diameter_customer", "distance_histogram", "spanner_customer", "cover_event_line", "cover_homogeneous_customer"])
def test_no_table_that_grows_is_broadcast(spark, name):
    plan = workloads.QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def same_as_sql(spark, name, folder, *tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet/*.parquet'")
    got = workloads.QUERIES[name](spark, f"file://{folder}")
    found = con.execute(workloads.SQL[name])
    at = [[d[0] for d in found.description].index(n) for n in got.columns]
    want = sorted(tuple(r[i] for i in at) for r in found.fetchall())
    assert want and sorted(map(tuple, got.collect())) == want


def test_coverage_of_points_with_copies(spark, tmp_path):
    spark.createDataFrame([(k, k % 4 * 10.0) for k in range(1, 11)], "s_suppkey long, s_acctbal double").write.parquet(f"file://{tmp_path}/supplier.parquet")
    same_as_sql(spark, "coverage_check", tmp_path, "supplier")


@pytest.mark.parametrize("name", ["cover_terrain", "terrain_new_pairs_by_s", "new_pair_ratio_by_s"])
def test_terrain_goes_on_beyond_the_cube(spark, tmp_path, name):
    spark.createDataFrame([(k, 49.63 + 300.0 * (k % 7)) for k in range(256)], "event_id long, value double").write.parquet(f"file://{tmp_path}/events.parquet")
    assert workloads.terrain_points(spark, f"file://{tmp_path}").where("exists(x, v -> v >= 4194304)").count() > 20
    same_as_sql(spark, name, tmp_path, "events")


def test_golden_totals(spark):
    assert [workloads.QUERIES[f"cover_customer_s{s}"](spark, SF).count() for s in (1, 4, 8)] == [588, 1143, 2160]
    assert workloads.QUERIES["cover_terrain"](spark, SF).count() == 6600  # 245 blocks; found by brute force over point pairs, as the curve below
    curve = {r.s: (r.real_pairs, r.uniform_pairs, r.ratio) for r in workloads.QUERIES["new_pair_ratio_by_s"](spark, SF).collect()}
    assert {s: v[:2] for s, v in curve.items()} == {1: (597, 865), 4: (1478, 2878), 8: (2299, 2928), 16: (2788, 2928), 32: (2905, 2928), 64: (2928, 2928)}
    assert all(v[2] >= 1 for v in curve.values())


def test_entry_and_names(spark):
    assert __spark_entry__.entry(spark).count() == 588
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_sql_functions(spark):
    sqlapi.register(spark)
    row = spark.sql("select apart_depth(array(255L, 0L), array(512L, 502L), 10) k, box_key(array(255L, 0L), 2, 10) b, apart(array(0L), array(2L)) a, touching(array(0L), array(1L)) t, extra_depths(5.0D) e").first()
    assert tuple(row) == (2, [0, 0], True, True, 2)
    assert [r.key for r in spark.sql("select * from box_chain(array(5L), 3, 1, 4)").collect()] == [[1], [2], [5], [10]]
    assert [r.depth for r in spark.sql("select * from level_members(21L)").collect()] == [0, 2, 4]
    points = ps.SUPPLIER.load(spark, SF)
    sqlapi.create_views(points, ps.SUPPLIER.spec())
    assert spark.sql("select count(*) from pairs").first()[0] == 19 and spark.sql("select count(*) from postings").first()[0] == 38
    report = {(r.grp, r.depth): r.point_pairs for r in sqlapi.size_report(spark.table("pairs")).collect()}
    assert report[None, None] == 45


def test_strategy(spark):
    assert strategy.method_for(CoverSpec(8, 5)) == "frontier" and strategy.depths_a_round(CoverSpec(2, 21)) == 22
    points = ps.CUSTOMER.load(spark, SF)
    assert strategy.estimate_pairs(points, ps.CUSTOMER.spec(), 0.5) > 100
    with pytest.raises(ValueError):
        strategy.refuse_above(points, ps.CUSTOMER.spec(), 1)


def test_stream_in_pieces(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").where("event_id < 200")
    for k in range(4):
        events.where(f"event_id % 4 = {k}").coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/in")
    spec = workloads.EVENT_LINE.spec()
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/in")
    state = window_cover.WindowCover(spark, f"file://{tmp_path}/state", spec, "2 days")
    pairs = state.drain(window_cover.event_points(stream, spec), f"file://{tmp_path}/check")
    live = state.versions.table("points")
    key = lambda df: sorted((r.depth, r.a_key, r.b_key) for r in df.select("depth", "a_key", "b_key").collect())
    assert state.versions.current() == 3 and key(pairs) == key(cover.build(live, spec))


def test_stream_with_withdrawals(spark, tmp_path):
    spec = workloads.EVENT_LINE.spec()
    events = spark.read.parquet(f"{SF}/events.parquet").where("event_id < 120")
    state = window_cover.WindowCover(spark, f"file://{tmp_path}/state", spec, "2 days")
    for batch, where in enumerate(("event_id < 60", "event_id >= 60")):
        state(window_cover.withdrawals(events.where(where), spec), batch)
    live = {r.pid for r in state.versions.table("points").collect()}
    want: dict = {}
    rows = sorted(events.collect(), key=lambda r: (r.ts, r.event_id))
    for part in ([r for r in rows if r.event_id < 60], [r for r in rows if r.event_id >= 60]):
        last: dict = {}
        for r in part:
            if r.event_type != "error":
                want[r.event_id], last[r.user_id] = r.ts, r.event_id
            elif r.user_id in last:
                want.pop(last[r.user_id], None)
    newest = max(want.values())
    assert live == {k for k, t in want.items() if (newest - t).total_seconds() < 2 * 86400}
    key = lambda df: sorted((r.depth, r.a_key, r.b_key) for r in df.select("depth", "a_key", "b_key").collect())
    assert key(state.versions.table("pairs")) == key(cover.build(state.versions.table("points"), spec))
    with pytest.raises(ValueError):
        window_cover.WindowCover(spark, f"file://{tmp_path}/lost", spec)(window_cover.event_points(events, spec), 3)


def test_coordinates_outside_the_domain_are_reported(spark, tmp_path):
    spark.createDataFrame([(2**36, 5.0)], "c_custkey long, c_acctbal double").write.parquet(f"file://{tmp_path}/customer.parquet")
    with pytest.raises(Exception, match="outside"):
        ps.CUSTOMER.load(spark, f"file://{tmp_path}").collect()


def test_stateful_operators(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").where("event_id < 60")
    events.coalesce(1).write.parquet(f"file://{tmp_path}/in")
    spec = workloads.EVENT_LINE.spec()
    stream = lambda: spark.readStream.schema(events.schema).parquet(f"file://{tmp_path}/in")
    points = window_cover.event_points(stream(), spec)

    def drained(df, name, mode="append"):
        df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)

    assert drained(window_cover.occupancy_changes(points, spec, [4]), "boxes").where("event = 'occupied'").count() == window_cover.event_points(events, spec).selectExpr("shiftright(x[0], 38)").distinct().count()
    assert drained(window_cover.deduplicated(window_cover.event_points(stream(), spec)), "dedup").count() == 60
    assert drained(window_cover.changes_per_hour(window_cover.event_points(stream(), spec)), "hours", "complete").agg({"n": "sum"}).first()[0] == 60
    assert drained(window_cover.sliding_size(window_cover.event_points(stream(), spec)), "days", "complete").agg({"n": "sum"}).first()[0] == 240
    assert drained(window_cover.bursts(window_cover.event_points(stream(), spec).withColumn("u", window_cover.F.lit(1)), "u"), "bursts", "complete").agg({"n": "sum"}).first()[0] == 60
    assert drained(window_cover.live_boxes(window_cover.event_points(stream(), spec), window_cover.event_points(events, spec), spec, 4), "joined").where("n is not null").count() == 60
