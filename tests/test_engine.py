"""Properties of the engine that no SQL twin shows."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from cubeserve.operators import cubes, dedup, denorm, reconcile
from cubeserve.plans import maintain, placement, route, selection, workload
from cubeserve.plans.catalog import Catalog
from cubeserve.plans.spec import QuerySpec, parse_query, required_columns
from cubeserve.queries import choosing, front, routing
from cubeserve.sources.tables import table

SF1, SF = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
FACT = "event_id long, ts timestamp_ntz, user_id long, advertiser_id int, campaign_id int"
WEEK = dt.timedelta(days=7)


def facts(spark, rows):
    start = dt.datetime(2024, 1, 1)
    return spark.createDataFrame([(i, start + dt.timedelta(hours=h), u, a, a) for i, h, u, a in rows], FACT)


def test_golden_counts(spark):
    """FIXTURES section 4, at sf0.01."""
    impressions, clicks, beacons = front.facts(spark, SF)
    kept = lambda **how: dedup.dedup_clicks(clicks, **how).where("not is_dup").count()
    assert clicks.count() == 2006
    assert kept(window=dt.timedelta(days=3)) == 1763 and kept(window=WEEK) == 1546
    assert kept(window=dt.timedelta(days=3), anchor="kept") == 1780 and kept(window=WEEK, anchor="kept") == 1592
    actions = lambda **how: reconcile.reconcile_actions(impressions, beacons, **how).count()
    assert actions() == 380 and actions(order="oldest") == 384 and actions(consume=False) == 434
    assert actions(window=dt.timedelta(days=1)) == 73 and actions(window=dt.timedelta(days=30)) == 657


@pytest.mark.parametrize("seed", range(3))
def test_reconcile_equals_one_at_a_time(spark, seed):
    rng = random.Random(seed)
    rows = [(i, rng.randrange(900), rng.randrange(4), rng.randrange(2)) for i in range(300)]
    impressions, beacons = [r for r in rows if r[0] % 3], [r for r in rows if r[0] % 3 == 0]
    got = reconcile.reconcile_actions(facts(spark, impressions), facts(spark, beacons)).select("beacon_id", "impression_id").collect()
    us = lambda r: (r[0], r[1] * 3_600_000_000, (r[2], r[3]))
    want = reconcile.reconcile_bruteforce(list(map(us, impressions)), list(map(us, beacons)), 7 * 86_400_000_000)
    assert sorted(map(tuple, got)) == want
    assert len({r.impression_id for r in got}) == len(got)


@pytest.mark.parametrize("seed", range(2))
def test_incremental_equals_whole(spark, seed):
    """Any split of ordered arrivals gives what one batch gives."""
    rng = random.Random(seed)
    rows = sorted(((i, rng.randrange(900), rng.randrange(5), rng.randrange(2)) for i in range(240)), key=lambda r: (r[1], r[0]))
    cuts = sorted(rng.sample(range(240), 3))
    parts = [rows[a:b] for a, b in zip([0, *cuts], [*cuts, 240])]
    ids = lambda df, c: sorted(r[0] for r in df.select(c).collect())
    kept, history = [], None
    for p in parts:
        out, history = dedup.dedup_step(facts(spark, p), history)
        kept += ids(out, "event_id")
    assert sorted(kept) == ids(dedup.dedup_clicks(facts(spark, rows)).where("not is_dup"), "event_id")
    found, open_ = [], None
    for p in parts:
        out, open_ = reconcile.reconcile_step(facts(spark, [r for r in p if r[0] % 2]), facts(spark, [r for r in p if r[0] % 2 == 0]), open_)
        found += [tuple(r) for r in out.select("beacon_id", "impression_id").collect()]
    whole = reconcile.reconcile_actions(facts(spark, [r for r in rows if r[0] % 2]), facts(spark, [r for r in rows if r[0] % 2 == 0]))
    assert sorted(found) == sorted(tuple(r) for r in whole.select("beacon_id", "impression_id").collect())


def test_window_edge(spark):
    at = dt.datetime(2024, 1, 1)
    rows = lambda *ts: spark.createDataFrame([(i, t, 1, 1, 1) for i, t in enumerate(ts)], FACT)
    flags = lambda df: [r.is_dup for r in dedup.dedup_clicks(df).orderBy("event_id").collect()]
    assert flags(rows(at, at + WEEK)) == [False, True]
    assert flags(rows(at, at + WEEK + dt.timedelta(microseconds=1))) == [False, False]
    assert flags(rows(at, at)) == [False, True]
    beacon = spark.createDataFrame([(9, at + WEEK, 1, 1, 1)], FACT)
    assert reconcile.reconcile_actions(rows(at), beacon).count() == 1
    late = spark.createDataFrame([(9, at + WEEK + dt.timedelta(microseconds=1), 1, 1, 1)], FACT)
    assert reconcile.reconcile_actions(rows(at), late).count() == 0
    assert reconcile.reconcile_actions(rows(), beacon).count() == 0


def test_reconcile_shuffles_once(spark):
    plan = reconcile.reconcile_actions(*[front.facts(spark, SF1)[i] for i in (0, 2)])._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Python" not in plan


def test_single_shard_needs_no_exchange(spark):
    catalog = routing.serving(spark, SF1, "cube_supplier")
    meta = routing.metas(spark, SF1, ("cube_supplier",))[0]
    one = route.execute(QuerySpec((), routing.LINES, (("l_suppkey", "=", 7),), "1996-01-01", "1996-06-01"), catalog, meta)
    text = one._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in text and "l_suppkey" in text and "hashpartitioning" not in text
    assert len(catalog.shards_in("cube_supplier", None, "1996-01-01", "1996-06-01")) == 5  # shards of months, few rows


def test_large_ranges_are_read_in_parallel(spark, monkeypatch):
    catalog = routing.serving(spark, SF1, "cube_supplier")
    meta = routing.metas(spark, SF1, ("cube_supplier",))[0]
    spec = QuerySpec((), routing.LINES, (("l_suppkey", "=", 7),), "1996-01-01", "1996-06-01")
    small = route.execute(spec, catalog, meta)
    monkeypatch.setattr(route, "LOCAL_ROWS", 3)
    large = route.execute(spec, catalog, meta)
    assert "Coalesce 1" in small._jdf.queryExecution().executedPlan().toString() and "Coalesce 1" not in large._jdf.queryExecution().executedPlan().toString()
    assert large.collect() == small.collect()


def test_every_covering_view_answers_alike(spark):
    spec = QuerySpec(("s_nation",), routing.LINES, (), "1996-01-01", "1997-01-01")
    fit = route.covering_views(spec, routing.metas(spark, SF1))
    assert {v.name for v in fit} == {"cube_supply", "cube_snation", "cube_snation_flags"}
    answers = [sorted(map(tuple, route.execute(spec, routing.serving(spark, SF1, v.name), v).collect())) for v in fit]
    assert answers[0] == answers[1] == answers[2] == sorted(map(tuple, route.raw_plan(spec, denorm.sales_wide(spark, SF1)).collect()))


def test_router(spark):
    views = routing.metas(spark, SF)
    choose = lambda cols, how="dims+card", **more: getattr(route.choose_view(QuerySpec(cols, routing.LINES, **more), views, how), "name", "raw")
    assert choose(("l_suppkey",)) == "cube_supplier" and choose(("l_partkey", "c_nation")) == "raw"
    assert choose((), lo="1996-01-15") == "cube_supplier_day"
    some = [v for v in views if v.name in ("cube_supplier_brand", "cube_supply")]
    spec = QuerySpec(("l_suppkey",), routing.LINES)
    by = lambda how: route.choose_view(spec, some, how)
    assert by("dims+card").name == "cube_supplier_brand" and by("rows").name == "cube_supply"
    assert by("dims+card").rows - by("rows").rows == 51_963 - 34_670
    assert route.choose_view(QuerySpec(("p_brand",), routing.LINES), [v for v in views if v.name in ("cube_product", "cube_supplier_brand")]).name == "cube_product"
    assert dict(route.explain_route(spec, views))["cube_customer"] == "lacks l_suppkey"


def test_parse():
    spec = parse_query("SELECT s_nation, count(*) AS n, avg(gross_cents) AS m FROM x WHERE l_suppkey = 7 AND ship_ts >= '1996-01-01' AND ship_ts < '1996-02-01' GROUP BY s_nation")
    assert spec.group == ("s_nation",) and spec.lo == "1996-01-01" and spec.hi == "1996-02-01"
    assert required_columns(spec) == {"s_nation", "l_suppkey"}
    with pytest.raises(ValueError):
        parse_query("DELETE FROM x")


def test_selection_goldens(spark):
    """FIXTURES section 8, at sf0.01."""
    p = choosing._problem(spark, SF)
    exact = selection.choose_views(p, "exact")
    cost, space, broken = p.judge(exact)
    assert (cost, space, broken) == (8_947_933, 94_844, ())
    assert exact == ("cube_brand", "cube_cnation", "cube_customer", "cube_product", "cube_snation", "cube_snation_flags", "cube_supplier", "cube_supplier_flag")
    assert selection.choose_views(p, "greedy") == exact
    assert p.judge(()) == (44_700_000, 0, ("T01", "T02", "T03", "T04", "T05"))
    assert p.judge(("cube_monolithic",))[:2] == (44_699_266, 59_999)
    assert p.judge(choosing.BASES) == (24_501_185, 80_805, ("T01", "T02", "T03", "T04"))
    costs = [selection.Problem(p.templates, p.sizes, p.raw_rows, space=s).judge(selection.choose_views(selection.Problem(p.templates, p.sizes, p.raw_rows, space=s), "exact"))[0] for s in (0.5, 1.0, 2.0)]
    assert costs == sorted(costs, reverse=True)


def test_coverage_is_monotone(spark):
    curve = [r.coverage for r in workload.coverage_curve(choosing.log_of(spark, SF)).orderBy("n_columns").collect()]
    assert curve == sorted(curve) and curve[-1] == 1.0 and abs(curve[0] - 0.255) < 0.001 and abs(curve[6] - 0.900) < 0.001


def test_snapshots_and_versions(spark, tmp_path):
    catalog = Catalog(spark, f"file:{tmp_path}/views")
    cube = cubes.CubeDef("c", ("a",), (cubes.Measure("n", "n"),), "day", "ts", "day")
    rows = lambda *x: spark.createDataFrame([(dt.datetime(2024, 1, d), a, n) for d, a, n in x], "ts timestamp_ntz, a int, n long")
    catalog.publish(cube, cubes.build_cube(rows((1, 1, 1), (2, 1, 1)), cube))
    pinned = catalog.read("c")
    before = sorted(map(tuple, pinned.collect()))
    assert maintain.apply_delta(catalog, cube, cubes.build_cube(rows((2, 1, 5), (3, 1, 1)), cube)) == ["2024-01-02", "2024-01-03"]
    assert sorted(map(tuple, pinned.collect())) == before  # a reader that holds the mapping before is not disturbed
    assert [(s.bucket, s.version) for s in catalog.shards_in("c")] == [("2024-01-01", 1), ("2024-01-02", 2), ("2024-01-03", 2)]
    assert {r.n for r in catalog.read("c", lo="2024-01-02", hi="2024-01-03").collect()} == {6}
    assert maintain.apply_delta(catalog, cube, cubes.build_cube(rows(), cube)) == []
    maintain.apply_delta(catalog, cube, cubes.build_cube(rows((1, 2, 1)), cube))
    assert len(catalog.manifest_ids("c")) == 2
    maintain.apply_delta(catalog, cube, cubes.build_cube(rows((2, 1, 1)), cube))
    assert {r.n for r in catalog.read("c", lo="2024-01-02", hi="2024-01-03").collect()} == {7}
    assert catalog.read("c", catalog.purge("c", "2024-01-03")).count() == 1


def test_hot_views_follow_the_newest_version(spark, tmp_path):
    catalog = Catalog(spark, f"file:{tmp_path}/views")
    cube = cubes.CubeDef("c", ("a",), (cubes.Measure("n", "n"),), "day", "ts", "day")
    rows = lambda n: cubes.build_cube(spark.createDataFrame([(dt.datetime(2024, 1, d), a, n) for d in (1, 2) for a in (1, 2)], "ts timestamp_ntz, a int, n long"), cube)
    catalog.publish(cube, rows(1))
    catalog.warm("c")
    spec = QuerySpec(("a",), (("n", "sum", "n"),), (), "2024-01-02", "2024-01-03")
    meta = route.ViewMeta(cube, 4, {"a": 2})
    assert sorted(map(tuple, route.execute(spec, catalog, meta).collect())) == [(1, 1), (2, 1)]
    maintain.apply_delta(catalog, cube, rows(5))
    assert catalog.hot == {} and sorted(map(tuple, route.execute(spec, catalog, meta).collect())) == [(1, 6), (2, 6)]


CRASHES = ("hold impressions", "hold delta", "shards", "before the switch", "after the switch", "in the clearing")


@pytest.mark.parametrize("crash", CRASHES)
def test_iterations_survive_a_crash_after_each_write(spark, tmp_path, monkeypatch, crash):
    """Every iteration runs under a controller of its own; the second breaks off, and is run again by another one."""
    events = front.typed(spark, SF1).persist()
    root = f"file:{tmp_path}/v"
    cut = lambda lo, hi: events.where((F.col("ts") >= F.lit(lo).cast("timestamp_ntz")) & (F.col("ts") < F.lit(hi).cast("timestamp_ntz")))
    parts = [cut("2024-01-01", "2024-01-12"), cut("2024-01-12", "2024-01-20"), cut("2024-01-20", "2100-01-01")]
    fresh = lambda: maintain.AdPipeline(Catalog(spark, root))
    assert fresh().run_iteration(0, parts[0]) and fresh().run_iteration(0, parts[0]) == []
    seen = sorted(map(tuple, Catalog(spark, root).read("cube_ad_day").collect()))

    def broken(name, real):
        def run(*a, **b):
            at = crash == f"hold {a[-1]}" if name == "hold" else True
            if crash == "before the switch" and name == "put" or crash == "in the clearing" and name == "drop":
                raise OSError("down")
            out = real(*a, **b)
            if at and crash.split()[0] == name or crash == "shards" and name == "_commit" or crash == "after the switch" and name == "put":
                raise OSError("down")
            return out

        return run

    from cubeserve.plans import catalog as c

    with monkeypatch.context() as m:
        m.setattr(Catalog, "hold", broken("hold", Catalog.hold))
        if crash == "shards":
            m.setattr(Catalog, "_commit", lambda *a, **b: (_ for _ in ()).throw(OSError("down")))
        for name in ("put", "drop"):
            m.setattr(c.files, name, broken(name, getattr(c.files, name)))
        with pytest.raises(OSError):
            fresh().run_iteration(1, parts[1])
    committed = crash in ("after the switch", "in the clearing")
    assert (sorted(map(tuple, Catalog(spark, root).read("cube_ad_day").collect())) == seen) != committed
    assert bool(fresh().run_iteration(1, parts[1])) != committed
    assert fresh().run_iteration(2, parts[2]) and fresh().finished(2) and not fresh().finished(3)
    whole = cubes.build_cube(front.ads(spark, SF1), maintain.AD_DAY)
    assert sorted(map(tuple, Catalog(spark, root).read("cube_ad_day").select(*whole.columns).collect())) == sorted(map(tuple, whole.collect()))
    assert len(c.files.names(spark, f"{root}/cube_ad_day/held")) <= 2 * 3  # what broken runs left is gone


def test_finished_iterations_take_no_room():
    done = None
    for i in (0, 1, "x", 2, 4, 3, 6):
        done = maintain.finish(done, i)
    assert done == {"upto": 5, "more": ["x", 6]}


def test_readers_go_on_while_views_are_loaded(spark, tmp_path):
    """A thread reads all the time; each answer is that of some committed manifest."""
    import threading

    catalog = Catalog(spark, f"file:{tmp_path}/views")
    cube = cubes.CubeDef("c", ("a",), (cubes.Measure("n", "n"),), "day", "ts", "day")
    rows = lambda n: cubes.build_cube(spark.createDataFrame([(dt.datetime(2024, 1, d), d % 3, n) for d in range(1, 6)], "ts timestamp_ntz, a int, n long"), cube)
    catalog.publish(cube, rows(1))
    seen, failed, stop = [], [], threading.Event()

    def reader():
        while not stop.is_set():
            try:
                seen.append({r.n for r in Catalog(spark, catalog.root).read("c").collect()})
            except Exception as e:  # noqa: BLE001
                failed.append(e)

    t = threading.Thread(target=reader)
    t.start()
    for _ in range(3):
        maintain.apply_delta(catalog, cube, rows(1))
    stop.set()
    t.join()
    assert not failed and seen and all(len(x) == 1 for x in seen)


@pytest.mark.parametrize("partitions", [1, 64])
def test_results_do_not_depend_on_partitions(spark, partitions):
    whole = sorted(map(tuple, front.ads(spark, SF1).groupBy("day", "advertiser_id").agg(F.sum("clicks_dedup"), F.sum("actions")).collect()))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    try:
        assert sorted(map(tuple, front.ads(spark, SF1).groupBy("day", "advertiser_id").agg(F.sum("clicks_dedup"), F.sum("actions")).collect())) == whole
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_one_hot_key_is_collapsed_before_the_shuffle(spark):
    """A bot's clicks: the same rows are kept as by the plain rule, out of few shuffled ones."""
    rng = random.Random(5)
    rows = [(i, rng.randrange(2000), 1 if i % 3 else i % 7, 1) for i in range(1500)]
    clicks = facts(spark, rows).repartition(3)
    ids = lambda df: sorted(r.event_id for r in df.collect())
    for w in (dt.timedelta(hours=5), dt.timedelta(days=1), WEEK):
        assert ids(dedup.kept_clicks(clicks, window=w)) == ids(dedup.dedup_clicks(clicks, window=w).where("not is_dup"))
    plan = dedup.kept_clicks(clicks)._jdf.queryExecution().executedPlan().toString()
    assert plan.index("partial_min") > plan.index("Exchange hashpartitioning")  # below it


@pytest.mark.parametrize("seed", range(2))
def test_late_rows_meet_the_same_rule_in_batches_and_streams(spark, seed, tmp_path):
    """Arrival in any order: the stateful twins keep and match what the incremental steps do."""
    import uuid

    from cubeserve.streaming import jobs

    rng = random.Random(seed)
    rows = [(i, rng.randrange(300), rng.randrange(4), 1) for i in range(150)]
    parts = [rows[:60], rows[60:]]
    kept, history, want, open_ = [], None, [], None
    for n, p in enumerate(parts):
        df = facts(spark, p)
        out, new = dedup.dedup_step(df, history, window=dt.timedelta(hours=20), late=dt.timedelta(days=40))
        kept += [r.event_id for r in out.collect()]
        history = spark.createDataFrame(new.collect(), new.schema)
        views, beacons = df.where("event_id % 3 > 0"), df.where("event_id % 3 = 0")
        out, new = reconcile.reconcile_step(views, beacons, open_, window=dt.timedelta(days=20), late=dt.timedelta(days=40))
        want += [tuple(r) for r in out.select("beacon_id", "impression_id").collect()]
        open_ = spark.createDataFrame(new.collect(), new.schema)
        both = df.withColumn("event_type", F.lit("click")).unionByName(views.withColumn("event_type", F.lit("view"))).unionByName(beacons.withColumn("event_type", F.lit("purchase")))
        both.coalesce(1).write.mode("append").parquet(f"{tmp_path}/log")
    events = spark.readStream.schema(both.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/log").withColumn("at", F.col("ts").cast("timestamp"))
    hours = 3_600_000_000
    with jobs.rocksdb(spark):
        run = lambda kinds, p, schema: jobs.run_to_memory(jobs.stateful(events, kinds, p, schema, late="40 days"), f"m{uuid.uuid4().hex}", f"{tmp_path}/{uuid.uuid4().hex}")
        assert sorted(r.event_id for r in run(["click"], jobs.DedupAny(20 * hours), jobs.DEDUP).collect()) == sorted(kept)
        assert sorted(tuple(r) for r in run(["view", "purchase"], jobs.Reconcile(480 * hours), jobs.MATCH).select("beacon_id", "impression_id").collect()) == sorted(want)


def test_placement(spark):
    shards = spark.createDataFrame([(f"s{i:03d}", (i * 37) % 91 + 10) for i in range(400)], "shard string, rows long")
    copies = placement.replicas(placement.place(shards)).collect()
    nodes: dict = {}
    for r in copies:
        nodes.setdefault(r.shard, set()).add(r.node)
    assert all(len(n) == 2 for n in nodes.values())
    assert placement.imbalance(placement.replicas(placement.place(shards))).first().ratio < 1.1
    moved = placement.failover(placement.replicas(placement.place(shards)), 3).collect()
    assert len(moved) == sum(r.node == 3 for r in copies) and all(r.new_node != 3 and r.new_node not in nodes[r.shard] - {3} for r in moved)
    lpt = placement.place_lpt([(r.shard, r.rows) for r in shards.collect()])
    assert len(lpt) == 400 and set(lpt.values()) == set(range(40))


def test_lookback_bounds_move_as_they_should(spark):
    impressions, clicks, beacons = front.facts(spark, SF1)
    days = [dt.timedelta(days=d) for d in (1, 3, 7, 30)]
    kept = [dedup.dedup_clicks(clicks, window=w).where("not is_dup").count() for w in days]
    done = [reconcile.reconcile_actions(impressions, beacons, window=w).count() for w in days]
    assert kept == sorted(kept, reverse=True) and done == sorted(done)


def test_zoned_timestamps_are_refused(spark, tmp_path):
    spark.sql("SELECT 1L AS event_id, TIMESTAMP '2024-01-01 00:00:00' AS ts").write.parquet(f"{tmp_path}/events.parquet")
    with pytest.raises(TypeError):
        table(spark, str(tmp_path), "events")


def test_sketch_is_near(spark):
    got = {r.advertiser_id: r.estimate for r in __import__("cubeserve.registry", fromlist=["QUERIES"]).QUERIES["distinct_users_sketch"](spark, SF).collect()}
    want = {r.advertiser_id: r.n for r in front.typed(spark, SF).groupBy("advertiser_id").agg(F.countDistinct("user_id").alias("n")).collect()}
    assert all(abs(got[a] - n) <= 0.1 * n for a, n in want.items())


def test_portal_functions(spark):
    import pandas as pd

    from cubeserve.functions import portal

    catalog = routing.serving(spark, SF1, "cube_snation")
    portal.register_views(catalog, ["cube_snation"])
    portal.register_fragments(spark, catalog)
    shards = catalog.shards_in("cube_snation")
    assert spark.sql("SELECT sum(n_lines) AS n FROM cube_snation").first().n == table(spark, SF1, "lineitem").count()
    assert {r.bucket for r in spark.sql("SELECT * FROM fragments_of('cube_snation', '1996-01-01', '1997-06-01')").collect()} == {"1996", "1997"} & {s.bucket for s in shards}
    assert {r.bucket for r in spark.sql("SELECT * FROM fragments_of('cube_snation', '1996-01-01', '1997-01-01')").collect()} == {"1996"}
    cost = spark.range(3).select(portal.linear_latency(0.5)(F.col("id").cast("double")).alias("ms"))
    assert [r.ms for r in cost.collect()] == [1.0, 1.5, 2.0]

    def middle(v: pd.Series) -> float:
        return float(v.median())

    got = {r.l_returnflag: r.m for r in portal.user_measure(table(spark, SF1, "lineitem"), ["l_returnflag"], "l_quantity", middle, "m").collect()}
    assert set(got) == {"A", "N", "R"} and all(0 < v < 51 for v in got.values())


@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv"])
def test_export_round_trip(spark, tmp_path, kind):
    from cubeserve.sources import sinks

    df = table(spark, SF1, "nation").select("n_nationkey", "n_name", "n_regionkey")
    sinks.export(df, f"{tmp_path}/out", kind, ("n_regionkey",))
    back = spark.read.format(kind).schema(df.schema).option("header", True).load(f"{tmp_path}/out").select(*df.columns)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, df.collect()))
    with pytest.raises(TypeError if kind == "csv" else ValueError):
        sinks.export(df.withColumn("a", F.array(F.lit(1))), f"{tmp_path}/bad", kind if kind == "csv" else "xml")


def test_bucketed_join_has_no_exchange(spark):
    from cubeserve.sources import sinks

    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        a = sinks.bucketed(table(spark, SF1, "orders").select("o_orderkey", "o_custkey"), "cubeserve_orders_b", ("o_orderkey",), 4)
        b = sinks.bucketed(table(spark, SF1, "lineitem").select("l_orderkey", "l_suppkey"), "cubeserve_lines_b", ("l_orderkey",), 4)
        joined = a.join(b, a.o_orderkey == b.l_orderkey)
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
        assert joined.count() == table(spark, SF1, "lineitem").count()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        for t in ("cubeserve_orders_b", "cubeserve_lines_b"):
            spark.sql(f"DROP TABLE IF EXISTS {t}")


def test_late_rows_go_to_a_side_table(spark):
    from cubeserve.streaming import jobs

    events = front.typed(spark, SF1)
    mark = 1_705_276_800_000_000  # 2024-01-15
    late = jobs.late_rows(events, mark)
    assert 0 < late.count() < events.count() and late.where("ts >= timestamp_ntz'2024-01-15'").count() == 0


def test_sketches_keep_their_bounds(spark):
    from cubeserve import registry

    run = lambda n: registry.QUERIES[n](spark, SF)
    exact = {r.view: r.rows for r in run("candidate_sizes").collect()}
    assert all(abs(r.rows - exact[r.view]) <= 0.08 * exact[r.view] + 1 for r in run("candidate_size_estimates").collect())
    values = front.typed(spark, SF)
    for r in run("value_quantile_sketch").collect():
        share = values.where(F.col("advertiser_id") == r.advertiser_id).agg(F.avg((F.col("value") <= r.estimate).cast("int")).alias("s")).first().s
        assert abs(share - 0.5) < 0.05


def test_space_curve_equals_direct_counts(spark):
    """Each cube of the curve counted on its own by DuckDB, over the columns that the log itself makes popular."""
    import duckdb

    from cubeserve.plans import workload
    from cubeserve.queries import base, choosing

    con = duckdb.connect()
    for name in ("lineitem", "orders", "customer", "part", "supplier", "nation", "region"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    con.execute("CREATE TABLE w AS " + base.sql("SELECT * FROM wide", "wide"))
    count = lambda dims: con.execute(f"SELECT count(*) FROM (SELECT DISTINCT date_trunc('month', ship_ts), {', '.join(dims)} FROM w)").fetchone()[0]
    log = choosing.log_of(spark, SF)
    popular = [r.column for r in workload.column_popularity(log).orderBy("place").collect()]
    used = [set(r.columns) for r in workload.templates(log).collect()]
    want = []
    for n in range(1, len(popular) + 1):
        inside = {frozenset(u) for u in used if u <= set(popular[:n])}
        split = sum(count(sorted(u)) for u in inside if not any(u < v for v in inside))
        one = count(popular[:n])
        want.append((n, one, split, min(one, split)))
    assert [tuple(r) for r in choosing.space_curve(spark, SF).orderBy("n_columns").collect()] == want
    coverage = {r.n_columns: r.coverage for r in workload.coverage_curve(log).collect()}
    both = [(n, least, max(coverage[m] for m in coverage if m <= n)) for n, _, _, least in want if n in coverage]
    assert [tuple(r) for r in choosing.space_coverage_curve(spark, SF).orderBy("n_columns").collect()] == both


def test_exclusive_groups_part_the_columns(spark):
    """No column is in two groups, none is lost, and columns of different groups are exclusive."""
    from cubeserve.plans import workload
    from cubeserve.queries import choosing

    log = choosing.log_of(spark, SF)
    groups = [set(r.columns) for r in choosing.exclusive_groups(spark, SF).collect()]
    columns = sorted(c for g in groups for c in g)
    assert columns == sorted({c for r in workload.templates(log).collect() for c in r.columns})
    apart = {frozenset((r.a, r.b)) for r in workload.exclusive_pairs(log, 0.01).collect()}
    assert all(frozenset((a, b)) in apart for i, g in enumerate(groups) for h in groups[i + 1 :] for a in g for b in h)


def test_replicas_nodes_and_rebuilding(spark, tmp_path):
    from collections import namedtuple

    from cubeserve.plans import placement

    writes = spark.createDataFrame([(0, 5), (0, 9), (1, 10), (2, 9)], "replica int, version long")
    assert [tuple(r) for r in placement.replace_replica(writes, 1).collect()] == [(1, 9, 0)]
    assert placement.replace_replica(writes.where("replica = 1"), 1).collect() == []
    copies = spark.createDataFrame([("a", 4, 0, 1), ("a", 4, 1, 2), ("b", 3, 0, 1), ("b", 3, 1, 3), ("c", 3, 0, 2), ("c", 3, 1, 3)], "shard string, rows long, replica int, node int")
    assert dict(placement.least_loaded(copies).collect()) == {"a": 1, "b": 3, "c": 3}
    shard = namedtuple("shard", "version")
    assert placement.pick_up({"x": shard(1), "y": shard(1)}, {"x": shard(1), "y": shard(2), "z": shard(1)}) == [("y", 2), ("z", 1)]


def test_deferring_writes_less_than_eager(spark, tmp_path):
    """The same rows arrive in three iterations or in one: equal views, more rows written by the eager way."""
    from cubeserve.plans import maintain
    from cubeserve.plans.catalog import Catalog
    from cubeserve.queries import maintaining
    from cubeserve.queries.front import typed

    events, cuts = typed(spark, SF), ("2000-01-01", "2024-01-02", "2024-01-03", "2100-01-01")
    rows, written = [], []
    for name, edges in (("eager", cuts), ("deferred", (cuts[0], cuts[-1]))):
        catalog = Catalog(spark, str(tmp_path / name))
        written.append(maintain.eager(catalog, [(i, maintaining.span(events, lo, hi)) for i, (lo, hi) in enumerate(zip(edges, edges[1:]))]))
        rows.append(sorted(map(tuple, catalog.read("cube_ad_day").select("period", "advertiser_id", "campaign_id", *maintaining.M).collect())))
    assert rows[0] == rows[1] and written[0] > written[1] >= len(rows[1])


def test_sessions_are_written_by_tasks(spark, tmp_path):
    """Visits come out of files, not out of the driver's memory; those open when the log ends are among them."""
    import datetime as dt

    from cubeserve.queries import streams
    from cubeserve.sources import tables

    at = lambda day, minute: dt.datetime(2024, 1, day) + dt.timedelta(minutes=minute)
    seen = [(7, at(1, 0)), (7, at(1, 20)), (7, at(1, 49)), (7, at(1, 80)), (8, at(10, 1430)), (8, at(11, 5)), (8, at(31, 1439)), (None, at(31, 1430)), (9, at(31, 1438))]
    rows = [(i, t, u, "view", 1.0, '{"k": 3}') for i, (u, t) in enumerate(seen)]
    spark.createDataFrame(rows, tables.SCHEMAS["events"]).write.parquet(f"{tmp_path}/events.parquet")
    got = streams.stream_sessions(spark, str(tmp_path))
    want = [(7, at(1, 0), 3), (7, at(1, 80), 1), (8, at(10, 1430), 2), (8, at(31, 1439), 1), (9, at(31, 1438), 1), (None, at(31, 1430), 1)]
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
    assert got.inputFiles()


def test_space_curve_holds_little_on_disk(spark):
    """Shuffle files while the curve is made: a few times the joined keys, not a copy of them for each cube."""
    import os
    import threading

    from cubeserve.queries import choosing

    def held():
        total = 0
        for top in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString():
            for folder, _, names in os.walk(top):
                for name in names:
                    if name.startswith("shuffle"):
                        try:
                            total += os.stat(f"{folder}/{name}").st_size
                        except OSError:  # removed meanwhile
                            pass
        return total

    before, seen, done = held(), [], threading.Event()

    def watch():
        while not done.wait(0.05):
            seen.append(held() - before)

    thread = threading.Thread(target=watch)
    thread.start()
    try:
        assert choosing.space_curve(spark, "/root/testdata/sf0.01").count() == 12
    finally:
        done.set()
        thread.join()
    assert max(seen) < 10_000_000  # over 60,000 lines


@pytest.mark.parametrize("limits", [{}, {"VALUES": 1}, {"ROOM": 1000}, {"CELLS": 1}])
def test_sizes_of_cubes_with_nulls(spark, tmp_path, monkeypatch, limits):
    """Null keys and texts, months before 1970, columns that are not numbered and cubes that are not marked, against DuckDB."""
    import itertools
    import random

    import duckdb

    from cubeserve.plans import sizing
    from cubeserve.queries import base
    from cubeserve.sources import tables

    for name, value in limits.items():
        monkeypatch.setattr(sizing, name, value)
    pick = random.Random(5)
    some = lambda *of: pick.choice(of)
    month = lambda: some(None, "1969-12-31 23:59:59", "1970-01-01 00:00:00", "2001-02-03 04:05:06", "2001-02-28 00:00:00")
    made = {
        "region": [(0, "R0"), (1, None)],
        "nation": [(0, "N0", 0), (1, "N1", 1), (2, None, 1), (3, "", 0)],
        "supplier": [(i, "s", i % 5, 1.0) for i in range(6)],
        "customer": [(i, "c", i % 4, 1.0, some("A", "B", None)) for i in range(9)],
        "part": [(i, "p", some("X", "", None), some("T", "U"), 1, 1.0) for i in range(8)],
        "orders": [(i, some(None, *range(9)), "O", 1.0, None, some("1", "2", None)) for i in range(40)],
        "lineitem": [(some(None, *range(41)), some(None, *range(8)), some(None, *range(6)), 1, 1.0, 1.0, 0.0, 0.0, some("R", "N", None), some("O", None, "O\x00"), month()) for _ in range(400)],
    }
    con = duckdb.connect()
    for name, rows in made.items():
        raw = spark.createDataFrame(rows, tables.SCHEMAS[name].replace("timestamp_ntz", "string"))
        raw.select(*[raw[f.name].cast("timestamp_ntz").alias(f.name) if f.name.endswith("date") else raw[f.name] for f in raw.schema]).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    con.execute("CREATE TABLE w AS " + base.sql("SELECT * FROM wide", "wide"))
    assert con.execute("SELECT count(*) FROM w").fetchone()[0] > 100
    for columns in (["l_suppkey", "l_returnflag", "c_nation", "o_custkey", "p_brand", "l_linestatus", "s_region", "l_partkey", "l_orderkey"], ["p_type", "s_nation", "l_partkey", "c_mktsegment", "o_orderpriority", "c_region"]):
        sets = [tuple(columns[:n]) for n in range(1, len(columns) + 1)] + list(itertools.combinations(columns[:4], 2))[1:] + [(c,) for c in columns[1:]]
        want = {s: con.execute(f"SELECT count(*) FROM (SELECT DISTINCT date_trunc('month', ship_ts), {', '.join(s)} FROM w)").fetchone()[0] for s in sets}
        assert sizing.Keys(spark, str(tmp_path), columns).sizes(sets) == want
