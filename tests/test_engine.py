"""Grains, stores, routing, sizing, operators and streams on the smallest tables."""

import time

import pytest
from pyspark.sql import functions as F

from grainwise.functions import udfs
from grainwise.functions.measures import NotDerivable, average, count, covariance, distinct_sketch, exact_distinct, least, median, mode, most, quantile_sketch, theta_sketch, total, variance
from grainwise.operators import compute, costs, navigate, ops, sizing
from grainwise.operators.cube import ACTIVITY, FIVE, FLAT, GEO, HIER, TIME
from grainwise.plans import sqlfront
from grainwise.plans.answer import Query, Router, has_levels, register_views
from grainwise.plans.store import Store, aggregate_report, build_cost, build_plan, observe_run
from grainwise.sources import catalog, facts
from grainwise.streaming import stream


@pytest.fixture(scope="module")
def rows(spark, small):
    return HIER.rows(spark, small).cache()


@pytest.fixture(scope="module")
def sizes(rows):
    return sizing.as_dict(sizing.sizes_grouping_sets(rows, HIER.order))


@pytest.fixture(scope="module")
def store(spark, rows, sizes, tmp_path_factory):
    s = Store(spark, str(tmp_path_factory.mktemp("store")), HIER)
    s.build(rows, ["c,t", "n,s", "p", "n"], sizes)
    return s


def same(a, b):
    return ops.cube_diff(a, b.select(*a.columns)).count() == 0


def test_every_derivation_agrees(rows, sizes):
    plans = compute.cube_by_derivation(rows, HIER, sizes)
    for g, df in plans.items():
        levels = HIER.order.levels(g)
        assert same(compute.roll_up(df, levels, HIER.measures), compute.grain_from_fact(rows, levels, HIER.measures)), g


def test_join_strategies_agree(spark, small):
    frames = [facts.hier_rows(spark, small, s) for s in ("auto", "broadcast", "merge", "shuffle_hash")]
    assert all(same(frames[0], f) for f in frames[1:])
    plan = facts.hier_rows(spark, small, levels=("c", "n"))._jdf.queryExecution().executedPlan().toString()
    assert "p_type" not in plan and "l_quantity" not in plan


def test_store_and_routes(spark, store, rows, sizes):
    assert store.verify("sum_sales") and set(store.grains()) == {"c,p", "c,t", "n,s", "p", "n"}
    r = Router(store, lambda: rows, (exact_distinct("p"),))
    for q in (
        Query(("n",)), Query(("t",)), Query(("c",), where={"t": "STANDARD"}), Query((), where={"n": [1, 2]}), Query(("s", "t")), Query(("n", "s")),
        Query(("n",), where={"s": (3, 9)}), Query(("p",), where={"p": 7}), Query(("n", "t"), ("cnt",), {"c": (1, 40)}),
    ):
        want = compute.grain_from_fact(navigate.dice(rows, q.where), q.group_by, HIER.measures)
        got = r.answer(q)
        assert same(got, want), q
        need = [g for g, s in store.grains().items() if has_levels(HIER.order, g, q.needs)]
        assert r.choose(q).rows == min(store.grains()[g].rows for g in need)
    assert r.choose(Query(("n",), ("distinct_p",))) is None
    assert same(r.answer(Query(("n",), ("distinct_p",))), rows.groupBy("n").agg(F.count_distinct("p").alias("distinct_p")))
    with pytest.raises(NotDerivable):
        Router(store).answer(Query(("n", "x")))
    both = r.answer_many([Query(("n",)), Query(("t",)), Query(("c",), ("cnt",)), Query(("c", "t"))])
    for q, df in zip((("n",), ("t",), ("c",), ("c", "t")), both, strict=True):
        assert same(df, compute.grain_from_fact(rows, q, HIER.measures).select(*df.columns))
    assert same(r.answer(Query(("t",)), source="c,p"), r.answer(Query(("t",)), source="c,t"))
    assert r.explain(Query(("n",))).where("chosen").collect()[0]["grain"] == "n"
    assert len(register_views(spark, store)) == 6 and spark.sql("SELECT * FROM sales_hier_n").count() == 25
    assert aggregate_report(r.answer(Query(("n",))))["exchanges"] == 0


def test_sql_front(store, rows):
    r = Router(store, lambda: rows)
    names = r.measures
    good = "SELECT n, sum_sales FROM cube WHERE s BETWEEN 2 AND 9 AND t = 'STANDARD' GROUP BY n HAVING sum_sales > 10 ORDER BY sum_sales DESC, n LIMIT 5"
    assert sqlfront.parse(good, HIER.order, names).limit == 5
    for text in (
        "select N, SUM(sales) as total, count(*) FROM Cube GROUP BY n HAVING sum(sales) >= 5 AND count(*) > 1 AND total < 1e9", "SELECT 'cube'", "SELECT n FROM cube GROUP BY cube(n, s)",
        "SELECT n, sum_sales FROM cube GROUP BY t", "SELECT n, max(sales) FROM cube GROUP BY n", "SELECT n, sum_sales FROM cube WHERE n = 1 OR n = 2 GROUP BY n",
        "SELECT n, sum_sales, sum_sales FROM cube GROUP BY n", "SELECT n FROM cube GROUP BY n", "SELECT n, sum(sales) + 1 FROM cube GROUP BY n", "SELECT n, sum(DISTINCT sales) FROM cube GROUP BY n",
        "SELECT n, sum_sales FROM cubes GROUP BY n", "SELECT n, sum_sales FROM cube GROUP BY n HAVING sum_sales > 1 OR cnt > 1", "SELECT n, sum_sales FROM cube GROUP BY n LIMIT 1 OFFSET 2",
        "SELECT n, sum_sales FROM cube WHERE n <> 1 GROUP BY n", "SELECT DISTINCT n FROM cube", "SELECT n, sum_sales FROM cube JOIN x GROUP BY n",
    ):
        assert sqlfront.parse(text, HIER.order, names) is None, text
    spark = r.store.spark
    call = "SELECT t, n AS nation, SUM(sales) AS total, count(*) FROM cube WHERE t IN ('STANDARD', 'O''X') GROUP BY n, t HAVING sum(sales) >= 5 AND count(*) > 1 ORDER BY 3 DESC"
    assert sqlfront.parse(call, HIER.order, names) is None  # a place in the list isn't a name
    routed = sqlfront.sql(r, call.replace("ORDER BY 3", "ORDER BY total"))
    rows.createOrReplaceTempView("raw_cube")
    assert routed.columns == ["t", "nation", "total", "count(1)"] and same(routed, spark.sql(call.replace("FROM cube", "FROM raw_cube")))
    assert r.choose(sqlfront.parse("select sum(sales) from cube", HIER.order, names)).rows == min(s.rows for s in store.grains().values())
    assert sqlfront.sql(r, "SELECT 'cube'").first()[0] == "cube"
    spark.range(3).createOrReplaceTempView("cube")
    assert sqlfront.sql(r, "SELECT n, s, count(*) AS k FROM CUBE GROUP BY cube(n, s)").where("n IS NULL AND s IS NULL").first()["k"] == rows.count()
    assert spark.table("cube").count() == 3 and spark.catalog.dropTempView("cube")
    got = sqlfront.sql(r, "SELECT n, max(sales) AS m FROM cube WHERE n <> 1 GROUP BY n")
    assert not [t for t in spark.catalog.listTables() if t.name == "cube"]
    assert same(got, rows.where("n <> 1").groupBy("n").agg(F.max("sales").alias("m")))
    want = rows.where("s BETWEEN 2 AND 9 AND t = 'STANDARD'").groupBy("n").agg(F.sum("sales").alias("x")).orderBy(F.desc("x"), "n").limit(5)
    assert [x["n"] for x in sqlfront.sql(r, good).collect()] == [x["n"] for x in want.collect()]


def test_refresh_and_sweep(spark, rows, sizes, tmp_path):
    s = Store(spark, str(tmp_path), HIER)
    s.build(rows.where("c % 2 = 0"), ["n,s"], sizes)
    s.refresh(rows.where("c % 2 = 1"))
    assert s.versions() == [1, 2] and same(Router(s).answer(Query(("n", "s"))), compute.grain_from_fact(rows, ["n", "s"], HIER.measures))
    assert s.sweep() == 0 and s.versions() == [2] and s.verify("sum_sales")


def test_refresh_keeps_the_layout_and_merges_segments(spark, rows, sizes, tmp_path, monkeypatch):
    from grainwise.plans import store as store_module

    monkeypatch.setattr(store_module, "SEGMENTS", 2)
    s = Store(spark, str(tmp_path), HIER)
    s.build(rows.where("c % 4 = 0"), ["n,s"], sizes, {"n,s": ("n",)})
    for k in (1, 2, 3):
        s.refresh(rows.where(f"c % 4 = {k}"))
        assert len(s.grains()["n,s"].paths) == (2 if k == 1 else 1 if k == 2 else 2)
    plan = s.segments(s.grains()["n,s"]).where("n = 3")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("PartitionFilters: [isnotnull(n") == 2
    want = compute.grain_from_fact(rows, ["n", "s"], HIER.measures)
    assert same(Router(s).answer(Query(("n", "s"))), want) and same(s.read("n,s"), want) and s.verify("sum_sales")
    assert s.sweep() > 0 and same(Router(s).answer(Query(("n", "s"))), want)


def test_batches_are_merged_exactly_once(spark, rows, sizes, tmp_path, monkeypatch):
    s = Store(spark, str(tmp_path), HIER)
    s.build(rows.where("1 = 0"), ["n"], sizes)
    parts = [rows.where(f"c % 3 = {k}") for k in range(3)]
    assert s.refresh(parts[0], ("a", 0)) > 0 and s.refresh(parts[0], ("a", 0)) == 0 and s.batches() == {"a": 0}
    commit = Store._commit
    monkeypatch.setattr(Store, "_commit", lambda *_: 1 / 0)  # the driver dies before the manifest is there
    with pytest.raises(ZeroDivisionError):
        s.refresh(parts[1], ("a", 1))
    monkeypatch.setattr(Store, "_commit", commit)
    assert s.batches() == {"a": 0} and s.refresh(parts[1], ("a", 1)) > 0
    assert s.refresh(parts[2], ("b", 0)) > 0 and s.batches() == {"a": 1, "b": 0}  # another stream starts at 0 too
    assert same(Router(s).answer(Query(("n",))), compute.grain_from_fact(rows, ["n"], HIER.measures))
    s.refresh(parts[0])
    assert s.batches() == {"a": 1, "b": 0}


def test_build_plan(sizes):
    plan = build_plan(HIER.order, ["n,s", "p", "n"], sizes, 6000)
    assert [(x.grain, x.parent) for x in plan] == [("c,p", None), ("n,s", "c,p"), ("p", "c,p"), ("n", "n,s")]
    along, raw = build_cost(plan, 6000)
    assert along < raw == 24000


def test_null_is_not_all(spark):
    df = spark.createDataFrame([("a", 1), ("a", 2), (None, 4), ("b", 8), (None, 16), ("b", 32)], "x string, v int")
    cube = compute.with_all_marker(compute.cube_flat(df, ["x"], [F.sum("v").alias("v")]), ["x"])
    assert {(r["x"], r["v"]) for r in cube.collect()} == {("a", 3), (None, 20), ("b", 40), ("ALL", 63)}
    named = compute.grouped_by_sets(df, [["x"], []], ["x"], [F.sum("v").alias("v")])
    assert {(r["grain"], r["x"], r["v"]) for r in named.collect()} == {("x", "a", 3), ("x", None, 20), ("x", "b", 40), ("none", None, 63)}


def test_cells(rows):
    cube = compute.full_cube(rows, HIER.order, HIER.measures).cache()
    totals = {r[0] for r in cube.groupBy("grain").agg(F.sum("sum_sales")).select("sum(sum_sales)").collect()}
    assert len(totals) == 1
    one = navigate.cell(cube, {"n": 3, "t": "STANDARD"}, HIER.order).first()
    assert one["sum_sales"] == rows.where("n = 3 AND t = 'STANDARD'").agg(F.sum("sales")).first()[0]
    assert navigate.cell_by_sum(cube.where("grain = 'n,t'"), {"n": 3, "t": "STANDARD"}, "sum_sales").first()[0] == one["sum_sales"]
    assert navigate.roll(HIER.order, "c,p", "part") == ["c,s", "c,t"] and navigate.drill(HIER.order, "n", "customer") == ["c"]
    assert navigate.path_costs(HIER.order, ["none", "n", "c"], ["c,p"], {"c,p": 9})[2] == (2, "c", 9)
    with pytest.raises(ValueError):
        navigate.path_costs(HIER.order, ["n", "s"], ["c,p"], {"c,p": 9})


def test_sizing(spark, rows, sizes):
    exact = {g: n for g, n in sizes.items()}
    assert exact == sizing.as_dict(sizing.sizes_exact(rows, HIER.order))
    domains, m = sizing.domains_of(rows, list("cnpst")), rows.count()
    cap = sizing.as_dict(sizing.sizes_cap(spark, HIER.order, domains, m))
    assert all(cap[g] >= exact[g] for g in exact)
    filled = sizing.as_dict(sizing.sizes_occupancy(spark, HIER.order, domains, m))
    assert all(max(filled[g] / exact[g], exact[g] / filled[g]) < 1.12 for g in exact)
    sketch = sizing.as_dict(sizing.sizes_sketch(rows, HIER.order, 12, domains, m))
    assert all(abs(sketch[g] / exact[g] - 1) < 3 * 1.04 / 64 for g in exact)
    sample = sizing.sizes_sampled(rows.sample(0.5, 1), HIER.order, 0.5, "gee", m)
    assert sizing.as_dict(sample)["none"] == 1
    mono = sizing.make_monotone({**exact, "n": 10**9}, HIER.order)
    assert mono["n"] <= mono["c"]
    assert sizing.as_dict(sizing.sizes_subset(rows, HIER.order, 0.5))["c,p"] < exact["c,p"]
    assert [r["rows"] for r in sizing.sizes_equal(spark, 3, 10, 50).orderBy("rank").collect()] == [1, 10, 50, 50]
    err = sizing.size_error(sizing.sizes_cap(spark, HIER.order, domains, m), sizing.sizes_exact(rows, HIER.order))
    assert err.where("q_error < 1").count() == 0


def test_udf_twins(spark):
    df = spark.createDataFrame([(10.0, 5.0), (1.0, 9.0), (1e12, 100.0)], "product double, m double")
    both = df.select(sizing.occupancy(F.col("product"), F.col("m")).alias("a"), udfs.occupancy("product", "m").alias("b")).collect()
    assert all(abs(r["a"] - r["b"]) <= 1e-9 * r["a"] for r in both)
    counts = spark.createDataFrame([(1, 1), (1, 1), (1, 5), (2, 2)], "g int, c int")
    assert {r[0]: r[1] for r in counts.groupBy("g").agg(udfs.gee(0.25)("c")).collect()} == {1: 5.0, 2: 1.0}
    spark.udtf.register("sub_grains", udfs.SubGrains)
    assert {r[0] for r in spark.sql("SELECT * FROM sub_grains(5)").collect()} == {5, 4, 1, 0}


def test_measures(spark):
    df = spark.createDataFrame([(1, 1, 2.0, 1.0), (1, 2, 4.0, 3.0), (2, 1, 8.0, 5.0), (1, 1, 6.0, 2.0)], "a int, b int, x double, y double")
    for m, direct in (
        (average("x"), F.avg("x")), (variance("x"), F.var_samp("x")), (covariance("x", "y"), F.covar_samp("x", "y")), (least("x"), F.min("x")),
        (most("x"), F.max("x")), (count(), F.count("x")), (total("x", "t"), F.sum("x")),
    ):
        fine = compute.grain_from_fact(df, ["a", "b"], [m])
        got = compute.show_values(compute.roll_up(fine, ["a"], [m]), ["a"], [m]).orderBy("a").collect()
        want = df.groupBy("a").agg(direct).orderBy("a").collect()
        assert all(g[1] == w[1] or abs(float(g[1]) - w[1]) < 1e-9 for g, w in zip(got, want, strict=True)), m.name
    for m, want in ((theta_sketch("b"), {1: 2, 2: 1}), (distinct_sketch("b"), {1: 2, 2: 1}), (quantile_sketch("x"), {1: 4.0, 2: 8.0})):
        fine = compute.grain_from_fact(df, ["a", "b"], [m])
        assert dict(tuple(r) for r in compute.show_values(compute.roll_up(fine, ["a"], [m]), ["a"], [m]).collect()) == want
    for m in (exact_distinct("x"), median("x"), mode("x")):
        assert compute.show_values(compute.grain_from_fact(df, ["a"], [m]), ["a"], [m]).count() == 2
        with pytest.raises(NotDerivable):
            m.merge()


def test_operators(spark):
    left = spark.createDataFrame([(1, 10), (1, 20), (2, 5)], "k int, at int")
    right = spark.createDataFrame([(1, 10, "a"), (1, 15, "b")], "k int, at int, v string")
    asof = {(r["k"], r["at"]): r["asof_v"] for r in ops.asof_join(left, right, ["k"], "at", ["v"]).collect()}
    assert asof == {(1, 10): "a", (1, 20): "b", (2, 5): None}
    strict = {(r["k"], r["at"]): r["asof_v"] for r in ops.asof_join(left, right, ["k"], "at", ["v"], strict=True).collect()}
    assert strict == {(1, 10): None, (1, 20): "b", (2, 5): None}
    names = [r[0] for r in left.select(ops.band("at", [6, 15], ["low", "mid", "high"])).collect()]
    assert names == ["mid", "high", "low"]
    assert [r["at"] for r in ops.top_k(left, 1, [F.asc("at")], 1).collect()] == [10]
    assert ops.weights_map(spark.createDataFrame([("a", 1.0)], "grain string, weight double")).first()["weights"] == {"a": 1.0}
    assert ops.hash_sample(left, "at", 10).count() == 2


def test_formats(spark, small, tmp_path):
    n = catalog.validate(catalog.load_table(spark, small, "nation"), "nation")
    for fmt in ("parquet", "orc", "json", "csv"):
        catalog.write_any(n, f"{tmp_path}/{fmt}", fmt)
        assert same(n, catalog.read_any(spark, f"{tmp_path}/{fmt}", fmt, n.schema))
    with pytest.raises(catalog.SchemaError):
        catalog.validate(n.drop("n_name"), "nation")
    catalog.write_bucketed(n, "nation_by_key", 4, ["n_nationkey"])
    assert aggregate_report(spark.table("nation_by_key").groupBy("n_nationkey").count())["exchanges"] == 0
    catalog.write_any(n, f"{tmp_path}/by_region", partition_by=("n_regionkey",))
    one = spark.read.parquet(f"{tmp_path}/by_region").where("n_regionkey = 1")
    assert len(one.inputFiles()) == 5 and "PartitionFilters: [isnotnull(n_regionkey" in one._jdf.queryExecution().executedPlan().toString()
    told = observe_run(n.groupBy("n_regionkey").count())
    assert told["rows"] == 5 and told["rows_read"] == 25 and told["bytes_read"] > 0 and told["passes"] == 1


def test_pushdown(spark, small):
    plan = FLAT.rows(spark, small).where("p = 7").groupBy("s").agg(F.sum("sales"))._jdf.queryExecution().toString()
    assert "EqualTo(l_partkey,7)" in plan and "l_comment" not in plan and "l_discount" not in plan.split("Physical Plan")[1]


def test_other_cubes(spark, small):
    for cube in (FIVE, TIME, GEO, ACTIVITY):
        fact = cube.rows(spark, small)
        assert compute.grain_from_fact(fact, cube.order.levels(cube.order.base), cube.measures).agg(F.sum("cnt")).first()[0] == fact.count()
        for d in cube.dimensions:
            if d.edges:
                assert compute.audit_hierarchy(fact, d).where("violations > 0").count() == 0


def test_costs_as_frames(spark, sizes):
    frame = spark.createDataFrame([(g, int(n)) for g, n in sizes.items()], "grain string, rows bigint")
    stored = ["c,p", "n,s", "p"]
    got = costs.answer_costs(HIER.order.covers_frame(spark), frame, spark.createDataFrame([(g,) for g in stored], "grain string"))
    assert {r["grain"]: r["cost"] for r in got.collect()} == {g: costs.answer_cost(HIER.order, g, stored, sizes) for g in HIER.order}


def test_streams(spark, small, tmp_path):
    batch = catalog.load_table(spark, small, "events")
    s = stream.events_stream(spark, small)
    out, _ = stream.drained(spark, stream.windowed_grain(s), "complete")
    assert out.agg(F.sum("cnt")).first()[0] == batch.count()
    out, late = stream.drained(spark, stream.windowed_grain(stream.with_lateness(s)), "append")
    assert 0 < out.agg(F.sum("cnt")).first()[0] < batch.count() and late == 0
    out, _ = stream.drained(spark, stream.windowed_grain(s, "2 hours", "1 hour"), "update")
    assert out.agg(F.sum("cnt")).first()[0] == 2 * batch.count()
    out, _ = stream.drained(spark, stream.dedupe(s).select("event_id"), "append")
    assert out.count() == batch.count()
    out, _ = stream.drained(spark, stream.session_grain(stream.with_lateness(s)), "append")
    assert 0 < out.count()
    levels = spark.createDataFrame([("click", "web")], "event_type string, channel string")
    out, _ = stream.drained(spark, stream.attach_levels_stream(s, levels, "event_type").select("event_id", "channel"), "append")
    assert out.count() == batch.count()
    out, _ = stream.drained(spark, stream.paired_events(s, s), "append")
    b = batch.select("user_id", "event_id", "ts")
    want = ops.interval_join(b.withColumnsRenamed({"event_id": "first", "ts": "at"}), b.withColumnsRenamed({"event_id": "second", "ts": "at_b"}), "user_id", "at", "at_b", "1 MICROSECOND", "1 HOUR")
    assert out.count() == want.count()


def test_late_rows_are_counted(spark, small, tmp_path):
    e = catalog.load_table(spark, small, "events").orderBy("ts").limit(10)
    late = e.withColumn("ts", F.col("ts") - F.expr("INTERVAL 30 DAYS"))
    far = e.withColumn("ts", F.col("ts") + F.expr("INTERVAL 30 DAYS"))
    for df in (e, far, late):
        df.coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        time.sleep(1.1)  # files are taken in the order of their times
    out, dropped = stream.drained(spark, stream.windowed_grain(stream.with_lateness(stream.events_stream(spark, str(tmp_path)))), "append")
    assert dropped > 0


def test_duplicates_go(spark, small, tmp_path):
    e = catalog.load_table(spark, small, "events").limit(50).cache()
    e.union(e).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    out, _ = stream.drained(spark, stream.dedupe(stream.events_stream(spark, str(tmp_path))).select("event_id"), "append")
    assert out.count() == 50 == out.distinct().count()


def test_sessions_of_a_stream(spark, small):
    s = stream.events_stream(spark, small)
    out, _ = stream.drained(spark, stream.session_grain(stream.with_lateness(s)), "append")
    whole = stream.session_grain(catalog.load_table(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    last = whole.agg(F.max("end")).first()[0]
    assert out.exceptAll(whole).count() == 0  # what is closed is as in a batch, and only the latest are open
    assert whole.exceptAll(out).where(F.col("end") < F.lit(last) - F.expr("INTERVAL 2 HOURS")).count() == 0


def test_intervals_in_bins(spark):
    import random

    rng = random.Random(3)
    make = lambda name: spark.createDataFrame([(rng.randrange(3), i, rng.randrange(400)) for i in range(300)], f"k int, {name} int, sec int").withColumn(f"at_{name}", F.timestamp_seconds("sec")).drop("sec")
    a, b = make("x"), make("y")
    for low, high in (("0 SECONDS", "7 SECONDS"), ("-30 SECONDS", "-10 SECONDS"), ("-1 SECONDS", "1 SECONDS"), ("5 SECONDS", "5 SECONDS")):
        got = ops.interval_join(a, b, "k", "at_x", "at_y", low, high).select("x", "y")
        plain = a.join(b.withColumnRenamed("k", "k2"), F.expr(f"k = k2 AND at_y >= at_x + INTERVAL {low} AND at_y <= at_x + INTERVAL {high}")).select("x", "y")
        assert same(got, plain) and got.count() > 0


def test_long_chains_have_an_order():
    from grainwise.operators.order import GrainOrder, OrderError

    names = [f"g{i}" for i in range(3000)]
    order = GrainOrder.from_edges(list(zip(names, names[1:], strict=False)))
    assert order.base == "g0" and order.derives("g2999", "g0") and not order.derives("g0", "g1")
    with pytest.raises(OrderError):
        GrainOrder.from_edges([("a", "b"), ("b", "c"), ("c", "b")])


def test_cascade_counts_all_grains(spark, rows, sizes, tmp_path):
    assert sizing.as_dict(sizing.sizes_cascade(rows, HIER.order, str(tmp_path))) == sizes
    assert set(sizing.as_dict(sizing.sizes_cascade(rows.where("1 = 0"), HIER.order, f"{tmp_path}/no")).values()) == {0}


def test_scratch_needs_a_shared_folder(spark):
    from types import SimpleNamespace

    from grainwise.plans.select_distributed import scratch_path

    far = SimpleNamespace(conf=SimpleNamespace(get=lambda *_: None), sparkContext=SimpleNamespace(master="spark://far:7077"))
    with pytest.raises(ValueError):
        scratch_path(far)
    assert scratch_path(spark).startswith(spark.conf.get("spark.checkpoint.dir"))


def test_idle_users_are_forgotten(spark, tmp_path):
    e = spark.createDataFrame([(1, "2024-01-01 00:00:00", 7, 1.25), (2, "2024-01-05 00:00:00", 8, 2.0), (3, "2024-01-05 03:00:00", 7, 0.5), (4, "2024-01-05 03:10:00", 7, 0.5)], "event_id long, ts string, user_id long, value double")
    e = e.select("event_id", F.to_timestamp_ntz("ts").alias("ts"), "user_id", F.lit("click").alias("event_type"), "value", F.lit("{}").alias("props"))
    for k in range(1, 5):
        e.where(f"event_id = {k}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        time.sleep(1.1)
    out, _ = stream.drained(spark, stream.running_cells(stream.events_stream(spark, str(tmp_path)), idle_ms=86_400_000), "update")
    seven = [(r["cnt"], float(r["sum_value"])) for r in out.where("user = 7").collect()]
    assert sorted(seven) == [(1, 0.5), (1, 1.25), (2, 1.0)]


def test_running_state(spark, small):
    out, _ = stream.drained(spark, stream.running_cells(stream.events_stream(spark, small)), "update")
    want = catalog.load_table(spark, small, "events").groupBy("user_id").count()
    assert {r["user"]: r["cnt"] for r in out.collect()} == {r[0]: r[1] for r in want.collect()}
