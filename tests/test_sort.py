"""Invariants and agreement of all sorts on random and difficult keys."""

import math
import random

import pytest
from pyspark.sql import functions as F

from keyroute import measure
from keyroute.operators import boundaries as bounds
from keyroute.operators import gather, merge, routing
from keyroute.plans import baselines, krs, pipeline, rrs
from keyroute.plans.planner import Delivery, choose
from keyroute.sources import sinks, tables
from keyroute.spec import SiteSpec, SortSpec
from keyroute.workloads import at_sites, orders_plan, price_spec


def frame(spark, kind, n=400):
    rng = random.Random(kind)
    make = {
        "uniform": lambda i: rng.random(),
        "zipf": lambda i: float(int(rng.paretovariate(1.1))),
        "sorted": float,
        "reverse": lambda i: float(-i),
        "equal": lambda i: 1.0,
        "odd": lambda i: rng.choice([None, float("nan"), float("inf"), -0.0, 0.0, 1.5]),
    }[kind]
    return spark.createDataFrame([(i, make(i)) for i in range(n)], "id long, k double")


def rank_key(v, ascending, nulls_first):
    if v is None:
        return (0 if nulls_first else 2, 0, 0)
    big = (1, 0) if math.isnan(v) else (0, v + 0.0)
    return (1, *(big if ascending else (-big[0], -big[1])))


@pytest.mark.parametrize("kind", ["uniform", "zipf", "sorted", "reverse", "equal", "odd"])
@pytest.mark.parametrize("n_sites,ascending,nulls_first", [(1, True, True), (3, True, False), (7, False, True), (12, False, False)])
def test_order_and_invariants(spark, kind, n_sites, ascending, nulls_first):
    df = frame(spark, kind)
    spec = SortSpec(["k"], ties=["id"], ascending=ascending, nulls_first=nulls_first)
    plan = krs.sort(df, spec, at_sites("id", n_sites), page_rows=8)
    got = [r["id"] for r in plan.result().orderBy("pos").collect()]
    rows = df.collect()
    assert got == [r["id"] for r in sorted(rows, key=lambda r: (rank_key(r["k"], ascending, nulls_first), r["id"] % n_sites, r["id"]))]
    if n_sites > 1:
        assert measure.out_of_range(plan) == 0
        calls = {r["site"]: r["count"] for r in plan.sequence.groupBy("site").count().collect()}
        assert calls == {r["site"]: r["count"] for r in plan.runs.groupBy("site").count().collect()}
        limit = n_sites * (8 - 1) * 2 + len(rows) / n_sites + 8 * n_sites  # the sampling bound at both ends of a range
        if kind in ("uniform", "sorted", "reverse"):
            assert measure.balance(plan).agg(F.max("n_rows")).first()[0] <= limit


def test_all_sorts_agree(spark, small):
    df, spec, at = tables.table(spark, small, "orders"), price_spec(), at_sites("o_orderkey")
    want = krs.sort(df, spec, at).result().select("pos", "o_orderkey").orderBy("pos").collect()
    for f in (rrs.sort, baselines.single_sorter, baselines.single_merger, baselines.merge_tree, baselines.range_exchange, baselines.native):
        assert f(df, spec, at).select("pos", "o_orderkey").orderBy("pos").collect() == want, f.__name__
    assert baselines.merge_tree(df, spec, at, fan_in=3).select("pos", "o_orderkey").orderBy("pos").collect() == want


@pytest.mark.parametrize("options", [{"sample": "exact"}, {"sample": "page", "edge": "low"}, {"sample": "page", "weighted": True}, {"sample": "staggered"}, {"tie_split": True}, {"sample": "every_kth", "sampling_options": {"k": 10}}, {"sample": "bernoulli", "sampling_options": {"fraction": 0.2}}, {"sample": "reservoir", "sampling_options": {"k": 15}}, {"sample": "quantile_sketch", "sampling_options": {"k": 15}}, {"use_key_file": True}])
def test_options_give_the_same_order(spark, small, options):
    want = orders_plan(spark, small, sample="exact").result().select("pos", "o_orderkey").orderBy("pos").collect()
    plan = orders_plan(spark, small, **options)
    assert plan.result().select("pos", "o_orderkey").orderBy("pos").collect() == want


def test_ranges_are_packed_on_owners(spark, small):
    want = orders_plan(spark, small).result().select("pos", "o_orderkey").orderBy("pos").collect()
    for packing in ("identity", "lpt"):
        plan = orders_plan(spark, small, ranges=30, owners=4, packing=packing)
        assert plan.result().select("pos", "o_orderkey").orderBy("pos").collect() == want
        assert plan.head(9).count() == 9
    assert merge.packing([5, 3, 2, 4], [0, 1, 0, 1]) == [(0, 0), (1, 0), (0, 5), (1, 3)]


def test_tie_split_evens_out_heavy_ties(spark):
    df = frame(spark, "equal")
    spec = SortSpec(["k"], ties=["id"])
    together = krs.sort(df, spec, at_sites("id", 4), page_rows=4)
    parted = krs.sort(df, spec, at_sites("id", 4), page_rows=4, tie_split=True)
    assert measure.balance_summary(together)["most"] == 4.0
    assert measure.balance_summary(parted)["most"] < 1.3


@pytest.mark.parametrize("kind", ["equal", "odd"])
def test_exact_cuts_that_part_ties_are_even(spark, kind):
    df = frame(spark, kind, 407)
    spec = SortSpec(["k"], ties=["id"], nulls_first=kind != "odd")
    for ranges in (1, 300, 12):
        plan = krs.sort(df, spec, at_sites("id", 5), ranges, sample="exact", tie_split=True)
        sizes = [r["n_rows"] for r in measure.balance(plan).orderBy("range_id").collect()]
        assert sizes == [407 // ranges + (i < 407 % ranges) for i in range(ranges)]
    order = [r["id"] for r in plan.result().orderBy("pos").collect()]
    assert order == [r["id"] for r in krs.sort(df, spec, at_sites("id", 5)).result().orderBy("pos").collect()]


@pytest.mark.parametrize("n", [0, 5, 100])
def test_skew_merge_balance_on_equal_prices(spark, tmp_path, n):
    import duckdb

    from keyroute.oracle import SQL
    from keyroute.queries import QUERIES

    path = f"{tmp_path}/orders.parquet"
    rows = [(i, None if i % 11 == 0 else float(i % 3)) for i in range(n)]
    spark.createDataFrame(rows, "o_orderkey long, o_totalprice double").coalesce(1).write.parquet(path)
    got = QUERIES["skew_merge_balance"](spark, str(tmp_path)).collect()
    c = duckdb.connect()
    c.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{path}/*.parquet')")
    assert sorted(map(tuple, got)) == sorted(c.execute(SQL["skew_merge_balance"]).fetchall())


def test_staggering_helps_sites_in_step(spark, small):
    spec = SortSpec(["ts"], ties=["event_id"], columns=["event_id"])
    most = {}
    for sample in ("page", "staggered"):
        plan = krs.sort(tables.table(spark, small, "events"), spec, at_sites("event_id"), page_rows=16, sample=sample)
        most[sample] = measure.balance_summary(plan)["most"]
    assert most["staggered"] < most["page"]


def test_edge_cases(spark):
    spec = SortSpec(["k"], ties=["id"])
    nothing = krs.sort(frame(spark, "uniform").where("false"), spec, at_sites("id", 3))
    assert nothing.result().collect() == [] and nothing.result().columns == ["pos", "range_id", "site", "id", "k"]
    one_site = krs.sort(frame(spark, "uniform", 20), spec, SiteSpec(3, expr=F.lit(0)), page_rows=2)
    assert one_site.result().count() == 20
    few = krs.sort(frame(spark, "uniform", 2), spec, at_sites("id", 5))
    assert few.result().count() == 2
    with pytest.raises(TypeError):
        krs.sort(spark.sql("SELECT 1 AS id, map('a', 1) AS m"), SortSpec(["m"]), at_sites("id", 2)).result()


def test_lookup_by_tree_search_and_count_agree(spark):
    df = frame(spark, "uniform", 2000).withColumn("n", (F.col("k") * 1000).cast("long")).withColumn("n", F.when(F.col("id") % 50 == 0, None).otherwise(F.col("n")))
    for nulls_first in (True, False):
        spec = SortSpec(["n"], nulls_first=nulls_first)
        keyed = spec.select(df).withColumn("weight", F.lit(1))
        b = bounds.equi_depth(keyed.where("n is not null"), spec, 300)
        assert routing.searchable(b)
        assert keyed.where((bounds.tree(b) != bounds.counted(b)) | (routing.search(b) != bounds.counted(b))).count() == 0


@pytest.mark.parametrize("up,first", [(True, True), (False, False), (True, False)])
def test_lookup_of_many_cuts_of_any_keys(spark, up, first):
    df = frame(spark, "uniform", 3000).select("id", F.concat(F.lit("k"), F.format_number("k", 3)).alias("a"), F.when(F.col("id") % 7 > 0, F.timestamp_seconds(F.col("id") % 400)).alias("b"))
    spec = SortSpec(["b", "a"], ascending=up, nulls_first=first)
    keyed = spec.select(df).withColumn("weight", F.lit(1))
    b = bounds.equi_depth(keyed, spec, 400)
    assert len(b.cuts) > routing.TREE_CUTS and not routing.searchable(b)
    few = bounds.Boundaries(b.cuts[::40], b.schema, spec)
    assert keyed.where(bounds.search(few) != bounds.counted(few)).count() == 0
    ranked = keyed.withColumn("r", routing.range_of(b)).orderBy(*spec.order()).select("r").collect()
    assert [r["r"] for r in ranked] == sorted(r["r"] for r in ranked) and {r["r"] for r in ranked} == set(range(400))


def test_groups_combine_before_they_are_cut(spark, small):
    from keyroute.operators import relational as rel

    rows = tables.table(spark, small, "lineitem")
    got = rel.sorted_group(rows, ["l_quantity"], [F.count("*").alias("n")], 5)
    parts = got.select("l_quantity", "n", F.spark_partition_id().alias("p")).collect()
    assert [r["l_quantity"] for r in sorted(parts, key=lambda r: r["p"])] == sorted(r["l_quantity"] for r in parts)
    assert sum(r["n"] for r in parts) == 6000 and len(parts) == 50
    assert rel.sorted_distinct(rows, ["l_quantity"], 3).count() == 50
    assert bounds.bounded_sample(rows.select("l_quantity"), 1).count() < 1500


@pytest.mark.parametrize("how", ["inner", "left", "left_outer", "right", "rightouter", "full", "outer", "left_semi", "anti"])
def test_a_broadcast_join_is_whole_whichever_side_is_large(spark, monkeypatch, how):
    from keyroute.operators import relational as rel

    a = spark.createDataFrame([(i, i % 7) for i in range(0, 60, 2)] + [(None, 1)], "x long, y int")
    b = spark.createDataFrame([(i % 45, i) for i in range(0, 300, 3)] + [(None, 2)], "z long, w int")

    def rows(df):
        return sorted(map(repr, df.collect()))

    def side(df):
        return next((s for s in ("BuildRight", "BuildLeft") if s in df._jdf.queryExecution().executedPlan().toString()), None)

    want = rows(a.join(b, a["x"] == b["z"], how))
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for most, inner in ((1000, "BuildRight"), (50, "BuildLeft"), (5, None)):  # both sides fit, the left one, none
            monkeypatch.setattr(rel, "BROADCAST_ROWS", most)
            got = rel.join(a, b, a["x"] == b["z"], how, "broadcast")
            assert got.columns == a.join(b, a["x"] == b["z"], how).columns and rows(got) == want, most
            assert how != "inner" or side(got) == inner
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)


def test_a_theta_join_of_large_sides_is_whole(spark, monkeypatch):
    from keyroute.operators import relational as rel

    a, b = spark.range(40).withColumnRenamed("id", "x"), spark.range(30).withColumnRenamed("id", "z")
    for most in (50, 35, 5):
        monkeypatch.setattr(rel, "BROADCAST_ROWS", most)
        assert rel.theta_join(a, b, a["x"] > b["z"]).count() == rel.theta_join(b, a, a["x"] > b["z"]).count() == 435 + 300


def test_owner_packing():
    counts = [50, 10, 10, 10, 10, 10]
    assert bounds.owners(counts, 2) == [0, 1, 0, 1, 0, 1]
    packed = bounds.owners(counts, 2, "lpt")
    assert sorted(sum(c for c, o in zip(counts, packed, strict=True) if o == k) for k in (0, 1)) == [50, 50]


def test_host_and_slices(spark, small):
    plan = orders_plan(spark, small)
    want = [tuple(r) for r in plan.result().orderBy("pos").select("o_orderkey", "o_totalprice").collect()]
    assert [tuple(r) for r in plan.iter_host(200)] == want[:200]
    assert [r["o_orderkey"] for r in plan.head(7).orderBy("pos").collect()] == [k for k, _ in want[:7]]
    assert [r["o_orderkey"] for r in plan.slice(700, 745).orderBy("pos").collect()] == [k for k, _ in want[699:745]]
    assert plan.quantile_at(0.5).first()["o_orderkey"] == want[749][0]
    assert plan.slice(10_000, 10_010).count() == 0


def test_host_streams_have_no_bound_of_their_own(spark, small, monkeypatch):
    plan = orders_plan(spark, small).run_phases()
    asked, kind = [], type(plan.runs)
    limit = kind.limit
    monkeypatch.setattr(kind, "limit", lambda df, n: asked.append(n) or limit(df, n))
    assert sum(1 for _ in plan.iter_host()) == 1500
    ordered = plan.result()
    assert [r["pos"] for r in baselines.drain(ordered)] == list(range(1, 1501))
    assert asked == []
    assert sum(1 for _ in plan.iter_host(9)) == sum(1 for _ in baselines.drain(ordered, 9)) == 9
    assert asked == [9]


def test_host_streams_in_small_chunks(spark, small, monkeypatch):
    plan = orders_plan(spark, small).run_phases()
    want = [r["o_orderkey"] for r in plan.result().orderBy("pos").collect()]
    for chunk in (25, 125, 4096):  # sites hold 125 rows each
        stream = gather.in_order(plan.runs.where("site = 3").select("local_rank", "o_orderkey"), "local_rank", chunk=chunk)
        assert [r["local_rank"] for r in stream] == list(range(125))
    assert [r["o_orderkey"] for r in plan.iter_host()] == want


NAMES = ["Pos", "site", "RANGE_ID", "local_rank", "_k0", "_part", "weight"]


@pytest.mark.parametrize("f", [lambda *a: krs.sort(*a).result(), rrs.sort, baselines.single_sorter, baselines.single_merger, baselines.merge_tree, baselines.range_exchange, baselines.native])
def test_users_names_are_kept(spark, f):
    df = frame(spark, "uniform", 60).select("id", "k", *[(F.col("id") * (i + 2)).alias(n) for i, n in enumerate(NAMES)])
    spec = SortSpec([F.col("Pos") * -1, "weight"], ties=["local_rank"], predicate=F.col("site") > 30)
    got = f(df, spec, SiteSpec(3, expr=F.pmod(F.col("_part"), F.lit(3))))
    assert [c for c in got.columns if c in df.columns] == df.columns
    (own,) = [c for c in got.columns if c.lower().startswith("pos") and c != "Pos"]
    rows = got.orderBy(own).collect()
    assert [r["id"] for r in rows] == list(range(59, 10, -1))
    assert all(r[n] == r["id"] * (i + 2) for r in rows for i, n in enumerate(NAMES))


def test_users_names_in_slices_streams_and_subphases(spark):
    df = frame(spark, "uniform", 60).select("id", *[(F.col("id") * (i + 2)).alias(n) for i, n in enumerate(NAMES)])
    plan = krs.sort(df, SortSpec(["site"], ties=["id"], columns=["id", "site", "POS"]), at_sites("id", 3))
    assert [r["site"] for r in plan.iter_host()] == [3 * i for i in range(60)]
    assert plan.between(30, 60).columns == ["id", "site", "Pos"]
    assert [r["id"] for r in plan.slice(11, 14).orderBy("site").collect()] == [10, 11, 12, 13]
    assert [r["Pos"] for part in pipeline.emit(plan, 2) for r in part.collect()] == [2 * i for i in range(60)]


def test_subphases_deliver_in_order(spark, small):
    plan = orders_plan(spark, small)
    want = [r["o_orderkey"] for r in plan.result().orderBy("pos").collect()]
    got = [r["o_orderkey"] for part in pipeline.emit(plan, 3) for r in part.collect()]
    assert got == want


def test_first_subphase_needs_its_own_ranges_only(spark, small, monkeypatch):
    plan = orders_plan(spark, small)
    merged, pull = [], merge.pull_sequence

    def watched(rows, *rest, **options):
        merged.append(sorted(r["range_id"] for r in rows.select("range_id").distinct().collect()))
        return pull(rows, *rest, **options)

    monkeypatch.setattr(merge, "pull_sequence", watched)
    parts = pipeline.emit(plan, 4)
    first = next(parts)
    rows = first.collect()
    assert merged[0] == [0, 1, 2] and all(r < 6 for m in merged for r in m)  # the next part merges meanwhile
    assert [r["pos"] for r in rows] == list(range(1, len(rows) + 1))
    assert "sequence" not in plan.__dict__
    parts.close()
    assert pipeline.slices(12, 5)[-1].stop == 12


def test_sinks(spark, small, tmp_path):
    plan = orders_plan(spark, small)
    sinks.write_ordered(plan.result(), f"{tmp_path}/ordered", plan.ranges)
    at = 0
    for r in range(plan.ranges):
        rows = [x["pos"] for x in spark.read.parquet(f"{tmp_path}/ordered/range_id={r}").collect()]
        assert rows == list(range(at + 1, at + 1 + len(rows)))
        at += len(rows)
    sinks.write_single(plan.head(5), f"{tmp_path}/one", max_rows=10)
    assert spark.read.option("header", "true").csv(f"{tmp_path}/one").count() == 5
    with pytest.raises(ValueError):
        sinks.write_single(plan.result(), f"{tmp_path}/two", max_rows=10)
    sinks.write_virtual(plan, f"{tmp_path}/virtual")
    assert tables.by_site(spark, f"{tmp_path}/virtual/runs", 3).count() == plan.runs.where("site = 3").count()


def test_plan_facts(spark, small):
    facts = orders_plan(spark, small).explain()
    assert facts == {"merge_exchanges": 1, "merge_reads_body": False, "gather_reads_keys": False}
    plan = orders_plan(spark, small)
    plan.register("o")
    assert spark.sql("SELECT count(*) FROM o_boundaries").first()[0] == 11
    assert {r["phase"]: r["n"] for r in measure.comparisons(plan).collect()} == {"range_check": 1500, "merge": 6000, "host": 0}


def test_heap_merge_counts_comparisons():
    merged, made = merge.heap_merge([[(1, "a"), (4, "a")], [(2, "b"), (3, "b")]])
    assert [x[0] for x in merged] == [1, 2, 3, 4] and 0 < made[0] <= 8


def test_planner():
    assert choose(Delivery("host", 64, 8, 12)) == "krs"
    assert choose(Delivery("virtual", 2500, 8, 12)) == "krs"
    assert choose(Delivery("files", 64, 8, 12)) == "rrs"


def test_placements(spark, small):
    from keyroute.operators import sites, skew
    from keyroute.workloads import LINE_TIES

    df = tables.table(spark, small, "lineitem")
    for z in (1, 4):
        placed = sites.assign(df, SiteSpec(12, mode="skewed", skew=z, order=LINE_TIES))
        n = {r["site"]: r["n_rows"] for r in skew.site_loads(placed).collect()}
        assert abs(n[0] / n[5] - z) < 0.02 and len(n) == 12
    moved = skew.redistribute(placed, 16, 12)
    after = [r["n_rows"] for r in skew.site_loads(moved).collect()]
    assert sum(after) == 6000 and max(after) - min(after) <= 3 * 16
    assert sorted(map(tuple, moved.select(*LINE_TIES).collect())) == sorted(map(tuple, df.select(*LINE_TIES).collect()))
    every = skew.redistribute(sites.assign(df, SiteSpec(12, expr=F.lit(0))), 16, 12)
    after = [r["n_rows"] for r in skew.site_loads(every).collect()]
    assert sum(after) == 6000 and len(after) == 12 and max(after) - min(after) <= 3 * 16
    assert skew.hand_over({0: 90, 1: 10, 2: 20}, {0: (1, 9)}) == [(5, 7, 1), (8, 9, 2)]
    assert sites.assign(df, SiteSpec(5)).agg(F.max("site")).first()[0] == 4
    assert sites.assign(df, SiteSpec(5, mode="natural")).agg(F.max("site")).first()[0] < 5


def test_measured_phases(spark, small):
    got = measure.run(orders_plan(spark, small))
    assert set(got) == {"local_sort", "synchronisation", "merge", "return"}
    assert got["merge"]["shuffle_rows"] >= 1500


def test_counters_are_those_of_a_phase_alone(spark):
    """Also when Spark drops stages meanwhile, as it holds a thousand of them."""

    def shuffles(jobs, steps=50):
        for _ in range(jobs):
            rows = spark.sparkContext._jsc.parallelize([1, 2], 1)
            for _ in range(steps):
                rows = rows.repartition(1)
            assert rows.count() == 2

    got = measure.measured(spark, {name: lambda: shuffles(12) for name in "abc"} | {"none": lambda: None})
    assert [got[name]["shuffle_rows"] for name in got] == [1200, 1200, 1200, 0]
    assert all(got[name]["shuffle_write_mb"] == pytest.approx(got["c"]["shuffle_write_mb"], rel=0.2) for name in "abc")
    with pytest.raises(ValueError, match="retainedStages"):
        measure.measured(spark, {"long": lambda: shuffles(24)})
