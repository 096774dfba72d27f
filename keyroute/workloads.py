"""The experiments, on the given tables: each returns a small frame of results."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cost, measure, sim
from .operators import merge, routing, sites, skew
from .plans import baselines, krs, pipeline, rrs
from .sources.sinks import noop
from .sources.tables import literal, table
from .spec import RANGE, SITE, SiteSpec, SortSpec

LINE_TIES = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
SITES = 12


def price_spec() -> SortSpec:
    return SortSpec(["o_totalprice"], ties=["o_orderkey"], columns=["o_orderkey", "o_totalprice"])


def line_spec() -> SortSpec:
    return SortSpec(["l_extendedprice"], ties=LINE_TIES, columns=["l_extendedprice", *LINE_TIES])


def at_sites(key: str, n: int = SITES) -> SiteSpec:
    return SiteSpec(n, expr=F.pmod(F.col(key), F.lit(n)))


def orders_plan(spark: SparkSession, sf_dir: str, **options) -> krs.SortPlan:
    """orders by price, 12 sites, pages of 16 rows."""
    options = {"page_rows": 16, "sample": "page"} | options
    return krs.sort(table(spark, sf_dir, "orders"), price_spec(), at_sites("o_orderkey"), **options)


def prototype_input(spark: SparkSession, sf_dir: str, rows: int = 192_000, n_sites: int = SITES) -> DataFrame:
    """The first rows of lineitem in the order of its unique columns, dealt evenly to the sites."""
    from .plans.order import numbered

    first = numbered(table(spark, sf_dir, "lineitem"), [F.col(c) for c in LINE_TIES]).where(F.col("pos") <= rows)
    return first.withColumn(SITE, F.pmod(F.col("pos") - 1, F.lit(n_sites)).cast("int")).drop("pos")


def prototype(spark: SparkSession, sf_dir: str, rows: int = 192_000) -> dict[str, dict[str, float]]:
    """Wall time and Spark's counters of each phase of the prototype's sort."""
    df = prototype_input(spark, sf_dir, rows)
    plan = krs.sort(df.withColumnRenamed(SITE, "s"), line_spec(), SiteSpec(SITES, expr=F.col("s")))
    return measure.run(plan)


ALGORITHMS = {
    "krs": lambda df, spec, at: krs.sort(df, spec, at).result(),
    "rrs": rrs.sort,
    "base_a": baselines.single_sorter,
    "base_b": baselines.single_merger,
    "base_c": baselines.merge_tree,
    "base_d": baselines.range_exchange,
    "native": baselines.native,
}


def compare(spark: SparkSession, sf_dir: str, n_sites: int = 64, algorithms: tuple[str, ...] = tuple(ALGORITHMS)) -> DataFrame:
    """Wall seconds and shuffled bytes of each algorithm on lineitem."""
    rows, df = [], table(spark, sf_dir, "lineitem")
    for name in algorithms:
        got = measure.measured(spark, {name: lambda f=ALGORITHMS[name]: noop(f(df, line_spec(), at_sites("l_orderkey", n_sites)))})[name]
        rows.append((name, got["wall_s"], got["shuffle_write_mb"], got["cpu_s"], got["spill_mb"]))
    return spark.createDataFrame(rows, "algorithm string, wall_s double, shuffle_mb double, cpu_s double, spill_mb double")


def speedup(spark: SparkSession, sf_dir: str, n_sites: tuple[int, ...] = (1, 2, 4, 8, 16, 32, 64), wall: bool = False) -> DataFrame:
    """The model's speed-up over one site for 2**20 records and, if asked, wall seconds on lineitem."""
    model = cost.speedup(cost.MILLION, list(n_sites), cost.MODEL)
    rows = []
    for s in n_sites:
        began = time.perf_counter()
        if wall:
            noop(krs.sort(table(spark, sf_dir, "lineitem"), line_spec(), at_sites("l_orderkey", s), sample="exact").result())
        rows.append((s, round(model[s], 4), time.perf_counter() - began if wall else None))
    return spark.createDataFrame(rows, "sites int, model double, wall_s double")


def growth(spark: SparkSession, sf_dir: str, rows_per_site: int = 16_384, n_sites: tuple[int, ...] = (2, 4, 8, 16, 32, 64), wall: bool = False) -> DataFrame:
    """The model's response relative to two sites, with equal rows at each site."""
    model = cost.growth(rows_per_site, list(n_sites), cost.MODEL)
    rows = []
    for s in n_sites:
        began = time.perf_counter()
        if wall:
            noop(krs.sort(prototype_input(spark, sf_dir, rows_per_site * s, s).withColumnRenamed(SITE, "s"), line_spec(), SiteSpec(s, expr=F.col("s"))).result())
        rows.append((s, round(model[s], 4), time.perf_counter() - began if wall else None))
    return spark.createDataFrame(rows, "sites int, model double, wall_s double")


def skewed(spark: SparkSession, sf_dir: str, name: str, order: list[str], z: int, help_pages: int | None = None) -> DataFrame:
    """(site, n_rows) of a skewed placement, or after pages of help_pages rows were handed over."""
    placed = sites.assign(table(spark, sf_dir, name), SiteSpec(SITES, mode="skewed", skew=z, order=order))
    if help_pages:
        placed = skew.redistribute(placed, help_pages, SITES)
    return skew.site_loads(placed)


#: Keys of three sites, one letter for each record. Fixed values of the worked example.
EXAMPLE = {1: "ABGHHKLMNS", 2: "CDFFGMNPRSTW", 3: "ABCDEEJJKLPRTW"}


def worked_example(spark: SparkSession, edge: str = "high", **options) -> krs.SortPlan:
    """Three sites (0, 1, 2 here), pages of two records."""
    rows = [(s - 1, k, i) for s, run in EXAMPLE.items() for i, k in enumerate(run)]
    df = literal(spark, rows, "s int, key string, n int")
    return krs.sort(df, SortSpec(["key"], ties=["n"], columns=["key", "n"]), SiteSpec(3, expr=F.col("s")), page_rows=2, sample="page", edge=edge, **options)


def merge_wait(n_sites: tuple[int, ...] = (4, 16, 64, 128), n: int = 200, seed: int = 1) -> list[tuple[int, float]]:
    return [(s, sim.merge_wait(sim.random_order(s, n, seed), s, seed)) for s in n_sites]


def merge_wait_of_orders(spark: SparkSession, sf_dir: str, rows: int = 20_000, seed: int = 1) -> float:
    """The same on the pull sequence of orders: its first calls, as the simulation runs on the driver."""
    return sim.merge_wait(pull_orders(spark, sf_dir, rows), SITES, seed)


def measured_routing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows and bytes that Spark counted for the one all-to-all exchange of either routing, from short to long records."""
    rows = []
    for name, key, tie in (("orders", "o_totalprice", "o_orderkey"), ("documents", "n_chars", "doc_id"), ("pages", "page_id", "url")):
        plan = krs.sort(table(spark, sf_dir, name), SortSpec([key], ties=[tie]), at_sites(tie if tie != "url" else key))
        _ = plan.boundaries
        got = measure.measured(spark, {"krs": lambda p=plan: p.sequence, "rrs": lambda p=plan: noop(routing.route_records(p.runs, p.boundaries).repartitionById(p.ranges, RANGE))})
        rows += [(name, a, int(x["shuffle_rows"]), x["shuffle_write_mb"], x["wall_s"]) for a, x in got.items()]
    return spark.createDataFrame(rows, "name string, algorithm string, moved_rows long, shuffle_mb double, wall_s double")


def skew_lengths(spark: SparkSession, sf_dir: str, zs: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """(name, z, most, least): the fullest and the emptiest site by skew, for short, medium and long records."""
    out = None
    for name, key in (("events", "event_id"), ("orders", "o_orderkey"), ("documents", "doc_id"), ("pages", "page_id")):
        for z in zs:
            loads = skewed(spark, sf_dir, name, [key], z).agg(F.max("n_rows").alias("most"), F.min("n_rows").alias("least"))
            loads = loads.select(F.lit(name).alias("name"), F.lit(z).alias("z"), "most", "least")
            out = loads if out is None else out.unionByName(loads)
    return out


def skew_help_measured(spark: SparkSession, sf_dir: str, zs: tuple[int, ...] = (1, 2, 4, 8), page_rows: int = 16) -> DataFrame:
    """(name, record_bytes, z, alone, helped, model_alone, model_helped): rows of the fullest site in parts of the even
    share, without and with help, beside the model's degradation for records of that length."""
    rows = []
    for name, key in (("events", "event_id"), ("orders", "o_orderkey"), ("documents", "doc_id"), ("pages", "page_id")):
        df = table(spark, sf_dir, name)
        width = cost.measure_widths(df, [key])["record"]
        for z in zs:
            most = [skewed(spark, sf_dir, name, [key], z, pages).agg(F.max("n_rows") * SITES / F.sum("n_rows")).first()[0] for pages in (None, page_rows)]
            model = [cost.degradation(z, min(width, cost.MODEL.page), SITES, cost.MODEL, helped) for helped in (False, True)]
            rows.append((name, float(width), z, *map(float, most), *map(float, model)))
    return spark.createDataFrame(rows, "name string, record_bytes double, z int, alone double, helped double, model_alone double, model_helped double")


def owner_load(spark: SparkSession, sf_dir: str, batch_rows: int = 16) -> DataFrame:
    """(how, step, most, ratio): the fullest owner of each step, by the order of sending."""
    plan = orders_plan(spark, sf_dir)
    out = None
    for how in ("round_robin", "sequential"):
        loads = measure.step_load(plan, batch_rows, batch_rows * plan.ranges, how)
        rows = measure.peak_load(loads, plan.ranges).withColumn("how", F.lit(how))
        out = rows if out is None else out.unionByName(rows)
    return out


def widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes that either routing moves for each record, from short keys in short records to long ones."""
    from .plans.planner import Delivery, choose, moved_bytes

    rows = []
    for name, key in (("lineitem", "l_linenumber"), ("orders", "o_totalprice"), ("orders", "o_orderpriority"), ("documents", "n_chars"), ("pages", "url")):
        w = cost.measure_widths(table(spark, sf_dir, name), [key])
        for sink in ("host", "files"):
            d = Delivery(sink, w["record"], w["key"], SITES)
            rows.append((name, key, sink, w["record"], w["key"], moved_bytes("krs", d), moved_bytes("rrs", d), choose(d)))
    return spark.createDataFrame(rows, "name string, key string, sink string, record_bytes double, key_bytes double, krs_moves double, rrs_moves double, choice string")


def subphases(spark: SparkSession, sf_dir: str, v: int = 4) -> DataFrame:
    return pipeline.subphase_table(orders_plan(spark, sf_dir), v)


def pull_orders(spark: SparkSession, sf_dir: str, rows: int) -> list[int]:
    """The first calls of the pull sequence of orders as numbers of sites, for the waiting simulation."""
    plan = orders_plan(spark, sf_dir)
    return [r[SITE] for r in merge.concat(plan.sequence).where(F.col("pos") <= rows).orderBy("pos").select(SITE).toLocalIterator()]


