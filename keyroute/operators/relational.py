"""Relational operators; those named sorted_, merge_ and global_ use range boundaries instead of hash partitions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.materialise import materialise
from ..spec import POS, RANGE, SortSpec
from . import boundaries as bounds
from . import routing

BROADCAST_ROWS = 1_000_000
#: Joins that each task can finish with the whole of that side and a part of the other.
RIGHT_SENT = ("inner", "cross", "left", "leftouter", "semi", "leftsemi", "anti", "leftanti")
LEFT_SENT = ("inner", "cross", "right", "rightouter")


def cuts_of(df: DataFrame, spec: SortSpec, ranges: int | None = None) -> bounds.Boundaries:
    """Boundaries from a sample of any frame's keys: all of them, or bounds.SAMPLES_A_RANGE for each range."""
    keys = spec.select(df).select(*spec.names)
    ranges = ranges or default_ranges(df)
    return bounds.equi_depth(bounds.bounded_sample(keys, ranges).withColumn("weight", F.lit(1)), spec, ranges)


def default_ranges(df: DataFrame) -> int:
    """As many as the session's shuffles have partitions."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def by_range(df: DataFrame, spec: SortSpec, b: bounds.Boundaries) -> DataFrame:
    """df in one partition for each range, with range_id. Equal keys share a range."""
    keyed = df.withColumns({n: (F.col(k) if isinstance(k, str) else k) for n, k in zip(spec.names, spec.keys, strict=True)})
    return keyed.withColumn(RANGE, routing.range_of(b)).drop(*spec.names).repartitionById(b.ranges, RANGE)


def sorted_distinct(df: DataFrame, keys: Sequence[str], ranges: int | None = None) -> DataFrame:
    """Distinct keys in range partitions, ordered within: one task holds each range, ranges in order."""
    return sorted_group(df, keys, [], ranges)


def sorted_group(df: DataFrame, keys: Sequence[str], aggs: Sequence[Column], ranges: int | None = None) -> DataFrame:
    """Groups in range partitions, ordered within.

    Rows are aggregated by key first, which combines them before the exchange, so a hot key is one row of each task;
    then the groups alone are cut in ranges, evenly by their number.
    """
    spec = SortSpec(list(keys))
    groups = materialise(df.groupBy(*keys).agg(*aggs) if aggs else df.select(*keys).distinct(), "groups")
    return by_range(groups, spec, cuts_of(groups, spec, ranges)).drop(RANGE).sortWithinPartitions(*[F.col(k).asc_nulls_first() for k in keys])


def merge_join(a: DataFrame, b: DataFrame, left: str, right: str, how: str = "inner", ranges: int | None = None) -> DataFrame:
    """Sort-merge join of two frames dealt by one boundary table, taken from a's keys."""
    spec = SortSpec([left])
    cuts = cuts_of(a, spec, ranges)
    ra = by_range(a, spec, cuts).withColumnRenamed(RANGE, "_ra")
    rb = by_range(b, SortSpec([right]), bounds.Boundaries(cuts.cuts, cuts.schema, cuts.spec)).withColumnRenamed(RANGE, "_rb")
    return ra.join(rb.hint("merge"), (ra["_ra"] == rb["_rb"]) & (ra[left] == rb[right]), how).drop("_ra", "_rb")


def join(a: DataFrame, b: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """strategy: broadcast, shuffle_hash, merge, or Spark's choice.

    broadcast: of the sides that this kind of join lets each task hold whole, the right one or else the left one, if it
    has BROADCAST_ROWS rows at most. Where neither can be sent, Spark chooses; rows are the same in any case.
    """
    if strategy == "broadcast":
        kind = how.lower().replace("_", "")
        if kind in RIGHT_SENT and _fits(b):
            return a.join(F.broadcast(b), on, how)
        if kind in LEFT_SENT and _fits(a):
            return F.broadcast(a).join(b, on, how)
        return a.join(b, on, how)
    return a.join(b.hint(strategy) if strategy else b, on, how)


def _fits(df: DataFrame) -> bool:
    return df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS


def theta_join(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition, for small sides: one of them is broadcast behind join()'s check."""
    return join(a, b, condition, "inner", "broadcast")


def range_join(points: DataFrame, at: str, spans: DataFrame, low: str, high: str, width: int, extra: Sequence[tuple[str, str]] = ()) -> DataFrame:
    """low <= at < high by equal buckets of the given width (in the columns' unit), then the exact test.

    extra: pairs of columns that must be equal too. A span is in each bucket it touches.
    """
    p = points.withColumn("_bucket", F.floor(F.col(at) / width))
    s = spans.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    on = (p["_bucket"] == s["_bucket"]) & (p[at] >= s[low]) & (p[at] < s[high])
    for x, y in extra:
        on = on & (p[x] == s[y])
    return p.join(s, on).drop(p["_bucket"]).drop(s["_bucket"])


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str, out: str) -> DataFrame:
    """Each left row with the right value of the latest time not after its own, within equal by."""
    l = left.withColumns({"_side": F.lit(1), "_v": F.lit(None).cast(right.schema[value].dataType)})
    r = right.select(by, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    rows = l.unionByName(r, allowMissingColumns=True)
    upto = Window.partitionBy(by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.withColumn(out, F.last("_v", ignorenulls=True).over(upto)).where("_side = 1").drop("_side", "_v")


def group(df: DataFrame, keys: Sequence[str], aggs: Sequence[Column], having: Column | None = None) -> DataFrame:
    out = df.groupBy(*keys).agg(*aggs)
    return out if having is None else out.where(having)


def cube(df: DataFrame, keys: Sequence[str], aggs: Sequence[Column]) -> DataFrame:
    return df.cube(*keys).agg(*aggs)


def rollup(df: DataFrame, keys: Sequence[str], aggs: Sequence[Column]) -> DataFrame:
    return df.rollup(*keys).agg(*aggs)


def grouping_sets(df: DataFrame, sets: Sequence[Sequence[str]], keys: Sequence[str], aggs: Sequence[Column]) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *keys).agg(*aggs)


def pivot(df: DataFrame, keys: Sequence[str], column: str, values: Sequence, agg: Column) -> DataFrame:
    return df.groupBy(*keys).pivot(column, list(values)).agg(agg)


def unpivot(df: DataFrame, ids: Sequence[str], values: Sequence[str], name: str, value: str) -> DataFrame:
    return df.unpivot(list(ids), list(values), name, value)


def rank(df: DataFrame, by: Sequence[str], order: Sequence[Column], **functions: Column) -> DataFrame:
    """Ranking and analytic functions over one window: out=function."""
    w = Window.partitionBy(*by).orderBy(*order)
    return df.select("*", *[f.over(w).alias(n) for n, f in functions.items()])


def frame(df: DataFrame, by: Sequence[str], order: Sequence[Column], begin: int, end: int, kind: str = "rows", **functions: Column) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    w = w.rowsBetween(begin, end) if kind == "rows" else w.rangeBetween(begin, end)
    return df.select("*", *[f.over(w).alias(n) for n, f in functions.items()])


def global_row_number(df: DataFrame, order: Sequence[Column]) -> DataFrame:
    from ..plans.order import numbered

    return numbered(df, order)


def global_running_sum(df: DataFrame, order: Sequence[Column], column: str, out: str, chunk: int = 4096) -> DataFrame:
    """Running sum in a global order: sums within chunks of positions, and sums of chunks before them."""
    placed = global_row_number(df, order).withColumn("_chunk", F.floor((F.col(POS) - 1) / chunk))
    sums = placed.groupBy("_chunk").agg(F.sum(column).alias("_s"))
    top = sums.withColumn("_block", F.floor(F.col("_chunk") / chunk))
    blocks = top.groupBy("_block").agg(F.sum("_s").alias("_t"))
    outer = blocks.select("_block", F.sum("_t").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)).alias("_far"))
    inner = F.sum("_s").over(Window.partitionBy("_block").orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1))
    kind = sums.schema["_s"].dataType
    zero = F.lit(0).cast(kind)
    starts = top.withColumn("_near", inner).join(F.broadcast(outer), "_block").select("_chunk", (F.coalesce("_near", zero) + F.coalesce("_far", zero)).alias("_start"))
    within = F.sum(column).over(Window.partitionBy("_chunk").orderBy(POS).rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return placed.withColumn("_in", within).join(starts, "_chunk").withColumn(out, F.col("_start") + F.coalesce("_in", zero)).drop("_chunk", "_in", "_start")


def topk_by(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark cuts groups within tasks before the exchange."""
    return df.withColumn("rn", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rn") <= k)


def setop(a: DataFrame, b: DataFrame, op: str) -> DataFrame:
    return {
        "union": lambda: a.unionByName(b).distinct(),
        "union_all": lambda: a.unionByName(b),
        "intersect": lambda: a.intersect(b),
        "intersect_all": lambda: a.intersectAll(b),
        "except": lambda: a.subtract(b),
        "except_all": lambda: a.exceptAll(b),
    }[op]()
