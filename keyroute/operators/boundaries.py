"""Boundary tables: cuts between ranges of about equal numbers of rows.

A cut is the last sample of a group of samples; rows equal to it belong to its range. The driver holds
one row for each range, the only thing that passes through it.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..spec import SortSpec

MAX_SAMPLES = 2_000_000  # ordered in one task
SAMPLES_A_RANGE = 1_000


def bounded_sample(keys: DataFrame, ranges: int, seed: int = 1) -> DataFrame:
    """keys, or so many of them that each range has about SAMPLES_A_RANGE samples and all have MAX_SAMPLES at most."""
    wanted = min(SAMPLES_A_RANGE * ranges, MAX_SAMPLES // 2)
    n = keys.count()
    return keys if n <= wanted else keys.sample(fraction=wanted / n, seed=seed)


@dataclass(frozen=True)
class Boundaries:
    """Cuts in order; range r holds the keys behind cut r - 1 up to and with cut r."""

    cuts: tuple[Row, ...]
    schema: T.StructType
    spec: SortSpec
    split: tuple[str, ...] = ()  # further columns of a cut, where equal keys may be parted

    @property
    def ranges(self) -> int:
        return len(self.cuts) + 1

    def frame(self, spark) -> DataFrame:
        """(range_id, cut columns): one row for each cut."""
        fields = [T.StructField("range_id", T.IntegerType()), *self.schema.fields]
        return spark.createDataFrame([(i, *c) for i, c in enumerate(self.cuts)], T.StructType(fields))

    def before(self, i: int) -> Column:
        """Is cut i strictly before a row's key? Never null."""
        steps = [*zip(self.spec.names, self.spec.directions, strict=True), *((c, (True, True)) for c in self.split)]
        out: Column = F.lit(False)
        for name, (up, first) in reversed(steps):
            less, same = _compare(self.cuts[i][name], F.col(name), self.schema[name].dataType, up, first)
            out = less | (same & out)
        return out


def literal(value, kind: T.DataType) -> Column:
    """A constant of the exact type; times without zone are not sent through the session's zone."""
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"TIMESTAMP_NTZ'{value.isoformat(sep=' ')}'")
    return F.lit(value).cast(kind)


def _compare(cut, key: Column, kind: T.DataType, up: bool, nulls_first: bool) -> tuple[Column, Column]:
    """Is the cut before the key; is it equal. With nulls placed as told, and NaN above all numbers."""
    if cut is None:
        return (key.isNotNull() if nulls_first else F.lit(False)), key.isNull()
    value = literal(cut, kind)
    less = F.coalesce(key > value if up else key < value, F.lit(not nulls_first))
    return less, F.coalesce(key == value, F.lit(False))


def _collect(cuts: DataFrame, spec: SortSpec, split: Sequence[str] = ()) -> Boundaries:
    names = [*spec.names, *split]
    rows = cuts.select("tile", *names).orderBy("tile").select(*names)
    return Boundaries(tuple(rows.collect()), rows.schema, spec, tuple(split))


def equi_depth(samples: DataFrame, spec: SortSpec, ranges: int, weighted: bool = False, split: Sequence[str] = ()) -> Boundaries:
    """Cut ordered samples in groups of equal size (weighted: of equal weight). split: columns that part equal keys."""
    order = [*spec.order(), *(F.col(c).asc_nulls_first() for c in split)]
    everything = Window.orderBy(*order, F.col("weight"))
    if weighted:
        total = F.sum("weight").over(Window.partitionBy(F.lit(0)))
        below = F.sum("weight").over(everything.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("weight")
        tile = F.least(F.floor(below * ranges / total) + 1, F.lit(ranges)).cast("int")
    else:
        tile = F.ntile(ranges).over(everything)
    tiled = samples.withColumn("tile", tile).withColumn("at", F.row_number().over(everything))
    names = [*spec.names, *split]
    last = tiled.groupBy("tile").agg(F.max_by(F.struct(*names), "at").alias("k")).where(F.col("tile") < ranges)
    return _collect(last.select("tile", *[F.col(f"k.{n}").alias(n) for n in names]), spec, split)


def exact(runs: DataFrame, spec: SortSpec, ranges: int, split: Sequence[str] = ()) -> Boundaries:
    """Cuts after each ranges-th part of all keys, by one distributed sort of the keys.

    Equal keys stay together, so ranges are even but for them; with columns to split by, which make rows unique, sizes
    differ by one at most.
    """
    from ..plans.order import numbered

    names = [*spec.names, *split]
    placed = numbered(runs.select(*names), [*spec.order(), *(F.col(c).asc_nulls_first() for c in split)])
    n = placed.count()
    size, more = divmod(n, ranges)
    ends, at = {}, 0
    for tile in range(1, ranges):
        at += size + (tile <= more)
        ends[at] = tile
    if not n:
        return Boundaries((), T.StructType([runs.schema[k] for k in names]), spec, tuple(split))
    tiles = F.create_map(*[x for end, tile in ends.items() for x in (F.lit(end).cast("long"), F.lit(tile))]) if ends else None
    found = placed.where(F.col("pos").isin(list(ends))).withColumn("tile", tiles[F.col("pos")]) if ends else placed.limit(0).withColumn("tile", F.lit(0))
    return _collect(found, spec, split)


def owners(counts: Sequence[int], n: int, strategy: str = "identity") -> list[int]:
    """The owner of each range: itself, or the least loaded, largest ranges first (lpt)."""
    if strategy == "identity":
        return [r % n for r in range(len(counts))]
    load, out = [0] * n, [0] * len(counts)
    for r in sorted(range(len(counts)), key=lambda r: -counts[r]):
        o = min(range(n), key=lambda i: load[i])
        out[r], load[o] = o, load[o] + counts[r]
    return out


def sample_rows(runs: DataFrame) -> DataFrame:
    """Rows of runs as exact samples with their place, for cuts that part equal keys."""
    return runs.withColumn("weight", F.lit(1).cast("long"))


def search(b: Boundaries) -> Column:
    """The range of a row by binary search in a constant array of cuts: for any keys, directions, nulls and split.

    One step of generated size for each doubling of the ranges, where tree() has a branch for each cut.
    """
    if not b.cuts:
        return F.lit(0)
    names = [*b.spec.names, *b.split]
    cuts = F.array(*[F.struct(*[literal(c[n], b.schema[n].dataType).alias(n) if c[n] is not None else F.lit(None).cast(b.schema[n].dataType).alias(n) for n in names]) for c in b.cuts])

    def before(cut: Column) -> Column:
        out: Column = F.lit(False)
        for name, (up, first) in reversed([*zip(b.spec.names, b.spec.directions, strict=True), *((c, (True, True)) for c in b.split)]):
            c, key = cut[name], F.col(name)
            less = F.when(c.isNull(), key.isNotNull() if first else F.lit(False)).when(key.isNull(), F.lit(not first)).otherwise(key > c if up else key < c)
            out = less | (c.eqNullSafe(key) & out)
        return out

    def step(span: Column, _: Column) -> Column:
        mid = F.floor((span["lo"] + span["hi"]) / 2).cast("int")
        behind = before(F.get(cuts, mid))
        done = span["lo"] >= span["hi"]
        lo = F.when(done | ~behind, span["lo"]).otherwise(mid + 1)
        hi = F.when(done | behind, span["hi"]).otherwise(mid)
        return F.struct(lo.alias("lo"), hi.alias("hi"))

    steps = F.sequence(F.lit(1), F.lit(len(b.cuts).bit_length() + 1))
    return F.aggregate(steps, F.struct(F.lit(0).alias("lo"), F.lit(len(b.cuts)).alias("hi")), step)["lo"]


def tree(b: Boundaries, lo: int = 0, hi: int | None = None) -> Column:
    """The range of a row by a balanced tree of comparisons: generated code, log2(ranges) steps a row."""
    hi = len(b.cuts) if hi is None else hi
    if lo == hi:
        return F.lit(lo)
    mid = (lo + hi) // 2
    return F.when(b.before(mid), tree(b, mid + 1, hi)).otherwise(tree(b, lo, mid))


def counted(b: Boundaries) -> Column:
    """The range of a row as the number of cuts before it; for checking tree()."""
    return reduce(lambda a, c: a + c, (b.before(i).cast("int") for i in range(len(b.cuts))), F.lit(0))
