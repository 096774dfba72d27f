"""The key-routed sort: sites keep their records, owners of key ranges see keys only."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..operators import boundaries as bounds
from ..operators import gather, merge, page_index, routing, runs, sampling, sites
from ..spec import POS, RANGE, RANK, SITE, SiteSpec, SortSpec, restored, sheltered

SAMPLES_A_SITE = 100  # of the automatic page size


@dataclass
class SortPlan:
    """One sort, phase by phase. Each phase is computed on first use; runs and sequence are written, so
    no phase sees a rank or position made anew."""

    source: DataFrame
    spec: SortSpec
    sites: SiteSpec
    ranges: int
    page_rows: int | None = None
    sample: str = "staggered"
    edge: str = "high"
    weighted: bool = False
    tie_split: bool = False
    use_key_file: bool = False
    carry_rank: bool = True
    owners: int | None = None  # fewer than ranges: each owner then merges several
    packing: str = "identity"  # which: in turn, or lpt, by their rows
    sampling_options: dict = field(default_factory=dict)
    names: dict[str, str] = field(default_factory=dict)  # of the user's columns that clash with a plan's own

    @cached_property
    def runs(self) -> DataFrame:
        return runs.local_sort(sites.assign(self.source, self.sites), self.spec, self.sites.sites)

    @cached_property
    def keys(self) -> DataFrame:
        """What the merge phase reads: a file of keys, or the runs' key columns."""
        return runs.key_file(self.runs, self.spec) if self.use_key_file else self.runs

    @cached_property
    def rows_a_page(self) -> int:
        """Given, or so large that a site gives about SAMPLES_A_SITE samples."""
        if self.page_rows:
            return self.page_rows
        most = self.runs.groupBy(SITE).agg(F.max(RANK).alias("m")).agg(F.max("m")).first()[0]
        return max(1, ((most or 0) + 1) // SAMPLES_A_SITE)

    @cached_property
    def index(self) -> DataFrame:
        return page_index.build(self.runs, self.spec, self.rows_a_page)

    @cached_property
    def samples(self) -> DataFrame:
        p, options = self.rows_a_page, self.sampling_options
        if self.sample == "page":
            return sampling.page_edges(self.index, self.spec, self.edge)
        if self.sample == "staggered":
            return sampling.staggered(self.runs, self.spec, p, self.sites.sites)
        return getattr(sampling, self.sample)(self.runs, self.spec, **options)

    @cached_property
    def boundaries(self) -> bounds.Boundaries:
        if self.sample == "exact":
            return bounds.exact(self.runs, self.spec, self.ranges, (SITE, RANK) if self.tie_split else ())
        if self.tie_split:
            rows = self.runs.where(F.pmod(F.col(RANK), F.lit(self.rows_a_page)) == self.rows_a_page - 1)
            return bounds.equi_depth(bounds.sample_rows(rows), self.spec, self.ranges, split=(SITE, RANK))
        return bounds.equi_depth(self.samples, self.spec, self.ranges, self.weighted)

    @cached_property
    def routed(self) -> DataFrame:
        return routing.route_keys(self.keys, self.spec, self.boundaries)

    @cached_property
    def eos(self) -> DataFrame:
        return routing.eos_counts(self.routed)

    @cached_property
    def sequence(self) -> DataFrame:
        if self.sites.sites == 1:  # nothing to synchronise or merge
            return self.runs.select(F.lit(0).alias(RANGE), (F.col(RANK) + 1).alias("pos_in_range"), F.col(SITE).cast("smallint").alias(SITE))
        packed = None
        if self.owners:
            n = {r[RANGE]: r["n"] for r in self.eos.groupBy(RANGE).agg(F.sum("n").alias("n")).collect()}  # a row for each range
            counts = [n.get(r, 0) for r in range(self.ranges)]
            packed = merge.packing(counts, bounds.owners(counts, self.owners, self.packing))
        return merge.pull_sequence(self.routed, self.spec, self.ranges, self.sites.sites, self.carry_rank, packed)

    def run_phases(self) -> SortPlan:
        """All phases in turn: records move only after every key has been merged."""
        _ = self.runs, self.boundaries, self.sequence
        return self

    def result(self) -> DataFrame:
        """(pos, range_id, site, fields): the ordered relation."""
        if self.sites.sites == 1:
            return restored(self.runs.select((F.col(RANK) + 1).alias(POS), F.lit(0).alias(RANGE), F.col(SITE), *self.spec.fields(self.runs)), self.names)
        return restored(gather.by_rank(self.run_phases().sequence, self.runs, self.spec), self.names)

    def iter_host(self, max_rows: int | None = None) -> Iterator[Row]:
        """Records in order on the driver: all, or the first max_rows if told."""
        plan = self.run_phases()
        return gather.host_streams(plan.sequence, restored(plan.runs.select(SITE, RANK, *self.spec.fields(plan.runs)), self.names), self.sites.sites, self.ranges, max_rows)

    @cached_property
    def starts(self) -> list[Row]:
        """(range_id, n, start) of each range, in order."""
        return merge.range_starts(self.sequence).orderBy(RANGE).collect()

    def slice(self, first: int, last: int) -> DataFrame:
        """Rows of positions first to last: only covering ranges of the sequence and ranks of the runs are read."""
        cover = [r[RANGE] for r in self.starts if r["start"] < last and r["start"] + r["n"] >= first]
        if not cover:
            return self.result().limit(0)
        offsets = self.eos.where(F.col(RANGE) < min(cover)).groupBy(SITE).agg(F.sum("n").alias("offset"))
        start = min(r["start"] for r in self.starts if r[RANGE] in cover)
        part = self.sequence.drop(RANK).where(F.col(RANGE).isin(cover))
        calls = gather.recover_rank(part).withColumn(POS, F.col(POS) + start).where(F.col(POS).between(first, last))
        calls = calls.join(F.broadcast(offsets.withColumn(SITE, F.col(SITE).cast(calls.schema[SITE].dataType))), SITE, "left").withColumn(RANK, F.col(RANK) + F.coalesce("offset", F.lit(0))).drop("offset")
        records = self.runs.select(F.col(SITE).cast(calls.schema[SITE].dataType).alias(SITE), RANK, *self.spec.fields(self.runs))
        return restored(calls.join(records, [SITE, RANK]).select(POS, RANGE, SITE, *self.spec.fields(self.runs)), self.names)

    def head(self, k: int) -> DataFrame:
        return self.slice(1, k)

    def quantile_at(self, q: float) -> DataFrame:
        """The row at the q-th part of the order."""
        n = sum(r["n"] for r in self.starts)
        at = max(1, -(-int(q * n * 1_000_000) // 1_000_000))
        return self.slice(at, at)

    def between(self, low, high) -> DataFrame:
        """Rows with low <= first key <= high; runs are filtered, which prunes row groups by their key statistics."""
        key = F.col(self.spec.names[0])
        return restored(self.runs.where((key >= low) & (key <= high)).select(*self.spec.fields(self.runs)), self.names)

    def register(self, prefix: str) -> None:
        """Views prefix_runs, prefix_samples, prefix_sequence, prefix_boundaries, prefix_balance, prefix_page_index."""
        from ..measure import balance

        spark = self.source.sparkSession
        views = {"runs": self.runs, "page_index": self.index, "samples": self.samples, "boundaries": self.boundaries.frame(spark), "sequence": self.sequence, "balance": balance(self)}
        for name, frame in views.items():
            frame.createOrReplaceTempView(f"{prefix}_{name}")

    def explain(self) -> dict[str, int | bool]:
        """Facts of the plans: exchanges of the merge, and whether its scan and the gather see only what they need."""
        routed = self.routed.repartitionById(self.ranges, RANGE)._jdf.queryExecution().executedPlan().toString()
        body = [c for c in self.runs.columns if c not in {SITE, RANK, *self.spec.names}]
        gathered = self.result()._jdf.queryExecution().executedPlan().toString()
        read = [x.split("ReadSchema: ")[1] for x in gathered.splitlines() if "ReadSchema: " in x]
        return {"merge_exchanges": routed.count("Exchange "), "merge_reads_body": any(f"{c}:" in routed.split("ReadSchema")[-1] for c in body), "gather_reads_keys": any(f"{k}:" in x for k in self.spec.names for x in read)}


def sort(df: DataFrame, spec: SortSpec, sites: SiteSpec, ranges: int | None = None, **options) -> SortPlan:
    df, spec, sites, names = sheltered(df, spec, sites)
    return SortPlan(df, spec, sites, ranges or sites.sites, names=names, **options)


def resume(runs_: DataFrame, spec: SortSpec, sites: SiteSpec, ranges: int, **options) -> SortPlan:
    """A plan over runs that are sorted and ranked already."""
    plan = SortPlan(runs_, spec, sites, ranges, **options)
    plan.runs = runs_  # takes the place of the cached property
    return plan
