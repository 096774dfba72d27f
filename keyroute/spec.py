"""What a sort asks for: keys and their order, ties, filter and fields; and how a table lies on its sites."""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace
from functools import wraps

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SITE, RANK, RANGE, POS = "site", "local_rank", "range_id", "pos"
#: Names, in any case, that plans give to columns of their own.
OWN = re.compile(r"(site|local_rank|range_id|pos|pos_in_range|weight|tile|at|last|call|start|offset|batch_no|send_order|page_no|_k\d+|_part|_row|_start|_key\d+|_at)", re.IGNORECASE)


@dataclass(frozen=True)
class SortSpec:
    """keys: columns or expressions, most significant first. ties fix the order of equal keys within a site."""

    keys: Sequence[str | Column]
    ties: Sequence[str] = ()
    ascending: Sequence[bool] | bool = True
    nulls_first: Sequence[bool] | bool = True
    predicate: Column | None = None
    columns: Sequence[str] | None = None

    @property
    def names(self) -> list[str]:
        return [f"_k{i}" for i in range(len(self.keys))]

    def _flags(self, value: Sequence[bool] | bool) -> list[bool]:
        flags = [value] * len(self.keys) if isinstance(value, bool) else list(value)
        if len(flags) != len(self.keys):
            raise ValueError("one flag for each key, or one for all")
        return flags

    @property
    def directions(self) -> list[tuple[bool, bool]]:
        """(ascending, nulls first) of each key."""
        return list(zip(self._flags(self.ascending), self._flags(self.nulls_first), strict=True))

    def order(self) -> list[Column]:
        """Sort columns over the key columns of a run."""
        out = []
        for name, (up, first) in zip(self.names, self.directions, strict=True):
            c = F.col(name)
            out.append((c.asc_nulls_first() if first else c.asc_nulls_last()) if up else (c.desc_nulls_first() if first else c.desc_nulls_last()))
        return out

    def tie_order(self) -> list[Column]:
        return [F.col(t).asc_nulls_first() for t in self.ties]

    def select(self, df: DataFrame, *keep: str) -> DataFrame:
        """Filtered rows with key columns, the named columns to keep, ties and wanted fields."""
        if self.predicate is not None:
            df = df.where(self.predicate)
        fields = list(self.columns if self.columns is not None else [c for c in df.columns if c not in keep])
        extra = [t for t in self.ties if t not in fields]
        keys = [(F.col(k) if isinstance(k, str) else k).alias(n) for k, n in zip(self.keys, self.names, strict=True)]
        out = df.select(*keep, *keys, *fields, *extra)
        self.validate(out.schema)
        return out

    def fields(self, runs: DataFrame) -> list[str]:
        """The wanted fields of runs made by this spec."""
        return list(self.columns) if self.columns is not None else [c for c in runs.columns if c not in {SITE, RANK, RANGE, *self.names}]

    def validate(self, schema: T.StructType) -> None:
        for name in self.names:
            if not orderable(schema[name].dataType):
                raise TypeError(f"{schema[name].dataType.simpleString()} cannot be a sort key")


def orderable(kind: T.DataType) -> bool:
    if isinstance(kind, T.StructType):
        return all(orderable(f.dataType) for f in kind.fields)
    if isinstance(kind, T.ArrayType):
        return orderable(kind.elementType)
    return not isinstance(kind, (T.MapType, T.VariantType, T.CalendarIntervalType))


@dataclass(frozen=True)
class SiteSpec:
    """sites: how many; expr: a column with the site of a row, else rows are placed by mode. per_node: sites that share a machine."""

    sites: int
    expr: Column | None = None
    mode: str = "hash"
    per_node: int = 1
    skew: int = 1
    order: Sequence[str] = field(default_factory=tuple)


def quoted(name: str) -> Column:
    return F.col("`" + name.replace("`", "``") + "`")


def sheltered(df: DataFrame, spec: SortSpec, at: SiteSpec) -> tuple[DataFrame, SortSpec, SiteSpec, dict[str, str]]:
    """The request with the user's columns of a plan's own names under others, and these names by the user's.

    Keys, filter and site expression are evaluated before, so that they see the user's names.
    """
    names = {c: f"_user{i}" for i, c in enumerate(df.columns) if OWN.fullmatch(c)}
    if not names:
        return df, spec, at, {}
    by_case = {c.lower(): n for c, n in names.items()}

    def told(columns: Sequence[str]) -> list[str]:
        return [by_case.get(c.lower(), c) for c in columns]

    if spec.predicate is not None:
        df = df.where(spec.predicate)
    keys = [(quoted(k) if isinstance(k, str) else k).alias(f"_key{i}") for i, k in enumerate(spec.keys)]
    site = [] if at.expr is None else [at.expr.alias("_at")]
    fields = told(spec.columns if spec.columns is not None else df.columns)
    df = df.select(*[quoted(c).alias(names.get(c, c)) for c in df.columns], *keys, *site)
    spec = replace(spec, keys=[f"_key{i}" for i in range(len(keys))], ties=told(spec.ties), predicate=None, columns=fields)
    return df, spec, replace(at, expr=F.col("_at") if site else None, order=told(at.order)), names


def restored(df: DataFrame, names: dict[str, str]) -> DataFrame:
    """df with the user's names again; a plan's own column of such a name gets underscores behind its name."""
    if not names:
        return df
    users = {n: c for c, n in names.items()}
    taken = {users.get(c, c).lower() for c in df.columns if c in users or not OWN.fullmatch(c)}
    out = []
    for c in df.columns:
        name = users.get(c, c)
        while c not in users and OWN.fullmatch(c) and name.lower() in taken:
            name += "_"
        out.append(quoted(c).alias(name))
    return df.select(*out)


def keeps_names(sort: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """A sort of (df, spec, sites, ...) that leaves the user's columns of any name as they are."""

    @wraps(sort)
    def run(df: DataFrame, spec: SortSpec, at: SiteSpec, *rest, **options) -> DataFrame:
        df, spec, at, names = sheltered(df, spec, at)
        return restored(sort(df, spec, at, *rest, **options), names)

    return run
