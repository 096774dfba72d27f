"""Substring dedup over a log-structured index of window fingerprints.

The index keeps immutable runs: tables of the distinct leader hashes (sync_blocks) of a batch of
documents, bucketed and sorted by hash. A new batch becomes a run too, and is merge-joined with the runs
before it, bucket by bucket: nothing that is stored is shuffled again (Spark sorts each bucket once more for the
join, as it trusts no order of files). When more than MAX_RUNS runs stand, they are compacted to one; a pass over
N_BATCHES batches reaches that. Leaders met again are verified on whole windows when all batches are in: blocks and
windows under them are compared by an independent fingerprint, and the first in order (doc_id, then place in the
text) stays. Runs hold no places, which would be some 36 bytes for each block of windows: see the README.

Defined results: null, empty and short texts have no window and stay whole; null ids count as largest;
rows of equal id and text are one document; further columns are not read; an empty table gives an empty
table.
"""

from __future__ import annotations

import hashlib
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import fresh_path, written
from .sync_blocks import BLOCKS, Unit, blocks, contexts, covered, parts, places, unpack, windows, with_spans

WORDS = Unit(n=20, k=5, by_word=True, step=4)
MAX_RUNS, N_BATCHES = 3, 5


class RunIndex:
    """Sorted runs of leader hashes, as bucketed tables under path. runs: names of an index to continue."""

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int | None = None, runs: list[str] | None = None):
        self.spark, self.path = spark, path or fresh_path(spark, "window-index")
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.runs: list[str] = list(runs or [])

    def _write(self, rows: DataFrame) -> str:
        name = f"run_{uuid.uuid4().hex}"
        rows.write.bucketBy(self.buckets, "h").sortBy("h").option("path", f"{self.path}/{name}").format("parquet").saveAsTable(name)
        return name

    def _table(self, name: str) -> DataFrame:
        return self.spark.table(name)

    def add(self, found: DataFrame) -> DataFrame:
        """Store the leaders (column h, with repeats) of a batch; those (h) seen before or twice in it."""
        distinct = found.groupBy("h").agg((F.count("*") > 1).alias("again"))
        new = self._write(distinct.repartition(self.buckets, "h"))
        table = self._table(new)
        repeated = table.where("again").select("h")
        for run in self.runs:
            repeated = repeated.union(table.hint("merge").join(self._table(run).select("h"), "h").select("h"))
        self.runs.append(new)
        return repeated

    def compact(self) -> None:
        """Replace all runs by one. Runs are never changed: readers of the old ones are not disturbed."""
        rows = self._table(self.runs[0])
        for run in self.runs[1:]:
            rows = rows.union(self._table(run))
        merged = self._write(rows.groupBy("h").agg(F.max("again").alias("again")).repartition(self.buckets, "h"))
        self.close()
        self.runs = [merged]

    def close(self) -> None:
        """Take the runs out of the catalog. They are external: their files stay for readers under way."""
        for run in self.runs:
            self.spark.sql(f"DROP TABLE {run}")
        self.runs = []


def batches_by_id(rows: DataFrame, n: int) -> list[DataFrame]:
    """rows in n batches of ascending kid."""
    cuts = sorted(set(rows.agg(F.percentile_approx("kid", [i / n for i in range(1, n)], 1000).alias("c")).first()["c"] or [])) if n > 1 else []
    edges = [None, *cuts, None]
    out = []
    for lo, hi in zip(edges, edges[1:], strict=False):
        part = rows if lo is None else rows.where(F.col("kid") > lo)
        out.append(part if hi is None else part.where(F.col("kid") <= hi))
    return out


def repeated_spans(docs: DataFrame, n_batches: int, unit: Unit = WORDS) -> DataFrame:
    """Spans (kid, tie, first, end) of units whose window starts earlier too, batch after batch."""
    spark, rows = docs.sparkSession, places(docs)
    index = RunIndex(spark)
    repeated = None
    for batch in batches_by_id(rows, n_batches):
        again = written(index.add(blocks(batch, unit)), "again")
        repeated = again if repeated is None else repeated.union(again)
        if len(index.runs) > MAX_RUNS:
            index.compact()
    repeated = written(repeated.distinct(), "repeated")  # so the next join may be split where a leader is common
    index.close()
    found = written(blocks(rows, unit).join(repeated, "h").select(*(c.split()[0] for c in BLOCKS.split(", "))), "blocks")
    later, kinds = _later(found, ["n"], unit)
    around = written(contexts(docs, _mixed(kinds).select("at.*", "n", "h"), unit), "contexts")
    smaller = written(parts(around, unit), "parts")
    later_parts, kinds = _later(smaller, ["n", "context"], unit)
    single = written(windows(around, _mixed(kinds).select("at.*", "n", "context", "h"), unit), "windows")
    spot = F.struct("kid", "tie", "start")
    first = written(single.groupBy("h", "w").agg(F.min(spot).alias("lo"), F.max(spot).alias("hi")).where("lo != hi").select("h", "w", "lo"), "first")
    others = single.join(first, ["h", "w"]).where(spot != F.col("lo")).select("kid", "tie", F.col("start").alias("first"), (F.col("start") + unit.n).alias("end"))
    return later.union(later_parts).union(others)


def _later(found: DataFrame, keep: list[str], unit: Unit) -> tuple[DataFrame, DataFrame]:
    """Spans of all blocks but the first of their kind, and the kinds with the place of the first."""
    place = F.struct("kid", "tie", "lo")
    kinds = written(found.groupBy("h", "b").agg(F.min(F.struct("kid", "tie", "lo", *keep)).alias("m")).select("h", "b", F.struct("m.kid", "m.tie", "m.lo").alias("at"), *[F.col(f"m.{k}").alias(k) for k in keep]), "kinds")
    later = found.join(kinds.select("h", "b", "at"), ["h", "b"]).where(place != F.col("at"))
    return later.select("kid", "tie", F.col("lo").alias("first"), (F.col("lo") + F.col("n") - 1 + unit.n).alias("end")), kinds


def _mixed(kinds: DataFrame) -> DataFrame:
    """The kinds of leaders that have several."""
    several = written(kinds.groupBy("h").agg(F.count("*").alias("kinds")).where("kinds > 1").select("h"), "mixed")
    return kinds.join(several, "h")


def _cut_words(batches):
    for b in batches:
        n_words, n_removed, sha = [], [], []
        for raw, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            w = unpack(raw).split()
            gone = covered([(s["first"], s["end"]) for s in spans], len(w)) if spans else np.zeros(len(w), bool)
            left = [x for x, g in zip(w, gone.tolist(), strict=True) if not g] if spans else w
            n_words.append(len(w))
            n_removed.append(len(w) - len(left))
            sha.append(hashlib.sha256(b" ".join(left)).hexdigest())
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])


def report(docs: DataFrame, n_batches: int = N_BATCHES) -> DataFrame:
    return written(with_spans(docs, repeated_spans(docs, n_batches)).mapInArrow(_cut_words, "doc_id long, n_words long, n_removed long, kept_sha256 string"), "report")


def deduplicate(docs: DataFrame, n_batches: int = N_BATCHES) -> DataFrame:
    """doc_id and the kept words, joined by one space, of each row of docs."""

    def cut(batches):
        for b in batches:
            texts = []
            for raw, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                w = unpack(raw).split()
                gone = covered([(s["first"], s["end"]) for s in spans or []], len(w)).tolist()
                texts.append(b" ".join([x for x, g in zip(w, gone, strict=True) if not g]).decode())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return with_spans(docs, repeated_spans(docs, n_batches)).mapInArrow(cut, "doc_id long, text string")
