"""Suffix-array dedup by a depth-limited radix sort from the most significant digit.

Suffixes are ordered only to DEPTH bytes; groups that are still equal there are exactly the repeated
windows. Three passes refine the groups, and a suffix leaves as soon as its group holds it alone:

1. by the leading gram of the window (sync_blocks), at sampled suffixes that stand for all;
2. by the block of suffixes around it, to their full depth at once: equal blocks are finished;
3. where one gram leads different blocks, by part of such a block, and then suffix by suffix.

A digit of a pass is a fingerprint of its bytes rather than the bytes, so a pass moves 8 bytes for a
suffix whatever its width, and equality, not order, is what passes on.

Defined results: null and short texts have no window; repeated rows are windows that start elsewhere, so
both lose theirs; null ids are distinct from all others and sort last; further columns are not read; an
empty table gives an empty table.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import written
from .sync_blocks import Unit, blocks, contexts, covered, parts, places, unpack, windows, with_spans

DEPTH = 200
BYTES = Unit(n=DEPTH, k=48, by_word=False, step=16)


def repeated_spans(docs: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """Spans (kid, tie, first, end) of bytes whose window also starts elsewhere."""
    rows = places(docs)
    grams = written(blocks(rows, unit).groupBy("h").agg(F.count("*").alias("times")).where("times > 1").select("h"), "grams")
    found = written(blocks(rows, unit).join(grams, "h"), "blocks")
    whole, kinds = _equal(found, ["n"], unit)
    around = written(contexts(docs, _mixed(kinds).select("at.*", "h"), unit), "contexts")
    smaller = written(parts(around, unit), "parts")
    whole_parts, kinds = _equal(smaller, ["n", "context"], unit)
    single = written(windows(around, _mixed(kinds).select("at.*", "h"), unit), "windows")
    again = written(single.groupBy("h", "w").agg(F.count("*").alias("times")).where("times > 1").select("h", "w"), "again")
    others = single.join(again, ["h", "w"]).select("kid", "tie", F.col("start").alias("first"), (F.col("start") + unit.n).alias("end"))
    return whole.union(whole_parts).union(others)


def _equal(found: DataFrame, keep: list[str], unit: Unit) -> tuple[DataFrame, DataFrame]:
    """Spans of all blocks that have an equal, and one place of each kind of block."""
    kinds = written(found.groupBy("h", "b").agg(F.count("*").alias("times"), F.min(F.struct("kid", "tie", "lo", *keep)).alias("at")), "kinds")
    whole = found.join(kinds.where("times > 1").select("h", "b"), ["h", "b"])
    return whole.select("kid", "tie", F.col("lo").alias("first"), (F.col("lo") + F.col("n") - 1 + unit.n).alias("end")), kinds


def _mixed(kinds: DataFrame) -> DataFrame:
    """The kinds of grams that lead several."""
    several = written(kinds.groupBy("h").agg(F.count("*").alias("kinds")).where("kinds > 1").select("h"), "mixed")
    return kinds.join(several, "h")


def _cut_bytes(batches):
    for b in batches:
        out: list[list] = [[], [], [], []]
        for packed_text, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            raw = unpack(packed_text)
            if spans:
                data = np.frombuffer(raw, np.uint8)
                gone = covered([(s["first"], s["end"]) for s in spans], len(raw))
                runs = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
                left = data[~gone].tobytes()
            else:
                left, runs = raw, 0
            for x, v in zip(out, (len(raw), len(raw) - len(left), runs, hashlib.sha256(left).hexdigest()), strict=True):
                x.append(v)
        yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, pa.int64()) for x in out[:3]), pa.array(out[3], pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def report(docs: DataFrame) -> DataFrame:
    return written(with_spans(docs, repeated_spans(docs)).mapInArrow(_cut_bytes, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"), "report")


def deduplicate(docs: DataFrame) -> DataFrame:
    """doc_id and the remaining bytes (a cut may part a character) of each row of docs."""

    def cut(batches):
        for b in batches:
            left = []
            for raw, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                data = np.frombuffer(unpack(raw), np.uint8)
                left.append(data[~covered([(s["first"], s["end"]) for s in spans or []], len(data))].tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(left, pa.binary())], names=["doc_id", "kept"])

    return with_spans(docs, repeated_spans(docs)).mapInArrow(cut, "doc_id long, kept binary")
