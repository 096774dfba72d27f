"""Repeated windows of a fixed number of units (words or bytes), found exactly from sampled grams.

Each window of N units has a leader: the leftmost of its smallest K-unit grams. A leader depends on the
window's content alone, so equal windows have equal leaders at equal offsets, and a window whose leader
gram occurs once in the corpus is unique. Neighbouring windows with one leader form a block; about two
in N - K + 2 positions lead. Only a block's leader and fingerprint are shuffled:

* blocks of equal leader and fingerprint hold the same windows, all of them repeated;
* where a leader has several different blocks, one block of each kind is cut in parts by the distance to
  the leader, which are compared likewise; parts of several kinds give their single windows.

A window's fingerprint and a block's come from a second hash family, over all their units; with the
leader's hash from the first, two independent 64-bit hashes must agree.

A row's place is (kid, tie, start): kid the id with null last, tie a hash of the text. Rows of equal id
and text share places.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K

LAST_ID = (1 << 63) - 1


@dataclass(frozen=True)
class Unit:
    """Windows of n words (by_word) or n bytes; grams of k units."""

    n: int
    k: int
    by_word: bool
    step: int

    def of_slice(self, s: K.Slice) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """First unit of each text, prefix sums of both hash families, and each unit's first and end byte."""
        if self.by_word:
            w = K.words(s.data, s.offsets)
            return w.first, K.FIRST.prefix(K.word_hashes(s.data, w)), K.SECOND.prefix(K.word_hashes(s.data, w, K.SECOND)), w.start, w.end
        at = np.arange(len(s.data))
        return s.offsets, K.FIRST.prefix(K.FIRST.digits[s.data]), K.SECOND.prefix(K.SECOND.digits[s.data]), at, at + 1

    def blocks(self, s: K.Slice) -> list[np.ndarray]:
        """Text, first window, number of windows, leader hash and fingerprint of each block of a slice."""
        first, p1, p2, _, _ = self.of_slice(s)
        starts = np.flatnonzero(K.in_one_text(first, self.n))
        if not len(starts):
            return [np.zeros(0, np.int64)] * 5
        gram = K.FIRST.windows(p1, self.k)
        leader = K.leftmost_minimum(gram, self.n - self.k + 1)[starts]
        new = np.flatnonzero(np.concatenate([[True], (leader[1:] != leader[:-1]) | (starts[1:] != starts[:-1] + 1)]))
        count = np.diff(np.append(new, len(starts)))
        lo = starts[new]
        text = np.searchsorted(first, lo, "right") - 1
        return [text, lo - first[text], count, K.signed(gram[leader[new]]), K.signed(K.SECOND.span(p2, lo, lo + count - 1 + self.n))]


def places(docs: DataFrame) -> DataFrame:
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)).alias("kid"), F.hash("text").alias("tie"), F.coalesce("text", F.lit("")).alias("text"))


BLOCKS = "kid long, tie int, lo int, n int, h long, b long"


def blocks(rows: DataFrame, unit: Unit) -> DataFrame:
    """The blocks of all rows (kid, tie, text)."""

    def run(batches):
        for b in batches:
            for s in K.slices(b.column(2)):
                text, lo, count, h, f = unit.blocks(s)
                if len(text):
                    at = pa.array(text + s.lo)
                    yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(lo.astype(np.int32)), pa.array(count.astype(np.int32)), pa.array(h), pa.array(f)], names=["kid", "tie", "lo", "n", "h", "b"])

    return rows.mapInArrow(run, BLOCKS)


def packed(docs: DataFrame) -> DataFrame:
    """(doc_id, kid, tie, zip): texts as compressed bytes, which a shuffle by place moves twice."""

    def run(batches):
        squeeze = zstandard.ZstdCompressor(level=3).compress
        for b in batches:
            zips = pa.array([squeeze(s.text(i)) for s in K.slices(b.column(3)) for i in range(s.hi - s.lo)], pa.binary())
            yield pa.RecordBatch.from_arrays([*b.columns[:3], zips], names=["doc_id", "kid", "tie", "zip"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)).alias("kid"), F.hash("text").alias("tie"), "text")
    return rows.mapInArrow(run, "doc_id long, kid long, tie int, zip binary")


def unpack(raw: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(raw)


CONTEXTS = "kid long, tie int, lo int, n int, h long, body binary"


def contexts(docs: DataFrame, spots: DataFrame, unit: Unit) -> DataFrame:
    """The blocks spots (kid, tie, lo, n, h) with the bytes of their windows."""
    of_row = spots.groupBy("kid", "tie").agg(F.collect_list(F.struct("lo", "n", "h")).alias("spots"))  # bounded by the text

    def run(batches):
        for b in batches:
            out: list[list] = [[], [], [], [], [], []]
            for kid, tie, raw, spots in zip(*(c.to_pylist() for c in b.columns), strict=True):
                text = unpack(raw)
                data = np.frombuffer(text, np.uint8)
                if unit.by_word:
                    w = K.words(data, np.array([0, len(data)]))
                    start, end = w.start, w.end
                for s in {(s["lo"], s["n"], s["h"]) for s in spots}:  # rows that repeat id and text are one
                    i, j = s[0], s[0] + s[1] - 1 + unit.n
                    body = text[start[i] : end[j - 1]] if unit.by_word else text[i:j]
                    for x, v in zip(out, (kid, tie, *s, body), strict=True):
                        x.append(v)
            types = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, types, strict=True)], names=[c.split()[0] for c in CONTEXTS.split(", ")])

    rows = packed(docs).drop("doc_id").dropDuplicates(["kid", "tie"])
    return rows.join(of_row, ["kid", "tie"]).select("kid", "tie", "zip", "spots").mapInArrow(run, CONTEXTS)


PARTS = "kid long, tie int, context int, lo int, n int, h long, b long"


def parts(found: DataFrame, unit: Unit) -> DataFrame:
    """Contexts cut by the leader's distance, unit.step windows a part, as smaller blocks.

    A part's h is the fingerprint of what all windows of its distances share, whether or not the context
    has them all; so equal windows have equal h. Its b is that of its own windows.
    """

    def run(batches):
        for b in batches:
            for s in K.slices(b.column(5)):
                at = slice(s.lo, s.hi)
                first, p1, p2, _, _ = unit.of_slice(s)
                base = first[:-1]
                kid, tie, lo, n, h = (b.column(i).to_numpy()[at] for i in range(5))
                gram = K.FIRST.windows(p1, unit.k)
                reach = unit.n - unit.k + 1
                lead = np.fromiter((int(np.argmin(gram[x : x + reach])) for x in base), np.int64, len(base))
                low, high = (lead - n + 1) // unit.step, lead // unit.step
                m = high - low + 1
                own = np.repeat(np.arange(len(base)), m)
                c = np.repeat(low, m) + np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
                far = np.minimum(c * unit.step + unit.step - 1, lead[own])
                near = np.maximum(c * unit.step, lead[own] - n[own] + 1)
                begin, size = lead[own] - far, far - near + 1
                shared = base[own] + lead[own] - c * unit.step
                key = K.SECOND.span(p2, shared, shared - unit.step + 1 + unit.n)
                key = K.mix(key ^ K.mix(h[own].view(np.uint64) + c.astype(np.uint64)))
                kind = K.SECOND.span(p2, base[own] + begin, base[own] + begin + size - 1 + unit.n) + (near - c * unit.step).astype(np.uint64)
                yield pa.RecordBatch.from_arrays([pa.array(kid[own]), pa.array(tie[own]), pa.array(lo[own]), pa.array((lo[own] + begin).astype(np.int32)), pa.array(size.astype(np.int32)), pa.array(K.signed(key)), pa.array(K.signed(kind))], names=[x.split()[0] for x in PARTS.split(", ")])

    return found.mapInArrow(run, PARTS)


def windows(found: DataFrame, spots: DataFrame, unit: Unit) -> DataFrame:
    """The single windows (kid, tie, start, h, w) of parts spots (kid, tie, context, lo, n, h), with fingerprints w."""
    of_context = spots.groupBy("kid", "tie", "context").agg(F.collect_list(F.struct("lo", "n", "h")).alias("spots"))

    def run(batches):
        for b in batches:
            for s in K.slices(b.column(3)):
                first, _, p2, _, _ = unit.of_slice(s)
                lists = b.column(4).slice(s.lo, s.hi - s.lo)
                flat, per = lists.flatten(), np.diff(lists.offsets.to_numpy())
                lo, n, h = (flat.field(i).to_numpy() for i in range(3))
                own = np.repeat(np.arange(s.hi - s.lo), per)
                count = n.astype(np.int64)
                inner = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
                start, owner = np.repeat(lo.astype(np.int64), count) + inner, np.repeat(own, count)
                at = first[owner] + start - b.column(2).to_numpy()[s.lo : s.hi][owner]
                row = pa.array(owner + s.lo)
                yield pa.RecordBatch.from_arrays([b.column(0).take(row), b.column(1).take(row), pa.array(start.astype(np.int32)), pa.array(np.repeat(h, count)), pa.array(K.signed(K.SECOND.span(p2, at, at + unit.n)))], names=["kid", "tie", "start", "h", "w"])

    bodies = found.select("kid", "tie", F.col("lo").alias("context"), "body")
    return bodies.join(of_context, ["kid", "tie", "context"]).select("kid", "tie", "context", "body", "spots").mapInArrow(run, "kid long, tie int, start int, h long, w long")


def covered(spans: list[tuple[int, int]] | np.ndarray, n: int) -> np.ndarray:
    """Which of n units lie in one of the spans (first, end)."""
    edge = np.zeros(n + 1, np.int64)
    spans = np.asarray(spans, np.int64).reshape(-1, 2)
    np.add.at(edge, spans[:, 0], 1)
    np.add.at(edge, spans[:, 1], -1)
    return np.cumsum(edge)[:n] > 0


def with_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """doc_id, compressed text and the spans (first, end) of each row of docs; no row is lost."""
    lost = spans.groupBy("kid", "tie").agg(F.collect_list(F.struct("first", "end")).alias("spans"))
    return packed(docs).join(lost, ["kid", "tie"], "left").select("doc_id", "zip", "spans")
