"""Near duplicates by min-max hashing.

Under each of PERMUTATIONS keyed permutations of 64-bit shingle hashes both the smallest and the largest
value of a set are kept: each agrees between two sets with probability equal to their similarity, so one
evaluation gives two signature values. Bands of ROWS values make buckets. With 64 permutations, 32 bands
of 4 values miss a pair of similarity 0.85 with probability 6e-11, one of 0.8 with 5e-8.

Copies of a text are one node. In a bucket, nodes are compared with a pivot (the node that shares most
buckets with others), links are confirmed on the texts' full shingle sets, and pairs of one component
need no test. What pivots leave open is compared across components by what tells a node from its pivot
(see _across): an exact prefix index over differences, rarest shingles first, gives the pairs that can
still be linked. So no link is lost, and a group of near copies is not expanded into all pairs.

Defined results: a null text, or one without words, has an empty set, is linked with nothing and stays;
a null id is never the smallest; rows that repeat an id are judged by their texts; further columns of
any name pass through deduplicate(); an empty table gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .components import components
from .store import written

PERMUTATIONS, ROWS, PIVOT_ROUNDS = 64, 4, 2
#: A node whose set differs from its pivot's in more than FAR times its own size is compared by its whole set.
FAR = 1.5


@dataclass(frozen=True)
class Similarity:
    """Sets of distinct shingles of words; linked from percent of the union in common."""

    words: int = 5
    percent: int = 80


def shingles(text: bytes, k: int) -> set:
    w = text.lower().split()
    return set(zip(*(w[i:] for i in range(k)), strict=False)) if len(w) >= k else {tuple(w)} if w else set()


def _multipliers() -> np.ndarray:
    return np.random.default_rng(5).integers(1, 1 << 63, PERMUTATIONS, dtype=np.uint64) * K.U(2) + K.U(1)


def slice_shingles(s: K.Slice, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles of the texts of a slice, with repeats, and where each text's begin."""
    data = K.lower_ascii(s.data)
    w = K.words(data, s.offsets)
    prefix = K.FIRST.prefix(K.word_hashes(data, w))
    count = w.count
    size = np.where(count >= k, count - k + 1, np.minimum(count, 1))
    first = np.concatenate([[0], np.cumsum(size)])
    h = np.empty(int(first[-1]), np.uint64)
    long = np.repeat(count >= k, size)
    h[long] = K.FIRST.windows(prefix, k)[K.in_one_text(w.first, k)]
    short = (count > 0) & (count < k)
    h[first[:-1][short]] = K.FIRST.span(prefix, w.first[:-1][short], w.first[1:][short])
    return first, h


def slice_signatures(s: K.Slice, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Set sizes and bands (texts x bands) of the texts of a slice; texts without words have zeros."""
    first, h = slice_shingles(s, k)
    n_docs, size = len(s.offsets) - 1, np.diff(first)
    distinct = np.fromiter((len(np.unique(h[first[i] : first[i + 1]])) for i in range(n_docs)), np.int64, n_docs)
    filled = np.flatnonzero(size)
    bands = np.zeros((n_docs, 2 * PERMUTATIONS // ROWS), np.uint64)
    if len(filled):
        at, half = first[:-1][filled], PERMUTATIONS // ROWS
        for p, m in enumerate(_multipliers()):
            v = h * m
            v ^= v >> K.U(32)
            for side, extreme in enumerate((np.minimum, np.maximum)):
                band = p // ROWS + side * half
                bands[filled, band] = K.mix(bands[filled, band] * K.U(0x9E3779B97F4A7C15) + extreme.reduceat(v, at) + K.U(band + 1))
    return distinct, bands


def _sign(k: int):
    def run(batches):
        for b in batches:
            parts = [slice_signatures(s, k) for s in K.slices(b.column(2))]
            sizes = np.concatenate([np.zeros(0, np.int64), *(p[0] for p in parts)])
            bands = [K.signed(p[1]).reshape(-1) for p in parts]
            flat = np.concatenate([np.zeros(0, np.int64), *bands])
            width = 2 * PERMUTATIONS // ROWS
            kept = np.repeat(sizes > 0, width)
            offsets = np.concatenate([[0], np.cumsum(np.where(sizes > 0, width, 0))]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sizes), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat[kept]))], names=["id", "digest", "n_shingles", "bands"])

    return run


def _confirm(like: Similarity):
    def run(batches):
        known: dict[int, set] = {}

        def of(node: int, text: str) -> set:
            if node not in known:
                if len(known) > 256:
                    known.clear()
                known[node] = shingles(text.encode(), like.words)
            return known[node]

        for b in batches:
            a, c, ta, tc = (x.to_pylist() for x in b.columns)
            keep = []
            for i in range(len(a)):
                x, y = of(a[i], ta[i]), of(c[i], tc[i])
                common = len(x & y)
                keep.append(100 * common >= like.percent * (len(x) + len(y) - common))
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def digest(text: str = "text"):
    return F.unhex(F.substring(F.sha2(F.coalesce(F.col(text), F.lit("")), 256), 1, 32))


def classes(rows: DataFrame, like: Similarity) -> DataFrame:
    """(id, n_shingles, component) for each of rows (id long, text); component is the smallest id reachable."""
    keyed = rows.select("id", digest().alias("digest"), "text")
    signed = written(keyed.mapInArrow(_sign(like.words), "id long, digest binary, n_shingles long, bands array<long>"), "signatures")
    nodes = signed.where("n_shingles > 0").groupBy("digest").agg(F.min("id").alias("least"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands"))
    nodes = written(nodes.withColumn("node", F.monotonically_increasing_id()), "nodes")  # ids are final once written
    members = nodes.select("node", "n", F.explode("bands").alias("bucket"))
    shared = written(members.groupBy("bucket").agg(F.count("*").alias("size")).where("size > 1"), "shared")
    members = written(members.join(shared, "bucket"), "members")
    rank = members.groupBy("node").agg(F.sum("size").alias("rank"))
    members = written(members.join(rank, "node").select("bucket", "node", "n", "rank"), "members")

    links = tested = None
    open_members = members.withColumn("root", F.col("node"))
    for step in range(PIVOT_ROUNDS + 1):
        # written, so that the join with it has exchanges of its own, which Spark splits where a bucket is hot
        pivots = written(open_members.groupBy("bucket").agg(F.max(F.struct("rank", "node", "n", "root")).alias("p")), "pivots")
        if step < PIVOT_ROUNDS:
            pairs = open_members.join(pivots, "bucket").where("root != p.root").select(F.least("node", "p.node").alias("a"), F.greatest("node", "p.node").alias("b"), F.col("n").alias("na"), F.col("p.n").alias("nb"))
            pairs = pairs.where(F.lit(100) * F.least("na", "nb") >= F.lit(like.percent) * F.greatest("na", "nb")).select("a", "b").distinct()
            near = None
        else:
            near, pairs = _across(keyed, nodes, open_members, pivots, like)
        if tested is not None:
            pairs = pairs.join(tested, ["a", "b"], "left_anti")
        pairs = written(pairs, "pairs")
        found = _confirmed(keyed, nodes, pairs, like)
        found = written(found if near is None else found.union(near), "links")
        tested = pairs if tested is None else tested.union(pairs)
        links = found if links is None else links.union(found)
        roots = written(components(links), "roots")
        if step < PIVOT_ROUNDS:
            open_members = members.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
            mixed = written(open_members.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo != hi").select("bucket"), "mixed")
            open_members = written(open_members.join(mixed, "bucket"), "open")
            if open_members.isEmpty():
                break
    least = nodes.select("node", "digest", "least").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    lowest = least.groupBy("root").agg(F.min("least").alias("component"))
    named = least.join(lowest, "root").select("digest", "component")
    out = signed.select("id", "n_shingles", "digest").join(named, "digest", "left")
    return out.select("id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("id")).otherwise(F.col("component")).alias("component"))


def _texts(keyed: DataFrame, nodes: DataFrame, asked: DataFrame) -> DataFrame:
    """(node, text) of the asked nodes, written."""
    one = keyed.groupBy("digest").agg(F.first("text").alias("text"))  # combined before the shuffle
    return written(one.join(nodes.join(asked, "node").select("digest", "node"), "digest").select("node", "text"), "texts")


def _confirmed(keyed: DataFrame, nodes: DataFrame, pairs: DataFrame, like: Similarity) -> DataFrame:
    """Those of pairs whose texts' sets are similar enough."""
    texts = _texts(keyed, nodes, pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node"))).distinct())
    a, b = texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), texts.select(F.col("node").alias("b"), F.col("text").alias("tb"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", "ta", "tb").mapInArrow(_confirm(like), "a long, b long")


def _differences(like: Similarity):
    """For rows (p, np, node, n, root, pr, tp, t): the hashes in one of both sets only, if they are not too many, their
    number x, and whether node is linked with p."""

    def sets(s: K.Slice) -> list[np.ndarray]:
        first, h = slice_shingles(s, like.words)
        return [np.unique(h[i:j]) for i, j in zip(first[:-1], first[1:], strict=True)]

    def run(batches):
        pivots: dict[int, tuple[np.ndarray, bytes]] = {}
        for b in batches:
            ids, tp = b.column(0).to_pylist(), b.column(6)
            for s in K.slices(b.column(7)):
                xs, linked, flat = [], [], [np.zeros(0, np.uint64)]
                for i, own in enumerate(sets(s)):
                    p = ids[s.lo + i]
                    if p not in pivots:
                        if len(pivots) > 64:
                            pivots.clear()
                        (one,) = K.slices(tp.slice(s.lo + i, 1))
                        pivots[p] = sets(one)[0], one.text(0)
                    theirs, text = pivots[p]
                    other = np.setxor1d(own, theirs, assume_unique=True)
                    common = (len(own) + len(theirs) - len(other)) // 2
                    near = 100 * common >= like.percent * (len(own) + len(theirs) - common) and common > 0
                    if near:  # hashes say so; the words decide
                        x, y = shingles(s.text(i), like.words), shingles(text, like.words)
                        near = 100 * len(x & y) >= like.percent * len(x | y)
                    xs.append(len(other))
                    linked.append(near)
                    flat.append(other if len(other) <= FAR * len(own) else other[:0])
                cuts = pa.array(np.concatenate([[0], np.cumsum([len(f) for f in flat[1:]])]).astype(np.int32))
                hashes = pa.ListArray.from_arrays(cuts, pa.array(K.signed(np.concatenate(flat))))
                yield pa.RecordBatch.from_arrays([*b.slice(s.lo, s.hi - s.lo).columns[:6], pa.array(linked, pa.bool_()), pa.array(xs, pa.int64()), hashes], names=[c.split()[0] for c in DIFFERENCES.split(", ")])

    return run


DIFFERENCES = "p long, np long, node long, n long, root long, pr long, linked boolean, x long, hs array<long>"


def _across(keyed: DataFrame, nodes: DataFrame, members: DataFrame, pivots: DataFrame, like: Similarity) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) of members with their bucket's pivot, and the other pairs (a, b) of a bucket that may be linked.

    Let a node's difference be what lies in its set or its pivot's but not in both, and x its size. Sets of n and m
    shingles are linked if their differences, of x and y, share at least (x + y - (100 - u) / (100 + u) * (n + m)) / 2
    hashes, u the percentage. Two nodes linked with the pivot are of one component; for all other pairs that number is
    positive, so a pair must share a hash so early in a common order of hashes, rarest first, that enough can
    follow in both. Of a node linked with the pivot only about the rarer half of its difference can be the first
    shared; the pivot's own shingles, which many copies miss alike, come last and are not reached.

    Nodes far from their pivot are compared by their whole sets, as if with an empty pivot, numbered -1. A pair
    of which one node is too far for the pivot is there as a whole, since linked sets differ alike from any third.
    """
    u = like.percent
    texts = _texts(keyed, nodes, members.select("node").distinct())
    around = members.join(pivots, "bucket").where("node != p.node").select(F.col("p.node").alias("p"), F.col("p.n").alias("np"), "node", "n", "root", F.col("p.root").alias("pr")).distinct()
    around = around.join(texts.select(F.col("node").alias("p"), F.col("text").alias("tp")), "p").join(texts.select("node", F.col("text").alias("t")), "node")
    columns = [c.split()[0] for c in DIFFERENCES.split(", ")][:6]
    near = written(around.select(*columns, "tp", "t").mapInArrow(_differences(like), DIFFERENCES), "differences")
    share = (100 - u) / (100 + u)
    far = near.where(F.col("x") > F.lit((FAR - share) * u / 100 - share) * F.col("n")).select("node", "n", "root").distinct()
    far = far.select(F.lit(-1).cast("long").alias("p"), F.lit(0).cast("long").alias("np"), "node", "n", "root", F.lit(-1).cast("long").alias("pr"), F.lit("").alias("tp")).join(texts.select("node", F.col("text").alias("t")), "node")
    whole = far.select(*columns, "tp", "t").mapInArrow(_differences(like), DIFFERENCES)
    both = written(near.union(whole), "differences")

    each = both.select("p", "node", F.explode("hs").alias("h"))
    common = written(each.groupBy("p", "h").agg(F.count("*").alias("times")).where("times > 1"), "common")
    ordered = each.join(common, ["p", "h"]).groupBy("p", "node").agg(F.sort_array(F.collect_list(F.struct("times", "h"))).alias("hs"))  # bounded by the texts
    placed = both.drop("hs").join(ordered, ["p", "node"]).select("p", "np", "node", "n", F.when(F.col("linked"), F.col("pr")).otherwise(F.col("root")).alias("root"), "linked", "x", F.size("hs").alias("k"), F.posexplode("hs").alias("i", "e"))
    left = F.col("x") - (F.col("x") - F.col("k") + F.col("i"))  # hashes of the difference from this one on; those of no other come first
    placed = placed.select("p", "np", "node", "n", "root", "linked", "x", F.col("e.h").alias("h"), left.alias("rest"))
    enough, size = F.lit(2 * (100 + u)) * F.col("rest"), F.lit(100 + u) * F.col("x")
    placed = written(placed.where(enough >= size - F.lit(100 - u) * (F.col("n") + F.col("np"))), "placed")
    one = placed.where("not linked").select("p", "h", "node", "n", "root", "x", "rest")
    other = placed.where(enough >= size + F.lit(100 - u) * (F.col("np") - F.col("n"))).select("p", "h", *[F.col(c).alias(f"{c}_b") for c in ("node", "n", "root", "linked", "x", "rest")])
    fits = F.lit(2 * (100 + u)) * F.least("rest", "rest_b") >= F.lit(100 + u) * (F.col("x") + F.col("x_b")) - F.lit(100 - u) * (F.col("n") + F.col("n_b"))
    alike = F.lit(100) * F.least("n", "n_b") >= F.lit(u) * F.greatest("n", "n_b")
    pairs = one.join(other, ["p", "h"]).where((F.col("root") != F.col("root_b")) & (F.col("linked_b") | (F.col("node") < F.col("node_b"))) & alike & fits)
    return near.where("linked").select(F.least("p", "node").alias("a"), F.greatest("p", "node").alias("b")), pairs.select(F.least("node", "node_b").alias("a"), F.greatest("node", "node_b").alias("b")).distinct()


def near_duplicates(docs: DataFrame, like: Similarity) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for each row of docs."""
    found = classes(docs.select(F.col("doc_id").cast("long").alias("id"), "text"), like)
    return found.select(F.col("id").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"), F.col("id").eqNullSafe(F.col("component")).alias("kept"))


def deduplicate(docs: DataFrame, like: Similarity = Similarity()) -> DataFrame:
    """The rows of docs, one of each group: that of smallest doc_id."""
    row = "row"
    while row in {c.lower() for c in docs.columns}:
        row += "_"
    base = written(docs.withColumn(row, F.monotonically_increasing_id()), "rows")
    found = classes(base.select(F.col(row).alias("id"), "text"), like)
    first = found.join(base.select(F.col(row).alias("id"), "doc_id"), "id").groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "id")).alias("m"))
    return base.join(first.select(F.col("m.id").alias(row)), row, "left_semi").select(*docs.columns)
