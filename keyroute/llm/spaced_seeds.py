"""Benchmark decontamination by spaced seeds, in DataFrame functions only.

A seed is a hash of the tokens at the marked places of a fixed mask; places between do not count, so a
passage with replaced tokens still shares seeds. Seeds of all benchmark positions are joined with the
seeds of every position of every text. Each hit fixes an alignment; it is verified on the words
themselves: of some LEAST_TOKENS aligned tokens around the hit (all, for a shorter item) at most one in
ONE_IN_WRONG is replaced.

A token is a run of characters other than space, control white space and ASCII punctuation, in lower
case. A benchmark item with fewer tokens than the shortest mask spans
(8) is no evidence of a leak and is not sought.

Defined results: a null or empty text has no tokens and is clean; repeated rows are judged alike; null
benchmark texts are skipped, null item ids are kept as ids; further columns of any name pass through;
an empty benchmark or table gives clean or no rows. The benchmark is broadcast only below
BROADCAST_BYTES, measured, and shuffled beyond.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import one_row_bytes, written

#: Fixed masks: 1 marks a place that counts.
MASKS = ("11011011", "1101000110011")
#: Between tokens: ASCII punctuation, space and control white space.
BETWEEN = r"[!-/:-@\[-`{-~\x20\x09-\x0D]+"
LEAST_TOKENS, ONE_IN_WRONG = 13, 5
BROADCAST_BYTES = 32 << 20


def tokens(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(text), BETWEEN), "")


def seeds(hashes: Column, i: Column, masks: tuple[str, ...] = MASKS) -> Column:
    """For position i of an array of token hashes, one seed for each mask; null where it overruns."""
    out = []
    for m, mask in enumerate(masks):
        marked = [F.get(hashes, i + k) for k, c in enumerate(mask) if c == "1"]
        out.append(F.when(i + len(mask) <= F.size(hashes), F.xxhash64(F.lit(m), *marked)))
    return F.array(*out)


def _positions(df: DataFrame, keep: list[str]) -> DataFrame:
    """One row for each position and mask of the token array w, with its seed. Outer generators: for
    others the optimizer derives a filter on the array, which would make the tokens twice."""
    d = df.select(*keep, "w", F.transform("w", lambda t: F.xxhash64(t)).alias("h"))
    d = d.select(*keep, "w", "h", F.posexplode_outer("h").alias("i", "_"))
    d = d.select(*keep, "w", "i", F.explode_outer(seeds(F.col("h"), F.col("i"))).alias("seed"))
    return d.where("seed is not null")


def benchmark_seeds(benchmark: DataFrame) -> DataFrame:
    items = benchmark.select("item_id", tokens(F.coalesce("text", F.lit(""))).alias("w"))
    return _positions(items, ["item_id"]).select("item_id", F.col("w").alias("item"), F.col("i").alias("j"), "seed")


def _same(words: Column, i: Column, item: Column, j: Column) -> Column:
    """1 where aligned tokens agree, for the places around a hit."""
    near = F.sequence(F.lit(1 - LEAST_TOKENS), F.lit(LEAST_TOKENS - 1))
    return F.transform(near, lambda k: F.coalesce((F.get(words, i + k) == F.get(item, j + k)).cast("int"), F.lit(0)))


def _agrees(same: Column, item_tokens: Column) -> Column:
    """Do LEAST_TOKENS aligned tokens that hold the hit's position agree well enough?"""
    sums = F.transform(F.sequence(F.lit(1), F.lit(LEAST_TOKENS)), lambda s: F.aggregate(F.slice(same, s, LEAST_TOKENS), F.lit(0), lambda t, x: t + x))
    return F.array_max(sums) * ONE_IN_WRONG >= F.least(F.lit(LEAST_TOKENS), item_tokens) * (ONE_IN_WRONG - 1)


def hits(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Verified hits (k_id, k_text, k_length, item_id, hits) of keyed documents."""
    keyed = docs.select(F.col("doc_id").alias("k_id"), F.xxhash64("text").alias("k_text"), F.length("text").alias("k_length"), tokens(F.coalesce("text", F.lit(""))).alias("w"))
    if one_row_bytes(benchmark, "text") * len(MASKS) * 64 < BROADCAST_BYTES:  # an item goes with each of its seeds
        # the test stands in the aggregate: as a filter it would move into the join and end its generated code
        found = _positions(keyed, list(KEY)).join(F.broadcast(benchmark_seeds(benchmark)), "seed")
    else:
        found = _met(keyed, benchmark)
    found = found.select(*KEY, "item_id", F.size("item").alias("n"), _same(F.col("w"), F.col("i"), F.col("item"), F.col("j")).alias("same"))
    return found.groupBy(*KEY, "item_id").agg(F.sum(_agrees(F.col("same"), F.col("n")).cast("long")).alias("hits")).where("hits > 0")


def _met(keyed: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Hits with both token arrays, for a benchmark beyond broadcasting: seeds and places are shuffled, and the tokens
    only of documents and items with a hit. Written steps, so that Spark may split the joins at a common seed."""
    items = written(benchmark.select("item_id", "text").withColumn("item_no", F.monotonically_increasing_id()), "items")
    test = _positions(items.select("item_no", tokens(F.coalesce("text", F.lit(""))).alias("w")), ["item_no"]).select("item_no", F.col("i").alias("j"), "seed")
    met = written(_positions(keyed, list(KEY)).select(*KEY, "i", "seed").join(test, "seed").drop("seed"), "met")
    hit = written(met.select(*KEY).distinct(), "hit")
    same = [F.col(f"d.{k}").eqNullSafe(F.col(f"h.{k}")) for k in KEY]
    texts = written(keyed.alias("d").join(hit.alias("h"), same, "left_semi").select(*KEY, "w").dropDuplicates(list(KEY)), "hit-texts")
    wanted = items.select("item_no", "item_id", tokens(F.coalesce("text", F.lit(""))).alias("item"))
    both = met.alias("h").join(texts.alias("d"), same).select(*[F.col(f"h.{k}").alias(k) for k in KEY], "i", "j", "item_no", "w")
    return both.join(wanted, "item_no")


KEY = ("k_id", "k_text", "k_length")


def marked(docs: DataFrame, benchmark: DataFrame, how: str) -> DataFrame:
    """docs joined by the given kind with their verified hits, by id and text."""
    found = hits(docs, benchmark).groupBy(*KEY).agg(F.count("*").alias("n_items"), F.sum("hits").alias("n_hits"), F.min("item_id").alias("first_item"))
    d = docs.alias("d")
    f = found.alias("f")
    on = F.col("d.doc_id").eqNullSafe(F.col("f.k_id")) & F.xxhash64("d.text").eqNullSafe(F.col("f.k_text")) & F.length("d.text").eqNullSafe(F.col("f.k_length"))
    return d.join(f, on, how)


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs without a verified benchmark passage."""
    return marked(docs, benchmark, "left_anti").select(*[F.col(f"d.`{c}`") for c in docs.columns])


def report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    d = marked(docs.select("doc_id", "text"), benchmark, "left")
    return d.select(F.col("d.doc_id").alias("doc_id"), F.coalesce("f.n_items", F.lit(0)).alias("n_items"), F.coalesce("f.n_hits", F.lit(0)).alias("n_hits"), F.col("f.first_item").alias("first_item"), F.col("f.n_items").isNotNull().alias("contaminated"))
