"""Token-id files: asymmetric numeral system blocks over one shared, static frequency table.

All documents are put in ascending id order by a range shuffle, each task cuts its documents into
blocks, and a block is coded by itself: symbol i belongs to lane i mod LANES, and each step moves all
lanes at once. A block holds the words that the lanes gave out, the lanes' states, states and word
offsets at checkpoints from which decoding can start, its documents' ids and lengths, and a checksum.
Reading goes from checkpoint to checkpoint, and a span of positions needs those around it only.

Defined results: a null or empty text has its end id only; null ids come first; rows of equal id are
ordered by their text's hash and length; an empty table gives an empty file set and no rows.
"""

from __future__ import annotations

import functools
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe_chunks import encoder
from .store import small_batches, written
from .token_counts import text_slices

BITS, LANES, STRIDE, BLOCK = 20, 2048, 128, 1 << 19
LOW = np.uint64(1 << 31)
U = np.uint64
BLOCK_SCHEMA = "part int, block int, first long, n_tokens long, n_docs long, doc_ids binary, null_ids binary, lengths binary, payload binary, states binary, marks binary, mark_words binary, checksum long"


@dataclass(frozen=True)
class Frequencies:
    """For each symbol its share of 2**BITS slots and the first of them; at least one for each symbol that occurs."""

    share: np.ndarray

    @functools.cached_property
    def first(self) -> np.ndarray:
        return np.concatenate([[0], np.cumsum(self.share[:-1], dtype=np.uint64)]).astype(np.uint64)

    @functools.cached_property
    def symbol(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.share), dtype=np.uint32), self.share.astype(np.int64))


def quantised(counts: np.ndarray) -> Frequencies:
    """Shares in proportion to counts, with sum 2**BITS."""
    counts = np.asarray(counts, np.float64)
    slots, seen = 1 << BITS, counts > 0
    if seen.sum() > slots:
        raise ValueError("more symbols than slots")
    if not seen.any():
        return Frequencies(np.zeros(len(counts), np.uint64))
    free = slots - int(seen.sum())
    exact = counts / counts.sum() * free
    share = np.floor(exact).astype(np.int64)
    order = np.argsort(-(exact - share), kind="stable")
    share[order[: free - int(share.sum())]] += 1
    return Frequencies((share + seen).astype(np.uint64))


def encode_block(ids: np.ndarray, f: Frequencies) -> dict:
    """Words, states and checkpoints of one block; decode_block() needs the count too."""
    n = len(ids)
    lanes = max(1, min(LANES, n))
    steps = -(-n // lanes)
    share, first = f.share[ids], f.first[ids]
    x = np.full(lanes, LOW, np.uint64)
    words: list[np.ndarray] = [np.zeros(0, np.uint32)] * steps
    marks = []
    for t in range(steps - 1, -1, -1):
        at = slice(t * lanes, min((t + 1) * lanes, n))
        s, c = share[at], first[at]
        y = x[: len(s)]
        full = (y >> U(43)) >= s
        words[t] = y[full].astype(np.uint32)
        y = np.where(full, y >> U(32), y)
        q = y // s
        x[: len(s)] = (q << U(BITS)) + (y - q * s) + c
        if t and t % STRIDE == 0:
            marks.append(x.copy())
    sizes = np.cumsum([0, *map(len, words)])
    at = range(STRIDE, steps, STRIDE)
    return {"payload": np.concatenate([np.zeros(0, np.uint32), *words]).astype("<u4").tobytes(), "states": x.astype("<u8").tobytes(), "marks": b"".join(m.astype("<u8").tobytes() for m in marks[::-1]), "mark_words": np.array([sizes[t] for t in at], "<i8").tobytes()}


def decode_block(n: int, payload: bytes, states: bytes, marks: bytes, mark_words: bytes, f: Frequencies, since: int = 0, until: int | None = None) -> np.ndarray:
    """Ids of a block, or those between two checkpoints: since and until count strides of STRIDE steps."""
    lanes = max(1, min(LANES, n))
    steps = -(-n // lanes)
    words, at_word = np.frombuffer(payload, "<u4"), np.concatenate([[0], np.frombuffer(mark_words, "<i8")])
    x = np.frombuffer(states if since == 0 else marks[(since - 1) * lanes * 8 : since * lanes * 8], "<u8").copy()
    at, last = int(at_word[since]), min(steps, (until if until is not None else steps) * STRIDE)
    out = np.empty(min(n, last * lanes) - since * STRIDE * lanes, np.uint32)
    done, mask = 0, U((1 << BITS) - 1)
    symbol, share, first = f.symbol, f.share, f.first
    for t in range(since * STRIDE, last):
        m = min(lanes, n - t * lanes)
        y = x[:m]
        slot = y & mask
        s = symbol[slot.astype(np.int64)]
        out[done : done + m] = s
        done += m
        y = share[s] * (y >> U(BITS)) + slot - first[s]
        low = np.flatnonzero(y < LOW)
        y[low] = (y[low] << U(32)) | words[at : at + len(low)]
        at += len(low)
        x[:m] = y
    return out


PLAIN_SCHEMA = "part int, block int, first long, n_tokens long, n_docs long, doc_ids binary, null_ids binary, lengths binary, checksum long, wide boolean, ids binary, symbols binary, counts binary"


def _arrow(schema: str) -> pa.Schema:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "boolean": pa.bool_()}
    return pa.schema([(n, kinds[t]) for n, t in (x.split() for x in schema.split(", "))])


PLAIN_ARROW, ARROW_SCHEMA = _arrow(PLAIN_SCHEMA), _arrow(BLOCK_SCHEMA)


def _tokenise(path: str, end_id: int):
    """Documents to blocks of plain ids, with how often each occurs."""

    def run(batches):
        from pyspark import TaskContext

        part, block, first = TaskContext.get().partitionId(), 0, 0
        ids, sizes, docs, size = [], [], [], 0

        def flush():
            nonlocal block, first, ids, sizes, docs, size
            flat, length = np.concatenate(ids), np.concatenate(sizes)
            times = np.bincount(flat)
            symbols = np.flatnonzero(times)
            wide = len(times) > 1 << 16
            row = {"part": part, "block": block, "first": first, "n_tokens": len(flat), "n_docs": len(docs), "doc_ids": np.array([d or 0 for d in docs], "<i8").tobytes(), "null_ids": np.packbits([d is None for d in docs]).tobytes(), "lengths": length.astype("<i8").tobytes(), "checksum": zlib.crc32(flat.astype("<u4").tobytes()), "wide": wide, "ids": flat.astype("<u4" if wide else "<u2").tobytes(), "symbols": symbols.astype("<u4").tobytes(), "counts": times[symbols].astype("<u4").tobytes()}
            block, first = block + 1, first + len(flat)
            ids, sizes, docs, size = [], [], [], 0
            return pa.RecordBatch.from_pylist([row], schema=PLAIN_ARROW)

        for b in batches:
            doc_ids, done = b.column(0).to_pylist(), 0
            for texts in text_slices(b.column(1)):
                flat, length = encoder(path).encode(texts)
                ends = np.cumsum(length) + np.arange(1, len(length) + 1)
                out = np.full(int(ends[-1]), end_id, np.int32)
                keep = np.ones(len(out), bool)
                keep[ends - 1] = False
                out[keep] = flat
                ids.append(out)
                sizes.append(length + 1)
                docs += doc_ids[done : done + len(texts)]
                done += len(texts)
                size += len(out)
                if size >= BLOCK:
                    yield flush()
        if docs:
            yield flush()

    return run


def _histogram(batches):
    total = np.zeros(0, np.int64)
    for b in batches:
        for symbols, counts in zip(b.column(0), b.column(1), strict=True):
            at = np.frombuffer(symbols.as_py(), "<u4")
            if int(at[-1]) >= len(total):
                total = np.concatenate([total, np.zeros(int(at[-1]) + 1 - len(total), np.int64)])
            total[at] += np.frombuffer(counts.as_py(), "<u4")
    if total.any():
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["id", "n"])


def frequencies(plain: DataFrame) -> Frequencies:
    """The shared table, summed over all blocks. The driver gets one row for each id of the vocabulary."""
    counted = plain.select("symbols", "counts").mapInArrow(_histogram, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(int(counted["id"].max()) + 1 if len(counted) else 1)
    counts[counted["id"].to_numpy(np.int64)] = counted["n"].to_numpy()
    return quantised(counts)


def _code(table):
    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                (row,) = b.slice(i, 1).to_pylist()
                ids = np.frombuffer(row.pop("ids"), "<u4" if row.pop("wide") else "<u2")
                yield pa.RecordBatch.from_pylist([row | encode_block(ids, table.value)], schema=ARROW_SCHEMA)

    return run


def write_ids(docs: DataFrame, tokenizer: str, end_id: int, path: str) -> Frequencies:
    """Write the ids of all texts in ascending doc_id order to path; the frequency table goes to path/table.

    Texts are tokenised once, into blocks of plain ids; their counts give the shared table, under which each
    block is coded.
    """
    spark = docs.sparkSession
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text"), F.length("text")]
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select("doc_id", "text").repartitionByRange(n, *order).sortWithinPartitions(*order)
    plain = written(rows.mapInArrow(_tokenise(tokenizer, end_id), PLAIN_SCHEMA), "plain-ids")
    freq = frequencies(plain)
    shared = spark.sparkContext.broadcast(freq)  # of the vocabulary's size
    with small_batches(spark):
        plain.drop("symbols", "counts").mapInArrow(_code(shared), BLOCK_SCHEMA).write.parquet(f"{path}/blocks")
    spark.createDataFrame([(freq.share.astype("<u8").tobytes(),)], "share binary").coalesce(1).write.parquet(f"{path}/table")
    return freq


def ranges(row: dict, f: Frequencies, since: int = 0, until: int | None = None):
    """The ids of a block from one checkpoint to the next: position in the block and ids, from the checkpoint
    before position since to the one behind position until."""
    n, lanes = row["n_tokens"], max(1, min(LANES, row["n_tokens"]))
    step = STRIDE * lanes
    for k in range(since // step, -(-min(n if until is None else until, n) // step)):
        yield k * step, decode_block(n, row["payload"], row["states"], row["marks"], row["mark_words"], f, k, k + 1)


def _decode(table):
    """Documents of each block. Ids are held from one checkpoint to the next only; sums go on over checkpoints."""

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                (r,) = b.slice(i, 1).to_pylist()
                length = np.frombuffer(r["lengths"], "<i8")
                ends = np.cumsum(length)
                begins = ends - length
                crc, whole = np.zeros(len(length), np.int64), 0
                for at, ids in ranges(r, table.value):
                    raw = ids.astype("<u4").tobytes()
                    whole = zlib.crc32(raw, whole)
                    lo, hi = int(np.searchsorted(ends, at, "right")), int(np.searchsorted(begins, at + len(ids)))
                    crc[lo:hi] = [zlib.crc32(raw[4 * max(x - at, 0) : 4 * (e - at)], c) for x, e, c in zip(begins[lo:hi].tolist(), ends[lo:hi].tolist(), crc[lo:hi].tolist(), strict=True)]
                if whole != r["checksum"]:
                    raise ValueError(f"block {r['block']} of part {r['part']} is damaged")
                doc_ids, null = np.frombuffer(r["doc_ids"], "<i8"), np.unpackbits(np.frombuffer(r["null_ids"], np.uint8), count=r["n_docs"]).astype(bool)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(length), r["part"], np.int32)), pa.array(doc_ids, mask=null), pa.array(r["first"] + begins), pa.array(length), pa.array(crc)], names=["part", "doc_id", "at", "n_tokens", "ids_crc32"])

    return run


def _bases(blocks: DataFrame) -> DataFrame:
    """(part, base): the ids before each writing task's. The driver gets one row for each such task."""
    sizes = sorted((r["part"], r["n"]) for r in blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    base, rows = 0, []
    for part, n in sizes:
        rows.append((part, base))
        base += n
    return F.broadcast(blocks.sparkSession.createDataFrame(rows, "part int, base long"))


def _table_of(spark: SparkSession, path: str):
    return spark.sparkContext.broadcast(Frequencies(np.frombuffer(spark.read.parquet(f"{path}/table").first()["share"], "<u8")))


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of each document, decoded from the files."""
    blocks = spark.read.schema(BLOCK_SCHEMA).parquet(f"{path}/blocks")
    docs = blocks.mapInArrow(_decode(_table_of(spark, path)), "part int, doc_id long, at long, n_tokens long, ids_crc32 long")
    return docs.join(_bases(blocks), "part").select("doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")


def read_span(spark: SparkSession, path: str, since: int, until: int) -> DataFrame:
    """(position, id) of the ids at positions since to until - 1 of the whole file set: only the blocks that hold them
    are read, and these only between the checkpoints around."""
    table = _table_of(spark, path)

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                (r,) = b.slice(i, 1).to_pylist()
                lo, hi = max(since - r["begin"], 0), min(until - r["begin"], r["n_tokens"])
                for at, ids in ranges(r, table.value, lo, hi):
                    x, y = max(lo - at, 0), min(hi - at, len(ids))
                    yield pa.RecordBatch.from_arrays([pa.array(np.arange(r["begin"] + at + x, r["begin"] + at + y)), pa.array(ids[x:y].astype(np.int64))], names=["position", "id"])

    blocks = spark.read.schema(BLOCK_SCHEMA).parquet(f"{path}/blocks")
    begin = F.col("base") + F.col("first")
    held = blocks.join(_bases(blocks), "part").withColumn("begin", begin).where((begin < until) & (begin + F.col("n_tokens") > since))
    return held.select("begin", "n_tokens", "payload", "states", "marks", "mark_words").mapInArrow(run, "position long, id long")
