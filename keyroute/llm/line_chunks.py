"""Line dedup by content-defined chunks, in DataFrame functions only.

Each line has a value from its bytes; a rolling hash over the last SPAN lines marks most lines (all but one in ONE_IN)
as boundaries, so boundaries follow the content and a shift of lines moves none behind it. A chunk reaches from one
boundary line to the next, both included: it has two lines at least, neighbours share a line, and a passage that
holds two boundaries has a chunk of its own whatever stands around it. A chunk that occurs again anywhere, in the
same bytes, is removed but for its first place: smallest doc_id, then text hash, then place in the text. A line goes
if any removed chunk holds it. Lines that are alone stay.

Rows of equal doc_id and text are one document and are treated alike. Defined results: null stays null
and has no lines; an empty text is one empty line; null ids come last, so a copy under a known id is the
one that stays; further columns of any name pass through; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import written

SPAN, ONE_IN = 2, 4
#: Fixed multipliers of the rolling hash, for the line itself and the line before it.
WEIGHTS = (1, 31)


def line_value(line: Column) -> Column:
    """28 bits of the line's digest."""
    return F.conv(F.substring(F.md5(line), 1, 7), 16, 10).cast("long")


def _boundaries(values: Column) -> Column:
    """Numbers, from 0, of the boundary lines among lines of the given values. values must be a column: as an
    expression it would be computed anew for each line."""

    def at(i: Column, back: int) -> Column:
        return F.when(i >= back, F.get(values, i - back)).otherwise(F.lit(0))

    marks = F.transform(values, lambda _, i: sum((at(i, k) * w for k, w in enumerate(WEIGHTS)), F.lit(0)) % 1_000_003 % ONE_IN != 0)
    return F.filter(F.transform(marks, lambda e, i: F.when(e, i)), lambda x: x.isNotNull())


def body(lines: Column, first: Column, n: Column) -> Column:
    return F.array_join(F.slice(lines, first + 1, n), "\n")


def chunked(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs' key columns with first line, number of lines and two hashes of the bytes of each chunk."""
    keys = [c for c in docs.columns if c != text]
    d = docs.withColumn("lines", F.split(F.col(text), "\n", -1)).withColumn("values", F.transform("lines", line_value))
    d = d.withColumn("stops", _boundaries(F.col("values"))).withColumn("n", F.greatest(F.size("stops") - 1, F.lit(0)))
    pairs = F.arrays_zip(F.slice("stops", 1, F.col("n")).alias("first"), F.slice("stops", 2, F.col("n")).alias("last"))
    d = d.select(*keys, "lines", F.explode(pairs).alias("at"))
    d = d.select(*keys, "lines", F.col("at.first").alias("first_line"), (F.col("at.last") - F.col("at.first") + 1).alias("n_lines"))
    d = d.select(*keys, "first_line", "n_lines", body(F.col("lines"), F.col("first_line"), F.col("n_lines")).alias("body"))
    return d.select(*keys, "first_line", "n_lines", F.xxhash64("body").alias("h1"), F.crc32("body").alias("h2"))


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").alias("k_id"), F.xxhash64("text").alias("k_text"), F.length("text").alias("k_length"), F.col("text").alias("text"))


KEY = ("k_id", "k_text", "k_length")


def repeated(docs: DataFrame) -> DataFrame:
    """(k_id, k_text, k_length, spans) of the documents that lose chunks: first line and number of lines of each.

    Hashes and places are shuffled, and then the texts of documents that hold a repeated chunk, whose bytes are compared.
    """
    d = keyed(docs)
    chunks = chunked(d)
    place = F.struct(F.col("k_id").isNull().alias("unknown"), *KEY, "first_line")
    # several places: rows of one document are one place. Written, so that Spark may split the joins with it at a
    # common chunk, which it cannot do behind an aggregate
    several = written(chunks.groupBy("h1", "h2").agg(F.min(place).alias("lo"), F.max(place).alias("hi")).where("lo != hi").select("h1", "h2", "lo"), "several")
    found = chunks.join(several, ["h1", "h2"]).withColumn("is_first", place == F.col("lo"))
    spots = written(found.groupBy(*KEY).agg(F.collect_set(F.struct("first_line", "n_lines", "h1", "h2", "is_first")).alias("spots")), "spots")  # bounded by the text
    same_row = [F.col(f"d.{k}").eqNullSafe(F.col(f"s.{k}")) for k in KEY]
    texts = d.alias("d").join(spots.alias("s"), same_row).select(*[F.col(f"d.{k}").alias(k) for k in KEY], F.split("text", "\n", -1).alias("lines"), F.explode("spots").alias("at"))
    bodies = written(texts.select(*KEY, "at.*", body(F.col("lines"), F.col("at.first_line"), F.col("at.n_lines")).alias("bytes")), "bodies")
    model = written(bodies.where("is_first").groupBy("h1", "h2").agg(F.first("bytes").alias("model")), "models")
    same = bodies.where("not is_first").join(model, ["h1", "h2"]).where("bytes = model")
    return same.select(*KEY, "first_line", "n_lines").distinct().groupBy(*KEY).agg(F.collect_list(F.struct("first_line", "n_lines")).alias("spans"))


def remove_repeats(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """docs with their text as it is left, and numbers of lines before and removed under the returned names."""
    names = {}
    for n in (*KEY, "spans", "n_lines", "n_removed"):
        name = n
        while name.lower() in {c.lower() for c in docs.columns}:
            name += "_"
        names[n] = name
    lost = repeated(docs).withColumnsRenamed(names)
    # the key is computed under the names of lost, so that clashing columns of docs stay apart
    d = docs.withColumns({names["k_id"]: F.col("doc_id"), names["k_text"]: F.xxhash64("text"), names["k_length"]: F.length("text")})
    on = [d[names[k]].eqNullSafe(lost[names[k]]) for k in KEY]
    d = d.join(lost, on, "left").select(*[d[c] for c in docs.columns], lost[names["spans"]])
    lines = F.split(F.col("text"), "\n", -1)
    inside = F.transform(lines, lambda line, i: F.struct(line.alias("line"), F.exists(names["spans"], lambda s: (i >= s.first_line) & (i < s.first_line + s.n_lines)).alias("gone")))
    left = F.transform(F.filter(inside, lambda x: ~x.gone), lambda x: x.line)
    d = d.withColumn(names["n_lines"], F.when(F.col("text").isNull(), 0).otherwise(F.size(lines)).cast("long"))
    d = d.withColumn(names["k_text"], F.when(F.col(names["spans"]).isNotNull(), left))
    d = d.withColumn(names["n_removed"], F.coalesce(F.col(names["n_lines"]) - F.size(names["k_text"]), F.lit(0)).cast("long"))
    d = d.withColumn("text", F.when(F.col(names["k_text"]).isNull(), F.col("text")).otherwise(F.array_join(names["k_text"], "\n"))).drop(names["spans"], names["k_text"])
    return d, {k: names[k] for k in ("n_lines", "n_removed")}


def deduplicate(docs: DataFrame) -> DataFrame:
    """docs with repeated chunks taken out of their texts; n_chars, where docs has it, follows the text."""
    d, names = remove_repeats(docs)
    if "n_chars" in docs.columns:
        d = d.withColumn("n_chars", F.when(F.col(names["n_removed"]) > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return d.select(*docs.columns)


def report(docs: DataFrame) -> DataFrame:
    d, names = remove_repeats(docs.select("doc_id", "text"))
    return d.select("doc_id", F.col(names["n_lines"]).alias("n_lines"), F.col(names["n_removed"]).alias("n_removed"), F.md5(F.coalesce("text", F.lit(""))).alias("kept_md5"))
