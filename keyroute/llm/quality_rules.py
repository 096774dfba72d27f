"""Quality rules: a decision list learned by sequential covering from labelled text statistics.

Rules are conjunctions of thresholds on ratios of the statistics below. Each is grown on two thirds of
the labelled rows by information gain, pruned on the rest, and then takes the bad rows it covers out of
the training set; the list becomes one Spark conditional expression.

Only fitting uses a bounded sample: SAMPLE_ROWS labelled documents, those of smallest hashed id. The
statistics and the verdict cover every row and whole texts.

Defined results: a null or empty text has no words, so the base rule fails it; repeated rows are judged
alike; without labels, or with labels of one kind, the list is empty and only the base rule decides;
labels with a null id or a null grade are ignored, and an id graded both ways counts as bad; columns of
the input pass through whatever their names; an empty table gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textkernel as K

SAMPLE_ROWS = 20_000
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_marks", "n_bytes")
#: Ratios that rules may use.
RATIOS = {
    "symbols_per_word": ("n_symbols", "n_words"),
    "repeat_share": ("n_repeat_words", "n_words"),
    "dup_line_share": ("n_dup_lines", "n_lines"),
    "word_length": ("word_chars", "n_words"),
    "upper_share": ("n_upper", "word_chars"),
    "mark_share": ("n_marks", "word_chars"),
    "words_per_line": ("n_words", "n_lines"),
}
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50


def _bytes_of(chars: str) -> np.ndarray:
    table = np.zeros(256, bool)
    table[list(chars.encode())] = True
    return table


_SYMBOL, _MARK = _bytes_of("#*$%&|<>"), _bytes_of("!?;:=~^_@")


def slice_stats(s: K.Slice) -> list[np.ndarray]:
    """The STATS of each text of a slice."""
    data, at = s.data, s.offsets
    n_docs = len(at) - 1
    if not len(data):
        return [np.zeros(n_docs, np.int64)] * len(STATS)
    w = K.words(data, at)

    def per_text(flags: np.ndarray) -> np.ndarray:
        total = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=total[1:])
        return total[at[1:]] - total[at[:-1]]

    solid = ~((data == 32) | ((data - np.uint8(9)) <= 4))
    chars = per_text(solid & ((data & 0xC0) != 0x80))

    repeats = np.zeros(n_docs, np.int64)
    h = K.FIRST.windows(K.FIRST.prefix(K.word_hashes(data, w)), 3)
    if len(h):
        doc = w.doc
        keyed = K.mix(h ^ K.mix(doc[: len(h)].astype(np.uint64) + K.U(1)))
        at3 = np.flatnonzero(K.in_one_text(w.first, 3))
        order = at3[np.argsort(keyed[at3])]
        same = keyed[order[1:]] == keyed[order[:-1]]
        twice = np.zeros(len(w.start) + 1, np.int64)
        found = order[np.concatenate([same, [False]]) | np.concatenate([[False], same])] if len(order) else order
        covered = np.zeros(len(w.start), bool)
        for k in range(3):
            covered[found + k] = True
        np.cumsum(covered, out=twice[1:])
        repeats = twice[w.first[1:]] - twice[w.first[:-1]]

    breaks = np.flatnonzero(data == 10)
    starts = np.union1d(at[:-1][np.diff(at) > 0], breaks + 1)
    starts = starts[starts < len(data)]
    ends = np.minimum(np.append(starts[1:], len(data)), len(data))
    text = np.searchsorted(at, starts, "right") - 1
    ends = np.where((ends > starts) & (data[np.maximum(ends - 1, 0)] == 10), ends - 1, ends)
    filled = np.searchsorted(w.start, starts) < np.searchsorted(w.start, ends)
    starts, ends, text = starts[filled], ends[filled], text[filled]
    lines = np.bincount(text, minlength=n_docs)
    line = K.mix(K.FIRST.span(K.FIRST.prefix(K.FIRST.digits[data]), starts, ends) ^ K.mix(text.astype(np.uint64) + K.U(1)))
    order = np.argsort(line)
    again = np.concatenate([[False], line[order[1:]] == line[order[:-1]]])[: len(order)]
    dups = np.bincount(text[order[again]], minlength=n_docs)

    upper = per_text((data >= 65) & (data <= 90))
    return [w.count, chars, per_text(_SYMBOL[data]), dups, repeats, lines, upper, per_text(_MARK[data]), np.diff(at)]


def with_stats(df: DataFrame, text: str = "text") -> tuple[DataFrame, dict[str, str]]:
    """df with the STATS of its text as further long columns, and the names these got beside df's own."""
    names: dict[str, str] = {}
    for s in STATS:
        name = f"q_{s}"
        while name.lower() in {c.lower() for c in df.columns}:
            name += "_"
        names[s] = name
    at = df.columns.index(text)

    def add(batches):
        for b in batches:
            for s in K.slices(b.column(at)):
                stats = [pa.array(x.astype(np.int64)) for x in slice_stats(s)]
                yield pa.RecordBatch.from_arrays([*b.slice(s.lo, s.hi - s.lo).columns, *stats], names=[*b.schema.names, *names.values()])

    schema = T.StructType([*df.schema.fields, *(T.StructField(n, T.LongType()) for n in names.values())])
    return df.mapInArrow(add, schema), names


@dataclass(frozen=True)
class Condition:
    ratio: str
    above: bool
    bound: float

    def holds(self, x: np.ndarray) -> np.ndarray:
        return x >= self.bound if self.above else x < self.bound

    def column(self, names: dict[str, str]) -> Column:
        top, below = RATIOS[self.ratio]
        x = F.when(F.col(names[below]) > 0, F.col(names[top]) / F.col(names[below])).otherwise(0.0)
        return x >= self.bound if self.above else x < self.bound


Rule = tuple[Condition, ...]


def covers(rule: Rule, x: dict[str, np.ndarray]) -> np.ndarray:
    return reduce(np.logical_and, (c.holds(x[c.ratio]) for c in rule), np.ones(len(next(iter(x.values()))), bool))


def _best_condition(x: dict[str, np.ndarray], bad: np.ndarray) -> tuple[float, Condition] | None:
    """The threshold of greatest gain: bad rows kept times the rise of the log share of bad rows."""
    p0, n0 = int(bad.sum()), int((~bad).sum())
    base, best = np.log2(p0 / (p0 + n0)), None
    for name, v in x.items():
        order = np.argsort(v, kind="stable")
        s, p = v[order], np.cumsum(bad[order])
        cut = np.flatnonzero(s[1:] > s[:-1])
        below = p[cut].astype(float)
        size = cut + 1.0
        for above, pos, total in ((False, below, size), (True, p0 - below, p0 + n0 - size)):
            if not len(cut):
                continue
            with np.errstate(divide="ignore", invalid="ignore"):
                gain = np.where(pos > 0, pos * (np.log2(pos / total) - base), 0.0)
            i = int(np.argmax(gain))
            if gain[i] > 1e-9 and (best is None or gain[i] > best[0]):
                best = float(gain[i]), Condition(name, above, float((s[cut[i]] + s[cut[i] + 1]) / 2))
    return best


def learn(x: dict[str, np.ndarray], bad: np.ndarray, max_conditions: int = 4, max_rules: int = 16, least_precision: float = 0.95, least_rows: int = 3) -> list[Rule]:
    """Rules for bad rows, in the order of learning. Every third row prunes, the others grow."""
    rules: list[Rule] = []
    left = np.ones(len(bad), bool)
    prunes = np.arange(len(bad)) % 3 == 2
    while len(rules) < max_rules and (bad & left & ~prunes).any():
        rule: Rule = ()
        inside = left & ~prunes
        while len(rule) < max_conditions and bad[inside].any() and not bad[inside].all():
            found = _best_condition({k: v[inside] for k, v in x.items()}, bad[inside])
            if not found:
                break
            rule += (found[1],)
            inside &= found[1].holds(x[found[1].ratio])
        worth = []
        for k in range(1, len(rule) + 1):
            hit = covers(rule[:k], x) & left & prunes
            p, n = int((bad & hit).sum()), int((~bad & hit).sum())
            worth.append(((p - n) / (p + n) if p + n else -1.0, p, -k))
        if not worth:
            break
        rule = rule[: -max(worth)[2]]
        hit = covers(rule, x) & left
        p, n = int((bad & hit).sum()), int((~bad & hit).sum())
        if p < least_rows or p / max(p + n, 1) < least_precision:
            break
        rules.append(rule)
        left &= ~hit
    return rules


def ratios(stats: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    return {k: np.where(stats[b] > 0, stats[t] / np.maximum(stats[b], 1), 0.0) for k, (t, b) in RATIOS.items()}


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, **options) -> list[Rule]:
    """Learn from at most sample_rows labelled documents."""
    graded = labels.select(F.col("doc_id").alias("doc_id"), F.col("quality").alias("quality")).dropna().groupBy("doc_id").agg(F.min("quality").alias("quality"))
    graded = graded.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    stats, names = with_stats(docs.select("doc_id", "text").join(F.broadcast(graded), "doc_id"))
    got = stats.drop("text").orderBy(F.xxhash64("doc_id"), *names.values()).limit(2 * sample_rows).toPandas()  # an id may have several rows
    bad = (got["quality"] == 0).to_numpy(bool)
    if not bad.any() or bad.all():
        return []
    return learn(ratios({s: got[n].to_numpy(np.int64) for s, n in names.items()}), bad, **options)


def base_failed(names: dict[str, str]) -> Column:
    n = F.col(names["n_words"])
    return (n < MIN_WORDS) | (F.lit(100) * F.col(names["n_repeat_words"]) > F.lit(MAX_REPEAT_PERCENT) * n)


def verdict(rules: list[Rule], names: dict[str, str]) -> Column:
    """True for rows to keep: the first rule that covers a row decides."""
    out = F.when(base_failed(names), F.lit(False))
    for rule in rules:
        out = out.when(reduce(lambda a, b: a & b, (c.column(names) for c in rule)), F.lit(False))
    return out.otherwise(F.lit(True))


def keep(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows of docs that the base rule and the learned list keep, with docs' columns only."""
    rules = train(docs, labels, **options)
    stats, names = with_stats(docs)
    return stats.where(verdict(rules, names)).drop(*names.values())


def report(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    rules = train(docs, labels, **options)
    stats, names = with_stats(docs.select("doc_id", "text"))
    out = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return stats.select("doc_id", *(F.col(names[s]).alias(s) for s in out), base_failed(names).alias("base_failed"), verdict(rules, names).alias("kept"))
