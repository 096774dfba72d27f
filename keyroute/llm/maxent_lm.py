"""Language-model scoring by a hashed maximum-entropy model with class-factored softmax.

A text's tokens are its words, A-Z in lower case, and one end. Words seen twice or more in training (up to HEAD
of them, the most frequent) fall into CLASSES classes of about equal mass by frequency. A token's probability is
that of its class times that of its word in the class; a class's words are the leaves of a tree of eightfold
choices, so the second factor is a product of small softmaxes, one for each level. All other words share one more
class: there unknown words have one share, and known ones are reached by choices over the leading bits of their
hashes, then told apart by their counts. Every choice, of the class and below it, has hashed features of the words
before: the last word, on the upper levels the last two, and for the class the word before the last (a skip).
Probabilities sum to one over the known words and one unknown word.

The shares of unknown words and of words seen once are those of Good and Turing's estimate: as many unknown words
are to come as were seen once, and words seen once will come as often as those seen twice tell.

Training passes over disjoint parts of the training texts, in ROUNDS rounds: each task makes minibatch
gradient steps with per-row adaptive rates from the round's weights, and the rows it changed are
averaged over the tasks by how often they were touched. Every training text is used once. The feature tables
grow with the training tokens between the bounds of CLASS_BITS and CHOICE_BITS, as every task holds them. Weights
depend on how Spark splits the input into tasks: the same files under the same settings give the same scores.

Counts cover all training tokens. Words are told apart by 64-bit hashes. The HEAD most frequent words
are known to every task (at most HEAD rows of some 30 bytes, whatever the input); counts of the others are
joined, by word, to the texts where they occur.

Defined results: a null or empty text has the end token only; a null id hashes as an empty text and is
trained on; repeated rows are scored alike; without training texts every token is unknown, of
probability one; further columns are not read; an empty table gives an empty table.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkernel as K
from .store import written

HEAD = 1 << 20
CLASSES, STEP, ROUNDS = 7, 3, 2
WIDTH = 1 << STEP  # branches of a choice
#: Levels below a class whose choices see the last two words; deeper ones, of rarer words, see the last.
PAIR_LEVELS = 2
#: Leading bits of hashes by which words outside the classes are chosen, at most.
LEAF_BITS = 12
#: Bounds of the bits of the feature tables, and training tokens for each of their rows.
CLASS_BITS, CLASS_TOKENS = (12, 16), 64
CHOICE_BITS, CHOICE_TOKENS = (14, 18), 8
BATCH, RATE = 4096, 0.35
BLOCK_ROWS = 256  # of a feature table, shipped as one row
COUNT_BYTES = 16 << 20
END = np.uint64(0x9D3F5A7B1C2E4D69)
BEFORE = np.uint64(0x51ED270B7F4A7C15)


def token_hashes(s: K.Slice) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the tokens of a slice, ends included, and where each text's tokens begin."""
    data = K.lower_ascii(s.data)
    w = K.words(data, s.offsets)
    first = w.first + np.arange(len(w.first))
    out = np.full(int(first[-1]), END, np.uint64)
    out[np.arange(len(w.start)) + w.doc] = K.word_hashes(data, w)
    return out, first


def _count(batches):
    held: list[np.ndarray] = []
    size = 0

    def flush():
        nonlocal held, size
        w, n = np.unique(np.concatenate(held), return_counts=True)
        held, size = [], 0
        return pa.RecordBatch.from_arrays([pa.array(K.signed(w)), pa.array(n)], names=["w", "c"])

    for b in batches:
        for s in K.slices(b.column(0)):
            held.append(token_hashes(s)[0])
            size += len(s.data)
            if size > COUNT_BYTES:
                yield flush()
    if held:
        yield flush()


@dataclass
class Head:
    """Counts of the most frequent words, and totals over all."""

    words: np.ndarray  # sorted
    counts: np.ndarray
    total: int
    distinct: int
    once: int = 0  # words that occur once, and twice
    twice: int = 0
    least: int = 0  # least bin of counts that is in the head

    @functools.cached_property
    def _starts(self) -> tuple[np.ndarray, np.ndarray, int]:
        bits = min(max(len(self.words).bit_length() + 1, 1), 22)
        shift = 64 - bits
        start = np.searchsorted(self.words, np.arange(1 << bits, dtype=np.uint64) << K.U(shift)).astype(np.int32)
        return start, np.append(self.words, K.U((1 << 64) - 1)), shift

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "_starts"}

    def find(self, tokens: np.ndarray) -> np.ndarray:
        """Where tokens stand in words; -1 for those that do not."""
        start, padded, shift = self._starts
        at = start[(tokens >> K.U(shift)).astype(np.int64)].astype(np.int64)
        word = padded[at]
        live = np.flatnonzero(word < tokens)
        while len(live):
            at[live] += 1
            word[live] = padded[at[live]]
            live = live[word[live] < tokens[live]]
        return np.where((word == tokens) & (at < len(self.words)), at, -1)

    @property
    def once_weight(self) -> float:
        """How often a word seen once is to come again, in as many tokens."""
        return min(1.0, (2 * self.twice + 1) / (self.once + 1))


def _bin() -> Column:
    return F.floor(F.log2("c") * 16).cast("int")


def head_of(counts: DataFrame, size: int = HEAD) -> Head:
    """At most size most frequent words, cut between bins of counts."""
    binned = counts.withColumn("bin", _bin())
    bins = binned.groupBy("bin").agg(F.count("*").alias("words"), F.sum("c").alias("tokens")).collect()  # some hundred rows
    words = {r["bin"]: r["words"] for r in bins}
    least, room = 1 << 20, size
    for k in sorted(words, reverse=True):
        room -= words[k]
        if room < 0:
            break
        least = k
    t = binned.where(F.col("bin") >= least).select("w", "c").toArrow()
    w, c = t["w"].to_numpy().view(np.uint64), t["c"].to_numpy()
    order = np.argsort(w)
    return Head(w[order], c[order], sum(r["tokens"] for r in bins), sum(words.values()), words.get(0, 0), words.get(16, 0), least)


def outside(least: int) -> Column:
    """Is a counted word outside the classes?"""
    return (F.col("c") == 1) | (_bin() < least)


def leaf_masses(counts: DataFrame, head: Head) -> np.ndarray:
    """Weights of the words outside the classes, by the leading bits of their hashes. At most 2**LEAF_BITS rows."""
    words = counts.where(outside(head.least))
    n = words.count()
    bits = min(-(-max(n - 1, 0).bit_length() // STEP) * STEP, LEAF_BITS)
    leaf = F.shiftrightunsigned("w", 64 - bits) if bits else F.lit(0).cast("long")
    t = words.groupBy(leaf.alias("leaf")).agg(F.sum(F.when(F.col("c") == 1, F.lit(head.once_weight)).otherwise(F.col("c"))).alias("mass")).toArrow()
    mass = np.zeros(1 << bits)
    mass[t["leaf"].to_numpy()] = t["mass"].to_numpy()
    return mass


@dataclass
class Model:
    """Where words stand, and the weights: rows of class features and of choice features, and biases of both."""

    cls: np.ndarray  # of each word of the head; CLASSES for those outside
    rank: np.ndarray  # in its class
    depth: np.ndarray  # levels of each class, the last for words outside
    first: np.ndarray  # first node of each class and level
    leaf_bits: int
    leaves: np.ndarray  # log10 of the mass of each leaf
    known: float  # log10 of the known and the unknown words' share of the class outside
    unknown: float
    class_bias: np.ndarray
    node_bias: np.ndarray
    by_class: np.ndarray = field(default=None)
    by_choice: np.ndarray = field(default=None)

    def places(self, head: Head, tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Place in the head, class and rank of tokens; outside the classes the rank is the leaf."""
        at = head.find(tokens)
        cls = np.where(at >= 0, self.cls[at], CLASSES) if len(self.cls) else np.full(len(tokens), CLASSES)
        leaf = (tokens >> K.U(64 - self.leaf_bits)).astype(np.int64) if self.leaf_bits else np.zeros(len(tokens), np.int64)
        rank = np.where(cls < CLASSES, self.rank[at], leaf) if len(self.cls) else leaf
        return at, cls.astype(np.int64), rank


def _log_shares(mass: np.ndarray) -> np.ndarray:
    """Logs of the shares of mass in each row, with a bottom for those without."""
    total = mass.sum(-1, keepdims=True)
    share = np.where(total > 0, mass / np.where(total > 0, total, 1), 1.0)
    return np.where(share > 1e-26, np.log(np.maximum(share, 1e-26)), -60.0).astype(np.float32)


def _bits(tokens: int, bounds: tuple[int, int], for_each: int) -> int:
    return min(max((tokens // for_each).bit_length(), bounds[0]), bounds[1])


def initial(head: Head, leaf_mass: np.ndarray) -> Model:
    """A model without features: shares of the training counts, of classes and of the choices below."""
    inside = np.flatnonzero(head.counts >= 2)
    inside = inside[np.lexsort((head.words[inside], -head.counts[inside]))]
    counts = head.counts[inside].astype(float)
    before = np.cumsum(counts) - counts
    of = np.minimum((before / max(counts.sum(), 1) * CLASSES).astype(np.int64), CLASSES - 1)
    size = np.bincount(of, minlength=CLASSES)
    cls, rank = np.full(len(head.words), CLASSES, np.uint8), np.zeros(len(head.words), np.int32)
    cls[inside] = of
    rank[inside] = np.arange(len(inside)) - (np.cumsum(size) - size)[of]
    masses = [*np.split(counts, np.cumsum(size)[:-1]), leaf_mass]
    depth = np.array([-(-max(len(m) - 1, 0).bit_length() // STEP) for m in masses])
    first, biases, node = np.zeros((CLASSES + 1, max(1, depth.max())), np.int64), [], 0
    for c, m in enumerate(masses):
        full = np.zeros(1 << (STEP * depth[c]))
        full[: len(m)] = m
        for level in range(depth[c]):
            below = full.reshape(1 << (STEP * (level + 1)), -1).sum(1).reshape(-1, WIDTH)
            first[c, level] = node
            biases.append(_log_shares(below))
            node += len(below)
    unknown, known = float(max(head.once, 1)), float(leaf_mass.sum())
    share = np.array([m.sum() for m in masses])
    share[-1] += unknown
    with np.errstate(divide="ignore"):
        known_share = np.log10(known / (known + unknown)) if known else -30.0
    tables = [np.zeros((1 << _bits(head.total, CLASS_BITS, CLASS_TOKENS), CLASSES + 1), np.float32), np.zeros((1 << _bits(head.total, CHOICE_BITS, CHOICE_TOKENS), WIDTH), np.float32)]
    return Model(cls, rank, depth, first, STEP * int(depth[-1]), np.log10(np.maximum(leaf_mass, 1e-9)), known_share, np.log10(unknown / (known + unknown)), _log_shares(share), np.concatenate([np.zeros((0, WIDTH), np.float32), *biases]), *tables)


def contexts(tokens: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Hashes of what comes before each token: the last word, the last two, the word before the last. A mark stands
    before a text's first word."""
    one, two = np.empty_like(tokens), np.empty_like(tokens)
    one[1:], two[2:] = tokens[:-1], tokens[:-2]
    begin = first[:-1]
    one[begin] = BEFORE
    two[begin] = BEFORE
    second = begin + 1
    second = second[second < first[1:]]
    two[second] = BEFORE
    return np.stack([K.mix(one + K.U(1)), K.mix(one * K.U(0x9E3779B97F4A7C15) + two), K.mix(two + K.U(3))])


def choices(m: Model, cls: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """The choices below the class, level after level: number of the token, node and branch; and how many are on upper levels."""
    depth = m.depth[cls]
    at, node, branch, upper = [], [], [], 0
    for level in range(int(depth.max(initial=0))):
        here = np.flatnonzero(depth > level)
        c, r = cls[here], rank[here]
        shift = STEP * (depth[here] - 1 - level)
        at.append(here)
        node.append(m.first[c, level] + (r >> (shift + STEP)))
        branch.append((r >> shift) & (WIDTH - 1))
        upper += len(here) if level < PAIR_LEVELS else 0
    none = [np.zeros(0, np.int64)]
    return np.concatenate(at or none), np.concatenate(node or none), np.concatenate(branch or none), upper


#: Rows of a table: one array for each feature, for the cases (tokens or choices) in turn, or the first of them.
Rows = list[np.ndarray]


def class_rows(m: Model, before: np.ndarray) -> Rows:
    return list((before >> K.U(65 - len(m.by_class).bit_length())).astype(np.int64))


def choice_rows(m: Model, before: np.ndarray, at: np.ndarray, node: np.ndarray, upper: int) -> Rows:
    """Rows of the last word, and on upper levels of the last two, each with a node."""
    key = node.astype(np.uint64) * K.U(0xD6E8FEB86659FD93)
    hashes = np.concatenate([before[0][at] ^ key, before[1][at[:upper]] ^ key[:upper]])
    rows = ((hashes * K.U(0x9E3779B97F4A7C15)) >> K.U(65 - len(m.by_choice).bit_length())).astype(np.int64)
    return [rows[: len(at)], rows[len(at) :]]


def _values(bias: np.ndarray, table: np.ndarray, rows: Rows, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The exponentials of each case's values, their sums, and the value at the chosen place."""
    x = np.take(table, rows[0], axis=0)
    for r in rows[1:]:
        x[: len(r)] += np.take(table, r, axis=0)
    x += bias
    np.minimum(x, 60, out=x)
    value = np.take(x, np.arange(len(x)) * x.shape[1] + chosen)
    np.exp(x, out=x)
    return x, x @ np.ones(x.shape[1], np.float32), value


def _log10(total: np.ndarray, value: np.ndarray) -> np.ndarray:
    return np.maximum((value.astype(float) - np.log(np.maximum(total, 1e-30).astype(float))) / np.log(10), -30.0)


def log10_parts(m: Model, cls: np.ndarray, rank: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each token the log10 probability of its class, and that of the choices below."""
    of_class, below = np.empty(len(cls)), np.empty(len(cls))
    for lo in range(0, len(cls), BATCH):
        part = slice(lo, lo + BATCH)
        c, near = cls[part], before[:, part]
        _, total, value = _values(m.class_bias, m.by_class, class_rows(m, near), c)
        of_class[part] = _log10(total, value)
        at, node, branch, upper = choices(m, c, rank[part])
        _, total, value = _values(np.take(m.node_bias, node, axis=0), m.by_choice, choice_rows(m, near, at, node, upper), branch)
        below[part] = np.bincount(at, _log10(total, value), len(c))
    return of_class, below


class Trainer:
    """Gradient steps on a copy of a model's weights, and how often each row was touched."""

    def __init__(self, m: Model, rate: float = RATE):
        self.m = replace(m, by_class=m.by_class.copy(), by_choice=m.by_choice.copy())
        self.rate = rate
        tables = self.m.by_class, self.m.by_choice
        self.squares = [np.full(len(t), 1.0, np.float32) for t in tables]
        self.touched = [np.zeros(len(t), np.uint32) for t in tables]
        self.spare = [np.zeros(len(t), np.int32) for t in tables]

    def _descend(self, which: int, table: np.ndarray, rows: Rows, gradient: np.ndarray) -> None:
        """One step on the given rows of a table; each has the gradient of its case. Whole rows are put as one value each."""
        flat, width = np.concatenate(rows), table.shape[1]
        if not len(flat):
            return
        number, spare = np.arange(len(flat), dtype=np.int32), self.spare[which]
        np.put(spare, flat, number)  # one of a row's places stands for it
        stands = np.take(spare, flat)
        own = stands == number
        at = np.take(np.cumsum(own) - 1, stands)
        unique = flat[own]
        columns = gradient.T.astype(np.float64)
        total = np.empty((width, len(unique)))
        for j in range(width):
            total[j] = np.bincount(at, np.concatenate([columns[j, : len(r)] for r in rows]), len(unique))
        total = np.ascontiguousarray(total.T, np.float32)
        squares = np.take(self.squares[which], unique) + np.einsum("ij,ij->i", total, total) / width
        np.put(self.squares[which], unique, squares)
        np.put(self.touched[which], unique, np.take(self.touched[which], unique) + np.bincount(at, minlength=len(unique)).astype(np.uint32))
        total *= (self.rate / np.sqrt(squares))[:, None]
        new, one = np.take(table, unique, axis=0), np.dtype((np.void, 4 * width))
        new -= total
        np.put(table.view(one).reshape(-1), unique, new.view(one).reshape(-1))

    def learn(self, cls: np.ndarray, rank: np.ndarray, before: np.ndarray) -> None:
        m = self.m
        for lo in range(0, len(cls), BATCH):
            part = slice(lo, lo + BATCH)
            c, near = cls[part], before[:, part]
            at, node, branch, upper = choices(m, c, rank[part])
            for which, table, bias, rows, chosen in ((0, m.by_class, m.class_bias, class_rows(m, near), c), (1, m.by_choice, np.take(m.node_bias, node, axis=0), choice_rows(m, near, at, node, upper), branch)):
                p, total, _ = _values(bias, table, rows, chosen)
                p /= np.maximum(total, 1e-30)[:, None]
                place = np.arange(len(p)) * p.shape[1] + chosen
                np.put(p, place, np.take(p, place) - 1)
                self._descend(which, table, rows, p)


CHANGES = "block long, n binary, change binary"  # of BLOCK_ROWS rows of a table; blocks of both tables in turn


def _binary(rows: np.ndarray) -> pa.Array:
    """The rows of an array as binary values."""
    raw = np.ascontiguousarray(rows).view(np.uint8).reshape(len(rows), -1)
    offsets = np.arange(len(rows) + 1, dtype=np.int32) * raw.shape[1]
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, pa.py_buffer(offsets), pa.py_buffer(raw.tobytes())])


def _gradients(shared):
    def run(batches):
        head, m = shared.value
        trainer = Trainer(m)
        for b in batches:
            for s in K.slices(b.column(0)):
                tokens, first = token_hashes(s)
                _, cls, rank = m.places(head, tokens)
                trainer.learn(cls, rank, contexts(tokens, first))
        for which, (new, old) in enumerate(((trainer.m.by_class, m.by_class), (trainer.m.by_choice, m.by_choice))):
            touched = trainer.touched[which].reshape(-1, BLOCK_ROWS)
            used = np.flatnonzero(touched.any(1))
            blocks = [t.reshape(-1, BLOCK_ROWS, t.shape[1]) for t in (new, old)]
            for lo in range(0, len(used), 64):
                at = used[lo : lo + 64]
                yield pa.RecordBatch.from_arrays([pa.array(at * 2 + which), _binary(touched[at]), _binary((blocks[0][at] - blocks[1][at]).astype(np.float16))], names=["block", "n", "change"])

    return run


def _averaged(batches):
    """Weighted means of the changes of each block; all of a block's changes are in one partition."""
    totals: dict[int, list[np.ndarray]] = {}
    for b in batches:
        for block, n, change in zip(b.column(0).to_pylist(), b.column(1), b.column(2), strict=True):
            times = np.frombuffer(n.as_buffer(), np.uint32).astype(np.float32)
            x = np.frombuffer(change.as_buffer(), np.float16).reshape(len(times), -1) * times[:, None]
            if block in totals:
                totals[block][0] += times
                totals[block][1] += x
            else:
                totals[block] = [times, x]
    for block, (times, x) in totals.items():
        mean = (x / np.maximum(times, 1)[:, None]).astype(np.float32)
        yield pa.RecordBatch.from_arrays([pa.array([block]), pa.array([times.tobytes()], pa.binary()), pa.array([mean.tobytes()], pa.binary())], names=["block", "n", "change"])


def train(spark: SparkSession, texts: DataFrame, head: Head, model: Model, rounds: int = ROUNDS) -> Model:
    """Weights after all rounds. Each round's driver gets the tables, whatever the input."""
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    for r in range(rounds):
        shared = spark.sparkContext.broadcast((head, model))
        part = texts.where(F.pmod(F.xxhash64("text"), F.lit(rounds)) == r).select("text")
        changes = part.mapInArrow(_gradients(shared), CHANGES).repartition(n, "block").mapInArrow(_averaged, CHANGES).select("block", "change").toArrow()
        tables = [model.by_class.copy(), model.by_choice.copy()]
        for block, raw in zip(changes["block"].to_pylist(), changes["change"], strict=True):
            table = tables[block % 2]
            table[block // 2 * BLOCK_ROWS : (block // 2 + 1) * BLOCK_ROWS] += np.frombuffer(raw.as_buffer(), np.float32).reshape(-1, table.shape[1])
        model = replace(model, by_class=tables[0], by_choice=tables[1])
        shared.destroy()
    return model


SCORED = "uid long, doc_id long, held_out boolean, n_tokens long, n_known long, base double, score double, tail array<long>, place array<double>"


def _score(shared):
    def run(batches):
        from pyspark import TaskContext

        head, m = shared.value
        once = np.log10(head.once_weight)
        uid = TaskContext.get().partitionId() << 33
        for b in batches:
            for s in K.slices(b.column(2)):
                tokens, first = token_hashes(s)
                at, cls, rank = m.places(head, tokens)
                counts = np.where(at >= 0, head.counts[at], 0) if len(head.counts) else np.zeros(len(tokens), np.int64)
                of_class, below = log10_parts(m, cls, rank, contexts(tokens, first))
                # a word outside the classes: as if unknown, and what a known one has beyond that but for its weight
                rare = cls == CLASSES
                place = m.known + below - m.leaves[np.where(rare, rank, 0)] - m.unknown
                score = of_class + np.where(rare, m.unknown + np.where(counts > 0, place + once, 0.0), below)
                share = np.log10(counts + 1.0)
                begin = first[:-1]
                unseen = np.flatnonzero(counts == 0)
                cuts = pa.array(np.searchsorted(unseen, first).astype(np.int32))
                lists = [pa.ListArray.from_arrays(cuts, pa.array(x)) for x in (K.signed(tokens[unseen]), place[unseen])]
                n = s.hi - s.lo
                sums = [np.add.reduceat(x, begin) for x in ((counts > 0).astype(np.int64), share, score)]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(uid, uid + n)), b.column(0).slice(s.lo, n), b.column(1).slice(s.lo, n), pa.array(np.diff(first)), *map(pa.array, sums), *lists], names=[x.split()[0] for x in SCORED.split(", ")])
                uid += n

    return run


@dataclass
class Fitted:
    head: Head
    model: Model
    counts: DataFrame  # (w, c) of all training words


def fit(texts: DataFrame, head_size: int = HEAD, rounds: int = ROUNDS) -> Fitted:
    """Counts and weights from all rows of texts (text)."""
    counts = written(texts.mapInArrow(_count, "w long, c long").groupBy("w").agg(F.sum("c").alias("c")), "counts")
    head = head_of(counts, head_size)
    return Fitted(head, train(texts.sparkSession, texts, head, initial(head, leaf_masses(counts, head)), rounds), counts)


def score(docs: DataFrame, head_size: int = HEAD, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of each row of docs."""
    held_out = F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(7)) == 2
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out.alias("held_out"), F.coalesce("text", F.lit("")).alias("text"))
    fitted = fit(rows.where("not held_out").select("text"), head_size, rounds)
    head = fitted.head
    shared = docs.sparkSession.sparkContext.broadcast((head, fitted.model))
    scored = written(rows.mapInArrow(_score(shared), SCORED), "scored")
    base = float(np.log10(head.total + head.distinct + 1.0))
    columns = ["doc_id", "held_out", "n_tokens", F.col("n_known"), F.col("base"), F.col("score")]
    if len(head.words) < head.distinct:
        tail = fitted.counts.where(_bin() < head.least).select("w", "c")
        lists = F.explode(F.arrays_zip("tail", "place")).alias("t")
        weight = F.log10(F.when(F.col("c") == 1, F.lit(head.once_weight)).otherwise(F.col("c")))
        met = scored.select("uid", lists).select("uid", F.col("t.tail").alias("w"), F.col("t.place").alias("place")).join(tail, "w").groupBy("uid").agg(F.count("*").alias("known"), F.sum(F.log10(F.col("c") + 1.0)).alias("share"), F.sum(F.col("place") + weight).alias("placed"))
        scored = scored.join(met, "uid", "left")
        columns[3:] = [F.col(a) + F.coalesce(b, F.lit(zero)) for a, b, zero in (("n_known", "known", 0), ("base", "share", 0.0), ("score", "placed", 0.0))]
    known, share, placed = columns[3:]
    return scored.select("doc_id", "held_out", "n_tokens", known.alias("n_known"), F.lit(head.total).cast("long").alias("train_tokens"), (share - F.col("n_tokens") * base).alias("base_score"), placed.alias("score"))
