"""SentencePiece encoding and decoding, read from a model file.

An Aho-Corasick automaton over the pieces walks a text once. At each position its output links give
every piece that ends there, and the best way to that position is relaxed:

* unigram models: the greatest sum of piece scores (Viterbi);
* BPE models: the way that merging itself would take. Of the pieces that end at a position one alone
  follows a valid way, in which each two neighbours are what merging their joined text gives; so the
  first valid piece, longest first, is the best one, and ids equal those of merging by rank.

Characters without a piece become byte pieces where the model has them, else the unknown piece. As no
piece holds a space mark behind another character, words are encoded apart and known words looked up.

Defined results: null and empty texts have no pieces; repeated rows are encoded alike; the space mark
U+2581 in a text decodes to a space, as in the library; further columns of any name pass through; an
empty table gives an empty table. Models with a character map or that drop spaces are refused.
"""

from __future__ import annotations

import functools
import hashlib
import itertools
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .bpe_chunks import ChunkEncoder
from .token_counts import text_slices

MARK = "▁"
CAPACITY, PAIRS = 400_000, 300_000  # words and piece pairs that a worker remembers, some 150 MB
NORMAL, UNKNOWN, USER, BYTE = 1, 2, 4, 6  # kinds of pieces in model files
UNIGRAM, BPE = 1, 2


def _fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Field numbers and values of a protocol buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = raw[at]
            at += 1
            value |= (byte & 127) << shift
            if byte < 128:
                return value
            shift += 7

    while at < len(raw):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
            continue
        size = varint() if kind == 2 else 8 if kind == 1 else 4
        yield key >> 3, raw[at : at + size]
        at += size


class PieceModel:
    """Pieces, scores and kinds of a model file."""

    def __init__(self, path: str):
        import ahocorasick

        self.pieces: list[str] = []
        self.scores: list[float] = []
        kinds: list[int] = []
        self.kind, self.dummy = UNIGRAM, True
        with open(path, "rb") as f:
            raw = f.read()
        for number, value in _fields(raw):
            if number == 1:
                piece = dict(_fields(value))
                self.pieces.append(piece.get(1, b"").decode())
                self.scores.append(struct.unpack("<f", piece[2])[0] if 2 in piece else 0.0)
                kinds.append(piece.get(3, NORMAL))
            elif number == 2:
                self.kind = dict(_fields(value)).get(3, UNIGRAM)
            elif number == 3:
                rules = dict(_fields(value))
                self.dummy = bool(rules.get(3, 1))
                if rules.get(2) or rules.get(4, 1) or not rules.get(5, 1):
                    raise ValueError("models that map characters or drop spaces are not supported")
        if self.kind not in (UNIGRAM, BPE):
            raise ValueError("only unigram and BPE models are supported")
        self.unknown = kinds.index(UNKNOWN)
        self.bytes = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, kinds, strict=True)) if k == BYTE}
        self.ids = {p: i for i, (p, k) in enumerate(zip(self.pieces, kinds, strict=True)) if k in (NORMAL, USER)}
        self.by_word = not any(MARK in p.lstrip(MARK) for p in self.ids)
        self.floor = min((self.scores[i] for i in self.ids.values()), default=0.0) - 10.0
        self.automaton = ahocorasick.Automaton()
        for p, i in self.ids.items():
            self.automaton.add_word(p, (i, len(p), {}))  # {}: may it follow the piece of this number?
        self.automaton.make_automaton()
        self.lengths, self._n_pairs = list(map(len, self.pieces)), 0
        self._made: dict[int, tuple[list[float], list[str], list[str]] | None] = {}
        raw_of = {i: bytes([b]) for b, i in self.bytes.items()}
        hidden = [k not in (NORMAL, USER, BYTE, UNKNOWN) for k in kinds]
        self.raw = [b"" if h else raw_of.get(i, b" \xe2\x81\x87 " if i == self.unknown else p.replace(MARK, " ").encode()) for i, (p, h) in enumerate(zip(self.pieces, hidden, strict=True))]

    def _merges(self, text: str) -> Iterator[tuple[float, list[str]]]:
        """Score and parts behind each merge of the neighbours of best rank."""
        parts = list(text)
        while best := max(((self.scores[i], -k) for k in range(len(parts) - 1) if (i := self.ids.get(parts[k] + parts[k + 1])) is not None), default=None):
            k = -best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
            yield best[0], parts

    def merged(self, text: str) -> list[int]:
        """Ids by merging the neighbours of best rank again and again; the rule that segment() must meet."""
        parts = list(text)
        for _, parts in self._merges(text):
            pass
        return [self.ids.get(p, -1) for p in parts]

    def _steps(self, piece: int) -> tuple[list[float], list[str], list[str]] | None:
        """Scores of the merges that make a piece, and its first and last part before each and at the end; None if merging ends elsewhere."""
        if piece not in self._made:
            text = self.pieces[piece]
            parts, scores, first, last = list(text), [], [text[0]], [text[-1]]
            for score, parts in self._merges(text):
                scores.append(score)
                first.append(first[-1] if first[-1] == parts[0] else parts[0])
                last.append(last[-1] if last[-1] == parts[-1] else parts[-1])
            self._made[piece] = ([*scores, -np.inf], first, last) if parts == [text] else None
        return self._made[piece]

    def _follows(self, a: int, b: int) -> bool:
        """May piece b stand behind piece a (a = -1: at a start or behind a character without a piece)?

        That is, does merged() of the joined text give both? Either side goes its own steps, the better one first and
        the left one of equals, until parts of the two merge or no step is left.
        """
        if self._n_pairs >= PAIRS:
            self._n_pairs = 0
            for _, _, known in self.automaton.values():
                known.clear()
        self._n_pairs += 1
        right = self._steps(b)
        if a < 0 or right is None:
            return right is not None
        left = self._steps(a)
        if left is None:
            return False
        (gone, _, ends), (come, begins, _) = left, right
        i = j = 0
        while True:
            across = self.ids.get(ends[i] + begins[j])
            if across is not None and self.scores[across] > gone[i] and self.scores[across] >= come[j]:
                return False
            if gone[i] == come[j] == -np.inf:
                return True
            if gone[i] >= come[j]:
                i += 1
            else:
                j += 1

    def _merging(self, text: str) -> list[int]:
        """The piece that ends at each position on the way there that merging takes; -1 behind a character without one.

        Every match is met here, so it costs no call unless its pair is new.
        """
        last = [-1] * (len(text) + 1)
        for at, (piece, size, known) in self.automaton.iter(text):
            if last[at + 1] < 0:
                before = last[at + 1 - size]
                if before not in known:
                    follows = self._follows(before, piece)  # may forget what is known
                    known[before] = follows
                if known[before]:
                    last[at + 1] = piece
        return last

    def _scoring(self, text: str) -> list[int]:
        """The piece that ends at each position on the way there of greatest score; -1 behind a character without one."""
        n = len(text)
        last, best = [-1] * (n + 1), [0.0] + [-np.inf] * n
        scores, settled = self.scores, 0

        def settle(end: int) -> None:
            nonlocal settled
            for i in range(settled + 1, end):
                if best[i] == -np.inf:
                    best[i] = best[i - 1] + self.floor
            settled = max(settled, end - 1)

        for at, (piece, size, _) in self.automaton.iter(text):
            end = at + 1
            settle(end)
            if best[end - size] + scores[piece] > best[end]:
                last[end], best[end] = piece, best[end - size] + scores[piece]
        return last

    def segment(self, text: str) -> list[int]:
        last = self._merging(text) if self.kind == BPE else self._scoring(text)
        out: list[int] = []
        n, lengths = len(text), self.lengths
        while n:
            piece = last[n]
            if piece >= 0:
                out.append(piece)
                n -= lengths[piece]
            else:
                out += [self.bytes[b] for b in reversed(text[n - 1].encode())] if self.bytes else [self.unknown]
                n -= 1
        return out[::-1]

    def decode(self, ids: np.ndarray) -> str:
        text = b"".join([self.raw[i] for i in ids.tolist()]).decode("utf-8", "replace")
        return text[1:] if self.dummy and text[:1] == " " else text


class PieceEncoder(ChunkEncoder):
    """Ids of texts by a PieceModel, with one walk for each distinct word."""

    def __init__(self, path: str, capacity: int = CAPACITY):
        self.model, self.capacity = PieceModel(path), capacity
        self.size = len(self.model.pieces)
        self._forget()

    def parts(self, text: str) -> list[str]:
        if not text:
            return []
        text = (MARK if self.model.dummy else "") + text.replace(" ", MARK)
        if not self.model.by_word:
            return [text]
        return _SEGMENT.findall(text)

    def _whole(self, texts: list[str]) -> list[list[int]]:
        return [self.model.segment(t) for t in texts]

    def _learn(self, chunks: list[str], number: int) -> None:
        ids = self._whole(chunks)
        length = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter(itertools.chain.from_iterable(ids), np.int32, int(length.sum()))
        self._put(np.arange(number, number + len(chunks)), flat, np.cumsum(length) - length)


_SEGMENT = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")


@functools.cache
def piece_encoder(path: str) -> PieceEncoder:
    return PieceEncoder(path)


def _encoded(column: pa.Array, path: str) -> tuple[np.ndarray, np.ndarray]:
    parts = [piece_encoder(path).encode(texts) for texts in text_slices(column)]
    return tuple(np.concatenate([np.zeros(0, t), *(p[i] for p in parts)]) for i, t in enumerate((np.int32, np.int64)))


def encode(docs: DataFrame, path: str, ids: str = "piece_ids") -> DataFrame:
    """docs with the ids of their text in a further column."""
    while ids.lower() in {c.lower() for c in docs.columns}:
        ids += "_"
    at = docs.columns.index("text")

    def run(batches):
        for b in batches:
            flat, sizes = _encoded(b.column(at), path)
            offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.ListArray.from_arrays(offsets, pa.array(flat))], names=[*b.schema.names, ids])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(ids, T.ArrayType(T.IntegerType()))]))


def decode(docs: DataFrame, path: str, ids: str = "piece_ids", text: str = "decoded") -> DataFrame:
    """docs with the text of their ids in a further column."""
    while text.lower() in {c.lower() for c in docs.columns}:
        text += "_"
    at = docs.columns.index(ids)

    def run(batches):
        model = piece_encoder(path).model
        for b in batches:
            lists = b.column(at)
            flat, ends = lists.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(lists.value_lengths().fill_null(0).to_numpy())])
            out = [model.decode(flat[i:j]) for i, j in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.string())], names=[*b.schema.names, text])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(text, T.StringType())]))


def round_trip(docs: DataFrame, path: str, ids: str = "piece_ids") -> DataFrame:
    """docs with the ids of their text in a further column and the text decoded from them in its place; null stays null.

    One pass, so that a task needs one worker.
    """
    while ids.lower() in {c.lower() for c in docs.columns}:
        ids += "_"
    at = docs.columns.index("text")

    def run(batches):
        model = piece_encoder(path).model
        for b in batches:
            flat, sizes = _encoded(b.column(at), path)
            ends = np.concatenate([[0], np.cumsum(sizes)])
            known = b.column(at).is_valid().to_pylist()
            back = [model.decode(flat[i:j]) if k else None for i, j, k in zip(ends[:-1].tolist(), ends[1:].tolist(), known, strict=True)]
            lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat))
            columns = [pa.array(back, pa.string()) if i == at else c for i, c in enumerate(b.columns)]
            yield pa.RecordBatch.from_arrays([*columns, lists], names=[*b.schema.names, ids])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(ids, T.ArrayType(T.IntegerType()))]))


def report(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_pieces, ids_crc32, and the text decoded from the ids: its digest and whether it is the text."""

    def run(batches):
        model = piece_encoder(path).model
        for b in batches:
            texts = [t or "" for t in b.column(1).to_pylist()]
            flat, sizes = _encoded(b.column(1), path)
            ends = np.concatenate([[0], np.cumsum(sizes)]).tolist()
            crc, same, sha = [], [], []
            for t, i, j in zip(texts, ends[:-1], ends[1:], strict=True):
                crc.append(zlib.crc32(flat[i:j].astype("<u4").tobytes()))
                back = model.decode(flat[i:j])
                same.append(back == t)
                sha.append(hashlib.sha256(back.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes), pa.array(crc, pa.int64()), pa.array(sha, pa.string()), pa.array(same, pa.bool_())], names=["doc_id", "n_pieces", "ids_crc32", "decoded_sha256", "round_trip"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_pieces long, ids_crc32 long, decoded_sha256 string, round_trip boolean")
