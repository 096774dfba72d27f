"""Byte-level BPE of many texts by a tokenizers file, with one encoding of each distinct chunk.

A space that follows a character other than white space always begins a new pre-token of byte-level
BPE, and merges stay within pre-tokens. Cutting a text before each such space therefore changes no id,
and the chunks (mostly words) repeat. Texts where that cut is not clean (white space before a space, a
special string) are given whole to the library.
"""

from __future__ import annotations

import functools
import os
import re

import numpy as np

_UNCLEAN = re.compile(r"\s ")
_ENDS_OPEN = re.compile(r"\s\Z")
JOINED = 2_000  # chunks given to the library in one string


class Numbers(dict):
    """Numbers of chunks by first use; the unseen ones wait to be learned."""

    def __init__(self):
        super().__init__()
        self.unseen: list[str] = []

    def __missing__(self, chunk: str) -> int:
        number = self[chunk] = len(self)
        self.unseen.append(chunk)
        return number


CAPACITY = 1_400_000  # chunks that a worker remembers, some 350 MB


class ChunkEncoder:
    """Ids of texts. Known chunks are forgotten when there are more than capacity of them."""

    def __init__(self, path: str, capacity: int = CAPACITY):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.capacity = capacity
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        size = self.library.get_vocab_size()
        self.opens = np.fromiter(((self.library.id_to_token(i) or "").startswith("Ġ") for i in range(size)), bool, size)
        self.size = size
        self._forget()

    def _forget(self) -> None:
        self.index = Numbers()
        self.start, self.length, self.pool, self.used = np.zeros(1024, np.int64), np.zeros(1024, np.int32), np.zeros(4096, np.int32), 0

    def _whole(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, chunks: list[str], number: int) -> None:
        """Ids of chunks as parts() gives them, the first with the given number: with a mark in front, the
        beginning of a text; else what follows a space."""
        alone, joined = [], []
        for i, c in enumerate(chunks):
            (alone if not c or c[0] == " " or _ENDS_OPEN.search(c) else joined).append(i)
        for lo in range(0, len(joined), JOINED):
            at = joined[lo : lo + JOINED]
            flat = np.array(self._whole(["".join([" " + chunks[i] for i in at])])[0], np.int32)
            self._put(np.array(at) + number, flat, np.flatnonzero(self.opens[flat]))
        texts = [chunks[i][1:] if chunks[i][:1] == " " else " " + chunks[i] for i in alone]
        for i, ids in zip(alone, self._whole(texts), strict=True):
            self._put(np.array([i + number]), np.array(ids, np.int32), np.zeros(1, np.int64))

    def _put(self, numbers: np.ndarray, flat: np.ndarray, starts: np.ndarray) -> None:
        if len(starts) != len(numbers):
            raise AssertionError("chunks and their first ids disagree")
        while len(self.index) > len(self.start):
            self.start, self.length = np.concatenate([self.start, np.zeros_like(self.start)]), np.concatenate([self.length, np.zeros_like(self.length)])
        while self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        self.pool[self.used : self.used + len(flat)] = flat
        self.start[numbers] = starts + self.used
        self.length[numbers] = np.diff(np.append(starts, len(flat)))
        self.used += len(flat)

    def parts(self, text: str) -> list[str] | None:
        if _UNCLEAN.search(text) or any(s in text for s in self.special):
            return None
        parts = text.split(" ")
        parts[0] = " " + parts[0]
        return parts

    def chunked(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, dict[int, np.ndarray]]:
        """Chunk numbers of all clean texts, their count in each text, and the ids of the other texts."""
        if len(self.index) > self.capacity:
            self._forget()
        flat: list[str] = []
        counts, odd = np.zeros(len(texts), np.int64), []
        for i, t in enumerate(texts):
            parts = self.parts(t)
            if parts is None:
                odd.append(i)
            else:
                counts[i] = len(parts)
                flat += parts
        known = len(self.index)
        numbers = np.fromiter(map(self.index.__getitem__, flat), np.int64, len(flat))
        if self.index.unseen:
            unseen, self.index.unseen = self.index.unseen, []
            self._learn(unseen, known)
        return numbers, counts, dict(zip(odd, (np.array(x, np.int32) for x in self._whole([texts[i] for i in odd])), strict=True))

    def count(self, texts: list[str]) -> np.ndarray:
        numbers, counts, odd = self.chunked(texts)
        total = np.concatenate([[0], np.cumsum(self.length[numbers], dtype=np.int64)])
        at = np.concatenate([[0], np.cumsum(counts)])
        out = total[at[1:]] - total[at[:-1]]
        for i, ids in odd.items():
            out[i] = len(ids)
        return out

    def histogram(self, texts: list[str]) -> np.ndarray:
        """How often each id occurs in texts."""
        numbers, _, odd = self.chunked(texts)
        chunk, times = np.unique(numbers, return_counts=True)
        ids, where = self._expand(chunk)
        out = np.bincount(ids, weights=np.repeat(times, where), minlength=self.size)
        for x in odd.values():
            out += np.bincount(x, minlength=self.size)
        return out.astype(np.int64)

    def _expand(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        length = self.length[numbers].astype(np.int64)
        ends = np.cumsum(length)
        at = np.arange(ends[-1] if len(ends) else 0) + np.repeat(self.start[numbers] - (ends - length), length)
        return self.pool[at], length

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids, one text after another, and the number of ids of each text."""
        numbers, counts, odd = self.chunked(texts)
        ids, length = self._expand(numbers)
        total = np.concatenate([[0], np.cumsum(length)])
        at = total[np.concatenate([[0], np.cumsum(counts)])]
        sizes = np.diff(at)
        if odd:
            pieces = [odd.get(i, ids[at[i] : at[i + 1]]) for i in range(len(texts))]
            sizes, ids = np.array([len(p) for p in pieces], np.int64), np.concatenate(pieces)
        return ids, sizes


@functools.cache
def encoder(path: str) -> ChunkEncoder:
    """One encoder for a path in each worker process."""
    return ChunkEncoder(path)
