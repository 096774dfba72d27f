"""Plain versions of the operators for small inputs."""

from __future__ import annotations

import hashlib
import re
from collections import Counter, defaultdict

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall((text or "").encode())


def shingle_set(text, k):
    w = words((text or "").encode().lower().decode())
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()


def near_components(docs, k, percent):
    """docs: list of (id, text) with unique ids; id to (set size, component)."""
    sets = {i: shingle_set(t, k) for i, t in docs}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    where = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            where[x].append(i)
    common = Counter((a, b) for ids in where.values() for n, a in enumerate(ids) for b in ids[n + 1 :])
    for (a, b), c in common.items():
        if 100 * c >= percent * (len(sets[a]) + len(sets[b]) - c):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def cut_words(docs, n):
    """docs in order of id; id to (words, removed, digest of kept words)."""
    seen, out = set(), {}
    for i, t in docs:
        w = words(t)
        gone = [False] * len(w)
        for s in range(len(w) - n + 1):
            key = tuple(w[s : s + n])
            if key in seen:
                gone[s : s + n] = [True] * n
            seen.add(key)
        left = [x for x, g in zip(w, gone, strict=True) if not g]
        out[i] = (len(w), len(w) - len(left), hashlib.sha256(b" ".join(left)).hexdigest())
    return out


def cut_bytes(docs, n):
    raw = [(i, (t or "").encode()) for i, t in docs]
    times = Counter(b[s : s + n] for _, b in raw for s in range(len(b) - n + 1))
    out = {}
    for i, b in raw:
        gone = [False] * len(b)
        for s in range(len(b) - n + 1):
            if times[b[s : s + n]] > 1:
                gone[s : s + n] = [True] * n
        runs = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        left = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out[i] = (len(b), len(b) - len(left), runs, hashlib.sha256(left).hexdigest())
    return out


def line_chunks(text):
    """First and last line of each chunk, by the fixed rule."""
    v = [int(hashlib.md5(x.encode()).hexdigest()[:7], 16) for x in text.split("\n")]
    cuts = [i for i in range(len(v)) if (v[i] + (31 * v[i - 1] if i else 0)) % 1_000_003 % 4]
    return list(zip(cuts, cuts[1:], strict=False))


def cut_lines(docs):
    """docs: (id, text) with unique ids, in order of id; id to (lines, removed, kept text)."""
    seen, out = set(), {}
    for i, t in docs:
        if t is None:
            out[i] = (0, 0, "")
            continue
        lines, gone = t.split("\n"), set()
        for first, last in line_chunks(t):
            body = "\n".join(lines[first : last + 1])
            if body in seen:
                gone.update(range(first, last + 1))
            seen.add(body)
        out[i] = (len(lines), len(gone), "\n".join(x for k, x in enumerate(lines) if k not in gone))
    return out


def leaked(text, items, masks, least, one_in):
    """Items found in text by comparing all alignments that share a seed."""
    split = re.compile(r"[!-/:-@\[-`{-~\x20\x09-\x0D]+")

    def tokens(t):
        return [x for x in split.split((t or "").lower()) if x]

    w, found = tokens(text), set()
    for item, t in items:
        x = tokens(t)
        for m in masks:
            at = [k for k, c in enumerate(m) if c == "1"]
            for i in range(len(w) - len(m) + 1):
                for j in range(len(x) - len(m) + 1):
                    if all(w[i + k] == x[j + k] for k in at):
                        same = [0 <= i + k < len(w) and 0 <= j + k < len(x) and w[i + k] == x[j + k] for k in range(1 - least, least)]
                        if max(sum(same[s : s + least]) for s in range(least)) * one_in >= min(least, len(x)) * (one_in - 1):
                            found.add(item)
    return found
