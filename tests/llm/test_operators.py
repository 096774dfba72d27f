"""Each operator against its plain version, and on odd and empty tables."""

import hashlib
import math
import random
import sys
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from keyroute.llm import line_chunks, maxent_lm, minmax_dedup, piece_codec, quality_rules, range_coder, spaced_seeds, suffix_radix, token_counts, window_index
from keyroute.llm import textkernel as K
from keyroute.llm.queries import tokenizer
from keyroute.llm.store import fresh_path

from . import brute
from .conftest import sentence

BPE, PIECES = "byte_bpe_50k.json", "piece_bpe_32k.model"


def pairs(texts):
    return list(enumerate(texts))


def by_id(df, *columns):
    return {r["doc_id"]: tuple(r[c] for c in columns) if len(columns) > 1 else r[columns[0]] for r in df.collect()}


# --- language-model scoring ---


def held_out(i):
    return zlib.crc32(("" if i is None else str(i)).encode()) % 7 == 2


@pytest.mark.parametrize("head", [maxent_lm.HEAD, 40])
def test_lm_base_is_exact(docs, texts, head):
    got = by_id(maxent_lm.score(docs, head), "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")
    tokens = {i: [*brute.words((t or "").encode().lower().decode("utf-8")), None] for i, t in pairs(texts)}
    counts = Counter(w for i, ws in tokens.items() if not held_out(i) for w in ws)
    n, v = sum(counts.values()), len(counts)
    for i, ws in tokens.items():
        h, n_tokens, known, total, base, score = got[i]
        assert (h, n_tokens, known, total) == (held_out(i), len(ws), sum(w in counts for w in ws), n)
        assert base == pytest.approx(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in ws))
        assert score < 0


def test_lm_beats_its_base_on_held_out_texts(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    row = maxent_lm.score(df).where("held_out").agg(F.sum("score").alias("s"), F.sum("base_score").alias("b")).first()
    assert row["s"] > row["b"]


def lm_head(rng, n, least=1):
    words = np.unique(rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2))
    counts = np.maximum(n // np.arange(1, len(words) + 1), least)
    rng.shuffle(counts)
    return maxent_lm.Head(words, counts, int(counts.sum()), len(words), int((counts == 1).sum()), int((counts == 2).sum()))


def lm_leaves(head, bits):
    once = head.words[head.counts == 1]
    return np.bincount((once >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits) * head.once_weight


def every_share(head, m, before):
    """log10 of each known word's probability behind the given hashes, and of the unknown word's."""
    _, cls, rank = m.places(head, head.words)
    of_class, below = maxent_lm.log10_parts(m, cls, rank, np.repeat(before[:, None], len(cls), 1))
    rare = cls == maxent_lm.CLASSES
    known = of_class + np.where(rare, m.known + below - m.leaves[np.where(rare, rank, 0)] + np.log10(head.once_weight), below)
    none, _ = maxent_lm.log10_parts(m, np.array([maxent_lm.CLASSES]), np.array([0]), before[:, None])
    return known, none[0] + m.unknown


@pytest.mark.parametrize("n", [3, 60, 3000])
def test_lm_probabilities_sum_to_one(n):
    rng = np.random.default_rng(n)
    head = lm_head(rng, n)
    m = maxent_lm.initial(head, lm_leaves(head, 6))
    assert m.leaf_bits == 6 and len(m.by_class) >= 4096
    known, unknown = every_share(head, m, np.zeros(3, np.uint64))
    of = head.counts / (head.total + head.once * (head.once_weight - 1) + max(head.once, 1) + 0.0)
    assert 10**known == pytest.approx(np.where(head.counts == 1, of * head.once_weight, of), rel=1e-3)
    trainer = maxent_lm.Trainer(m)
    tokens = rng.choice(head.words, 5000)
    before = maxent_lm.contexts(tokens, np.array([0, len(tokens)]))
    _, cls, rank = m.places(head, tokens)
    trainer.learn(cls, rank, before)
    for at in (0, 7):
        known, unknown = every_share(head, trainer.m, before[:, at])
        assert (10**known).sum() + 10**unknown == pytest.approx(1, abs=1e-3)


def test_lm_every_known_word_uses_its_context():
    rng = np.random.default_rng(2)
    head = lm_head(rng, 3000)
    m = maxent_lm.initial(head, lm_leaves(head, 6))
    _, cls, rank = m.places(head, head.words)
    assert len(set(zip(cls[head.counts > 1].tolist(), rank[head.counts > 1].tolist()))) == (head.counts > 1).sum()
    mass = np.bincount(cls, head.counts)[: maxent_lm.CLASSES]
    assert mass.min() > 0 and (cls == maxent_lm.CLASSES).sum() == head.once
    alone = int(np.argmax(head.counts))
    for x, y in ((cls == 3, cls == 6), (cls == 6, cls == maxent_lm.CLASSES)):
        a, b, x, y = head.words[alone], head.words[(alone + 1) % 3], head.words[np.flatnonzero(x)[0]], head.words[np.flatnonzero(y)[-1]]
        tokens = np.tile(np.array([a, x, b, y], np.uint64), 4000)
        trainer = maxent_lm.Trainer(m)
        before = maxent_lm.contexts(tokens, np.array([0, len(tokens)]))
        _, c, r = m.places(head, tokens)
        trainer.learn(c, r, before)
        of_class, below = maxent_lm.log10_parts(trainer.m, c, r, before)
        start, start_below = maxent_lm.log10_parts(m, c, r, before)
        assert (of_class + below)[-4:].sum() > (start + start_below)[-4:].sum() + 4
        other, other_below = maxent_lm.log10_parts(trainer.m, c[-4:], r[-4:], before[:, [-2, -1, -4, -3]])  # behind what never stands there
        assert (of_class + below)[-4:][[1, 3]].sum() > (other + other_below)[[1, 3]].sum() + 1


def test_lm_score_recomputed(docs, texts):
    """The score of each text from the fitted weights, word by word in plain Python."""
    training = docs.where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) != 2).select(F.coalesce("text", F.lit("")).alias("text"))
    fitted = maxent_lm.fit(training)
    head, m = fitted.head, fitted.model
    seen = Counter(w for i, t in pairs(texts) if not held_out(i) for w in [*brute.words((t or "").encode().lower().decode()), None])
    once, twice = sum(c == 1 for c in seen.values()), sum(c == 2 for c in seen.values())
    assert (head.once, head.twice, head.distinct) == (once, twice, len(seen))
    weight = min(1.0, (2 * twice + 1) / (once + 1))

    def hashes(words):
        raw = b" ".join(w for w in words if w is not None)
        got = maxent_lm.token_hashes(K.Slice(0, 1, np.frombuffer(raw, np.uint8), np.array([0, len(raw)])))[0]
        return dict(zip([*[w for w in words if w is not None], None], got.tolist(), strict=True))

    def softmax(bias, table, rows):
        x = [sum(float(table[r][j]) for r in rows) + float(bias[j]) for j in range(len(bias))]
        top = max(x)
        total = math.log(sum(math.exp(v - top) for v in x)) + top
        return [(v - total) / math.log(10) for v in x]

    place = {int(w): i for i, w in enumerate(head.words)}
    leaf_mass = Counter()
    of = hashes(list(seen))
    for w, c in seen.items():
        if c == 1:
            leaf_mass[of[w] >> (64 - m.leaf_bits) if m.leaf_bits else 0] += weight
    got = by_id(maxent_lm.score(docs), "score")
    for i, t in pairs(texts[:24] + texts[30:40]):
        if texts[i] != t:
            continue
        words = [*brute.words((t or "").encode().lower().decode()), None]
        mine, total = hashes(words), 0.0
        h = np.array([mine[w] for w in words], np.uint64)
        before = maxent_lm.contexts(h, np.array([0, len(h)]))
        for k, w in enumerate(words):
            at = place.get(mine[w])
            cls = int(m.cls[at]) if at is not None else maxent_lm.CLASSES
            near = before[:, k : k + 1]
            total += softmax(m.class_bias, m.by_class, np.concatenate(maxent_lm.class_rows(m, near)))[cls]
            if at is None:
                total += math.log10(max(once, 1) / (max(once, 1) + sum(leaf_mass.values())))
                continue
            rank = int(m.rank[at]) if cls < maxent_lm.CLASSES else (mine[w] >> (64 - m.leaf_bits) if m.leaf_bits else 0)
            for level in range(int(m.depth[cls])):
                up = maxent_lm.STEP * (int(m.depth[cls]) - level)
                node = int(m.first[cls, level]) + (rank >> up)
                rows = np.concatenate(maxent_lm.choice_rows(m, near, np.array([0]), np.array([node]), int(level < maxent_lm.PAIR_LEVELS)))
                assert len(rows) == (2 if level < maxent_lm.PAIR_LEVELS else 1)
                total += softmax(m.node_bias[node], m.by_choice, rows)[rank >> (up - maxent_lm.STEP) & (maxent_lm.WIDTH - 1)]
            if cls == maxent_lm.CLASSES:
                total += math.log10(sum(leaf_mass.values()) / (max(once, 1) + sum(leaf_mass.values()))) + math.log10(weight / leaf_mass[rank])
        assert got[i] == pytest.approx(total, rel=1e-3, abs=1e-2)


def test_lm_odd_and_empty(odd, none, spark, texts):
    got = maxent_lm.score(odd)
    assert got.count() == len(texts) + 2
    twins = {(r["base_score"], r["score"]) for r in got.where("doc_id = 3").collect()}
    assert len(twins) == 1
    assert maxent_lm.score(none).collect() == []
    lone = next(i for i in range(100) if held_out(i))
    only = spark.createDataFrame([(lone, "a b")], "doc_id long, text string")
    assert [(r["n_known"], r["train_tokens"], r["base_score"], r["score"]) for r in maxent_lm.score(only).collect()] == [(0, 0, 0.0, 0.0)]


# --- near duplicates ---


@pytest.mark.parametrize("words,percent", [(3, 85), (5, 80)])
def test_near_duplicates(docs, texts, words, percent):
    got = by_id(minmax_dedup.near_duplicates(docs, minmax_dedup.Similarity(words, percent)), "n_shingles", "component_id", "kept")
    assert got == {i: (n, c, i == c) for i, (n, c) in brute.near_components(pairs(texts), words, percent).items()}


def test_star_of_near_copies_is_one_component(spark):
    """Copies that are linked with the centre but not with each other."""
    w = [f"w{i}" for i in range(200)]
    rows = [(100, " ".join(w))]
    for k in range(60):
        v = list(w)
        for j in range(5):
            v[(k * 3 + j * 37) % 200] = f"c{k}-{j}"
        rows.append((k, " ".join(v)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = by_id(minmax_dedup.near_duplicates(df, minmax_dedup.Similarity(3, 85)), "component_id")
    assert got == {i: c for i, (_, c) in brute.near_components(rows, 3, 85).items()}
    assert set(got.values()) == {0}


def test_near_duplicates_keep_one_row(odd, none, docs, texts):
    left = minmax_dedup.deduplicate(odd)
    assert left.columns == odd.columns
    assert left.where("doc_id = 3").count() == 1
    assert left.where(F.coalesce(F.trim("text"), F.lit("")) == "").count() == odd.where(F.coalesce(F.trim("text"), F.lit("")) == "").count()
    assert minmax_dedup.deduplicate(none).collect() == []
    want = len({c if n else (i, "empty") for i, (n, c) in brute.near_components(pairs(texts), 5, 80).items()})
    assert minmax_dedup.deduplicate(docs).count() == want


def test_components_of_a_long_chain(spark):
    from keyroute.llm.components import components

    edges = spark.createDataFrame([(i, i + 1) for i in range(60) if i != 30] + [(100, 101), (7, 7)], "a long, b long")
    got = {r["node"]: r["root"] for r in components(edges).collect()}
    assert got == {i: 0 if i <= 30 else 31 for i in range(61)} | {100: 100, 101: 100}
    assert components(edges.limit(0)).collect() == []


# --- token counts, and ids in files ---


def library_ids(texts):
    from tokenizers import Tokenizer

    return [e.ids for e in Tokenizer.from_file(tokenizer(BPE)).encode_batch([t or "" for t in texts], add_special_tokens=False)]


def test_token_counts_and_cache(docs, texts, odd, none, spark):
    cache = token_counts.fresh_cache(spark)
    want = {i: (len((t or "").encode()), len(ids), len(ids) > 512) for (i, t), ids in zip(pairs(texts), library_ids(texts), strict=True)}
    for _ in range(2):  # the second time everything comes from the cache
        got = by_id(token_counts.count_tokens(docs, tokenizer(BPE), cache), "n_bytes", "n_tokens", "over_limit")
        assert got == want
        assert spark.read.parquet(cache).count() == len({t or "" for t in texts})
    assert token_counts.count_tokens(odd, tokenizer(BPE), cache).count() == odd.count()
    assert spark.read.parquet(cache).count() == len({t or "" for t in texts})
    assert token_counts.count_tokens(none, tokenizer(BPE), cache).collect() == []


def test_counts_of_later_batches_come_from_the_cache(docs, texts, spark):
    cache = token_counts.fresh_cache(spark)
    twice = docs.union(docs.withColumn("doc_id", F.col("doc_id") + 1000))
    got = by_id(token_counts.count_tokens(twice, tokenizer(BPE), cache, 3), "n_tokens")
    want = {i: len(ids) for i, ids in enumerate(library_ids(texts))}
    assert got == want | {i + 1000: n for i, n in want.items()}
    assert spark.read.parquet(cache).count() == len({t or "" for t in texts})


def test_chunks_are_encoded_as_the_library_does():
    from keyroute.llm.bpe_chunks import ChunkEncoder

    rng = random.Random(2)
    parts = ["a", "b", " ", "  ", "\n", "\t", " ", "　", "é", "12", "'s", "<|endoftext|>", "!", "日"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 12))) for _ in range(3000)]
    e = ChunkEncoder(tokenizer(BPE), capacity=100)
    for lo in range(0, len(texts), 500):
        ids, sizes = e.encode(texts[lo : lo + 500])
        at = np.concatenate([[0], np.cumsum(sizes)])
        assert [ids[i:j].tolist() for i, j in zip(at[:-1], at[1:], strict=True)] == library_ids(texts[lo : lo + 500])
        assert e.count(texts[lo : lo + 500]).tolist() == sizes.tolist()


@pytest.mark.parametrize("n", [1, 2, 2047, 2048, 2049, 300_000])
def test_coder_round_trip(n):
    ids = (np.random.default_rng(n).zipf(1.3, n) % 3000).astype(np.int32)
    f = range_coder.quantised(np.bincount(ids, minlength=3000))
    b = range_coder.encode_block(ids, f)
    parts = b["payload"], b["states"], b["marks"], b["mark_words"]
    assert (range_coder.decode_block(n, *parts, f) == ids).all()
    step = range_coder.STRIDE * range_coder.LANES
    if n > step:
        assert (range_coder.decode_block(n, *parts, f, since=1, until=2) == ids[step : 2 * step]).all()
    row = {"n_tokens": n} | b
    assert np.concatenate([x for _, x in range_coder.ranges(row, f)]).tolist() == ids.tolist()
    assert all((x == ids[at : at + len(x)]).all() and at < n - n // 4 and at + len(x) > n // 4 for at, x in range_coder.ranges(row, f, n // 4, n - n // 4))


def test_ids_in_files(docs, texts, odd, none, spark):
    path = fresh_path(spark, "ids")
    range_coder.write_ids(docs, tokenizer(BPE), 2, path)
    got, at = by_id(range_coder.read_ids(spark, path), "start", "n_tokens", "ids_crc32"), 0
    for i, ids in enumerate(library_ids(texts)):
        ids = [*ids, 2]
        assert got[i] == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    every = [i for ids in library_ids(texts) for i in [*ids, 2]]
    lo, hi = at // 3, at // 3 + 2 * range_coder.STRIDE
    assert [(r["position"], r["id"]) for r in range_coder.read_span(spark, path, lo, hi).orderBy("position").collect()] == list(enumerate(every))[lo:hi]
    for df in (odd, none):
        path = fresh_path(spark, "ids")
        range_coder.write_ids(df, tokenizer(BPE), 2, path)
        rows = range_coder.read_ids(spark, path).orderBy("start").collect()
        assert len(rows) == df.count()
        ids = [r["doc_id"] for r in rows]
        assert ids == sorted(ids, key=lambda x: (x is not None, x or 0))


# --- decontamination ---


@pytest.mark.parametrize("broadcast_bytes", [spaced_seeds.BROADCAST_BYTES, 0])
def test_decontamination(spark, docs, texts, odd, none, monkeypatch, broadcast_bytes):
    monkeypatch.setattr(spaced_seeds, "BROADCAST_BYTES", broadcast_bytes)
    passage = texts[23].split()[25:60]
    changed = [w if k % 9 else "other" for k, w in enumerate(passage)]
    items = [(1, " ".join(passage)), (2, " ".join(changed)), (3, texts[5]), (4, "no such words are in any of the texts at all here"), (5, None), (None, texts[6]), (7, "one two")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = by_id(spaced_seeds.report(docs, bench), "n_items", "contaminated")
    for i, t in pairs(texts):
        found = brute.leaked(t, [x for x in items if x[1]], spaced_seeds.MASKS, spaced_seeds.LEAST_TOKENS, spaced_seeds.ONE_IN_WRONG)
        assert got[i] == (len(found), bool(found)), (i, found)
    assert sum(c for _, c in got.values()) >= 6
    left = spaced_seeds.clean(docs, bench)
    assert left.columns == docs.columns and {r["doc_id"] for r in left.collect()} == {i for i, (_, c) in got.items() if not c}
    assert spaced_seeds.clean(odd, bench).columns == odd.columns
    assert spaced_seeds.clean(docs, bench.limit(0)).count() == len(texts)
    assert spaced_seeds.report(none, bench).collect() == []


# --- repeated passages ---


def test_repeated_words(docs, texts, odd, none):
    for batches in (1, 2, 3):
        got = by_id(window_index.report(docs, batches), "n_words", "n_removed", "kept_sha256")
        assert got == brute.cut_words(pairs(texts), 20)
    assert sum(r for _, r, _ in got.values()) > 300
    assert window_index.report(odd).count() == odd.count()
    assert len({r["kept_sha256"] for r in window_index.report(odd).where("doc_id = 3").collect()}) == 1
    assert window_index.report(none).collect() == []
    text = by_id(window_index.deduplicate(docs), "text")
    assert all(hashlib.sha256(text[i].encode()).hexdigest() == got[i][2] for i in got)


def test_runs_are_compacted(spark):
    index = window_index.RunIndex(spark, buckets=2)
    seen = []
    for hashes in ([1, 2, 2], [3, 4], [1, 5], [5, 6]):
        seen.append({r["h"] for r in index.add(spark.createDataFrame([(h,) for h in hashes], "h long")).collect()})
        if len(index.runs) > 2:
            index.compact()
    assert seen == [{2}, set(), {1}, {5}]
    assert len(index.runs) == 2


def test_repeated_bytes(docs, texts, odd, none):
    got = by_id(suffix_radix.report(docs), "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert got == brute.cut_bytes(pairs(texts), 200)
    assert suffix_radix.report(odd).count() == odd.count()
    twins = suffix_radix.report(odd).where("doc_id = 3").collect()
    assert all(r["n_removed"] == r["n_bytes"] for r in twins)
    assert suffix_radix.report(none).collect() == []
    kept = by_id(suffix_radix.deduplicate(docs), "kept")
    assert all(hashlib.sha256(kept[i]).hexdigest() == got[i][3] for i in got)


def test_leftmost_minimum():
    v = np.random.default_rng(0).integers(0, 5, 200).astype(np.uint64)
    for width in (1, 2, 7, 16, 33):
        got = K.leftmost_minimum(v, width)
        assert got.tolist() == [i + int(np.argmin(v[i : i + width])) for i in range(len(v) - width + 1)]


# --- quality rules ---


def test_statistics(docs, texts):
    from pyspark.sql import SparkSession

    labels = SparkSession.getActiveSession().createDataFrame([], "doc_id long, quality int")
    got = by_id(quality_rules.report(docs, labels), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
    for i, t in pairs(texts):
        w = brute.words(t)
        times = Counter(zip(w, w[1:], w[2:], strict=False))
        inside = {i + k for i, x in enumerate(zip(w, w[1:], w[2:], strict=False)) if times[x] > 1 for k in range(3)}
        seen, dups = set(), 0
        for line in (t or "").split("\n"):
            if brute.words(line):
                dups += line in seen
                seen.add(line)
        failed = len(w) < 50 or 100 * len(inside) > 50 * len(w)
        assert got[i] == (len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in t or ""), dups, len(inside), failed, not failed), i


def test_rules_are_learned_and_applied(spark):
    d, l = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = quality_rules.report(d, l).join(l, "doc_id").groupBy("quality", "base_failed", "kept").count().collect()
    n = {(r["quality"], r["base_failed"], r["kept"]): r["count"] for r in got}
    assert n[0, False, False] > 0.8 * (n[0, False, False] + n.get((0, False, True), 0))
    assert n.get((1, False, False), 0) < 0.02 * n[1, False, True]


def test_learning_a_known_rule():
    rng = np.random.default_rng(3)
    x = {"a": rng.random(900), "b": rng.random(900), "c": rng.random(900)}
    bad = (x["a"] > 0.7) & (x["b"] < 0.4)
    rules = quality_rules.learn(x, bad)
    found = np.logical_or.reduce([quality_rules.covers(r, x) for r in rules])
    assert (found == bad).mean() > 0.98
    assert quality_rules.learn(x, np.zeros(900, bool)) == []


def test_rules_odd_and_empty(spark, odd, none, docs):
    labels = spark.createDataFrame([(1, 0), (1, 1), (None, 0), (2, None), (4, 1)], "doc_id long, quality int")
    assert quality_rules.keep(odd, labels).columns == odd.columns
    assert quality_rules.keep(none, labels).collect() == []
    assert quality_rules.keep(docs, labels).count() == quality_rules.report(docs, labels).where("kept").count()


# --- pieces ---


def test_pieces_equal_the_library(docs, texts, odd, none):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=tokenizer(PIECES))
    want = {i: sp.encode(t or "") for i, t in pairs(texts)}
    encoded = piece_codec.encode(docs, tokenizer(PIECES))
    assert by_id(encoded, "piece_ids") == want
    assert by_id(piece_codec.decode(encoded, tokenizer(PIECES)), "decoded") == {i: sp.decode(ids) for i, ids in want.items()}
    got = by_id(piece_codec.report(docs, tokenizer(PIECES)), "n_pieces", "ids_crc32", "round_trip")
    assert got == {i: (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), sp.decode(ids) == (texts[i] or "")) for i, ids in want.items()}
    assert piece_codec.encode(odd, tokenizer(PIECES)).count() == odd.count()
    assert piece_codec.report(none, tokenizer(PIECES)).collect() == []


def test_pair_rule_is_that_of_merging():
    model = piece_codec.PieceModel(tokenizer(PIECES))
    rng, ids = random.Random(5), sorted(model.ids.values())
    joins = [(rng.choice([-1, *rng.sample(ids, 3)]), rng.choice(ids)) for _ in range(3000)]
    for i in rng.sample(ids, 1000):  # neighbours that merging may join
        p = model.pieces[i]
        joins += [(model.ids[p[:k]], model.ids[p[k:]]) for k in range(1, len(p)) if p[:k] in model.ids and p[k:] in model.ids]
    seen = set()
    for a, b in joins:
        want = model.merged((model.pieces[a] if a >= 0 else "") + model.pieces[b]) == ([a, b] if a >= 0 else [b])
        assert model._follows(a, b) == want, (a, b)
        seen.add(want)
    assert seen == {True, False}


def test_matches_of_known_pairs_cost_no_call(monkeypatch):
    """A word whose pairs of pieces are known takes a fixed number of calls, not some for each match or character."""
    model = piece_codec.PieceModel(tokenizer(PIECES))
    word = "▁" + sentence(random.Random(8), 40).replace(" ", "")
    calls = [0]

    def count(frame, event, arg):
        calls[0] += event == "call"

    first = model.segment(word)
    sys.setprofile(count)
    try:
        again = model.segment(word)
    finally:
        sys.setprofile(None)
    assert again == first == model.merged(word)
    assert calls[0] <= 5
    monkeypatch.setattr(piece_codec, "PAIRS", 7)  # forgets within the word
    assert model.segment(word) == first
    assert piece_codec.PieceModel(tokenizer(PIECES)).segment(word) == first


def test_viterbi_of_a_unigram_model():
    model = piece_codec.PieceModel(tokenizer(PIECES))
    model.kind = piece_codec.UNIGRAM
    word = "▁internationalise"
    best = [0.0] + [-math.inf] * len(word)
    for e in range(1, len(word) + 1):
        for s in range(e):
            i = model.ids.get(word[s:e])
            if i is not None:
                best[e] = max(best[e], best[s] + model.scores[i])
    ids = model.segment(word)
    assert "".join(model.pieces[i] for i in ids) == word
    assert sum(model.scores[i] for i in ids) == pytest.approx(best[-1])


# --- line dedup ---


def test_line_chunks(docs, texts, odd, none):
    got = by_id(line_chunks.report(docs), "n_lines", "n_removed", "kept_md5")
    want = {i: (n, r, hashlib.md5(t.encode()).hexdigest()) for i, (n, r, t) in brute.cut_lines(pairs(texts)).items()}
    assert got == want
    assert sum(r for _, r, _ in want.values()) > 10
    left = line_chunks.deduplicate(odd)
    assert left.columns == odd.columns and left.count() == odd.count()
    assert len({r["text"] for r in left.where("doc_id = 3").collect()}) == 1
    assert line_chunks.report(none).collect() == []
    shorter = by_id(line_chunks.deduplicate(docs), "text", "n_chars")
    assert all(t is None or len(t) == n for t, n in shorter.values())


def test_short_passages_lose_lines(spark):
    """Runs of a few lines that another text has too: the share of them that loses a line, by length."""
    rng = random.Random(4)

    def line():
        return " ".join(str(rng.randrange(10**6)) for _ in range(6))

    shares = {2: 0.3, 3: 0.65, 4: 0.85, 6: 0.97}
    for n, share in shares.items():
        rows = []
        for k in range(150):
            passage = [line() for _ in range(n)]
            rows += [(2 * k + j, "\n".join([line(), line(), *passage, line(), line()])) for j in range(2)]
        got = by_id(line_chunks.report(spark.createDataFrame(rows, "doc_id long, text string")), "n_removed")
        assert all(got[2 * k] == 0 and got[2 * k + 1] <= n for k in range(150))
        assert sum(got[2 * k + 1] > 0 for k in range(150)) >= share * 150, n
