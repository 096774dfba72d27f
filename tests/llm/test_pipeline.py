"""The corpus pipeline: stages in order, each on what the one before kept."""

from collections import Counter

import pytest

import corpus_pipeline
from keyroute.llm.store import written
from keyroute.llm.tables import table

from . import brute


def test_stages(spark, small):
    docs = table(spark, small, "documents")
    columns, sizes = docs.columns, [docs.count()]
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = written(stage(spark, docs, small), name)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == columns
        rows = {r["doc_id"]: r["text"] for r in docs.collect()}
        got = {r["doc_id"]: r["text"] for r in out.collect()}
        assert set(got) <= set(rows)
        if name == "line_dedup":
            assert got == {i: t for i, (_, _, t) in brute.cut_lines(sorted(rows.items())).items()}
        elif name == "near_duplicates":
            assert set(got) == {c if n else i for i, (n, c) in brute.near_components(sorted(rows.items()), 5, 80).items()}
        elif name == "pieces":
            assert got == rows
        docs = out
        sizes.append(docs.count())
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_duplicates", "decontamination", "pieces"]
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.5 * sizes[0]


@pytest.fixture(scope="module")
def strange(spark, texts):
    """Nulls in every column, empty and very long texts, repeated rows, and columns with operators' own names."""
    long = " ".join(f"{w}{i % 977}" for i, w in enumerate(["lorem", "ipsum", "dolor", "sit", "amet"] * 30_000))
    rows = [(i if i % 6 else None, t, None if i % 4 else "en", "s", len(t) if t and i % 3 else None, i, None, i * 2, "x", None) for i, t in enumerate(texts)]
    rows += [(900, long, "en", "s", len(long), 1, None, None, None, 2), (901, long, None, None, None, None, None, None, None, None)] + [rows[3]] * 2 + [(None,) * 10] * 2
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, Row long, spans string, POS long, k_id string, N_LINES int").repartition(3)


@pytest.mark.parametrize("number", range(len(corpus_pipeline.STAGES)))
def test_stage_on_strange_and_on_no_rows(spark, small, strange, number):
    name, stage = corpus_pipeline.STAGES[number]
    out = written(stage(spark, strange, small), name)
    last = number == len(corpus_pipeline.STAGES) - 1
    assert out.columns[: len(strange.columns)] == strange.columns and (last or len(out.columns) == len(strange.columns))
    kept = [c for c in strange.columns if c not in ("text", "n_chars")]
    before, after = (Counter(map(str, df.select(*kept).collect())) for df in (strange, out))
    assert not after - before  # no row is made, and no other column changed
    texts = {r["doc_id"]: r["text"] for r in out.where("doc_id >= 900").collect()}
    if name in ("line_dedup", "pieces"):
        assert after == before and texts[900] == texts[901]
    if name == "near_duplicates":
        assert set(texts) == {900} and out.where("doc_id = 3").count() == 1 and out.where("text is null").count() == strange.where("text is null").count()
    if name == "decontamination":
        assert out.where("text is null").count() == strange.where("text is null").count() and set(texts) == {900, 901}
    if name == "quality_rules":
        assert out.where("text is null or trim(text) = ''").count() == 0
    none = strange.limit(0)
    got = written(stage(spark, none, small), name)
    assert got.collect() == [] and got.columns == out.columns
