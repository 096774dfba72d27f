"""Three sites, 36 one-letter keys: samples, cuts, batches, pull sequences and the final order."""

import pytest
from pyspark.sql import functions as F

from keyroute import workloads
from keyroute.operators import gather, schedule

SEQUENCES = {0: "131323233322", 1: "121133131312", 2: "122323122323"}


@pytest.fixture(scope="module")
def plan(spark):
    return workloads.worked_example(spark)


def test_samples(plan):
    got = {}
    for r in plan.samples.orderBy("site", "_k0").collect():
        got[r["site"] + 1] = got.get(r["site"] + 1, "") + r["_k0"]
    assert got == {1: "BHKMS", 2: "DFMPSW", 3: "BDEJLRW"}


def test_cuts(plan, spark):
    assert [c[0] for c in plan.boundaries.cuts] == ["F", "M"]
    assert [c[0] for c in workloads.worked_example(spark, edge="low").boundaries.cuts] == ["F", "L"]  # the next groups begin with G and N


def test_ranges_are_equal(plan):
    counts = plan.routed.groupBy("range_id").count().collect()
    assert sorted((r["range_id"], r["count"]) for r in counts) == [(0, 12), (1, 12), (2, 12)]


def test_batches(plan):
    rows = schedule.round_robin(plan.routed, 2, 3).orderBy("send_order").collect()
    sent = {}
    for r in rows:
        at = (r["site"] + 1, r["batch_no"] + 1, r["range_id"] + 1)
        sent[at] = sent.get(at, "") + r["_k0"]
    first = {(1, 1): "AB", (1, 2): "GH", (1, 3): "NS", (2, 1): "CD", (2, 2): "GM", (2, 3): "NP", (3, 1): "AB", (3, 2): "JJ", (3, 3): "PR"}
    later = {(1, 2, 2): "HK", (2, 2, 1): "FF", (2, 2, 3): "RS", (3, 2, 1): "CD", (3, 2, 2): "KL", (3, 2, 3): "TW", (1, 3, 2): "LM", (2, 3, 3): "TW", (3, 3, 1): "EE"}
    assert sent == {(s, 1, r): k for (s, r), k in first.items()} | later


def test_pull_sequences(plan):
    got = {}
    for r in plan.sequence.orderBy("range_id", "pos_in_range").collect():
        got[r["range_id"]] = got.get(r["range_id"], "") + str(r["site"] + 1)
    assert got == SEQUENCES


def test_order(plan):
    keys = [r["key"] for r in plan.result().orderBy("pos").collect()]
    assert "".join(keys) == "".join(sorted("".join(workloads.EXAMPLE.values())))


def test_a_wrong_sequence_is_not_sorted():
    """Calling site 2 for its two F before site 3 for its two E gives an unsorted result; the right one is sorted."""

    def pulled(first):
        calls = [int(c) for c in first + SEQUENCES[1] + SEQUENCES[2]]
        return "".join(gather.iter_host(calls, [None, *(iter(workloads.EXAMPLE[s]) for s in (1, 2, 3))]))

    right = pulled(SEQUENCES[0])
    wrong = pulled("131323232233")
    assert right == "".join(sorted(right))
    assert wrong != "".join(sorted(wrong))


def test_step_loads(plan):
    """While each site sends six keys: range after range floods one owner, round robin does not."""
    loads = {}
    for name, sent in (("rr", schedule.round_robin(plan.routed, 2, 3)), ("seq", schedule.sequential(plan.routed))):
        rows = schedule.step_load(sent, 6).where(F.col("step") == 0).collect()
        loads[name] = [sum(r["n"] for r in rows if r["range_id"] == k) for k in range(3)]
    assert loads == {"rr": [6, 6, 6], "seq": [12, 6, 0]}
