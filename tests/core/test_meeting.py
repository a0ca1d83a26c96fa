"""Queries that meet the index inside a task: no pair is exchanged, and the plans with exchanges give the same rows."""

import pytest

from hashsample import queries as methods
from hashsample.operators import meeting

MET = [
    "nn_lsh_l2",
    "nn_lsh_topk",
    "nn_recall",
    "rel_intersect",
    "nn_recall_by_tables",
    "pr_freq_hist",
    "pr_cost",
    "pr_intersection",
    "pr_threshold",
    "pr_law_deciles",
    "pr_single_bucket",
    "pr_topfreq",
    "pr_uniform_control",
    "pr_union",
    "rel_except",
    "rel_union",
    "pr_vanilla",
    "pr_vanilla_trim",
    "w10_strategies",
]


@pytest.mark.parametrize("name", MET)
def test_pairs_are_not_exchanged(spark, sf, name):
    df = methods.QUERIES[name](spark, sf)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Window" not in plan
    if name not in ("w10_strategies", "pr_uniform_control"):
        assert "Join" not in plan


@pytest.mark.parametrize("name", MET)
def test_same_rows_with_exchanges(spark, sf, name, monkeypatch):
    one = sorted(map(str, methods.QUERIES[name](spark, sf).collect()))
    monkeypatch.setattr(meeting, "MEETING_BYTES", 0)
    two = methods.QUERIES[name](spark, sf)
    assert one and one == sorted(map(str, two.collect()))


def test_repeated_ids_take_the_exchange(spark):
    from hashsample.families.srp import SRP

    d = spark.createDataFrame([(1, [1.0, 2.0]), (1, [1.0, -2.0])], "id long, vec array<double>")
    assert meeting.meet(SRP(2, 1, 2), d, d) is None and meeting.meet(SRP(2, 1, 2), d, d.limit(0)) is None


def test_all_neurons_need_no_join(spark, sf):
    """Every neuron of every document comes of matrix products, not of a join of inputs and weights."""
    plan = methods.QUERIES["net_forward_full"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Join" not in plan


def test_prediction_needs_no_join_of_inputs(spark, sf):
    """After the step, the only tables read are the documents, once, and no weights are joined."""
    plan = methods.QUERIES["net_predict"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Join" not in plan


def test_every_number_of_tables_is_swept(spark, sf):
    """One row for each number of tables up to the largest; none between is left out, and each table adds what the smaller index has not found."""
    from hashsample.plans import workloads as w

    got = {r.tables: (r.candidates, r.found) for r in methods.QUERIES["nn_recall_by_tables"](spark, sf).collect()}
    assert sorted(got) == list(range(1, 31))
    read = [got[n] for n in sorted(got)]
    assert all(a <= c and b <= d for (a, b), (c, d) in zip(read, read[1:]))
    pairs = methods.QUERIES["pr_union"](spark, sf).selectExpr("count(*)", "count_if(item_id = query_id div 4)").first()
    assert got[w.L] == tuple(pairs)


def test_union_leaves_in_runs_of_items(spark, sf, monkeypatch):
    """Pairs of a block of queries follow each other item by item, which files hold in few bytes; with blocks of any size the pairs are the same, once each."""
    import numpy as np

    def pairs():
        t = methods.QUERIES["pr_union"](spark, sf).toArrow()
        return t.column("query_id").to_numpy(), t.column("item_id").to_numpy()

    query, item = pairs()
    assert (item[1:] != item[:-1]).sum() < len(item) / 4
    monkeypatch.setattr(meeting, "CELLS", 500 * 3)
    monkeypatch.setattr(meeting, "ROWS", 64)
    again = pairs()
    one, two = (set(zip(q.tolist(), i.tolist())) for q, i in ((query, item), again))
    assert one == two and len(one) == len(item) == len(again[1])


def test_new_places_of_each_table():
    """Against sets, also where buckets are empty or missing and where the target is not found."""
    import numpy as np

    r = np.random.default_rng(5)
    codes, live = r.integers(0, 4, (50, 6)), r.random(50) > 0.2
    b = meeting.Buckets(np.arange(50) * 3, codes, live, None)
    lo, hi = b.spans(r.integers(0, 5, (40, 6)), r.random(40) > 0.1)
    for x, y in zip(lo, hi):
        sets, seen, new = [set(b.members[i:j].tolist()) for i, j in zip(x, y)], set(), []
        for s in sets:
            new.append(len(s - seen))
            seen |= s
        for at in (0, 7, 49):
            got, first = b.new_places(x, y, at)
            assert got.tolist() == new and first == next((t for t, s in enumerate(sets) if at in s), -1)
        assert b.new_places(x, y, None)[1] == -1
