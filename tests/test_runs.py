"""Run formation: the traced example, the rules of every eviction, run lengths."""

import random

import pytest
from conftest import SMOKE

from treelake.operators import runs as R
from treelake.operators.runs import Tally, form_local, merge_groups
from treelake.plans import workloads as W
from treelake.plans.cost import io_model, log_outcomes, log_outcomes_flat, merge_levels
from treelake.queries import QUERIES

TRACED = [(0, 0), (1, 8), (2, 12), (3, 23), (3, 17), (2, 9), (2, 3), (2, 1), (1, 5), (2, 20), (2, 11)]


def paths(rows):
    path, out = [], []
    for depth, key in rows:
        path = path[:depth] + [key]
        out.append(tuple(path))
    return out


def runs_of(rows, mem, **options):
    runs = {}
    for run, i, whole in form_local(rows, mem, **options):
        runs.setdefault(run, []).append((i, whole))
    return [runs[k] for k in sorted(runs)]


def test_traced_example():
    rows = [(d, bytes([k])) for d, k in TRACED]
    runs = runs_of(rows, 7)
    assert [[TRACED[i][1] for i, _ in r] for r in runs] == [[0, 8, 3, 9, 12, 17, 23], [0, 5, 11, 20, 8, 1]]
    assert [w for _, w in runs[0]] == [False, False, True, True, True, True, True]


def random_tree(rnd, deepest):
    rows, depth = [(0, b"\0\0")], 0
    for i in range(rnd.randint(1, 60)):
        depth = rnd.randint(1, min(depth + 1, deepest))
        rows.append((depth, bytes([rnd.randint(0, 255), i])))
    return rows


@pytest.mark.parametrize("policy", ["replace", "fill"])
def test_runs_are_sorted_trees(policy):
    rnd = random.Random(5)
    for _ in range(800):
        deepest = rnd.randint(1, 6)
        rows = random_tree(rnd, deepest)
        keys = paths(rows)
        seen, whole = [], []
        for run in runs_of(rows, rnd.randint(deepest + 2, 24), policy=policy):
            mine = [keys[i] for i, _ in run]
            assert mine[0] == keys[0]
            assert all(a < b for a, b in zip(mine, mine[1:], strict=False))
            assert all(k[:-1] in set(mine) for k in mine[1:])
            seen += [i for i, _ in run]
            whole += [i for i, w in run if w]
        assert set(seen) == set(range(len(rows)))
        assert all(seen.count(i) == 1 for i in whole)


def test_small_memory_is_refused():
    with pytest.raises(ValueError):
        form_local([(d, bytes([d])) for d in range(10)], 5)


def test_run_length_is_twice_the_memory():
    rnd = random.Random(1)
    flat = [(0, b"\0")] + [(1, rnd.getrandbits(64).to_bytes(8, "big")) for _ in range(20_000)]
    sizes = [len(r) for r in runs_of(flat, 256)]
    inner = sizes[1:-1]
    assert 1.8 <= sum(inner) / len(inner) / 256 <= 2.2
    assert len(runs_of(flat, 256, policy="fill")) > 1.8 * len(sizes)
    rising = [(0, b"\0")] + [(1, i.to_bytes(4, "big")) for i in range(3000)]
    assert len(runs_of(rising, 256)) == 1
    falling = [(0, b"\0")] + [(1, (9000 - i).to_bytes(4, "big")) for i in range(3000)]
    assert max(len(r) for r in runs_of(falling, 256)) <= 258


def test_single_node_and_chain():
    assert form_local([(0, b"x")], 2) == [(0, 0, False)]  # open to the end: more may follow in another segment
    chain = [(d, b"k") for d in range(200)]
    assert [i for _, i, _ in form_local(chain, 202)] == list(range(200))
    deep = [(d, b"k") for d in range(5000)] + [(2000 + d, b"l") for d in range(3000)]
    for policy in ("replace", "fill"):
        assert {i for _, i, _ in form_local(deep, 5500, policy=policy)} == set(range(8000))


def test_comparisons_stay_among_siblings():
    rnd = random.Random(8)
    for _ in range(50):
        rows, tally = random_tree(rnd, 4), Tally()
        assert form_local(rows, 8, tally=tally) == form_local(rows, 8)
        assert tally.cross == 0
    flat, tally = [(0, b"")] + [(1, rnd.randbytes(4)) for _ in range(4000)], Tally()
    form_local(flat, 64, tally=tally)
    assert 4000 < tally.sibling < 4000 * 3 * 7


def test_cost_model():
    assert io_model(262_144, 128) == {"runs": 1033, "levels": 2, "passes": 3, "io": 6 * 262_144}
    assert io_model(26_843_545_600, 262_144)["passes"] == 2
    assert merge_levels(1, 2) == 0
    assert round(2.718281828459045 ** log_outcomes(13, 3)) == 1296
    assert log_outcomes_flat(13) > log_outcomes(13, 3)
    with pytest.raises(ValueError):
        io_model(10, 2)


def test_merge_groups():
    assert merge_groups(7, [], 3) == [0, 0, 0, 1, 1, 1, 2]
    assert merge_groups(7, [(1, 3), (2, 4), (5, 6)], 3) == [0, 1, 1, 1, 2, 3, 3]
    assert merge_groups(4, [(0, 3)], 3) == [0, 0, 0, 1]


def test_run_shape_is_that_of_the_runs(spark):
    """Same runs, nodes and marks as form_runs, also where ancestors are missing, as in later segments."""
    nodes = W.sales(spark, SMOKE)
    for rows, policy, mem in ((nodes, "replace", 64), (nodes.where("depth > 2"), "replace", 16), (nodes, "fill", 64), (nodes, "replace", 1 << 30)):
        full, thin = (f(rows, mem, policy=policy, segments=1) for f in (R.form_runs, R.run_shape))
        by = ["segment_id", "run_id", "whole_subtree", "seed"]
        assert sorted(map(tuple, full.groupBy(*by).count().collect())) == sorted(map(tuple, thin.groupBy(*by).count().collect()))
        spans = [sorted(tuple(r) for r in R.sibling_run_span(x).select("segment_id", "first_run", "last_run", "runs").collect()) for x in (full, thin)]
        assert spans[0] == spans[1]


def test_counting_runs_carries_no_keys(spark):
    """What only counts runs hands on numbers: no key or payload leaves the task."""
    for name in ("run_stats_sales", "sibling_run_span", "whole_subtree_share", "whole_subtrees_in_memory"):
        plan = QUERIES[name](spark, SMOKE)._jdf.queryExecution().optimizedPlan().toString()
        assert "abs_key" not in plan.split("MapInArrow", 1)[1].split("\n", 1)[0], name


def test_levels_of_a_merge_are_dropped(spark, tmp_path, monkeypatch):
    from treelake.plans import staging

    runs = R.form_runs(W.generate_tree(spark, 3, 60, regular=True), 16, segments=1).cache()
    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    rows, levels = R.merge_runs(runs, "levelled", 8)
    assert levels > 2 and rows.count() == 3661
    assert len([p for p in tmp_path.iterdir() if p.name.startswith("merge-level")]) == 1
