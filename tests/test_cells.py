import numpy as np
import pytest

from equicenter.functions import metrics
from equicenter.operators import cells, ladder


def plain(x, known, reach, metric, most=10**9):
    """Rows that open centers, each compared with all before it."""
    vec, opened = [*known], []
    for i, row in enumerate(x):
        if len(opened) < most and not (vec and (metrics.block(metric, row[None], np.array(vec)) <= reach).any()):
            opened.append(i)
            vec.append(row)
    return opened


@pytest.mark.parametrize("metric", ["euclidean", "manhattan", "chebyshev", "hamming"])
@pytest.mark.parametrize("dims", [1, 2, 3, 5])
@pytest.mark.parametrize("whole", [True, False])
def test_cells_equal_comparing_with_all(metric, dims, whole):
    rng = np.random.default_rng(dims)
    x = rng.normal(0, 100, (1200, dims))
    x = np.round(x) if whole else x
    reach = 1 if metric == "hamming" else [2, 8, 20, 40, 150][dims - 1]
    known = x[:600][plain(x[:600], [], reach, metric)]
    assert ladder.greedy(x[:600], np.arange(600), np.empty(0), reach, metric, 10**9) == plain(x[:600], [], reach, metric)
    for most in (10**9, 70, 5, 0):
        assert ladder.greedy(x[600:], np.arange(600), known, reach, metric, most) == plain(x[600:], known, reach, metric, most)
    assert (ladder.earliest_center(x, known, reach, metric) == (metrics.block(metric, x, known) <= reach).argmax(1)).all()


def test_places_a_reach_apart_and_far_from_zero():
    """Distances equal to the reach, on both sides of cells' edges, and coordinates too large for cells."""
    grid = np.stack(np.meshgrid(*[np.arange(-3.0, 4.0)] * 3), -1).reshape(-1, 3) * 10
    for x in (grid, grid + 1e9):
        for reach in (10.0, np.nextafter(10.0, 0), 0.0):
            assert ladder.greedy(x, np.arange(len(x)), np.empty(0), reach, "euclidean", 10**9) == plain(x, [], reach, "euclidean")


def test_few_pairs_are_compared(monkeypatch):
    """Points against thousands of centers: before, every batch was compared with all of them."""
    seen = [0]

    def counted(f):
        def run(metric, x, c):
            seen[0] += len(x) * (len(c) if f is metrics.block else 1)
            return f(metric, x, c)

        return run

    monkeypatch.setattr(ladder, "block", counted(metrics.block))
    monkeypatch.setattr(cells, "block", counted(metrics.block))
    monkeypatch.setattr(cells, "paired", counted(metrics.paired))
    rng = np.random.default_rng(1)
    known = np.stack(np.meshgrid(*[np.arange(14.0)] * 3), -1).reshape(-1, 3) * 100
    x = rng.uniform(0, 1400, (20_000, 3))
    ladder.greedy(x, np.arange(len(x)), known, 90.0, "euclidean", 10**9)
    assert seen[0] < len(x) * len(known) / 5


def test_pass_of_many_centers_equals_the_order_of_the_stream(spark):
    rng = np.random.default_rng(2)
    x = np.round(rng.uniform(0, 1000, (2000, 3)))
    frame = spark.createDataFrame([(i, row.tolist(), "a", i) for i, row in enumerate(x)], "id long, vec array<double>, group string, seq long")
    states, _ = ladder.threshold_pass(ladder.ordered_chunks(frame, 6), np.array([60.0]), 4000)
    assert states[0].done and states[0].ids == plain(x, [], 120.0, "euclidean")
    assert len(states[0].ids) > 2 * cells.MANY


def test_only_the_farthest_rows_come_back(spark):
    """Of ties the smallest id; distances at hand count."""
    from equicenter.operators import traversal

    rows = [(9, [0.0, 5.0], 9.0), (4, [5.0, 0.0], 9.0), (2, [7.0, 0.0], 1.0), (6, [0.0, 0.0], 0.0)]
    frame = spark.createDataFrame(rows, "id long, vec array<double>, distance double").coalesce(1)
    found = [traversal.farthest_rows(frame, np.zeros((1, 2)), "euclidean", known).collect() for known in (False, True)]
    assert [[(r["id"], r["distance"]) for r in f] for f in found] == [[(2, 7.0)], [(4, 5.0)]]
