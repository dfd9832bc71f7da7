import itertools
import random

import pytest
from pyspark.sql import functions as F

from neardup.operators import routing, slicing


def test_fine_bounds_worked_example():
    assert slicing.fine_bounds(list(range(1, 11)), 0.8) == [1, 2, 3, 4, 6, 8]
    assert slicing.fine_bounds([7, 7], 0.8) == [7]
    with pytest.raises(ValueError):
        slicing.fine_bounds([], 0.8)


@pytest.mark.parametrize("counts, want", [([2, 3, 4, 5, 2, 1], [5, 4, 5, 3]), ([2, 3, 4, 10, 2, 1], [5, 4, 10, 3])])
def test_merge_worked_examples(counts, want):
    for merge in (slicing.merge_greedy, slicing.merge_optimal):
        groups = merge(counts, 4)
        assert [sum(counts[i] for i in g) for g in groups] == want


def test_optimal_merge_is_optimal():
    rnd = random.Random(1)
    for _ in range(20):
        counts, s = [rnd.randint(0, 9) for _ in range(7)], rnd.randint(1, 4)
        target = sum(counts) / s

        def cost(cuts, counts=counts, s=s, target=target):
            edges = [0, *cuts, len(counts)]
            return sum((sum(counts[a:b]) - target) ** 2 for a, b in itertools.pairwise(edges)) + (s - len(edges) + 1) * target**2

        best = min(cost(c) for g in range(s) for c in itertools.combinations(range(1, len(counts)), g))
        groups = slicing.merge_optimal(counts, s)
        assert cost([g[0] for g in groups[1:]]) == pytest.approx(best)


GRID = slicing.Grid([[0.0, 300.0], [0.0, 300.0]], 0.9)


@pytest.mark.parametrize("vec, rho, cells", [((100, 500), 1, [2]), ((100, 500), 1.3, [2]), ((280, 500), 1, [2, 3]), ((280, 500), 1.3, [2, 3]), ((1, 500), 1, [2]), ((300, 300), 1, [0, 1, 2, 3])])
def test_worked_routes(spark, vec, rho, cells):
    df = spark.createDataFrame([(1, list(vec))], "page_id long, len_vec array<int>")
    got = routing.route(df, GRID, 0.9, rho).collect()
    assert sorted(r.cell_id for r in got) == cells
    assert [r.cell_id for r in got if r.is_home] == [GRID.locate(vec)]


def test_enlarging_factor():
    assert routing.rho_from(0, 0) == 1
    assert routing.rho_from(0.02, 0.05) == pytest.approx(1.05 * 1.02 / (0.95 * 0.98))
    assert routing.rho_from(0.02, 0.05, one_sided=True) == pytest.approx(1.05 / (0.95 * 0.98))
    with pytest.raises(ValueError):
        routing.rho_from(0, 1)
    with pytest.raises(ValueError):
        routing.bounding_box("x", 0.8, 0.9)


def test_larger_factor_widens_and_home_is_routed(spark):
    rnd = random.Random(2)
    df = spark.createDataFrame([(k, [rnd.randint(1, 900) for _ in range(3)]) for k in range(60)], "page_id long, len_vec array<int>")
    grid = slicing.build_grid(df, 3, 0.8)
    before = set()
    for rho in (1.0, 1.1, 1.3):
        rows = routing.route(df, grid, 0.8, rho).collect()
        now = {(r.page_id, r.cell_id) for r in rows}
        assert before <= now and len(now) == len(rows)
        assert sum(r.is_home for r in rows) == 60
        before = now


def test_assignments_cover_all_cells_and_one_machine_is_balanced(spark):
    from neardup.plans.metrics import imbalance_of, load_imbalance

    rnd = random.Random(3)
    df = spark.createDataFrame([(k, [int(rnd.lognormvariate(4, 1)) + 1 for _ in range(2)]) for k in range(200)], "page_id long, len_vec array<int>")
    grid = slicing.build_grid(df, 2, 0.8)
    cells = slicing.cell_counts(df, grid)
    assert sum(n for _, n in cells) == 200
    for method in ("zorder", "lpt", "round_robin", "one_to_one"):
        g = slicing.assign_machines(grid, cells, 5, method)
        assert set(g.machine_of) == {c for c, _ in cells} and set(g.machine_of.values()) <= set(range(5))
        assert load_imbalance(df, g).first()[0] >= 1
    one = slicing.assign_machines(grid, cells, 1)
    assert load_imbalance(df, one).first()[0] == 1
    assert [imbalance_of(x) for x in ([4, 4, 4, 4], [8, 4, 2, 2], [10, 0, 0, 0, 0])] == [1, 2, 5]
    assert grid.home(F.lit(None)) is not None


def test_machines_dont_depend_on_the_number_of_cells(spark, monkeypatch):
    """Above the table's bound pages meet on the same machines as below it."""
    from neardup.operators import compare, routing

    rnd = random.Random(3)
    rows = [(k, "en", [rnd.randint(1, 60) for _ in range(3)]) for k in range(300)]
    df = spark.createDataFrame(rows, "page_id long, lang string, len_vec array<int>")
    grid = slicing.build_grid(df, 3, 0.8)
    cells = slicing.cell_counts(df, grid)
    for g in (*(slicing.assign_machines(grid, cells, s, "zorder") for s in (1, 7, 12)), slicing.assign_machines(grid, cells[:40], 5, "lpt"), slicing.Grid(grid.bounds, 0.8, {}, 6)):
        def places(g=g):
            home = df.select("page_id", compare.home_place(g, "machine").alias("place")).collect()
            out = compare.sent(df, g, 0.8, 1.1).select("page_id", "place").collect()
            return sorted(map(tuple, home)), sorted(map(tuple, out))

        table = places()
        with monkeypatch.context() as m:
            m.setattr(routing, "TABLE_CELLS", 8)
            assert places() == table
