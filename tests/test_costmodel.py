"""The operation counts, their inequalities and the run measures."""

import pytest

from centroid_engine.operators import metrics
from centroid_engine.plans import costmodel as cm


def test_worked_counts():
    n, k, m, x = 100, 4, 10, 5
    assert cm.cost_serial(n, k, m) == 4000
    assert cm.cost_shuffle(n, k, m, x) == 2800
    assert cm.cost_combine(n, k, m, x) == 924
    assert cm.cost_combine(n, k, m, x, "audited") == 1200


def test_break_even_of_the_model():
    assert [cm.breakeven_model(100, k, 10) for k in (2, 3, 4, 10)] == [None, 3, 2, 2]


def test_exact_region():
    for k in range(2, 13):
        for x in range(1, 22):
            assert bool(cm.shuffle_wins(k, x)) == (cm.cost_shuffle(1000, k, 3, x) <= cm.cost_serial(1000, k, 3) + 1e-9)
            if k > 2 and x > 3:
                assert cm.shuffle_wins(k, x)
    assert not cm.combine_wins(1000, 4, 1, 1) and all(cm.combine_wins(1000, 4, m, x) for m in range(2, 9) for x in range(1, 22))


def test_published_table_disagrees_with_the_model(spark):
    rows = cm.published_breakeven(spark).collect()
    shuffle = {(r["n_million"], r["k"]): r for r in rows if r["variant"] == "shuffle"}
    assert all(r["model_nodes"] is None for (n, k), r in shuffle.items() if k == 2)
    assert not shuffle[100, 2]["agrees"] and shuffle[10, 10]["agrees"]


def test_speedup_and_breakeven(spark):
    runs = spark.createDataFrame([("serial", 10, 4, 1, 100.0), ("shuffle", 10, 4, 1, 150.0), ("shuffle", 10, 4, 2, 90.0), ("combine", 10, 4, 1, 120.0)], "variant string, n bigint, k int, x int, seconds double")
    got = {r["variant"]: r for r in metrics.breakeven(runs, 20).collect()}
    assert got["shuffle"]["nodes"] == 2 and not got["shuffle"]["censored"] and got["combine"]["censored"]
    table = metrics.speedup_table(runs.where("variant = 'shuffle'")).orderBy("x").collect()
    assert table[1]["speedup"] == pytest.approx(150 / 90) and table[1]["efficiency"] == pytest.approx(150 / 180)


def test_overhead_fit():
    truth = [{"n": n, "x": x, "seconds": 2 + 0.001 * n + 0.5 * x + 0.01 * n / x} for n in (100, 1000, 5000) for x in (1, 2, 4)]
    got = metrics.fit_overhead(truth)
    assert got["fixed"] == pytest.approx(2, abs=1e-6) and got["per_node"] == pytest.approx(0.5, abs=1e-6)
