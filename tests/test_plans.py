"""Networks by the 0-1 principle, measures against recomputed figures, pipelines."""

import duckdb
import pytest

from pagesort import registry
from pagesort.plans import cost, networks, pipeline, planner


def sorts_all(wires, schedule, rotate=False):
    turns = {s[0][1]: s for s in networks.steps(schedule)}
    bits = networks.log2(wires) if rotate else 0
    for x in range(1 << wires):
        a = [x >> i & 1 for i in range(wires)]
        for t in range(1, (bits * bits if rotate else len(turns)) + 1):
            if rotate:
                b = [0] * wires
                for k in range(wires):
                    b[networks.rotl(k, bits)] = a[k]
                a = b
            for _, _, lo, hi in turns.get(t, []):
                a[lo], a[hi] = min(a[lo], a[hi]), max(a[lo], a[hi])
        if a != sorted(a):
            return False
    return True


def test_networks_sort_all_zero_one_inputs():
    assert all(sorts_all(w, networks.odd_even(w)) for w in (2, 3, 4, 8))
    assert all(sorts_all(w, networks.bitonic(w)) for w in (2, 4, 8))
    assert all(sorts_all(p, networks.shuffle_exchange(p), rotate=True) for p in (2, 4, 8))


def test_the_swapped_schedule_does_not_sort():
    wrong = [(s, t, hi, lo) if (t, lo, hi) == (4, 2, 3) else (s, t, lo, hi) for s, t, lo, hi in networks.shuffle_exchange(4)]
    assert not sorts_all(4, wrong, rotate=True)


@pytest.mark.parametrize(
    ("expr", "at", "want"),
    [
        (cost.TOTAL["odd_even"], dict(n=4096, p=16, b=2, **cost.FIRST), 291532.8),
        (cost.TOTAL["odd_even"], dict(n=4096, p=16, b=4, **cost.FIRST), 265216.0),
        (cost.TOTAL["block_bitonic"], dict(n=512, p=8, b=8, **cost.FIRST), 21120.0),
        (cost.PREPROCESS_MERGE, dict(n=4096, p=16, b=4), 29798.4),
        (cost.PREPROCESS_INTERNAL, dict(n=4096, p=16, b=4), 32460.8),
        (cost.TOTAL["modified"], dict(n=2048, p=15, b=2), 98960.0),
        (cost.TOTAL["modified_as_printed"], dict(n=2048, p=15, b=2), 24090.0),
        (cost.TOTAL["modified"], dict(n=2048, p=16, b=128), 16490.0),
    ],
)
def test_measures(expr, at, want):
    assert cost.value(expr, **at) == pytest.approx(want, rel=1e-3)


def test_steps_of_the_internal_sort_add_up():
    for p in (2, 4, 8, 16):
        parts = sum(cost.value(e, n=0, p=p, b=4) for e in cost.INTERNAL_PARTS.values())
        assert parts == pytest.approx(cost.value(cost.INTERNAL_TIME, n=0, p=p, b=4))


def test_pipelines_and_planner():
    assert pipeline.allocate("odd_even", 6) == 2 and pipeline.allocate("bitonic", 80) == 8
    assert max(x[3] for x in pipeline.dataflow(2, 6)) >= 9
    assert planner.pipelining_gain("odd_even", n=24, p=6) > 0 > planner.pipelining_gain("bitonic", n=1920, p=80)
    assert planner.classify(64, 16, 4) == "in_memory" and planner.classify(65, 16, 4) == "one_pass" and planner.classify(4097, 16, 4) == "multi_pass"


@pytest.mark.parametrize("name", ["claim_bowl", "claim_falls_with_p", "claim_growth_n", "claim_mbb_small_p", "claim_oe_worst", "claim_poe_low_p", "claim_poe_worst", "claim_threshold", "cost_breakdown", "cost_case"])
def test_claims_are_measured_on_a_table(spark, name):
    """The sizes come from lineitem, read by Spark, and every row equals the oracle's."""
    folder = "/root/testdata/sf0.01"
    db = duckdb.connect()
    db.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet'")
    want = db.execute(registry.oracle_sql()[name])
    cols = [c[0] for c in want.description]
    want = want.fetchall()
    got = registry.queries()[name](spark, folder)
    assert [f.rsplit("/", 1)[1] for f in got.inputFiles()] == ["lineitem.parquet"] and got.columns == cols
    key = lambda r: tuple((x is None, x) for x in r)
    got = sorted(map(tuple, got.collect()), key=key)
    assert len(got) == len(want) > 50 and all(x == pytest.approx(y) if isinstance(x, float) else x == y for a, b in zip(got, sorted(want, key=key), strict=True) for x, y in zip(a, b, strict=True))
