"""Pivots, unions and tables: the worked example, conservation, commutativity, atoms."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from driftrange.config import memory_footprint
from driftrange.model import PartitionTable, Pivots, collapse
from driftrange.operators import baselines, pivots
from driftrange.operators.extensions import advise
from driftrange.operators.triggers import DriftTrigger, IntervalTrigger, OobTrigger, RoundStats, SignalTrigger, first_reason
from driftrange.sources.workloads import fnv1a64, zipf_scans


def test_worked_union():
    got = pivots.union_pivots([Pivots(4, (0.0, 1.0, 2.0)), Pivots(4, (1.0, 2.0, 4.0))], 4)
    assert got.mass == 8
    assert got.edges == pytest.approx((0, 1, 1.5, 2, 4))
    assert pivots.resample(got, 4).bounds == pytest.approx((0, 1, 1.5, 2, 4))


_KEYS = st.lists(st.floats(0, 1000, allow_nan=False).map(lambda x: round(x, 3)), min_size=1, max_size=60)


@settings(max_examples=60, deadline=None)
@given(_KEYS, _KEYS)
def test_union_keeps_mass_and_ends_and_commutes(a, b):
    p, q = pivots.bootstrap_pivots(a, 16), pivots.bootstrap_pivots(b, 16)
    one, two = pivots.union_pivots([p, q], 16), pivots.union_pivots([q, p], 16)
    assert one.mass == len(a) + len(b)
    assert one.edges == pytest.approx(two.edges)
    assert one.edges[0] == min(a + b) and one.edges[-1] == max(a + b)
    assert all(x <= y for x, y in zip(one.edges, one.edges[1:], strict=False))


def test_last_edge_is_the_greatest_key():
    p, q = pivots.bootstrap_pivots([256.891, 769.188], 16), pivots.bootstrap_pivots([769.188], 16)
    assert pivots.union_pivots([p, q], 16).edges[-1] == 769.188


def test_atoms_collapse_and_tables_refuse_equal_bounds():
    p = pivots.bootstrap_pivots([0.0] * 90 + list(np.arange(1, 11)), 16)
    table = pivots.resample(p, 8)
    assert table.partitions < 8 and table.bounds[0] == 0
    with pytest.raises(ValueError):
        PartitionTable((0.0, 0.0, 1.0))
    assert collapse([3.0, 3.0])[0] == 3.0


def test_oob_keys_are_atoms():
    p = pivots.sample_pivots([0, 1, 2], [10, 10], 4, oob=[5.0, 6.0])
    assert p.mass == 22 and p.edges[-1] == 6.0


def test_tree_and_flat_agree():
    random = np.random.default_rng(1)
    parts = [pivots.bootstrap_pivots(random.exponential(5, 300), 128) for _ in range(40)]
    tree, flat = pivots.reduce_pivots(parts, 128, 4), pivots.reduce_pivots(parts, 128, topology="flat")
    x = np.linspace(0, 40, 100)
    assert np.abs(pivots.cdf([tree], x) - pivots.cdf([flat], x)).max() / flat.mass < 3 / 128


def test_balance_improves_with_pivots():
    keys = np.random.default_rng(2).exponential(10, 20_000)
    spread = []
    for k in (8, 64, 512):
        table = pivots.resample(pivots.bootstrap_pivots(keys, k), 64)
        count = np.bincount(np.clip(table.locate(keys), 0, 63), minlength=64)
        spread.append(count.std() / count.mean())
    # from as many pivots as partitions on, only ties and rounding are left
    assert spread[0] > 3 * max(spread[1:])


def test_triggers():
    s = RoundStats(max_oob=10, loads=(1, 19), signal=True, rounds_since=3)
    assert first_reason([OobTrigger(11), IntervalTrigger(4)], s) is None
    assert first_reason([OobTrigger(10)], s) == "oob"
    assert [t(s) for t in (IntervalTrigger(3), SignalTrigger(), DriftTrigger(0.5))] == ["interval", "signal", "drift"]


def test_models():
    assert memory_footprint(4096) == 2_000_000 + 24_000_000 + 8 * 4096 + 512 * 64
    assert baselines.lsm_simulate([100] * 64)["waf"] > 2
    assert baselines.split_merge([np.random.default_rng(0).random(1000) for _ in range(4)], 200)["waf"] > 1
    assert advise(0.001, 1, 1e12, 3e9, 3e9, 512, 6)[0] in ("raw", "adaptive")
    assert fnv1a64(0) == 0xA8C7F832281A39C5
    scans = zipf_scans([(float(i), i + 0.9) for i in range(50)], 5, 20)
    assert len(scans) == 20 and all(lo < hi for _, lo, hi in scans)
