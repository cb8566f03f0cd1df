"""The controller's state: restart, replans without a pause, and measures over it."""

import numpy as np
import pytest

from driftrange.config import Options
from driftrange.operators import ingest, measures
from driftrange.operators.ingest import Controller


def _fed(options: Options, rounds: int, controller: Controller | None = None, start: int = 0) -> Controller:
    c = controller or Controller(options)
    for i in range(start, start + rounds):
        lane = c.lane(0)
        if lane.table is None:
            c.take(0, 0, None, (100, list(np.linspace(0, 10, 65))))
        else:
            c.take(0, 0, np.arange(1, lane.table.partitions + 1.0), (3, [11.0 + i, 12.0 + i]))
        c.step(0)
    return c


def test_state_survives_a_restart():
    whole = _fed(Options(partitions=4, pivots=16, async_replan=True), 5)
    again = Controller(whole.options)
    again.restore(_fed(whole.options, 3).state())
    assert _fed(whole.options, 2, again, 3).lane(0).history == whole.lane(0).history


def test_replans_without_a_pause_come_a_round_later():
    now, later = Controller(Options(partitions=4, pivots=16)), Controller(Options(partitions=4, pivots=16, async_replan=True))
    assert [len(_fed(now.options, 1, now).lane(0).history) for _ in range(4)] == [1, 2, 3, 4]
    assert [len(_fed(later.options, 1, later).lane(0).history) for _ in range(4)] == [1, 1, 2, 2]
    later.take(0, 0, None, (1, [99.0]))
    assert later.step(0, force=True) and later.lane(0).table.bounds[-1] >= 99.0


@pytest.mark.parametrize("topology", ["tree", "flat"])
def test_replan_seconds(topology):
    assert 0 < measures.replan_seconds(128, 32, topology) < 30


def test_null_keys_are_stored_once(spark, tmp_path):
    rows = spark.sql("SELECT id AS event_id, 0 AS epoch, CAST(id % 2 AS INT) AS rank, CAST(id DIV 50 AS INT) AS round, IF(id % 7 = 0, NULL, CAST(id % 13 AS DOUBLE)) AS energy FROM range(200)")
    store, _ = ingest.ingest(rows, "energy", str(tmp_path), Options(partitions=4, pivots=16, oob_capacity=4, async_replan=True))
    assert store.data.count() == 200 and store.data.filter("energy IS NULL").count() == rows.filter("energy IS NULL").count()
