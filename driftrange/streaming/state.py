"""Keyed state of producers: rows out of bounds are counted per rank until the buffer is full."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame


def oob_counters(stream: DataFrame, key: str, low: float, high: float, capacity: int) -> DataFrame:
    """(rank, held, fired) after each micro-batch: keys outside [low, high] so far, and how often the buffer filled up.
    Null keys are in no range and are not counted."""

    def update(rank: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        (held,) = state.get if state.exists else (0,)
        for rows in batches:
            keys = rows[key].dropna()
            held += int(((keys < low) | (keys > high)).sum())
        state.update((held,))
        yield pd.DataFrame({"rank": [int(rank[0])], "held": [held], "fired": [held // capacity]})

    return stream.select("rank", key).groupBy("rank").applyInPandasWithState(update, "rank int, held long, fired long", "held long", "update", "NoTimeout")
