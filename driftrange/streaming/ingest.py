"""Adaptive ingest of a stream: one round per micro-batch, by foreachBatch.

A micro-batch is a round with the number of the batch: taken again, it replaces its own log and counters and changes
nothing else. After it, the controller's tables and the names of held files are kept as a file beside the logs, so that a
restarted driver continues from there; ``start`` does so by itself. The snapshot is written by ``finish``.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame

from ..config import Options
from ..operators.ingest import Controller, Ingest
from ..operators.storage import Store, ready


#: Rounds from here on are flushes; those below have the numbers of their batches.
_FLUSHES = 1_000_000_000


class StreamIngest:
    def __init__(self, key: str, path: str, options: Options):
        self.key, self.path, self.options = key, path, options
        self.work: Ingest | None = None
        self.last = -1
        self.progress: list[dict] = []

    @property
    def controller(self) -> Controller | None:
        return self.work.controller if self.work else None

    def on_batch(self, batch: DataFrame, number: int) -> None:
        """``batch``: rows with epoch, rank."""
        if number <= self.last:
            return  # replayed: its files are there
        from ..shipping import ship

        spark = batch.sparkSession
        ship(spark)
        if self.work is None:
            self.work = Ingest(spark, self.key, self.path, self.options, batch.schema, Controller(self.options), "stream")
        # a batch that failed half-way left tables in this process that it has no file for
        before = self.work.controller.state()
        try:
            reasons = self.work.take(batch, number)
        except Exception:
            self.work.controller.lanes.clear()
            self.work.controller.restore(before)
            raise
        self.last = number
        self._save()  # the last write of a batch: a batch without it is taken again
        self.progress.append({"batch": number, "replans": {int(e): r for e, r in reasons.items()}, "held_files": len(self.work.held)})

    def _save(self) -> None:
        work = self.work
        state = json.dumps({"controller": work.controller.state(), "held": work.held, "rounds": work.rounds, "latest": work.latest, "schema": work.schema.jsonValue()})
        work.spark.createDataFrame([(state,)], "state string").coalesce(1).write.mode("overwrite").parquet(f"{self.path}/state/at={self.last}")

    def resume(self, spark, schema=None) -> StreamIngest:
        """Continue after the last batch whose state was written, if there is one."""
        from pyspark.sql.types import StructType

        numbers = ready(spark, f"{self.path}/state")
        if numbers:
            self.last = numbers[-1]
            state = json.loads(spark.read.parquet(f"{self.path}/state/at={self.last}").first().state)
            self.work = Ingest(spark, self.key, self.path, self.options, schema or StructType.fromJson(state["schema"]), Controller(self.options), "stream")
            self.work.controller.restore(state["controller"])
            self.work.held, self.work.rounds, self.work.latest = state["held"], state["rounds"], state["latest"]
        return self

    def finish(self, spark) -> Store:
        """The end of the epochs that the stream brought: what is held gets a table, and everything can be read. Rows of an
        epoch that come later are rounds of the next call: late segments of their own."""
        if self.work is None:
            raise ValueError("no batch has come")
        self.work.flush(_FLUSHES + sum(at >= _FLUSHES for at in self.work.rounds))
        self._save()
        return self.work.commit()


def start(stream: DataFrame, key: str, path: str, options: Options, checkpoint: str):
    """A started query over a stream with epoch and rank, and the ingest it feeds, which takes up where one before it stopped."""
    ingest = StreamIngest(key, path, options).resume(stream.sparkSession)
    query = stream.writeStream.foreachBatch(ingest.on_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return query, ingest
