"""Adaptive ingest: rounds of routing, statistics and replans, batch or micro-batch.

Every epoch is a lane with a table of its own. A round is one job: it routes its rows (and those held from the round
before) by the tables in force, writes segments of what has an owner, holds what is out of bounds, and logs counters by
rank and partition as it writes. Counters stay in the log: those made under a table carry its version, so that a new table
starts from zero. The driver sees the loads of an epoch's partitions and its fullest buffer, one row an epoch. Where a
trigger fires, tasks turn each rank's counters and held keys into pivots, a tree of small exchanges unites them, and one
row an epoch comes back to be cut into the next table.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import Options
from ..model import PartitionTable, Pivots
from . import pivots as pv
from .distribution import estimated_quantiles
from .routing import pid_by_bounds
from .storage import LOG, Store, commit, data_schema, write_round
from .triggers import BootstrapTrigger, DriftTrigger, IntervalTrigger, OobTrigger, RoundStats, SignalTrigger, first_reason


@dataclass
class Lane:
    table: PartitionTable | None = None
    older: PartitionTable | None = None  # under which rows in flight are still delivered
    pending: PartitionTable | None = None  # made while rows still travel by the table in force; installed a round later
    counts: dict = field(default_factory=dict)  # rank -> counters since the last table
    oob: dict = field(default_factory=dict)  # rank -> (number, summary of keys)
    since: int = 0
    history: list = field(default_factory=list)


class Controller:
    """The state machine: round statistics in, tables out. ``rounds`` is how many an epoch has after its bootstrap, where
    that is known: then ``rebalance_per_epoch`` of them end with a replan; else each does."""

    def __init__(self, options: Options, rounds: int | None = None):
        self.options, self.lanes = options, {}
        self.triggers = [BootstrapTrigger(), OobTrigger(options.oob_capacity)]
        if options.signal_column:
            self.triggers.append(SignalTrigger())
        if options.drift_threshold is not None:
            self.triggers.append(DriftTrigger(options.drift_threshold))
        if options.rebalance_per_epoch:
            self.triggers.append(IntervalTrigger(max(1, -(-rounds // options.rebalance_per_epoch)) if rounds else 1))

    def lane(self, epoch) -> Lane:
        return self.lanes.setdefault(epoch, Lane())

    def take(self, epoch, rank, counts: np.ndarray | None, oob: tuple[int, list] | None) -> None:
        lane = self.lane(epoch)
        if counts is not None:
            lane.counts[rank] = lane.counts.get(rank, 0) + counts
        if oob is not None:
            lane.oob[rank] = oob

    def due(self, epoch, stats: RoundStats, force: bool = False) -> str | None:
        """The reason to replan after a round, or none; a table that was pending is installed instead."""
        lane = self.lane(epoch)
        lane.since += 1
        if force:
            lane.pending = None
        if lane.pending is not None:
            self._install(lane, lane.pending)
            return None
        stats.first, stats.rounds_since = lane.table is None, lane.since
        if force:
            return "bootstrap" if stats.first else "flush"
        return first_reason(self.triggers, stats)

    def replan(self, epoch, union: Pivots | None, reason: str, force: bool = False) -> str | None:
        """Cut a new table from the pivots of all ranks."""
        lane, o = self.lane(epoch), self.options
        if union is None:
            return None
        version = lane.table.version + 1 if lane.table else 1
        table = pv.resample(union, o.partitions, version=version, epoch=epoch, reason=reason)
        if lane.table is not None:
            # within an epoch the range covered only grows
            table = table.extended(lane.table.bounds[0], lane.table.bounds[-1])
            table = PartitionTable(table.bounds, version, epoch, reason)
        if o.async_replan and lane.table is not None and not force:
            lane.pending = table
            return None
        return self._install(lane, table)

    def step(self, epoch, signal: bool = False, force: bool = False) -> str | None:
        """A round whose counters were taken here: evaluate the triggers and replan, all on the driver. For few ranks, and as
        the plain form of what ``Ingest`` distributes."""
        lane, o, pending = self.lane(epoch), self.options, self.lane(epoch).pending
        loads = tuple(int(x) for x in sum(lane.counts.values())) if lane.counts else ()
        reason = self.due(epoch, RoundStats(max_oob=max((n for n, _ in lane.oob.values()), default=0), loads=loads, signal=signal), force)
        if reason is None or not (lane.counts or lane.oob):
            return pending.reason if pending is not None and lane.table is pending else None
        parts = []
        for rank in sorted({*lane.counts, *lane.oob}, key=str):
            n, keys = lane.oob.get(rank, (0, []))
            if lane.table is None or rank not in lane.counts:
                got = pv.bootstrap_pivots(keys, o.pivots)
                parts.append(got and type(got)(float(n), got.edges))
            else:
                parts.append(pv.sample_pivots(lane.table.bounds, lane.counts[rank], o.pivots, keys, n / len(keys) if keys else 1.0))
        return self.replan(epoch, pv.reduce_pivots(parts, o.pivots, o.fanout, o.topology), reason, force)

    @staticmethod
    def _install(lane: Lane, table: PartitionTable) -> str:
        lane.older, lane.table, lane.pending, lane.counts, lane.oob, lane.since = lane.table, table, None, {}, {}, 0
        lane.history.append(table)
        return table.reason

    def state(self) -> str:
        """Everything a restarted controller needs, as JSON: tables and counters, no rows."""
        plain = lambda t: t and [list(t.bounds), t.version, t.reason]
        lanes = {
            int(e): {
                "table": plain(x.table), "older": plain(x.older), "pending": plain(x.pending), "since": x.since, "history": [plain(t) for t in x.history],
                "counts": [[int(r), np.asarray(c).tolist()] for r, c in x.counts.items()], "oob": [[int(r), n, list(q)] for r, (n, q) in x.oob.items()],
            }
            for e, x in self.lanes.items()
        }
        return json.dumps(lanes)

    def restore(self, state: str) -> None:
        for e, x in json.loads(state).items():
            made = lambda t, e=int(e): t and PartitionTable(tuple(t[0]), t[1], e, t[2])
            counts, oob = {r: np.array(c) for r, c in x["counts"]}, {r: (n, q) for r, n, q in x["oob"]}
            self.lanes[int(e)] = Lane(made(x["table"]), made(x["older"]), made(x["pending"]), counts, oob, x["since"], [made(t) for t in x["history"]])

    def tables(self, spark: SparkSession) -> DataFrame:
        """Tables in force: one row per epoch."""
        # what is in flight travels by the table before; without one there is nothing to be late for
        rows = [(int(e), lane.table.version, list(lane.table.bounds), list((lane.older or lane.table).bounds)) for e, lane in self.lanes.items() if lane.table]
        return spark.createDataFrame(rows, "epoch int, version int, bounds array<double>, older array<double>")

    def history(self, spark: SparkSession) -> DataFrame:
        rows = [(int(e), t.version, t.reason, list(t.bounds)) for e, lane in self.lanes.items() for t in lane.history]
        return spark.createDataFrame(rows, "epoch int, version int, reason string, bounds array<double>")


def routed(rows: DataFrame, key: str, tables: DataFrame) -> DataFrame:
    """Rows with version, pid, oob, lo, hi under their epoch's table; the tables are some numbers per epoch."""
    got = rows.join(F.broadcast(tables), "epoch", "left")
    value, b = F.col(key).cast("double"), F.col("bounds")
    outside = b.isNull() | (value < F.element_at(b, 1)) | ((value > F.element_at(b, -1)) & ~F.isnan(value))
    pid = F.when(value.isNull(), -1).otherwise(F.coalesce(pid_by_bounds(value, b), F.lit(-1)))
    got = got.withColumns({"pid": pid, "oob": F.when(value.isNull(), F.lit(False)).otherwise(outside), "version": F.coalesce("version", F.lit(0))})
    at = F.greatest(F.col("pid"), F.lit(0))
    return got.withColumns({"lo": F.get("bounds", at), "hi": F.get("bounds", at + 1)})


def stray(rows: DataFrame, key: str, options: Options) -> DataFrame:
    """``is_stray``: delivered under the older table (the last ``inflight_lag`` rows of a round) and outside this range.
    ``home`` keeps the partition by the table in force, which the sender counted."""
    value = F.col(key).cast("double")
    rows = rows.withColumn("home", F.when(F.col("pid") >= 0, F.col("pid")).otherwise(F.lit(-1)))
    if not options.inflight_lag or options.stray_policy == "drain":
        return rows.withColumn("is_stray", F.lit(False)).drop("bounds", "older", "in_flight")
    old = pid_by_bounds(value, F.col("older"))
    rows = rows.withColumn("pid", F.when(F.col("in_flight") & (F.col("pid") >= 0) & ~F.col("oob"), F.least(old, F.size("bounds") - 2)).otherwise(F.col("pid")))
    at = F.greatest(F.col("pid"), F.lit(0))
    rows = rows.withColumns({"lo": F.get("bounds", at), "hi": F.get("bounds", at + 1)})
    outside = F.coalesce((value < F.col("lo")) | (value > F.col("hi")), F.lit(False)) & ~F.col("oob")
    return rows.withColumn("is_stray", outside if options.stray_policy == "separate" else F.lit(False)).drop("bounds", "older", "in_flight")


_NO_TABLES = "epoch int, version int, bounds array<double>, older array<double>"


class Ingest:
    """A store that is being written: one job a round, then the replans that its counters ask for."""

    def __init__(self, spark: SparkSession, key: str, path: str, options: Options, schema, controller: Controller, run: str | None = None):
        self.spark, self.key, self.path, self.options, self.controller = spark, key, path, options, controller
        # schema: of the rows that come in, epoch and rank included; in_flight is not kept
        self.schema, self.run, self.rounds, self.held, self.latest = schema, run or uuid.uuid4().hex, [], [], 0
        self.source = [f.name for f in schema.fields]

    def log(self, at: int) -> str:
        return f"{self.path}/log/{self.run}/round={at}"

    def _tables(self) -> DataFrame:
        return self.controller.tables(self.spark) if any(x.table for x in self.controller.lanes.values()) else self.spark.createDataFrame([], _NO_TABLES)

    def _held(self) -> DataFrame | None:
        return self.spark.read.schema(self.schema).parquet(*self.held).withColumn("in_flight", F.lit(False)) if self.held else None

    def _write(self, rows: DataFrame, at: int, last: bool = False) -> DataFrame:
        placed = stray(routed(rows, self.key, self._tables()), self.key, self.options)
        if last:
            placed = placed.withColumn("oob", F.lit(False))
        write_round(placed, self.path, self.key, self.options, at, self.log(at), self.source)
        if at not in self.rounds:
            self.rounds.append(at)
        self.latest = at
        return self._logs(at)

    def _logs(self, *rounds: int) -> DataFrame:
        return self.spark.read.schema(LOG).parquet(*[self.log(at) for at in rounds])

    def take(self, part: DataFrame, at: int) -> dict:
        """One round. The reasons of the replans after it, by epoch."""
        part = part if "in_flight" in part.columns else part.withColumn("in_flight", F.lit(False))
        part, held = part.select(*self.source, "in_flight"), self._held()
        log = self._write(part if held is None else part.unionByName(held), at)
        self.held = [r.path for r in log.filter("kind = 'held'").select("path").collect()]
        return self._replan(at, part)

    def _since(self) -> DataFrame:
        """Counters under the tables in force, from the logs of all rounds."""
        return self._logs(*self.rounds).filter("kind = 'count'").join(F.broadcast(self._tables().select("epoch", "version")), ["epoch", "version"], "left_semi")

    def _replan(self, at: int, part: DataFrame | None, force: bool = False) -> dict:
        now = self._logs(at).filter("kind = 'oob'")
        # one row an epoch: loads of its partitions since its table, its fullest buffer, its signal, its greatest rank
        seen = self._since().withColumn("signal", F.col("signal") & (F.col("round") == at)).unionByName(now)
        cells = seen.groupBy("epoch", "kind", F.when(F.col("kind") == "oob", F.col("rank")).otherwise(F.col("pid")).alias("cell")).agg(F.sum("n_rows").alias("n"), F.max("signal").alias("signal"), F.max("rank").alias("top"))
        held, load = F.when(F.col("kind") == "oob", F.col("n")), F.when((F.col("kind") == "count") & (F.col("cell") >= 0), F.struct("cell", "n"))
        reasons, top = {}, 0
        for r in cells.groupBy("epoch").agg(F.coalesce(F.max(held), F.lit(0)).alias("held"), F.max("signal").alias("signal"), F.max("top").alias("top"), F.collect_list(load).alias("loads")).collect():
            lane = self.controller.lane(r.epoch)
            if force and not r.held:
                continue
            load = np.zeros(lane.table.partitions, int) if lane.table else np.zeros(0, int)
            for pid, n in r.loads:
                load[pid] += n
            stats = RoundStats(max_oob=r.held, loads=tuple(load.tolist()) if load.any() else (), signal=bool(r.signal))
            reason = self.controller.due(r.epoch, stats, force)
            if reason and (r.held or load.any()):
                reasons[r.epoch] = reason
            top = max(top, r.top or 0)
        if not reasons:
            return {}
        fan = self.options.fanout if self.options.topology == "tree" else top + 1
        united = pv.tree_reduce(self._rank_pivots(now, part, list(reasons)), self.options.pivots, max(2, fan), top)
        got = {r.epoch: Pivots(r.mass, tuple(r.edges)) for r in united.collect()}
        return {e: made for e, reason in reasons.items() if (made := self.controller.replan(e, got.get(e), reason, force))}

    def _rank_pivots(self, now: DataFrame, part: DataFrame | None, epochs: list[int]) -> DataFrame:
        """Pivots of every rank, from counters or, with another estimator, from a summary of the round's keys."""
        o = self.options
        if o.estimator == "hist" or part is None:
            tables = {e: lane.table.bounds for e, lane in self.controller.lanes.items() if lane.table}
            counters = self._since().unionByName(now)
            return pv.rank_pivots(counters.filter(F.col("epoch").isin(epochs)), tables, o.pivots)
        held = self._held()
        rows = part if held is None else part.unionByName(held)
        rows = rows.filter(F.col("epoch").isin(epochs) & F.col(self.key).isNotNull() & ~F.isnan(F.col(self.key).cast("double"))).select("epoch", F.greatest("rank", F.lit(0)).alias("rank"), F.col(self.key).cast("double").alias("key"))
        mass = rows.groupBy("epoch", "rank").agg(F.count("*").cast("double").alias("mass"))
        edges = estimated_quantiles(rows, "key", [i / o.pivots for i in range(o.pivots + 1)], o.estimator, ("epoch", "rank"))
        return edges.join(mass, ["epoch", "rank"]).select(F.col("epoch").cast("int").alias("epoch"), F.col("rank").cast("long").alias("node"), "mass", F.array_sort("q").alias("edges"))

    def flush(self, at: int) -> None:
        """End of the epochs: everything that is held gets a table and is written."""
        if self.held:
            self._replan(self.latest, None, force=True)
            self._write(self._held(), at, last=True)
            self.held = []

    def commit(self) -> Store:
        return commit(self.spark, self.path, self.key, [self.log(at) for at in self.rounds], self.controller.history(self.spark), data_schema(self.schema))


def ingest(df: DataFrame, key: str, path: str, options: Options, rounds: str = "round") -> tuple[Store, Controller]:
    """Batch ingest of a frame with epoch (int), rank and a round number from 0, round 0 being the bootstrap.

    A round costs one exchange and one write of its rows, and replans cost jobs over counters only; held rows travel with
    the next round. ``df`` is best laid out by round, as a stream would bring it, since each round is a filter of it.
    """
    from ..shipping import ship

    spark = df.sparkSession
    ship(spark)
    numbers = sorted(r[0] for r in df.select(rounds).distinct().collect())
    controller = Controller(options, len(numbers) - 1)
    schema = df.drop(rounds, "in_flight").schema
    work = Ingest(spark, key, path, options, schema, controller)
    for at in numbers:
        work.take(df.filter(F.col(rounds) == at), at)
    work.flush(max(numbers, default=0) + 1)
    if not work.rounds:
        work._write(df.withColumn("in_flight", F.lit(False)).select(*work.source, "in_flight"), 0, last=True)
    return work.commit(), controller
