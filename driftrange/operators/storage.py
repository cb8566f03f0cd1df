"""Segments, log and manifest: files that are written once and read through the manifest only.

A *segment* is a sorted run of rows of one (epoch, version, partition, stray flag, sub-partition), at most a memtable long,
in a file of its own. One job writes a round: an exchange places rows by partition number, a sort orders them inside the
task, and the task cuts them into segments, writes their files and returns a *log* row for each, with its true key range,
rows and bytes, counted while they were written. Log rows are saved as the job's result, so that files of a
task that was repeated are in no log. The same pass returns counters by rank and partition and the files of rows that no
partition owns yet.

A store's *snapshot* names the logs that make it up and is written last: what no snapshot names cannot be seen. Later
snapshots add logs; a log may retire segments that it replaces. Nothing already written is read or rewritten to commit.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, IntegerType, StructField, StructType

from ..config import Options
from .routing import shuffle_to_owner

SEGMENT = ("epoch", "version", "pid", "is_stray", "sub")
LOG = (
    "kind string, epoch int, version int, pid int, is_stray boolean, sub int, round int, path string, n_rows long, n_bytes long, min_key double, max_key double, "
    "expected_lo double, expected_hi double, key_bytes long, rank int, keys array<double>, signal boolean"
)
_MANIFEST = (*SEGMENT, "round", "path", "n_rows", "n_bytes", "min_key", "max_key", "expected_lo", "expected_hi", "key_bytes")
#: Held keys of a rank that a log row carries; of more, as many order statistics, with the least and the greatest.
ATOMS = 4096
#: Files that one read takes by path; of more, the rounds' folders are listed and files picked by name, as the plan is made.
PATHS_A_READ = 32
_ROW_GROUP = 1 << 16


def ready(spark: SparkSession, folder: str) -> list[int]:
    """Numbers n of the finished writes ``folder/at=n``, in order."""
    root = spark._jvm.org.apache.hadoop.fs.Path(folder)
    found = root.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(spark._jvm.org.apache.hadoop.fs.Path(root, "at=*/_SUCCESS"))
    return sorted(int(x.getPath().getParent().getName().removeprefix("at=")) for x in found or [])


@dataclass
class Store:
    """A directory with ``segments``, ``log``, ``tables`` and ``snapshots``."""

    spark: SparkSession
    path: str
    key: str
    at: int | None = None  # snapshot; the newest if none is named

    @cached_property
    def snapshot(self):
        """The logs, tables and schema of the store, as it is now: a row."""
        at = self.at if self.at is not None else max(ready(self.spark, f"{self.path}/snapshots"), default=None)
        if at is None:
            raise ValueError(f"no snapshot in {self.path}")
        return self.spark.read.parquet(f"{self.path}/snapshots/at={at}").first()

    @cached_property
    def schema(self) -> StructType:
        return StructType.fromJson(json.loads(self.snapshot.columns))

    @property
    def log(self) -> DataFrame:
        return self.spark.read.schema(LOG).parquet(*self.snapshot.logs)

    @property
    def manifest(self) -> DataFrame:
        log = self.log
        kept = log.filter("kind = 'segment'")
        if self.snapshot.retires:
            kept = kept.join(log.filter("kind = 'retired'").select("path"), "path", "left_anti")
        return kept.select(*_MANIFEST)

    @property
    def tables(self) -> DataFrame:
        return self.spark.read.parquet(self.snapshot.tables)

    def read(self, paths: list[str]) -> DataFrame:
        """Rows of the named segments; no other file is opened."""
        if not paths:
            return self.spark.createDataFrame([], self.schema)
        reader = self.spark.read.schema(self.schema)
        if len(paths) <= PATHS_A_READ:
            return reader.parquet(*paths)
        parts = [p.rsplit("/", 1) for p in paths]
        return reader.parquet(*sorted({folder for folder, _ in parts})).filter(F.col("_metadata.file_name").isin([name for _, name in parts]))

    @property
    def data(self) -> DataFrame:
        """All rows of the segments in the manifest."""
        return self.read([r.path for r in self.manifest.select("path").collect()])


def _qualified(path: str) -> str:
    local = path.removeprefix("file:")
    return "file://" + "/" + local.lstrip("/") if local.startswith("/") else path


class _Segments:
    """The writing side of one task: rows in the order of their segments go in, log rows come out."""

    def __init__(self, path: str, key: str, options: Options, round_id: int, columns: list[str], source: list[str], epochs: bool):
        from pyarrow import fs

        self.fs, self.root = fs.FileSystem.from_uri(_qualified(path))
        self.uri, self.key, self.options, self.round, self.columns, self.source, self.epochs = _qualified(path), key, options, round_id, columns, source, epochs
        self.fs.create_dir(self.root, recursive=True)

    def _file(self, table: pa.Table, name: str) -> tuple[str, int]:
        import pyarrow.parquet as pq

        name = f"{name}-{uuid.uuid4().hex}.parquet"
        pq.write_table(table, f"{self.root}/{name}", filesystem=self.fs, row_group_size=_ROW_GROUP)
        return f"{self.uri}/{name}", self.fs.get_file_info(f"{self.root}/{name}").size

    def _keys(self, table: pa.Table) -> np.ndarray:
        return table.column(self.key).drop_null().cast(pa.float64()).to_numpy()

    def memtable(self, table: pa.Table) -> list[dict]:
        """Rows of one (oob, epoch, version, pid, is_stray): files and log rows."""
        first = {c: table.column(c)[0].as_py() for c in ("oob", "epoch", "version", "pid", "is_stray", "lo", "hi")}
        own = {c: first[c] for c in ("epoch", "version", "pid", "is_stray")} | {"round": self.round}
        if not self.epochs:
            own["epoch"] = None
        out = self._counters(table, own)
        if first["oob"]:
            path, size = self._file(table.select(self.source), "held")
            return [*out, own | {"kind": "held", "path": path, "n_rows": table.num_rows, "n_bytes": size}]
        pieces = [table]
        if (n := min(self.options.subpartitions, table.num_rows)) > 1:
            # pieces of equal count in key order; unsorted rows keep their order inside a piece
            order = np.arange(table.num_rows) if self.options.sort_segments else np.argsort(table.column(self.key).cast(pa.float64()).to_numpy(), kind="stable")
            pieces = [table.take(pa.array(np.sort(x))) for x in np.array_split(order, n)]
        for sub, piece in enumerate(pieces):
            keys = self._keys(piece)
            piece = piece.select([c for c in self.columns if c != "sub"]).append_column("sub", pa.array(np.full(piece.num_rows, sub, np.int32))).select(self.columns)
            path, size = self._file(piece, f"e{own['epoch']}-v{own['version']}-p{own['pid']}-{'stray-' * bool(own['is_stray'])}{sub}")
            fine = keys[~np.isnan(keys)]
            # a key that is no number is greater than all others
            top = None if not len(keys) else float("nan") if len(fine) < len(keys) else float(fine.max())
            out.append(own | {"kind": "segment", "sub": sub, "path": path, "n_rows": piece.num_rows, "n_bytes": size, "min_key": float(fine.min()) if len(fine) else top, "max_key": top, "expected_lo": first["lo"], "expected_hi": first["hi"], "key_bytes": 8 * piece.num_rows})
        return out

    def _counters(self, table: pa.Table, own: dict) -> list[dict]:
        """Rows by rank and partition of the table in force, and the held keys of each rank."""
        if "home" not in table.column_names:
            return []
        rank = table.column("rank").fill_null(-1).to_numpy().astype(np.int64)
        signal = table.column(self.options.signal_column).fill_null(False).to_numpy().astype(bool) if self.options.signal_column else np.zeros(len(rank), bool)
        if not table.column("oob")[0].as_py():
            both, at, n = np.unique(np.stack([rank, table.column("home").to_numpy()]), axis=1, return_inverse=True, return_counts=True)
            on = np.bincount(at.reshape(-1), weights=signal, minlength=len(n)) > 0
            return [own | {"kind": "count", "rank": int(r), "pid": int(p), "n_rows": int(k), "signal": bool(s)} for r, p, k, s in zip(*both, n, on, strict=True)]
        out, keys = [], table.column(self.key).cast(pa.float64()).to_numpy(zero_copy_only=False)
        for r in np.unique(rank):
            held = np.sort(keys[(rank == r) & ~np.isnan(keys)])
            if len(held) > ATOMS:
                held = held[np.round(np.linspace(0, len(held) - 1, ATOMS)).astype(np.int64)]
            out.append(own | {"kind": "oob", "rank": int(r), "n_rows": int((rank == r).sum()), "keys": held.tolist(), "signal": bool(signal[rank == r].any())})
        return out


def write_round(placed: DataFrame, path: str, key: str, options: Options, round_id: int, log: str, source: list[str], epochs: bool = True) -> None:
    """Write one round in one job. ``placed`` has rows with epoch, version, pid, is_stray, oob, lo and hi (the expected range)
    and, where counters are wanted, rank and home (the partition by the table in force). ``log`` is the round's own
    folder: a round that is written again replaces its log, and thereby itself. Without ``epochs`` a segment may hold
    rows of several, and its log row names none."""
    columns = [*source, "version", "pid", "is_stray", "sub"]
    n = options.receivers or options.partitions
    owner = F.greatest(F.col("pid"), F.lit(0))
    if "rank" in placed.columns:
        owner = F.when(F.col("oob"), F.pmod(F.coalesce("rank", F.lit(0)), F.lit(options.partitions))).otherwise(owner)
    if n >= 2 * options.partitions:
        # several receivers a partition: its segments overlap, each with its true range
        ways = n // options.partitions
        rows = shuffle_to_owner(placed.withColumn("__owner", owner * ways + F.pmod(F.xxhash64(*source), F.lit(ways)).cast("int")), options.partitions * ways, None, "__owner")
    else:
        rows = shuffle_to_owner(placed.withColumn("__owner", owner), options.partitions, options.receivers, "__owner")
    group = ("oob", *(["epoch"] if epochs else []), "version", "pid", "is_stray")
    rows = rows.drop("__owner").sortWithinPartitions(*group, *([key] if options.sort_segments else []))
    folder = f"{path}/segments/{uuid.uuid4().hex}"
    names = [x.split()[0] for x in LOG.split(", ")]

    def run(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        out, held, last, size = None, [], None, 0

        def flush():
            nonlocal held, size, out
            if held:
                out = out or _Segments(folder, key, options, round_id, columns, source, epochs)
                found = out.memtable(pa.Table.from_batches(held).combine_chunks())
                held, size = [], 0
                yield pa.RecordBatch.from_pylist([{c: r.get(c) for c in names} for r in found], schema=schema)

        schema = to_arrow_schema(log_schema)
        for batch in batches:
            if not batch.num_rows:
                continue
            # where a group ends: ids compared by value, nulls equal
            codes = np.stack([batch.column(c).cast(pa.int64()).fill_null(-(1 << 62)).to_numpy(zero_copy_only=False) for c in group])
            edges = [0, *(np.flatnonzero((codes[:, 1:] != codes[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
            for a, z in zip(edges, edges[1:], strict=False):
                now = tuple(codes[:, a])
                if now != last:
                    yield from flush()
                last = now
                while a < z:
                    part = batch.slice(a, min(z - a, options.segment_rows - size))
                    held.append(part)
                    size, a = size + part.num_rows, a + part.num_rows
                    if size >= options.segment_rows:
                        yield from flush()
        yield from flush()

    from pyspark.sql.types import _parse_datatype_string

    log_schema = _parse_datatype_string(LOG)
    rows.mapInArrow(run, LOG).write.mode("overwrite").parquet(log)


def data_schema(source: StructType) -> StructType:
    """The columns of a segment's file."""
    return StructType([*source.fields, *(StructField(c, BooleanType() if c == "is_stray" else IntegerType()) for c in ("version", "pid", "is_stray", "sub"))])


def commit(spark: SparkSession, path: str, key: str, logs: list[str], tables: DataFrame | str, schema: StructType, retires: bool = False) -> Store:
    """Write the next snapshot: from here on its logs can be read. ``schema``: of a segment's file."""
    at = max(ready(spark, f"{path}/snapshots"), default=-1) + 1
    if not isinstance(tables, str):
        tables.write.mode("overwrite").parquet(f"{path}/tables/at={at}")
        tables = f"{path}/tables/at={at}"
    row = (list(logs), tables, schema.json(), retires)
    spark.createDataFrame([row], "logs array<string>, tables string, columns string, retires boolean").coalesce(1).write.parquet(f"{path}/snapshots/at={at}")
    return Store(spark, path, key)
