"""Auxiliary attributes, compaction and refinement, and the layout advisor."""

from __future__ import annotations

import math
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import Options
from ..model import PartitionTable
from .query import cuts, overlapping, range_query
from .routing import pid_by_bounds, route, shuffle_to_owner
from .storage import Store, commit, write_round


def with_row_ids(placed: DataFrame, order: list[str]) -> DataFrame:
    """A row number in each partition, given by the receiver."""
    from pyspark.sql import Window

    return placed.withColumn("row_id", F.row_number().over(Window.partitionBy("pid").orderBy(*order)).cast("long"))


def auxiliary(primary: DataFrame, attribute: str, table: PartitionTable) -> DataFrame:
    """Second stage of the shuffle: (akey, part, row_id) routed by the attribute's own table."""
    aux = primary.select(F.col(attribute).alias("akey"), F.col("pid").alias("part"), "row_id")
    return shuffle_to_owner(route(aux, "akey", table), table.partitions)


def auxiliary_query(primary: DataFrame, aux: DataFrame, lo, hi) -> DataFrame:
    """Rows of the primary layout whose attribute lies in [lo, hi], through the auxiliary tuples."""
    wanted = aux.filter(F.col("akey").between(lo, hi)).select(F.col("part").alias("pid"), "row_id")
    return primary.join(wanted, ["pid", "row_id"], "left_semi")


def _merged(store: Store, lo: float, hi: float, path: str, inner_of) -> Store:
    """A store whose segments that meet [lo, hi] are replaced by sorted ones, cut at ``inner_of(segments)``. Those segments alone
    are read and written; the new log retires them, and all others are shared with the old store."""
    spark = store.spark
    found = overlapping(store, lo, hi).select("path", "min_key", "n_rows").collect()
    inner, uid = inner_of(found), uuid.uuid4().hex
    bounds = [float("-inf"), *inner, float("inf")]
    key = F.col(store.key).cast("double")
    pid = F.least(pid_by_bounds(key, F.array(*[F.lit(b) for b in bounds])), F.lit(len(bounds) - 2))
    rows = store.read(sorted(r.path for r in found)).drop("version", "pid", "is_stray", "sub")
    source = rows.columns
    # merged segments hold several epochs: the log's epoch is null, the rows keep theirs
    placed = rows.withColumns({"pid": pid, "version": F.lit(None).cast("int"), "is_stray": F.lit(False), "oob": F.lit(False), "lo": F.lit(None).cast("double"), "hi": F.lit(None).cast("double")})
    log = f"{path}/log/{uid}/round=0"
    write_round(placed, path, store.key, Options(partitions=len(bounds) - 1), 0, log, source, epochs=False)
    retired = spark.createDataFrame([("retired", r.path) for r in found], "kind string, path string")
    retired.write.parquet(f"{path}/log/{uid}/retired")
    return commit(spark, path, store.key, [*store.snapshot.logs, log, f"{path}/log/{uid}/retired"], store.snapshot.tables, store.schema, True)


def compact(store: Store, lo: float, hi: float, pieces: int, path: str) -> Store:
    """Segments that meet [lo, hi] are merged into about ``pieces`` sorted ones, cut by what the manifest knows."""
    return _merged(store, lo, hi, path, lambda found: cuts([(r.min_key, r.n_rows) for r in found], pieces))


def refine(store: Store, lo: float, hi: float, path: str) -> Store:
    """A query splits what it read at its own ends: rows inside [lo, hi] become one sorted run, those to either side others."""
    return _merged(store, lo, hi, path, lambda found: [lo, math.nextafter(hi, math.inf)] if found else [])


def rows_rewritten(old: Store, new: Store) -> tuple[int, int]:
    """(rows, bytes) of segments that are in the new store only."""
    own = new.manifest.select("path", "n_rows", "n_bytes").join(old.manifest.select("path"), "path", "left_anti")
    got = own.agg(F.coalesce(F.sum("n_rows"), F.lit(0)), F.coalesce(F.sum("n_bytes"), F.lit(0))).first()
    return got[0], got[1]


def advise(selectivity: float, queries: float, data_bytes: float, read_rate: float, write_rate: float, partitions: int, versions: int, point_only: bool = False) -> tuple[str, dict[str, float]]:
    """The layout with the least total time: passes at write time and bytes read by the queries."""
    write, read = data_bytes / write_rate, data_bytes / read_rate
    answer = selectivity * read
    costs = {
        "raw": write + queries * read,
        "hash": write + queries * (read / partitions if point_only else read),
        "adaptive": write + queries * (answer + versions * read / partitions / 4),
        "global_sort": 2 * write + 2 * read + queries * answer,
        "bitmap": write + read + 0.24 * write + queries * min(read, answer * 30),
    }
    return min(costs, key=costs.get), costs


def answers_equal(store: Store, lo: float, hi: float, source: DataFrame, columns: list[str]) -> DataFrame:
    """(missing, extra): rows that a range query loses or invents against a scan of the source."""
    got, want = range_query(store, lo, hi).select(*columns), source.filter(F.col(store.key).between(lo, hi)).select(*columns)
    return want.exceptAll(got).agg(F.count("*").alias("missing")).crossJoin(got.exceptAll(want).agg(F.count("*").alias("extra")))
