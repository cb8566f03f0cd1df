"""The store as a Spark data source: ``spark.read.format("driftrange").option("path", ...)``.

Key predicates are pushed: files are pruned by the manifest before they are read. Bulk reads should use
``operators.query.range_query``, which reads through the JVM.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class _Files(InputPartition):
    def __init__(self, path: str):
        self.path = path


class StoreReader(DataSourceReader):
    def __init__(self, options, schema):
        self.options, self.schema, self.lo, self.hi = options, schema, float("-inf"), float("inf")

    def pushFilters(self, filters):
        key = self.options["key"]
        for f in filters:
            if getattr(f, "attribute", None) == (key,):
                if isinstance(f, (GreaterThan, GreaterThanOrEqual, EqualTo)):
                    self.lo = max(self.lo, float(f.value))
                if isinstance(f, (LessThan, LessThanOrEqual, EqualTo)):
                    self.hi = min(self.hi, float(f.value))
            yield f  # Spark filters again inside the files

    def partitions(self):
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        fs, root = _filesystem(self.options["path"])
        numbers = [int(x.path.rsplit("at=", 1)[1].split("/")[0]) for x in fs.get_file_info(_selector(f"{root}/snapshots")) if x.path.endswith("/_SUCCESS")]
        snapshot = ds.dataset(f"{root}/snapshots/at={max(numbers)}", filesystem=fs).to_table().to_pylist()[0]
        # a key that is no number is greater than all others, and then the segment's greatest; null keys meet no bound
        wanted = pc.field("kind") == "segment"
        if self.lo > float("-inf"):
            wanted &= (pc.field("max_key") >= self.lo) | pc.is_nan(pc.field("max_key"))
        if self.hi < float("inf"):
            wanted &= pc.field("min_key") <= self.hi
        segments, retired = [], set()
        for log in snapshot["logs"]:
            fs, root = _filesystem(log)
            rows = ds.dataset(root, filesystem=fs).to_table(columns=["kind", "path", *(["min_key", "max_key"] if not log.endswith("/retired") else [])])
            retired |= set(rows.filter(pc.field("kind") == "retired").column("path").to_pylist())
            if not log.endswith("/retired"):
                segments += rows.filter(wanted).column("path").to_pylist()
        return [_Files(p) for p in sorted(set(segments) - retired)]

    def read(self, partition):
        import pyarrow.parquet as pq

        if partition is None:  # what Spark passes where no segment overlaps
            return
        fs, path = _filesystem(partition.path)
        names = [f.name for f in self.schema.fields]
        with fs.open_input_file(path) as file:
            for batch in pq.ParquetFile(file).iter_batches(columns=names):
                yield batch.select(names)


def _filesystem(path: str):
    """Any file system that Arrow knows by its URI."""
    from pyarrow import fs

    from ..operators.storage import _qualified

    return fs.FileSystem.from_uri(_qualified(path))


def _selector(root: str):
    from pyarrow import fs

    return fs.FileSelector(root, recursive=True, allow_not_found=True)


class StoreSource(DataSource):
    @classmethod
    def name(cls):
        return "driftrange"

    def schema(self):
        return self.options["columns"]

    def reader(self, schema):
        return StoreReader(self.options, schema)


def register(spark) -> None:
    """Make the format known to a session, with key predicates pushed to it."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(StoreSource)
