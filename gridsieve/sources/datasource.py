"""A Python data source over a guarded table: pushed comparisons on the key skip whole files.

The session needs ``spark.sql.python.filterPushdown.enabled``; without it all files are read, with the same rows.
Options: path (as written by ``skip.write_guarded``), key. Files are listed and opened by Arrow's file systems, so the path may be any
address that Arrow knows, not only a local one.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from .skip import interval_of

SIGNS = {EqualTo: "=", GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<="}
#: The whole numbers that filters hold.
LEAST, MOST = -(1 << 63), (1 << 63) - 1


def located(path: str):
    """Arrow's file system and the path in it, of an address or a plain path."""
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        scheme, _, rest = path.partition(":")
        return fs.FileSystem.from_uri(f"{scheme}://{rest.lstrip('/')}" if scheme != "file" else "file:///" + rest.lstrip("/"))
    return fs.LocalFileSystem(), path


def parquet_files(path: str) -> list[str]:
    from pyarrow import fs

    system, base = located(path)
    return sorted(f.path for f in system.get_file_info(fs.FileSelector(base)) if f.path.endswith(".parquet"))


class GuardedSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "gridsieve"

    def schema(self):
        import pyarrow.parquet as pq
        from pyspark.sql.pandas.types import from_arrow_schema

        folder = f"{self.options['path']}/data"
        system, _ = located(folder)
        return from_arrow_schema(pq.read_schema(system.open_input_file(parquet_files(folder)[0])))

    def reader(self, schema):
        return GuardedReader(self.options["path"], self.options["key"], schema)


class GuardedReader(DataSourceReader):
    def __init__(self, path: str, key: str, schema):
        self.path, self.key, self.schema = path, key, schema
        self.lo, self.hi = interval_of([])

    def pushFilters(self, filters):
        """Keeps every filter for Spark to apply, and takes the key's interval from those it knows."""
        known = [(SIGNS[type(f)], f.value) for f in filters if type(f) in SIGNS and f.attribute == (self.key,)]
        self.lo, self.hi = interval_of(known)
        yield from filters

    def partitions(self):
        import numpy as np
        import pyarrow.parquet as pq

        from ..operators.filter import PackedFilter

        out = []
        p, q = np.array([max(self.lo, LEAST)]), np.array([min(self.hi, MOST)])
        system, _ = located(self.path)
        for name in parquet_files(f"{self.path}/packed"):
            for batch in pq.ParquetFile(system.open_input_file(name)).iter_batches(64):
                out += [InputPartition(r["filter_id"]) for r in batch.to_pylist() if PackedFilter(r["packed"]).might_contain(p, q)[0]]
        return out

    def read(self, partition):
        import pyarrow.parquet as pq

        system, name = located(partition.value)
        yield from pq.ParquetFile(system.open_input_file(name)).iter_batches()


def register(spark, root: str) -> None:
    """Registers the source and stores the packed filters that its planner reads."""
    from ..operators.filter import GridFilter, packed

    packed(GridFilter.load(spark, f"{root}/filter")).write.mode("overwrite").parquet(f"{root}/packed")
    spark.dataSource.register(GuardedSource)
