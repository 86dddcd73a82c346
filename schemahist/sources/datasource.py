"""format("schemahist"): stored ledgers as a Python data source with column, version and time options.

Files are listed on the driver by partition folder, so a version, tips only, or live rows only are pruned before any task
runs; comparisons that Spark pushes down on key or stamps are applied while reading.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType

_OPS = {EqualTo: "__eq__", GreaterThan: "__gt__", GreaterThanOrEqual: "__ge__", LessThan: "__lt__", LessThanOrEqual: "__le__"}
COLUMNS = ("key", "sys_from", "sys_to")


class LedgerFile(InputPartition):
    def __init__(self, path: str, version: int, chain_end: bool, seg: str):
        self.path, self.version, self.chain_end, self.seg = path, version, chain_end, seg


class LedgerReader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.options, self.tests = schema, options, []

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            if type(f) in _OPS and len(f.attribute) == 1 and f.attribute[0] in COLUMNS:
                self.tests.append((f.attribute[0], _OPS[type(f)], f.value))
            else:
                yield f

    def partitions(self) -> list[LedgerFile]:
        from pyarrow import fs

        where, root = fs.FileSystem.from_uri(self.options["path"])
        found = []
        for info in where.get_file_info(fs.FileSelector(root, recursive=True)):
            parts = dict(x.split("=", 1) for x in info.path.split("/") if "=" in x)
            if not info.path.endswith(".parquet") or {"version", "chain_end", "seg"} - set(parts):
                continue
            file = LedgerFile(info.path, int(parts["version"]), parts["chain_end"] == "true", parts["seg"])
            wanted = (("version", str(file.version)), ("chain_end", str(file.chain_end).lower()), ("seg", file.seg))
            if all(self.options.get(name, value) == value for name, value in wanted):
                found.append(file)
        return found

    def read(self, partition: LedgerFile) -> Iterator:
        import pyarrow as pa
        import pyarrow.compute as pc
        import pyarrow.parquet as pq
        from pyarrow import fs

        where, _ = fs.FileSystem.from_uri(self.options["path"])
        test = None
        for column, op, value in self.tests:
            one = getattr(pc.field(column), op)(pa.scalar(value))
            test = one if test is None else test & one
        table = pq.read_table(partition.path, filesystem=where, filters=test, partitioning=None)
        extra = {"version": pa.array([partition.version] * len(table), pa.int32()), "chain_end": pa.array([partition.chain_end] * len(table)), "seg": pa.array([partition.seg] * len(table))}
        for name, values in extra.items():
            table = table.append_column(name, values)
        table = table.select(self.schema.names)
        for i, f in enumerate(table.schema):
            if pa.types.is_timestamp(f.type):
                table = table.set_column(i, f.name, table.column(i).cast(pa.timestamp("us")))
        yield from table.to_batches()


class LedgerSource(DataSource):
    """Options: path (folder of one column's ledger), key and value types, and any of version, chain_end, seg to read only these."""

    @classmethod
    def name(cls) -> str:
        return "schemahist"

    def schema(self) -> str:
        return f"key {self.options.get('key', 'long')}, value {self.options.get('value', 'string')}, sys_from timestamp_ntz, sys_to timestamp_ntz, chain_from timestamp_ntz, version int, chain_end boolean, seg string"

    def reader(self, schema: StructType) -> LedgerReader:
        return LedgerReader(schema, dict(self.options))


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(LedgerSource)
