"""The stores and methods that ledgers with tips are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import coalesce
from schemahist.operators import ledger as lg
from schemahist.sources import docview, storage
from schemahist.workloads import fixtures as fx

COLUMNS = ("hired", "title", "deptno", "pay")
_kept: dict[tuple, str] = {}


def _stored(spark: SparkSession, folder: str, name: str, make) -> DataFrame:
    """A baseline's own store, written once per session like the archive."""
    key = (spark.sparkContext.applicationId, folder, name)
    if key not in _kept:
        path = storage.shared_dir(spark)
        make().write.parquet(path)
        _kept[key] = path
    return spark.read.parquet(_kept[key])


def row_versions(spark: SparkSession, folder: str) -> DataFrame:
    """One wide interval-stamped row for every change of any column."""

    def make():
        t = fx.Truth(spark, folder)
        return lg.to_row_versions(t.life, {"hired": t.hired, "title": t.title, "deptno": t.dept, "pay": t.pay}, ["key"])

    return _stored(spark, folder, "row_versions", make)


def snapshot(spark: SparkSession, folder: str) -> DataFrame:
    """Only the current state, wide: the lower bound for questions on it."""
    return _stored(spark, folder, "snapshot", lambda: row_versions(spark, folder).filter(F.col("sys_to") == iv.open_end()).drop("sys_from", "sys_to"))


def documents(spark: SparkSession, folder: str) -> DataFrame:
    """The whole history as nested documents."""

    def make():
        t = fx.Truth(spark, folder)
        return docview.publish(t.life, {"hired": t.hired, "title": t.title, "deptno": t.dept, "pay": t.pay})

    return _stored(spark, folder, "documents", make)


def xml_documents(spark: SparkSession, folder: str) -> DataFrame:
    """The same as XML text, one document per key."""
    return _stored(spark, folder, "xml", lambda: docview.to_text(documents(spark, folder), "xml"))


def parsed_xml(spark: SparkSession, folder: str) -> DataFrame:
    """XML documents parsed at query time, as an engine without a shredded store has to."""
    kind = {"hired": "timestamp_ntz", "title": "string", "deptno": "long", "pay": "long"}
    nodes = ", ".join(f"{c} {docview.NODE.format(k)}" for c, k in kind.items())
    return docview.from_text(xml_documents(spark, folder), f"key long, ts timestamp_ntz, te timestamp_ntz, {nodes}", "xml")


def multi_version(spark: SparkSession, folder: str) -> DataFrame:
    """The multi-version document of all tables of the archive."""
    return _stored(spark, folder, "multi_version", lambda: docview.every_version(fx.archive(spark, folder)))


def range_by_scan(rows: DataFrame, column: str, start: str, end: str) -> DataFrame:
    """A column's history in a window from row versions: project, coalesce by scanning, keep what meets the window."""
    merged = coalesce.scan(rows.filter(F.col(column).isNotNull()).select("key", F.col(column).alias("value"), "sys_from", "sys_to"), ["key", "value"])
    return merged.filter(iv.overlaps_window(iv.at(start), iv.at(end)))
