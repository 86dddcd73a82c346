"""The account archive on the given tables: five schema versions of accounts, their jobs, departments and biographies."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import ledger as lg
from schemahist.operators import tjoin
from schemahist.plans import steps as st
from schemahist.plans.catalog import History
from schemahist.sources import storage
from schemahist.sources.archive import Archive

BOUNDARIES = ("1996-01-01", "1997-01-01", "1998-01-01", "1999-01-01")
JOIN_AT = "1999-01-01"
PAY_POINTS = ("1995-01-01", *(f"{y}-{m}-01" for y in range(1995, 1999) for m in ("04", "10")))

FIRST = {"acct_machinery": ("name", "hired", "title", "deptname"), "acct_other": ("name", "hired", "title", "deptname"), "job": ("pay",)}
CHANGES = (
    (st.MergeTables("acct_machinery", "acct_other", "acct", disjoint=True),),
    (st.CreateTable("dept", ("dname", "manager")), st.AddColumn("acct", "deptno", source="deptname", mapping="dept_number"), st.DropColumn("acct", "deptname")),
    (st.DecomposeTable("acct", (("acct", ("hired", "title", "deptno")), ("bio", ("name",)))), st.AddColumn("bio", "segment", value="?"), st.AddColumn("bio", "balance", value=0)),
    (st.JoinTables("acct", "job", "acct", "title", ("pay",)), st.AddColumn("bio", "name_head", source="name", function="head"), st.AddColumn("bio", "name_tail", source="name", function="tail"), st.DropColumn("bio", "name")),
)


def history(cut: str = "touched_table") -> History:
    return History.build(FIRST, "1995-01-01", list(zip(BOUNDARIES, CHANGES)), cut)


class Truth:
    """The unfragmented ledgers, built with the engine's own ledger operators; value-typed like the archive's."""

    def __init__(self, spark: SparkSession, folder: str):
        self.read = lambda name: storage.table(spark, folder, name)
        orders = self.read("orders")
        day = W.partitionBy("o_custkey", "o_orderdate").orderBy(F.col("o_orderkey").desc())
        log = orders.withColumn("_r", F.row_number().over(day)).filter("_r = 1")
        first = W.partitionBy("o_custkey").orderBy("o_orderdate")
        log = log.withColumn("i", F.row_number().over(first))
        self.log = log.select(F.col("o_custkey").alias("key"), F.col("o_orderkey").alias("ok"), F.col("o_orderdate").alias("at"), F.col("o_orderpriority").alias("prio"), F.round("o_totalprice").cast("long").alias("price"), "i")
        gone = F.when(F.max("at") < iv.at("2000-01-01"), F.max("at") + F.expr("interval 365 days")).otherwise(iv.open_end())
        self.life = lg.key_life(self.log, ["key"], "at", gone)

    def _changes(self, rows: DataFrame, value) -> DataFrame:
        return lg.from_changes(rows.select("key", "at", value.alias("v")), ["key"], "at", "v", life=self.life)

    @property
    def title(self) -> DataFrame:
        return self._changes(self.log.filter((F.col("i") == 1) | (F.col("ok") % 5).isin(0, 1)), F.col("prio"))

    @property
    def dept(self) -> DataFrame:
        return self._changes(self.log.filter((F.col("i") == 1) | (F.col("ok") % 5 == 0)), F.expr("(ok div 5) % 25"))

    @property
    def hired(self) -> DataFrame:
        return self.life.select("key", F.col("sys_from").alias("value"), "sys_from", "sys_to")

    @property
    def keys(self) -> DataFrame:
        return self.life.select("key", F.col("key").alias("value"), "sys_from", "sys_to")

    @property
    def job(self) -> DataFrame:
        """Pay of each title by half-year periods."""
        orders = self.read("orders").filter((F.col("o_orderdate") >= iv.at(PAY_POINTS[0])) & (F.col("o_orderdate") < iv.at(JOIN_AT)))
        ends = [*PAY_POINTS[1:], JOIN_AT]
        period = reduce(lambda out, p: F.when(F.col("o_orderdate") >= iv.at(p[0]), F.struct(iv.at(p[0]).alias("s"), iv.at(p[1]).alias("e"))).otherwise(out), zip(PAY_POINTS, ends), F.lit(None))
        rows = orders.withColumn("p", period).groupBy(F.col("o_orderpriority").alias("key"), "p").agg(F.min_by(F.round("o_totalprice").cast("long"), "o_orderkey").alias("value"))
        return rows.select("key", "value", F.col("p.s").alias("sys_from"), F.col("p.e").alias("sys_to"))

    @property
    def old_pay(self) -> DataFrame:
        return tjoin.overlap(self.title.withColumnRenamed("value", "via"), self.job.withColumnRenamed("key", "via"), ["via"]).select("key", "value", "sys_from", "sys_to")

    @property
    def pay(self) -> DataFrame:
        """Before the join pay by title, from then on by each order; equal neighbours are one."""
        b, old = iv.at(JOIN_AT), self.old_pay
        later = self.log.filter(F.col("at") >= b)
        carried = old.filter(F.col("sys_to") == b).join(self.life.filter(F.col("sys_to") > b).select("key"), "key", "left_semi").join(later.filter(F.col("at") == b).select("key"), "key", "left_anti")
        changes = old.select("key", F.col("sys_from").alias("at"), F.col("value").alias("price")).unionByName(later.select("key", "at", "price")).unionByName(carried.select("key", b.alias("at"), F.col("value").alias("price")))
        return self._changes(changes, F.col("price"))

    @property
    def names(self) -> DataFrame:
        """name, segment and balance in cents of every account, for as long as it lives."""
        c = self.read("customer").select(F.col("c_custkey").alias("key"), F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"), F.round(F.col("c_acctbal") * 100).cast("long").alias("balance"))
        return self.life.join(c, "key")

    @property
    def manager(self) -> DataFrame:
        """The manager of each department by half-year: the nation's customers in turn."""
        points = ["1997-01-01", *(f"{y}-{m}-01" for y in range(1997, 2001) for m in ("04", "10")), "2001-04-01"]
        per = W.partitionBy("c_nationkey")
        ranked = self.read("customer").select(F.col("c_nationkey").cast("long").alias("key"), F.col("c_custkey").alias("value"), (F.row_number().over(per.orderBy("c_custkey")) - 1).alias("r"), F.count(F.lit(1)).over(per).alias("n"))
        spans = [F.struct(F.lit(i).alias("i"), iv.at(s).alias("s"), iv.at(e).alias("e")) for i, (s, e) in enumerate(zip(points, [*points[1:], iv.OPEN]))]
        return ranked.withColumn("p", F.explode(F.array(*spans))).filter(F.pmod(F.col("p.i"), F.col("n")) == F.col("r")).select("key", "value", F.col("p.s").alias("sys_from"), F.col("p.e").alias("sys_to"))

    @property
    def nations(self) -> DataFrame:
        return self.read("nation").select(F.col("n_nationkey").cast("long").alias("no"), F.col("n_name").alias("name"))


def contents(t: Truth) -> dict[tuple[str, str], DataFrame]:
    machinery = t.names.filter("segment = 'MACHINERY'").select("key")
    halves = {"acct_machinery": "left_semi", "acct_other": "left_anti"}
    nations = t.nations.select(F.col("no").alias("value"), "name")
    deptname = t.dept.join(nations, "value").select("key", F.col("name").alias("value"), "sys_from", "sys_to")
    named = lambda c: t.names.select("key", F.col(c).alias("value"), "sys_from", "sys_to")
    whole = {"@key": t.keys, "name": named("name"), "hired": t.hired, "title": t.title, "deptname": deptname}
    out = {(h, c): x.join(machinery, "key", how) for h, how in halves.items() for c, x in whole.items()}
    out |= {("acct", c): x for c, x in whole.items()} | {("acct", "deptno"): t.dept, ("acct", "pay"): t.pay}
    jobs = t.job.groupBy("key").agg(F.min("sys_from").alias("sys_from"), F.max("sys_to").alias("sys_to")).select("key", F.col("key").alias("value"), "sys_from", "sys_to")
    out |= {("job", "pay"): t.job, ("job", "@key"): jobs}
    opened = lambda c: t.nations.select(F.col("no").alias("key"), F.col(c).alias("value"), iv.at(BOUNDARIES[1]).alias("sys_from"), iv.open_end().alias("sys_to"))
    out |= {("dept", "@key"): opened("no"), ("dept", "dname"): opened("name"), ("dept", "manager"): t.manager}
    bio = {"@key": t.keys, "name": named("name"), "segment": named("segment"), "balance": named("balance"), "name_head": named("name").withColumn("value", st.FUNCTIONS["head"](F.col("value"))), "name_tail": named("name").withColumn("value", st.FUNCTIONS["tail"](F.col("value")))}
    return out | {("bio", c): x for c, x in bio.items()}


_built: dict[tuple[str, str, str], Archive] = {}


def archive(spark: SparkSession, folder: str, cut: str = "touched_table") -> Archive:
    """The account archive of a data folder, written once per session."""
    key = (spark.sparkContext.applicationId, folder, cut)
    nations = storage.table(spark, folder, "nation")
    st.MAPPINGS["dept_number"] = lambda: nations.select(F.col("n_name").alias("value"), F.col("n_nationkey").cast("long").alias("mapped"))
    if key not in _built:
        t = Truth(spark, folder)
        _built[key] = Archive.build(spark, storage.shared_dir(spark), history(cut), contents(t), sealed={"job": JOIN_AT})
    return _built[key]
