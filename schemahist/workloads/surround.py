"""The operators a user needs around the histories, one query each, and the streaming forms with their batch answers."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import chain, coalesce, tjoin
from schemahist.operators import ledger as lg
from schemahist.sources import datasource, storage
from schemahist.streaming import ingest
from schemahist.workloads import fixtures as fx
from schemahist.workloads.truth import ask


def _on(name: str, build):
    return lambda spark, sf: build(storage.table(spark, sf, name))


def _tables(build, *names: str):
    return lambda spark, sf: build(*(storage.table(spark, sf, n) for n in names))


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


# ---- predicates, joins, aggregates

def _case_null(o: DataFrame) -> DataFrame:
    size = F.when(F.col("o_totalprice") > 300000, "large").when(F.col("o_totalprice") > 100000, "middle").otherwise("small")
    return o.select("o_orderkey", size.alias("size"), F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("open")).alias("status"))


def _join(how: str):
    def build(c: DataFrame, o: DataFrame) -> DataFrame:
        big = o.filter("o_totalprice > 300000").select("o_orderkey", F.col("o_custkey").alias("c_custkey"))
        return c.filter("c_custkey % 3 = 0").select("c_custkey", "c_mktsegment").join(big, "c_custkey", how)

    return _tables(build, "customer", "orders")


def _range_join(s: DataFrame, c: DataFrame) -> DataFrame:
    """Suppliers and customers of a nation whose balances differ by at most 200."""
    a = s.select("s_suppkey", F.col("s_nationkey").alias("nation"), _cents("s_acctbal").alias("b1"))
    b = c.select("c_custkey", F.col("c_nationkey").alias("nation"), _cents("c_acctbal").alias("b2"))
    return a.join(b, "nation").filter(F.abs(F.col("b1") - F.col("b2")) <= 20000).select("s_suppkey", "c_custkey")


def _self_join(s: DataFrame) -> DataFrame:
    a, b = s.alias("a"), s.alias("b")
    return a.join(b, (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_suppkey") < F.col("b.s_suppkey"))).select(F.col("a.s_suppkey").alias("one"), F.col("b.s_suppkey").alias("two"))


def _broadcast(o: DataFrame, c: DataFrame, n: DataFrame) -> DataFrame:
    """Nations are few by definition; customers join by whatever the optimiser finds cheapest."""
    named = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")
    return o.join(named, F.col("o_custkey") == F.col("c_custkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


_li = lambda df: df.select("l_returnflag", "l_linestatus", F.col("l_quantity").cast("long").alias("q"), _cents("l_extendedprice").alias("cents"))
_sums = lambda: (F.count(F.lit(1)).alias("n"), F.sum("q").alias("qty"), F.sum("cents").alias("cents"))


def _grouping_sets(df: DataFrame) -> DataFrame:
    _li(df).createOrReplaceTempView("lineitem_small")
    return df.sparkSession.sql("select coalesce(l_returnflag, '*') as l_returnflag, coalesce(l_linestatus, '*') as l_linestatus, count(*) as n from lineitem_small group by grouping sets ((l_returnflag), (l_linestatus), ())")


_stars = lambda df: df.select(F.coalesce("l_returnflag", F.lit("*")).alias("l_returnflag"), F.coalesce("l_linestatus", F.lit("*")).alias("l_linestatus"), "n")


# ---- windows, sorts, sets

def _by_customer():
    return W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")



def _rank(o: DataFrame) -> DataFrame:
    w = W.partitionBy("o_orderpriority").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    ties = W.partitionBy("o_custkey").orderBy("o_orderdate")
    return o.select("o_orderkey", F.row_number().over(w).alias("row_no"), F.rank().over(ties).alias("rank_no"), F.dense_rank().over(ties).alias("dense_no"), F.ntile(4).over(w).alias("quarter"))


def _lag_lead(o: DataFrame) -> DataFrame:
    gap = lambda x: F.coalesce(x, F.lit(-1).cast("long"))
    return o.select("o_orderkey", gap(F.lag("o_orderkey").over(_by_customer())).alias("before"), gap(F.lead("o_orderkey").over(_by_customer())).alias("after"), F.first("o_orderkey").over(_by_customer()).alias("first"))


def _rows_frame(o: DataFrame) -> DataFrame:
    return o.select("o_orderkey", F.sum(_cents("o_totalprice")).over(_by_customer().rowsBetween(-2, 0)).alias("last_three"))


def _range_frame(e: DataFrame) -> DataFrame:
    """Events of a user in the day before each event, itself included."""
    seconds = F.unix_seconds(F.col("ts").cast("timestamp"))
    w = W.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)
    return e.withColumn("s", seconds).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


def _topk(o: DataFrame) -> DataFrame:
    w = W.partitionBy("o_orderpriority").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    return o.withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_orderpriority", "o_orderkey", "r")


def _sets(how: str):
    def build(c: DataFrame, s: DataFrame) -> DataFrame:
        a, b = c.filter("c_custkey < 100").select(F.col("c_nationkey").alias("nation")), s.select(F.col("s_nationkey").alias("nation"))
        return {"union_all": lambda: a.unionAll(b), "union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b), "intersect_all": lambda: a.intersectAll(b), "except_all": lambda: a.exceptAll(b)}[how]()

    return _tables(build, "customer", "supplier")


# ---- scalar, nested and semi-structured functions

def _string(c: DataFrame) -> DataFrame:
    n = F.col("c_name")
    return c.select("c_custkey", F.split(n, "#")[0].alias("head"), F.upper(F.substring(n, 1, 4)).alias("up"), F.regexp_extract(n, "([0-9]+)", 1).alias("digits"), F.lpad(F.col("c_nationkey").cast("string"), 4, "0").alias("padded"), F.concat_ws("/", "c_mktsegment", n).alias("joined"), F.length(n).alias("len"))


def _date(o: DataFrame) -> DataFrame:
    d = F.col("o_orderdate")
    return o.select("o_orderkey", F.year(d).alias("y"), F.quarter(d).alias("q"), F.dayofyear(d).alias("doy"), F.datediff(d, F.lit("1995-01-01")).alias("days"), F.date_format(F.add_months(d.cast("date"), 1), "yyyy-MM-dd").alias("next_month"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"))


def _math(o: DataFrame) -> DataFrame:
    k = F.col("o_orderkey")
    return o.select("o_orderkey", F.greatest(k % 7, k % 5).alias("g"), F.least(k % 7, k % 5).alias("l"), F.pmod(-k, F.lit(9)).alias("pm"), F.abs(k % 11 - 5).alias("a"), F.expr("o_orderkey div 4").alias("quotient"), F.floor(F.col("o_totalprice") / 1000).cast("long").alias("thousands"))


def _array(e: DataFrame) -> DataFrame:
    v = F.transform("embedding", lambda x: F.floor(x * 8).cast("int"))
    return e.select("vec_id", F.size("embedding").alias("n"), F.aggregate(v, F.lit(0), lambda a, x: a + x).alias("total"), F.array_max(v).alias("most"), F.size(F.filter(v, lambda x: x > 0)).alias("positive"), F.exists(v, lambda x: x > 2).alias("any_large"), F.element_at(F.array_sort(v), 1).alias("least"))


def _map(c: DataFrame) -> DataFrame:
    m = F.map_from_entries(F.array(F.struct(F.lit("segment").alias("k"), F.col("c_mktsegment").alias("v")), F.struct(F.lit("name").alias("k"), F.col("c_name").alias("v"))))
    entries = F.array_sort(F.map_entries(m))
    return c.select("c_custkey", m["segment"].alias("segment"), F.array_join(F.transform(entries, lambda e: F.concat(e["key"], F.lit("="), e["value"])), ";").alias("flat"))


def _json(e: DataFrame) -> DataFrame:
    p = F.from_json("props", "k int")
    return e.select("event_id", p["k"].alias("k"), F.get_json_object("props", "$.k").alias("k_text"), F.to_json(F.struct(F.col("event_id").alias("id"), p["k"].alias("k"))).alias("j"))


def _time_window(kind: str):
    def build(e: DataFrame) -> DataFrame:
        if kind == "session":
            return e.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("sys_from"), F.col("w.end").alias("sys_to"), "n")
        w = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "1 day", "12 hours")
        return e.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("sys_from"), "event_type", "n")

    return _on("events", build)


def _nested_turns(t: DataFrame) -> DataFrame:
    """One document per conversation, built and taken apart again; turns are intervals of whole numbers."""
    doc = t.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    flat = doc.select("conv_id", F.size("turns").alias("n_turns"), F.inline("turns"))
    return flat.select("conv_id", "n_turns", "turn", (F.col("turn") + 1).alias("turn_end"), "role", F.length("text").alias("n_chars"))


def _array_value(e: DataFrame) -> DataFrame:
    """A ledger whose values are vectors: label by label, each vector until the next; equal neighbours are one row."""
    at = F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(F.col("vec_id").cast("int"))
    led = lg.from_changes(e.select("label", at.alias("at"), "embedding"), ["label"], "at", "embedding")
    return led.select("label", F.size("value").alias("n"), "sys_from", "sys_to")


def _text_value(d: DataFrame, labels: DataFrame) -> DataFrame:
    """A ledger of text hashes by source, hour by hour, with the static labels of the documents that set them."""
    at = F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(F.lit(0), F.col("doc_id").cast("int"))
    led = lg.from_changes(d.select("source", at.alias("at"), F.struct(F.sha2("text", 256).alias("h"), "doc_id").alias("v")), ["source"], "at", "v")
    told = led.select("source", F.col("value.doc_id").alias("doc_id"), F.col("value.h").alias("hash"), "sys_from", "sys_to")
    return told.join(labels.select("doc_id", "quality"), "doc_id", "left").select("source", "doc_id", "hash", F.coalesce("quality", F.lit(-1)).alias("quality"), "sys_from", "sys_to")


# ---- user archive from the events, in batch and as a stream

WEEKS = [(i + 1, f"2024-01-{1 + 7 * i:02}", f"2024-01-{8 + 7 * i:02}") for i in range(4)] + [(5, "2024-01-29", iv.OPEN)]


def _changes(e: DataFrame) -> DataFrame:
    return e.select(F.col("user_id").alias("key"), F.col("event_type").alias("v"), F.col("ts").alias("at"))


def _user_ledger(spark, sf) -> DataFrame:
    return lg.from_changes(_changes(storage.table(spark, sf, "events")), ["key"], "at", "v")


def w21_batch(spark, sf):
    return coalesce.tips([chain.fragment(_user_ledger(spark, sf), WEEKS)]).drop("version")


def w21_stream(spark, sf):
    """The log ingested as a stream, then cut weekly and coalesced by tips."""
    sink = ingest.LedgerSink(spark, ["key"], "v", "string")
    ingest.ingest(_changes(ingest.log_stream(spark, sf)), sink)
    return coalesce.tips([chain.fragment(sink.ledger().select("key", "value", "sys_from", "sys_to"), WEEKS)]).drop("version")


def stream_stateful(spark, sf):
    stream = _changes(ingest.log_stream(spark, sf)).select("key", F.col("v").alias("value"), F.col("at").cast("timestamp").alias("at"))
    out = ingest.to_table(ingest.closed_pieces(stream))
    return out.select("key", "value", F.col("sys_from").cast("timestamp_ntz").alias("sys_from"), F.col("sys_to").cast("timestamp_ntz").alias("sys_to"))


def stream_tumbling(spark, sf):
    stream = _changes(ingest.log_stream(spark, sf)).withColumn("at", F.col("at").cast("timestamp"))
    out = ingest.to_table(ingest.tumbling(stream, "1 day"), "complete")
    return out.select(F.col("window.start").cast("timestamp_ntz").alias("sys_from"), "n")


def stream_dedup(spark, sf):
    """The log delivered twice."""
    path = storage.shared_dir(spark)
    events = storage.table(spark, sf, "events")
    for _ in range(2):
        events.write.mode("append").parquet(path)
    stream = spark.readStream.schema(events.schema).parquet(path).withColumn("at", F.col("ts").cast("timestamp"))
    return ingest.to_table(ingest.deduplicated(stream, "event_id").select("event_id", "user_id")).select("event_id", "user_id")


def stream_asof(spark, sf):
    ledger = _user_ledger(spark, sf)
    stream = ingest.log_stream(spark, sf).select("event_id", F.col("user_id").alias("key"), F.col("ts").alias("at"))
    return ingest.to_table(ingest.in_force(stream, ledger, ["key"], "at").select("event_id", "key", "value"))


def stream_schema_step(spark, sf):
    sealed, live = ingest.schema_step(chain.init(_user_ledger(spark, sf)), "2024-01-15")
    return coalesce.tips([sealed, live])


def data_source(spark, sf):
    """Tips of the stored title ledger of one version, by the library's own format."""
    a = fx.archive(spark, sf)
    datasource.register(spark)
    rows = spark.read.format("schemahist").option("path", f"{a.root}/acct/title").option("version", 3).option("chain_end", "true").load()
    return rows.select("key", "value", "sys_from", "sys_to")


def bucketed_join(spark, sf, buckets: int = 8):
    """Two ledgers of the accounts, each in a bucketed table of its own, joined while both hold."""
    t, run = fx.Truth(spark, sf), uuid.uuid4().hex
    sides = {n: storage.bucketed(x, f"{n}_{run}", ["key"], buckets, ["key", "sys_from"]) for n, x in (("title", t.title), ("dept", t.dept))}
    left, right = sides["title"].withColumnRenamed("value", "title"), sides["dept"].withColumnRenamed("value", "deptno")
    return tjoin.overlap(left, right, ["key"]).select("key", "title", "deptno", "sys_from", "sys_to")


def _format(fmt: str):
    """A table written in another format and read again by its schema."""

    def run(spark, sf):
        path, d = storage.shared_dir(spark), storage.table(spark, sf, "customer").select("c_custkey", "c_name", "c_nationkey")
        out = d.write.format(fmt).option("header", "true").option("rowTag", "row")
        out.save(f"{path}/customer.{fmt}")
        back = spark.read.format(fmt).schema(d.schema).option("header", "true").option("rowTag", "row").load(f"{path}/customer.{fmt}")
        return back.select("c_custkey", "c_name", "c_nationkey")

    return run


FORMATS = ("csv", "json", "orc", "xml")


def _scan_tests(pages: DataFrame, benchmark: DataFrame) -> DataFrame:
    return pages.select(F.lit("pages").alias("source"), F.length("html").alias("n")).unionByName(benchmark.select(F.lit("benchmark").alias("source"), F.length("text").alias("n"))).groupBy("source").agg(F.count(F.lit(1)).alias("rows"), F.sum("n").alias("chars"))


QUERIES = {
    "op_bucketed_join": bucketed_join, **{f"op_format_{fmt}": _format(fmt) for fmt in FORMATS},
    "op_filter_project": _on("orders", lambda o: o.filter("o_totalprice > 200000 and o_orderstatus <> 'F'").select("o_orderkey", _cents("o_totalprice").alias("cents"))),
    "op_like_in_between": _on("part", lambda p: p.filter(F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#13") & F.col("p_size").between(5, 25) & ~F.col("p_name").like("%zzz%")).select("p_partkey", "p_brand", "p_size")),
    "op_case_null": _on("orders", _case_null),
    **{f"op_join_{n}": _join(h) for n, h in (("inner", "inner"), ("left", "left"), ("right", "right"), ("full", "full"), ("semi", "left_semi"), ("anti", "left_anti"))},
    "op_join_broadcast": _tables(_broadcast, "orders", "customer", "nation"), "op_join_range": _tables(_range_join, "supplier", "customer"), "op_join_self": _on("supplier", _self_join),
    "op_group_hash": _on("lineitem", lambda d: _li(d).groupBy("l_returnflag", "l_linestatus").agg(*_sums())),
    "op_group_distinct": _on("lineitem", lambda d: d.groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))),
    "op_group_rollup": _on("lineitem", lambda d: _stars(_li(d).rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")))),
    "op_group_cube": _on("lineitem", lambda d: _stars(_li(d).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")))),
    "op_group_grouping_sets": _on("lineitem", _grouping_sets),
    "op_min_by": _on("orders", lambda o: o.groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))),
    "op_approx_distinct": _on("events", lambda e: e.groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))),
    "op_percentile": _on("orders", lambda o: o.groupBy("o_orderpriority").agg(F.expr("percentile_disc(0.5) within group (order by o_orderkey)").cast("long").alias("median_key"))),
    "op_window_rank": _on("orders", _rank), "op_window_lag_lead": _on("orders", _lag_lead), "op_window_rows_frame": _on("orders", _rows_frame), "op_window_range_frame": _on("events", _range_frame),
    "op_topk_per_group": _on("orders", _topk), "op_sort_limit": _on("orders", lambda o: o.orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(20).select("o_orderkey")),
    **{f"op_{h}": _sets(h) for h in ("union_all", "union", "intersect", "except", "intersect_all", "except_all")},
    "op_string": _on("customer", _string), "op_date": _on("orders", _date), "op_math": _on("orders", _math), "op_array": _on("embeddings", _array), "op_map": _on("customer", _map), "op_json": _on("events", _json),
    **{f"op_{k}": _time_window(k) for k in ("tumbling", "sliding", "session")},
    "op_nested_turns": _on("conversations", _nested_turns), "op_attr_array_value": _on("embeddings", _array_value), "op_attr_text_value": _tables(_text_value, "documents", "labels"),
    "op_scan_text": _tables(_scan_tests, "pages", "benchmark"),
    "w21_batch": w21_batch, "w21_stream": w21_stream, "stream_stateful": stream_stateful, "stream_tumbling": stream_tumbling, "stream_dedup": stream_dedup, "stream_asof": stream_asof, "stream_schema_step": stream_schema_step,
    "data_source": data_source,
}

_BIG = "(select o_orderkey, o_custkey as c_custkey from orders where o_totalprice > 300000) o"
_THIRD = "(select c_custkey, c_mktsegment from customer where c_custkey % 3 = 0) c"
_c = lambda x: f"cast(round({x} * 100) as bigint)"
_NATIONS = ("select c_nationkey as nation from customer where c_custkey < 100", "select s_nationkey as nation from supplier")
_LI = "(select l_returnflag, l_linestatus, cast(l_quantity as bigint) as q, cast(round(l_extendedprice * 100) as bigint) as cents from lineitem)"
_star = lambda g: f"select coalesce(l_returnflag, '*') as l_returnflag, coalesce(l_linestatus, '*') as l_linestatus, count(*) as n from lineitem group by {g}"
_UL = """
with c as (select user_id as key, event_type as v, ts as d, lag(event_type) over (partition by user_id order by ts) as p from events),
k as (select * from c where p is null or p <> v),
l as (select key, v as value, d as sys_from, coalesce(lead(d) over (partition by key order by d), timestamp '9999-12-31') as sys_to from k)
"""
_USERS = _UL + "\nselect key, value, sys_from, sys_to from l"
_OC = "(partition by o_custkey order by o_orderdate, o_orderkey)"

ORACLES = {
    **dict.fromkeys([f"op_format_{fmt}" for fmt in FORMATS], "select c_custkey, c_name, c_nationkey from customer"),
    "op_bucketed_join": ask("select d.acct as key, t.value as title, d.value as deptno, greatest(d.sys_from, t.sys_from) as sys_from, least(d.sys_to, t.sys_to) as sys_to from dept d join title t on d.acct = t.acct and d.sys_from < t.sys_to and t.sys_from < d.sys_to"),
    "op_filter_project": f"select o_orderkey, {_c('o_totalprice')} as cents from orders where o_totalprice > 200000 and o_orderstatus <> 'F'",
    "op_like_in_between": "select p_partkey, p_brand, p_size from part where p_brand in ('Brand#11', 'Brand#12', 'Brand#13') and p_size between 5 and 25 and p_name not like '%zzz%'",
    "op_case_null": "select o_orderkey, case when o_totalprice > 300000 then 'large' when o_totalprice > 100000 then 'middle' else 'small' end as size, coalesce(nullif(o_orderstatus, 'O'), 'open') as status from orders",
    "op_join_inner": f"select c_custkey, c_mktsegment, o_orderkey from {_THIRD} join {_BIG} using (c_custkey)",
    "op_join_left": f"select c_custkey, c_mktsegment, o_orderkey from {_THIRD} left join {_BIG} using (c_custkey)",
    "op_join_right": f"select c_custkey, c_mktsegment, o_orderkey from {_THIRD} right join {_BIG} using (c_custkey)",
    "op_join_full": f"select c_custkey, c_mktsegment, o_orderkey from {_THIRD} full join {_BIG} using (c_custkey)",
    "op_join_semi": f"select c_custkey, c_mktsegment from {_THIRD} where c_custkey in (select c_custkey from {_BIG})",
    "op_join_anti": f"select c_custkey, c_mktsegment from {_THIRD} where c_custkey not in (select c_custkey from {_BIG})",
    "op_join_broadcast": "select n_name, count(*) as n from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by 1",
    "op_join_range": f"select s_suppkey, c_custkey from supplier join customer on s_nationkey = c_nationkey and abs({_c('s_acctbal')} - {_c('c_acctbal')}) <= 20000",
    "op_join_self": "select a.s_suppkey as one, b.s_suppkey as two from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey",
    "op_group_hash": f"select l_returnflag, l_linestatus, count(*) as n, sum(q)::bigint as qty, sum(cents)::bigint as cents from {_LI} group by 1, 2",
    "op_group_distinct": "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by 1",
    "op_group_rollup": _star("rollup (l_returnflag, l_linestatus)"), "op_group_cube": _star("cube (l_returnflag, l_linestatus)"), "op_group_grouping_sets": _star("grouping sets ((l_returnflag), (l_linestatus), ())"),
    "op_min_by": "select distinct o_custkey, first(o_orderkey) over (partition by o_custkey order by o_totalprice, o_orderkey) as cheapest, first(o_orderkey) over (partition by o_custkey order by o_totalprice desc, o_orderkey desc) as dearest from orders",
    "op_percentile": "select o_orderpriority, quantile_disc(o_orderkey, 0.5) as median_key from orders group by 1",
    "op_window_rank": "select o_orderkey, row_number() over w::int as row_no, rank() over t::int as rank_no, dense_rank() over t::int as dense_no, ntile(4) over w::int as quarter from orders window w as (partition by o_orderpriority order by o_totalprice desc, o_orderkey), t as (partition by o_custkey order by o_orderdate)",
    "op_window_lag_lead": f"select o_orderkey, coalesce(lag(o_orderkey) over {_OC}, -1) as before, coalesce(lead(o_orderkey) over {_OC}, -1) as after, first(o_orderkey) over {_OC} as first from orders",
    "op_window_rows_frame": f"select o_orderkey, (sum({_c('o_totalprice')}) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row))::bigint as last_three from orders",
    "op_window_range_frame": "select event_id, count(*) over (partition by user_id order by s range between 86400 preceding and current row) as n from (select *, floor(epoch(ts))::bigint as s from events)",
    "op_topk_per_group": "select o_orderpriority, o_orderkey, r::int as r from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3",
    "op_sort_limit": "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 20",
    **{f"op_{h}": f"{_NATIONS[0]} {h.replace('_', ' ')} {_NATIONS[1]}" for h in ("union_all", "union", "intersect", "except", "intersect_all", "except_all")},
    "op_string": "select c_custkey, split_part(c_name, '#', 1) as head, upper(substr(c_name, 1, 4)) as up, regexp_extract(c_name, '([0-9]+)', 1) as digits, lpad(c_nationkey::varchar, 4, '0') as padded, concat_ws('/', c_mktsegment, c_name) as joined, length(c_name)::int as len from customer",
    "op_date": "select o_orderkey, year(o_orderdate)::int as y, quarter(o_orderdate)::int as q, dayofyear(o_orderdate)::int as doy, date_diff('day', timestamp '1995-01-01', o_orderdate)::int as days, strftime(o_orderdate + interval 1 month, '%Y-%m-%d') as next_month, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month from orders",
    "op_math": "select o_orderkey, greatest(o_orderkey % 7, o_orderkey % 5) as g, least(o_orderkey % 7, o_orderkey % 5) as l, ((-o_orderkey) % 9 + 9) % 9 as pm, abs(o_orderkey % 11 - 5) as a, o_orderkey // 4 as quotient, floor(o_totalprice / 1000)::bigint as thousands from orders",
    "op_array": "select vec_id, len(embedding)::int as n, list_sum(v)::int as total, list_max(v)::int as most, len(list_filter(v, lambda x: x > 0))::int as positive, len(list_filter(v, lambda x: x > 2)) > 0 as any_large, list_min(v)::int as least from (select *, list_transform(embedding, lambda x: floor(x * 8)::int) as v from embeddings)",
    "op_map": "select c_custkey, c_mktsegment as segment, 'name=' || c_name || ';segment=' || c_mktsegment as flat from customer",
    "op_json": "select event_id, json_extract(props, '$.k')::int as k, json_extract_string(props, '$.k') as k_text, '{\"id\":' || event_id || ',\"k\":' || json_extract_string(props, '$.k') || '}' as j from events",
    "op_tumbling": "select date_trunc('day', ts)::timestamp as sys_from, event_type, count(*) as n from events group by 1, 2",
    "op_sliding": "select w as sys_from, event_type, count(*) as n from (select event_type, unnest([time_bucket(interval 12 hour, ts, timestamp '2000-01-01'), time_bucket(interval 12 hour, ts, timestamp '2000-01-01') - interval 12 hour]) as w from events) group by 1, 2",
    "op_session": "select user_id, min(ts) as sys_from, max(ts) + interval 6 hour as sys_to, count(*) as n from (select *, sum(s) over (partition by user_id order by ts rows unbounded preceding) as g from (select *, case when ts < lag(ts) over (partition by user_id order by ts) + interval 6 hour then 0 else 1 end as s from events)) group by user_id, g",
    "op_nested_turns": "select conv_id, (count(*) over (partition by conv_id))::int as n_turns, turn, turn + 1 as turn_end, role, length(text)::int as n_chars from conversations",
    "op_attr_array_value": "select label, 64 as n, sys_from, sys_to from (select label, timestamp '2024-01-01' + to_days(vec_id::int) as sys_from, coalesce(lead(timestamp '2024-01-01' + to_days(vec_id::int)) over (partition by label order by vec_id), timestamp '9999-12-31') as sys_to from (select *, lag(embedding) over (partition by label order by vec_id) as p from embeddings) where p is null or p <> embedding)",
    "op_attr_text_value": "select source, doc_id, hash, coalesce(quality, -1) as quality, sys_from, sys_to from (select source, doc_id, sha256(text) as hash, timestamp '2024-01-01' + to_hours(doc_id) as sys_from, coalesce(lead(timestamp '2024-01-01' + to_hours(doc_id)) over (partition by source order by doc_id), timestamp '9999-12-31') as sys_to from documents) left join labels using (doc_id)",
    "op_scan_text": "select 'pages' as source, count(*) as rows, sum(length(html))::bigint as chars from pages union all select 'benchmark', count(*), sum(length(text))::bigint from benchmark",
    **dict.fromkeys(("w21_batch", "w21_stream", "stream_schema_step"), _USERS),
    "stream_stateful": _USERS + " where sys_to < timestamp '9999-12-31'",
    "stream_tumbling": "select date_trunc('day', ts)::timestamp as sys_from, count(*) as n from events group by 1",
    "data_source": ask("select acct as key, value, greatest(sys_from, timestamp '1997-01-01') as sys_from, sys_to from title where sys_from < timestamp '1998-01-01' and sys_to > timestamp '1997-01-01' and sys_to <= timestamp '1998-01-01'"),
    "stream_dedup": "select event_id, user_id from events",
    "stream_asof": _UL + "\nselect event_id, user_id as key, l.value from events join l on l.key = user_id and ts >= sys_from and ts < sys_to",
}
