"""One query for each operator of the history engine, on ledgers of the given tables, with the SQL it must equal."""

from __future__ import annotations


from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.functions import udfs
from schemahist.operators import chain, coalesce, reports, tjoin
from schemahist.operators import ledger as lg
from schemahist.plans import ir, rewrite
from schemahist.plans import steps as st
from schemahist.plans.catalog import History
from schemahist.sources import docview, storage
from schemahist.sources.archive import MemoryArchive
from schemahist.workloads import fixtures as fx
from schemahist.workloads.truth import STARTS, ask

LEDGER = ("key", "value", "sys_from", "sys_to")
PERIODS = [(i + 1, s, e) for i, (s, e) in enumerate(zip(STARTS, [*STARTS[1:], iv.OPEN]))]
W0, W1 = "1996-06-01", "1997-06-01"
MID, URGENT = "1998-01-01", "1-URGENT"


def truth(name: str):
    return lambda spark, sf: getattr(fx.Truth(spark, sf), name)


def _led(table: str, extra: str = "") -> str:
    return ask(f"select acct as key, value, sys_from, sys_to from {table} {extra}")


def _title(spark, sf) -> DataFrame:
    return fx.Truth(spark, sf).title


def _cut_title(spark, sf) -> DataFrame:
    return chain.fragment(_title(spark, sf), PERIODS)


# ---- single ledgers

def registry(spark, sf):
    """Every table of every version with its period, and how many keys its stored key ledger holds then."""
    a = fx.archive(spark, sf)
    counts = [a.logical(t, st.KEY, v.id).agg(F.countDistinct("key").alias("n_keys")).select(F.lit(t).alias("relation"), F.lit(v.id).alias("version"), "n_keys") for v in a.history.versions for t in v.tables]
    return a.history.registry(spark).join(coalesce.united(counts), ["relation", "version"])


def snapshot_at(spark, sf):
    t = fx.Truth(spark, sf)
    return lg.snapshot(t.life, {"title": t.title, "dept": t.dept}, ["key"], "1998-07-01")


def row_versions(spark, sf):
    t = fx.Truth(spark, sf)
    return lg.to_row_versions(t.life, {"title": t.title, "dept": t.dept, "pay": t.pay}, ["key"])


def ledger_from_rows(spark, sf):
    return lg.from_row_versions(row_versions(spark, sf), ["key"], "dept")


def surrogate_key(spark, sf):
    rows, mapping = lg.with_surrogate(storage.table(spark, sf, "orders").select("o_custkey", "o_orderpriority"), ["o_custkey", "o_orderpriority"])
    ids = rows.agg(F.count(F.lit(1)).alias("n_rows"), F.countDistinct("surrogate").alias("n_ids"))
    return ids.crossJoin(mapping.agg(F.count(F.lit(1)).alias("n_natural")))  # one row each


def chain_apply(spark, sf):
    """The title ledger of the first half of the log, brought up to date by the second half as one batch."""
    t = fx.Truth(spark, sf)
    changes = t.log.filter((F.col("i") == 1) | (F.col("ok") % 5).isin(0, 1)).select("key", "at", F.col("prio").alias("v"))
    early = chain.init(lg.from_changes(changes.filter(F.col("at") < iv.at(MID)), ["key"], "at", "v"))
    batch = changes.filter(F.col("at") >= iv.at(MID)).select("key", F.col("v").alias("value"), "at", F.lit(False).alias("deleted"))
    return chain.apply(early, batch, ["key"]).select(*LEDGER)


def chain_cut_image(spark, sf):
    """Urgent titles have an image in the new version, all others are closed by the boundary."""
    image = spark.createDataFrame([(URGENT,)], "value string")
    return chain.cut(chain.init(_title(spark, sf)), "1997-01-01", image, ["value"]).select(*LEDGER, "chain_end")


def chain_check(spark, sf):
    return fx.archive(spark, sf).check().agg(F.count(F.lit(1)).alias("n_violations"))


def coalesce_gap(spark, sf):
    spans = storage.table(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"), F.col("l_shipdate").alias("sys_from"), (F.col("l_shipdate") + F.expr("interval 10 days")).alias("sys_to"))
    return coalesce.scan(spans, ["key"], gap=F.expr("interval 20 days"))


def coalesce_meet(spark, sf):
    return coalesce.scan(_cut_title(spark, sf), ["key", "value"], mode="meet")


def tips_residual(spark, sf):
    """Titles told apart only as urgent or not: a mapping that leaves equal neighbours, which tips alone keep."""
    pieces = _cut_title(spark, sf).drop("version").withColumn("value", F.col("value") == URGENT)
    return coalesce.tips([pieces], residual=["key", "value"])


def long_stay(spark, sf):
    rows = coalesce.tips([_cut_title(spark, sf)]).filter(F.col("value") == URGENT)
    return rows.filter(iv.days(horizon=iv.at("2001-09-01")) >= 365).select("key").distinct()


# ---- joins

def _via(t: fx.Truth) -> tuple[DataFrame, DataFrame]:
    return t.title.withColumnRenamed("value", "via"), t.job.withColumnRenamed("key", "via")


def _urgent(t: fx.Truth) -> DataFrame:
    return t.title.filter(F.col("value") == URGENT).select("key", F.col("value").alias("title"), "sys_from", "sys_to")


def _dept_by(how):
    def run(spark, sf):
        t = fx.Truth(spark, sf)
        out = tjoin.overlap(t.dept, _urgent(t), ["key"], how)
        return out.select("key", "value", *(["title"] if "title" in out.columns else []), "sys_from", "sys_to")

    return run


def tjoin_align(spark, sf):
    t = fx.Truth(spark, sf)
    return tjoin.align({"title": t.title, "dept": t.dept}, ["key"])


def binned_overlap(spark, sf):
    a, b = _via(fx.Truth(spark, sf))
    return tjoin.overlap(a, b, ["via"], bin_days=90).select(*LEDGER)


def asof_join(spark, sf):
    orders = storage.table(spark, sf, "orders").select(F.col("o_orderkey").alias("orderkey"), F.col("o_custkey").alias("key"), F.col("o_orderdate").alias("at"))
    return tjoin.asof(orders, _title(spark, sf), ["key"], "at").select("orderkey", "key", "value")


def allen_relations(spark, sf):
    t = fx.Truth(spark, sf)
    pairs = t.title.alias("a").join(t.dept.alias("b"), "key")
    return pairs.select(iv.relation("a.sys_from", "a.sys_to", "b.sys_from", "b.sys_to").alias("relation")).groupBy("relation").agg(F.count(F.lit(1)).alias("n"))


def _joined(mode="aligned", rule="end_aware", cut="touched_table"):
    """Pay before the joining step, from the stored pieces of titles and job pay alone."""

    def run(spark, sf):
        a = fx.archive(spark, sf, cut)
        h = a.history
        sealed = lambda df: df.withColumn("chain_end", F.col("chain_end") | (F.col("sys_to") == iv.at(fx.JOIN_AT)))
        left = [("acct_machinery", 1), ("acct_other", 1), *(("acct", k) for k in (2, 3, 4))]
        right = [("job", k) for t, c, k in h.stored() if (t, c) == ("job", "pay")]
        life = lambda t, c, k: tjoin.Lifetime(f"{t}@{k}", *h.lifetime(t, c, k))
        plan = tjoin.plan_pairs([life(t, "title", k) for t, k in left], [life(t, "pay", k) for t, k in right], mode)
        rows = lambda t, c, k, old, new: sealed(a.ledger(t, c, k).select("key", "value", *chain.CHAINED)).withColumnRenamed(old, new)
        ls, rs = [rows(t, "title", k, "value", "via") for t, k in left], [rows(t, "pay", k, "key", "via") for t, k in right]
        out = tjoin.tips_allpairs(ls, rs, ["via"]) if mode == "allpairs" else tjoin.tips_aligned(ls, rs, ["via"], plan, rule)
        return out.select(*LEDGER)

    return run


def pair_plan(spark, sf):
    """Pairs of stored tables that each way to join plans, and the rows that the joins of these pairs return."""
    out = None
    for cut in ("every_version", "touched_table"):
        for mode in ("allpairs", "aligned"):
            plan = rewrite.plan(ir.Query("acct", ("pay",), 5, ir.TimeSpec("history")), fx.history(cut), rewrite.Options(joins=mode))
            pairs = plan.pair_plan("pay")
            planned = [F.lit(x).alias(n) for n, x in (("cut", cut), ("mode", mode), ("n_pairs", len(pairs.pairs)), ("n_possible", pairs.possible), ("monotonic", pairs.monotonic))]
            rows = _joined(mode, cut=cut)(spark, sf).agg(F.count(F.lit(1)).alias("n_rows")).select(*planned, "n_rows")
            out = rows if out is None else out.unionByName(rows)
    return out


# ---- steps, each in a chain of two versions on the title ledger

def _step(step, first: dict, ask_table: str, column: str, contents, version: int = 2):
    """History of a column, asked on one version of a two-version archive that the step connects."""

    def run(spark, sf):
        t = fx.Truth(spark, sf)
        h = History.build(first, "1995-01-01", [(MID, (step,))])
        archive = MemoryArchive(spark, h, contents(t))
        return rewrite.plan(ir.Query(ask_table, (column,), version, ir.TimeSpec("history")), h).column(archive, column)

    return run


def _both(before, after):
    """Contents by table for the title column under either version."""
    return lambda t: {(table, column): make(t) for (table, column), make in {**before, **after}.items()}


_even, _odd = (lambda t: t.title.filter("key % 2 = 0")), (lambda t: t.title.filter("key % 2 = 1"))
_whole = lambda t: t.title
_is = {"urgent": lambda v: v == URGENT}
st.TESTS.update(_is)
st.FUNCTIONS.setdefault("code", lambda v: F.split(v, "-")[0])


def _titles(test: bool):
    return lambda t: t.title.filter((F.col("value") == URGENT) if test else (F.col("value") != URGENT))


def _named_dept(t):
    nations = t.nations.select(F.col("no").alias("value"), "name")
    return t.dept.join(nations, "value").select("key", F.col("name").alias("value"), "sys_from", "sys_to")


def _with_numbers(query):
    def run(spark, sf):
        fx.archive(spark, sf)  # binds the department numbers
        return query(spark, sf)

    return run


STEPS = {
    "step_create": _step(st.CreateTable("b", ("title",)), {"a": ("title",)}, "b", "title", _both({("a", "title"): _whole}, {("b", "title"): lambda t: t.title.filter(F.col("sys_to") > iv.at(MID)).withColumn("sys_from", F.greatest("sys_from", iv.at(MID)))})),
    "step_drop": _step(st.DropTable("a"), {"a": ("title",), "b": ("title",)}, "a", "title", _both({("a", "title"): _whole}, {("b", "title"): _whole}), 1),
    "step_rename_table": _step(st.RenameTable("a", "b"), {"a": ("title",)}, "b", "title", _both({("a", "title"): _whole}, {("b", "title"): _whole})),
    "step_copy": _step(st.CopyTable("a", "b"), {"a": ("title",)}, "b", "title", _both({("a", "title"): _whole}, {("b", "title"): _whole})),
    "step_merge": _step(st.MergeTables("a", "b", "c"), {"a": ("title",), "b": ("title",)}, "c", "title", _both({("a", "title"): _even, ("b", "title"): _odd}, {("c", "title"): _whole})),
    "step_partition": _step(st.PartitionTable("a", "title", "urgent", "u", "o"), {"a": ("title",)}, "u", "title", _both({("a", "title"): _whole}, {("u", "title"): _titles(True), ("o", "title"): _titles(False)})),
    "step_partition_rest": _step(st.PartitionTable("a", "title", "urgent", "u", "o"), {"a": ("title",)}, "o", "title", _both({("a", "title"): _whole}, {("u", "title"): _titles(True), ("o", "title"): _titles(False)})),
    "step_decompose": _step(st.DecomposeTable("a", (("b", ("title",)), ("c", ("deptno",)))), {"a": ("title", "deptno")}, "c", "deptno", _both({("a", "title"): _whole, ("a", "deptno"): lambda t: t.dept}, {("b", "title"): _whole, ("c", "deptno"): lambda t: t.dept})),
    "step_join": lambda spark, sf: rewrite.plan(ir.Query("acct", ("pay",), 5, ir.TimeSpec("history")), fx.history()).column(fx.archive(spark, sf), "pay"),
    "step_add_column": _step(st.AddColumn("a", "code", source="title", function="code"), {"a": ("title",)}, "a", "code", _both({("a", "title"): _whole}, {("a", "code"): lambda t: t.title.withColumn("value", F.split("value", "-")[0])})),
    "step_add_constant": _step(st.AddColumn("a", "note", value="none"), {"a": ("title",)}, "a", "note", _both({("a", "title"): _whole, ("a", "@key"): lambda t: t.keys}, {("a", "note"): lambda t: t.keys.withColumn("value", F.lit("none"))})),
    "step_add_lookup": _with_numbers(_step(st.AddColumn("a", "deptno", source="deptname", mapping="dept_number"), {"a": ("deptname",)}, "a", "deptno", _both({("a", "deptname"): _named_dept}, {("a", "deptno"): lambda t: t.dept}))),
    "step_drop_column": _step(st.DropColumn("a", "deptno"), {"a": ("title", "deptno")}, "a", "title", _both({("a", "title"): _whole, ("a", "deptno"): lambda t: t.dept}, {})),
    "step_rename_column": _step(st.RenameColumn("a", "title", "rank"), {"a": ("title",)}, "a", "rank", _both({("a", "title"): _whole}, {("a", "rank"): _whole})),
    "step_nop": _step(st.Nop(), {"a": ("title",)}, "a", "title", _both({("a", "title"): _whole}, {})),
    "name_split": lambda spark, sf: rewrite.plan(ir.Query("bio", ("name_tail",), 5, ir.TimeSpec("history")), fx.history()).column(fx.archive(spark, sf), "name_tail"),
}


# ---- documents, reports, user functions

def doc_shred(spark, sf):
    t = fx.Truth(spark, sf)
    return docview.shred(docview.publish(t.life, {"title": t.title, "dept": t.dept}), "title")


def doc_publish(spark, sf):
    t = fx.Truth(spark, sf)
    return docview.to_text(docview.publish(t.life, {"title": t.title, "dept": t.dept}))


def doc_multi(spark, sf):
    return docview.multi(fx.archive(spark, sf), {1: ("acct_other", ("title", "deptname")), 2: ("acct", ("title", "deptname")), 5: ("acct", ("title", "deptno", "pay"))})


def rollup_version_title(spark, sf):
    rows = _cut_title(spark, sf)
    return rows.rollup("version", "value").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level")).select(F.coalesce("version", F.lit(0)).alias("version"), F.coalesce("value", F.lit("all")).alias("value"), "n", "level")


def udf_overlap(spark, sf):
    """Days that title and department intervals of an account share, by the Arrow function."""
    t = fx.Truth(spark, sf)
    a, b = udfs.in_days(t.title).alias("a"), udfs.in_days(t.dept).alias("b")
    days = udfs.overlap_days("a.day_from", "a.day_to", "b.day_from", "b.day_to")
    return a.join(b, "key").select("key", days.alias("d")).groupBy("key").agg(F.sum("d").alias("days"))


def udf_union_days(spark, sf):
    t = udfs.in_days(fx.Truth(spark, sf).title)
    return t.groupBy("value").agg(udfs.span_union_days("day_from", "day_to").alias("days"))


def udf_cut(spark, sf):
    udfs.register(spark)
    udfs.in_days(_title(spark, sf)).createOrReplaceTempView("titles_in_days")
    cuts = ",".join(str(d) for d in (9496, 9862, 10227, 10592))  # 1 January of 1996 to 1999
    return spark.sql(f"select key, value, piece, p.day_from, p.day_to from titles_in_days t, lateral cut_interval(t.day_from, t.day_to, '{cuts}') p")


def udf_grouped(spark, sf):
    rows = udfs.in_days(_cut_title(spark, sf)).select("key", "value", "day_from", "day_to")
    return rows.groupBy("key").applyInPandas(udfs.coalesce_group, "key long, value string, day_from long, day_to long")


_halves = (lambda t: t.title.filter("value in ('1-URGENT', '2-HIGH')").select("key", "sys_from", "sys_to"), lambda t: t.dept.filter("value < 12").select("key", "sys_from", "sys_to"))


def _sets(f):
    return lambda spark, sf: f(*[h(fx.Truth(spark, sf)) for h in _halves], ["key"])


QUERIES = {
    "ledger_title": truth("title"), "ledger_dept": truth("dept"), "ledger_pay": truth("pay"), "ledger_job": truth("job"), "key_life": truth("life"),
    "registry": registry,
    "snapshot_at": snapshot_at, "row_versions": row_versions, "ledger_from_rows": ledger_from_rows, "surrogate_key": surrogate_key,
    "chain_init": lambda spark, sf: chain.init(_title(spark, sf)).select(*LEDGER, "chain_end"),
    "chain_cut_once": lambda spark, sf: chain.cut(chain.init(_title(spark, sf)), "1997-01-01").select(*LEDGER, "chain_end"),
    "chain_cut_image": chain_cut_image, "chain_apply": chain_apply,
    "chain_fragment": lambda spark, sf: _cut_title(spark, sf).select(*LEDGER, "version", "chain_end"),
    "chain_check": chain_check,
    "coalesce_scan": lambda spark, sf: coalesce.scan(_cut_title(spark, sf), ["key", "value"]),
    "coalesce_scan_sorted": lambda spark, sf: coalesce.scan_sorted(_cut_title(spark, sf), ["key", "value"]),
    "coalesce_naive": lambda spark, sf: coalesce.naive(_cut_title(spark, sf), ["key", "value"]),
    "coalesce_gap": coalesce_gap, "coalesce_meet": coalesce_meet,
    "coalesce_tips": lambda spark, sf: coalesce.tips([_cut_title(spark, sf)]).drop("version"),
    "coalesce_window_tips": lambda spark, sf: coalesce.window_tips([_cut_title(spark, sf)], W0, W1).drop("version"),
    "coalesce_none": lambda spark, sf: coalesce.none([_cut_title(spark, sf)]).filter(iv.contains_point(iv.at(W0))).select("key", "value"),
    "tips_residual": tips_residual, "long_stay": long_stay,
    "tjoin_overlap": truth("old_pay"),
    **{f"tjoin_{how.removeprefix('left_') if how != 'left' else how}": _dept_by(how) for how in ("left", "right", "full", "left_semi", "left_anti")},
    "tjoin_align": tjoin_align, "binned_overlap": binned_overlap, "asof_join": asof_join, "allen_relations": allen_relations,
    "join_allpairs": _joined("allpairs"), "join_aligned": _joined(), "join_aligned_every_version": _joined(cut="every_version"),
    "join_aligned_every_version_or": _joined(rule="or", cut="every_version"), "join_allpairs_every_version": _joined("allpairs", cut="every_version"),
    "join_aligned_or_rule": _joined(rule="or"), "pair_plan": pair_plan,
    **STEPS,
    "doc_shred": doc_shred, "doc_publish": doc_publish, "doc_multi": doc_multi,
    "temporal_count": lambda spark, sf: reports.count_over_time(fx.Truth(spark, sf).dept, ["value"]),
    "time_weighted_avg": lambda spark, sf: reports.weighted_mean(fx.Truth(spark, sf).pay, ["key"], "1999-01-01", "2000-01-01"),
    "calendar_span_count": lambda spark, sf: reports.per_calendar(_title(spark, sf), "month", "1995-01-01", "2001-01-01"),
    "change_rate": lambda spark, sf: reports.change_rate(fx.Truth(spark, sf).log, "at", "month"),
    "rollup_version_title": rollup_version_title,
    "topk_longest": lambda spark, sf: reports.longest(fx.Truth(spark, sf).dept, ["value"], 3, "2001-09-01"),
    "temporal_union": _sets(reports.union), "temporal_intersect": _sets(reports.intersect), "temporal_except": _sets(reports.subtract),
    "op_arrow_udf": udf_overlap, "op_pandas_agg": udf_union_days, "op_udtf": udf_cut, "op_grouped_map": udf_grouped,
}

_t = "timestamp '{}'".format
_END = _t("9999-12-31")
_periods = "(values " + ", ".join(f"({v}, {_t(s)}, {_t(e[:10])})" for v, s, e in PERIODS) + ") p(version, ps, pe)"
_title_led = _led("title")


def _gaps(a: str, b: str, columns: str) -> str:
    """Parts of a's rows that b's rows of the same account leave uncovered; b's rows do not overlap."""
    return f"""select {columns}, s as sys_from, least(x.sys_to, coalesce((select min(y.sys_from) from {b} y where y.acct = x.acct and y.sys_from >= s), {_END})) as sys_to
from (select a.*, a.sys_from as s from {a} a where not exists (select 1 from {b} y where y.acct = a.acct and y.sys_from <= a.sys_from and y.sys_to > a.sys_from)
  union all select a.*, y.sys_to as s from {a} a join {b} y on y.acct = a.acct and y.sys_to > a.sys_from and y.sys_to < a.sys_to and not exists (select 1 from {b} z where z.acct = a.acct and z.sys_from = y.sys_to)) x"""


def _islands(rows: str, by: str, gap: str = "") -> str:
    """Gaps and islands over rows (by, sys_from, sys_to)."""
    return f"""{by}, min(sys_from) as sys_from, max(sys_to) as sys_to from (select *, sum(n) over (partition by {by} order by sys_from, sys_to rows unbounded preceding) as g
from (select *, case when sys_from > max(sys_to) over (partition by {by} order by sys_from, sys_to rows between unbounded preceding and 1 preceding) {gap} then 1 else 0 end as n from ({rows}) q) r) w group by {by}, g"""


_URG = "(select acct, value as title, sys_from, sys_to from title where value = '1-URGENT')"
_OVER = f"select d.acct as key, d.value, u.title, greatest(d.sys_from, u.sys_from) as sys_from, least(d.sys_to, u.sys_to) as sys_to from dept d join {_URG} u on u.acct = d.acct and u.sys_from < d.sys_to and d.sys_from < u.sys_to"
_LGAP, _RGAP = _gaps("dept", _URG, "x.acct as key, x.value, cast(null as varchar) as title"), _gaps(_URG, "dept", "x.acct as key, cast(null as bigint) as value, x.title")
_hit = f"exists (select 1 from {_URG} u where u.acct = d.acct and u.sys_from < d.sys_to and d.sys_from < u.sys_to)"
_SA, _SB = "select acct as key, sys_from, sys_to from title where value in ('1-URGENT', '2-HIGH')", "select acct as key, sys_from, sys_to from dept where value < 12"
_ISA, _ISB = (f"(select {_islands(x, 'key')})" for x in (_SA, _SB))
_POINTS = "(select acct, sys_from as t from life union select acct, sys_from from title union select acct, sys_from from dept union select acct, sys_from from pay)"
_holds = lambda x, p: f"{x}.acct = {p}.acct and {x}.sys_from <= {p}.t and {x}.sys_to > {p}.t"
_VERSIONS = "select key, {columns} from (select t.acct as key, t.value, t.sys_from as f0, t.sys_to as t0, greatest(t.sys_from, ps) as sys_from, least(t.sys_to, pe) as sys_to, p.version from title t join {periods} on t.sys_from < pe and t.sys_to > ps) x"
_cut_once = "(values (1, timestamp '1900-01-01', timestamp '1997-01-01'), (2, timestamp '1997-01-01', timestamp '9999-12-31')) p(version, ps, pe)"
_AT = "sys_from <= timestamp '{0}' and sys_to > timestamp '{0}'"
_NEW = f"select acct as key, value, greatest(sys_from, {_t(MID)}) as sys_from, sys_to from title where sys_to > {_t(MID)}"
_OLD = f"select acct as key, value, sys_from, least(sys_to, {_t(MID)}) as sys_to from title where sys_from < {_t(MID)}"
_REGISTRY = ", ".join(f"('{t}', {v.id}, '{v.start} 00:00:00', '{v.end[:10]} 00:00:00')" for v in fx.history().versions for t in v.tables)
_MACHINERY = "acct in (select c_custkey from customer where c_mktsegment = 'MACHINERY')"
_keys = lambda rows, extra="true": f"(select count(*) from {rows} x where x.sys_from < u::timestamp and x.sys_to > f::timestamp and {extra})"
_APPLIED = "select acct as key, value, sys_from, coalesce(lead(sys_from) over (partition by acct order by sys_from), timestamp '9999-12-31') as sys_to from title"
_days = lambda c: f"date_diff('day', timestamp '1970-01-01', {c})"

ORACLES = {
    "ledger_title": _title_led, "ledger_dept": _led("dept"), "ledger_pay": _led("pay"), "tjoin_overlap": _led("old_pay"), "binned_overlap": _led("old_pay"),
    "ledger_job": ask("select title as key, value, sys_from, sys_to from job"), "key_life": ask("select acct as key, sys_from, sys_to from life"),
    "registry": ask(f"select relation, version, f as sys_from, u as sys_to, case relation when 'dept' then (select count(*) from nation) when 'job' then {_keys('(select title, min(sys_from) as sys_from, max(sys_to) as sys_to from job group by title)')} when 'acct_machinery' then {_keys('life', _MACHINERY)} when 'acct_other' then {_keys('life', 'not ' + _MACHINERY)} else {_keys('life')} end as n_keys from (values {_REGISTRY}) t(relation, version, f, u)"),
    "snapshot_at": ask(f"select l.acct as key, t.value as title, d.value as dept from life l left join title t on t.acct = l.acct and t.{_AT.format('1998-07-01').replace('sys_to', 't.sys_to')} left join dept d on d.acct = l.acct and d.{_AT.format('1998-07-01').replace('sys_to', 'd.sys_to')} where l.{_AT.format('1998-07-01').replace('sys_to', 'l.sys_to')}"),
    "row_versions": ask(f"select p.acct as key, t.value as title, d.value as dept, y.value as pay, p.t as sys_from, least(l.sys_to, coalesce(lead(p.t) over (partition by p.acct order by p.t), l.sys_to)) as sys_to from {_POINTS} p join life l on l.acct = p.acct left join title t on {_holds('t', 'p')} left join dept d on {_holds('d', 'p')} left join pay y on {_holds('y', 'p')}"),
    "ledger_from_rows": _led("dept"),
    "surrogate_key": "select count(*) as n_rows, count(distinct (o_custkey, o_orderpriority)) as n_ids, count(distinct (o_custkey, o_orderpriority)) as n_natural from orders",
    "chain_init": ask("select acct as key, value, sys_from, sys_to, true as chain_end from title"),
    "chain_cut_once": ask(_VERSIONS.format(columns="value, sys_from, sys_to, sys_to = t0 as chain_end", periods=_cut_once)),
    "chain_cut_image": ask(f"select acct as key, value, sys_from, case when value = '1-URGENT' then sys_to else least(sys_to, {_t('1997-01-01')}) end as sys_to, true as chain_end from title where value <> '1-URGENT' and sys_from < {_t('1997-01-01')} union all select acct, value, sys_from, sys_to, true from title where value <> '1-URGENT' and sys_from >= {_t('1997-01-01')} union all " + _VERSIONS.format(columns="value, sys_from, sys_to, sys_to = t0 as chain_end", periods=_cut_once) + " where value = '1-URGENT'"),
    "chain_apply": ask(_APPLIED),
    "chain_fragment": ask(_VERSIONS.format(columns="value, sys_from, sys_to, version, sys_to = t0 as chain_end", periods=_periods)),
    "chain_check": "select 0::bigint as n_violations",
    **dict.fromkeys(("coalesce_scan", "coalesce_scan_sorted", "coalesce_naive", "coalesce_meet", "coalesce_tips"), _title_led),
    "coalesce_gap": "\nselect " + _islands("select l_partkey as key, l_shipdate as sys_from, l_shipdate + interval 10 day as sys_to from lineitem", "key", "+ interval 20 day"),
    "coalesce_window_tips": ask(f"select acct as key, value, greatest(sys_from, {_t(W0)}) as sys_from, least(sys_to, {_t(W1)}) as sys_to from title where sys_from < {_t(W1)} and sys_to > {_t(W0)}"),
    "coalesce_none": ask(f"select acct as key, value from title where {_AT.format(W0)}"),
    "tips_residual": ask("select " + _islands("select acct as key, value = '1-URGENT' as value, sys_from, sys_to from title", "key, value")),
    "long_stay": ask(f"select distinct acct as key from title where value = '1-URGENT' and date_diff('day', sys_from, least(sys_to, {_t('2001-09-01')})) >= 365"),
    "tjoin_left": ask(f"{_OVER} union all {_LGAP}"), "tjoin_right": ask(f"{_OVER} union all {_RGAP}"), "tjoin_full": ask(f"{_OVER} union all {_LGAP} union all {_RGAP}"),
    "tjoin_semi": ask(f"select acct as key, value, sys_from, sys_to from dept d where {_hit}"), "tjoin_anti": ask(f"select acct as key, value, sys_from, sys_to from dept d where not {_hit}"),
    "tjoin_align": ask("select t.acct as key, t.value as title, d.value as dept, greatest(t.sys_from, d.sys_from) as sys_from, least(t.sys_to, d.sys_to) as sys_to from title t join dept d on t.acct = d.acct and t.sys_from < d.sys_to and d.sys_from < t.sys_to"),
    "asof_join": ask("select o_orderkey as orderkey, o_custkey as key, t.value from orders left join title t on t.acct = o_custkey and t.sys_from <= o_orderdate and t.sys_to > o_orderdate"),
    "allen_relations": ask("select case when at1 < bf then 'before' when at1 = bf then 'meets' when bt < af then 'after' when bt = af then 'met_by' when af = bf and at1 = bt then 'equals' when af = bf then (case when at1 < bt then 'starts' else 'started_by' end) when at1 = bt then (case when af > bf then 'finishes' else 'finished_by' end) when af > bf and at1 < bt then 'during' when af < bf and at1 > bt then 'contains' when af < bf then 'overlaps' else 'overlapped_by' end as relation, count(*) as n from (select t.sys_from as af, t.sys_to as at1, d.sys_from as bf, d.sys_to as bt from title t join dept d on d.acct = t.acct) group by 1"),
    **dict.fromkeys(("join_allpairs", "join_aligned", "join_aligned_every_version", "join_aligned_every_version_or", "join_allpairs_every_version"), _led("old_pay")),
    "pair_plan": ask("select *, (select count(*) from old_pay) as n_rows from (values ('every_version', 'allpairs', 20, 20, false), ('every_version', 'aligned', 5, 20, true), ('touched_table', 'allpairs', 5, 5, true), ('touched_table', 'aligned', 5, 5, true)) t(cut, mode, n_pairs, n_possible, monotonic)"),
    "step_create": ask(_NEW), "step_drop": ask(_OLD),
    **dict.fromkeys(("step_rename_table", "step_copy", "step_merge", "step_rename_column", "step_nop", "step_drop_column"), _title_led),
    "step_partition": _led("title", "where value = '1-URGENT'"), "step_partition_rest": _led("title", "where value <> '1-URGENT'"),
    **dict.fromkeys(("step_decompose", "step_add_lookup"), _led("dept")), "step_join": _led("pay"),
    "step_add_column": ask("select acct as key, split_part(value, '-', 1) as value, sys_from, sys_to from title"),
    "step_add_constant": ask("select acct as key, 'none' as value, sys_from, sys_to from life"),
    "name_split": ask("select acct as key, split_part(c_name, '#', -1) as value, sys_from, sys_to from life join customer on c_custkey = acct"),
    "doc_shred": _title_led,
    "temporal_count": ask("select value, t as sys_from, nt as sys_to, n from (select value, t, lead(t) over (partition by value order by t) as nt, (sum(d) over (partition by value order by t))::bigint as n from (select value, t, sum(d) as d from (select value, sys_from as t, 1 as d from dept union all select value, sys_to, -1 from dept) group by value, t having sum(d) <> 0)) where nt is not null and n > 0"),
    "time_weighted_avg": ask(f"select acct as key, sum(date_diff('day', greatest(sys_from, {_t('1999-01-01')}), least(sys_to, {_t('2000-01-01')})) * value)::bigint as value_days, sum(date_diff('day', greatest(sys_from, {_t('1999-01-01')}), least(sys_to, {_t('2000-01-01')})))::bigint as days from pay where sys_from < {_t('2000-01-01')} and sys_to > {_t('1999-01-01')} group by acct"),
    "calendar_span_count": ask(f"select m as span_start, count(*) as n from title, (select unnest(range({_t('1995-01-01')}, {_t('2001-01-01')}, interval 1 month)) as m) where sys_from < m + interval 1 month and sys_to > m group by m"),
    "change_rate": ask("select date_trunc('month', at_)::timestamp as span_start, count(*) as n from log group by 1"),
    "rollup_version_title": ask("select coalesce(version, 0) as version, coalesce(value, 'all') as value, count(*) as n, grouping_id(version, value)::bigint as level from (" + _VERSIONS.format(columns="value, version", periods=_periods) + ") group by rollup (version, value)"),
    "topk_longest": ask("select value, key, days::int as days, rank::int as rank from (select value, acct as key, date_diff('day', sys_from, least(sys_to, timestamp '2001-09-01')) as days, row_number() over (partition by value order by date_diff('day', sys_from, least(sys_to, timestamp '2001-09-01')) desc, acct, sys_from) as rank from dept) where rank <= 3"),
    "temporal_union": ask("select " + _islands(f"{_SA} union all {_SB}", "key")),
    "temporal_intersect": ask(f"select a.key, greatest(a.sys_from, b.sys_from) as sys_from, least(a.sys_to, b.sys_to) as sys_to from {_ISA} a join {_ISB} b on a.key = b.key and a.sys_from < b.sys_to and b.sys_from < a.sys_to"),
    "temporal_except": ask(f"select key, sys_from, sys_to from ({_gaps(f'(select key as acct, sys_from, sys_to from {_ISA})', f'(select key as acct, sys_from, sys_to from {_ISB})', 'x.acct as key')}) g"),
    "op_arrow_udf": ask("select t.acct as key, sum(greatest(0, date_diff('day', greatest(t.sys_from, d.sys_from), least(t.sys_to, d.sys_to))))::bigint as days from title t join dept d on d.acct = t.acct group by 1"),
    "op_pandas_agg": ask("select value, sum(date_diff('day', sys_from, sys_to))::bigint as days from (select " + _islands("select value, sys_from, sys_to from title", "value") + ") group by value"),
    "op_udtf": ask("select key, value, (row_number() over (partition by key, f0 order by sys_from) - 1)::int as piece, " + f"{_days('sys_from')} as day_from, {_days('sys_to')} as day_to from (" + _VERSIONS.format(columns="value, f0, sys_from, sys_to", periods=_periods) + ")"),
    "op_grouped_map": ask(f"select acct as key, value, {_days('sys_from')} as day_from, {_days('sys_to')} as day_to from title"),
}
