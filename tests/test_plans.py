"""Rewriting, pruning and the front ends, mostly without running queries."""

import pytest
from pyspark.sql import functions as F

from schemahist.plans import api, ir, pathfront, prune, rewrite, sqlfront
from schemahist.plans import steps as st
from schemahist.plans.catalog import History
from schemahist.plans.mapping import Mapper
from schemahist.workloads import fixtures as fx
from schemahist.workloads import measure

A, B, T = ir.Col("a"), ir.Col("b"), ir.Lit(5)


@pytest.mark.parametrize(
    ("given", "wanted"),
    [
        (ir.Cmp("<=", ir.Max((A, B)), T), ir.And((ir.Cmp("<=", A, T), ir.Cmp("<=", B, T)))),
        (ir.Cmp(">", ir.Min((A, B)), T), ir.And((ir.Cmp(">", A, T), ir.Cmp(">", B, T)))),
        (ir.Cmp(">", ir.Max((A, B)), T), ir.Or((ir.Cmp(">", A, T), ir.Cmp(">", B, T)))),
        (ir.Cmp("<=", ir.Min((A, B)), T), ir.Or((ir.Cmp("<=", A, T), ir.Cmp("<=", B, T)))),
        (ir.Cmp(">", T, ir.Max((A, B))), ir.And((ir.Cmp("<", A, T), ir.Cmp("<", B, T)))),
        (ir.Cmp("<", ir.Case(ir.Cmp(">", A, B), A, B), T), ir.And((ir.Cmp("<", A, T), ir.Cmp("<", B, T)))),
        (ir.Not(ir.Cmp("<", ir.Case(ir.Cmp("<", A, B), A, B), T)), ir.And((ir.Cmp(">=", A, T), ir.Cmp(">=", B, T)))),
    ],
)
def test_min_max_and_case_split(given, wanted):
    assert prune.split_minmax(given) == wanted


def test_split_keeps_the_meaning(spark):
    df = spark.range(0, 144).select((F.col("id") % 12).alias("a"), F.floor(F.col("id") / 12).alias("b"))
    for op in ("<", "<=", ">", ">="):
        for e in (ir.Max((A, B)), ir.Min((A, B)), ir.Case(ir.Cmp("<=", A, B), B, A)):
            p = ir.Cmp(op, e, T)
            assert df.filter(ir.to_column(p)).count() == df.filter(ir.to_column(prune.split_minmax(p))).count()


def test_lifetimes_exclude():
    at = ir.TimeSpec("point", "1995-07-01").predicate()
    assert prune.possible(at, "1995-01-01", "1996-01-01")
    assert not prune.possible(at, "1996-01-01", "1997-01-01")
    assert not prune.possible(at, "1994-01-01", "1995-07-01")
    late = ir.Cmp(">", ir.Min((ir.Col("sys_to"), ir.Lit("1999-01-01", True))), ir.Lit("1998-01-01", True))
    assert not prune.possible(late, "1995-01-01", "1996-01-01") and prune.possible(late, "1998-01-01", "1999-01-01")
    assert prune.drop_impossible(ir.ValueJoin(ir.Scan("x", "c", 1), ir.Scan("y", "c", 2)), at, lambda s: ("1995-01-01", "1996-01-01") if s.version == 1 else ("1996-01-01", "1997-01-01")) == ir.Nothing()


def plan(columns, time, **options):
    return rewrite.plan(ir.Query("acct", columns, 5, time), fx.history(options.pop("cut", "touched_table")), rewrite.Options(**options))


def test_which_ledgers_are_read():
    early = ir.TimeSpec("point", "1995-07-01")
    titles = {(s.table, s.column, s.version) for s in plan(("title",), early).scans}
    assert titles == {("acct_machinery", "title", 1), ("acct_other", "title", 1)}
    pay = {(s.table, s.column) for s in plan(("pay",), early).scans}
    assert pay == {("acct_machinery", "title"), ("acct_other", "title"), ("job", "pay")}
    assert len(plan(("pay",), early, level="none").scans) == 7
    assert [(s.table, s.version) for s in plan(("title",), ir.TimeSpec("current")).scans] == [("acct", 5)]


def test_pair_counts():
    every = {"cut": "every_version"}
    assert plan(("pay",), ir.TimeSpec("history"), **every).pair_count == 5
    assert plan(("pay",), ir.TimeSpec("history"), joins="allpairs", **every).pair_count == 20


def test_composed_mappings_equal_replay():
    h = measure.long_chain()
    fast, slow = Mapper(h), Mapper(h, compose=False)
    for table, columns in measure.QUESTIONS:
        for back in (1, 2, 3, 12, 60, 131, 138, 170):
            for c in columns:
                assert fast.source(table, c, h.head, h.head - back) == slow.source(table, c, h.head, h.head - back)


def test_rewriting_is_fast():
    times = measure.rewrite_latency(measure.long_chain(), distances=[1, 2, 12, 131, 138, 170])
    assert max(ms for _, ms in times) < 33


@pytest.mark.parametrize("cut", ["every_version", "touched_table", "touched_attribute"])
def test_cuts_do_not_change_answers(spark, sf, cut):
    a = fx.archive(spark, sf, cut)
    assert a.check().isEmpty()
    for column, n in (("title", 582), ("deptno", 414), ("pay", 2002)):
        assert api.at(a, 5).table("acct").select(column).history().to_df().count() == n


@pytest.mark.parametrize("column", ["title", "deptno", "pay"])
def test_rewriting_equals_migration(spark, sf, column):
    q = api.at(fx.archive(spark, sf), 5).table("acct").select(column).history()
    counts = measure.same_rows(q.to_df(), rewrite.materialized(q.plan().query, q.archive)).first()
    assert (counts.only_left, counts.only_right) == (0, 0)


def test_older_versions_can_be_asked(spark, sf):
    """On version 2 history ends with it, and departments have names."""
    rows = api.at(fx.archive(spark, sf), 2).table("acct").select("deptname").history().to_df()
    assert rows.filter(F.col("sys_to") > F.lit("1997-01-01").cast("timestamp_ntz")).isEmpty() and not rows.isEmpty()


def test_evolve_validates():
    h = fx.history()
    more = h.evolve((st.RenameColumn("acct", "pay", "salary"),), "2000-01-01")
    assert more.head == 6 and "salary" in more.version(6).tables["acct"] and more.version(5).end == "2000-01-01"
    assert Mapper(more).source("acct", "salary", 6, 5) == ir.Scan("acct", "pay", 5)
    with pytest.raises(ValueError, match="must begin"):
        h.evolve((), "1990-01-01")
    with pytest.raises(ValueError, match="unknown tables"):
        h.evolve((st.DropTable("nothing"),), "2000-01-01")


def test_merge_that_shares_keys_is_scanned():
    h = History.build({"a": ("c",), "b": ("c",)}, "2000-01-01", [("2001-01-01", (st.MergeTables("a", "b", "m", disjoint=False),))])
    e = Mapper(h).source("m", "c", 2, 1)
    assert ir.needs_residual(e)


@pytest.mark.parametrize(
    "text",
    [
        "SELECT key FROM acct AS OF SYSTEM TIME 'soon'",
        "SELECT key FROM acct AS OF SYSTEM TIME '1998-01-01' WHERE pay > 1",
        "SELECT key FROM acct FROM SYSTEM TIME '1999-01-01' TO '1998-01-01'",
        "SELECT count(*) FROM acct GROUP BY title FROM SYSTEM TIME '1998-01-01' TO '1999-01-01'",
        "SELECT x FROM nowhere AS OF SYSTEM TIME '1998-01-01'",
    ],
)
def test_bad_clauses(spark, sf, text):
    with pytest.raises(ValueError):
        sqlfront.query(fx.archive(spark, sf), text)


def test_ranges_in_sql(spark, sf):
    a = fx.archive(spark, sf)
    half = sqlfront.query(a, "SELECT key, deptno FROM acct FROM SYSTEM TIME '1999-01-01' TO '1999-12-01'")
    assert half.count() == 204
    assert sqlfront.query(a, "SELECT key, title FROM acct FOR ALL SYSTEM TIME").count() == 582
    assert sqlfront.split("SELECT 1 BETWEEN SYSTEM TIME '1999-01-01' AND '1999-12-01'")[1].end == "1999-12-01 00:00:00.000001"


@pytest.mark.parametrize("text", ["for $a in $db/acct return $a", "for $a in $db/acct/row return $b", "for $a in $db/acct/row let $x", "for $a in $db/acct/row, $b in $db/acct/row return $a", 'for $a in $db/acct/row[pay > 3] return $a/key'])
def test_paths_outside_the_subset(spark, sf, text):
    with pytest.raises(pathfront.PathError):
        pathfront.query(fx.archive(spark, sf), text)


def test_paths_with_row_tests(spark, sf):
    text = 'for $r in $db/acct/row[title = "1-URGENT" and @ts <= "1998-07-01" and @te > "1998-07-01"], $d in $r/deptno[@ts <= "1998-07-01" and @te > "1998-07-01"] return $r/key, $d'
    got = pathfront.query(fx.archive(spark, sf), text)
    want = api.at(fx.archive(spark, sf), 5).table("acct").select("deptno").where("title", "=", "1-URGENT").as_of("1998-07-01").to_df()
    assert got.count() == want.count() > 0
