"""Random histories: the coalescing and join methods agree with each other and with the uncut truth."""

import random

import pytest
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv
from schemahist.operators import chain, coalesce, tjoin
from schemahist.operators import ledger as lg
from schemahist.workloads import asked

DAY = "2000-01-{:02}"


def history(spark, seed, keys=40, name="value", kinds="abc"):
    """Whole ledgers of random keys over days 1..28, equal neighbours merged."""
    r, rows = random.Random(seed), []
    for k in range(keys):
        points = sorted(r.sample(range(1, 29), r.randint(2, 8)))
        last = None
        for s, e in zip(points, points[1:]):
            v = r.choice(kinds)
            if r.random() < 0.2:
                last = None
                continue  # a gap
            if v == last:
                rows[-1][3] = DAY.format(e)
            else:
                rows.append([k, v, DAY.format(s), DAY.format(e)])
            last = v
    made = spark.createDataFrame([tuple(x) for x in rows], f"key long, {name} string, f string, t string")
    return made.select("key", name, F.col("f").cast("timestamp_ntz").alias("sys_from"), F.col("t").cast("timestamp_ntz").alias("sys_to"))


def periods(seed, n):
    r = random.Random(seed)
    cuts = ["2000-01-01", *(DAY.format(d) for d in sorted(r.sample(range(3, 28), n))), iv.OPEN]
    return [(i + 1, s, e) for i, (s, e) in enumerate(zip(cuts, cuts[1:]))]


def same(a, b):
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.mark.parametrize("seed", range(3))
def test_tips_and_scans_restore_the_truth(spark, seed):
    truth, by = history(spark, seed), ["key", "value"]
    cut = chain.fragment(truth, periods(seed, 4))
    plain = truth.select("key", "value", "sys_from", "sys_to")
    assert same(plain, coalesce.tips([cut]).drop("version"))
    for f in (coalesce.scan, coalesce.scan_sorted, coalesce.naive):
        assert same(plain, f(cut, by))
    assert same(coalesce.scan(plain, by), plain)  # nothing to merge, any order
    assert chain.check(cut, ["key"], periods(seed, 4)).isEmpty()
    w0, w1 = DAY.format(9), DAY.format(17)
    start, end = iv.clipped(iv.at(w0), iv.at(w1))
    clipped = plain.filter(iv.overlaps_window(iv.at(w0), iv.at(w1))).select("key", "value", start.alias("sys_from"), end.alias("sys_to"))
    assert same(clipped, coalesce.window_tips([cut], w0, w1).drop("version"))


def test_tips_need_no_exchange(spark):
    from schemahist.workloads import measure

    cut = chain.fragment(history(spark, 1), periods(1, 4))
    assert measure.shape(coalesce.tips([cut])).exchanges == 0
    assert measure.shape(coalesce.scan(cut, ["key", "value"])).exchanges == 1


def parts(cut, n):
    return [cut.filter(F.col("version") == v + 1).drop("version") for v in range(n)]


@pytest.mark.parametrize("case", ["shared", "spanning", "independent"])
def test_aligned_joins_equal_all_pairs(spark, case):
    left, right = history(spark, 5, name="l"), history(spark, 6, name="r")
    pl = periods(7, 3)
    pr = {"shared": pl, "spanning": [pl[0], (2, pl[1][1], iv.OPEN)], "independent": periods(8, 3)}[case]
    ls, rs = parts(chain.fragment(left, pl), len(pl)), parts(chain.fragment(right, pr), len(pr))
    plan = tjoin.plan_pairs(*[[tjoin.Lifetime(str(v), s, e) for v, s, e in p] for p in (pl, pr)])
    want = tjoin.tips_allpairs(ls, rs, ["key"])
    assert same(want, tjoin.overlap(left, right, ["key"]))
    assert same(want, tjoin.tips_allpairs(ls, rs, ["key"], fused=True))
    assert same(want, tjoin.tips_aligned(ls, rs, ["key"], plan))
    assert plan.monotonic and len(plan.pairs) <= len(pl) + len(pr) - 1
    by_or = tjoin.tips_aligned(ls, rs, ["key"], plan, "or")
    assert same(want, by_or) == (case == "shared")  # the plain disjunction keeps pieces that go on


def test_second_example(spark):
    assert len(asked.second_plan("allpairs").pairs) == 6
    assert asked.second_plan("aligned").pairs == ((0, 0), (1, 1), (2, 1))
    left, right = asked.second_example(spark)
    pieces = tjoin.tips_aligned(left, right, ["key"], asked.second_plan("aligned"), final=False)
    assert pieces.count() == 10
    joined = lambda rule: tjoin.tips_aligned(left, right, ["key"], asked.second_plan("aligned"), rule)
    assert joined("end_aware").count() == tjoin.tips_allpairs(left, right, ["key"]).count() == 8
    assert joined("or").count() == 9


def test_first_example_needs_coalescing(spark):
    rows = asked.first_example(spark)
    assert chain.check(rows, ["key"], [(1, "2001-01-01", "2002-01-01"), (2, "2002-01-01", iv.OPEN)]).isEmpty()
    year = iv.months_at_least(12, F.col("sys_from"), F.col("sys_to"))
    assert coalesce.none([rows]).filter((F.col("value") == "asst.") & year).isEmpty()
    assert [r.key for r in coalesce.tips([rows]).filter((F.col("value") == "asst.") & year).collect()] == [10003]


def test_allen_relations_are_exhaustive_and_exclusive(spark):
    days = [(a, b, c, d) for a in range(1, 6) for b in range(a + 1, 7) for c in range(1, 6) for d in range(c + 1, 7)]
    df = spark.createDataFrame(days, "a int, b int, c int, d int")
    held = sum(F.when(x, 1).otherwise(0) for x in iv.allen("a", "b", "c", "d").values())
    assert df.filter(held != 1).isEmpty()
    assert df.select(iv.relation("a", "b", "c", "d").alias("r")).distinct().count() == 13


def test_readded_values(spark):
    """Equal values with a gap stay apart; without one, a scan merges what tips, which repair cuts only, keep."""
    stamp = lambda rows: spark.createDataFrame(rows, "key long, value string, f string, t string").select("key", "value", F.col("f").cast("timestamp_ntz").alias("sys_from"), F.col("t").cast("timestamp_ntz").alias("sys_to"))
    gap = stamp([(1, "a", "2000-01-01", "2000-01-05"), (1, "a", "2000-01-06", "2000-01-09")])
    assert coalesce.scan(gap, ["key", "value"]).count() == 2
    meets = stamp([(1, "a", "2000-01-01", "2000-01-05"), (1, "a", "2000-01-05", "2000-01-09")])
    assert coalesce.scan(meets, ["key", "value"]).count() == 1
    assert coalesce.tips([chain.init(meets)]).count() == 2
    nulls = stamp([(1, None, "2000-01-01", "2000-01-05"), (1, None, "2000-01-05", "2000-01-09")])
    assert coalesce.scan(nulls, ["key", "value"]).count() == 1


def test_change_log_cases(spark):
    log = spark.createDataFrame([(1, "2000-01-01", "a", 1), (1, "2000-01-02", "a", 2), (1, "2000-01-03", "b", 3), (1, "2000-01-03", "c", 4)], "key long, d string, v string, n int").withColumn("at", F.col("d").cast("timestamp_ntz"))
    out = lg.from_changes(log, ["key"], "at", "v", ties=[F.col("n")]).orderBy("sys_from").collect()
    assert [(r.value, str(r.sys_from)[:10]) for r in out] == [("a", "2000-01-01"), ("c", "2000-01-03")]
    live = chain.init(lg.from_changes(log.filter("n < 2"), ["key"], "at", "v"))
    gone = spark.createDataFrame([(1, None, "2000-02-01", True)], "key long, value string, d string, deleted boolean").withColumn("at", F.col("d").cast("timestamp_ntz")).drop("d")
    assert [str(r.sys_to)[:10] for r in chain.apply(live, gone, ["key"]).collect()] == ["2000-02-01"]


def test_equal_spans_do_not_move_islands(spark):
    """Spans that occur several times, which the order of a scan leaves open, belong to one island, whatever comes first."""
    rows = [(k, f"2000-01-{d:02}", f"2000-01-{d + 2:02}") for k in range(50) for d in (1, 9, 17) for _ in range(5)]
    spans = spark.createDataFrame(rows, "key long, f string, t string").select("key", F.col("f").cast("timestamp_ntz").alias("sys_from"), F.col("t").cast("timestamp_ntz").alias("sys_to"))
    for seed in range(3):
        got = coalesce.scan(spans.repartition(8).orderBy(F.rand(seed)), ["key"])
        assert same(got, spans.distinct()) and same(got, coalesce.naive(spans, ["key"]))
    assert coalesce.scan(spans, ["key"], gap=F.expr("interval 20 days")).count() == 50
