"""Temporal joins: equal values and overlapping intervals, within one version and across the versions of two tables."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

SPAN = ["sys_from", "sys_to"]
FLAG_RULES = ("end_aware", "or")


def _sides(a: DataFrame, b: DataFrame, on: list[str]) -> tuple[DataFrame, DataFrame, Column]:
    left, right = a.alias("l"), b.alias("r")
    return left, right, reduce(Column.__and__, [F.col(f"l.{c}") == F.col(f"r.{c}") for c in on])


def _rest(df: DataFrame, side: str, on: list[str]) -> list[Column]:
    return [F.col(f"{side}.{c}") for c in df.columns if c not in (*on, *SPAN, "chain_from", "chain_end")]


def overlap(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner", min_days: int | None = None, bin_days: int | None = None) -> DataFrame:
    """Join on equal on and overlapping [sys_from, sys_to); the result holds in the intersection.

    how: inner; left_semi and left_anti keep whole rows of a by whether any row overlaps; left and full add the parts of a row
    that no partner covers, with nulls. min_days: least length of the overlap. bin_days: for few distinct values of on, rows
    are dealt to the calendar bins they touch and a pair counts in the bin where its overlap starts.
    """
    if how in ("left", "right", "full"):
        return _outer(a, b, on, how)
    left, right, cond = _sides(a, b, on)
    touch = iv.overlaps("l.sys_from", "l.sys_to", "r.sys_from", "r.sys_to")
    if how in ("left_semi", "left_anti"):
        return left.join(right, cond & touch, how)
    start, end = F.greatest("l.sys_from", "r.sys_from"), F.least("l.sys_to", "r.sys_to")
    if bin_days:
        width, first = bin_days * 86400, F.lit("1970-01-01").cast("timestamp_ntz")
        seconds = lambda c: F.timestamp_diff("SECOND", first, c)
        # ends are drawn in to the last start of either side: an open end must not touch endless bins
        horizon = F.greatest(*[F.lit(x.agg(F.max("sys_from")).first()[0]) for x in (a, b)])
        bins = lambda df: df.withColumn("_bin", F.explode(F.sequence(F.floor(seconds(F.col("sys_from")) / width), F.floor(seconds(F.greatest("sys_from", F.least("sys_to", horizon))) / width))))
        left, right = bins(a).alias("l"), bins(b).alias("r")
        cond = cond & (F.col("l._bin") == F.col("r._bin"))
        touch = touch & (F.floor(seconds(start) / width) == F.col("l._bin"))
    out = left.join(right, cond & touch).select(*[F.col(f"l.{c}") for c in on], *_rest(a, "l", on), *_rest(b, "r", on), start.alias("sys_from"), end.alias("sys_to"))
    return out if min_days is None else out.filter(iv.days() >= min_days)


def _gaps(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    """The parts of a's rows that no row of b covers."""
    from schemahist.operators import coalesce

    cover = coalesce.scan(b.select(*on, *SPAN), on)
    tagged = a.withColumn("_row", F.monotonically_increasing_id())
    left, right, cond = _sides(tagged, cover, on)
    inside = left.join(right, cond & iv.overlaps("l.sys_from", "l.sys_to", "r.sys_from", "r.sys_to"), "left")
    w = W.partitionBy("_row").orderBy("_c0")
    seen = inside.select(*[F.col(f"l.{c}") for c in tagged.columns], F.col("r.sys_from").alias("_c0"), F.col("r.sys_to").alias("_c1"))
    seen = seen.withColumn("_b", F.coalesce(F.lag("_c1").over(w), F.col("sys_from"))).withColumn("_last", F.lead("_c0").over(w).isNull())
    head = F.struct(F.col("_b").alias("s"), F.coalesce("_c0", "sys_to").alias("e"))
    tail = F.struct(F.coalesce("_c1", "sys_to").alias("s"), F.col("sys_to").alias("e"))
    holes = F.filter(F.when(F.col("_last"), F.array(head, tail)).otherwise(F.array(head)), lambda h: h["s"] < h["e"])
    others = [c for c in a.columns if c not in SPAN]
    return seen.select(*others, F.explode(holes).alias("h")).select(*others, F.col("h.s").alias("sys_from"), F.col("h.e").alias("sys_to"))


def _outer(a: DataFrame, b: DataFrame, on: list[str], how: str) -> DataFrame:
    parts = [overlap(a, b, on)]
    if how in ("left", "full"):
        parts.append(_gaps(a, b, on))
    if how in ("right", "full"):
        parts.append(_gaps(b, a, on))
    return reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), parts)


def align(ledgers: dict[str, DataFrame], keys: list[str]) -> DataFrame:
    """All given ledgers of one key on common intervals, where every one has a value; one exchange for any number."""
    from schemahist.operators import ledger as lg

    spans = [x.select(*keys, *SPAN) for x in ledgers.values()]
    life = reduce(DataFrame.unionByName, spans).groupBy(*keys).agg(F.min("sys_from").alias("sys_from"), F.max("sys_to").alias("sys_to"))
    ends = {n: x.select(*keys, F.struct("value", F.col("sys_to").alias("until")).alias("value"), *SPAN) for n, x in ledgers.items()}
    rows = lg.to_row_versions(life, ends, keys)
    alive = reduce(Column.__and__, [F.col(n).isNotNull() & (F.col(f"{n}.until") > F.col("sys_from")) for n in ledgers])
    end = F.least("sys_to", *[F.col(f"{n}.until") for n in ledgers]) if ledgers else F.col("sys_to")
    return rows.filter(alive).select(*keys, *[F.col(f"{n}.value").alias(n) for n in ledgers], "sys_from", end.alias("sys_to"))


def combined_flag(rule: str, a: str = "l", b: str = "r") -> Column:
    """Whether a joined piece ends its joined chain. It ends with the input that ends first, so that input's flag decides;
    on equal ends either flag does. "or" takes either flag always, which is right only where both sides are cut alike."""
    either = F.col(f"{a}.chain_end") | F.col(f"{b}.chain_end")
    if rule == "or":
        return either
    first, second = F.col(f"{a}.sys_to"), F.col(f"{b}.sys_to")
    return F.when(first < second, F.col(f"{a}.chain_end")).when(second < first, F.col(f"{b}.chain_end")).otherwise(either)


def pieces(a: DataFrame, b: DataFrame, on: list[str], flag_rule: str = "end_aware") -> DataFrame:
    """Join of chained pieces on their own intervals, with stamps and flag for a later join or the last filter."""
    left, right, cond = _sides(a, b, on)
    joined = left.join(right, cond & iv.overlaps("l.sys_from", "l.sys_to", "r.sys_from", "r.sys_to"))
    stamps = [F.greatest("l.sys_from", "r.sys_from").alias("sys_from"), F.least("l.sys_to", "r.sys_to").alias("sys_to"), F.greatest("l.chain_from", "r.chain_from").alias("chain_from"), combined_flag(flag_rule).alias("chain_end")]
    return joined.select(*[F.col(f"l.{c}") for c in on], *_rest(a, "l", on), *_rest(b, "r", on), *stamps)


def tips_allpairs(left: list[DataFrame], right: list[DataFrame], on: list[str], fused: bool = False) -> DataFrame:
    """Unoptimised: tips of every left table with tips of every right one, on [chain_from, sys_to).

    One partial join for each pair of tables, or with fused one join of the united sides. Only [sys_from, sys_to) of the
    result has a meaning, and it is the whole joined chain.
    """
    whole = lambda df: df.filter("chain_end").withColumn("sys_from", F.col("chain_from")).drop("chain_from", "chain_end")
    if fused:
        left, right = [reduce(DataFrame.unionByName, left)], [reduce(DataFrame.unionByName, right)]
    return reduce(DataFrame.unionByName, [overlap(whole(a), whole(b), on) for a in left for b in right])


@dataclass(frozen=True)
class Lifetime:
    """A stored table of one side and the period in which its pieces lie."""

    name: str
    start: str
    end: str


@dataclass(frozen=True)
class PairPlan:
    pairs: tuple[tuple[int, int], ...]
    monotonic: bool
    possible: int


def plan_pairs(left: list[Lifetime], right: list[Lifetime], mode: str = "aligned") -> PairPlan:
    """Which tables must be joined: all of them, or only those whose lifetimes overlap.

    monotonic: in order of lifetime the partners never step back, so their number grows with n + m.
    """
    possible = len(left) * len(right)
    if mode == "allpairs":
        return PairPlan(tuple((i, j) for i in range(len(left)) for j in range(len(right))), len(left) < 2 or len(right) < 2, possible)
    # one sweep over both sides by start: each table meets those of the other side that are still open
    kept: list[tuple[int, int]] = []
    open_: tuple[list[int], list[int]] = ([], [])
    for start, side, k in sorted([(x.start, 0, i) for i, x in enumerate(left)] + [(x.start, 1, j) for j, x in enumerate(right)]):
        other, lives = 1 - side, (left, right)
        open_[other][:] = [x for x in open_[other] if lives[other][x].end > start]
        if lives[side][k].end > start:
            kept += [(k, x) if side == 0 else (x, k) for x in open_[other]]
            open_[side].append(k)
    kept.sort()
    order_l = {i: k for k, i in enumerate(sorted(range(len(left)), key=lambda i: (left[i].start, left[i].end)))}
    order_r = {j: k for k, j in enumerate(sorted(range(len(right)), key=lambda j: (right[j].start, right[j].end)))}
    walk = sorted((order_l[i], order_r[j]) for i, j in kept)
    reach: dict[int, list[int]] = {}
    for i, j in walk:
        reach.setdefault(i, []).append(j)
    rows = [reach[i] for i in sorted(reach)]
    monotonic = all(min(b) >= min(a) and max(b) >= max(a) for a, b in zip(rows, rows[1:]))
    return PairPlan(tuple(kept), monotonic, possible)


def tips_aligned(left: list[DataFrame], right: list[DataFrame], on: list[str], plan: PairPlan | None = None, flag_rule: str = "end_aware", final: bool = True) -> DataFrame:
    """Optimised: pieces, tips or not, of tables with overlapping lifetimes join on [sys_from, sys_to); tips are kept last.

    final=False leaves the pieces with their flags, for a further join.
    """
    pairs = plan.pairs if plan else [(i, j) for i in range(len(left)) for j in range(len(right))]
    out = reduce(DataFrame.unionByName, [pieces(left[i], right[j], on, flag_rule) for i, j in pairs])
    if not final:
        return out
    return out.filter("chain_end").withColumn("sys_from", F.col("chain_from")).drop("chain_from", "chain_end")


def confirm_end(joined: DataFrame, continued: DataFrame, on: list[str], boundary: str) -> DataFrame:
    """Settle joined pieces that end where a joining schema change did: those without a continuation (same on and
    chain_from) in the new ledger are tips. Only rows at the boundary are looked up."""
    b = iv.at(boundary)
    rows = joined.join(continued.filter((F.col("sys_from") == b) & (F.col("chain_from") < b)).select(*on, "chain_from").distinct().withColumn("_goes_on", F.lit(True)), [*on, "chain_from"], "left")
    flag = F.when((F.col("sys_to") == b), F.col("_goes_on").isNull()).otherwise(F.col("chain_end"))
    return rows.withColumn("chain_end", flag).drop("_goes_on")


def asof(events: DataFrame, ledger: DataFrame, on: list[str], moment: str) -> DataFrame:
    """Each event with the value in force at its time; null where none was."""
    left, right, cond = _sides(events, ledger.withColumnRenamed("value", "_v"), on)
    return left.join(right, cond & iv.contains_point(F.col(f"l.{moment}"), "r.sys_from", "r.sys_to"), "left").select("l.*", F.col("r._v").alias("value"))
