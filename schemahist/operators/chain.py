"""Chained ledgers: two more columns tell, on each piece that schema changes have cut, where its chain began
(chain_from) and whether it is the chain's last piece (chain_end), the tip."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from schemahist.functions import intervals as iv

CHAINED = ["sys_from", "sys_to", "chain_from", "chain_end"]


def init(ledger: DataFrame) -> DataFrame:
    return ledger.withColumn("chain_from", F.col("sys_from")).withColumn("chain_end", F.lit(True))


def cut(ledger: DataFrame, boundary: str, image: DataFrame | None = None, on: list[str] | None = None) -> DataFrame:
    """Cut what spans the boundary; the older half stays with the flag off, the newer inherits chain_from.

    image: rows of the new version, by on. A spanning row without an image there is closed by the boundary for good.
    """
    b, others = iv.at(boundary), [c for c in ledger.columns if c not in CHAINED]
    spans = (F.col("sys_from") < b) & (F.col("sys_to") > b)
    goes_on = F.lit(True)
    if image is not None:
        ledger = ledger.join(image.select(*on).distinct().withColumn("_image", F.lit(True)), on, "left")
        goes_on = F.coalesce("_image", F.lit(False))
    whole = F.struct("sys_from", "sys_to", "chain_from", "chain_end")
    older = lambda last: F.struct(F.col("sys_from"), b.alias("sys_to"), F.col("chain_from"), F.lit(last).alias("chain_end"))
    newer = F.struct(b.alias("sys_from"), F.col("sys_to"), F.col("chain_from"), F.col("chain_end"))
    parts = F.when(~spans, F.array(whole)).when(goes_on, F.array(older(False), newer)).otherwise(F.array(older(True)))
    return ledger.select(*others, F.inline(parts))


def fragment(ledger: DataFrame, periods: list[tuple[int, str, str]]) -> DataFrame:
    """Cut a whole ledger at all version periods (id, start, end) in one map-only pass; adds the version of each piece."""
    pieces = F.array(*[F.struct(F.lit(v).alias("version"), F.greatest("sys_from", iv.at(s)).alias("sys_from"), F.least("sys_to", iv.at(e)).alias("sys_to")) for v, s, e in periods])
    inside = F.filter(pieces, lambda p: p["sys_from"] < p["sys_to"])
    others = [c for c in ledger.columns if c not in ("sys_from", "sys_to")]
    pieces_of = ledger.select(*others, F.col("sys_from").alias("chain_from"), F.col("sys_to").alias("_end"), F.explode(inside).alias("p"))
    return pieces_of.select(*others, "p.version", "p.sys_from", "p.sys_to", "chain_from", (F.col("p.sys_to") == F.col("_end")).alias("chain_end"))


def apply(live: DataFrame, batch: DataFrame, keys: list[str]) -> DataFrame:
    """The live ledger after a batch of changes (keys, value, at, deleted): an update or deletion ends the open chain
    for good at its time, an update or insertion opens a new one, a change to an equal value does nothing.

    Several changes of one key in a batch follow each other in time.
    """
    w = W.partitionBy(*keys).orderBy("at")
    steps = batch.withColumn("_next", F.lead("at").over(w)).withColumn("_prev", F.lag("value").over(w)).withColumn("_pd", F.lag("deleted").over(w)).withColumn("_n", F.row_number().over(w))
    is_open = F.col("sys_to") == iv.open_end()
    opened = live.filter(is_open).select(*keys, F.col("value").alias("_live"), F.lit(True).alias("_has"))
    steps = steps.join(opened, keys, "left")
    before = F.when(F.col("_n") == 1, F.col("_live")).otherwise(F.when(~F.coalesce("_pd", F.lit(False)), F.col("_prev")))
    had = F.when(F.col("_n") == 1, F.coalesce("_has", F.lit(False))).otherwise(~F.coalesce("_pd", F.lit(False)))
    steps = steps.withColumn("_same", had & ~F.col("deleted") & before.eqNullSafe(F.col("value")))
    real = steps.filter("not _same")
    first = real.groupBy(*keys).agg(F.min("at").alias("_cut"))
    closed = live.join(first, keys, "left").withColumn("sys_to", F.when(is_open & F.col("_cut").isNotNull(), F.col("_cut")).otherwise(F.col("sys_to"))).drop("_cut")
    w2 = W.partitionBy(*keys).orderBy("at")
    new = real.withColumn("_end", F.lead("at").over(w2)).filter("not deleted")
    fresh = init(new.select(*keys, "value", F.col("at").alias("sys_from"), F.coalesce("_end", iv.open_end()).alias("sys_to")))
    return closed.unionByName(fresh.select(*closed.columns))


def check(pieces: DataFrame, keys: list[str], periods: list[tuple[int, str, str]]) -> DataFrame:
    """Violations of the chain rules, one row each: keys, value, rule.

    tile: the pieces of a chain leave no gap and no overlap; tip: at most one last piece per chain, the latest (a chain that
    goes on in another table has none here, and ends sealed); order:
    chain_from <= sys_from < sys_to; version: a piece lies in its version's period; sealed: a piece that is not last
    ends with its version; inherited: a piece that began earlier starts with its version; disjoint: values of a key
    do not overlap. pieces: keys, value, version and the chain columns.
    """
    chain = W.partitionBy(*keys, "value", "chain_from").orderBy("sys_from")
    whole = W.partitionBy(*keys, "value", "chain_from")
    own = W.partitionBy(*keys).orderBy("sys_from", "sys_to")
    period = F.create_map(*[x for v, s, e in periods for x in (F.lit(v), F.struct(iv.at(s).alias("s"), iv.at(e).alias("e")))])[F.col("version")]
    seen = pieces.select(*keys, "value", "version", *CHAINED, F.lag("sys_to").over(chain).alias("_pt"), F.lead("sys_from").over(chain).alias("_nf"), F.sum(F.col("chain_end").cast("int")).over(whole).alias("_tips"), F.lead("sys_from").over(own).alias("_of"), period.alias("_p"))
    rules: dict[str, Column] = {
        "tile": F.col("_pt").isNotNull() & (F.col("_pt") != F.col("sys_from")),
        "tip": (F.col("_tips") > 1) | (F.col("chain_end") & F.col("_nf").isNotNull()),
        "order": ~((F.col("chain_from") <= F.col("sys_from")) & (F.col("sys_from") < F.col("sys_to"))),
        "version": (F.col("sys_from") < F.col("_p.s")) | (F.col("sys_to") > F.col("_p.e")),
        "sealed": ~F.col("chain_end") & (F.col("sys_to") != F.col("_p.e")),
        "inherited": (F.col("chain_from") < F.col("sys_from")) & (F.col("sys_from") != F.col("_p.s")),
        "disjoint": F.col("_of") < F.col("sys_to"),
    }
    named = F.array_compact(F.array(*[F.when(broken, F.lit(name)) for name, broken in rules.items()]))
    return seen.select(*keys, "value", F.explode(named).alias("rule"))
