"""Chat formatting after cumulative snapshots are collapsed.

Logged conversations often repeat: each request logs the whole conversation so far. Every conversation gets a chain of
rolling hashes, one for each prefix of its turns. A conversation whose last hash is a proper prefix of another is
dropped by an anti-join, equal conversations keep their smallest id, and the maximal ones are rendered.

Defined cases: turns are ordered by turn, then role and text, nulls first; a null role or text differs from an empty
one and renders as empty; rows without conv_id are ignored; an exactly repeated row counts once; an empty table gives
no conversations. Conversations are bounded by their turns; no group but one conversation's turns meets in a task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.llm import textkit as tk

ROLE_MARK, END_MARK = "<|{}|>", "<|end|>"


def snapshots(turns: DataFrame) -> DataFrame:
    """conv_id, turns (in order), chain: the rolling hash of each prefix."""
    turns = tk.sequential_columns(turns, {"conv_id": "long", "turn": "long", "role": "string", "text": "string"}).filter("conv_id is not null")
    whole = turns.groupBy("conv_id").agg(F.array_sort(F.collect_set(F.struct("turn", "role", "text"))).alias("turns"))
    said = lambda t: F.concat(*[F.coalesce(F.concat(F.lit("="), F.sha2(t[c], 256)), F.lit("-")) for c in ("role", "text")])
    step = lambda acc, t: F.concat(acc, F.array(F.sha2(F.concat(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit("")), said(t)), 256)))
    return whole.withColumn("chain", F.aggregate("turns", F.array().cast("array<string>"), step))


def collapse(turns: DataFrame) -> DataFrame:
    """conv_id, turns, n_copies of the maximal conversations."""
    logged = tk.staged(snapshots(turns))
    last = F.element_at("chain", -1)
    one = logged.groupBy(last.alias("last")).agg(F.min("conv_id").alias("conv_id"), F.count(F.lit(1)).alias("n_copies"))
    inner = logged.select(F.explode(F.slice("chain", F.lit(1), F.size("chain") - 1)).alias("last")).distinct()
    kept = one.join(inner, "last", "left_anti").select("conv_id", "n_copies")
    return logged.join(kept, "conv_id").select("conv_id", "turns", "n_copies")


def rendered(turns):
    """One text: each turn between a role mark and an end mark; marks inside a turn's text are broken up."""
    safe = lambda c: F.regexp_replace(F.coalesce(c, F.lit("")), r"<\|", "< |")
    one = lambda t: F.concat(F.lit("<|"), safe(t["role"]), F.lit("|>\n"), safe(t["text"]), F.lit(f"\n{END_MARK}"))
    return F.array_join(F.transform(turns, one), "\n")


def format_chats(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns long, n_copies long, text of each maximal conversation."""
    return collapse(turns).select("conv_id", F.size("turns").cast("long").alias("n_turns"), "n_copies", rendered(F.col("turns")).alias("text"))


ORACLE = """
with t as (select distinct conv_id, turn, role, text from conversations where conv_id is not null),
c as (select conv_id, list({'r': role, 't': text} order by turn nulls first, role nulls first, text nulls first) as turns from t group by conv_id),
k as (select *, turns::varchar as whole, len(turns) as n from c),
inner_ as (select distinct (turns[1:i])::varchar as whole from k, unnest(range(1, n)) as u(i)),
one as (select min(conv_id) as conv_id, count(*) as n_copies from k group by whole)
select k.conv_id, k.n::bigint as n_turns, one.n_copies,
  array_to_string(list_transform(k.turns, lambda x: '<|' || replace(coalesce(x.r, ''), '<|', '< |') || '|>' || chr(10) || replace(coalesce(x.t, ''), '<|', '< |') || chr(10) || '<|end|>'), chr(10)) as text
from k join one using (conv_id) where k.whole not in (select whole from inner_)
"""
