"""Rewriting on the document form, and bucketed tables."""

import pytest

from schemahist.plans import docrewrite, ir
from schemahist.plans.mapping import Mapper
from schemahist.workloads import fixtures as fx
from schemahist.workloads import measure, surround

EXPRESSIONS = [
    ir.Scan("acct", "@key", 0),
    ir.Nothing(),
    ir.Lookup(ir.Scan("a", "b", 0), "of, (it)"),
    ir.Constant(ir.Scan("a", "@key", 0), 'a "quoted" \\ word'),
    ir.Constant(ir.Scan("a", "@key", 0), -1.5),
    ir.Within(ir.Union((ir.Scan("a", "b", 0), ir.Apply(ir.Scan("c", "d", 0), "head")), False), ir.Scan("a", "e", 0), "test", True),
    ir.ValueJoin(ir.Scan("a", "b", 0), ir.ValueJoin(ir.Scan("c", "d", 0), ir.Scan("e", "f", 0))),
]


@pytest.mark.parametrize("e", EXPRESSIONS)
def test_text_says_the_expression(e):
    assert docrewrite.parsed(docrewrite.written(e)) == e


@pytest.mark.parametrize("text", ["$doc/a/b $doc/c/d", "union($doc/a/b", "$doc/a", "which($doc/a/b)", ""])
def test_other_text_is_rejected(text):
    with pytest.raises((ValueError, IndexError)):
        docrewrite.parsed(text)


def test_text_says_what_composed_mappings_say():
    for history in (fx.history(), measure.long_chain()):
        mapper = Mapper(history)
        for table, columns in history.version(history.head).tables.items():
            for column in columns:
                found = docrewrite.texts(ir.Query(table, (column,), history.head, ir.TimeSpec("history")), history)[column]
                assert sorted(found) == list(range(1, history.head + 1))
                for k in list(found)[:: max(1, len(found) // 12)]:
                    assert found[k] == docrewrite.written(mapper.relative(table, column, history.head, k))


def test_states_need_one_version():
    history = fx.history()
    ask = lambda time: list(docrewrite.texts(ir.Query("acct", ("pay",), 5, time), history)["pay"])
    assert ask(ir.TimeSpec("point", "1995-07-01")) == [1]
    assert ask(ir.TimeSpec("current")) == [5]
    assert ask(ir.TimeSpec("window", "1995-07-01", "1995-08-01")) == [5, 4, 3, 2, 1]


def test_bucketed_tables_join_without_exchange(spark, sf):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert measure.shape(surround.bucketed_join(spark, sf)).exchanges == 0
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
