"""Schema steps: what each does to a schema, to ledgers (forward), and to a question (backward).

A database is a dict from table to a dict from column to ledger; "@key" is the key ledger. backward(table, column) is the
expression over the version before that gives the column's rows, with Scan(version=0) as a stand-in for "one step earlier".
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from schemahist.operators import tjoin
from schemahist.plans import ir

KEY = "@key"
Schema = dict[str, tuple[str, ...]]
Database = dict[str, dict[str, DataFrame]]


def here(table: str, column: str) -> ir.Scan:
    return ir.Scan(table, column, 0)


@dataclass(frozen=True)
class Step:
    #: whether equal rows can only come from equal rows
    injective = True

    def schema(self, tables: Schema) -> Schema:
        return dict(tables)

    def forward(self, db: Database) -> Database:
        return dict(db)

    def backward(self, table: str, column: str):
        return here(table, column)

    def touched(self) -> set[str]:
        """Tables, of either side, whose live rows the step seals or opens."""
        return set()

    def touches(self, table: str, column: str) -> bool:
        """Whether backward is more than the identity for this column."""
        return table in self.touched()


@dataclass(frozen=True)
class Nop(Step):
    pass


@dataclass(frozen=True)
class CreateTable(Step):
    name: str
    columns: tuple[str, ...]

    def schema(self, tables):
        return tables | {self.name: self.columns}

    def backward(self, table, column):
        return ir.Nothing() if table == self.name else here(table, column)

    def touched(self):
        return {self.name}


@dataclass(frozen=True)
class DropTable(Step):
    name: str

    def schema(self, tables):
        return {t: c for t, c in tables.items() if t != self.name}

    def forward(self, db):
        return {t: c for t, c in db.items() if t != self.name}

    def touched(self):
        return {self.name}


@dataclass(frozen=True)
class RenameTable(Step):
    old: str
    new: str

    def schema(self, tables):
        return {self.new if t == self.old else t: c for t, c in tables.items()}

    def forward(self, db):
        return {self.new if t == self.old else t: c for t, c in db.items()}

    def backward(self, table, column):
        return here(self.old if table == self.new else table, column)

    def touched(self):
        return {self.old, self.new}


@dataclass(frozen=True)
class CopyTable(Step):
    source: str
    copy: str

    def schema(self, tables):
        return tables | {self.copy: tables[self.source]}

    def forward(self, db):
        return db | {self.copy: dict(db[self.source])}

    def backward(self, table, column):
        return here(self.source if table == self.copy else table, column)

    def touched(self):  # the source too: from here on its rows speak for itself alone
        return {self.source, self.copy}


@dataclass(frozen=True)
class MergeTables(Step):
    first: str
    second: str
    into: str
    #: whether no key is ever in both at a time
    disjoint: bool = True

    @property
    def injective(self):
        return self.disjoint

    def schema(self, tables):
        columns = tables[self.first]
        return {t: c for t, c in tables.items() if t not in (self.first, self.second)} | {self.into: columns}

    def forward(self, db):
        a, b = db[self.first], db[self.second]
        return {t: c for t, c in db.items() if t not in (self.first, self.second)} | {self.into: {c: a[c].unionByName(b[c]) for c in a}}

    def backward(self, table, column):
        return ir.Union((here(self.first, column), here(self.second, column)), self.disjoint) if table == self.into else here(table, column)

    def touched(self):
        return {self.first, self.second, self.into}


@dataclass(frozen=True)
class PartitionTable(Step):
    """Rows whose column satisfies a named test go to yes, all others, unknown included, to no. The column may change in
    time: a row then leaves one table and enters the other."""

    source: str
    column: str
    test: str
    yes: str
    no: str

    def schema(self, tables):
        columns = tables[self.source]
        return {t: c for t, c in tables.items() if t != self.source} | {self.yes: columns, self.no: columns}

    def forward(self, db):
        src = db[self.source]
        out = {t: c for t, c in db.items() if t != self.source}
        for table, keep in ((self.yes, True), (self.no, False)):
            out[table] = {c: within(x, src[self.column], TESTS[self.test], keep) for c, x in src.items()}
        return out

    def backward(self, table, column):
        if table not in (self.yes, self.no):
            return here(table, column)
        return ir.Within(here(self.source, column), here(self.source, self.column), self.test, table == self.yes)

    def touched(self):
        return {self.source, self.yes, self.no}


@dataclass(frozen=True)
class DecomposeTable(Step):
    """One table becomes several that share its key; a question on a part reads the source's ledgers unchanged."""

    source: str
    parts: tuple[tuple[str, tuple[str, ...]], ...]

    def schema(self, tables):
        return {t: c for t, c in tables.items() if t != self.source} | dict(self.parts)

    def forward(self, db):
        src = db[self.source]
        return {t: c for t, c in db.items() if t != self.source} | {t: {c: src[c] for c in (KEY, *columns) if c in src} for t, columns in self.parts}

    def backward(self, table, column):
        return here(self.source, column) if table in dict(self.parts) else here(table, column)

    def touched(self):
        return {self.source, *dict(self.parts)}


@dataclass(frozen=True)
class JoinTables(Step):
    """Columns of right, looked up while the on column of left holds, join left's columns; right is kept unless dropped."""

    left: str
    right: str
    into: str
    on: str
    columns: tuple[str, ...]
    drop_right: bool = True

    def schema(self, tables):
        rest = {t: c for t, c in tables.items() if t != self.left and not (self.drop_right and t == self.right)}
        return rest | {self.into: (*tables[self.left], *self.columns)}

    def forward(self, db):
        left, right = db[self.left], db[self.right]
        rest = {t: c for t, c in db.items() if t != self.left and not (self.drop_right and t == self.right)}
        return rest | {self.into: left | {c: value_join(left[self.on], right[c]) for c in self.columns}}

    def backward(self, table, column):
        if table != self.into:
            return here(table, column)
        return ir.ValueJoin(here(self.left, self.on), here(self.right, column)) if column in self.columns else here(self.left, column)

    def touched(self):
        return {self.left, self.right, self.into}


@dataclass(frozen=True)
class AddColumn(Step):
    """A column from another by a named function or a named static map, or one constant for every key."""

    table: str
    column: str
    source: str | None = None
    function: str | None = None
    mapping: str | None = None
    value: object = None

    def schema(self, tables):
        return tables | {self.table: (*tables[self.table], self.column)}

    def forward(self, db):
        own = db[self.table]
        return db | {self.table: own | {self.column: lower_over(self._expression(), own)}}

    def _expression(self):
        if self.mapping:
            return ir.Lookup(here(self.table, self.source), self.mapping)
        if self.function:
            return ir.Apply(here(self.table, self.source), self.function)
        return ir.Nothing() if self.value is None else ir.Constant(here(self.table, KEY), self.value)

    def backward(self, table, column):
        return self._expression() if (table, column) == (self.table, self.column) else here(table, column)

    def touched(self):
        return {self.table}

    def touches(self, table, column):  # what the new column is made of is cut with it
        return table == self.table and column in (self.column, self.source or KEY)


@dataclass(frozen=True)
class DropColumn(Step):
    table: str
    column: str

    def schema(self, tables):
        return tables | {self.table: tuple(c for c in tables[self.table] if c != self.column)}

    def forward(self, db):
        return db | {self.table: {c: x for c, x in db[self.table].items() if c != self.column}}

    def touched(self):
        return {self.table}

    def touches(self, table, column):
        return False


@dataclass(frozen=True)
class RenameColumn(Step):
    table: str
    old: str
    new: str

    def schema(self, tables):
        return tables | {self.table: tuple(self.new if c == self.old else c for c in tables[self.table])}

    def forward(self, db):
        return db | {self.table: {self.new if c == self.old else c: x for c, x in db[self.table].items()}}

    def backward(self, table, column):
        return here(table, self.old if (table, column) == (self.table, self.new) else column)

    def touched(self):
        return {self.table}

    def touches(self, table, column):
        return (table, column) == (self.table, self.new)


#: named value functions, static maps (as two-column DataFrames: value, mapped) and tests, so that steps stay plain data
FUNCTIONS: dict[str, Callable] = {
    "head": lambda v: F.split(v, "#")[0],
    "tail": lambda v: F.element_at(F.split(v, "#"), -1),
}
MAPPINGS: dict[str, Callable[[], DataFrame]] = {}
TESTS: dict[str, Callable] = {}

_STAMPS = ["sys_from", "sys_to", "chain_from", "chain_end"]


def mapped(ledger: DataFrame, mapping: DataFrame) -> DataFrame:
    """Values translated by a small static map; the optimiser broadcasts it by its size."""
    rest = [c for c in ledger.columns if c != "value"]
    return ledger.join(mapping, "value").select(*[c for c in rest if c not in _STAMPS], F.col("mapped").alias("value"), *[c for c in rest if c in _STAMPS])


def value_join(left: DataFrame, right: DataFrame, flag_rule: str = "end_aware") -> DataFrame:
    """key -> value joined with value -> value; chained inputs give chained pieces."""
    a = left.select(*[F.col(c).alias("via" if c == "value" else c) for c in left.columns])
    b = right.select(*[F.col(c).alias("via" if c == "key" else c) for c in right.columns])
    joined = tjoin.pieces(a, b, ["via"], flag_rule) if "chain_end" in left.columns else tjoin.overlap(a, b, ["via"])
    return joined.select(*[c for c in left.columns])


def within(ledger: DataFrame, condition: DataFrame, test: Callable, keep: bool) -> DataFrame:
    """The parts of a ledger's rows in which the condition's value satisfies the test (or, keep off, does not)."""
    true = condition.filter(F.coalesce(test(F.col("value")), F.lit(False))).select("key", "sys_from", "sys_to")
    plain = ledger.drop("chain_from", "chain_end")
    out = tjoin.overlap(plain, true, ["key"]) if keep else tjoin._gaps(plain, true, ["key"])
    if "chain_end" not in ledger.columns:
        return out.select(*plain.columns)
    # a move between the tables ends a chain in one and starts one in the other
    return out.select(*plain.columns).withColumn("chain_from", F.col("sys_from")).withColumn("chain_end", F.lit(True))


def lower_over(e, ledgers: dict[str, DataFrame]) -> DataFrame | None:
    """An expression over the ledgers of one table as a DataFrame."""
    return lower(e, lambda s: ledgers[s.column])


def lower(e, leaf: Callable[[ir.Scan], DataFrame], flag_rule: str = "end_aware") -> DataFrame:
    match e:
        case ir.Scan():
            return leaf(e)
        case ir.Union(parts):
            out = lower(parts[0], leaf, flag_rule)
            for p in parts[1:]:
                out = out.unionByName(lower(p, leaf, flag_rule))
            return out
        case ir.ValueJoin(a, b):
            return value_join(lower(a, leaf, flag_rule), lower(b, leaf, flag_rule), flag_rule)
        case ir.Lookup(s, mapping):
            return mapped(lower(s, leaf, flag_rule), MAPPINGS[mapping]())
        case ir.Apply(s, function):
            return lower(s, leaf, flag_rule).withColumn("value", FUNCTIONS[function](F.col("value")))
        case ir.Constant(s, value):
            return lower(s, leaf, flag_rule).withColumn("value", F.lit(value))
        case ir.Within(s, c, test, keep):
            return within(lower(s, leaf, flag_rule), lower(c, leaf, flag_rule), TESTS[test], keep)
    raise TypeError(f"not a ledger expression: {e!r}")


def splitting(steps: tuple[Step, ...]) -> set[str]:
    out: set[str] = set()
    for s in steps:
        out |= s.touched()
    return out


