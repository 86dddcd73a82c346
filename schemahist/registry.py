"""All queries of the history engine and the SQL that each must equal."""

from __future__ import annotations

from schemahist.workloads import asked, figures, methods, streams, surround
from schemahist.workloads.shown import same, shown

QUERIES = {name: shown(q) for m in (methods, asked, surround, streams, figures) for name, q in m.QUERIES.items()}
ORACLES = {name: same(sql) for m in (methods, asked, surround, streams, figures) for name, sql in m.ORACLES.items()}
