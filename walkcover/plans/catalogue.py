"""All registered queries but the training-data ones."""

from __future__ import annotations

from . import queries as _graph
from . import relational as _relational
from ..streaming import queries as _streaming
from . import workloads as _workloads


def queries() -> dict:
    return {**_graph.QUERIES, **_relational.QUERIES, **_streaming.QUERIES, **_workloads.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**_graph.ORACLES, **_relational.ORACLES, **_streaming.ORACLES, **_workloads.ORACLES}
