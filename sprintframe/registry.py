"""All queries of the library and their SQL twins."""

from __future__ import annotations

from .bench import workloads
from .catalogue import Query
from .functions import scalar, udf
from .operators import relational
from .plans import methods
from .streaming import streams

CATALOGUES = (methods.C, workloads.C, relational.C, scalar.C, udf.C, streams.C)


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for c in CATALOGUES:
        out |= c.queries
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for c in CATALOGUES:
        out |= c.sql
    return out
