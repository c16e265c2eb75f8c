"""All queries of the library and their SQL twins."""

from __future__ import annotations

from fragjoin import models, workloads
from fragjoin.operators import relational, userdefined
from fragjoin.sources import formats


def _fill() -> None:
    if "alloc_symmetric" not in workloads.QUERIES:
        models.register()
        relational.register()
        userdefined.register()
        formats.register()


def queries() -> dict:
    _fill()
    return dict(workloads.QUERIES)


def sql() -> dict:
    _fill()
    return dict(workloads.SQL)
