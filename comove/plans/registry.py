"""All queries of the group engine, each with its SQL where SQL can say it."""

from __future__ import annotations

from comove.plans import buddy, loose, planar, road, surface, workloads
from comove.plans.catalogue import ORACLES, QUERIES, Query
from comove.plans.planar import flagship

__all__ = ["buddy", "flagship", "loose", "oracles", "planar", "queries", "road", "surface", "workloads"]


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracles() -> dict[str, str]:
    return dict(ORACLES)
