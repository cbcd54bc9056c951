"""Kernels by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

from trusslab.graph.reorder import directed_by
from trusslab.support import baselines, blocked, local, masked, row_credit, striped
from trusslab.support.credits import three_credits, with_zeros


def support_by_degree(edges: DataFrame) -> DataFrame:
    """Row-credit kernel on edges directed by (degree, id): the default where degrees are skewed."""
    return with_zeros(edges, three_credits(row_credit.triangles_by_degree(directed_by(edges))))


def _quadrants(edges: DataFrame) -> DataFrame:
    middle = edges.selectExpr("percentile_approx(src, 0.5)").first()[0] or 0
    return blocked.support_quadrants(edges, middle).drop("quadrant")


KERNELS: dict[str, Callable[[DataFrame], DataFrame]] = {
    "row_credit": row_credit.support_row_credit,
    "row_credit_join": row_credit.support_row_credit_join,
    "row_credit_max": lambda e: row_credit.support_row_credit_join(e, "max"),
    "row_credit_mid": lambda e: row_credit.support_row_credit_join(e, "mid"),
    "row_credit_unfused": row_credit.support_row_credit_unfused,
    "row_credit_degree": support_by_degree,
    "local": local.support_local,
    "masked": masked.support_masked,
    "product_then_mask": masked.support_product_then_mask,
    "quadrants": _quadrants,
    "blocked": blocked.support_blocked,
    "striped": striped.support_striped,
    "incidence": baselines.support_incidence,
    "vertex_messages": striped.support_messages,
    "vertex_messages_each": baselines.support_vertex_messages,
    "bruteforce": baselines.support_bruteforce,
}


def kernel(name: str) -> Callable[[DataFrame], DataFrame]:
    if name not in KERNELS:
        raise ValueError(f"unknown kernel {name!r}; there are {', '.join(KERNELS)}")
    return KERNELS[name]
