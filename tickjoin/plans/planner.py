"""Choosing a method, and rewriting a box predicate to a keyed join."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

from ..operators import keyed, trees
from ..session import BROADCAST_ROWS

#: Below this share of queriers a maintained index pays, by the published measurements.
TINY_QUERY_RATE = 1e-4


def choose(q_rate: float, u_rate: float, n: int) -> str:
    """The method that the measurements favour for these rates."""
    return "dual_tree" if q_rate <= TINY_QUERY_RATE and u_rate <= 1e-2 else "twin_tree"


def rewrite(points: DataFrame, queries: DataFrame) -> DataFrame:
    """Points in boxes as an equi-join on cells with the box as residual, whatever the sizes.

    Boxes far wider than the median would be copied to very many cells: they are few, take
    coarser cells of their own, and the two results are disjoint by query.
    """
    from pyspark.sql import functions as F

    size = F.greatest(F.col("xhi") - F.col("xlo"), F.col("yhi") - F.col("ylo"))
    middle, most = queries.agg(F.percentile_approx(size, 0.5), F.max(size)).first()
    if not most or most <= 16 * (middle or 0):
        return keyed.uniform_grid(points, queries)
    wide = size > 16 * (middle or 0)
    usual = keyed.uniform_grid(points, queries.where(~wide), cell_side=middle or most / 16)
    return usual.unionByName(keyed.uniform_grid(points, queries.where(wide), cell_side=most))


def plan(name: str) -> Callable[[DataFrame, DataFrame], DataFrame]:
    return {"packed_tree": trees.packed_tree, "quantised_tree": trees.quantised_tree, "twin_tree": trees.twin_tree, "uniform_grid": keyed.uniform_grid, "sorted_scan": keyed.sorted_scan}[name]


def fits_broadcast(rows: int) -> bool:
    return rows <= BROADCAST_ROWS
