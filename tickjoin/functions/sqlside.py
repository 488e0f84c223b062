"""SQL surface: temporary views and table functions for users who write SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

#: Joins the views points and queries by cells of one side; {side} is a number.
TICK_JOIN = """
SELECT q.qid, p.id AS pid
FROM (SELECT *, CAST(floor(x / {side}) AS BIGINT) AS cx, CAST(floor(y / {side}) AS BIGINT) AS cy FROM points) p
JOIN (
  SELECT *, explode(sequence(CAST(floor(ylo / {side}) AS BIGINT), CAST(floor(yhi / {side}) AS BIGINT))) AS cy
  FROM (SELECT *, explode(sequence(CAST(floor(xlo / {side}) AS BIGINT), CAST(floor(xhi / {side}) AS BIGINT))) AS cx FROM queries)
) q USING (cx, cy)
WHERE p.x BETWEEN q.xlo AND q.xhi AND p.y BETWEEN q.ylo AND q.yhi
"""


@udtf(returnType="cx bigint, cy bigint")
class GridCells:
    """Cells of a side that a box meets."""

    def eval(self, xlo: float, xhi: float, ylo: float, yhi: float, side: float) -> Iterator[tuple[int, int]]:
        from math import floor

        for cx in range(floor(xlo / side), floor(xhi / side) + 1):
            for cy in range(floor(ylo / side), floor(yhi / side) + 1):
                yield cx, cy


@udtf(returnType="low bigint, high bigint")
class ZRanges:
    """Curve-key intervals [low, high) of a box of cells (inclusive numbers) on a square of 2^bits cells."""

    def eval(self, ax: int, bx: int, ay: int, by: int, bits: int) -> Iterator[tuple[int, int]]:
        todo = [(0, 0, 0)]
        while todo:
            level, qx, qy = todo.pop()
            size = 1 << (bits - level)
            x, y = qx * size, qy * size
            if x > bx or x + size - 1 < ax or y > by or y + size - 1 < ay:
                continue
            if x >= ax and x + size - 1 <= bx and y >= ay and y + size - 1 <= by:
                key = sum((((qx >> i) & 1) << (2 * i)) | (((qy >> i) & 1) << (2 * i + 1)) for i in range(level))
                yield key * size * size, (key + 1) * size * size
            else:
                todo += [(level + 1, 2 * qx + i, 2 * qy + j) for i in (0, 1) for j in (0, 1)]


def register(spark: SparkSession, points: DataFrame, queries: DataFrame) -> None:
    """Views points and queries, table functions grid_cells and z_ranges."""
    points.createOrReplaceTempView("points")
    queries.createOrReplaceTempView("queries")
    spark.udtf.register("grid_cells", GridCells)
    spark.udtf.register("z_ranges", ZRanges)


def tick_join(spark: SparkSession, side: float) -> DataFrame:
    return spark.sql(TICK_JOIN.format(side=float(side)))
