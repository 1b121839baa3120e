"""Random matrices whose cells are hashes of (seed, row, column): the same on any partitioning, and made anew where lost."""

from __future__ import annotations

import math

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..matrix import Matrix

BITS = 52


def _draw(seed: int, j: int, part: int = 0) -> Column:
    """Strictly between 0 and 1."""
    bits = F.xxhash64(F.lit(seed), F.col("id"), F.lit(j), F.lit(part)).bitwiseAND(F.lit((1 << BITS) - 1))
    return (bits + 0.5) / float(1 << BITS)


def uniform(spark: SparkSession, rows: int, cols: int, seed: int = 7, low: float = 0.0, high: float = 1.0) -> Matrix:
    return Matrix.from_df(spark.range(rows), "id", [_draw(seed, j) * (high - low) + low for j in range(cols)])


def gaussian(spark: SparkSession, rows: int, cols: int, seed: int = 7) -> Matrix:
    """Standard normal cells: radius and angle from two draws of a cell."""
    cell = lambda j: F.sqrt(-2.0 * F.log(_draw(seed, j))) * F.cos(2.0 * math.pi * _draw(seed, j, 1))
    return Matrix.from_df(spark.range(rows), "id", [cell(j) for j in range(cols)])
