"""Functions for SQL text: Morton codes, block sizes, and schedules as tables."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import PandasUDFType, pandas_udf, udtf

from tilegraph.apsp.kernels import quadrant_calls, tiled_calls, waves


def morton_code(row: pd.Series, column: pd.Series) -> pd.Series:
    r, c = row.to_numpy(np.int64), column.to_numpy(np.int64)
    out = np.zeros(len(r), dtype=np.int64)
    for k in range(16):
        out += (((r >> k) & 1) << (2 * k + 1)) + (((c >> k) & 1) << (2 * k))
    return pd.Series(out)


@udtf(returnType="seq int, step int, phase string, ar int, ac int, lr int, lc int, rr int, rc int")
class TiledCalls:
    def eval(self, grid: int) -> Iterator[tuple]:
        for k, (p, phase, t, l, r) in enumerate(tiled_calls(grid)):
            yield k, p, phase, *t[:2], *l[:2], *r[:2]


@udtf(returnType="seq int, wave int, ar int, ac int, lr int, lc int, rr int, rc int")
class QuadrantCalls:
    def eval(self, grid: int) -> Iterator[tuple]:
        calls = list(quadrant_calls(grid, 1))
        for k, (w, (t, l, r)) in enumerate(zip(waves(calls), calls)):
            yield k, w, *t[:2], *l[:2], *r[:2]


@udtf(returnType="place int, dst bigint")
class Neighbours:
    def eval(self, ids: list) -> Iterator[tuple]:
        yield from enumerate(ids)


def tile_min(cells: pd.Series) -> int:
    """The least cell of a group's arrays."""
    return int(min(x.min() for x in cells))


def register(spark: SparkSession) -> None:
    spark.udf.register("morton_code", pandas_udf(morton_code, "long"))
    spark.udf.register("tile_min", pandas_udf(tile_min, "long", PandasUDFType.GROUPED_AGG))
    spark.udtf.register("neighbours", Neighbours)
    spark.udtf.register("tiled_calls", TiledCalls)
    spark.udtf.register("quadrant_calls", QuadrantCalls)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_size(size BIGINT, assoc INT, elem INT) RETURNS BIGINT RETURN CAST(floor(sqrt(floor(size * least(assoc, 4) / 4) / (3 * elem))) AS BIGINT)")
