"""Matrix operators registered for SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession


def register(spark: SparkSession) -> None:
    """gram_cells(TABLE(SELECT array FROM ..)): cells (i, j, v) of the Gram matrix of the arrays that a task saw, one set a
    task; their sum by (i, j) is that of the table. Rows are multiplied in blocks."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="i: int, j: int, v: double")
    class GramCells:
        def __init__(self):
            self.total, self.held = None, []

        def _add(self):
            a = np.asarray(self.held, float)
            got = a.T @ a
            self.total = got if self.total is None else self.total + got
            self.held = []

        def eval(self, row):
            self.held.append(row[0])
            if len(self.held) == 4096:
                self._add()

        def terminate(self):
            if self.held:
                self._add()
            if self.total is not None:
                for i, r in enumerate(self.total.tolist()):
                    for j, v in enumerate(r):
                        yield i, j, v

    spark.udtf.register("gram_cells", GramCells)
