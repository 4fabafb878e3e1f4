"""Background refresh of models while trials arrive: moments are merged, never computed anew."""

from __future__ import annotations

import numpy as np
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession

from ..operators.lasso import lasso_path, path_frame, rank_knobs
from ..operators.linalg import Moments, moments


class Refresher:
    """Moments of all trials so far, and what is learnt from them.

    ``update`` takes one micro-batch; a batch number that has been merged already is
    left out, so a batch that is delivered again after a failure counts once. The
    state is a few matrices of the number of columns, whatever the number of trials.

    With ``folder``, which executors must share, each batch leaves the state there, in
    one of two places by turns: while one is written the other is whole. ``restore``
    takes up the later one, so that a new driver goes on where the stream's checkpoint does.
    """

    SCHEMA = "number long, n double, mean array<double>, cross array<double>"

    def __init__(self, columns: list[str], targets: list[str], folder: str | None = None):
        p = len(columns) + len(targets)
        self.columns, self.targets, self.last, self.folder = columns, targets, -1, folder
        self.total = Moments([*columns, *targets], 0.0, np.zeros(p), np.zeros((p, p)))

    def update(self, batch: DataFrame, number: int) -> None:
        if number > self.last:
            self.total = self.total.merge(moments(batch, self.total.names))
            self.last = number
            if self.folder:
                row = (number, float(self.total.n), self.total.mean.tolist(), self.total.cross.ravel().tolist())
                batch.sparkSession.createDataFrame([row], self.SCHEMA).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/{number % 2}")

    def restore(self, spark: SparkSession) -> int:
        """Take up the later state of the folder; the number of its batch, -1 if there is none."""
        found = []
        for place in (0, 1):
            try:
                found += spark.read.schema(self.SCHEMA).parquet(f"{self.folder}/{place}").collect()  # one row
            except AnalysisException as e:
                if "PATH_NOT_FOUND" not in str(e):
                    raise
        if found:
            r = max(found, key=lambda r: r["number"])
            p = len(self.total.names)
            self.total = Moments(self.total.names, r["n"], np.array(r["mean"]), np.array(r["cross"]).reshape(p, p))
            self.last = r["number"]
        return self.last

    def follow(self, stream: DataFrame, checkpoint: str):
        """The query that keeps the state up to date with a stream of trials; a processing-time trigger suits a running system."""
        return stream.writeStream.foreachBatch(self.update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def ranking(self, spark, steps: int = 50) -> DataFrame:
        xx, xy, names = self.total.regression(self.targets)
        return rank_knobs(path_frame(spark, *lasso_path(xx, xy[:, 0], steps), names, self.targets[0]))
