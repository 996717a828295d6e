"""What SQL users call by name: l2_normalize_arr, sketch_shrunk_spectrum, select_features."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from streamsel.operators.sketch import SketchSelector, SketchState


@F.pandas_udf("array<double>")
def l2_normalize_arr(values: pd.Series) -> pd.Series:
    def one(v):
        if v is None:
            return None
        v = np.asarray(v, float)
        n = np.sqrt((v * v).sum())
        return v / n if n > 0 else None

    return values.map(one)


@F.pandas_udf("array<double>")
def fd_sketch_agg(values: pd.Series, ell: pd.Series) -> list:
    """Grouped aggregate: the sketch (m x ell, row by row) of a group's dense points."""
    rows = [v for v in values if v is not None]
    if not rows:
        return []
    y = np.stack(rows).T.astype(float)
    return SketchState(y.shape[0], int(ell.iloc[0])).absorb(y).b.ravel().tolist()


class SelectFeatures:
    """TABLE(points) PARTITION BY key: feature_id, weight, rank after the partition's points."""

    def __init__(self):
        self.rows: list = []
        self.options: tuple | None = None
        self.chooser = None

    def eval(self, row, k: int, ell: int):
        self.options = (k, ell)
        self.rows.append(np.asarray(row["val"], float))
        if len(self.rows) == 1000:
            self._flush()

    def _flush(self):
        y = np.stack(self.rows).T
        self.chooser = self.chooser or SketchSelector(y.shape[0], *self.options)
        self.chooser.update(y)
        self.rows = []

    def terminate(self) -> Iterator:
        if self.rows:
            self._flush()
        if self.chooser is None:
            return
        w = self.chooser.state.weights(self.chooser.k, self.chooser.alpha)
        for rank, i in enumerate(np.lexsort((np.arange(len(w)), -w)), 1):
            yield int(i), float(w[i]), rank


def register_functions(spark: SparkSession) -> None:
    spark.udf.register("l2_normalize_arr", l2_normalize_arr)
    spark.udtf.register("select_features", udtf(SelectFeatures, returnType="feature_id int, weight double, rank int"))
