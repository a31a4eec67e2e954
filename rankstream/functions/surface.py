"""Functions to call from columns and from SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from rankstream import sizing
from rankstream.buffers import Sketch
from rankstream.operators.apps import bucket_of


def approx_quantile(phi, eps=0.01, delta: float = 1e-4):
    """A grouped aggregate: column -> value. All rows of a group go to one task; ``approx_quantiles`` is the form for large groups."""
    layout = sizing.solve(float(eps), delta)

    @pandas_udf("double")
    def agg(v: pd.Series) -> float:
        s = Sketch(layout.b, layout.k, layout.h, 0)
        s.update(v.dropna().to_numpy(dtype=float))
        got = s.quantiles([phi])[0]
        return None if got is None else float(got)

    return agg


def _weighted(row) -> tuple[np.ndarray, np.ndarray]:
    parts = [(np.asarray(row["full_items"], float), row["full_weight"]), (np.asarray(row["part_items"], float), row["part_weight"])]
    values = np.concatenate([p for p, _ in parts] + [np.asarray(row["rest_items"], float)])
    weights = np.concatenate([np.full(len(p), w, np.int64) for p, w in parts] + [np.asarray(row["rest_weights"], np.int64)])
    order = np.argsort(values, kind="stable")
    return values[order], np.cumsum(weights[order])


def _of_state(state: Column | str) -> list[Column]:
    s = F.col(state) if isinstance(state, str) else state
    return [F.struct(*[s[c].alias(c) for c in ("full_items", "full_weight", "part_items", "part_weight", "rest_items", "rest_weights")])]


def sketch_quantile(phi):
    """A stored sketch (struct of the state's columns) -> its phi-quantile, as double."""

    @pandas_udf("double")
    def f(state: pd.DataFrame) -> pd.Series:
        out = []
        for _, row in state.iterrows():
            values, run = _weighted(row)
            out.append(float(values[np.searchsorted(run, sizing.target_rank(phi, int(run[-1])), "left")]) if len(values) else None)
        return pd.Series(out)

    return lambda state: f(*_of_state(state))


def sketch_rank(value: float):
    """A stored sketch -> estimated number of its elements at most ``value``."""

    @pandas_udf("long")
    def f(state: pd.DataFrame) -> pd.Series:
        out = []
        for _, row in state.iterrows():
            values, run = _weighted(row)
            at = np.searchsorted(values, value, "right")
            out.append(int(run[at - 1]) if at else 0)
        return pd.Series(out)

    return lambda state: f(*_of_state(state))


class QuantileTable:
    """UDTF: rows (k, v) or (v) of a partition -> (k, phi, value, n, bound) for phis given as a comma-separated text; k is null without keys."""

    FEED = 4096

    def __init__(self):
        self.sketch, self.phis, self.key, self.values = None, [], None, []

    def eval(self, row, phis: str, eps: float, delta: float):
        if self.sketch is None:
            self.phis = phis.split(",")
            layout = sizing.solve(float(eps), float(delta), len(self.phis))
            self.sketch = Sketch(layout.b, layout.k, layout.h, 0)
            self.key = str(row["k"]) if "k" in row and row["k"] is not None else None
        if row["v"] is not None:
            self.values.append(float(row["v"]))
            if len(self.values) >= self.FEED:
                self._feed()

    def _feed(self):
        self.sketch.update(np.array(self.values))
        self.values = []

    def terminate(self):
        if self.sketch is not None:
            self._feed()
            if self.sketch.n:
                for phi, x in zip(self.phis, self.sketch.quantiles(self.phis), strict=True):
                    yield self.key, float(phi), float(x), self.sketch.n, float(self.sketch.certificate())


class SizingTable:
    """UDTF: (eps, delta, p, profile) -> one row (b, h, k, elements, alpha, onset_n)."""

    def eval(self, eps: float, delta: float, p: int, profile: str):
        x = sizing.solve(float(eps), float(delta), int(p), profile)
        yield x.b, x.h, x.k, x.elements, float(x.alpha), x.onset_n


def register(spark: SparkSession) -> None:
    """Make ``quantile_table``, ``sizing_table`` and ``approx_median`` known to SQL."""
    spark.udtf.register("quantile_table", F.udtf(QuantileTable, returnType="k string, phi double, value double, n long, bound double"))
    spark.udtf.register("sizing_table", F.udtf(SizingTable, returnType="b int, h int, k int, elements int, alpha double, onset_n long"))
    spark.udf.register("approx_median", approx_quantile("0.5"))


__all__ = ["QuantileTable", "SizingTable", "approx_quantile", "bucket_of", "register", "sketch_quantile", "sketch_rank"]
