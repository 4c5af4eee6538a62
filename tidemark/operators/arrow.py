"""Arrow forms of two expressions, for comparison: sliding statistics per entity, and an aggregate that checks the built-in moments."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.params import LONG, SegmentParams

DIGITS = 6


def window_stats_arrow(sig: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """(entity_id, seq, h, h1, h2, h3, g) of each full window: sliding views over an entity's samples in NumPy. One entity must fit a task."""

    def stats(table):
        import numpy as np
        import pyarrow as pa

        table = table.sort_by("seq")
        x = table["value"].to_numpy()
        if len(x) < p.w:
            return pa.table({"entity_id": pa.array([], pa.string()), "seq": pa.array([], pa.int64()), **{n: pa.array([], pa.float64()) for n in ("h", "h1", "h2", "h3", "g")}})
        win = np.lib.stride_tricks.sliding_window_view(x, p.w)
        parts = {"h": win, **{f"h{i + 1}": win[:, p.w - 1 + a : p.w + b] for i, (a, b) in enumerate(p.thirds)}}
        q = np.percentile(win, (25, 75), axis=1)
        n = len(x) - p.w + 1
        return pa.table({"entity_id": pa.array([table["entity_id"][0].as_py()] * n, pa.string()), "seq": table["seq"].to_numpy()[p.w - 1 :], **{k: v.max(axis=1) - v.min(axis=1) for k, v in parts.items()}, "g": np.round(q[1] - q[0], DIGITS)})

    return sig.select("entity_id", "seq", "value").groupBy("entity_id").applyInArrow(stats, "entity_id string, seq long, h double, h1 double, h2 double, h3 double, g double")


def checked_moments(seg: DataFrame) -> DataFrame:
    """(entity_id, seg_id, var, iqr) by a grouped pandas aggregate: a check of the built-in expressions, not a path of its own."""

    @F.pandas_udf("double")
    def var(x: pd.Series) -> float:
        return float(x.var(ddof=0))

    @F.pandas_udf("double")
    def iqr(x: pd.Series) -> float:
        return float(x.quantile(0.75) - x.quantile(0.25))

    return seg.groupBy("entity_id", "seg_id").agg(F.round(var("value"), 4).alias("var"), F.round(iqr("value"), 4).alias("iqr"))
