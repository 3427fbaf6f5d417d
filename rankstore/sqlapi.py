"""SQL surface: views over a warehouse, and a table function for quick answers."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .functions.budget import ErrorBudget, target_rank
from .operators.answers import open_view
from .sources.warehouse import Warehouse


def register(w: Warehouse, name: str, eps=None) -> None:
    """Views ``<name>_partitions``, ``<name>_values`` (run, level, value, rank), ``<name>_live`` and, with ``eps``, ``<name>_summary`` and ``<name>_bounds``."""
    spark = w.spark
    rows = [(r.id, r.level, r.first, r.last, r.rows, r.files[0].vmin, r.files[-1].vmax) for r in w.manifest.runs]
    spark.createDataFrame(rows, "run int, level int, first_step int, last_step int, rows bigint, vmin bigint, vmax bigint").createOrReplaceTempView(f"{name}_partitions")
    w.ranked(w.manifest.runs).createOrReplaceTempView(f"{name}_values")
    w.ranked([w.manifest.live] if w.manifest.live else []).createOrReplaceTempView(f"{name}_live")
    if eps is not None:
        w.picks_frame(w.manifest.runs, ErrorBudget.from_epsilon(eps).eps1).createOrReplaceTempView(f"{name}_summary")
        ts = open_view(w, eps).combined()
        spark.createDataFrame([(int(v), int(s), int(a), int(b)) for v, s, a, b in zip(ts.value, ts.src, ts.low, ts.high)], "value bigint, src int, l bigint, u bigint").createOrReplaceTempView(f"{name}_bounds")


def register_functions(spark: SparkSession) -> None:
    """``quick_quantiles(values, lows, n, phis)``: rows (phi, value) from arrays of a bounds table; ``stream_rank(values, ranks, z)``: greatest pick rank up to z."""

    @F.udtf(returnType="phi string, value bigint")
    class QuickQuantiles:
        def eval(self, values, lows, n, phis):
            order = sorted(zip(values, lows))
            for p in phis:
                r = target_rank(p, n)
                yield p, next((v for v, low in order if low >= r), order[-1][0] if order else None)

    @F.pandas_udf("bigint")
    def stream_rank(values, ranks, z):
        import numpy as np
        import pandas as pd

        out = []
        for v, r, x in zip(values, ranks, z):
            k = int(np.searchsorted(v, x, "right"))
            out.append(int(r[k - 1]) if k else 0)
        return pd.Series(out)

    spark.udtf.register("quick_quantiles", QuickQuantiles)
    spark.udf.register("stream_rank", stream_rank)
