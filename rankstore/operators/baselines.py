"""The methods that the combination of history and stream is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.budget import target_rank
from ..sketch import build
from ..sketch.gk import GKSketch
from .exact import exact_quantiles


def pure_stream(df: DataFrame, eps: float, phis, sketch: str = "gk", words: int | None = None) -> list[tuple]:
    """(phi, target, value) from one sketch over everything, history included: error eps N.

    With ``words`` it is one sketch of that size that sees all rows in turn, as a stream is, whatever the number of cores; without,
    tasks make sketches at ``eps`` that are merged.
    """
    if words is not None:
        s = one_sketch(df, sketch, words)
    elif sketch in ("gk", "qdigest"):
        s = build.gk(df, eps) if sketch == "gk" else build.qdigest(df, eps)
    else:
        raise ValueError("sketch must be gk or qdigest")
    return [(p, r, s.query(r)) for p, r in ((p, target_rank(p, s.n)) for p in phis)] if s.n else []


def one_sketch(df: DataFrame, sketch: str, words: int, universe: tuple[int, int] | None = None):
    """A sketch of at most ``words`` words over all rows in one task; its error is what that size allows.

    ``universe``: (least, greatest) value of a digest that others will be merged with.
    """
    if sketch == "gk":
        return fitted(build.gk(df, min(1.0, 2.1 / words), whole=True), words)
    if sketch == "qdigest":
        return fitted(build.qdigest(df.coalesce(1), min(1.0, 20 / words), universe=universe), words)
    raise ValueError("sketch must be gk or qdigest")


def fitted(s, words: int):
    """The sketch, folded to at most ``words`` words."""
    if isinstance(s, GKSketch):
        s.shrink(words // 3)
    else:
        while s.words() > words and s.eps < 1:
            s.eps = min(1.0, s.eps * 1.05)
            s.compress()
    return s


def scan_only(df: DataFrame, phis) -> DataFrame:
    """History never sorted: exact, every query scans everything."""
    return exact_quantiles(df, phis)


def percentile_approx(df: DataFrame, phis, accuracy: int = 10_000) -> list[tuple]:
    """Spark's own mergeable summary."""
    row = df.agg(F.count("value"), F.percentile_approx("value", [float(p) for p in phis], accuracy)).first()
    return [(p, target_rank(p, row[0]), int(v)) for p, v in zip(phis, row[1])] if row[0] else []


def kll(df: DataFrame, phis, k: int = 200) -> list[tuple]:
    """Spark's randomised KLL sketch."""
    n, *values = df.agg(F.count("value"), F.expr(f"kll_sketch_agg_bigint(value, {k})").alias("s")).selectExpr("`count(value)`", *(f"kll_sketch_get_quantile_bigint(s, {float(p)}D)" for p in phis)).first()
    return [(p, target_rank(p, n), int(v)) for p, v in zip(phis, values)] if n else []


def approx_quantile(df: DataFrame, phis, eps: float = 0.001) -> list[tuple]:
    """Spark's own sketch behind ``approxQuantile``."""
    n = df.count()
    values = df.approxQuantile("value", [float(p) for p in phis], eps) if n else []
    return [(p, target_rank(p, n), int(v)) for p, v in zip(phis, values)]
