"""Reports as streams: one report per user and epoch, windowed counts, budgets per user."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f

LATE = "1 hour"


def first_reports(reports: DataFrame, late: str = LATE) -> DataFrame:
    """A user's report counts once in an epoch, and not after the watermark (columns ts, node_id, epoch, ...)."""
    return reports.withWatermark("ts", late).dropDuplicatesWithinWatermark(["node_id", "epoch"])


def windowed_edges(reports: DataFrame, eps1: float, width: str = "1 hour") -> DataFrame:
    """window, ones, pairs, l_est: running calibrated edge counts (columns ts, ones, pairs of each report)."""
    rows = reports.groupBy(F.window("ts", width)).agg(F.sum("ones").alias("ones"), F.sum("pairs").alias("pairs"))
    return rows.select(F.col("window.start").alias("start"), "ones", "pairs", f.debias(F.col("ones"), F.col("pairs"), eps1).alias("l_est"))


def within_budget(reports: DataFrame, limit: float) -> DataFrame:
    """Reports that the user's budget still pays, in order of arrival; refused ones have ``accepted`` false.

    State is one number for each user.  Works on batches too.
    """
    schema = "node_id long, epoch long, epsilon double, accepted boolean"

    def spend(key: tuple, pdfs: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        (spent,) = state.get if state.exists else (0.0,)
        for pdf in pdfs:
            ok = []
            for e in pdf["epsilon"]:
                fits = spent + e <= limit + 1e-12
                spent += e if fits else 0.0
                ok.append(fits)
            yield pdf[["node_id", "epoch", "epsilon"]].assign(accepted=ok)
        state.update((spent,))

    if reports.isStreaming:
        from pyspark.sql.streaming.state import GroupStateTimeout

        return reports.groupBy("node_id").applyInPandasWithState(spend, schema, "spent double", "append", GroupStateTimeout.NoTimeout)

    def once(pdf: pd.DataFrame) -> pd.DataFrame:
        class One:
            exists = False

            def update(self, _):
                pass

        return next(spend((), iter([pdf.sort_values("epoch")]), One()))

    return reports.groupBy("node_id").applyInPandas(once, schema)
