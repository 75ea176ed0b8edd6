"""Queries of the user-defined functions: scalar, aggregate and table-valued, all in Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import cuts
from ..config import NetsegConfig
from ..network import top_edges
from ..packed import unpack
from ..sources.tables import table
from .methods import BASE_SQL, CFG, two_dim_moments

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


@F.pandas_udf(T.DoubleType())
def logdet(packed: pd.Series) -> pd.Series:
    """Log determinant of packed positive definite matrices of one size."""
    return pd.Series(np.linalg.slogdet(unpack(np.stack(packed.to_numpy())))[1] if len(packed) else [])


@F.pandas_udf(T.DoubleType())
def mean_product(x: pd.Series, y: pd.Series) -> float:
    """A second moment as an aggregate function."""
    return float(np.dot(x, y) / len(x))


@query(f"WITH {BASE_SQL} SELECT seg_id, round(ln(s11 / n * s22 / n - s12 / n * s12 / n), 5) AS logdet FROM i WHERE n > 2")
def logdet_udf(spark, d):
    m = two_dim_moments(spark, d).where("n > 2")
    return m.select("seg_id", F.round(logdet(F.array(F.col("s11") / F.col("n"), F.col("s12") / F.col("n"), F.col("s22") / F.col("n"))), 5).alias("logdet"))


@query("SELECT l_returnflag, round(avg(l_quantity * l_discount), 6) AS q FROM lineitem GROUP BY 1")
def udaf_moments(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(mean_product("l_quantity", "l_discount"), 6).alias("q"))


class SegmentSeries:
    """Table function: initial two-dimensional segments of a series in, final ones out."""

    def __init__(self):
        self.rows: list[tuple] = []

    def eval(self, row) -> None:
        self.rows.append((row["seg_id"], row["n"], row["s11"], row["s12"], row["s22"]))

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        rows = sorted(self.rows)
        n, sxx = np.array([r[1] for r in rows], dtype=float), unpack(np.array([r[2:] for r in rows], dtype=float))
        first, _ = cuts.search(n, sxx, NetsegConfig(solver="static"))
        last = np.append(first[1:], len(rows)) - 1
        for a, b in zip(first, last):
            yield int(rows[a][0]), int(rows[b][0]), int(n[a : b + 1].sum())


@query()
def udtf_segments(spark, d):
    spark.udtf.register("segment_series", F.udtf(SegmentSeries, returnType="seg_first long, seg_last long, n long"))
    two_dim_moments(spark, d).createOrReplaceTempView("netseg_two_dim")
    return spark.sql("SELECT * FROM segment_series(TABLE(SELECT series_id, seg_id, n, s11, s12, s22 FROM netseg_two_dim) PARTITION BY series_id ORDER BY seg_id)")


@query()
def strongest_edges(spark, d):
    """The ten strongest edges over the clusters of a planted fit: a report."""
    from ..network import edges
    from ..operators import clusterer
    from ..synth import SEQUENCES, event_ordinals, planted

    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=2, name="121").drop("label")
    models = clusterer.fit(b, 5, CFG).models
    return top_edges(edges(models, 5, keys=("series_id", "cluster")), 10)
