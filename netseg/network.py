"""Networks as edges: of each cluster, and what changes between two."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.expressions import pairs


def edges(models: DataFrame, p: int, tol: float = 1e-8, keys: tuple[str, ...] = ("cluster",)) -> DataFrame:
    """EDGE rows (and the keys): off-diagonal entries above ``tol`` with their partial correlation."""
    at = {ij: k for k, ij in enumerate(pairs(p))}
    entries = F.array(*[F.struct(F.lit(i).alias("var_i"), F.lit(j).alias("var_j"), F.col("theta")[at[i, j]].alias("theta_ij"), (-F.col("theta")[at[i, j]] / F.sqrt(F.col("theta")[at[i, i]] * F.col("theta")[at[j, j]])).alias("partial_corr")) for i, j in pairs(p) if i < j])
    return models.select(*keys, F.explode(entries).alias("e")).where(F.abs("e.theta_ij") > tol).select(*keys, "e.*")


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Edges of two networks side by side: gone, new or changed; entries that are equal in both are left out."""
    left = a.select("var_i", "var_j", F.col("theta_ij").alias("before"))
    right = b.select("var_i", "var_j", F.col("theta_ij").alias("after"))
    both = left.join(right, ["var_i", "var_j"], "full_outer").fillna(0.0, ["before", "after"])
    kind = F.when(F.col("before") == 0, "new").when(F.col("after") == 0, "gone").otherwise("changed")
    return both.where("before <> after").withColumn("kind", kind)


def top_edges(found: DataFrame, k: int) -> DataFrame:
    """The k strongest edges by partial correlation: a report, not a filter."""
    return found.orderBy(F.desc(F.abs("partial_corr")), "var_i", "var_j").limit(k)
