"""All queries of the core and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .config import NetsegConfig
from .operators import clusterer
from .plans import functions, methods, studies, surface
from .synth import SEQUENCES, event_ordinals, planted

QUERIES = surface.QUERIES | methods.QUERIES | functions.QUERIES | studies.QUERIES
ORACLES = surface.ORACLES | methods.ORACLES | functions.ORACLES | studies.ORACLES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The clusterer on two repetitions of the planted sequence "1,2,1"."""
    rows = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=2, name="121").drop("label")
    return clusterer.fit(rows, 5, NetsegConfig.calibrated()).segments
