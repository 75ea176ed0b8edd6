"""Schemas at the boundaries between stages."""

from __future__ import annotations

from pyspark.sql import types as T

_array = T.ArrayType(T.DoubleType(), False)

BUNDLE = T.StructType([T.StructField("series_id", T.StringType()), T.StructField("t", T.LongType()), T.StructField("x", _array)])
MOMENT = T.StructType(
    [
        T.StructField("series_id", T.StringType()),
        T.StructField("seg_id", T.LongType()),
        T.StructField("t_start", T.LongType()),
        T.StructField("t_end", T.LongType()),
        T.StructField("n", T.LongType()),
        T.StructField("sx", _array),
        T.StructField("sxx", _array),
    ]
)
MODEL = T.StructType(
    [
        T.StructField("cluster", T.IntegerType()),
        T.StructField("n", T.LongType()),
        T.StructField("theta", _array),
        T.StructField("logdet", T.DoubleType()),
        T.StructField("nnz", T.IntegerType()),
    ]
)
FITTED = T.StructType(
    [
        *MOMENT.fields[:5],
        T.StructField("cluster", T.IntegerType()),
        T.StructField("theta", _array),
        T.StructField("k", T.IntegerType()),
        T.StructField("model_cost", T.DoubleType()),
        T.StructField("data_cost", T.DoubleType()),
        T.StructField("rounds", T.IntegerType()),
    ]
)
LABELLED = T.StructType([T.StructField("series_id", T.StringType()), T.StructField("t", T.LongType()), T.StructField("cluster", T.IntegerType())])
EDGE = T.StructType(
    [
        T.StructField("cluster", T.IntegerType()),
        T.StructField("var_i", T.IntegerType()),
        T.StructField("var_j", T.IntegerType()),
        T.StructField("theta_ij", T.DoubleType()),
        T.StructField("partial_corr", T.DoubleType()),
    ]
)
