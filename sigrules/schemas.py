"""Fixed output schemas."""

from pyspark.sql import types as T

RULE = T.StructType(
    [
        T.StructField("conclusion", T.StringType()),
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("k", T.IntegerType()),
        *(T.StructField(c, T.LongType()) for c in ("n", "m", "x", "y")),
        *(T.StructField(c, T.DoubleType()) for c in ("support", "confidence", "lift")),
        T.StructField("measure", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("bound", T.DoubleType()),
        T.StructField("direction", T.StringType()),
        T.StructField("p_value", T.DoubleType()),
    ]
)
LEVEL_TRACE = T.StructType(
    [
        T.StructField("level", T.IntegerType()),
        *(T.StructField(c, T.LongType()) for c in ("q_logical", "q_counted", "p_size")),
        *(T.StructField(c, T.DoubleType()) for c in ("tau_before", "tau_after", "min_support_q", "min_support_p")),
        T.StructField("strategy", T.StringType()),
        T.StructField("wall_ms", T.LongType()),
    ]
)
VARRULE = T.StructType(
    [
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("k", T.IntegerType()),
        T.StructField("n", T.LongType()),
        T.StructField("total", T.DoubleType()),
        T.StructField("x", T.LongType()),
        *(T.StructField(c, T.DoubleType()) for c in ("y", "mean_in", "mean_out", "value", "bound")),
    ]
)
