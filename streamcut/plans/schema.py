"""Fixed schemas of graphs, streams, look-ups and results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

ARCS = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
ORDER = T.StructType([T.StructField("v", T.LongType()), T.StructField("t", T.LongType())])
LOOKUP = T.StructType(
    [T.StructField("v", T.LongType()), T.StructField("t", T.LongType()), T.StructField("part", T.IntegerType())]
)
RESULT = (
    "graph string, heuristic string, ordering string, k int, run int, cut bigint, edges bigint, "
    "cut_frac double, imbalance double, gain double"
)


def require(df: DataFrame, schema: T.StructType) -> DataFrame:
    """`df` with the columns of `schema` in order; an error that names what is wrong."""
    have = dict(df.dtypes)
    for field in schema:
        if field.name not in have:
            raise ValueError(f"column {field.name} is missing; there are {', '.join(have)}")
        if have[field.name] != field.dataType.simpleString():
            raise ValueError(f"column {field.name} is {have[field.name]}, not {field.dataType.simpleString()}")
    return df.select(*[f.name for f in schema])
