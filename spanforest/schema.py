"""Fixed schemas of graphs, forests and run logs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.types import (
    DoubleType, IntegerType, LongType, MapType, StringType, StructField as Field, StructType,
)

EDGE = StructType([Field("src", LongType()), Field("dst", LongType()), Field("eid", LongType())])
LABEL = StructType([Field("id", LongType()), Field("d", LongType())])
FOREST = StructType(
    [Field("id", LongType()), Field("parent", LongType()), Field("root", LongType()), Field("eid", LongType()), Field("worker", IntegerType()), Field("round", IntegerType())]
)
RUN_LOG = StructType(
    [Field("run_id", StringType()), Field("round", IntegerType()), Field("worker", IntegerType()), Field("metric", MapType(StringType(), LongType()))]
)
COST = StructType(
    [Field("method", StringType()), Field("n", LongType()), Field("m", LongType()), Field("p", IntegerType()), Field("t_m", DoubleType()), Field("t_c", DoubleType()), Field("barriers", DoubleType())]
)


def require_schema(df: DataFrame, expected: StructType) -> DataFrame:
    """``df`` if it has the expected columns with their types, whatever else it has."""
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f.name for f in expected if have.get(f.name) != f.dataType]
    if wrong:
        raise TypeError(f"columns that are missing or of another type: {', '.join(wrong)}")
    return df
