"""Schemas, validation and quarantine of points."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

OBSERVATIONS = T.StructType([
    T.StructField("frame_id", T.LongType()), T.StructField("obs_id", T.LongType()),
    T.StructField("x", T.ArrayType(T.DoubleType())), T.StructField("y", T.ArrayType(T.DoubleType())),
    T.StructField("zone", T.StringType()),
])
ASSIGNMENTS = "block_id long, frame_id long, local_state int, oracle int, state int"


def check(df: DataFrame, schema: T.StructType) -> DataFrame:
    """df with exactly the schema's columns and types; raises if one is missing or of another kind."""
    have = {f.name: f.dataType for f in df.schema.fields}
    for f in schema.fields:
        if f.name not in have:
            raise ValueError(f"column {f.name} is missing")
        if have[f.name].simpleString() != f.dataType.simpleString():
            raise ValueError(f"column {f.name} is {have[f.name].simpleString()}, not {f.dataType.simpleString()}")
    return df.select(*[f.name for f in schema.fields])


def usable(df: DataFrame, *cols: str) -> Column:
    """True where no coordinate is null or NaN."""
    ok, kinds = F.lit(True), dict(df.dtypes)
    for c in cols:
        ok = ok & F.col(c).isNotNull()
        if kinds[c] in ("double", "float"):
            ok = ok & ~F.isnan(c)
    return ok


def quarantine(df: DataFrame, *cols: str) -> tuple[DataFrame, DataFrame]:
    """(good rows, rows with a null or NaN coordinate)."""
    good = usable(df, *cols)
    return df.where(good), df.where(~good)
