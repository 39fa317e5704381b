"""Small driver-side rows as local relations: no Python worker and no parallelised collection, so a plan over a few patterns stays in the JVM."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType


def local(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    kind = StructType.fromDDL(schema)
    fields = to_arrow_schema(kind)
    columns = list(zip(*rows)) if rows else [()] * len(fields)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, fields)], schema=fields), schema=kind)
