"""Arrow and pandas forms of two operators, for use where the built-in ones are out of reach."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import materialise


@F.pandas_udf(T.DoubleType())
def loggap_udaf(pos: pd.Series) -> float:
    """Mean binary logarithm of the gaps of one list of positions, in any order; null without positions."""
    at = np.sort(pos.dropna().to_numpy(np.int64))
    return float(np.log2(np.diff(at, prepend=-1)).mean()) if len(at) else None


def local_rank(df: DataFrame, part: str = "part", rank: str = "rank") -> DataFrame:
    """Adds the number of each row's partition and the row's place in it, from 0, batch by batch."""
    schema = T.StructType([*df.schema.fields, T.StructField(part, T.IntegerType()), T.StructField(rank, T.LongType())])

    def number(batches):
        own, at = TaskContext.get().partitionId(), 0
        for b in batches:
            more = [pa.array(np.full(b.num_rows, own, np.int32)), pa.array(np.arange(at, at + b.num_rows))]
            yield pa.RecordBatch.from_arrays([*b.columns, *more], names=[*b.schema.names, part, rank])
            at += b.num_rows

    return df.mapInArrow(number, schema)


def densify_by_arrow(df: DataFrame, keys: list, out: str) -> DataFrame:
    """As :func:`bisectorder.operators.graph.densify`, with places from :func:`local_rank`."""
    ranked = materialise(local_rank(df.repartitionByRange(*keys).sortWithinPartitions(*keys), "__part", "__rank"), "ranked")
    counts = sorted(tuple(r) for r in ranked.groupBy("__part").count().collect())  # one row a partition
    bases = np.cumsum([0, *[c for _, c in counts]])[:-1] if counts else []
    offsets = df.sparkSession.createDataFrame([(p, int(b)) for (p, _), b in zip(counts, bases, strict=True)], "__part int, __base long")
    return ranked.join(F.broadcast(offsets), "__part").withColumn(out, F.col("__base") + F.col("__rank")).drop("__part", "__rank", "__base")
