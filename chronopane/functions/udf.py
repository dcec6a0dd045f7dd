"""User code where no expression will do: batches of columns in Arrow, never row by row."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def fold_case(texts: pa.Array) -> pa.Array:
    return pc.utf8_lower(texts)


class Prefixes:
    """Table function: all prefixes of a text."""

    def eval(self, text: str):
        for k in range(1, len(text or "") + 1):
            yield (text[:k],)


def register_all(spark: SparkSession) -> None:
    spark.udf.register("fold_case", F.arrow_udf(fold_case, "string"))
    spark.udtf.register("prefixes", F.udtf(Prefixes, returnType="prefix string"))


def grouped_map(df: DataFrame, keys: list[str], fn, schema: str) -> DataFrame:
    """``fn`` maps the Arrow table of each group; a group must fit in a worker."""
    return df.groupBy(*keys).applyInArrow(fn, schema)
