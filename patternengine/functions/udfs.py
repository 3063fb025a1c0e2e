"""Functions for SQL users. None is on the path of a match."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from patternengine.dsl import parse_pattern


@pandas_udf(T.StringType())
def pattern_code(text: pd.Series) -> pd.Series:
    """The canonical code of a pattern text; null where the text is no pattern."""

    def one(t):
        try:
            return parse_pattern(t).code()
        except (ValueError, TypeError):
            return None

    return text.map(one)


@pandas_udf(T.DoubleType())
def estimate_product(ratios: pd.Series) -> float:
    """Product of the inverse ratios of a group: what a count on a sparse graph is scaled by."""
    return float((1.0 / ratios).prod())


@udtf(returnType=T.StructType().add("tags", T.StringType()).add("size", T.IntegerType()).add("code", T.StringType()))
class SubPatterns:
    """One row for each connected induced sub-pattern of a pattern text."""

    def eval(self, text: str) -> Iterator[tuple]:
        p = parse_pattern(text)
        for m in p.masks():
            yield ",".join(p.members(m)), m.bit_count(), p.induced(m).code()


def native_product(column: str):
    """The same as ``estimate_product`` from built-in functions."""
    return F.product(1 / F.col(column))


def register(spark: SparkSession) -> None:
    spark.udf.register("pattern_code", pattern_code)
    spark.udf.register("estimate_product", estimate_product)
    spark.udtf.register("sub_patterns", SubPatterns)
