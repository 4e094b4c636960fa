"""The engine for users of SQL: functions, a table function and views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from pagesieve.functions.rxlit import required_literals

VIEWS = ("filters", "hits", "anchors")


class _Grams:
    def eval(self, text: str, k: int):
        seen = set()
        for i in range(len(text or "") - k + 1):
            gram = text[i : i + k]
            if gram not in seen:
                seen.add(gram)
                yield (gram, i)


def register(spark: SparkSession) -> None:
    """required_literals(pattern), anchor(literal, k) and the table function grams(text, k)."""

    @pandas_udf("array<string>")
    def literals(patterns: pd.Series) -> pd.Series:
        return patterns.map(required_literals)

    spark.udf.register("required_literals", literals)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION anchor(literal STRING, k INT) RETURNS STRING RETURN substring(literal, 1, k)")
    spark.udtf.register("grams", udtf(_Grams, returnType="gram string, first int"))


def views(**frames: DataFrame) -> None:
    """Temporary views by name: ``views(filters=..., hits=...)``."""
    for name, frame in frames.items():
        frame.createOrReplaceTempView(name)
