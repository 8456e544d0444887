"""Path queries as column and table functions, predicates and reverse axes included: each text is a whole document."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestpath.operators.engine import PathEngine


def path_count(payload: Column, query: str) -> Column:
    """Number of nodes that a query selects in a text; a null text has none."""
    engine = PathEngine([query])

    @F.pandas_udf("long")
    def count(texts: pd.Series) -> pd.Series:
        return texts.map(lambda x: len(engine.answers_in(x)))

    return count(payload)


def path_values(payload: Column, query: str) -> Column:
    """Texts of the nodes that a query selects, in document order."""
    engine = PathEngine([query])

    @F.pandas_udf("array<string>")
    def values(texts: pd.Series) -> pd.Series:
        return texts.map(lambda x: [v for _, _, v in engine.answers_in(x)])

    return values(payload)


def register(spark: SparkSession) -> None:
    """``path_matches(text, query)`` for SQL and LATERAL: a row (pos, value) a match."""

    class PathMatches:
        def __init__(self):
            self.engines = {}

        def eval(self, text: str, query: str):
            if query not in self.engines:
                self.engines[query] = PathEngine([query])
            for _, pos, value in self.engines[query].answers_in(text):
                yield pos, value

    spark.udtf.register("path_matches", F.udtf(PathMatches, returnType=T.StructType().add("pos", "long").add("value", "string")))
