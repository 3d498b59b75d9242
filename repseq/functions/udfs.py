"""Support as SQL functions: scalar, Arrow, grouped, and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udf, udtf

from ..operators import kernel


def register(spark: SparkSession) -> None:
    """rep_support(symbols, pattern) row by row; rep_support_arrow over Arrow batches;
    rep_support_sum as a grouped aggregate; grow_pattern as a table function."""
    spark.udf.register("rep_support", udf(lambda s, p: kernel.rep(s or [], p.split(">")), "bigint"))

    def batch(s: pd.Series, p: pd.Series) -> pd.Series:
        return pd.Series([0 if x is None else kernel.rep(list(x), q.split(">")) for x, q in zip(s, p)], dtype="int64")

    batch.__annotations__ = {"s": pd.Series, "p": pd.Series, "return": pd.Series}
    spark.udf.register("rep_support_arrow", pandas_udf(batch, "bigint"))

    def whole(s: pd.Series, p: pd.Series) -> int:
        return int(sum(kernel.rep(list(x), q.split(">")) for x, q in zip(s, p)))

    whole.__annotations__ = {"s": pd.Series, "p": pd.Series, "return": int}
    spark.udf.register("rep_support_sum", pandas_udf(whole, "bigint"))

    class GrowPattern:
        """Each symbol of a sequence with the support of the pattern followed by it."""

        def eval(self, symbols: list, pattern: str):
            occ = kernel.index(symbols)
            lasts = kernel.lasts_of(occ, pattern.split(">"))
            for x in sorted(occ):
                n = len(kernel.grow(lasts, occ[x]))
                if n:
                    yield f"{pattern}>{x}", n

    spark.udtf.register("grow_pattern", udtf(GrowPattern, returnType="pattern string, n bigint"))
