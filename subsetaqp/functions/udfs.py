"""User functions: scalar, grouped, Arrow maps and a table function. Built when called, as they need a session."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _quantiles(df: pd.Series) -> pd.Series:
    from subsetaqp.functions.quantiles import t_quantile

    return df.map(lambda k: t_quantile(int(k), 0.99))


def _range(x: pd.Series) -> float:
    return float(x.max() - x.min())


def t_quantile_udf(df: Column) -> Column:
    return F.pandas_udf(_quantiles, "double")(df)


def range_udaf(column: str) -> Column:
    """A user aggregate: largest less smallest."""
    return F.pandas_udf(_range, "double")(column)


def doubled(batches):
    import pyarrow as pa
    import pyarrow.compute as pc

    for b in batches:
        yield pa.RecordBatch.from_arrays([pc.multiply(b["o_orderkey"], 2)], names=["o_orderkey"])


def span(table):
    import pyarrow as pa
    import pyarrow.compute as pc

    low, high = pc.min(table["o_orderkey"]).as_py(), pc.max(table["o_orderkey"]).as_py()
    return pa.table({"o_orderstatus": [table["o_orderstatus"][0].as_py()], "span": [high - low]})


def segment_draws(subsets: DataFrame, key: str, n: int) -> DataFrame:
    """A table function beside a table: n reproducible draws for each of its rows, seeded by the text ``key``; a null has draws without a number."""
    import hashlib

    @F.udtf(returnType="draw_no: bigint, u: bigint")
    class Draws:
        def eval(self, seed: str | None, n: int):
            for k in range(n):
                yield k, None if seed is None else int(hashlib.md5(f"{seed}:{k}".encode()).hexdigest()[:13], 16)

    spark = subsets.sparkSession
    spark.udtf.register("segment_draws", Draws)
    return spark.sql(f"select {key}, draw_no, u from {{subsets}}, lateral segment_draws({key}, {n})", subsets=subsets)
