"""User-defined operators: extract, process, reduce, combine, output."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.types import IntegerType, StructField, StructType


def extract(spark: SparkSession, path: str, fn: Callable, schema: str, kind: str = "text") -> DataFrame:
    """Rows from raw files: ``fn`` turns iterators of Arrow batches of lines (or whole files) into batches of ``schema``."""
    return spark.read.format({"text": "text", "binary": "binaryFile"}[kind]).load(path).mapInArrow(fn, schema)


def process(df: DataFrame, fn: Callable, schema: str, batches: str = "arrow") -> DataFrame:
    """Row-wise user code that may drop rows or fan out."""
    return df.mapInArrow(fn, schema) if batches == "arrow" else df.mapInPandas(fn, schema)


def reduce(df: DataFrame, keys: list[str], fn: Callable, schema: str) -> DataFrame:
    """User code over the rows of each key. A key's rows come to one task: for unbounded groups, aggregate instead."""
    return df.groupBy(*keys).applyInPandas(fn, schema)


def combine(left: DataFrame, right: DataFrame, on: list[str], fn: Callable, schema: str | StructType) -> DataFrame:
    """User code over the rows of each key from both inputs. Brings a hot key to one task; the skew joins do not."""
    return left.groupBy(*on).cogroup(right.groupBy(*on)).applyInPandas(fn, schema)


def skew_partitioner(rows: DataFrame, hot: DataFrame, on: list[str], side: str, n: int) -> DataFrame:
    """The skew partitioner written as a user-defined combiner: rows of a key with their target tasks ``_p``.

    ``hot`` has the key columns, source and dop. Rows of a key that is hot on this side go
    round its tasks in turn, in the order of their contents, rows of a key hot on the other
    side to each of them, others where the key's hash says. It brings all rows of a key to
    one task, which the native partitioner does not: for comparison.
    """
    import pandas as pd

    names, kinds = rows.columns, rows.schema
    listed = hot.select(*on, "source", "dop")

    def place(own: pd.DataFrame, key: pd.DataFrame) -> pd.DataFrame:
        if not len(own):
            return own.assign(_p=pd.Series([], dtype="int32"))[[*names, "_p"]]
        if not len(key):
            return own.assign(_p=own["_home"].astype("int32"))[[*names, "_p"]]
        source, dop = key["source"].iloc[0], int(key["dop"].iloc[0])
        if source == side:
            own = own.sort_values(names).reset_index(drop=True)
            return own.assign(_p=((own["_home"] + own.index % dop) % n).astype("int32"))[[*names, "_p"]]
        copies = [own.assign(_p=((own["_home"] + i) % n).astype("int32")) for i in range(dop)]
        return pd.concat(copies)[[*names, "_p"]]

    home = rows.withColumn("_home", F.pmod(F.hash(*on), F.lit(n)))
    schema = StructType([*kinds.fields, StructField("_p", IntegerType())])
    return combine(home, listed, on, place, schema)


def output(df: DataFrame, path: str, kind: str = "parquet", **options) -> None:
    """Write rows out; ``kind`` is a Spark format or a registered Python data source."""
    df.write.format(kind).options(**options).mode("overwrite").save(path)
