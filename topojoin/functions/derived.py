"""Keys derived from the given tables, alike in Spark and SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

HOT_PART = (
    "CASE WHEN (l_orderkey*7+l_linenumber)%10<5 THEN 0 WHEN (l_orderkey*7+l_linenumber)%10<7 THEN l_orderkey%8 ELSE l_partkey END"
)
HOT_USER = "CASE WHEN event_id%10<6 THEN 7 ELSE user_id END"
CELEBRITY_USER = "CASE WHEN event_id%10<6 THEN 7 WHEN event_id%10<7 THEN 1000000000+user_id ELSE user_id END"
NULL_USER = "CASE WHEN event_id%10<4 THEN NULL ELSE user_id END"
SHIP_QUARTER = "year(l_shipdate)*4+quarter(l_shipdate)-1"


def hot_part() -> Column:
    return F.expr(HOT_PART)


def hot_user() -> Column:
    return F.expr(HOT_USER)


def celebrity_user() -> Column:
    return F.expr(CELEBRITY_USER)


def null_user() -> Column:
    return F.expr(NULL_USER)


def ship_quarter() -> Column:
    return F.expr(SHIP_QUARTER)


def order_block(c: str = "l_orderkey") -> Column:
    return F.expr(f"{c} div 1000")


def hot_share(percent: int) -> Column:
    """A part key of which about ``percent`` in a hundred rows are key 0."""
    return F.expr(f"CASE WHEN (l_orderkey*7+l_linenumber)%100<{int(percent)} THEN 0 ELSE l_partkey END")


def words(df: DataFrame, text: str = "text", name: str = "word") -> DataFrame:
    """One row per word, words cut at single blanks."""
    return df.withColumn(name, F.explode(F.split(F.col(text), " ", -1)))


def ngrams(df: DataFrame, text: str = "text", n: int = 4, unit: str = "word", name: str = "gram") -> DataFrame:
    """One row per n-gram of a text, natively. The text is split once: the parts are a column of their own."""
    parts = df.select(F.split(F.col(text), " " if unit == "word" else "", -1).alias("_parts")).where(F.size("_parts") >= n)
    shifted = [F.slice("_parts", F.lit(i + 1), F.size("_parts") - (n - 1)) for i in range(n)]
    grams = F.transform(F.arrays_zip(*(f"p{i}" for i in range(n))), lambda z: F.concat_ws(" " if unit == "word" else "", *(z[f"p{i}"] for i in range(n))))
    return parts.select(*(x.alias(f"p{i}") for i, x in enumerate(shifted))).select(F.explode(grams).alias(name))
