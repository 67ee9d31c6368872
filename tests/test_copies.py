"""Sides too large for one copy are broadcast in several."""

import pytest
from pyspark.sql import functions as F

from topojoin import session
from topojoin.plans import catalog, topology

from .conftest import bag

MOST = 4_000


@pytest.fixture(scope="module")
def sides(spark):
    """Keys with one row, keys without a partner, nulls, equal rows, and a key whose rows alone exceed a copy."""
    many = spark.range(400).select(F.when(F.col("id") % 5 == 0, 7).when(F.col("id") % 11 != 0, F.col("id") % 90).cast("int").alias("k"), (F.col("id") % 30).alias("v"))
    few = spark.range(40, 160).select(F.when(F.col("id") % 9 != 0, F.col("id") % 100).alias("k"), F.col("id").cast("string").alias("w"))
    return many, few.union(spark.createDataFrame([(7, "x"), (7, "x")], few.schema))


def same(got, want):
    assert got.columns == want.columns
    assert bag(got.collect(), got.columns) == bag(want.collect(), want.columns)


@pytest.mark.parametrize("kind,how", [("broadcast_left", "inner"), ("broadcast_left", "right"), ("broadcast_left", "right_semi"), ("broadcast_left", "right_anti")])
def test_left_side_in_copies(sides, kind, how):
    many, few = sides
    for l, r in ((many, few), (few, many)):  # noqa: E741
        want = r.join(l, "k", how.replace("right", "left")) if "_" in how else l.join(r, "k", how)
        same(topology.execute(kind, l, r, "k", how, most=MOST), want)


def test_copies_stay_under_the_bound(sides, monkeypatch):
    seen, broadcast = [], F.broadcast
    monkeypatch.setattr(topology.F, "broadcast", lambda df: seen.append(df.agg(F.sum(session.row_bytes(df))).first()[0] or 0) or broadcast(df))
    topology.execute("broadcast_left", *sides, "k", "inner", most=MOST)
    assert len(seen) > 9 and max(seen) <= MOST and sum(seen) > 9 * MOST / 2


def test_bcast_left_in_copies(spark, sf, duck, monkeypatch):
    monkeypatch.setattr(topology, "copy_bytes", lambda *_: 200_000)
    got, want = catalog.QUERIES["bcast_left"](spark, sf), duck.sql(catalog.ORACLE["bcast_left"])
    assert bag(got.collect(), got.columns) == bag(want.fetchall(), want.columns)


def test_a_row_over_the_bound_is_refused(sides):
    wide = sides[1].withColumn("w", F.repeat(F.lit("x"), MOST))
    with pytest.raises(topology.TooLarge):
        topology.execute("broadcast_left", wide, sides[0], "k", most=MOST)


@pytest.mark.parametrize("how", ["inner", "left", "left_semi", "left_anti"])
def test_right_side_in_copies(sides, how):
    """A preserved row meets its part only: with a partner it is never also filled with nulls, without one it comes once."""
    many, few = sides
    for l, r in ((many, few), (few, many)):  # noqa: E741
        same(topology.execute("broadcast_right", l, r, "k", how, most=MOST), l.join(r, "k", how))


@pytest.mark.parametrize("kind", ["broadcast_left", "broadcast_right"])
def test_cross_join_in_copies(sides, kind):
    many, few = sides
    same(topology.execute(kind, many, few, how="cross", most=MOST), many.crossJoin(few))


def test_keys_that_are_all_null(spark, sides):
    none = spark.range(200).select(F.lit(None).cast("long").alias("k"), "id")
    for how in ("left", "left_semi", "left_anti"):
        same(topology.execute("broadcast_right", sides[1], none, "k", how, most=MOST), sides[1].join(none, "k", how))


def test_bcast_right_in_copies(spark, sf, duck, monkeypatch):
    monkeypatch.setattr(topology, "copy_bytes", lambda *_: 60_000)
    got, want = catalog.QUERIES["bcast_right"](spark, sf), duck.sql(catalog.ORACLE["bcast_right"])
    assert bag(got.collect(), got.columns) == bag(want.fetchall(), want.columns)
