"""The cost model: when it pays to join a key in parallel, and how parallel."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass

from pyspark.sql import Column, SparkSession, functions as F


@dataclass(frozen=True)
class CostModel:
    """Cost of one joined row, of one row copied to one task, of one row moved.

    Only ratios matter. The defaults say that a copied row costs as much as 500
    joined rows, which puts the smallest hot key at a thousand rows.
    """

    cj: float = 1.0
    cr: float = 500.0
    cx: float = 250.0

    def serial(self, m: int, n: int) -> float:
        return m * n * self.cj

    def parallel(self, m: int, n: int, k: int) -> float:
        """m rows spread over k tasks, n rows copied to each; the slower of the two transfers counts."""
        return max(m * self.cx, n * k * self.cr) + m * n * self.cj / k

    def beneficial(self, m: int, n: int, k: int) -> bool:
        return self.serial(m, n) > self.parallel(m, n, k)

    def min_m(self, k: int = 2, exact: bool = True) -> float:
        """Threshold on the larger frequency where copying is the slower transfer."""
        if k < 2:
            return math.inf
        return (k * k / (k - 1) if exact else k) * self.cr / self.cj

    def min_n(self, k: int = 2, exact: bool = True) -> float:
        """Threshold on the smaller frequency where moving is the slower transfer."""
        if k < 2:
            return math.inf
        return (k / (k - 1) if exact else 1) * self.cx / self.cj

    def is_hot(self, m: int, n: int, k: int = 2, rule: str = "m_only") -> bool:
        if rule == "m_only":
            return m > self.min_m(k)
        if rule == "both":
            return m > self.min_m(k) if m * self.cx <= n * k * self.cr else n > self.min_n(k)
        raise ValueError(f"unknown rule {rule!r}")

    def dop(self, m: int, most: int, rule: str = "paper", n: int | None = None) -> int:
        """Tasks for a key of m rows: 0 where none pays under ``break_even``."""
        x = m * self.cj / self.cr
        if rule == "full":
            return most
        if rule == "paper":
            return max(1, min(math.floor(x), most))
        if rule == "break_even":  # largest k with k * k / (k - 1) < x
            if x <= 4:
                return 0
            k = math.floor((x + math.sqrt(x * x - 4 * x)) / 2)
            if k * k / (k - 1) >= x:
                k -= 1
            return min(k, most) if k >= 2 else 0
        if rule == "latency_optimal":
            best = max(math.sqrt(x), m * self.cx / (n * self.cr) if n else 0)
            near = [k for k in {math.floor(best), math.ceil(best)} if k >= 1] or [1]
            near = [min(k, most) for k in near]
            return min(near, key=lambda k: (self.parallel(m, n or 1, k), k))
        raise ValueError(f"unknown rule {rule!r}")


def dop_column(model: CostModel, m: Column, n: Column, most: int, rule: str = "paper") -> Column:
    """``CostModel.dop`` over columns of frequencies, for lists of any length."""
    x, top = m * (model.cj / model.cr), F.lit(float(most))
    if rule == "full":
        out = top
    elif rule == "paper":
        out = F.greatest(F.lit(1.0), F.least(F.floor(x).cast("double"), top))
    elif rule == "break_even":
        k = F.floor((x + F.sqrt(F.greatest(x * x - 4 * x, F.lit(0.0)))) / 2).cast("double")
        k = F.when(k * k / (k - 1) >= x, k - 1).otherwise(k)
        out = F.when((x <= 4) | (k < 2), 0.0).otherwise(F.least(k, top))
    elif rule == "latency_optimal":
        best = F.greatest(F.sqrt(x), F.when(n > 0, m * model.cx / (n * model.cr)).otherwise(0.0))
        near = [F.least(F.greatest(F.lit(1.0), f(best).cast("double")), top) for f in (F.floor, F.ceil)]
        other = F.greatest(n, F.lit(1))
        cost = [F.greatest(m * model.cx, other * k * model.cr) + m * other * model.cj / k for k in near]
        out = F.when(cost[0] <= cost[1], near[0]).otherwise(near[1])
    else:
        raise ValueError(f"unknown rule {rule!r}")
    return out.cast("int")


def hot_column(model: CostModel, m: Column, n: Column, rule: str = "m_only", k: int = 2) -> Column:
    """``CostModel.is_hot`` over columns of frequencies."""
    if rule == "m_only":
        return m > model.min_m(k)
    if rule == "both":
        return F.when(m * model.cx <= n * k * model.cr, m > model.min_m(k)).otherwise(n > model.min_n(k))
    raise ValueError(f"unknown rule {rule!r}")


def calibrate(spark: SparkSession, rows: int = 400_000) -> CostModel:
    """Measure the three costs with small jobs; a few seconds."""

    def seconds(df) -> float:
        df.write.format("noop").mode("overwrite").save()
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        return time.perf_counter() - began

    base = spark.range(rows).select((F.col("id") % 97).alias("k"), F.xxhash64("id").alias("v"))
    plain = seconds(base)
    moved = max(seconds(base.repartition(8, "v")) - plain, 1e-4) / rows
    copies = 8
    copied = max(seconds(base.withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(copies)))).repartition(8, "v", "i")) - plain, 1e-4) / (rows * copies)
    one = base.where("k = 0").limit(2000)
    pairs = max(seconds(one.join(one.withColumnRenamed("v", "w"), "k").where("v <> w + 1")) - plain, 1e-4) / 4_000_000
    return CostModel(1.0, copied / pairs, moved / pairs)
