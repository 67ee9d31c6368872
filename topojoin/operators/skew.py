"""Skew-robust equality joins.

Keys that are frequent on one side are joined apart from the rest, in one of three
ways: ``b`` broadcasts the rows of the other side, ``f`` sends everything through
the skew partitioner and joins once, ``h`` joins the rest pairwise and sends only
the frequent keys through the partitioner. All give exactly what
``left.join(right, on, how)`` gives.

Which variant may treat which side: broadcasting copies the other side's rows, so
that side must not be preserved. For a left outer join ``b`` is legal where the
left is hot, for a right outer join where the right is hot, for a full outer join
never; ``f`` and ``h`` are always legal, with witness rows where the copied side
is preserved. (A published table gives the outer cells of ``b`` the other way
round; the semantics and a brute-force test settle it this way.)
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, functions as F

from ..keys import OUTER, Sides, hashable, join_keys, kind_of, present
from ..session import fits_broadcast, layout_keys, materialise, partitions, scan_partitions
from . import detect, partitioner, witness
from .costs import CostModel

VARIANTS = ("b", "f", "h", "grid", "none", "auto")
HINTS = {"merge": "merge", "hash": "shuffle_hash", "nested_loop": "shuffle_replicate_nl", "none": None}
#: Most partner rows of hot keys that variant b broadcasts (their bytes are bounded too); beyond it those keys go through the partitioner.
BROADCAST_ROWS = 2_000_000


def is_applicable(variant: str, how: str, source: str) -> bool:
    """May ``variant`` treat keys that are hot on ``source`` ('L' or 'R') under this join type?"""
    how = kind_of(how)
    if how in ("left_semi", "left_anti"):
        return source == "L"  # the filtering side is reduced to its distinct keys instead
    if how in ("right_semi", "right_anti"):
        return source == "R"
    return not witness.needed(how, source) if variant == "b" else variant in ("f", "h", "grid")


PROPERTIES = {
    "b": {"repartition_cold": "if needed", "repartition_hot": False, "partitioner": False, "hot_rows": "untouched", "partners": "broadcast",
          "cold_keys": "separate", "keeps_partitioning": "yes", "overhead": "low", "robustness": "low", "operators": "high", "joins": 3},
    "f": {"repartition_cold": "always", "repartition_hot": True, "partitioner": True, "hot_rows": "round robin", "partners": "partial replication",
          "cold_keys": "same join", "keeps_partitioning": "no", "overhead": "high", "robustness": "high", "operators": "low", "joins": 1},
    "h": {"repartition_cold": "if needed", "repartition_hot": True, "partitioner": True, "hot_rows": "round robin", "partners": "partial replication",
          "cold_keys": "separate", "keeps_partitioning": "cold part", "overhead": "moderate", "robustness": "high", "operators": "moderate", "joins": 2},
}


def describe(variant: str) -> dict:
    """What a variant asks for and promises."""
    return dict(PROPERTIES[variant])


def output_layout(variant: str, key_partitioned: bool) -> str:
    """Partitioning of the result: 'key' where the inputs' key partitioning survives."""
    if variant == "f" or not key_partitioned:
        return "none"
    return "key" if variant == "b" else "key for cold rows"


def skew_join(
    left: DataFrame, right: DataFrame, on, how: str = "inner", variant: str = "auto", hot: DataFrame | None = None,
    costs: CostModel | None = None, n: int | None = None, algorithm: str = "merge", witness: str = "always", precedence: str = "frequency",
    mode: str = "exact", dop_rule: str = "paper", threshold: float | None = None, rule: str = "m_only", shard: str = "row_hash",
    rotate: bool = True, placement: str = "exact", reuse: str = "none", on_illegal: str = "fallback_h", residual=None, counted: bool = False,
    spread: str = "auto", **options,
) -> DataFrame:
    """Join with frequent keys treated apart.

    ``hot`` may list the frequent keys (columns named as the left keys); otherwise they
    are detected. With ``counted`` it has columns source, m and n of these very inputs (as
    ``detect.hot_keys`` gives) and is not counted again. ``residual(l, r)`` may add a
    condition, given functions from column names to columns; an outer join with one runs
    in two phases where rows of a preserved side are copied. ``spread`` (auto, always,
    never) deals the hot rows of variant b anew where they lie in fewer partitions than
    there are tasks. Null keys never match and are spread; an empty list of hot keys gives
    the plain join.
    """
    on = join_keys(left, right, on, how)
    if variant not in VARIANTS:
        raise ValueError(f"unknown variant {variant!r}")
    how, spark = kind_of(how), left.sparkSession
    costs, n = costs or CostModel(), n or partitions(spark)
    if reuse == "persist":
        left, right = left.persist(), right.persist()
    elif reuse == "checkpoint":
        left, right = materialise(left, "left"), materialise(right, "right")
    s = Sides.of(left, right, on)
    one_sided = how in ("left_semi", "left_anti", "right_semi", "right_anti")
    if one_sided and how.startswith("right"):
        swapped = [(y, x) for x, y in s.pairs]
        listed = None if hot is None else hot.select(*(F.col(x).alias(y) for x, y in s.pairs), *[c for c in hot.columns if c not in dict(s.pairs)])
        return skew_join(
            right, left, swapped, how.replace("right", "left"), variant, listed, costs, n, algorithm, witness, "frequency", mode, dop_rule,
            threshold, rule, shard, rotate, placement, "none", on_illegal, None, counted, spread, **options,
        )
    if one_sided:
        s = replace(s, right=present(s.right.select(*s.keys), s.keys).distinct())
    given = None
    if hot is not None:
        at_left = F.col("source") == "L"
        both = (F.when(at_left, F.col("m")).otherwise(F.col("n")).alias("ml"), F.when(at_left, F.col("n")).otherwise(F.col("m")).alias("mr")) if counted else ()
        given = hot.select(*(F.col(x).cast(s.left.schema[k].dataType).alias(k) for (x, _), k in zip(s.pairs, s.keys)), *both)
    core = _Core(s, how, n, algorithm, witness, shard, rotate, placement, residual, spread)
    if variant == "none":
        return s.output(core.plain(s.left, s.right), how)
    totals: list | None = [] if variant == "auto" else None
    table, rows = detect.sides_hot(s, costs, n, mode, dop_rule, threshold, rule, given, totals, **options)
    if rows is not None and not rows:
        return s.output(core.plain(s.left, s.right), how)
    if one_sided:
        table = table.where("source = 'L'")
        rows = None if rows is None else [r for r in rows if r[len(s.keys)] == "L"]
    core.small, core.sources = rows is not None, None if rows is None else {r[len(s.keys)] for r in rows}
    if variant == "grid" or precedence == "grid":
        table = _with_cells(table, costs, n, costs.min_m(2) if threshold is None else threshold)
        core.grid = True
        variant = "f" if variant in ("grid", "auto") else variant
    if variant == "auto":
        from ..plans.advisor import choose_variant

        laid = [set(layout_keys(x)) for x in (left, right)]
        keyed = [bool(k) and k <= {p[i] for p in s.pairs} for i, k in enumerate(laid)]
        variant = choose_variant(how, rows, len(s.keys), sum(totals) if totals else None, all(keyed), False, keyed).variant
    if residual is not None and OUTER[how] and not (variant == "b" and _all_legal(table, how)):
        keep = {"hot": table.select(*(F.col(k).alias(x) for (x, _), k in zip(s.pairs, s.keys)), "source", "m", "n"), "counted": True}
        more = {"costs": costs, "n": n, "algorithm": algorithm, "dop_rule": dop_rule, "shard": shard, "rotate": rotate, "placement": placement}
        return _two_phases(left, right, on, how, variant, residual, precedence=precedence, threshold=threshold, **keep, **more)
    if variant == "b":
        return s.output(core.broadcast(table, rows, on_illegal), how)
    if variant == "h":
        return s.output(core.hybrid(table), how)
    return s.output(core.full(s.left, s.right, table), how)


def _two_phases(left: DataFrame, right: DataFrame, on, how: str, variant: str, residual, **options) -> DataFrame:
    """An outer join with a further condition: the matches by an inner join, then the preserved rows that none of them has.

    Rows of a preserved side get a number and are written, so that both phases see the same numbers.
    """
    numbered, sides = {}, {"L": left, "R": right}
    for x in OUTER[how]:
        numbered[x] = f"_{x.lower()}_number"
        sides[x] = materialise(sides[x].withColumn(numbered[x], F.monotonically_increasing_id()), "numbered")
    met = materialise(skew_join(sides["L"], sides["R"], on, "inner", variant, residual=residual, **options), "met")
    out = met
    for x in sorted(OUTER[how]):
        lone = sides[x].join(met.select(numbered[x]).distinct(), numbered[x], "left_anti")
        other = sides["R" if x == "L" else "L"]
        own = (lone, other.limit(0)) if x == "L" else (other.limit(0), lone)
        empty = Sides.of(*own, on)
        out = out.unionByName(empty.output(_Core(empty, how, 1, "none", "never", "row_hash", True, "salt", None, "never").plain(empty.left, empty.right), how))
    return out.drop(*numbered.values())


def _all_legal(table: DataFrame, how: str) -> bool:
    illegal = [x for x in ("L", "R") if not is_applicable("b", how, x)]
    return table.where(F.col("source").isin(illegal)).isEmpty() if illegal else True


def _with_cells(table: DataFrame, costs: CostModel, n: int, limit: float) -> DataFrame:
    """Keys hot on both sides get p x q cells, no more than there are tasks."""
    part = lambda m: F.greatest(F.lit(1), F.least(F.floor(F.col(m) * costs.cj / costs.cr), F.floor(F.sqrt(F.lit(float(n)))))).cast("int")
    doubly = (F.col("ml") > limit) & (F.col("mr") > limit)
    return table.withColumns({"p": F.when(doubly, part("ml")).otherwise(1), "q": F.when(doubly, part("mr")).otherwise(1)})


class _Core:
    """The joins over internal names."""

    def __init__(self, s: Sides, how, n, algorithm, witness_mode, shard, rotate, placement, residual, spread):
        self.s, self.how, self.n, self.keys = s, how, n, s.keys
        self.hint, self.mode, self.shard, self.rotate, self.placement = HINTS[algorithm], witness_mode, shard, rotate, placement
        self.residual, self.spread, self.grid, self.small, self.sources = residual, spread, False, True, None

    def listed(self, hot: DataFrame) -> DataFrame:
        keys = hot.select(*self.keys)
        return F.broadcast(keys) if self.small else keys

    def condition(self, l: DataFrame, r: DataFrame, keys: list[str]) -> Column:
        out = F.lit(True)
        for k in keys:
            out = out & (l[k] == r[k])
        if self.residual is not None:
            at = lambda df, p, names: lambda c: df[f"{p}{names.index(c)}"]
            out = out & self.residual(at(l, "l", self.s.left_names), at(r, "r", self.s.right_names))
        return out

    def join(self, l: DataFrame, r: DataFrame, keys: list[str], hint: str | None = None) -> DataFrame:
        l, r = l.alias("L"), r.alias("R")
        side = l.hint(hint) if hint else l
        joined = side.join(r, self.condition(l, r, keys), self.how)
        if self.how in ("left_semi", "left_anti"):
            return joined.select(*(F.col(f"L.{c}").alias(c) for c in l.columns))
        return joined.select(
            *(F.coalesce(F.col(f"L.{k}"), F.col(f"R.{k}")).alias(k) for k in self.keys),
            *(F.col(f"L.{c}").alias(c) for c in l.columns if c not in keys), *(F.col(f"R.{c}").alias(c) for c in r.columns if c not in keys),
        )

    def plain(self, l: DataFrame, r: DataFrame) -> DataFrame:
        return self.join(l, r, self.keys, self.hint)

    def dealt(self, df: DataFrame, hot: DataFrame, side: str) -> DataFrame:
        preserved = OUTER.get(self.how, {"L"})
        if side not in preserved:
            df = present(df, self.keys)
        copies = self.sources is None or bool(self.sources - {side})
        return partitioner.assign(df, hot, side, self.keys, self.n, self.shard, self.rotate, self.grid, self.small, copies)

    def full(self, l: DataFrame, r: DataFrame, hot: DataFrame) -> DataFrame:
        """Everything through the partitioner, one join."""
        left, right = self.dealt(l, hot, "L"), self.dealt(r, hot, "R")
        both = (F.col("p") > 1) & (F.col("q") > 1) if self.grid else F.lit(False)
        for source, flag in (("L", "_wl"), ("R", "_wr")):
            if not witness.needed(self.how, source):
                continue
            own = hot.where((F.col("source") == source) | both)
            rows = witness.add(left if source == "L" else right, own, self.keys, self.n, flag, self.mode, self.rotate, self.grid)
            left, right = (rows, right) if source == "L" else (left, rows)
        if self.placement == "exact":
            left, right = left.repartitionById(self.n, F.col("_p")), right.repartitionById(self.n, F.col("_p"))
        return witness.strip(self.join(left, right, [*self.keys, "_p"], self.hint)).drop("_p")

    def cold(self, hot: DataFrame) -> DataFrame:
        names = self.listed(hot)
        return self.plain(self.s.left.join(names, self.keys, "left_anti"), self.s.right.join(names, self.keys, "left_anti"))

    def of(self, df: DataFrame, hot: DataFrame) -> DataFrame:
        return df.join(self.listed(hot), self.keys, "left_semi").select(*df.columns)

    def hybrid(self, hot: DataFrame) -> DataFrame:
        """Cold keys pairwise, hot keys through the partitioner."""
        return self.cold(hot).unionByName(self.full(self.of(self.s.left, hot), self.of(self.s.right, hot), hot))

    def light(self, hot: DataFrame, source: str) -> bool:
        """Do the partners of the keys hot on one side fit a broadcast in bytes?"""
        other = self.s.right if source == "L" else self.s.left
        return fits_broadcast(other) or fits_broadcast(self.of(other, hot.where(F.col("source") == source)))

    def dealt_anew(self, rows: DataFrame) -> DataFrame:
        """Hot rows of variant b, moved only where they lie in too few places to share the work."""
        held = scan_partitions(rows) if self.spread == "auto" else None
        if self.spread == "never" or self.spread == "auto" and (held is None or held >= self.n):
            return rows
        target = F.pmod(F.xxhash64(*hashable(rows), F.lit(43)), F.lit(self.n)).cast("int")
        return rows.withColumn("_p", target).repartitionById(self.n, F.col("_p")).drop("_p")

    def broadcast(self, hot: DataFrame, rows: list | None, on_illegal: str) -> DataFrame:
        """Cold keys pairwise; partners of hot keys broadcast, where legal and few."""
        at = len(self.keys)
        partners = {x: None if rows is None else sum(r[at + 3] for r in rows if r[at] == x) for x in "LR"}
        have = {x: rows is None or any(r[at] == x for r in rows) for x in "LR"}
        legal, rest = [], []
        for x in "LR":
            if not have[x]:
                continue
            if not is_applicable("b", self.how, x):
                if on_illegal == "error":
                    raise ValueError(f"variant b cannot treat keys hot on side {x} in a {self.how} join")
                if on_illegal == "fallback_h":
                    rest.append(x)
            elif partners[x] is not None and partners[x] <= BROADCAST_ROWS and self.light(hot, x):
                legal.append(x)
            else:
                rest.append(x)
        treated = hot.where(F.col("source").isin(legal + rest)) if legal + rest else hot.limit(0)
        out = self.cold(treated)
        for x in legal:
            part = hot.where(F.col("source") == x)
            l, r = self.of(self.s.left, part), self.of(self.s.right, part)
            l, r = (self.dealt_anew(l), r) if x == "L" else (l, self.dealt_anew(r))
            l, r = (l, F.broadcast(r)) if x == "L" else (F.broadcast(l), r)
            out = out.unionByName(self.join(l, r, self.keys))
        if rest:
            part = hot.where(F.col("source").isin(rest))
            out = out.unionByName(self.full(self.of(self.s.left, part), self.of(self.s.right, part), part))
        return out


def broadcast_variant(left, right, on, how="inner", hot=None, n=None, **options) -> DataFrame:
    return skew_join(left, right, on, how, "b", hot, n=n, **options)


def full_variant(left, right, on, how="inner", hot=None, n=None, **options) -> DataFrame:
    return skew_join(left, right, on, how, "f", hot, n=n, **options)


def hybrid_variant(left, right, on, how="inner", hot=None, n=None, **options) -> DataFrame:
    return skew_join(left, right, on, how, "h", hot, n=n, **options)


def grid_variant(left, right, on, how="inner", hot=None, n=None, **options) -> DataFrame:
    return skew_join(left, right, on, how, "grid", hot, n=n, **options)
