"""Join keys as column pairs, and one internal naming that no input column can clash with."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.types import DataType, DoubleType, FloatType, MapType, NullType

On = "list[str | tuple[str, str]] | str"
RESERVED = ("_p", "_w", "_wl", "_wr", "_cls")
OUTER = {"left": {"L"}, "right": {"R"}, "full": {"L", "R"}, "inner": set()}
ALIASES = {
    "inner": "inner", "left": "left", "leftouter": "left", "left_outer": "left", "right": "right", "rightouter": "right",
    "right_outer": "right", "full": "full", "outer": "full", "fullouter": "full", "full_outer": "full", "semi": "left_semi",
    "leftsemi": "left_semi", "left_semi": "left_semi", "anti": "left_anti", "leftanti": "left_anti", "left_anti": "left_anti",
    "right_semi": "right_semi", "rightsemi": "right_semi", "right_anti": "right_anti", "rightanti": "right_anti",
    "cross": "cross", "natural": "inner", "natural_inner": "inner", "natural_left": "left", "natural_right": "right", "natural_full": "full",
}


def kind_of(how: str) -> str:
    try:
        return ALIASES[how.lower()]
    except KeyError:
        raise ValueError(f"unknown join type {how!r}") from None


def key_pairs(on) -> list[tuple[str, str]]:
    on = [on] if isinstance(on, (str, tuple)) else list(on)
    if not on:
        raise ValueError("an equality join needs a key")
    return [(k, k) if isinstance(k, str) else (k[0], k[1]) for k in on]


def join_keys(left: DataFrame, right: DataFrame, on, how: str):
    """``on``, or the columns that both sides have where the join is a natural one."""
    if on is not None:
        return on
    if not how.lower().startswith("natural"):
        raise ValueError(f"a {how} join needs a key")
    return [c for c in left.columns if c in set(right.columns)]


def common_type(a: DataFrame, x: str, b: DataFrame, y: str) -> DataType:
    kind = a.select(F.col(x).alias("k")).union(b.select(F.col(y).alias("k"))).schema[0].dataType
    if isinstance(kind, MapType):
        raise TypeError(f"map columns cannot be join keys: {x}")
    return kind


def normal(c: Column, kind: DataType) -> Column:
    """Equal keys get equal bits: one type, and no negative zero."""
    c = c.cast(kind)
    return c + F.lit(0.0).cast(kind) if isinstance(kind, (FloatType, DoubleType)) else c


def present(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows without a null key. (``dropna`` would also drop NaN, which matches itself.)"""
    for k in keys:
        df = df.where(F.col(k).isNotNull())
    return df


@dataclass
class Sides:
    """Both inputs under internal names: keys k0.., columns l0.. and r0..."""

    left: DataFrame
    right: DataFrame
    pairs: list[tuple[str, str]]
    left_names: list[str]
    right_names: list[str]

    @classmethod
    def of(cls, left: DataFrame, right: DataFrame, on) -> "Sides":
        pairs = key_pairs(on)
        kinds = [common_type(left, x, right, y) for x, y in pairs]
        quote = lambda c: F.col(f"`{c}`")
        keys = lambda i: [normal(quote(p[i]), t).alias(f"k{j}") for j, (p, t) in enumerate(zip(pairs, kinds))]
        return cls(
            left.select(*keys(0), *(quote(c).alias(f"l{i}") for i, c in enumerate(left.columns))),
            right.select(*keys(1), *(quote(c).alias(f"r{i}") for i, c in enumerate(right.columns))),
            pairs, list(left.columns), list(right.columns),
        )

    @property
    def keys(self) -> list[str]:
        return [f"k{i}" for i in range(len(self.pairs))]

    def output(self, joined: DataFrame, how: str) -> DataFrame:
        """The columns that ``left.join(right, on, how)`` has, in its order."""
        one_side = {"left_semi": "l", "left_anti": "l", "right_semi": "r", "right_anti": "r"}.get(how)
        if one_side:
            names = self.left_names if one_side == "l" else self.right_names
            using = [x for x, y in self.pairs if x == y] if all(x == y for x, y in self.pairs) else []
            place = {c: i for i, c in enumerate(names)}
            names = [*using, *(c for c in names if c not in using)]
            return joined.select(*(F.col(f"{one_side}{place[c]}").alias(c) for c in names))
        using = [x for x, y in self.pairs if x == y]
        if len(using) < len(self.pairs):
            using = []
        at = {c: i for i, c in enumerate(self.left_names)}, {c: i for i, c in enumerate(self.right_names)}
        pick = {
            "inner": lambda c: F.col(f"l{at[0][c]}"), "left": lambda c: F.col(f"l{at[0][c]}"), "right": lambda c: F.col(f"r{at[1][c]}"),
            "full": lambda c: F.coalesce(F.col(f"l{at[0][c]}"), F.col(f"r{at[1][c]}")),
        }[how]
        return joined.select(
            *(pick(c).alias(c) for c in using),
            *(F.col(f"l{i}").alias(c) for i, c in enumerate(self.left_names) if c not in using),
            *(F.col(f"r{i}").alias(c) for i, c in enumerate(self.right_names) if c not in using),
        )


def hashable(df: DataFrame) -> list[str]:
    """Columns that can feed a row hash: maps cannot."""
    has_map = lambda t: isinstance(t, (MapType, NullType)) or any(
        has_map(x) for x in ([f.dataType for f in t.fields] if hasattr(t, "fields") else [t.elementType] if hasattr(t, "elementType") else [])
    )
    return [f.name for f in df.schema if not has_map(f.dataType)]
