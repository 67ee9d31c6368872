"""Matching rows of Arrow tables by equality of several columns, the table of one side built once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc

#: Most matches that are made at once: a hot key's product comes in pieces.
PAIRS = 1 << 20


def _plain(c: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(values, which are not null) of a column, as an array that pandas hashes without loss."""
    c = c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
    ok = pc.is_valid(c).to_numpy(zero_copy_only=False)
    if pa.types.is_timestamp(c.type) or pa.types.is_date64(c.type):
        c = c.cast(pa.int64())
    elif pa.types.is_date32(c.type):
        c = c.cast(pa.int32())
    if pa.types.is_integer(c.type) or pa.types.is_floating(c.type):
        return pc.fill_null(c, 0).to_numpy(zero_copy_only=False), ok
    return c.to_numpy(zero_copy_only=False), ok


class KeyIndex:
    """Rows of a table by key. Null keys match nothing; NaN matches NaN."""

    def __init__(self, columns: list):
        self.levels: list[tuple[pd.Index, pd.Index | None]] = []
        code, valid = None, None
        for c in columns:
            values, ok = _plain(c)
            own = pd.Index(pd.unique(values[ok]))
            mine = own.get_indexer(values)
            valid = ok if valid is None else valid & ok
            if code is None:
                code, both = mine.astype(np.int64), None
            else:
                code = code * max(len(own), 1) + mine
                both = pd.Index(pd.unique(code[valid]))
                code = both.get_indexer(code).astype(np.int64)
            code[~valid] = -1
            self.levels.append((own, both))
        self.order = np.argsort(code, kind="stable")
        self.order = self.order[np.searchsorted(code[self.order], 0) :]
        groups = int(code.max()) + 1 if len(code) else 0
        self.count = np.bincount(code[self.order], minlength=groups) if groups else np.zeros(0, np.int64)
        self.start = np.concatenate([[0], np.cumsum(self.count)[:-1]]).astype(np.int64) if groups else np.zeros(0, np.int64)

    def groups(self, columns: list) -> np.ndarray:
        """The group of equal keys of each row, -1 where there is none."""
        code = None
        for c, (own, both) in zip(columns, self.levels):
            values, ok = _plain(c)
            mine = own.get_indexer(values) if len(own) else np.full(len(values), -1)
            mine = np.where(ok, mine, -1)
            if code is None:
                code = mine.astype(np.int64)
                continue
            lost = (code < 0) | (mine < 0)
            code = code * max(len(own), 1) + mine
            code = both.get_indexer(code).astype(np.int64) if len(both) else np.full(len(code), -1, np.int64)
            code[lost] = -1
        return code

    def pairs(self, groups: np.ndarray, most: int = PAIRS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(rows asked, rows held) of all matches, at most ``most`` at a time."""
        rows = np.flatnonzero(groups >= 0)
        n = self.count[groups[rows]] if len(rows) else np.zeros(0, np.int64)
        ends = np.cumsum(n)
        total = int(ends[-1]) if len(ends) else 0
        for lo in range(0, total, most):
            hi = min(total, lo + most)
            a, b = np.searchsorted(ends, lo, side="right"), np.searchsorted(ends, hi, side="left")
            first = ends[a : b + 1] - n[a : b + 1]  # the number of each row's first match
            take = np.minimum(ends[a : b + 1], hi) - np.maximum(first, lo)
            which = np.repeat(rows[a : b + 1], take)
            at = np.arange(lo, hi) - np.repeat(first, take)
            yield which, self.order[self.start[groups[which]] + at]
