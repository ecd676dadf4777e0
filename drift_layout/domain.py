"""Dimensions and how their columns become doubles."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import and_

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .geometry import Box

EXACT = 2**53
DAY = 86_400_000_000.0  # microseconds: dates and timestamps share a scale
_NUMBERS = {"tinyint", "smallint", "int", "bigint", "float", "double"}


def encoded(df: DataFrame, name: str) -> Column:
    """The column as a double with the same order; NaN becomes null, -0.0 becomes 0.0."""
    kind = dict(df.dtypes)[name]
    c = F.col(name)
    if kind in _NUMBERS or kind.startswith("decimal"):
        out = c.cast("double")
    elif kind == "timestamp":
        out = F.unix_micros(c).cast("double")
    elif kind == "timestamp_ntz":
        # wall-clock microseconds, whatever the session's time zone
        out = F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', `{name}`)").cast("double")
    elif kind == "date":
        out = F.unix_date(c).cast("double") * DAY
    else:
        raise TypeError(f"{name}: a column of type {kind} cannot be a dimension (strings: see Domain.dictionary)")
    return F.when(~F.isnan(out), out + F.lit(0.0))


@dataclass
class Domain:
    """Names of the dimensions and the closed range of each, in encoded values."""

    dims: list[str]
    lo: np.ndarray
    hi: np.ndarray
    kinds: list[str] | None = None  # column types, where known

    @property
    def length(self) -> np.ndarray:
        """Extent of each dimension; one where there is none, so that it can divide."""
        extent = self.hi - self.lo
        return np.where(extent > 0, extent, 1.0)

    @property
    def box(self) -> Box:
        return Box.closed(self.lo, self.hi)

    @classmethod
    def fit(cls, df: DataFrame, dims: list[str]) -> Domain:
        """From the whole table: extremes of a sample would leave rows outside the root."""
        return cls.counted(df, dims)[0]

    @classmethod
    def counted(cls, df: DataFrame, dims: list[str]) -> tuple[Domain, int, int]:
        """The domain, the rows of the table, and those without a null, in one pass."""
        coded = df.select(*[encoded(df, d).alias(f"d{i}") for i, d in enumerate(dims)])
        full = reduce(and_, [F.col(f"d{i}").isNotNull() for i in range(len(dims))])
        *row, rows, without = coded.agg(*[f(f"d{i}") for i in range(len(dims)) for f in (F.min, F.max)], F.count("*"), F.count_if(full)).first()
        return cls.of_ends(df, dims, row), rows, without

    @classmethod
    def of_ends(cls, df: DataFrame, dims: list[str], ends) -> Domain:
        """From the least and the greatest encoded value of each dimension; none at all (null or NaN) count as zero."""
        values = np.array([np.nan if v is None else v for v in np.ravel(ends)], float).reshape(-1, 2)
        values = np.where(np.isnan(values), 0.0, values)
        kinds = dict(df.dtypes)
        for d, (lo, hi) in zip(dims, values, strict=True):
            if kinds[d] == "bigint" and max(abs(lo), abs(hi)) >= EXACT:
                raise ValueError(f"{d}: values beyond 2^53 would lose their order")
        return cls(list(dims), values[:, 0], values[:, 1], [kinds[d] for d in dims])

    def encode(self, df: DataFrame) -> DataFrame:
        """Only the dimensions, as doubles under their own names."""
        return df.select(*[encoded(df, d).alias(d) for d in self.dims])

    def normalise(self, x: np.ndarray) -> np.ndarray:
        return (np.asarray(x, float) - self.lo) / self.length

    def denormalise(self, x: np.ndarray) -> np.ndarray:
        return np.asarray(x, float) * self.length + self.lo

    @staticmethod
    def dictionary(df: DataFrame, name: str, limit: int = 1000) -> dict[str, int]:
        """Ranks of a low-cardinality string column, in sorted order."""
        values = [r[0] for r in df.select(name).where(F.col(name).isNotNull()).distinct().limit(limit + 1).collect()]
        if len(values) > limit:
            raise ValueError(f"{name} has more than {limit} distinct values")
        return {v: i for i, v in enumerate(sorted(values))}
