"""Point sets: rows with a key and d double coordinates, normalised once by constants that stay with the set."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def as_double(df: DataFrame, column: str) -> Column:
    """A numeric column as double; a time as microseconds since 1970 (UTC session) as double."""
    kind = df.schema[column].dataType
    if isinstance(kind, T.TimestampNTZType | T.TimestampType | T.DateType):
        return F.unix_micros(F.col(column).cast("timestamp")).cast("double")
    if not isinstance(kind, T.NumericType):
        raise TypeError(f"{column} is {kind.simpleString()}: coordinates are numbers or times")
    return F.col(column).cast("double")


@dataclass
class PointSet:
    """df has `dims` (double), `key` where one was given, and the carried columns; lo and hi are the box of the kept rows, n their number."""

    df: DataFrame
    dims: list[str]
    key: str | None
    n: int
    lo: list[float]
    hi: list[float]
    shift: list[float] = field(default_factory=list)
    scale: list[float] = field(default_factory=list)

    @property
    def d(self) -> int:
        return len(self.dims)

    @classmethod
    def from_df(cls, df: DataFrame, dims: Sequence[str | Column], key: str | None = None, normalize: bool = True, null_policy: str = "error", carry: Sequence[str] = ()) -> "PointSet":
        """One scan for count, minima and maxima. null_policy: "error" rejects rows with a null or NaN coordinate, "drop" leaves them out."""
        if null_policy not in ("error", "drop"):
            raise ValueError("null_policy is error or drop")
        names = [f"c{i}" for i in range(len(dims))]
        raw = df.select(*([F.col(key).alias("key")] if key else []), *[(as_double(df, x) if isinstance(x, str) else x.cast("double")).alias(n) for x, n in zip(dims, names, strict=True)], *carry)
        whole = reduce(lambda a, b: a & b, [F.col(c).isNotNull() & ~F.isnan(c) for c in names])
        kept = raw.filter(whole)
        row = raw.agg(F.count("*").alias("rows"), F.count_if(whole).alias("n"), *[f(F.when(whole, F.col(c))).alias(f"{t}{c}") for c in names for f, t in ((F.min, "lo"), (F.max, "hi"))]).first()
        if row["rows"] != row["n"] and null_policy == "error":
            raise ValueError(f"{row['rows'] - row['n']} rows have a null or NaN coordinate")
        if not row["n"]:
            raise ValueError("no points")
        lo, hi = [row[f"lo{c}"] for c in names], [row[f"hi{c}"] for c in names]
        if not normalize:
            return cls(kept, names, "key" if key else None, row["n"], lo, hi, [0.0] * len(names), [1.0] * len(names))
        unit = [((F.col(c) - F.lit(a)) / F.lit(b - a) if b > a else F.lit(0.0)).alias(c) for c, a, b in zip(names, lo, hi, strict=True)]
        others = [c for c in kept.columns if c not in names]
        return cls(kept.select(*others[: 1 if key else 0], *unit, *others[1 if key else 0 :]), names, "key" if key else None, row["n"], [0.0] * len(names), [1.0 if b > a else 0.0 for a, b in zip(lo, hi, strict=True)], lo, [b - a for a, b in zip(lo, hi, strict=True)])

    def where(self, condition: Column | str) -> "PointSet":
        """The points that meet a condition, in the coordinates of the whole set."""
        kept = self.df.filter(condition)
        row = kept.agg(F.count("*").alias("n"), *[f(c).alias(f"{t}{c}") for c in self.dims for f, t in ((F.min, "lo"), (F.max, "hi"))]).first()
        if not row["n"]:
            raise ValueError("no points")
        return PointSet(kept, self.dims, self.key, row["n"], [row[f"lo{c}"] for c in self.dims], [row[f"hi{c}"] for c in self.dims], self.shift, self.scale)
