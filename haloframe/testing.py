"""Equality of two arrays, cell by cell, on the cluster: for tests and as a measure."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def mismatches(got: DataFrame, want: DataFrame, dims: tuple[str, ...], attr: str = "value", tolerance: float = 0.0) -> DataFrame:
    """Cells that differ: ``dims``, n_got, n_want (rows at the cell), got and want (least value there, null if none).

    A cell differs if its number of rows differs, or a value is missing on one side alone, or the values lie more than
    ``tolerance`` (relative to the larger, from 1 on) apart. Two missing values and two NaN agree. Cells are met by one
    aggregation over both sides, so that repeated cells do not multiply.
    """
    sides = [df.select(*dims, F.col(attr).cast("double").alias("v"), F.lit(k).alias("side")) for k, df in enumerate((got, want))]
    at = [F.col("side") == k for k in (0, 1)]
    cells = sides[0].unionByName(sides[1]).groupBy(*dims).agg(
        *[F.count_if(c).alias(f"n_{n}") for c, n in zip(at, ("got", "want"))],
        *[f(F.when(c, F.col("v"))).alias(f"{b}{n}") for c, n in zip(at, ("got", "want")) for f, b in ((F.min, ""), (F.max, "max_"))],
    )

    def apart(a: str, b: str):
        x, y = F.col(a), F.col(b)
        size = F.greatest(F.abs(x), F.abs(y), F.lit(1.0))
        return F.when(x.isNull() | y.isNull() | F.isnan(x) | F.isnan(y), ~x.eqNullSafe(y)).otherwise((x != y) & (F.abs(x - y) > tolerance * size))

    differs = (F.col("n_got") != F.col("n_want")) | apart("got", "want") | apart("max_got", "max_want")
    return cells.where(differs).select(*dims, "n_got", "n_want", "got", "want")


def assert_same_cells(got: DataFrame, want: DataFrame, dims: tuple[str, ...], attr: str = "value", tolerance: float = 0.0, show: int = 5) -> None:
    """Fails with up to ``show`` of the cells that differ."""
    bad = mismatches(got, want, dims, attr, tolerance).limit(show).collect()
    if bad:
        raise AssertionError("cells differ: " + "; ".join(str(r.asDict()) for r in bad))
