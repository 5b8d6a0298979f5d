"""Boxes from other shapes, and checks on the way in."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxcrack.sources.datasets import AXES


@dataclass(frozen=True)
class BoxSpec:
    """How a table holds boxes: id columns (several are hashed to one number), lower and upper bounds, an axis each.

    Bounds may be numbers or timestamps (microseconds); points have the same columns for both.
    """

    ids: tuple[str, ...]
    lo: tuple[str, ...]
    hi: tuple[str, ...]

    @property
    def d(self) -> int:
        return len(self.lo)

    def columns(self, df: DataFrame) -> list[Column]:
        if not self.ids or len(self.lo) != len(self.hi) or not 0 < self.d <= len(AXES):
            raise ValueError(f"a box has an id and the same number of lower and upper bounds, 1 to {len(AXES)}")
        kinds = dict(df.dtypes)
        missing = [c for c in (*self.ids, *self.lo, *self.hi) if c not in kinds]
        if missing:
            raise ValueError(f"no such columns: {', '.join(missing)}")
        number = lambda c: (F.unix_micros(c) if kinds[c].startswith("timestamp") else F.col(c)).cast("double")
        oid = F.col(self.ids[0]).cast("long") if len(self.ids) == 1 else F.xxhash64(*self.ids)
        return [oid.alias("oid"), *[number(c).alias(f"{a}{e}") for a, *b in zip(AXES, self.lo, self.hi, strict=False) for e, c in enumerate(b)]]


def boxes(df: DataFrame, spec: BoxSpec) -> tuple[DataFrame, DataFrame]:
    """Boxes of any table, and the quarantine of rows whose bounds are missing or out of order."""
    return checked(df.select(*spec.columns(df)), spec.d)


def read(spark: SparkSession, path: str, kind: str, schema: str, spec: BoxSpec, **options) -> tuple[DataFrame, DataFrame]:
    """Boxes and quarantine of files (csv, json, orc, parquet) with a stated schema; values that do not parse are quarantined."""
    return boxes(spark.read.format(kind).schema(schema).options(**options).load(path), spec)


def from_corners(df: DataFrame, oid: str, a: list[str], b: list[str]) -> DataFrame:
    """Two opposite corners in any order, such as both ends of a trip."""
    sides = []
    for c, p, q in zip(AXES, a, b, strict=False):
        sides += [F.least(p, q).cast("double").alias(f"{c}0"), F.greatest(p, q).cast("double").alias(f"{c}1")]
    return df.select(F.col(oid).alias("oid"), *sides)


def from_center(df: DataFrame, oid: str, centre: list[str], size: list[str]) -> DataFrame:
    sides = []
    for c, m, s in zip(AXES, centre, size, strict=False):
        sides += [(F.col(m) - F.col(s) / 2).cast("double").alias(f"{c}0"), (F.col(m) + F.col(s) / 2).cast("double").alias(f"{c}1")]
    return df.select(F.col(oid).alias("oid"), *sides)


def from_vertices(df: DataFrame, oid: str, vertices: str, d: int) -> DataFrame:
    """The box around an array of vertices, each an array of d numbers."""
    def axis(i: int) -> Column:
        return F.transform(vertices, lambda v: F.get(v, F.lit(i)))

    sides = [f(axis(i)).cast("double").alias(f"{c}{e}") for i, c in enumerate(AXES[:d]) for e, f in ((0, F.array_min), (1, F.array_max))]
    return df.select(F.col(oid).alias("oid"), *sides)


def points(df: DataFrame, oid: str, at: list[str]) -> DataFrame:
    return from_corners(df, oid, at, at)


def valid(d: int) -> Column:
    """All bounds known and in order."""
    ok = F.lit(True)
    for c in AXES[:d]:
        ok = ok & F.col(f"{c}0").isNotNull() & F.col(f"{c}1").isNotNull() & ~F.isnan(f"{c}0") & ~F.isnan(f"{c}1") & (F.col(f"{c}0") <= F.col(f"{c}1"))
    return ok


def checked(boxes: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """Boxes that are well formed, and the quarantine of the others."""
    good = F.coalesce(valid(d), F.lit(False))
    return boxes.where(good), boxes.where(~good)
