"""Fact tables: dimensions, measure, dictionary codes.

A dimension's values become dense codes 1..n in sort order (null, if it occurs, is a value and comes first); 0 stands for
"all". Codes of an ordinal dimension are positions, so the predecessor of code c is c - 1.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubefind.sources.io import stored

AGGREGATES = ("sum", "count", "avg", "max", "min")
#: A domain table up to this many values is broadcast to code the facts; a larger one is joined by shuffle.
BROADCAST_DOMAIN = 200_000
#: A domain up to this many values is numbered in one task.
ONE_TASK = 1_000_000


@dataclass(frozen=True)
class Dim:
    """A named dimension: expr is any Column or SQL expression over the facts."""

    name: str
    expr: Column | str | None = None
    ordinal: bool = False

    def column(self) -> Column:
        e = self.name if self.expr is None else self.expr
        return (F.expr(e) if isinstance(e, str) else e).alias(self.name)


@dataclass(frozen=True)
class Measure:
    """The level-1 aggregate of an expression (which may be a weighted sum of columns, as in '0.7*a + 0.3*b').

    weight_by: what a peer set's share of the total is measured on: 'sum' of the expression (default for sum), 'count' of
    rows (default for count), or 'abs' sums, for measures that can be negative."""

    expr: Column | str = "1"
    agg: str = "sum"
    weight_by: str | None = None

    def __post_init__(self):
        if self.agg not in AGGREGATES:
            raise ValueError(f"unknown aggregate {self.agg}")
        if self.weight not in ("sum", "count", "abs"):
            raise ValueError(f"unknown weight {self.weight}")

    @property
    def weight(self) -> str:
        return self.weight_by or ("count" if self.agg == "count" else "sum")

    def column(self) -> Column:
        e = F.expr(self.expr) if isinstance(self.expr, str) else self.expr
        return e.cast(T.DecimalType(18, 2)).alias("_x")


@dataclass
class Dataset:
    facts: DataFrame
    dims: list[Dim]
    measure: Measure = field(default_factory=Measure)

    def __post_init__(self):
        names = [d.name for d in self.dims]
        if len(set(names)) != len(names):
            raise ValueError("dimension names must differ")
        if any(n.startswith("_") for n in names):
            raise ValueError("names with a leading underscore are reserved")

    @staticmethod
    def infer(facts: DataFrame, measure: Measure, max_domain: int = 1000, rows: int | None = None) -> Dataset:
        """Proposes every column with 2 to max_domain values (approximately counted) as a dimension; numbers, dates and
        timestamps as ordinal ones."""
        scalar = [f for f in facts.schema if isinstance(f.dataType, (T.StringType, T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType))]
        counts = facts.agg(*(F.approx_count_distinct(f.name).alias(f.name) for f in scalar)).first().asDict()
        ordered = (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType)
        dims = [Dim(f.name, F.col(f.name), isinstance(f.dataType, ordered)) for f in scalar if 1 < counts[f.name] <= max_domain]
        return Dataset(facts, dims, measure)

    def restrict(self, only: dict[str, object]) -> Dataset:
        """Facts whose dimensions have the given values."""
        facts = self.facts
        by_name = {d.name: d for d in self.dims}
        for name, value in only.items():
            facts = facts.where(by_name[name].column().eqNullSafe(F.lit(value)))
        return Dataset(facts, self.dims, self.measure)


#: Distributive partials of the finest grouping: sum, count, max, min of the measure and the sum of its sizes.
PARTIALS = ("_s", "_n", "_hi", "_lo", "_a")


def partials() -> list[Column]:
    return [F.sum("_x").alias("_s"), F.count("*").alias("_n"), F.max("_x").alias("_hi"), F.min("_x").alias("_lo"), F.sum(F.abs("_x")).alias("_a")]


def merged() -> list[Column]:
    big = T.DecimalType(38, 2)
    return [F.sum("_s").cast(big).alias("_s"), F.sum("_n").alias("_n"), F.max("_hi").alias("_hi"), F.min("_lo").alias("_lo"), F.sum("_a").cast(big).alias("_a")]


@dataclass
class Encoded:
    """base: c1..cd and partials, one row per occurring combination; domains: one table (code, value) a dimension."""

    base: DataFrame
    dims: list[Dim]
    sizes: list[int]
    domains: list[DataFrame]
    measure: Measure
    raw: DataFrame | None = None

    def release(self) -> None:
        for frame in [self.base, *self.domains, *([self.raw] if self.raw is not None else [])]:
            frame.unpersist()

    @property
    def codes(self) -> list[str]:
        return [f"c{i + 1}" for i in range(len(self.dims))]

    def value_of(self) -> Column:
        """The level-1 value from merged partials."""
        return {
            "sum": F.col("_s").cast("double"),
            "count": F.col("_n").cast("double"),
            "avg": F.col("_s").cast("double") / F.col("_n"),
            "max": F.col("_hi").cast("double"),
            "min": F.col("_lo").cast("double"),
        }[self.measure.agg]

    def weight_of(self) -> Column:
        return {"sum": F.col("_s"), "count": F.col("_n").cast(T.DecimalType(38, 2)), "abs": F.col("_a")}[self.measure.weight]


def base_cuboid(ds: Dataset) -> DataFrame:
    """Raw facts to one row per combination of dimension values: the only step that reads all facts."""
    picked = ds.facts.select(*(d.column() for d in ds.dims), ds.measure.column())
    return picked.groupBy(*(d.name for d in ds.dims)).agg(*partials())


def encode(ds: Dataset, keep_single: bool = False) -> Encoded:
    return encode_base(base_cuboid(ds), ds.dims, ds.measure, keep_single)


def domain_of(base: DataFrame, raw: str, size: int) -> DataFrame:
    """code, value: the column's values numbered from 1 in order, null first. A domain of more than ONE_TASK values is dealt by
    ranges, numbered in each, and shifted by the number of values in the ranges before."""
    values = base.select(F.col(raw).alias("value")).distinct()
    order = F.col("value").asc_nulls_first()
    if size <= ONE_TASK:
        return values.select(F.row_number().over(W.orderBy(order)).cast("int").alias("code"), "value")
    parts = int(base.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = stored(values.repartitionByRange(parts, order).withColumn("part", F.spark_partition_id()), "domain")
    before = F.coalesce(F.sum("n").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    shifts = ranged.groupBy("part").agg(F.count("*").alias("n")).select("part", before.alias("shift"))  # a row a range
    local = F.row_number().over(W.partitionBy("part").orderBy(order))
    return ranged.withColumn("local", local).join(F.broadcast(shifts), "part").select((F.col("local") + F.col("shift")).cast("int").alias("code"), "value")


def encode_base(base: DataFrame, dims: list[Dim], measure: Measure, keep_single: bool = False) -> Encoded:
    base = base.select(*(F.col(d.name).alias(f"_d{i}") for i, d in enumerate(dims)), *PARTIALS)  # any names are fine
    base = base.persist(StorageLevel.MEMORY_AND_DISK)
    counts = base.agg(*(F.count_distinct(F.struct(F.col(f"_d{i}"))).alias(f"n{i}") for i, d in enumerate(dims))).first()
    kept = [(d, counts[i], f"_d{i}") for i, d in enumerate(dims) if counts[i] > 1 or keep_single]
    domains = []
    coded = base
    for i, (_, size, raw) in enumerate(kept):
        domain = domain_of(base, raw, size).persist(StorageLevel.MEMORY_AND_DISK)
        domains.append(domain)
        side = domain.select(F.col("code").alias(f"c{i + 1}"), F.col("value").alias(f"_v{i}"))
        side = F.broadcast(side) if size <= BROADCAST_DOMAIN else side
        coded = coded.join(side, coded[raw].eqNullSafe(side[f"_v{i}"])).drop(f"_v{i}")
    names = [f"c{i + 1}" for i in range(len(kept))]
    coded = coded.groupBy(*names).agg(*merged()) if len(kept) < len(dims) else coded.select(*names, *PARTIALS)
    coded = coded.persist(StorageLevel.MEMORY_AND_DISK)
    return Encoded(coded, [d for d, _, _ in kept], [n for _, n, _ in kept], domains, measure, base)
