"""Data cubes: cells keyed by dimensions, holding mergeable states.

A cube is a specification and a DataFrame of cells. Inserting rows and rolling cells up use the same fold, so a roll-up of fine
cells equals an insert at the coarse key. Only cells are shuffled: the partial aggregate runs where the rows are.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from edgecube.functions.hierarchy import bucket
from edgecube.functions.states import Agg


@dataclass(frozen=True)
class Dim:
    """A dimension: its name and the field (SQL) it is bound to."""

    name: str
    of: str
    type: str = "string"


@dataclass(frozen=True)
class CubeSpec:
    name: str
    dims: tuple[Dim, ...]
    aggs: tuple[Agg, ...]
    time: str | None = None

    @property
    def keys(self) -> list[str]:
        return [d.name for d in self.dims]

    def states(self) -> list[str]:
        return [c for a in self.aggs for c in a.columns()]

    def schema(self, df: DataFrame) -> T.StructType:
        return Cube.insert(self, df).cells.schema


@dataclass(frozen=True)
class Cube:
    spec: CubeSpec
    cells: DataFrame

    @classmethod
    def insert(cls, spec: CubeSpec, df: DataFrame) -> Cube:
        """Rows to cells: one shuffle of at most a cell for each key and partition."""
        keys = [F.expr(d.of).alias(d.name) for d in spec.dims]
        return cls(spec, df.groupBy(*keys).agg(*[c for a in spec.aggs for c in a.partial()]))

    @classmethod
    def insert_many(cls, spec: CubeSpec, dfs: Sequence[DataFrame]) -> Cube:
        """Many sources into one cube."""
        return cls.insert(spec, reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), dfs))

    @classmethod
    def join_streams(cls, keys: list[str], streams: dict[str, tuple[DataFrame, list[Agg]]], how: str = "full") -> DataFrame:
        """Any number of streams that fill different aggregates of the same key: one shuffle, not one for each join.

        ``how='inner'`` keeps keys that every stream has.
        """
        parts, aggs, present = [], [], []
        for name, (df, own) in streams.items():
            cells = df.groupBy(*keys).agg(*[c for a in own for c in a.partial()])
            parts.append(cells.withColumn(f"__has_{name}", F.lit(1)))
            aggs += own
            present.append(f"__has_{name}")
        both = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
        out = both.groupBy(*keys).agg(*[c for a in aggs for c in a.merge()], *[F.max(p).alias(p) for p in present])
        if how == "inner":
            out = out.where(reduce(lambda a, b: a & b, [F.col(p).isNotNull() for p in present]))
        return out.drop(*present)

    def merge(self, other: Cube) -> Cube:
        """Fold another cube's cells in."""
        both = self.cells.unionByName(other.cells)
        return Cube(self.spec, both.groupBy(*self.spec.keys).agg(*[c for a in self.spec.aggs for c in a.merge()]))

    def rollup(self, keep: Sequence[str] | None = None, levels: dict[str, Column] | None = None) -> Cube:
        """Drop dimensions not kept; replace kept ones by the coarser expressions in ``levels``."""
        keep = self.spec.keys if keep is None else list(keep)
        if missing := set(keep) - set(self.spec.keys):
            raise ValueError(f"no such dimension: {sorted(missing)}")
        levels = levels or {}
        keys = [levels[k].alias(k) if k in levels else F.col(k) for k in keep]
        cells = self.cells.groupBy(*keys).agg(*[c for a in self.spec.aggs for c in a.merge()])
        spec = CubeSpec(self.spec.name, tuple(d for d in self.spec.dims if d.name in keep), self.spec.aggs, self.spec.time if self.spec.time in keep else None)
        return Cube(spec, cells)

    def slice(self, where: Column | str | None = None, time: tuple[int, int] | None = None, order_by: Sequence[Column] = (), limit: int | None = None) -> DataFrame:
        """Cells by predicates on the key, ordered where asked."""
        out = self.cells
        if time is not None:
            out = out.where((F.col(self.spec.time) >= time[0]) & (F.col(self.spec.time) < time[1]))
        if where is not None:
            out = out.where(where)
        if order_by:
            out = out.orderBy(*order_by)
        return out.limit(limit) if limit is not None else out

    def tumble(self, step_us: int, keep: Sequence[str] | None = None) -> Cube:
        """Disjoint windows of ``step_us``."""
        keep = self.spec.keys if keep is None else list(keep)
        return self.rollup(keep, {self.spec.time: bucket(self.spec.time, step_us)})

    def slide(self, length_us: int, step_us: int, keep: Sequence[str] | None = None) -> Cube:
        """Overlapping windows that start every ``step_us``: each cell is dealt to length / step windows, cells not rows."""
        if length_us % step_us:
            raise ValueError("the length is a multiple of the step")
        keep = self.spec.keys if keep is None else list(keep)
        last = bucket(self.spec.time, step_us)
        starts = F.sequence(last - (length_us - step_us), last, F.lit(step_us).cast("bigint"))
        dealt = self.cells.withColumn(self.spec.time, F.explode(starts))
        return Cube(self.spec, dealt).rollup(keep)

    def finish(self) -> DataFrame:
        """States to values."""
        return self.cells.select(*self.spec.keys, *[a.finish() for a in self.spec.aggs])

    def write(self, path: str, part_us: int = 86_400_000_000) -> None:
        """Store the cells partitioned by time, sorted by key inside files."""
        out = self.cells.withColumn("part", bucket(self.spec.time, part_us))
        out.repartition("part").sortWithinPartitions(*self.spec.keys).write.mode("overwrite").partitionBy("part").parquet(path)

    def upsert(self, spark: SparkSession, path: str, part_us: int = 86_400_000_000) -> None:
        """Fold the cells into a stored cube: only the time partitions they touch are read and written again."""
        new = self.cells.withColumn("part", bucket(self.spec.time, part_us))
        touched = [r["part"] for r in new.select("part").distinct().collect()]  # one number for each touched partition
        old = spark.read.parquet(path).where(F.col("part").isin(touched)) if touched else spark.read.parquet(path).limit(0)
        both = new.unionByName(old.select(*new.columns)).groupBy("part", *self.spec.keys).agg(*[c for a in self.spec.aggs for c in a.merge()])
        tmp = f"{path}.next"
        both.write.mode("overwrite").partitionBy("part").parquet(tmp)  # a table cannot be read and overwritten in one plan
        done = spark.read.parquet(tmp)
        done.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("part").parquet(path)


def tree_aggregate(cube: Cube, tiers: Sequence[Sequence[str]], bytes_of: Column) -> list[tuple[str, Cube, DataFrame]]:
    """Merge tier by tier: for each tier its cube and the rows and bytes that leave it."""
    out, now = [], cube
    for keep in tiers:
        now = now.rollup(keep)
        sent = now.cells.agg(F.count(F.lit(1)).alias("rows_sent"), F.coalesce(F.sum(bytes_of), F.lit(0)).alias("bytes_sent"))
        out.append(("/".join(keep), now, sent))
    return out
