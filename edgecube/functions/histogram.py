"""Nested histograms: the cuts of n buckets are among those of n + 1, so any two sizes can be merged.

The infinite list of cuts halves the domain again and again (van der Corput order); n buckets use the first n - 1.
Cell form is long: (keys, bucket, n), with the bucket's number counted among the sorted cuts.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Scheme:
    """Domain [lo, hi) of whole numbers."""

    lo: int
    hi: int

    def cuts(self, n: int) -> list[int]:
        out, i = [], 1
        while len(out) < n - 1:
            x, base, j = 0.0, 0.5, i
            while j:
                x += base * (j & 1)
                j >>= 1
                base /= 2
            out.append(self.lo + int((self.hi - self.lo) * x))
            i += 1
        return sorted(set(out))

    def bucket(self, x: str, n: int) -> Column:
        """Number of cuts at or below the value."""
        c = self.cuts(n)
        if not c:
            return F.lit(0)
        return sum((F.col(x) >= v).cast("int") for v in c[1:]) + (F.col(x) >= c[0]).cast("int") if len(c) < 64 else F.size(F.filter(F.array(*map(F.lit, c)), lambda v: v <= F.col(x)))

    def bucket_sql(self, x: str, n: int) -> str:
        return "(" + (" + ".join(f"CAST({x} >= {v} AS INT)" for v in self.cuts(n)) or "0") + ")"

    def build(self, df: DataFrame, keys: list[str], x: str, n: int) -> DataFrame:
        return df.groupBy(*keys, self.bucket(x, n).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))

    def shrink_map(self, n: int, m: int) -> list[int]:
        """New bucket of each old one, m <= n."""
        if m > n:
            raise ValueError("a histogram cannot grow")
        fine, coarse = self.cuts(n), self.cuts(m)
        if not set(coarse) <= set(fine):
            raise ValueError("cuts do not nest")
        return [sum(c <= low for c in coarse) for low in [self.lo - 1, *fine]]

    def shrink(self, h: DataFrame, keys: list[str], n: int, m: int) -> DataFrame:
        to = F.element_at(F.array(*map(F.lit, self.shrink_map(n, m))), F.col("bucket") + 1)
        return h.groupBy(*keys, to.alias("bucket")).agg(F.sum("n").alias("n"))

    def quantile(self, h: DataFrame, keys: list[str], n: int, p: float) -> DataFrame:
        """(keys, lo, hi): the true quantile lies in [lo, hi]."""
        from pyspark.sql.window import Window

        edge = [self.lo, *self.cuts(n), self.hi]
        w = Window.partitionBy(*keys).orderBy("bucket") if keys else Window.orderBy("bucket")
        whole = Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(1))
        run = h.withColumn("upto", F.sum("n").over(w)).withColumn("total", F.sum("n").over(whole))
        need = F.greatest(F.lit(1), F.ceil(F.col("total") * F.lit(p)))
        hit = run.where((F.col("upto") >= need) & (F.col("upto") - F.col("n") < need))
        edges = F.array(*map(F.lit, edge))
        return hit.select(*keys, F.element_at(edges, F.col("bucket") + 1).cast("bigint").alias("lo"), F.element_at(edges, F.col("bucket") + 2).cast("bigint").alias("hi"))
