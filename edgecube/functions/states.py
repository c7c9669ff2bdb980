"""Cell states: partial, merge, finish and retract expressions of each aggregate.

Every state is order-free: the same function folds rows into cells and cells into coarser cells, and any order of input gives
the same cells. An average holds (sum, count), never a quotient; money is held in whole cents.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Agg:
    """An aggregate of a cube: its kind, its name, and the input expression (SQL)."""

    kind: str
    name: str
    of: str = "1"
    options: dict = field(default_factory=dict, hash=False)

    #: Fixed table: state columns by kind.
    STATES = {
        "count": ("n",), "sum": ("sum",), "avg": ("sum", "n"), "min": ("min",), "max": ("max",), "var": ("n", "sum", "sq"),
        "ratio": ("ok", "n"), "sources": ("bits",), "blob": ("blob",), "kll": ("kll",), "hll": ("hll",), "topk": ("acc",),
    }
    RETRACTABLE = frozenset({"count", "sum", "avg", "var", "ratio"})
    NUMERIC = frozenset({"sum", "avg", "var", "kll"})

    def __post_init__(self):
        if self.kind not in self.STATES:
            raise ValueError(f"unknown aggregate {self.kind}; an aggregate must not depend on the order of its input")

    @property
    def retractable(self) -> bool:
        return self.kind in self.RETRACTABLE

    def columns(self) -> list[str]:
        s = self.STATES[self.kind]
        return [self.name] if len(s) == 1 else [f"{self.name}_{x}" for x in s]

    def partial(self) -> list[Column]:
        """Rows to states."""
        c, x = self.columns(), F.expr(self.of)
        match self.kind:
            case "count":
                return [F.count(x).alias(c[0])]
            case "sum":
                return [F.sum(x).alias(c[0])]
            case "avg":
                return [F.sum(x).alias(c[0]), F.count(x).alias(c[1])]
            case "min":
                return [F.min(x).alias(c[0])]
            case "max":
                return [F.max(x).alias(c[0])]
            case "var":
                return [F.count(x).alias(c[0]), F.sum(x).alias(c[1]), F.sum(x * x).alias(c[2])]
            case "ratio":
                return [F.sum(x.cast("bigint")).alias(c[0]), F.count(x).alias(c[1])]
            case "sources":
                return [F.bit_or(F.expr(f"CASE WHEN {self.of} IS NULL THEN NULL WHEN {self.of} BETWEEN 0 AND 63 THEN shiftleft(CAST(1 AS BIGINT), CAST({self.of} AS INT)) ELSE raise_error('a source set holds nodes 0 to 63') END")).alias(c[0])]
            case "blob":
                return [F.min_by(x, F.expr(self.options["order"])).alias(c[0])]
            case "kll":
                return [F.kll_sketch_agg_double(x.cast("double")).alias(c[0])]
            case "hll":
                return [F.hll_sketch_agg(x).alias(c[0])]
        return [F.expr(f"approx_top_k_accumulate({self.of})").alias(c[0])]

    def merge(self) -> list[Column]:
        """States to coarser states."""
        how = {
            "min": F.min, "max": F.max, "sources": F.bit_or, "kll": F.kll_merge_agg_double, "hll": F.hll_union_agg,
            "topk": lambda x: F.expr(f"approx_top_k_combine({x})"), "blob": F.min,
        }.get(self.kind, F.sum)
        return [how(x).alias(x) for x in self.columns()]

    def finish(self) -> Column:
        """States to the user's value."""
        c = [F.col(x) for x in self.columns()]
        match self.kind:
            case "avg" | "ratio":
                return F.try_divide(c[0].cast("double"), c[1].cast("double")).alias(self.name)
            case "var":
                n, s, q = (x.cast("double") for x in c)
                return F.try_divide(q - s * s / F.nullif(n, F.lit(0.0)), F.nullif(n, F.lit(0.0))).alias(self.name)
            case "kll":
                return F.kll_sketch_get_quantile_double(c[0], F.lit(float(self.options.get("p", 0.5)))).alias(self.name)
            case "hll":
                return F.hll_sketch_estimate(c[0]).alias(self.name)
            case "topk":
                return F.expr(f"approx_top_k_estimate({self.name}, {int(self.options.get('k', 10))})").alias(self.name)
        return c[0].alias(self.name)


def wire_bytes(schema: dict[str, str]) -> Column:
    """Bytes of a row on the wire: 8 for a long, double or timestamp, 4 for an int, 1 for a boolean, 4 + length for text."""
    fixed = {"bigint": 8, "double": 8, "timestamp": 8, "int": 4, "boolean": 1}
    total = sum(fixed[t] for t in schema.values() if t in fixed)
    out = F.lit(total).cast("bigint")
    for c, t in schema.items():
        if t in ("string", "binary"):
            out = out + 4 + F.octet_length(c)
        elif t == "array<float>":
            out = out + 4 + 4 * F.size(c)
        elif t not in fixed:
            raise ValueError(f"no wire size for {t}")
    return out.cast("bigint")
