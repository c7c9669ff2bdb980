"""The operator library: sources and sinks, parsers, filters, maps."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Commands that pipe_rows may run; empty unless the user names some.
ALLOWED_COMMANDS: set[str] = set()


def read_files(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, stream: bool = False, **options) -> DataFrame:
    reader = (spark.readStream if stream else spark.read).format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_files(df: DataFrame, path: str, fmt: str = "parquet", partition_by: Sequence[str] = ()) -> None:
    df.write.mode("overwrite").format(fmt).partitionBy(*partition_by).save(path)


def echo(df: DataFrame, n: int = 20) -> DataFrame:
    df.show(n, truncate=False)
    return df


def pipe_rows(df: DataFrame, command: str) -> DataFrame:
    """Each row's text through a command on the allowed list."""
    if command.split()[0] not in ALLOWED_COMMANDS:
        raise PermissionError(f"{command.split()[0]} is not allowed")
    return df.rdd.map(lambda r: str(r[0])).pipe(command).map(lambda x: (x,)).toDF(["line"])


def parse_csv(df: DataFrame, col: str, schema: str, sep: str = ",") -> DataFrame:
    return df.withColumn("__c", F.from_csv(col, schema, {"sep": sep})).select("*", "__c.*").drop("__c")


def parse_regex(df: DataFrame, col: str, pattern: str, names: Sequence[str]) -> DataFrame:
    return df.select("*", *[F.regexp_extract(col, pattern, i + 1).alias(n) for i, n in enumerate(names)])


def grep(df: DataFrame, col: str, pattern: str) -> DataFrame:
    return df.where(F.col(col).rlike(pattern))


def less_than(df: DataFrame, col: str, x) -> DataFrame:
    return df.where(F.col(col) < F.lit(x))


def greater_than(df: DataFrame, col: str, x) -> DataFrame:
    return df.where(F.col(col) > F.lit(x))


def equals(df: DataFrame, col: str, x) -> DataFrame:
    return df.where(F.col(col).eqNullSafe(F.lit(x)))


def between(df: DataFrame, col: str, a, b) -> DataFrame:
    return df.where(F.col(col).between(a, b))


def extend(df: DataFrame, **columns: Column) -> DataFrame:
    return df.withColumns({k: v if isinstance(v, Column) else F.lit(v) for k, v in columns.items()})


def project(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*cols)


def add_timestamp(df: DataFrame, name: str = "received") -> DataFrame:
    return df.withColumn(name, F.current_timestamp())


def store_frames(df: DataFrame, path: str, us: str = "us", node: str = "node") -> None:
    """Frames by node and hour."""
    out = df.withColumn("hour", (F.floor(F.col(us) / 3_600_000_000)).cast("bigint"))
    out.repartition(node, "hour").write.mode("overwrite").partitionBy(node, "hour").parquet(path)


def adhoc(spark: SparkSession, path: str, node, us_from: int, us_to: int) -> DataFrame:
    """A node's stored frames of a time span: only its partitions are read."""
    h = 3_600_000_000
    stored = spark.read.parquet(path)
    return stored.where((F.col("node") == node) & F.col("hour").between(us_from // h, (us_to - 1) // h) & (F.col("us") >= us_from) & (F.col("us") < us_to))


def adhoc_rescan(rows: DataFrame, node, us_from: int, us_to: int) -> DataFrame:
    """The same without a store: all rows are read again."""
    return rows.where((F.col("node") == node) & (F.col("us") >= us_from) & (F.col("us") < us_to))


def fill_gaps(cells: DataFrame, keys: Sequence[str], tick: str, value: str, step: int) -> DataFrame:
    """Resample: a row of zero for each missing tick between a key's first and last."""
    span = cells.groupBy(*keys).agg(F.min(tick).alias("__a"), F.max(tick).alias("__b"))
    every = span.select(*keys, F.explode(F.sequence("__a", "__b", F.lit(step).cast("bigint"))).alias(tick))
    return every.join(cells, [*keys, tick], "left").select(*keys, tick, F.coalesce(value, F.lit(0)).alias(value))


def salted_count(df: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Counts by a key that may be hot, in two steps."""
    first = df.groupBy(key, F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("__s")).agg(F.count(F.lit(1)).alias("n"))
    return first.groupBy(key).agg(F.sum("n").alias("n"))


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """The latest right value at or before each left row: one sort, no range join."""
    from pyspark.sql.window import Window

    a = left.select("*", F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    b = right.select(key, at, value, F.lit(0).alias("__side"))
    w = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__side = 1").drop("__side")
