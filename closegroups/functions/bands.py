"""Range joins by buckets, and as-of joins by one ordered pass."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.functions.geometry import cell_of, distance
from closegroups.sources.views import axes_of


def pairs_within(left: DataFrame, right: DataFrame, radius: int, metric: str = "l2") -> DataFrame:
    """(a, b, d) of tuples within a radius: an equi-join on grid cells, the left side in its neighbours' too."""
    axes = axes_of(left)
    grid = axes[:2]
    a = left.select(F.col("obj_id").alias("a"), *[F.col(c).alias(f"a{c}") for c in axes])
    for c in grid:
        a = a.withColumn(f"g{c}", F.explode(F.array(*[cell_of(F.col(f"a{c}"), radius) + i for i in (-1, 0, 1)])))
    b = right.select(F.col("obj_id").alias("b"), *[F.col(c).alias(f"b{c}") for c in axes], *[cell_of(F.col(c), radius).alias(f"g{c}") for c in grid])
    d = distance([F.col(f"a{c}") for c in axes], [F.col(f"b{c}") for c in axes], metric)
    return a.join(b, [f"g{c}" for c in grid]).select("a", "b", d.alias("d")).where(F.col("d") <= (radius * radius if metric == "l2" else radius))


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """Each left row with the right side's latest value not after it, of the same key; ties by the larger value."""
    both = left.withColumn(value, F.lit(None).cast(right.schema[value].dataType)).withColumn("__side", F.lit(1)).unionByName(right.withColumn("__side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(at, "__side", value).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__side = 1").select(*left.columns, value)
