"""Sources and sinks of keyword points: a seeded generator, files with a mapping, and the index store."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

OBJECTS = "obj_id long, pos array<long>, terms array<int>"


class KeywordPoints(DataSource):
    """Random points with random keywords: options size (DS), terms (TK), per (KD), dims (DM), extent, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "keyword_points"

    def schema(self) -> str:
        return OBJECTS

    def reader(self, schema) -> DataSourceReader:
        return PointsReader({k: int(v) for k, v in self.options.items() if v.lstrip("-").isdigit()})


class PointsReader(DataSourceReader):
    def __init__(self, options: dict[str, int]):
        self.o = {"size": 1000, "terms": 100, "per": 1, "dims": 2, "extent": 1_000_000, "seed": 1, "partitions": 8} | options
        if self.o["per"] > self.o["terms"]:
            raise ValueError("more keywords a point than there are keywords")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.o["partitions"])]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import numpy as np

        o, i = self.o, partition.value
        rng = np.random.default_rng([o["seed"], i])  # each partition has a stream of its own: a retried task gives the same rows
        for obj_id in range(i, o["size"], o["partitions"]):
            pos = rng.integers(0, o["extent"], o["dims"]).tolist()
            yield obj_id, pos, rng.choice(o["terms"], o["per"], replace=False).tolist()


def keyword_points(spark: SparkSession, **options: int) -> DataFrame:
    """(obj_id, c0.., term) of generated points."""
    spark.dataSource.register(KeywordPoints)
    own = spark.read.format("keyword_points").options(**{k: str(v) for k, v in options.items()}).load()
    dims = options.get("dims", 2)
    return own.select("obj_id", *[F.col("pos")[i].alias(f"c{i}") for i in range(dims)], F.explode(F.array_distinct("terms")).alias("term"))


def load_objects(spark: SparkSession, path: str, fmt: str, mapping: dict, schema: str | None = None, scale: int = 1) -> DataFrame:
    """(obj_id, c0.., term) from files of any format Spark reads.

    mapping: id, axes (columns castable to double), terms (a column: an array, a map of facet to keywords, or a plain value).
    Axes are scaled and rounded down to whole numbers; rows with a null or NaN axis or without keywords are dropped.
    """
    reader = spark.read if schema is None else spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", "true")
    rows = reader.format(fmt).load(path)
    terms = F.col(mapping["terms"])
    kind = rows.schema[mapping["terms"]].dataType.typeName()
    if kind == "map":
        terms = F.flatten(F.transform(F.map_entries(terms), lambda e: F.transform(e["value"], lambda t: F.concat_ws(":", e["key"], t))))
    elif kind != "array":
        terms = F.array(terms)
    axes = [F.floor(F.col(a).cast("double") * scale).cast("long").alias(f"c{i}") for i, a in enumerate(mapping["axes"])]
    ok = F.lit(True)
    for a in mapping["axes"]:
        ok = ok & F.col(a).isNotNull() & ~F.isnan(F.col(a).cast("double"))
    own = rows.where(ok).select(F.col(mapping["id"]).cast("long").alias("obj_id"), *axes, F.explode(F.array_distinct(terms)).alias("term"))
    return own.where(F.col("term").isNotNull())
