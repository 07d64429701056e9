"""Arrow and table functions for users of SQL and grouped data."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups.operators.lattice import solve


def minimal_diameters(postings: DataFrame, side: int, terms: tuple) -> DataFrame:
    """(node, d): the smallest group of the keywords inside each cell of a fixed tiling; cells without all keywords are absent."""
    bit = {t: i for i, t in enumerate(terms)}

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        tuples = [(bit[int(t)], 0, int(o), (int(x), int(y))) for t, o, x, y in zip(pdf["term"], pdf["obj_id"], pdf["c0"], pdf["c1"], strict=True)]
        got = solve(tuples, len(terms), 1 << 62, "l2", 1)
        return pd.DataFrame([(int(pdf["node"].iloc[0]), int(got[0]))] if got else [], columns=["node", "d"])

    node = (F.floor(F.col("c0") / side) * 65536 + F.floor(F.col("c1") / side)).cast("long")
    # One of the tuples of a keyword at a place stands for all of them.
    places = postings.where(F.col("term").isin(*terms)).groupBy("term", "c0", "c1").agg(F.min("obj_id").alias("obj_id"))
    return places.withColumn("node", node).groupBy("node").applyInPandas(kernel, "node long, d long")


def register_tight_group(spark: SparkSession, name: str = "tight_group") -> None:
    """SQL: tight_group(TABLE(node, obj_id, c0, c1, term) PARTITION BY (node), '1,2,3') gives (node, d, ids) a partition."""

    class TightGroup:
        def __init__(self):
            self.rows, self.node, self.terms = [], None, ()

        def eval(self, row, terms: str):
            self.terms, self.node = terms.split(","), row["node"]
            self.rows.append((str(row["term"]), row["obj_id"], (row["c0"], row["c1"])))

        def terminate(self):
            bit = {t: i for i, t in enumerate(self.terms)}
            got = solve([(bit[t], 0, o, p) for t, o, p in self.rows if t in bit], len(self.terms), 1 << 62, "l2", 1) if self.terms else None
            if got:
                yield self.node, int(got[0]), list(got[1])

    spark.udtf.register(name, F.udtf(TightGroup, returnType="node: bigint, d: bigint, ids: array<bigint>"))
