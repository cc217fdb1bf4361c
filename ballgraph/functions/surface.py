"""Connectivity as an aggregate, a table function and SQL statements."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType


def forest_size():
    """A grouped aggregate of ``(src, dst)``: arcs in a spanning forest of the group's arcs, that is vertices less components."""
    @F.pandas_udf(LongType())
    def size(src: pd.Series, dst: pd.Series) -> int:
        from ballgraph.operators.baselines import forest_arcs

        return len(forest_arcs(src.to_numpy("int64"), dst.to_numpy("int64"))[2])

    return size


class ComponentsOf:
    """Rows ``(src, dst)`` of one partition -> ``(id, component)`` of their ends; nulls are ignored."""

    def __init__(self):
        self.src, self.dst = [], []

    def eval(self, row):
        if row["src"] is not None and row["dst"] is not None:
            self.src.append(row["src"])
            self.dst.append(row["dst"])

    def terminate(self):
        import numpy as np

        from ballgraph.operators.baselines import forest_arcs

        ids, labels, _ = forest_arcs(np.array(self.src, np.int64), np.array(self.dst, np.int64))
        yield from zip(ids.tolist(), labels.tolist())


def register_functions(spark: SparkSession) -> None:
    """``forest_size(src, dst)`` and ``components_of(TABLE(edges))`` for SQL; the latter takes a graph, or a part of one, in one task."""
    spark.udf.register("forest_size", forest_size())
    spark.udtf.register("components_of", F.udtf(ComponentsOf, returnType="id bigint, component bigint"))


def components_view(spark: SparkSession, edges_view: str, view: str, method: str = "contract", **options) -> DataFrame:
    """Components of the edges ``(src, dst)`` of a view, registered as ``view(id, component)``."""
    from ballgraph.operators.contract import connected_components
    from ballgraph.plans.graph import normalize, settle

    out = connected_components(settle(normalize(spark.table(edges_view))), method, **options)
    out.createOrReplaceTempView(view)
    return out
