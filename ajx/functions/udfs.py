"""User functions over emitted results: scalar and pandas functions, grouped aggregates, per-batch maps, table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf


def parity_udf():
    return F.udf(lambda x: None if x is None else int(x) % 2, T.IntegerType())


def doubled_udf():
    @F.pandas_udf("long")
    def doubled(x: pd.Series) -> pd.Series:
        return x * 2

    return doubled


def value_range():
    """Grouped aggregate: largest minus smallest."""

    @F.pandas_udf("double")
    def spread(x: pd.Series) -> float:
        return float(x.max() - x.min())

    return spread


def emit_batches(df: DataFrame, column: str) -> DataFrame:
    """One row a batch (rows, sum): what a per-batch consumer of results sees."""

    def consume(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"rows": [len(b)], "total": [int(b[column].sum())]})

    return df.select(column).mapInPandas(consume, "rows long, total long")


def best_per_group(df: DataFrame, key: str, value: str) -> DataFrame:
    """The largest value of each group, one group at a time; groups must fit a task."""
    return df.groupBy(key).applyInPandas(
        lambda g: pd.DataFrame({key: [g[key].iloc[0]], "best": [float(g[value].max())]}), f"{key} {dict(df.dtypes)[key]}, best double"
    )


def paired_counts(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """Rows of both sides per key, by cogrouping."""

    def count(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        k = (x if len(x) else y)[key].iloc[0]
        return pd.DataFrame({key: [k], "left_rows": [len(x)], "right_rows": [len(y)]})

    return a.select(key).groupBy(key).cogroup(b.select(key).groupBy(key)).applyInPandas(count, f"{key} {dict(a.dtypes)[key]}, left_rows long, right_rows long")


@udtf(returnType="family int, subset string")
class JoinFamilies:
    """Lists the minimal subset families of a query given as text."""

    def eval(self, spec: str):
        from ajx.operators.measures import label
        from ajx.plans.families import peel_families
        from ajx.plans.hypergraph import join_query

        q = join_query(spec)
        for i, family in enumerate(peel_families(q)):
            for s in sorted(family, key=lambda s: label(s, q)):
                yield i, label(s, q)


@udtf(returnType="rel string, weight double")
class EdgeCover:
    """The fractional edge cover of a query with sizes, as text "A:10(x,y), B:20(y,z)"."""

    def eval(self, spec: str):
        from ajx.plans.cover import fractional_cover
        from ajx.plans.hypergraph import join_query

        for name, x in sorted(fractional_cover(join_query(spec)).items()):
            yield name, float(x)


@udtf(returnType="leaf string, value double")
class BranchTable:
    """Worst-case value of peeling each leaf first."""

    def eval(self, spec: str, mem: int, block: int):
        from ajx.plans.hypergraph import classify, join_query
        from ajx.plans.planner import leaf_value

        q = join_query(spec)
        for name, role in sorted(classify(q).items()):
            if role == "LEAF":
                yield name, float(leaf_value(q, name, mem, block))


def register_udtfs(spark: SparkSession) -> None:
    spark.udtf.register("join_families", JoinFamilies)
    spark.udtf.register("edge_cover", EdgeCover)
    spark.udtf.register("branch_table", BranchTable)
