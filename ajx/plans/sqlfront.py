"""Rules such as "A(x,y), B(y,z) -> count" over temporary views.

A view's columns are matched to the rule's attributes by position.  Heads: `count`, `exists`,
`rows`, or `count by x`.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.operators.emit import EmitConf, acyclic_join, emit_exists
from ajx.plans.hypergraph import join_query


def acyclic_sql(spark: SparkSession, rule: str, conf: EmitConf = EmitConf()) -> DataFrame:
    body, _, head = rule.partition("->")
    rels = {}
    for name, args in re.findall(r"(\w+)\s*\(([^)]*)\)", body):
        attrs = [a.strip() for a in args.split(",")]
        df = spark.table(name)
        if len(df.columns) < len(attrs):
            raise ValueError(f"{name} has {len(df.columns)} columns, the rule names {len(attrs)}")
        rels[name] = df.select(*(F.col(c).alias(a) for c, a in zip(df.columns, attrs)))
    plan, head = acyclic_join(join_query(body), rels, conf), head.strip() or "rows"
    if head == "rows":
        return plan.df()
    if head == "count":
        return plan.count()
    if head == "exists":
        return emit_exists(plan.df())
    if m := re.fullmatch(r"count by (\w+)", head):
        return plan.aggregate([m[1]], {"n": F.count("*")})
    raise ValueError(f"unknown head {head!r}")
