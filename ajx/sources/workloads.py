"""Relations and query workloads over the star-schema tables, with the SQL that says the same."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from ajx.operators.baselines import connected_order
from ajx.plans.hypergraph import JoinQuery, RelSpec, components, restrict

NATION_OF_SALE = "{lineitem} JOIN {part} ON l_partkey = p_partkey JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey"
REGION_OF_SUPPLY = "{lineitem} JOIN {part} ON l_partkey = p_partkey JOIN {supplier} ON l_suppkey = s_suppkey JOIN {nation} ON s_nationkey = n_nationkey"

#: name -> (attribute: expression, ..), tables
BASE: dict[str, tuple[dict[str, str], str]] = {
    "RN": ({"r": "n_regionkey", "n": "n_nationkey"}, "{nation}"),
    "RM": ({"r": "n_regionkey", "m": "n_nationkey"}, "{nation}"),
    "NC": ({"n": "c_nationkey", "c": "c_custkey"}, "{customer}"),
    "CX": ({"c": "c_custkey", "x": "c_nationkey"}, "{customer}"),
    "CXY": ({"c": "c_custkey", "x": "c_nationkey", "y": "c_mktsegment"}, "{customer}"),
    "CO": ({"c": "o_custkey", "o": "o_orderkey"}, "{orders}"),
    "OP": ({"o": "l_orderkey", "p": "l_partkey"}, "{lineitem}"),
    "PS": ({"p": "l_partkey", "s": "l_suppkey"}, "{lineitem}"),
    "OPS": ({"o": "l_orderkey", "p": "l_partkey", "s": "l_suppkey"}, "{lineitem}"),
    "SM": ({"s": "s_suppkey", "m": "s_nationkey"}, "{supplier}"),
    "NS": ({"n": "s_nationkey", "s": "s_suppkey"}, "{supplier}"),
    "S1": ({"s": "l_suppkey"}, "{lineitem}"),
    "MQ": ({"m": "n_nationkey", "q": "n_regionkey"}, "{nation}"),
    "QZ": ({"q": "r_regionkey", "z": "r_name"}, "{region}"),
    "ISLE": ({"w": "r_name"}, "{region}"),
    "PB": ({"p": "p_partkey", "b": "p_brand"}, "{part}"),
    "RT": ({"r": "n_regionkey", "t": "s_suppkey"}, "{supplier} JOIN {nation} ON s_nationkey = n_nationkey"),
    "XA": ({"x": "n_nationkey", "a": "n_name"}, "{nation}"),
    "YB": ({"y": "c_mktsegment", "k": "length(c_mktsegment)"}, "{customer}"),
    "CE": ({"c": "user_id", "e": "event_type"}, "{events}"),
    "U0": ({"t": "p_type", "f": "substr(p_brand, 1, 7)"}, "{part}"),
    "U1": ({"f": "substr(p_brand, 1, 7)", "b": "p_brand"}, "{part}"),
    "U2": ({"b": "p_brand", "n": "c_nationkey"}, NATION_OF_SALE),
    "U3": ({"n": "n_nationkey", "r": "n_regionkey"}, "{nation}"),
    "U4": ({"r": "n_regionkey", "z": "p_size"}, REGION_OF_SUPPLY),
    "U5": ({"z": "p_size", "g": "p_size % 10"}, "{part}"),
    "U6": ({"g": "p_size % 10", "x": "p_type"}, "{part}"),
    "U7": ({"x": "p_type", "y": "p_name"}, "{part}"),
    "U8": ({"g": "p_size % 10", "h": "p_size % 2"}, "{part}"),
    "K0": ({"n": "c_nationkey", "g": "c_mktsegment", "z": "p_size"}, NATION_OF_SALE),
    "KN": ({"n": "s_nationkey", "s": "s_suppkey"}, "{supplier}"),
    "KG": ({"g": "c_mktsegment", "c": "c_custkey"}, "{customer}"),
    "KZ": ({"z": "p_size", "p": "p_partkey"}, "{part}"),
    "B1": ({"b": "p_brand", "z": "p_size"}, "{part}"),
    "B2": ({"z": "p_size", "d": "p_brand"}, "{part}"),
    "B3": ({"d": "p_brand", "i": "p_size"}, "{part}"),
    "L1": ({"o": "l_orderkey", "l": "l_linenumber", "p": "l_partkey"}, "{lineitem}"),
    "L2": ({"o": "l_orderkey", "l": "l_linenumber", "s": "l_suppkey"}, "{lineitem}"),
    "DQ": ({"d": "doc_id", "q": "quality"}, "{labels}"),
    "DS": ({"d": "doc_id", "s": "source"}, "{documents}"),
    "SK": ({"s": "source", "k": "length(source)"}, "{documents}"),
    "V1": ({"c": "conv_id", "t": "turn"}, "{conversations}"),
    "V2": ({"c": "conv_id", "u": "turn"}, "{conversations}"),
    "E1": ({"v": "vec_id", "l": "label"}, "{embeddings}"),
    "E2": ({"l": "label"}, "{embeddings}"),
    "E3": ({"l": "label", "w": "vec_id"}, "{embeddings}"),
    "T1": ({"p": "l_partkey", "s": "l_suppkey"}, "{lineitem}"),
    "T2": ({"s": "l_suppkey", "n": "c_nationkey"}, NATION_OF_SALE),
    "T3": ({"n": "c_nationkey", "p": "l_partkey"}, NATION_OF_SALE),
}

LINES: dict[str, tuple[str, ...]] = {
    "l2_fk": ("NC", "CO"),
    "l2_m2m": ("NC", "NS"),
    "l3_fk": ("RN", "NC", "CO"),
    "l3_region": ("NC", "U3", "RT"),
    "l4_region": ("NC", "U3", "RM", "SM"),
    "l4_fk": ("RN", "NC", "CO", "OP"),
    "l5_fk": ("RN", "NC", "CO", "OP", "PS"),
    "l6_fk": ("RN", "NC", "CO", "OP", "PS", "SM"),
    "l7_fk": ("RN", "NC", "CO", "OP", "PS", "SM", "MQ"),
    "l8_fk": ("RN", "NC", "CO", "OP", "PS", "SM", "MQ", "QZ"),
    "l5_unbal": ("U1", "U2", "U3", "U4", "U5"),
    "l6_unbal": ("U1", "U2", "U3", "U4", "U5", "U6"),
    "l7_a": ("U0", "U1", "U2", "U3", "U4", "U5", "U8"),
    "l7_b": ("U1", "U2", "U3", "U4", "U5", "U6", "U7"),
    "l8_unbal": ("U0", "U1", "U2", "U3", "U4", "U5", "U6", "U7"),
}
#: attributes renamed where a base relation would clash with another in the same workload
RENAMED = {"l8_unbal": {"U0": {"t": "t0"}}}
TREES: dict[str, tuple[str, ...]] = {
    "star3": ("OPS", "CO", "PB", "SM"),
    "star_m2m": ("K0", "KN", "KG", "KZ"),
    "lollipop": ("OPS", "PB", "SM", "CO", "CX"),
    "dumbbell": ("OPS", "PB", "SM", "CO", "CXY", "XA", "YB"),
    "shared": ("CE", "CO", "CX"),
    "snowflake": ("OPS", "CO", "PB", "SM", "NC", "MQ", "QZ"),
    "island": ("ISLE", "NC", "NS"),
    "bud": ("S1", "SM"),
    "equal": ("B1", "B2", "B3"),
    "combined": ("L1", "L2"),
    "text": ("DQ", "DS", "SK"),
    "conv": ("V1", "V2"),
    "vec": ("E1", "E2", "E3"),
    "triangle": ("T1", "T2", "T3"),
}
WORKLOADS = LINES | TREES


@dataclass(frozen=True)
class Workload:
    key: str
    q: JoinQuery

    def select(self, name: str, braces: bool = False) -> str:
        attrs, tables = BASE[name]
        if not braces:
            tables = tables.replace("{", "").replace("}", "")
        named = RENAMED.get(self.key, {}).get(name, {})
        return f"SELECT DISTINCT {', '.join(f'{x} AS {named.get(a, a)}' for a, x in attrs.items())} FROM {tables}"

    def relations(self, spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
        from ajx.sources.tables import load

        out = {}
        for name in self.q.names:
            text = self.select(name, braces=True)
            used = {t for t in TABLES if "{" + t + "}" in text}
            out[name] = spark.sql(text, **{t: load(spark, sf_dir, t) for t in used})
        return out

    def ctes(self) -> str:
        return ", ".join(f"{n} AS ({self.select(n)})" for n in self.q.names)

    def natural(self, names=None) -> str:
        """A FROM clause: natural joins inside connected parts, cross products between them."""
        sub = restrict(self.q, names or self.q.names)
        parts = []
        for part in components(sub):
            parts.append("(SELECT * FROM " + " NATURAL JOIN ".join(connected_order(restrict(sub, part))) + ")")
        return " CROSS JOIN ".join(f"{p} AS part{i}" for i, p in enumerate(parts))

    def sql(self, head: str, tail: str = "") -> str:
        return f"WITH {self.ctes()} SELECT {head} FROM {self.natural()} {tail}"

    def rows_sql(self) -> str:
        return self.sql(", ".join(sorted(self.q.attrs)))

    def count_sql(self) -> str:
        return self.sql("CAST(count(*) AS BIGINT) AS n")

    def group_sql(self, by: str) -> str:
        return self.sql(f"{by}, CAST(count(*) AS BIGINT) AS n", f"GROUP BY {by}")


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@lru_cache(maxsize=None)
def workload(key: str) -> Workload:
    named = RENAMED.get(key, {})
    rels = tuple(RelSpec(n, frozenset(named.get(n, {}).get(a, a) for a in BASE[n][0])) for n in WORKLOADS[key])
    return Workload(key, JoinQuery(rels))
