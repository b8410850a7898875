"""Driver queries of the join methods: key -> (Spark query, SQL or None)."""

from __future__ import annotations

from collections.abc import Callable
from math import log2

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.operators import baselines, ledger, measures, special
from ajx.operators.chunks import CHUNK, chunk_heavy, chunk_light, chunk_plain, heavy_values, split_heavy_light
from ajx.operators.emit import acyclic_join, emit_aggregate, emit_count, emit_exists, emit_limit
from ajx.operators.line3 import line3, line3_heavy, line3_light
from ajx.operators.pairjoin import hybrid_pair, nested_loop_pair
from ajx.operators.peel import EmitConf, peel_count, peel_join
from ajx.operators.reduce import full_reduce, reduced, sizes
from ajx.plans import bounds, cover, families
from ajx.plans.hypergraph import JoinQuery, RelSpec, components, line, lollipop, restrict, star
from ajx.sources import instances
from ajx.sources.workloads import Workload, workload

Query = Callable[[SparkSession, str], DataFrame]
SMALL, MIDDLE, LARGE = EmitConf(8, 4), EmitConf(64, 16), EmitConf(1024, 64)
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(key: str, query: Query, sql: str | None = None) -> None:
    if key in QUERIES:
        raise KeyError(key)
    QUERIES[key] = query
    if sql:
        ORACLES[key] = sql


def on(key: str, make: Callable, how: str = "rows", by: str | None = None) -> tuple[Query, str]:
    """A query over a workload: make(workload, relations) gives results; `how`: rows, count, or groups by an attribute; counted: `make` counts the groups."""
    w = workload(key)

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = make(w, w.relations(spark, sf_dir))
        if how == "counted":
            return out
        if how == "rows":
            return out.select(*sorted(w.q.attrs))
        return emit_count(out) if how == "count" else emit_aggregate(out, [by], {"n" if by != "n" else "n_1": F.count("*")})  # a second column n is n_1 in SQL's result

    grouped = lambda: w.group_sql(by)
    return query, {"rows": w.rows_sql, "count": w.count_sql, "groups": grouped, "counted": grouped}[how]()


def two(w: Workload, rels) -> tuple:
    a, b = (rels[n] for n in w.q.names)
    (v,) = [c for c in a.columns if c in b.columns]
    return a, b, v


def sizes_of(w: Workload, spark: SparkSession, sf_dir: str) -> dict[str, int]:
    """Sizes of a workload's relations as they are given, in the query's order."""
    n = sizes(w.relations(spark, sf_dir))
    return {name: n[name] for name in w.q.names}


# --- two relations -----------------------------------------------------------------------------
for short in ("fk", "m2m"):
    wl = f"l2_{short}"
    small = short == "m2m"
    add(f"pair_nested_loop_{short}", *on(wl, lambda w, r, m=8 if small else 1024: nested_loop_pair(*two(w, r), m)))
    add(f"pair_hybrid_{short}", *on(wl, lambda w, r, m=4 if small else 64: hybrid_pair(*two(w, r), m)))
    add(f"pair_merge_{short}", *on(wl, lambda w, r: baselines.sort_merge(*two(w, r)[:2])))
    add(f"pair_hash_{short}", *on(wl, lambda w, r: baselines.hashed(*two(w, r)[:2])))
    add(f"pair_bnl_{short}", *on(wl, lambda w, r: baselines.nested_loop(*two(w, r)[:2])))


# --- reduction and skew tools --------------------------------------------------------------------
def reduced_sql(key: str, name: str, cols: str) -> str:
    w = workload(key)
    return f"WITH {w.ctes()} SELECT DISTINCT {cols} FROM {w.natural()}"


for key, name in (("shared", "CO"), ("l4_fk", "CO"), ("l5_fk", "PS")):
    cols = sorted(workload(key).q[name].attrs)
    add(
        f"reduce_{key}",
        lambda s, d, key=key, name=name, cols=cols: full_reduce(workload(key).q, workload(key).relations(s, d))[name].select(*cols),
        reduced_sql(key, name, ", ".join(cols)),
    )


def reduced_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = workload("shared")
    return spark.createDataFrame(sorted(sizes(full_reduce(w.q, w.relations(spark, sf_dir))).items()), "rel string, n long")


_shared = workload("shared")
add(
    "reduce_sizes",
    reduced_sizes,
    f"WITH {_shared.ctes()}, full_q AS (SELECT * FROM {_shared.natural()}) "
    + " UNION ALL ".join(f"SELECT '{r.name}' AS rel, CAST(count(*) AS BIGINT) AS n FROM (SELECT DISTINCT {', '.join(sorted(r.attrs))} FROM full_q)" for r in _shared.q.rels),
)


def skewed_rel(s: SparkSession, d: str) -> DataFrame:
    return workload("star3").relations(s, d)["OPS"]


_ops = "SELECT DISTINCT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem"
_deg = f"WITH t AS ({_ops}), deg AS (SELECT p, count(*) AS n FROM t GROUP BY p)"
add("heavy_values_s", lambda s, d: heavy_values(skewed_rel(s, d), "s", 256).withColumnRenamed("_n", "n").select("s", "n"), f"SELECT s, count(*) AS n FROM ({_ops}) GROUP BY s HAVING count(*) >= 256")
add("split_heavy_rows", lambda s, d: split_heavy_light(skewed_rel(s, d), "p", 32)[0].select("o", "p", "s"), f"{_deg} SELECT o, p, s FROM t WHERE p IN (SELECT p FROM deg WHERE n >= 32)")
add("split_light_rows", lambda s, d: split_heavy_light(skewed_rel(s, d), "p", 32)[1].select("o", "p", "s"), f"{_deg} SELECT o, p, s FROM t WHERE p NOT IN (SELECT p FROM deg WHERE n >= 32)")
add(
    "chunk_heavy_stats",
    lambda s, d: ledger.chunk_stats(chunk_heavy(split_heavy_light(skewed_rel(s, d), "p", 32)[0], "p", 32), "p", keys=("p",)),
    f"{_deg}, per AS (SELECT p, (i - 1) // 32 AS ck, count(*) AS n FROM (SELECT p, row_number() OVER (PARTITION BY p) AS i FROM t WHERE p IN (SELECT p FROM deg WHERE n >= 32)) GROUP BY ALL) "
    "SELECT count(*) AS chunks, CAST(coalesce(sum(n), 0) AS BIGINT) AS tuples, max(n) AS most, CAST(1 AS BIGINT) AS most_values FROM per",
)
add(
    "chunk_light_stats",
    lambda s, d: chunk_light(skewed_rel(s, d), "p", 32).groupBy(CHUNK).agg(F.count("*").alias("n"), F.countDistinct("p").alias("d")).select(F.col(CHUNK).alias("ck"), "n", "d"),
    f"{_deg}, m AS (SELECT p, CAST(coalesce(sum(n) OVER (ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // 32 AS ck FROM deg WHERE n < 32) "
    "SELECT ck, count(*) AS n, count(DISTINCT p) AS d FROM t JOIN m USING (p) GROUP BY ck",
)
add(
    "chunk_plain_stats",
    lambda s, d: ledger.chunk_stats(chunk_plain(skewed_rel(s, d), 1000)),
    f"WITH per AS (SELECT (i - 1) // 1000 AS ck, count(*) AS n FROM (SELECT row_number() OVER () AS i FROM ({_ops})) GROUP BY 1) "
    "SELECT count(*) AS chunks, CAST(sum(n) AS BIGINT) AS tuples, max(n) AS most, CAST(0 AS BIGINT) AS most_values FROM per",
)


# --- three relations -----------------------------------------------------------------------------
def three(w: Workload, rels) -> list[DataFrame]:
    return [rels[n] for n in w.q.names]


add("line3_fk", *on("l3_fk", lambda w, r: line3(*three(w, full_reduce(w.q, r)), 64)))
add("line3_region", *on("l3_region", lambda w, r: line3(*three(w, full_reduce(w.q, r)), 64)))
for part, fn, test in (("heavy", line3_heavy, ">="), ("light", line3_light, "<")):
    w3 = workload("l3_region")
    add(
        f"line3_{part}_part",
        on("l3_region", lambda w, r, fn=fn: fn(*three(w, r), 64))[0],
        w3.sql("c, n, r, t", f"WHERE n IN (SELECT n FROM NC GROUP BY n HAVING count(*) {test} 64)"),
    )
add("line3_peel_first", *on("l3_region", lambda w, r: peel_join(w.q, r, MIDDLE, "first")))


# --- general peeling ---------------------------------------------------------------------------
def peeled(strategy, conf=MIDDLE) -> Callable:
    return lambda w, r: peel_join(w.q, r, conf, strategy)


for strategy in ("first", "last", "best", "worst", "smallest"):
    add(f"peel_l4_{strategy}", *on("l4_region", peeled(strategy)))
add("peel_l4_fk", *on("l4_fk", peeled("best"), "groups", "r"))
add("peel_l5", *on("l5_fk", peeled("smallest", LARGE), "groups", "r"))
for k in (6, 7, 8):
    add(f"peel_l{k}", *on(f"l{k}_fk", lambda w, r: peel_count(w.q, r, ["r"], LARGE, "smallest"), "counted", "r"))
add("peel_star3", *on("star3", lambda w, r: special.star_join(w.q, r, LARGE), "groups", "b"))
add("size_star_m2m", lambda s, d: acyclic_join(workload("star_m2m").q, workload("star_m2m").relations(s, d)).count(pushdown=True), workload("star_m2m").count_sql())
add("peel_star_m2m", *on("star_m2m", lambda w, r: peel_count(w.q, r, ["z"], LARGE, "stars_first"), "counted", "z"))
add("peel_lollipop_rule", *on("lollipop", lambda w, r: special.lollipop_join(w.q, r, LARGE), "groups", "x"))
add("peel_lollipop_core0", *on("lollipop", peeled(["PB", "SM"], LARGE), "groups", "x"))
add("peel_lollipop_coren", *on("lollipop", peeled(["CX"], LARGE), "groups", "x"))
add("peel_dumbbell", *on("dumbbell", lambda w, r: special.dumbbell_join(w.q, r, LARGE), "groups", "y"))
add("peel_shared", *on("shared", peeled("first", SMALL)))
add("peel_island", *on("island", lambda w, r: peel_count(w.q, r, ["s"], EmitConf(2, 1), "first"), "counted", "s"))
add("peel_bud", *on("bud", peeled("first")))
add(
    "peel_bud_payload",
    lambda s, d: peel_join(workload("bud").q, {**(r := workload("bud").relations(s, d)), "S1": r["S1"].withColumn("tag", F.col("s") % 3)}, MIDDLE).select("s", "m", "tag"),
    workload("bud").sql("s, m, s % 3 AS tag"),
)
add("peel_snowflake", *on("snowflake", peeled("smallest", LARGE), "groups", "q"))
add("peel_equal", *on("equal", lambda w, r: special.equal_size_join(w.q, r, MIDDLE), "groups", "z"))
add("peel_text", *on("text", peeled("best")))
add("peel_conv", *on("conv", peeled("best", SMALL)))
add("peel_vec", *on("vec", peeled("best", MIDDLE), "groups", "l"))
add("peel_no_split", *on("l4_region", lambda w, r: baselines.without_split(w.q, r, MIDDLE)))
add("peel_worst_l3", *on("l3_region", lambda w, r: baselines.worst_branch(w.q, r, MIDDLE)))

add("peel_combined", *on("combined", lambda w, r: acyclic_join(w.q, r, SMALL).df(), "groups", "l"))
PAGE_HOST = "regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"


def pages_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    host = F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)
    ph = pages.select(F.col("page_id").alias("p"), host.alias("h")).distinct()
    hl = pages.select(host.alias("h"), F.regexp_extract("url", "^[a-z]+://[^/]+/([a-z]{2})/", 1).alias("g")).distinct()
    q = JoinQuery((RelSpec("PH", frozenset("ph")), RelSpec("HL", frozenset("hg"))))
    return peel_join(q, {"PH": ph, "HL": hl}, SMALL).select("p", "h", "g")


add(
    "peel_pages",
    pages_line,
    f"SELECT p, h, g FROM (SELECT DISTINCT page_id AS p, {PAGE_HOST} AS h FROM pages) JOIN (SELECT DISTINCT {PAGE_HOST} AS h, regexp_extract(url, '^[a-z]+://[^/]+/([a-z]{{2}})/', 1) AS g FROM pages) USING (h)",
)

# --- unbalanced lines ------------------------------------------------------------------------------
add("line5_pivot", *on("l5_unbal", lambda w, r: special.line5_pivot(three(w, reduced(w.q, r)), MIDDLE)))
add("line5_general", *on("l5_unbal", peeled("first", MIDDLE)))
add("line5_dispatch", *on("l5_unbal", lambda w, r: acyclic_join(w.q, r, MIDDLE).df()))
add("line6_split", *on("l6_unbal", lambda w, r: special.line6_split(three(w, reduced(w.q, r)), MIDDLE), "groups", "b"))
add("line6_dispatch", *on("l6_unbal", lambda w, r: acyclic_join(w.q, r, MIDDLE).df(), "groups", "b"))
add("line7_wrap", *on("l7_a", lambda w, r: special.line7_wrap(three(w, reduced(w.q, r)), MIDDLE), "groups", "b"))
add("line7_contract", *on("l7_b", lambda w, r: special.line7_contract(three(w, reduced(w.q, r)), LARGE), "groups", "g"))
add("size_l8_unbal", lambda s, d: acyclic_join(workload("l8_unbal").q, workload("l8_unbal").relations(s, d)).count(pushdown=True), workload("l8_unbal").count_sql())
add("line8_reduce", *on("l8_unbal", lambda w, r: special.line8_reduce(w.q, whole := reduced(w.q, r), LARGE, sizes(whole)), "groups", "g"))
add("line8_dispatch", *on("l8_unbal", lambda w, r: acyclic_join(w.q, r, LARGE).df(), "groups", "g"))

# --- consumers ----------------------------------------------------------------------------------
add("emit_count_l3", lambda s, d: acyclic_join(workload("l3_region").q, workload("l3_region").relations(s, d), MIDDLE).count(), workload("l3_region").count_sql())
add("emit_pushdown_l7b", lambda s, d: acyclic_join(workload("l7_b").q, workload("l7_b").relations(s, d), MIDDLE).count(pushdown=True), workload("l7_b").count_sql())
add(
    "emit_sum_l3",
    lambda s, d: acyclic_join(workload("l3_region").q, workload("l3_region").relations(s, d), MIDDLE).df().agg(F.sum("c").alias("sum_c"), F.max("t").alias("max_t")),
    workload("l3_region").sql("CAST(sum(c) AS BIGINT) AS sum_c, max(t) AS max_t"),
)
add(
    "emit_group_l4",
    lambda s, d: acyclic_join(workload("l4_region").q, workload("l4_region").relations(s, d), MIDDLE).aggregate(["m"], {"n": F.count("*"), "suppliers": F.countDistinct("s")}),
    workload("l4_region").sql("m, count(*) AS n, count(DISTINCT s) AS suppliers", "GROUP BY m"),
)
add(
    "emit_exists_l3",
    lambda s, d: emit_exists(acyclic_join(workload("l3_region").q, workload("l3_region").relations(s, d), MIDDLE).df()),
    workload("l3_region").sql("count(*) > 0 AS found"),
)
add("emit_limit_l3", lambda s, d: emit_count(emit_limit(acyclic_join(workload("l3_region").q, workload("l3_region").relations(s, d), MIDDLE).df(), 10)), "SELECT CAST(10 AS BIGINT) AS n")


# --- measures -----------------------------------------------------------------------------------
def psi_sql(w: Workload, subsets: list[frozenset[str]], mem: int, block: int) -> str:
    rows = []
    for s in subsets:
        sub = restrict(w.q, s)
        factors = []
        for part in components(sub):
            factors.append(f"(SELECT count(*) FROM {w.natural(part)})")
        below = f"({mem ** (len(s) - 1)}.0 * {block})"
        attrs = ", ".join(sorted(sub.attrs))
        rows.append(
            f"SELECT '{measures.label(s, w.q)}' AS s, {len(s)} AS k, {' * '.join(factors)} AS subjoin, "
            f"(SELECT count(*) FROM (SELECT DISTINCT {attrs} FROM full_q)) AS partial, CAST({below} AS DOUBLE) AS below"
        )
    return (
        f"WITH {w.ctes()}, full_q AS (SELECT * FROM {w.natural()}), t AS ({' UNION ALL '.join(rows)}) "
        "SELECT s, CAST(k AS INTEGER) AS k, CAST(subjoin AS BIGINT) AS subjoin, CAST(partial AS BIGINT) AS partial, "
        "round(subjoin / below, 6) AS psi_subjoin, round(partial / below, 6) AS psi_partial FROM t"
    )


def psi_of(key: str, conf: EmitConf, subsets=None) -> None:
    w = workload(key)
    chosen = sorted(subsets or families.all_subsets(w.q), key=lambda s: (len(s), measures.label(s, w.q)))

    def query(s: SparkSession, d: str) -> DataFrame:
        rels = reduced(w.q, w.relations(s, d))
        return measures.psi_table(w.q, rels, conf.mem_tuples, conf.block_tuples, chosen)

    # subjoins in SQL are taken over reduced relations, as in the query
    first = ", ".join(f"{r.name}_0 AS ({w.select(r.name)})" for r in w.q.rels)
    sql = psi_sql(w, chosen, conf.mem_tuples, conf.block_tuples)
    chain = " NATURAL JOIN ".join(f"{n}_0" for n in baselines.connected_order(w.q))
    again = ", ".join(f"{r.name} AS (SELECT DISTINCT {', '.join(sorted(r.attrs))} FROM ({'SELECT * FROM ' + chain}))" for r in w.q.rels)
    add(f"{key}_psi", query, sql.replace(f"WITH {w.ctes()}", f"WITH {first}, {again}", 1))


psi_of("l3_region", SMALL)
psi_of("l4_region", SMALL)
psi_of("l5_unbal", SMALL)


def bounds_of(key: str, conf: EmitConf, family_value: str) -> None:
    w = workload(key)
    add(
        f"{key}_bounds",
        lambda s, d: measures.instance_bounds(w.q, reduced(w.q, w.relations(s, d)), conf.mem_tuples, conf.block_tuples),
        f"WITH psi AS ({ORACLES[f'{key}_psi']}), fam(family, s) AS (VALUES {family_value}), best AS (SELECT min(v) AS peel FROM (SELECT family, max(psi_subjoin) AS v FROM fam JOIN psi USING (s) GROUP BY family)) "
        "SELECT max(psi_partial) AS lower, any_value(peel) AS peel, max(psi_subjoin) AS coarse, round(any_value(peel) / max(psi_partial), 6) AS gap FROM psi, best",
    )


def family_values(key: str, *found: str) -> str:
    """Families written out, members by the relations' places in the line."""
    w = workload(key)
    members = ((i, [w.q.names[int(c) - 1] for c in m]) for i, f in enumerate(found) for m in f.split())
    return ", ".join(f"({i}, '{measures.label(frozenset(m), w.q)}')" for i, m in members)


# The families of lines of three, four and five relations, without members that others dominate (single relations stay).
bounds_of("l3_region", SMALL, family_values("l3_region", "13 1 2 3"))
bounds_of("l4_region", SMALL, family_values("l4_region", "134 13 14 24 1 2 3 4", "124 13 14 24 1 2 3 4"))
bounds_of("l5_unbal", SMALL, family_values("l5_unbal", "135 25 14 24 1 2 3 4 5", "135 245 25 14 24 1 2 3 4 5", "135 124 25 14 24 1 2 3 4 5"))
_l4 = workload("l4_region")
add("subjoin_l4_14", lambda s, d: measures.subjoin_size(_l4.q, reduced(_l4.q, _l4.relations(s, d)), {"NC", "SM"}), f"WITH {_l4.ctes()} SELECT CAST((SELECT count(*) FROM NC) * (SELECT count(*) FROM SM) AS BIGINT) AS n")
add("partial_l4_14", lambda s, d: measures.partial_size(_l4.q, reduced(_l4.q, _l4.relations(s, d)), {"NC", "SM"}), f"WITH {_l4.ctes()} SELECT count(*) AS n FROM (SELECT DISTINCT c, n, s, m FROM {_l4.natural()})")
add("partial_rows_l4_13", lambda s, d: measures.partial_join(_l4.q, full_reduce(_l4.q, _l4.relations(s, d)), {"NC", "RM"}), f"WITH {_l4.ctes()} SELECT DISTINCT c, m, n, r FROM {_l4.natural()}")
for key in ("l5_fk", "l8_fk", "dumbbell", "snowflake"):
    add(f"size_{key}", lambda s, d, key=key: measures.join_size(workload(key).q, workload(key).relations(s, d)), workload(key).count_sql())

# --- ledgers --------------------------------------------------------------------------------------
_m2m, _reg = workload("l2_m2m"), workload("l3_region")
add(
    "io_pair_nested_loop",
    lambda s, d: ledger.io_nested_loop(*two(_m2m, _m2m.relations(s, d))[:2], 8, 4),
    f"WITH {_m2m.ctes()}, c AS (SELECT (SELECT count(*) FROM NC) AS a, (SELECT count(*) FROM NS) AS b) SELECT CAST(ceil(a / 4.0) + ceil(a / 8.0) * ceil(b / 4.0) AS BIGINT) AS io FROM c",
)
add(
    "io_pair_hybrid",
    lambda s, d: ledger.io_pair_hybrid(*two(_m2m, _m2m.relations(s, d)), 4, 2),
    f"WITH {_m2m.ctes()}, t AS (SELECT coalesce(x.a, 0) AS a, coalesce(y.b, 0) AS b FROM (SELECT n, count(*) AS a FROM NC GROUP BY n) x FULL JOIN (SELECT n, count(*) AS b FROM NS GROUP BY n) y ON x.n = y.n), "
    "g AS (SELECT sum(a) AS na, sum(b) AS nb, coalesce(sum(CASE WHEN a >= 4 AND b >= 4 THEN ceil(a / 4.0) * ceil(b / 2.0) + ceil(a / 2.0) END), 0) AS loops, "
    "coalesce(sum(CASE WHEN a < 4 OR b < 4 THEN a END), 0) AS la, coalesce(sum(CASE WHEN a < 4 OR b < 4 THEN b END), 0) AS lb FROM t) "
    "SELECT CAST(ceil(na / 2.0) + ceil(nb / 2.0) + loops + ceil(la / 2.0) + ceil(lb / 2.0) AS BIGINT) AS io FROM g",
)
add(
    "io_naive3",
    lambda s, d: ledger.io_naive3(*three(_reg, _reg.relations(s, d)), 8, 4),
    f"WITH {_reg.ctes()}, c AS (SELECT (SELECT count(*) FROM NC) AS a, (SELECT count(*) FROM U3) AS b, (SELECT count(*) FROM RT) AS c) "
    "SELECT CAST(ceil(a / 4.0) + ceil(a / 8.0) * ceil(b / 4.0) + ceil(a / 8.0) * ceil(b / 8.0) * ceil(c / 4.0) AS BIGINT) AS io FROM c",
)
add(
    "io_line3",
    lambda s, d: ledger.io_line3(*three(_reg, _reg.relations(s, d)), "n", "r", 64, 16),
    f"WITH {_reg.ctes()}, d1 AS (SELECT n, count(*) AS n1 FROM NC GROUP BY n), d2 AS (SELECT n, count(*) AS n2 FROM U3 GROUP BY n), "
    "met AS (SELECT n, count(*) AS met FROM U3 JOIN RT USING (r) GROUP BY n), n3 AS (SELECT count(*) AS n3 FROM RT), "
    "h AS (SELECT coalesce(sum(ceil(coalesce(n2, 0) / 16.0) + ceil(n3 / 16.0) + ceil(coalesce(met, 0) / 16.0) + ceil(n1 / 16.0) + ceil(n1 / 64.0) * ceil(coalesce(met, 0) / 16.0)), 0) AS heavy "
    "FROM d1 LEFT JOIN d2 USING (n) LEFT JOIN met USING (n), n3 WHERE n1 >= 64), "
    "w AS (SELECT n, n1, CAST(coalesce(sum(n1) OVER (ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // 64 AS ck FROM d1 WHERE n1 < 64), "
    "k AS (SELECT ck, sum(n1) AS n1, coalesce(sum(n2), 0) AS n2 FROM w LEFT JOIN d2 USING (n) GROUP BY ck), "
    "l AS (SELECT coalesce(sum(ceil(n2 / 16.0) + ceil(n3 / 16.0)), 0) + ceil(coalesce(sum(n1), 0) / 16.0) + ceil((SELECT count(*) FROM U3) / 16.0) AS light FROM k, n3) "
    "SELECT CAST(heavy AS BIGINT) AS heavy, CAST(light AS BIGINT) AS light, CAST(heavy + light AS BIGINT) AS io FROM h, l",
)


def pivot_io(s: SparkSession, d: str) -> DataFrame:
    w = workload("l5_unbal")
    return ledger.io_line5_pivot(three(w, full_reduce(w.q, w.relations(s, d))), ["b", "n", "r", "z"], 8, 4)


add("io_line5_pivot", pivot_io)


_l3 = workload("l3_fk")


def psi_concept(s: SparkSession, d: str) -> DataFrame:
    """The ends of a line of three: their subjoin is a cross product, their partial join holds only what some middle tuple joins."""
    rels = reduced(_l3.q, _l3.relations(s, d))
    ends = {_l3.q.names[0], _l3.q.names[2]}
    return measures.subjoin_size(_l3.q, rels, ends).select(F.col("n").alias("subjoin")).crossJoin(measures.partial_size(_l3.q, rels, ends).select(F.col("n").alias("partial")))


add(
    "concept_l3", psi_concept,
    f"WITH {_l3.ctes()}, full_q AS (SELECT * FROM {_l3.natural()}) SELECT CAST((SELECT count(*) FROM (SELECT DISTINCT r, n FROM full_q)) * (SELECT count(*) FROM (SELECT DISTINCT c, o FROM full_q)) AS BIGINT) AS subjoin, "
    "(SELECT count(*) FROM (SELECT DISTINCT r, n, c, o FROM full_q)) AS partial",
)
add(
    "moved_pair_hybrid",
    lambda s, d: ledger.moved_pair(*two(_m2m, _m2m.relations(s, d)), 4),
    f"WITH {_m2m.ctes()}, t AS (SELECT coalesce(x.a, 0) AS a, coalesce(y.b, 0) AS b FROM (SELECT n, count(*) AS a FROM NC GROUP BY n) x FULL JOIN (SELECT n, count(*) AS b FROM NS GROUP BY n) y ON x.n = y.n) "
    "SELECT CAST(sum(a + CASE WHEN a >= 4 AND b >= 4 THEN ceil(a / 4.0) ELSE 1 END * b) AS BIGINT) AS moved FROM t",
)
add(
    "moved_line3",
    lambda s, d: ledger.moved_line3(*three(_reg, _reg.relations(s, d)), "n", "r", 64),
    f"WITH {_reg.ctes()}, d1 AS (SELECT n, count(*) AS n1 FROM NC GROUP BY n), "
    "per AS (SELECT n, count(*) AS met, count(DISTINCT r) AS n2 FROM U3 JOIN RT USING (r) GROUP BY n) "
    "SELECT CAST(sum(n1 + n2 + CASE WHEN n1 >= 64 THEN ceil(n1 / 64.0) ELSE 1 END * met) AS BIGINT) AS moved FROM d1 JOIN per USING (n)",
)


def certified_sizes(s: SparkSession, d: str) -> DataFrame:
    """For the subsets of a line of four, sized as a workload's reduced relations, that have a certificate: the size of their partial join on the certifying instance."""
    n = sizes(reduced(_l4.q, _l4.relations(s, d)))
    q = line(4, [n[x] for x in _l4.q.names])
    found = [(x, z) for x, z in families.certify(q).items() if z]
    parts = [measures.partial_size(q, instances.of_domains(s, q, z), x).select(F.lit(measures.label(x, q)).alias("subset"), "n") for x, z in sorted(found, key=lambda f: sorted(f[0]))]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


add("certify_l4", certified_sizes)
add("base_skew_join", *on("l5_fk", lambda w, r: baselines.skew_join(w.q, r), "groups", "r"))


def io_pairwise(s: SparkSession, d: str) -> DataFrame:
    w = workload("l5_unbal")
    rels = full_reduce(w.q, w.relations(s, d))
    order = baselines.connected_order(w.q)
    steps = [restrict(w.q, order[: i + 1]) for i in range(1, len(order))]
    counts = [measures.join_size(q, rels) for q in steps]
    n = sizes(rels)
    made = [c.first()["n"] for c in counts]
    return s.createDataFrame([(ledger.io_pairwise([n[x] for x in order], made, 4),)], "io long")


_u5 = workload("l5_unbal")
_pre = [restrict(_u5.q, _u5.q.names[: i + 1]).names for i in range(5)]
add(
    "io_pairwise",
    io_pairwise,
    f"WITH {_u5.ctes()}, {', '.join(f'p{i} AS (SELECT count(*) AS n FROM {_u5.natural(p)})' for i, p in enumerate(_pre))}, {', '.join(f's{i} AS (SELECT count(*) AS n FROM {n})' for i, n in enumerate(_u5.q.names))} "
    + "SELECT CAST(" + " + ".join(f"ceil(p{i}.n / 4.0) + ceil(s{i + 1}.n / 4.0) + ceil(p{i + 1}.n / 4.0)" for i in range(4)) + " AS BIGINT) AS io FROM " + ", ".join([f"p{i}" for i in range(5)] + [f"s{i}" for i in range(1, 5)]),
)

#: query class, sizes, formula; M = 8, B = 4
TABLE1 = [
    ("pair", lambda: bounds.bound_pair([1500, 100], 8, 4), "1500 * 100 / 32.0"),
    ("triangle", lambda: bounds.bound_triangle([64, 64, 64], 8, 4), "sqrt(64.0 * 64 * 64 / 512) * 2"),
    ("lw4", lambda: bounds.bound_lw([64] * 4, 8, 4), "pow(8.0 * 8 * 8 * 8, 1.0 / 3) * 2"),
    ("line3", lambda: bounds.bound_line3([1500, 25, 100], 8, 4), "1500 * 100 / 32.0"),
    ("line4", lambda: bounds.bound_line4([1500, 25, 25, 100], 8, 4), "1500 * 25 * 100 / 256.0"),
    ("line5_balanced", lambda: bounds.bound_line5_balanced([8, 8, 8, 8, 8], 8, 4), "512 / 256.0 + 3 * 64 / 32.0"),
    ("line5_unbalanced", lambda: bounds.bound_line5_unbalanced([25, 625, 25, 250, 50], 8, 4), "25 * 25 * 50 / 32.0 + 625 / 4.0 + 250 / 4.0"),
    ("line7_wrap", lambda: bounds.bound_line7_wrap([54, 25, 625, 25, 250, 50, 10], 8, 4), "54 * 25 * 25 * 50 * 10 / 2048.0 + 54 * 625 * 10 / 256.0 + 54 * 250 * 10 / 256.0"),
    ("star3", lambda: bounds.bound_star_first_term([100, 200, 300], 8, 4), "100 * 200 * 300 / 256.0"),
    ("equal", lambda: bounds.bound_equal(64, 3, 8, 4), "8.0 * 8 * 8 * 2"),
    ("naive3", lambda: bounds.bound_naive3([1500, 25, 100], 8, 4), "1500 * 25 * 100 / 256.0"),
    ("stored", lambda: bounds.bound_stored(30048, 4), "30048 / 4.0"),
    ("internal_triangle", lambda: bounds.internal_bound(workload_free_triangle()), "1000.0"),
]


def workload_free_triangle() -> JoinQuery:
    from ajx.plans.hypergraph import triangle

    return triangle([100, 100, 100])


add(
    "io_table1",
    lambda s, d: s.createDataFrame([(k, round(float(f()), 6)) for k, f, _ in TABLE1], "class string, io double"),
    " UNION ALL ".join(f"SELECT '{k}' AS class, round(CAST({x} AS DOUBLE), 6) AS io" for k, _, x in TABLE1),
)


# --- structure ------------------------------------------------------------------------------------
def literal(key: str, schema: str, make: Callable[[], list[tuple]], columns: str, values: str) -> None:
    add(key, lambda s, d: s.createDataFrame(make(), schema), f"SELECT * FROM (VALUES {values}) AS t({columns})")


from ajx.plans.hypergraph import classify, dumbbell  # noqa: E402

literal("roles_lollipop", "rel string, role string", lambda: sorted(classify(lollipop(3)).items()), "rel, role", "('R0','INNER'),('R1','LEAF'),('R2','LEAF'),('R3','INNER'),('R4','LEAF')")
literal("roles_star", "rel string, role string", lambda: sorted(classify(star(3)).items()), "rel, role", "('R0','INNER'),('R1','LEAF'),('R2','LEAF'),('R3','LEAF')")
literal("packing_line5", "v string", lambda: [(v,) for v in sorted(cover.vertex_packing(line(5)))], "v", "('v1'),('v3'),('v5')")


# --- structure over measured sizes --------------------------------------------------------------------
def measured(key: str, schema: str, workload_key: str, make: Callable[[dict[str, int]], list[tuple]], sql: str) -> None:
    """Rows that `make` draws from the sizes of a workload's relations, counted in one job; the SQL starts from t(i, rel, n), the relations in their order."""
    w = workload(workload_key)
    counts = " UNION ALL ".join(f"SELECT {i} AS i, '{n}' AS rel, count(*) AS n FROM {n}" for i, n in enumerate(w.q.names, 1))
    add(key, lambda s, d: s.createDataFrame(make(sizes_of(w, s, d)), schema), f"WITH {w.ctes()}, t AS ({counts}){sql}")


def cover_sql(k: int) -> str:
    """CTE c(x): the line's cover of least product, a list; of equal ones the one with a zero furthest to the right."""
    xs = [f"x{i}" for i in range(1, k + 1)]
    free = ", ".join(f"(VALUES (0), (1)) AS b{i}({x})" for i, x in enumerate(xs, 1))
    covers = " AND ".join(["x1 = 1", f"x{k} = 1", *(f"x{i} + x{i + 1} >= 1" for i in range(1, k))])
    cost = " + ".join(f"{x} * (SELECT log2(greatest(n, 1)) FROM t WHERE i = {i})" for i, x in enumerate(xs, 1))
    return f", c AS (SELECT [{', '.join(xs)}] AS x FROM {free} WHERE {covers} ORDER BY round({cost}, 9), {', '.join(reversed(xs))} LIMIT 1)"


def bad_sql() -> str:
    """CTE bad(i, j): the pairs of places whose balance condition fails."""
    side = "(SELECT product(u.n) FROM t u WHERE u.i BETWEEN a.i AND b.i AND (u.i - a.i) % 2 = {})"
    return f", bad AS (SELECT a.i, b.i AS j FROM t a, t b WHERE b.i > a.i AND (b.i - a.i) % 2 = 0 AND {side.format(0)} < {side.format(1)})"


for key, wl, k in (("covers_line5", "l5_unbal", 5), ("covers_line7a", "l7_a", 7)):
    measured(
        key, "i int, x int", wl, lambda n: list(enumerate(cover.line_cover([*n.values()]), 1)),
        f"{cover_sql(k)} SELECT CAST(i AS INTEGER) AS i, CAST(x[i] AS INTEGER) AS x FROM t, c",
    )
measured(
    "covers_greedy_line5", "rel string, n long", "l5_fk", lambda n: [(r, n[r]) for r in cover.greedy_cover(workload("l5_fk").q)],
    " SELECT rel, CAST(n AS BIGINT) AS n FROM t WHERE rel IN ('RN', 'CO', 'PS')",
)
measured(
    "balance_l5_unbal", "i int, j int", "l5_unbal", lambda n: cover.is_balanced([*n.values()])[1],
    f"{bad_sql()} SELECT CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j FROM bad",
)
measured(
    "balance_split_l6", "k int", "l6_fk", lambda n: [(cover.balanced_split([*n.values()]),)],
    f"{cover_sql(6)}{bad_sql()} SELECT CAST(min(t.i) AS INTEGER) AS k FROM t, c WHERE t.i IN (1, 3, 5) AND x[t.i] = 1 AND x[t.i + 1] = 1 "
    "AND NOT EXISTS (SELECT 1 FROM bad WHERE bad.j <= t.i OR bad.i > t.i)",
)
measured(
    "dumbbell_rule", "ok boolean", "dumbbell",
    lambda n: [(cover.dumbbell_ok(n["OPS"], [n["PB"], n["SM"]], n["CO"], n["CXY"], [n["XA"], n["YB"]]),)],
    ", p AS (SELECT {}) SELECT min(least(pb, sm)) * min(least(xa, yb)) * min(co) >= min(ops) * min(cxy) AS ok FROM p".format(
        ", ".join(f"(SELECT CAST(n AS HUGEINT) FROM t WHERE rel = '{r}') AS {r.lower()}" for r in ("OPS", "PB", "SM", "CO", "CXY", "XA", "YB")),
    ),
)

# families of a lollipop of three petals, members by the relations' places OPS, PB, SM, CO, CX
LOLLIPOP_FAMILIES = (
    "1 2 3 4 5 12 13 14 15 23 24 25 34 35 45 123 124 125 134 135 234 235 1235",
    "1 2 3 4 5 12 13 14 15 23 24 25 34 35 45 123 124 125 134 135 234 235 245 345 2345",
)
_lolly = workload("lollipop").q
_masks = ", ".join(f"({i}, {sum(1 << int(c) - 1 for c in m)})" for i, f in enumerate(LOLLIPOP_FAMILIES) for m in f.split())
_holders = ", ".join(f"({sum(1 << i for i, n in enumerate(_lolly.names) if a in _lolly[n].attrs)})" for a in sorted(_lolly.attrs))
measured(
    "families_lollipop_count", "n int, least_log2 double", "lollipop",
    lambda n: [(len(families.peel_families(_lolly)), round(log2(families.worst_case_value(_lolly.sized(n), 8, 4)), 6))],
    # a subset's worst case: its cheapest cover by its own relations
    f", fam(family, s) AS (VALUES {_masks}), holders(h) AS (VALUES {_holders}), m AS (SELECT CAST(range AS INTEGER) AS m FROM range(1, 32)), "
    "cost AS (SELECT m, sum(log2(greatest(n, 1))) AS v, count(*) AS k FROM m, t WHERE (m >> CAST(i - 1 AS INTEGER)) & 1 = 1 GROUP BY m), "
    "size AS (SELECT s.m AS s, any_value(s.k) AS k, min(c.v) AS v FROM cost s, cost c WHERE (s.m & c.m) = c.m AND NOT EXISTS (SELECT 1 FROM holders WHERE (h & s.m) <> 0 AND (h & c.m) = 0) GROUP BY s.m), "
    "worst AS (SELECT family, max(v - 3 * (k - 1) - 2) AS v FROM fam JOIN size USING (s) GROUP BY family) "
    "SELECT CAST(count(*) AS INTEGER) AS n, round(min(v), 6) AS least_log2 FROM worst",
)


def named(f) -> list[tuple]:
    return [(i, ",".join(sorted(n[1:] for n in s))) for i, fam in enumerate(f) for s in sorted(fam, key=sorted)]


def families_of(key: str, workload_key: str, at_least: int, values: str) -> None:
    """The pruned families of a line, each member with the size of its subjoin over a workload's reduced relations."""
    w = workload(workload_key)

    def query(s: SparkSession, d: str) -> DataFrame:
        members = [r for r in named(families.pruned_families(line(len(w.q.names)))) if len(r[1].split(",")) >= at_least]
        rels = reduced(w.q, w.relations(s, d))
        n = measures.numbers({m: measures.subjoin_size(w.q, rels, {w.q.names[int(i) - 1] for i in m.split(",")}) for _, m in members})
        return s.createDataFrame([(i, m, n[m]) for i, m in members], "family int, s string, n long")

    add(key, query, f"WITH psi AS ({ORACLES[f'{workload_key}_psi']}), fam(family, s) AS (VALUES {values}) SELECT family, s, subjoin AS n FROM fam JOIN psi USING (s)")


families_of("families_l3", "l3_region", 2, "(0,'1,3')")
families_of("families_l4", "l4_region", 1, "(0,'1,2,4'),(0,'1,3'),(0,'1,4'),(0,'2,4'),(1,'1,3'),(1,'1,3,4'),(1,'1,4'),(1,'2,4')")
families_of("families_l5", "l5_unbal", 1, "(0,'1,3,5'),(0,'1,4'),(0,'2,4'),(0,'2,5')")


# --- instances: sizes of results and of a telling partial join -------------------------------------
def instance(key: str, make: Callable, names: str, results: int, part: int) -> None:
    def query(s: SparkSession, d: str) -> DataFrame:
        q, rels = make(s)
        whole = measures.join_size(q, rels).withColumnRenamed("n", "results")
        return whole.crossJoin(measures.partial_size(q, full_reduce(q, rels), set(names.split())).withColumnRenamed("n", "partial"))

    add(key, query, f"SELECT CAST({results} AS BIGINT) AS results, CAST({part} AS BIGINT) AS partial")


instance("inst_pair", lambda s: instances.pair(s, 64, 32), "R1 R2", 2048, 2048)
instance("inst_line3", lambda s: instances.line3_fans(s, 64, 32), "R1 R3", 2048, 2048)
instance("inst_trap5", lambda s: instances.trap5(s, 16), "R1 R4", 256, 256)
instance("inst_star", lambda s: instances.star_fans(s, [4, 8, 16]), "R1 R2 R3", 512, 512)
instance("inst_balanced5", lambda s: instances.balanced5(s), "R1 R3 R5", 512, 512)
instance("inst_balanced6", lambda s: instances.balanced6(s), "R1 R3 R4 R6", 1024, 1024)
instance("inst_equal", lambda s: instances.equal_tree(s, star(3), 8), "R1 R2 R3", 512, 512)
instance("inst_unbal5", lambda s: instances.unbalanced5(s, 8, 4, 4, 8, 8), "R1 R3 R5", 1024, 1024)
instance("inst_unbal7", lambda s: instances.unbalanced7(s), "R1 R2 R4 R6 R7", 2048, 2048)
instance("inst_lollipop_a", lambda s: instances.lollipop_a(s, [4, 4], 8, 8), "R1 R2 R3 R4", 1024, 1024)
instance("inst_lollipop_b", lambda s: instances.lollipop_b(s, [4, 4], 8, 8), "R1 R2 R0 R4", 1024, 1024)
instance("inst_dumbbell", lambda s: instances.dumbbell_fans(s, 4), "R1 R2 R4 R5", 256, 256)


# --- baselines --------------------------------------------------------------------------------------
add("base_nested_loop", *on("l2_m2m", lambda w, r: baselines.nested_loop(*two(w, r)[:2])))
add("base_nested_loop_k", *on("l3_region", lambda w, r: baselines.nested_loop_k([r["NC"], r["U3"], r["RT"]]), "groups", "n"))
add("base_pairwise_stored", *on("l4_region", lambda w, r: baselines.pairwise(w.q, r, stored=True)))
add("base_pairwise_pipelined", *on("l5_fk", lambda w, r: baselines.pairwise(w.q, r, stored=False), "groups", "r"))
add("base_pairwise_l5u", *on("l5_unbal", lambda w, r: baselines.pairwise(w.q, r, stored=True)))
add("base_triangle", *on("triangle", lambda w, r: baselines.pairwise(w.q, r, stored=False, reduce_first=False), "groups", "s"))
_lw = {"A": ("a", "b", "c"), "B": ("b", "c", "d"), "C": ("a", "c", "d"), "D": ("a", "b", "d")}
_lw_cols = {"a": "l_returnflag", "b": "l_linestatus", "c": "l_linenumber", "d": "CAST(l_quantity AS INTEGER) % 5"}


def base_lw4(s: SparkSession, d: str) -> DataFrame:
    t = s.read.parquet(f"{d}/lineitem.parquet").selectExpr(*(f"{x} AS {a}" for a, x in _lw_cols.items()))
    rels = {n: t.select(*attrs).distinct() for n, attrs in _lw.items()}
    q = JoinQuery(tuple(RelSpec(n, frozenset(a)) for n, a in _lw.items()))
    return baselines.pairwise(q, rels, stored=False, reduce_first=False).select("a", "b", "c", "d")


add(
    "base_lw4",
    base_lw4,
    "WITH " + ", ".join(f"{n} AS (SELECT DISTINCT {', '.join(f'{_lw_cols[a]} AS {a}' for a in attrs)} FROM lineitem)" for n, attrs in _lw.items()) + " SELECT a, b, c, d FROM A NATURAL JOIN B NATURAL JOIN C NATURAL JOIN D",
)


def emit_udaf(s: SparkSession, d: str) -> DataFrame:
    from ajx.functions.udfs import value_range

    w = workload("l3_region")
    results = acyclic_join(w.q, w.relations(s, d), MIDDLE).distinct(["c", "r"])  # repeats do not change a range
    return results.groupBy("r").agg(value_range()(F.col("c").cast("double")).alias("spread"))


add("emit_udaf_l3", emit_udaf, workload("l3_region").sql("r, CAST(max(c) - min(c) AS DOUBLE) AS spread", "GROUP BY r"))


def stream_emit_count(s: SparkSession, d: str) -> DataFrame:
    """Events as the streamed outer relation of events - customer - nation; the consumer keeps counts per region."""
    from ajx.streaming.streams import events_stream, stream_emit

    w = workload("l3_fk")
    rels = w.relations(s, d)
    q = JoinQuery((RelSpec("EV", frozenset({"e", "c"})), RelSpec("NC", frozenset({"n", "c"})), RelSpec("RN", frozenset({"r", "n"}))))
    stream = events_stream(s, d).select(F.col("event_id").alias("e"), F.col("user_id").alias("c"))
    seen: dict[int, int] = {}

    def consume(results: DataFrame, epoch: int) -> None:
        for row in results.groupBy("r").count().collect():
            seen[row["r"]] = seen.get(row["r"], 0) + row["count"]

    run = stream_emit(stream, "EV", q, {"NC": rels["NC"], "RN": rels["RN"]}, consume, LARGE)
    run.awaitTermination()
    return s.createDataFrame(sorted(seen.items()) or [], "r int, n long")


add("stream_emit", stream_emit_count, "SELECT n_regionkey AS r, count(*) AS n FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")

from ajx.operators import relops  # noqa: E402

relops.register(add)
