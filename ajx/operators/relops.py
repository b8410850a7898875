"""Relational operators around the joins: scans, sets, sorts, joins, aggregates, windows, functions, streams, user functions.

`register(add)` adds each as a driver query with the SQL that says the same.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ajx.functions import scalar, udfs
from ajx.sources.tables import load
from ajx.sources.workloads import TABLES
from ajx.streaming import streams


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int = 8) -> DataFrame:
    """The big side's keys are spread over `salts` partitions each, the other side is copied to all of them."""
    left = big.withColumn("_s", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    right = small.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return left.join(right, [key, "_s"]).drop("_s")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """For each left row the last right value of its key at or before its time: one shuffle on the key, no pairs."""
    both = left.select(key, at, F.col("id"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"), F.lit(1).alias("_side")).unionAll(
        right.select(key, at, F.lit(None).cast(dict(left.dtypes)["id"]), F.col(value), F.lit(0))
    )
    w = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").select("id", key, value)


def range_join(points: DataFrame, spans: DataFrame, x: str, low: str, high: str, bin_size: int) -> DataFrame:
    """Points inside [low, high): an equi-join on bins of the axis, then the exact test."""
    p = points.withColumn("_b", F.floor(F.col(x) / bin_size))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / bin_size), F.floor((F.col(high) - 1) / bin_size))))
    return p.join(s, "_b").filter((F.col(x) >= F.col(low)) & (F.col(x) < F.col(high))).drop("_b")


def register(add) -> None:
    def T(name: str):
        return lambda s, d: load(s, d, name)

    cust, orders, items, part, supp, nation, region, events = (T(n) for n in ("customer", "orders", "lineitem", "part", "supplier", "nation", "region", "events"))
    firsts = {
        "region": "r_regionkey, r_name", "nation": "n_nationkey, n_regionkey", "customer": "c_custkey, c_nationkey", "supplier": "s_suppkey, s_nationkey", "part": "p_partkey, p_size",
        "orders": "o_orderkey, o_custkey", "lineitem": "l_orderkey, l_partkey", "events": "event_id, user_id", "documents": "doc_id, lang", "embeddings": "vec_id, label",
        "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality", "conversations": "conv_id, turn",
    }
    for t in TABLES:
        cols = firsts[t].split(", ")
        add(f"scan_{t}", lambda s, d, t=t, cols=cols: load(s, d, t, cols), f"SELECT {firsts[t]} FROM {t}")

    # projections, filters, sets, sorts
    add("project_attrs", lambda s, d: cust(s, d).select(F.col("c_custkey").alias("c"), F.col("c_nationkey").alias("n")), "SELECT c_custkey AS c, c_nationkey AS n FROM customer")
    add("restrict_value", lambda s, d: orders(s, d).filter((F.col("o_orderstatus") == "F") & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_totalprice").between(1000, 200000)).select("o_orderkey"),
        "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_totalprice BETWEEN 1000 AND 200000")
    add("restrict_like", lambda s, d: part(s, d).filter(F.col("p_type").like("%STEEL%") | F.col("p_brand").rlike("#[1-3]")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_type LIKE '%STEEL%' OR regexp_matches(p_brand, '#[1-3]')")
    add("restrict_null_safe", lambda s, d: cust(s, d).filter(F.col("c_mktsegment").eqNullSafe("BUILDING")).select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_mktsegment IS NOT DISTINCT FROM 'BUILDING'")
    add("distinct_rel", lambda s, d: items(s, d).select("l_returnflag", "l_linestatus").distinct(), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
    add("dedup_key", lambda s, d: items(s, d).groupBy("l_orderkey", "l_linenumber").agg(F.min("l_partkey").alias("p")), "SELECT l_orderkey, l_linenumber, min(l_partkey) AS p FROM lineitem GROUP BY ALL")
    a, b = (lambda s, d: cust(s, d).select(F.col("c_nationkey").alias("n"))), (lambda s, d: supp(s, d).select(F.col("s_nationkey").alias("n")))
    sa, sb = "SELECT c_nationkey AS n FROM customer", "SELECT s_nationkey AS n FROM supplier"
    for key, fn, sql in (("union_all", lambda x, y: x.unionAll(y), "UNION ALL"), ("union_distinct", lambda x, y: x.union(y).distinct(), "UNION"), ("intersect", lambda x, y: x.intersect(y), "INTERSECT"),
                         ("intersect_all", lambda x, y: x.intersectAll(y), "INTERSECT ALL"), ("except", lambda x, y: x.subtract(y), "EXCEPT"), ("except_all", lambda x, y: x.exceptAll(y), "EXCEPT ALL")):
        add(f"set_{key}", lambda s, d, fn=fn: fn(a(s, d), b(s, d)), f"{sa} {sql} {sb}")
    add("sort_global", lambda s, d: cust(s, d).select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey"), "SELECT c_custkey, c_acctbal FROM customer")
    add("sort_local", lambda s, d: cust(s, d).select("c_custkey", "c_nationkey").sortWithinPartitions("c_nationkey"), "SELECT c_custkey, c_nationkey FROM customer")
    add("range_part", lambda s, d: cust(s, d).select("c_custkey", "c_nationkey").repartitionByRange(4, "c_nationkey"), "SELECT c_custkey, c_nationkey FROM customer")
    add("limit_k", lambda s, d: cust(s, d).orderBy("c_custkey").select("c_custkey").limit(10), "SELECT c_custkey FROM customer ORDER BY 1 LIMIT 10")
    add("offset_k", lambda s, d: cust(s, d).orderBy("c_custkey").select("c_custkey").offset(20).limit(10), "SELECT c_custkey FROM customer ORDER BY 1 LIMIT 10 OFFSET 20")
    add("topk", lambda s, d: orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_totalprice").limit(20), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
    by_nation = lambda: Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    add("topk_group", lambda s, d: cust(s, d).withColumn("i", F.row_number().over(by_nation())).filter("i <= 3").select("c_nationkey", "c_custkey", "i"),
        "SELECT * FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS i FROM customer) WHERE i <= 3")
    add("sample_rel", lambda s, d: items(s, d).sample(0.1, seed=7).agg((F.count("*") > 0).alias("some")), "SELECT true AS some")
    add("case_when", lambda s, d: part(s, d).select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "mid").otherwise("big").alias("kind")),
        "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'big' END AS kind FROM part")
    add("cast_cols", lambda s, d: orders(s, d).select(F.col("o_orderkey").cast("string").alias("k"), F.floor("o_totalprice").cast("long").alias("p")), "SELECT CAST(o_orderkey AS VARCHAR) AS k, CAST(floor(o_totalprice) AS BIGINT) AS p FROM orders")

    # joins
    co = lambda s, d: cust(s, d).join(orders(s, d), F.col("c_custkey") == F.col("o_custkey"))
    inner = "SELECT c_custkey, o_orderkey FROM customer JOIN orders ON c_custkey = o_custkey"
    add("natural_join", lambda s, d: cust(s, d).select(F.col("c_custkey").alias("c")).join(orders(s, d).select(F.col("o_custkey").alias("c"), "o_orderkey"), "c"), "SELECT c_custkey AS c, o_orderkey FROM customer JOIN orders ON c_custkey = o_custkey")
    for key, hint in (("hash", "shuffle_hash"), ("merge", "merge"), ("bcast", "broadcast")):
        add(f"join_{key}", lambda s, d, hint=hint: orders(s, d).join(cust(s, d).hint(hint), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey"), inner)
    add("join_cross", lambda s, d: region(s, d).select("r_regionkey").crossJoin(nation(s, d).select("n_nationkey")), "SELECT r_regionkey, n_nationkey FROM region, nation")
    add("join_nl", lambda s, d: nation(s, d).join(region(s, d), F.col("n_regionkey") < F.col("r_regionkey")).select("n_nationkey", "r_regionkey"), "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey")
    add("join_semi", lambda s, d: cust(s, d).join(orders(s, d).filter("o_totalprice > 150000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000)")
    add("join_anti", lambda s, d: orders(s, d).join(items(s, d), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
    for key, how in (("left", "left"), ("right", "right"), ("full", "full")):
        add(f"join_{key}", lambda s, d, how=how: cust(s, d).join(events(s, d), F.col("c_custkey") == F.col("user_id"), how).select("c_custkey", "event_id"),
            f"SELECT c_custkey, event_id FROM customer {how.upper()} JOIN events ON c_custkey = user_id")
    add("join_theta", lambda s, d: supp(s, d).join(region(s, d), (F.col("s_suppkey") % 5 == F.col("r_regionkey")) & (F.col("s_acctbal") > F.col("r_regionkey") * 1000)).select("s_suppkey", "r_regionkey"),
        "SELECT s_suppkey, r_regionkey FROM supplier JOIN region ON s_suppkey % 5 = r_regionkey AND s_acctbal > r_regionkey * 1000")
    add("join_range", lambda s, d: range_join(part(s, d).select("p_partkey", "p_size"), s.createDataFrame([(0, 10, "a"), (5, 30, "b"), (30, 60, "c")], "low int, high int, band string"), "p_size", "low", "high", 8).select("p_partkey", "band"),
        "SELECT p_partkey, band FROM part JOIN (VALUES (0, 10, 'a'), (5, 30, 'b'), (30, 60, 'c')) AS t(low, high, band) ON p_size >= low AND p_size < high")
    add("join_asof", lambda s, d: asof_join(events(s, d).select(F.col("event_id").alias("id"), F.col("user_id").alias("k"), "ts"), events(s, d).filter("event_type = 'click'").groupBy(F.col("user_id").alias("k"), "ts").agg(F.max("value").alias("v")), "k", "ts", "v"),
        "SELECT id, k, v FROM (SELECT event_id AS id, user_id AS k, ts FROM events) l ASOF LEFT JOIN (SELECT user_id AS k2, ts AS t2, max(value) AS v FROM events WHERE event_type = 'click' GROUP BY ALL) r ON k = k2 AND ts >= t2")
    add("join_interval", lambda s, d: events(s, d).select("user_id", F.col("ts").alias("t"), F.col("event_id").alias("i")).join(events(s, d).select(F.col("user_id").alias("u"), "ts", F.col("event_id").alias("j")),
        F.expr("user_id = u AND ts > t AND ts <= t + interval 30 minutes")).select("i", "j"),
        "SELECT a.event_id AS i, b.event_id AS j FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")
    add("join_self", lambda s, d: nation(s, d).alias("a").join(nation(s, d).alias("b"), F.col("a.n_regionkey") == F.col("b.n_regionkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b USING (n_regionkey)")
    add("join_chain", lambda s, d: co(s, d).join(nation(s, d), F.col("c_nationkey") == F.col("n_nationkey")).join(region(s, d), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")),
        "SELECT r_name, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
    add("join_tree", lambda s, d: items(s, d).join(orders(s, d), F.col("l_orderkey") == F.col("o_orderkey")).join(part(s, d), F.col("l_partkey") == F.col("p_partkey")).join(supp(s, d), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("p_brand").agg(F.count("*").alias("n")),
        "SELECT p_brand, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY p_brand")
    add("join_salted", lambda s, d: salted_join(events(s, d).select(F.col("user_id").alias("k"), "event_id"), cust(s, d).select(F.col("c_custkey").alias("k"), "c_nationkey"), "k"), "SELECT user_id AS k, event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey")

    # aggregates
    g = lambda s, d: items(s, d).groupBy("l_returnflag")
    f = "FROM lineitem GROUP BY l_returnflag"
    for key, exprs, sql in (
        ("count", lambda: [F.count("*").alias("n")], "count(*) AS n"),
        ("count_distinct", lambda: [F.countDistinct("l_suppkey").alias("n")], "count(DISTINCT l_suppkey) AS n"),
        ("sum_avg_min_max", lambda: [F.sum("l_partkey").alias("s"), F.round(F.avg("l_quantity"), 4).alias("a"), F.min("l_discount").alias("lo"), F.max("l_tax").alias("hi")], "CAST(sum(l_partkey) AS BIGINT) AS s, round(avg(l_quantity), 4) AS a, min(l_discount) AS lo, max(l_tax) AS hi"),
        ("stddev_var", lambda: [F.round(F.stddev("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp")], "round(stddev(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS vp"),
        ("percentile", lambda: [F.expr("percentile(l_quantity, 0.5)").alias("med")], "quantile_cont(l_quantity, 0.5) AS med"),
        ("collect", lambda: [F.array_join(F.sort_array(F.collect_set("l_linenumber")).cast("array<string>"), ",").alias("xs")], "string_agg(DISTINCT CAST(l_linenumber AS VARCHAR), ',' ORDER BY CAST(l_linenumber AS VARCHAR)) AS xs"),
        ("first_last", lambda: [F.min_by("l_partkey", F.struct("l_orderkey", "l_linenumber", "l_partkey")).alias("first"), F.max_by("l_partkey", F.struct("l_orderkey", "l_linenumber", "l_partkey")).alias("last")], "arg_min(l_partkey, (l_orderkey, l_linenumber, l_partkey)) AS first, arg_max(l_partkey, (l_orderkey, l_linenumber, l_partkey)) AS last"),
        ("bool", lambda: [F.bool_and(F.col("l_quantity") > 0).alias("every"), F.bool_or(F.col("l_discount") > 0.09).alias("some")], "bool_and(l_quantity > 0) AS every, bool_or(l_discount > 0.09) AS some"),
        ("max_by", lambda: [F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("k")], "arg_max(l_orderkey, (l_extendedprice, l_orderkey)) AS k"),
        ("filter", lambda: [F.expr("count(*) FILTER (WHERE l_tax > 0.05)").alias("n")], "count(*) FILTER (WHERE l_tax > 0.05) AS n"),
    ):
        add(f"agg_{key}", lambda s, d, exprs=exprs: g(s, d).agg(*exprs()), f"SELECT l_returnflag, {sql} {f}")
    add("agg_approx_distinct", lambda s, d: items(s, d).agg((F.abs(F.approx_count_distinct("l_partkey", 0.01) - F.countDistinct("l_partkey")) <= 0.05 * F.countDistinct("l_partkey")).alias("close")), "SELECT true AS close")
    add("agg_having", lambda s, d: orders(s, d).groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n > 15"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 15")
    pair = ("l_returnflag", "l_linestatus")
    add("agg_rollup", lambda s, d: items(s, d).rollup(*pair).agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
    add("agg_cube", lambda s, d: items(s, d).cube(*pair).agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
    add("agg_grouping_sets", lambda s, d: items(s, d).groupingSets([["l_returnflag"], ["l_linestatus"]], *pair).agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
    add("agg_pivot", lambda s, d: items(s, d).groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT l_linenumber, count(*) FILTER (WHERE l_returnflag = 'A') AS A, count(*) FILTER (WHERE l_returnflag = 'N') AS N, count(*) FILTER (WHERE l_returnflag = 'R') AS R FROM lineitem GROUP BY l_linenumber")
    add("agg_histogram", lambda s, d: orders(s, d).groupBy("o_custkey").agg(F.count("*").alias("deg")).groupBy("deg").agg(F.count("*").alias("n")), "SELECT deg, count(*) AS n FROM (SELECT o_custkey, count(*) AS deg FROM orders GROUP BY o_custkey) GROUP BY deg")
    add("agg_two_level", lambda s, d: items(s, d).groupBy("l_suppkey", F.pmod(F.xxhash64("l_orderkey"), F.lit(8)).alias("b")).agg(F.count("*").alias("k")).groupBy("l_suppkey").agg(F.sum("k").alias("n")), "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey")

    # windows
    w, sw = lambda: Window.partitionBy("o_custkey").orderBy("o_orderkey"), "OVER (PARTITION BY o_custkey ORDER BY o_orderkey"
    whole = lambda: Window.partitionBy("o_custkey")
    seconds = lambda: Window.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)
    for key, col, sql in (
        ("row_number", lambda: F.row_number().over(w()), f"row_number() {sw})"), ("rank", lambda: F.rank().over(w()), f"rank() {sw})"), ("dense_rank", lambda: F.dense_rank().over(w()), f"dense_rank() {sw})"), ("ntile", lambda: F.ntile(3).over(w()), f"ntile(3) {sw})"),
        ("percent_rank", lambda: F.round(F.percent_rank().over(w()), 6), f"round(percent_rank() {sw}), 6)"), ("cume_dist", lambda: F.round(F.cume_dist().over(w()), 6), f"round(cume_dist() {sw}), 6)"),
        ("lag_lead", lambda: F.coalesce(F.lead("o_orderkey").over(w()), F.lit(0)) - F.coalesce(F.lag("o_orderkey").over(w()), F.lit(0)), f"coalesce(lead(o_orderkey) {sw}), 0) - coalesce(lag(o_orderkey) {sw}), 0)"),
        ("first_last_nth", lambda: F.coalesce(F.nth_value("o_orderkey", 2).over(w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), F.lit(-1)), f"coalesce(nth_value(o_orderkey, 2) {sw} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1)"),
        ("running_sum", lambda: F.coalesce(F.sum("o_orderkey").over(w().rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), f"CAST(coalesce(sum(o_orderkey) {sw} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT)"),
        ("moving_avg", lambda: F.round(F.avg("o_totalprice").over(w().rowsBetween(-2, 2)), 4), f"round(avg(o_totalprice) {sw} ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 4)"),
        ("total_share", lambda: F.round(F.col("o_totalprice") / F.sum("o_totalprice").over(whole()), 6), "round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 6)"),
    ):
        add(f"win_{key}", lambda s, d, col=col: orders(s, d).select("o_orderkey", col().alias("x")), f"SELECT o_orderkey, {sql} AS x FROM orders")
    add("win_range_frame", lambda s, d: events(s, d).select("event_id", F.count("*").over(seconds()).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")

    # scalar functions
    add("fn_string", lambda s, d: part(s, d).select("p_partkey", *(c.alias(k) for k, c in scalar.strings(F.col("p_brand")).items())),
        "SELECT p_partkey, upper(p_brand) AS up, lower(p_brand) AS low, substr(p_brand, 1, 7) AS cut, CAST(length(p_brand) AS INTEGER) AS size, CAST(instr(p_brand, '#') AS INTEGER) AS place, lpad(p_brand, 12, '*') AS left_pad, translate(p_brand, '#', '-') AS swapped, "
        "concat_ws('/', p_brand, 'x') AS joined, split_part(p_brand, '#', 1) AS first_part, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, regexp_replace(p_brand, '[0-9]', '9', 'g') AS masked, trim(concat(' ', p_brand)) AS trimmed FROM part")
    add("fn_date", lambda s, d: orders(s, d).select("o_orderkey", *(c.alias(k) for k, c in scalar.dates(F.col("o_orderdate")).items())),
        "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, "
        "strftime(CAST(o_orderdate AS DATE) + 7, '%Y-%m-%d') AS next_week, CAST(epoch(o_orderdate) AS BIGINT) AS seconds, strftime(o_orderdate, '%Y/%m/%d') AS day FROM orders")
    add("fn_math", lambda s, d: part(s, d).select("p_partkey", *(c.alias(k) for k, c in scalar.maths(F.col("p_retailprice")).items())),
        "SELECT p_partkey, CAST(ceil(p_retailprice) AS BIGINT) AS up, CAST(floor(p_retailprice) AS BIGINT) AS down, round(p_retailprice, 1) AS near, abs(-p_retailprice) AS size, round(sqrt(p_retailprice), 6) AS root, round(ln(p_retailprice), 6) AS ln, round(pow(p_retailprice, 2), 4) AS square, "
        "greatest(p_retailprice, 1000.0) AS most, least(p_retailprice, 1000.0) AS least, CAST(floor(p_retailprice) AS BIGINT) % 7 AS rest FROM part")
    add("fn_array", lambda s, d: load(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.explode(F.sequence(F.lit(1), F.lit(2))).alias("i")),
        "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS pos, CAST(unnest([1, 2]) AS INTEGER) AS i FROM embeddings")
    add("fn_map", lambda s, d: nation(s, d).select("n_nationkey", F.element_at(F.map_from_entries(F.array(F.struct(F.lit("k"), F.col("n_name")))), "k").alias("v")), "SELECT n_nationkey, n_name AS v FROM nation")
    add("fn_json", lambda s, d: events(s, d).select("event_id", F.coalesce(F.size(F.json_object_keys("props")), F.lit(0)).alias("n")), "SELECT event_id, CAST(coalesce(len(json_keys(props)), 0) AS INTEGER) AS n FROM events")
    add("fn_cond", lambda s, d: supp(s, d).select("s_suppkey", F.coalesce(F.nullif(F.col("s_nationkey"), F.lit(3)), F.lit(-1)).alias("x")), "SELECT s_suppkey, coalesce(nullif(s_nationkey, 3), -1) AS x FROM supplier")
    add("fn_hash", lambda s, d: nation(s, d).select("n_nationkey", F.md5("n_name").alias("m"), F.sha2("n_name", 256).alias("h")), "SELECT n_nationkey, md5(n_name) AS m, sha256(n_name) AS h FROM nation")
    add("fn_struct", lambda s, d: nation(s, d).select(F.struct("n_nationkey", "n_name").alias("t")).select("t.n_nationkey", F.col("t").getField("n_name").alias("name")), "SELECT n_nationkey, n_name AS name FROM nation")
    add("fn_url", lambda s, d: load(s, d, "pages").select("page_id", scalar.url_host(F.col("url")).alias("host")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages")

    # streams and their batch twins
    add("stream_tumble_batch", lambda s, d: streams.tumbling(events(s, d)), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
    add("stream_tumble", lambda s, d: streams.drain(streams.tumbling(streams.events_stream(s, d)), "complete"), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
    add("stream_slide", lambda s, d: streams.drain(streams.sliding(streams.events_stream(s, d)), "complete"),
        "SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY ALL")
    add("stream_session_batch", lambda s, d: streams.sessions(events(s, d)),
        "WITH t AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events), "
        "g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM t) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, k")
    add("stream_session", lambda s, d: streams.drain(streams.sessions(streams.events_stream(s, d)), "append"),
        "WITH t AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events), "
        "g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM t), "
        "w AS (SELECT user_id, min(ts) AS start, max(ts) AS last, count(*) AS n FROM g GROUP BY user_id, k) "
        "SELECT user_id, start, n FROM w WHERE last + INTERVAL 2 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
    add("stream_watermark", lambda s, d: streams.drain(streams.without_late(streams.events_stream(s, d)), "append"),
        "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1 HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
    add("stream_modes", lambda s, d: streams.in_modes(streams.events_stream(s, d), streams.tumbling),
        "SELECT mode, date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events, (VALUES ('complete'), ('update')) AS m(mode) GROUP BY ALL")
    add("stream_static_join", lambda s, d: streams.drain(streams.stream_static_join(streams.events_stream(s, d).select("event_id", F.col("user_id").alias("k")), cust(s, d).select(F.col("c_custkey").alias("k"), "c_nationkey"), "k")),
        "SELECT user_id AS k, event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey")
    add("stream_stream_join", lambda s, d: streams.drain(streams.stream_stream_join(streams.events_stream(s, d), streams.events_stream(s, d))),
        "SELECT a.user_id AS u, a.event_id AS i, b.event_id AS j FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")
    add("stream_dedup", lambda s, d: streams.drain(streams.deduplicated(streams.events_stream(s, d).select("event_id", "ts")).select("event_id")), "SELECT DISTINCT event_id FROM events")
    add("stream_heavy_values", lambda s, d: streams.drain(streams.heavy_tracker(streams.events_stream(s, d), "user_id", 64)), "SELECT user_id AS v, count(*) AS n FROM events GROUP BY user_id HAVING count(*) >= 64")

    # user functions
    add("udf_scalar", lambda s, d: nation(s, d).select("n_nationkey", udfs.parity_udf()("n_nationkey").alias("odd")), "SELECT n_nationkey, n_nationkey % 2 AS odd FROM nation")
    add("udf_pandas", lambda s, d: cust(s, d).select("c_custkey", udfs.doubled_udf()("c_custkey").alias("twice")), "SELECT c_custkey, 2 * c_custkey AS twice FROM customer")
    add("udaf_range", lambda s, d: cust(s, d).groupBy("c_nationkey").agg(F.round(udfs.value_range()("c_acctbal"), 4).alias("spread")), "SELECT c_nationkey, round(max(c_acctbal) - min(c_acctbal), 4) AS spread FROM customer GROUP BY c_nationkey")
    add("udf_map_batches", lambda s, d: udfs.emit_batches(cust(s, d), "c_custkey").agg(F.sum("rows").alias("n"), F.sum("total").alias("total")), "SELECT count(*) AS n, CAST(sum(c_custkey) AS BIGINT) AS total FROM customer")
    add("udf_group_map", lambda s, d: udfs.best_per_group(cust(s, d).select("c_nationkey", "c_acctbal"), "c_nationkey", "c_acctbal"), "SELECT c_nationkey, max(c_acctbal) AS best FROM customer GROUP BY c_nationkey")
    add("udf_cogroup", lambda s, d: udfs.paired_counts(cust(s, d).select(F.col("c_nationkey").alias("n")), supp(s, d).select(F.col("s_nationkey").alias("n")), "n"),
        "SELECT coalesce(a.n, b.n) AS n, coalesce(x, 0) AS left_rows, coalesce(y, 0) AS right_rows FROM (SELECT c_nationkey AS n, count(*) AS x FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS n, count(*) AS y FROM supplier GROUP BY 1) b ON a.n = b.n")

    def tables(s: SparkSession, sql: str) -> DataFrame:
        udfs.register_udtfs(s)
        return s.sql(sql)

    add("udtf_families", lambda s, d: tables(s, "SELECT * FROM join_families('A(x,y), B(y,z), C(z,w)') WHERE length(subset) > 1"), "SELECT * FROM (VALUES (0, '1,2'), (0, '1,3'), (0, '2,3')) AS t(family, subset)")
    add("udtf_edge_cover", lambda s, d: tables(s, "SELECT * FROM edge_cover('A:9(x,y), B:9(y,z), C:9(x,z)')"), "SELECT * FROM (VALUES ('A', 0.5::DOUBLE), ('B', 0.5::DOUBLE), ('C', 0.5::DOUBLE)) AS t(rel, weight)")
    add("udtf_branch_table", lambda s, d: tables(s, "SELECT leaf FROM branch_table('A:90(x,y), B:90(y,z), C:9(z,w)', 8, 4)"), "SELECT * FROM (VALUES ('A'), ('C')) AS t(leaf)")

    def rule(s: SparkSession, d: str) -> DataFrame:
        from ajx.plans.sqlfront import acyclic_sql

        cust(s, d).select("c_custkey", "c_nationkey").createOrReplaceTempView("rule_cn")
        nation(s, d).select("n_nationkey", "n_regionkey").createOrReplaceTempView("rule_nr")
        return acyclic_sql(s, "rule_cn(c, n), rule_nr(n, r) -> count by r")

    add("sql_rule", rule, "SELECT n_regionkey AS r, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
