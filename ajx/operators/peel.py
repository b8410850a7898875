"""The general scheme: peel buds, islands and leaves one relation at a time, for all contexts at once.

The driver walks the query, never the data.  What the recursion would do per chunk or per
heavy value is a context column: a relation that carries it takes part in those contexts
only, one that does not takes part in all.  Two relations join on shared attributes and
shared contexts.  A context is a function of one outer tuple, so every result arises in
exactly one full context, whatever the memory size, the buckets or the order.

`peel_count` is the scheme for a consumer that only counts results per value of some attributes.  The order of peeling and
the split into heavy values and light ones stay, but what a chunk adds to a count is a sum over its tuples: chunks of a leaf
are added up into a weight column when they are read, instead of being met by copies of the rest.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from ajx.operators.chunks import ROWS_PER_TASK, chunk_heavy, chunk_plain, degrees, heavy_values, light_map, meet_chunks, meet_dealt, tasks_for
from ajx.operators.reduce import Rels, reduced
from ajx.plans.hypergraph import JoinQuery, NotAcyclic, classify, components, drop_attr, drop_rels, is_berge_acyclic, join_attrs, neighbours, restrict


@dataclass(frozen=True)
class EmitConf:
    mem_tuples: int = 64
    block_tuples: int = 16
    buckets: int | None = None  # tasks that pack light values; None: from the measured number of values
    max_branches: int = 64  # beyond, heavy values are packed whole, and the plan says so
    skew: bool = True
    rows_per_task: int = ROWS_PER_TASK  # a hot value of more rows is split on both sides
    results_per_task: int | None = None  # the outermost join is dealt out by its results, which are counted first; None: as Spark deals it


WEIGHT = "_w"  # of a row that stands for several results


@dataclass(frozen=True)
class Tagged:
    """A relation or partial result with the context columns it carries."""

    df: DataFrame
    attrs: frozenset[str]
    ctx: tuple[str, ...] = ()
    part: bool = False  # rows were left to another branch: the relation's statistics are of more than these

    @property
    def payload(self) -> list[str]:
        return [c for c in self.df.columns if c not in self.attrs and c not in self.ctx and c != WEIGHT]


def meet(a: Tagged, b: Tagged) -> Tagged:
    on = sorted(a.attrs & b.attrs) + [c for c in a.ctx if c in b.ctx]
    both = WEIGHT in a.df.columns and WEIGHT in b.df.columns
    right = b.df.withColumnRenamed(WEIGHT, "_w2") if both else b.df
    df = a.df.join(right, on) if on else a.df.crossJoin(right)
    if both:
        df = df.withColumn(WEIGHT, F.col(WEIGHT) * F.col("_w2")).drop("_w2")
    return Tagged(df, a.attrs | b.attrs, (*a.ctx, *(c for c in b.ctx if c not in a.ctx)))


@dataclass(frozen=True)
class Deal:
    """How the outermost join is dealt out: parts of the values of many results, number of tasks, and the side that is copied."""

    hot: DataFrame
    tasks: int
    copy_outer: bool


@dataclass
class Statistics:
    """Sizes, and for each relation and join attribute whether there are heavy and light values."""

    n: dict[str, int] = field(default_factory=dict)
    heavy: dict[tuple[str, str], int] = field(default_factory=dict)
    values: dict[tuple[str, str], int] = field(default_factory=dict)


def measure(q: JoinQuery, rels: Rels, mem: int) -> Statistics:
    """One job, and one scan of each relation, for all sizes and heavy counts."""
    union = None
    for r in q.rels:
        names = join_attrs(q, r.name) or [None]
        cells = F.array(*(F.struct(F.lit(v or "").alias("v"), (F.col(v).cast("string") if v else F.lit("")).alias("x")) for v in names))
        degree = rels[r.name].select(F.explode(cells).alias("c")).groupBy("c.v", "c.x").agg(F.count("*").alias("_k"))
        part = degree.groupBy("v").agg(F.sum("_k").alias("n"), F.count(F.when(F.col("_k") >= mem, 1)).alias("h"), F.count("*").alias("d"))
        part = part.select(F.lit(r.name).alias("rel"), "v", "n", "h", "d")
        union = part if union is None else union.unionAll(part)
    out = Statistics({r.name: 0 for r in q.rels}, *({(r.name, v): 0 for r in q.rels for v in join_attrs(q, r.name)} for _ in range(2)))
    for row in union.collect():
        out.n[row["rel"]] = row["n"]
        if row["v"]:
            out.heavy[row["rel"], row["v"]], out.values[row["rel"], row["v"]] = row["h"], row["d"]
    return out


class Peeler:
    def __init__(self, conf: EmitConf, stats: Statistics, choose):
        self.conf, self.stats, self.choose = conf, stats, choose
        self.depth, self.branches, self.script = 0, 1, []
        self.deals: dict[str, Deal] = {}  # by chunk column

    def solve(self, q: JoinQuery, rels: dict[str, Tagged]) -> Tagged:
        parts = components(q)
        if len(parts) > 1:
            done = sorted((self.solve(restrict(q, p), rels) for p in parts), key=lambda t: -len(t.ctx))
            out = done.pop(0)
            while done:  # parts with a common context first; without one the part is an island of the outer loop
                near = next((t for t in done if set(t.ctx) & set(out.ctx)), None)
                if near is None:
                    out = self.island(out, done.pop(0))
                else:
                    done.remove(near)
                    out = meet(out, near)
            return out
        if len(q.rels) == 1:
            return rels[q.names[0]]
        role = classify(q)
        bud = next((n for n in q.names if role[n] == "BUD"), None)
        if bud:
            self.script.append((bud, "bud"))
            return self.bud(q, rels, bud)
        e = self.choose(q, [n for n in q.names if role[n] == "LEAF"], self.stats)
        self.script.append((e, "leaf"))
        return self.leaf(q, rels, e)

    def island(self, rest: Tagged, isle: Tagged) -> Tagged:
        """Chunks of the island are the outer loop; the rest is copied to each."""
        self.depth += 1
        ck = f"_c{self.depth}"
        outer = chunk_plain(isle.df, self.conf.mem_tuples, out=ck)
        df = rest.df.crossJoin(outer.select(ck).distinct()).join(outer, [ck]).drop(ck)  # the results themselves are that many
        return Tagged(df, rest.attrs | isle.attrs, (*rest.ctx, *isle.ctx))

    def bud(self, q: JoinQuery, rels: dict[str, Tagged], bud: str) -> Tagged:
        """Without payload or contexts of its own a bud is a filter; otherwise its columns go along with a neighbour."""
        host, small = sorted(neighbours(q, bud))[0], rels[bud]
        if not small.payload and set(small.ctx) <= set(rels[host].ctx):
            on = [*small.attrs, *small.ctx]
            joined = replace(rels[host], df=rels[host].df.join(small.df.select(*on).distinct(), on, "left_semi"))
        else:
            joined = meet(rels[host], small)
        return self.solve(drop_rels(q, bud), {**rels, host: joined})

    def leaf(self, q: JoinQuery, rels: dict[str, Tagged], e: str) -> Tagged:
        (v,) = join_attrs(q, e)
        leaf, mem = rels[e], self.conf.mem_tuples
        hot = self.stats.heavy.get((e, v), 1) > 0 and self.conf.skew
        if hot and self.branches >= self.conf.max_branches:
            hot = False
            self.script.append((e, "heavy values packed whole: max_branches"))
        all_hot = hot and not leaf.ctx and not leaf.part and self.stats.heavy.get((e, v), 0) == self.stats.values.get((e, v), -1)
        self.branches += hot and not all_hot
        self.depth += 1
        level = self.depth
        if level == 1 and self.conf.results_per_task:
            self.deals |= self.dealing(q, rels, e, v, f"_c{level}")
        done = []
        if not all_hot:
            done.append(self.light(q, rels, e, v, f"_c{level}", mem, bool(hot)))
        if hot:
            done.append(self.heavy(q, rels, e, v, f"_h{level}", f"_c{level}"))
        out = done[0]
        for other in done[1:]:
            extra = [c for c in out.ctx if c not in other.ctx] + [c for c in other.ctx if c not in out.ctx]
            assert not extra, extra
            out = replace(out, df=out.df.unionByName(other.df))
        return out

    def light(self, q: JoinQuery, rels: dict[str, Tagged], e: str, v: str, ck: str, mem: int, split: bool) -> Tagged:
        """Without a heavy branch beside it, values of any size are packed whole."""
        leaf = rels[e]
        buckets = self.conf.buckets or tasks_for(self.stats.values.get((e, v)), self.conf.rows_per_task)
        where = light_map(leaf.df, v, mem, leaf.ctx, buckets, ck) if split else self.packed(leaf, v, mem, ck, buckets)
        inner = dict(rels)
        for n in neighbours(q, e):
            inner[n] = self.tag(rels[n], Tagged(where, frozenset({v}), (*leaf.ctx, ck)))
        rest = self.solve(drop_rels(q, e), inner)
        outer = Tagged(leaf.df.join(where, [*leaf.ctx, v]), leaf.attrs, (*leaf.ctx, ck))
        if deal := self.deals.get(ck):
            out = Tagged(meet_dealt(outer.df, rest.df, [v, ck], v, deal.hot, deal.tasks, deal.copy_outer), rest.attrs | leaf.attrs, rest.ctx)
        else:
            out = meet(rest, outer)
        return Tagged(out.df.drop(ck), out.attrs, tuple(c for c in out.ctx if c != ck))

    def dealing(self, q: JoinQuery, rels: dict[str, Tagged], e: str, v: str, ck: str) -> dict[str, Deal]:
        """One job counts the results of every value of v, by sums along the rest of the query; few results need no dealing."""
        per, rest = self.conf.results_per_task, drop_rels(q, e)
        whole = {r.name: replace(rels[r.name], df=rels[r.name].df.select(*sorted(r.attrs), F.lit(1).cast("long").alias(WEIGHT))) for r in rest.rels}
        counter = Counter(replace(self.conf, skew=False), self.stats, STRATEGIES["smallest"], frozenset({v}))
        inner = counter.solve(rest, whole).df.groupBy(v).agg(F.sum(WEIGHT).alias("_m"))
        load = degrees(rels[e].df, v).join(inner, v).select(v, "_m", (F.col("_n") * F.col("_m")).alias("_l"))
        big = F.col("_l") > per
        rows = load.groupBy(big.alias("_big"), F.when(big, F.col(v)).alias(v)).agg(F.sum("_l").alias("_l"), F.sum("_m").alias("_m")).collect()
        total = sum(r["_l"] for r in rows)
        if total <= per:
            return {}
        df = rels[e].df
        hot = df.sparkSession.createDataFrame([(r[v], tasks_for(r["_l"], per)) for r in rows if r["_big"]], StructType([df.schema[v], StructField("_parts", IntegerType())]))
        return {ck: Deal(hot, tasks_for(total, per), self.stats.n.get(e, 0) < sum(r["_m"] for r in rows))}

    def packed(self, leaf: Tagged, v: str, mem: int, ck: str, buckets: int) -> DataFrame:
        from pyspark.sql import Window

        deg = leaf.df.groupBy(*leaf.ctx, v).agg(F.count("*").alias("_n")).filter(F.col(v).isNotNull())
        deg = deg.withColumn("_b", F.pmod(F.xxhash64(v), F.lit(buckets)))
        order = Window.partitionBy(*leaf.ctx, "_b").orderBy(v).rowsBetween(Window.unboundedPreceding, -1)
        number = F.floor(F.coalesce(F.sum("_n").over(order), F.lit(0)) / mem).cast("long")
        return deg.select(*leaf.ctx, v, (F.col("_b") * F.lit(1 << 40) + number).alias(ck))

    def heavy(self, q: JoinQuery, rels: dict[str, Tagged], e: str, v: str, hv: str, ck: str) -> Tagged:
        """The value moves into the context, so v leaves the query and what it held together may fall apart."""
        leaf, mem = rels[e], self.conf.mem_tuples
        values = heavy_values(leaf.df, v, mem, leaf.ctx).drop("_n")
        inner = dict(rels)
        for n in neighbours(q, e):
            t = self.tag(rels[n], Tagged(values, frozenset({v}), leaf.ctx))
            inner[n] = Tagged(t.df.withColumnRenamed(v, hv), t.attrs - {v}, (*t.ctx, hv))
        rest = self.solve(drop_attr(drop_rels(q, e), v), inner)
        per_task = self.conf.rows_per_task
        ctx = tuple(c for c in rest.ctx if c != hv)
        buckets = tasks_for(self.stats.n.get(e), per_task, 16)
        outer = chunk_heavy(leaf.df.join(values, [*leaf.ctx, v], "left_semi"), v, mem, leaf.ctx, buckets, ck).withColumnRenamed(v, hv)
        if deal := self.deals.get(ck):  # all chunks of a value meet the inner rows that a task has, which travel there once
            df = meet_dealt(outer, rest.df, [hv], hv, deal.hot.withColumnRenamed(v, hv), deal.tasks, deal.copy_outer)
            return Tagged(df.withColumnRenamed(hv, v).drop(ck), rest.attrs | leaf.attrs, ctx)
        big = max(neighbours(q, e), key=lambda n: self.stats.n.get(n, 0))
        degree = None
        if self.stats.n.get(big, 0) > per_task:  # only then can a value of the inner side be too large for a task
            degree = degrees(rels[big].df, v).withColumnRenamed(v, hv)
        df = meet_chunks(outer, rest.df, [*leaf.ctx, hv], ck, degree, per_task) if not leaf.ctx else meet_chunks(outer, rest.df, [*leaf.ctx, hv], ck)
        df = df.withColumnRenamed(hv, v).drop(ck)
        return Tagged(df, rest.attrs | leaf.attrs, ctx)

    @staticmethod
    def tag(rel: Tagged, keys: Tagged) -> Tagged:
        """The relation restricted to the keys' values, in the contexts that ask for them."""
        return meet(rel, keys)


class Counter(Peeler):
    """Counts of results per combination of the attributes `by`; relations carry a weight column.

    Light values of a leaf are summed into a neighbour, heavy ones stay contexts in which the rest is solved.  An attribute of `by`
    that a leaf holds travels on as a payload column of that neighbour."""

    def __init__(self, conf: EmitConf, stats: Statistics, choose, by: frozenset[str]):
        super().__init__(replace(conf, results_per_task=None), stats, choose)  # sums are small
        self.by = by

    def added(self, t: Tagged, keep: frozenset[str]) -> Tagged:
        """Rows that agree on the attributes to keep, those of `by` and the contexts become one."""
        cols = [c for c in t.df.columns if c in keep or c in self.by or c in t.ctx]
        df = t.df.groupBy(*cols).agg(F.sum(WEIGHT).alias(WEIGHT))
        return Tagged(df if cols else df.filter(F.col(WEIGHT).isNotNull()), t.attrs & (keep | self.by), t.ctx, t.part)

    def solve(self, q: JoinQuery, rels: dict[str, Tagged]) -> Tagged:
        if len(q.rels) == 1:
            return self.added(rels[q.names[0]], frozenset())
        return super().solve(q, rels)

    def island(self, rest: Tagged, isle: Tagged) -> Tagged:
        return meet(rest, isle)  # both are sums already

    def grown(self, host: Tagged, small: Tagged, part: bool) -> Tagged:
        """The host with the weights of a summed relation; the host's rows stay what they were, apart from columns of `by`."""
        out = self.added(meet(host, small), host.attrs)
        return replace(out, attrs=host.attrs, part=part or host.part or small.part)

    def bud(self, q: JoinQuery, rels: dict[str, Tagged], bud: str) -> Tagged:
        host, small = sorted(neighbours(q, bud))[0], rels[bud]
        return self.solve(drop_rels(q, bud), {**rels, host: self.grown(rels[host], self.added(small, small.attrs), False)})

    def light(self, q: JoinQuery, rels: dict[str, Tagged], e: str, v: str, ck: str, mem: int, split: bool) -> Tagged:
        leaf = rels[e]
        if split:
            hot = heavy_values(leaf.df, v, mem, leaf.ctx).drop("_n")
            leaf = replace(leaf, df=leaf.df.join(hot, [*leaf.ctx, v], "left_anti"))
        small = replace(self.added(leaf, frozenset({v})), attrs=frozenset({v}))
        host = sorted(neighbours(q, e))[0]
        return self.solve(drop_rels(q, e), {**rels, host: self.grown(rels[host], small, split)})

    def heavy(self, q: JoinQuery, rels: dict[str, Tagged], e: str, v: str, hv: str, ck: str) -> Tagged:
        leaf = rels[e]
        values = heavy_values(leaf.df, v, self.conf.mem_tuples, leaf.ctx).drop("_n")
        inner = dict(rels)
        for n in neighbours(q, e):
            t = self.tag(rels[n], Tagged(values, frozenset({v}), leaf.ctx))
            inner[n] = Tagged(t.df.withColumnRenamed(v, hv), t.attrs - {v}, (*t.ctx, hv), rels[n].part)
        rest = self.solve(drop_attr(drop_rels(q, e), v), inner)
        hot = leaf.df.join(values, [*leaf.ctx, v], "left_semi").withColumnRenamed(v, hv)
        outer = self.added(Tagged(hot, leaf.attrs - {v}, (*leaf.ctx, hv)), frozenset())
        out = meet(rest, replace(outer, attrs=frozenset()))
        if v in self.by:
            out = Tagged(out.df.withColumnRenamed(hv, v), out.attrs | {v}, out.ctx)
        return self.added(replace(out, ctx=tuple(c for c in out.ctx if c != hv)), frozenset())


def in_order(order: list[str] | tuple[str, ...]):
    """The first leaf of the list that is one; the first leaf at all where the list has none."""
    return lambda q, leaves, stats: next((e for e in order if e in leaves), leaves[0])


STRATEGIES = {
    "first": lambda q, leaves, stats: leaves[0],
    "last": lambda q, leaves, stats: leaves[-1],
    "smallest": lambda q, leaves, stats: min(leaves, key=lambda e: (stats.n.get(e, 0), e)),
}


def _prepared(q: JoinQuery, rels: Rels, conf: EmitConf, strategy, assume_reduced: bool, stats: Statistics | None) -> tuple:
    if not is_berge_acyclic(q):
        raise NotAcyclic("combine attributes or use a pairwise plan")
    if not assume_reduced:
        rels = reduced(q, rels)
    stats = stats or measure(q, rels, conf.mem_tuples)
    if isinstance(strategy, (list, tuple)):
        choose = in_order(strategy)
    elif strategy in STRATEGIES:
        choose = STRATEGIES[strategy]
    else:
        from ajx.plans.planner import chooser

        choose = chooser(q.sized(stats.n), strategy, conf)
    return rels, stats, choose


def peel_join(q: JoinQuery, rels: Rels, conf: EmitConf = EmitConf(), strategy="best", assume_reduced: bool = False, stats: Statistics | None = None) -> DataFrame:
    """All results: one column per attribute, and the relations' other columns."""
    rels, stats, choose = _prepared(q, rels, conf, strategy, assume_reduced, stats)
    tagged = {r.name: Tagged(rels[r.name], r.attrs) for r in q.rels}
    out = Peeler(conf, stats, choose).solve(q, tagged)
    payload = [c for c in out.df.columns if c not in q.attrs]
    return out.df.select(*sorted(q.attrs), *payload)


def peel_count(q: JoinQuery, rels: Rels, by: list[str], conf: EmitConf = EmitConf(), strategy="best", assume_reduced: bool = False, stats: Statistics | None = None) -> DataFrame:
    """(by.., n): the number of results per combination of the attributes `by`, without making the results.

    A sum beyond a long is an error, never a wrong number."""
    rels, stats, choose = _prepared(q, rels, conf, strategy, assume_reduced, stats)
    tagged = {r.name: Tagged(rels[r.name].select(*sorted(r.attrs), F.lit(1).cast("long").alias(WEIGHT)), r.attrs) for r in q.rels}
    out = Counter(conf, stats, choose, frozenset(by)).solve(q, tagged)
    return out.df.groupBy(*by).agg(F.sum(WEIGHT).alias("n"))
