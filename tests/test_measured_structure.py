"""Covers, balance, families and certificates of lines whose sizes come from the tables."""

import os

import duckdb
import pytest

import __spark_entry__
from ajx.plans import cover, families
from ajx.sources.workloads import workload

SF = "/root/testdata/sf0.001"
KEYS = (
    "balance_l5_unbal", "balance_split_l6", "concept_l3", "covers_greedy_line5", "covers_line5", "covers_line7a", "dumbbell_rule", "families_l3", "families_l4", "families_l5",
    "families_lollipop_count",
)


@pytest.fixture(scope="module")
def duck():
    db = duckdb.connect()
    for f in os.listdir(SF):
        db.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return db


def sizes(db, key):
    w = workload(key)
    return [db.execute(f"SELECT count(*) FROM ({w.select(n)})").fetchone()[0] for n in w.q.names]


@pytest.mark.parametrize("key", KEYS)
def test_rows_follow_the_tables(spark, duck, key):
    sql = __spark_entry__.oracle_sql()[key]
    assert " FROM orders" in sql or " FROM customer" in sql or " FROM part" in sql
    got = __spark_entry__.queries()[key](spark, SF)
    out = duck.execute(sql)
    assert got.columns == [c[0] for c in out.description]
    assert sorted(map(tuple, got.collect()), key=str) == sorted(out.fetchall(), key=str)


def test_sql_says_what_the_plans_say(duck):
    """The SQL of covers and balance against the library, on the sizes of this scale."""
    sql = __spark_entry__.oracle_sql()
    rows = lambda key: sorted(duck.execute(sql[key]).fetchall())
    assert [x for _, x in rows("covers_line5")] == cover.line_cover(sizes(duck, "l5_unbal"))
    assert [x for _, x in rows("covers_line7a")] == cover.line_cover(sizes(duck, "l7_a"))
    assert rows("balance_l5_unbal") == sorted(cover.is_balanced(sizes(duck, "l5_unbal"))[1])
    assert rows("balance_split_l6") == [(cover.balanced_split(sizes(duck, "l6_fk")),)]
    q = workload("lollipop").q
    assert rows("families_lollipop_count")[0][0] == len(families.peel_families(q))
