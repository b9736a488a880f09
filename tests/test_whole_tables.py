"""Relational queries over whole tables, compared with their SQL."""

from collections import Counter

import duckdb
import pytest

from graphdigest.queries import relational
from tests.conftest import SMALL

NAMES = ["join_nulleq_whole", *[f"set_{x}_whole" for x in ("union", "union_all", "intersect", "intersect_all", "except", "except_all")]]


@pytest.mark.parametrize("name", NAMES)
def test_whole_tables_are_read(spark, name):
    con = duckdb.connect()
    for t in ("documents", "labels", "customer", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    want = Counter(con.execute(relational.ORACLE[name]).fetchall())
    got = relational.QUERIES[name](spark, SMALL)
    assert Counter(map(tuple, got.collect())) == want
    if name == "join_nulleq_whole":
        assert max(d for d, _ in want) >= 40 and sum(want.values()) == con.execute("SELECT count(*) FROM labels").fetchone()[0]
