"""Oracles hold data: each reads a table, gives rows, and not only zeros, so that agreeing with it says something."""

import duckdb
import pytest

from graphdigest.queries import facade, graph, relational, streams, studies

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Neither reads a table: a recursive query of its own, and a generated source.
OWN = {"cte_recursive", "io_generated"}
ORACLES = {n: t for m in (graph, relational, streams, studies, facade) for n, t in m.ORACLE.items()}


@pytest.fixture(scope="module")
def con():
    out = duckdb.connect()
    for t in TABLES:
        out.execute(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.01/{t}.parquet'")
    return out


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_oracle_holds_data(con, name):
    found = con.execute(ORACLES[name])
    numbers = {i for i, c in enumerate(found.description) if c[0] in ("pid", "u")}  # names, not counts
    rows = [[x for i, x in enumerate(r) if i not in numbers or len(r) == 1] for r in found.fetchall()]
    assert rows and any(x not in (None, 0, 0.0) for r in rows for x in r)
    if len(rows) == 1:  # counts: none of them may be nothing but zeros
        assert all(x != 0 for x in rows[0] if isinstance(x, int) and not isinstance(x, bool))
    assert name in OWN or any(t in ORACLES[name] for t in TABLES)


def test_every_oracle_has_its_query():
    names = {n for m in (graph, relational, streams, studies, facade) for n in m.QUERIES}
    assert set(ORACLES) <= names
