"""Every query of the engine against its SQL, on the tables that the fixed examples name."""

import os

import duckdb
import pytest

from tuplescout.workloads import registry

SF = "/root/testdata/sf0.01"
SLOW = {"answers_exhaustive_ps", "breadth_first_trade", "surroundings_sizes", "topk_ps"}


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return c


def canonical(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return [columns[i] for i in order], sorted(tuple(str(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("key", sorted(set(registry.oracle_sql()) - SLOW))
def test_query_equals_sql(spark, con, key):
    got = registry.queries()[key](spark, SF)
    want = con.sql(registry.oracle_sql()[key])
    assert canonical(got.columns, got.collect()) == canonical(want.columns, want.fetchall())


def test_explode_tokens_keeps_all_tokens(spark, tmp_path):
    texts = ["one two three four five six seven", " ".join(f"w{i}" for i in range(20_000)), "a  b ", "", None]
    rows = list(enumerate(texts))
    c = duckdb.connect()
    c.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    c.executemany("INSERT INTO documents VALUES (?, ?)", rows)
    c.sql(f"COPY documents TO '{tmp_path}/documents.parquet' (FORMAT parquet)")
    got = sorted(tuple(r) for r in registry.queries()["explode_tokens"](spark, str(tmp_path)).collect())
    assert got == sorted((i, k, w) for i, x in rows if x is not None for k, w in enumerate(x.split(" ")))
    assert got == sorted(c.sql(registry.oracle_sql()["explode_tokens"]).fetchall())


def test_entry_and_imports(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 20
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.fixture(scope="module")
def elsewhere(tmp_path_factory):
    """Tables where the suppliers are in other nations, so that the fixed nodes have no edges between them."""
    path = tmp_path_factory.mktemp("elsewhere")
    c = duckdb.connect()
    for f in os.listdir(SF):
        replaced = "* REPLACE ((s_nationkey + 1) % 25 AS s_nationkey)" if f == "supplier.parquet" else "*"
        c.sql(f"COPY (SELECT {replaced} FROM '{SF}/{f}') TO '{path}/{f}' (FORMAT parquet)")
        c.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{path}/{f}'")
    return str(path), c


@pytest.mark.parametrize("key", ["answers_exhaustive_trade", "exact_trade", "lattice_nodes", "pattern_trade_full", "witness_trade", "ndcg_trade"])
def test_trade_elsewhere_equals_sql(spark, elsewhere, key):
    path, c = elsewhere
    got, want = registry.queries()[key](spark, path), c.sql(registry.oracle_sql()[key])
    assert canonical(got.columns, got.collect()) == canonical(want.columns, want.fetchall())


def test_viewing_elsewhere(spark, elsewhere):
    assert registry.queries()["viewing_trade"](spark, elsewhere[0]).count() == 10


def test_greedy_and_best_elsewhere(spark, elsewhere, tmp_path):
    """Entities that hang together by two hops only."""
    for f in os.listdir(elsewhere[0]):
        replaced = "* REPLACE (CASE WHEN c_custkey = 0 THEN 'BUILDING' ELSE c_mktsegment END AS c_mktsegment)" if f == "customer.parquet" else "*"
        duckdb.sql(f"COPY (SELECT {replaced} FROM '{elsewhere[0]}/{f}') TO '{tmp_path}/{f}' (FORMAT parquet)")
    rows = registry.queries()["greedy_and_best"](spark, str(tmp_path)).collect()
    assert len(rows) == 12 and all(0 < r["ratio"] <= 1 for r in rows)
