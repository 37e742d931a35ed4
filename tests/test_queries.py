"""One query of each kind against its SQL on the smallest tables; the others are held against theirs on larger ones."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = (
    "example_visible", "example_global_transfers", "example_placement", "program_size", "ledger_visible", "ledger_mirror_gaps", "ledger_origin", "ledger_origin_edits_all", "ledger_paths",
    "ledger_hub_frontier", "replica_rows_k", "docs_origin_trust", "chat_chain", "docs_from_benchmark", "asof_origin", "peer_rollup", "top_spreaders", "never_copied", "last_received_before_delete", "edits_by_rules",
)


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, db, name):
    got = entry.queries()[name](spark, SF)
    want = db.sql(entry.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    as_rows = lambda rows, names: sorted(repr([str(r[names.index(c)]) for c in cols]) for r in rows)
    assert as_rows([tuple(r) for r in got.collect()], got.columns) == as_rows(want.fetchall(), want.columns)


def test_entry(spark):
    assert entry.entry(spark).columns == ["peer"]
