"""Lattices, laws and the taxonomy come from the given tables."""

import duckdb
import pytest

from semipath import catalog

NAMES = ("lattice_covers_60", "lattice_embedding_60", "lattice_irreducibles_60", "law_checks", "taxonomy")


@pytest.mark.parametrize("name", NAMES)
def test_query_reads_its_table(spark, sf, name, tmp_path):
    out = catalog.queries()[name](spark, sf)
    rows = sorted(tuple(r) for r in out.collect())
    if name in catalog.oracle_sql():
        con = duckdb.connect()
        con.execute(f"CREATE VIEW orders AS FROM '{sf}/orders.parquet'")
        assert rows == sorted(con.sql(catalog.oracle_sql()[name]).fetchall())
    else:
        assert len(rows) == 19 and all(r["holds_on_edges"] for r in out.collect())
    with pytest.raises(Exception, match="orders"):  # PATH_NOT_FOUND
        catalog.queries()[name](spark, str(tmp_path))
