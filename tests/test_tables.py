"""Queries that once made their data up follow the given tables: on changed tables they give what SQL gives there."""

from pathlib import Path

import pytest

from noisyseq.plans import catalog

DATA = Path("/root/testdata/sf0.001")
#: Query, the table it reads, and what is kept of it.
READ = {
    "bound_columns": ("orders", "o_custkey % 2 = 0"),
    "chernoff_table": ("orders", "o_custkey % 2 = 0"),
    "children_patterns": ("events", "user_id <= 2"),
    "covered_patterns": ("events", "user_id <= 5"),
    "group_noise_matrix": ("part", "p_brand < 'Brand#2'"),
    "halfway_layer": ("documents", "doc_id < 60"),
    "hidden_substitution": ("events", "user_id <= 5"),
    "immediate_subpatterns": ("events", "user_id <= 5"),
    "log_match_fig4": ("events", "user_id <= 5"),
    "match_fig4_k1": ("lineitem", "l_orderkey % 3 = 0"),
    "match_fig4_k2": ("lineitem", "l_orderkey % 3 = 0"),
    "match_fig4_k4": ("lineitem", "l_orderkey % 3 = 0"),
}


@pytest.mark.parametrize("name", READ)
def test_query_follows_its_table(spark, tmp_path, name):
    duckdb = pytest.importorskip("duckdb")
    con, (changed, kept) = duckdb.connect(), READ[name]
    for at in DATA.glob("*.parquet"):
        if at.stem == changed:
            con.sql(f"COPY (SELECT * FROM '{at}' WHERE {kept}) TO '{tmp_path / at.name}' (FORMAT parquet)")
        else:
            (tmp_path / at.name).symlink_to(at)
        con.sql(f"CREATE VIEW {at.stem} AS SELECT * FROM '{tmp_path / at.name}'")
    whole, found = (catalog.queries()[name](spark, str(x)) for x in (DATA, tmp_path))
    columns = sorted(found.columns)
    rows = lambda df: sorted(tuple(str(r[c]) for c in columns) for r in df.collect())
    own, truth = rows(found), con.sql(catalog.oracle_sql()[name])
    assert own == sorted(tuple(map(str, r)) for r in truth.select(*(f'"{c}"' for c in columns)).fetchall())
    assert own != rows(whole)
