"""The entry module, and a few queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry
from rootweave.sources.tables import TABLES

SOME = ["cc_labels_w_chain", "cc_sizes_w_turns", "start_first_smaller", "hook_election", "variant_own_id_single_skip", "bins_profile", "rollup_components", "semi_active", "stream_sessions"]


def test_every_oracle_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    want = con.sql(entry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    assert sorted(map(repr, map(tuple, df.select(*cols).collect()))) == sorted(map(repr, want.select(*[f'"{c}"' for c in cols]).fetchall()))
