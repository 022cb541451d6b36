"""Every registered query with an oracle against DuckDB, on the smallest tables."""

import math

import duckdb
import pandas as pd
import pytest

from blockdex.queries import ORACLES, QUERIES

QUICK = ["coll_summary", "vocab_cf_df", "stop_words", "boundaries_full_k64", "boundaries_random_fixed", "boundaries_area", "block_assign_gram3", "block_deviation", "inverted_tiered", "growth_waste", "cache_sim_2way", "ranks_mtf", "ranks_mtf_refined", "bits_by_stream", "encode_roundtrip", "sigma_shares", "update_hybrid", "growth_stats", "facets", "near_query", "fuzzy_join", "graph_pattern", "events_session", "index_after_updates"]


def plain(v):
    if v is None or v is pd.NaT or (isinstance(v, float) and math.isnan(v)):
        return None
    return round(float(v), 4) if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)


def rows(df):
    cols = sorted(df.columns)
    return sorted((tuple(plain(v) for v in r) for r in df[cols].itertuples(index=False)), key=repr)


@pytest.fixture(scope="session")
def con(sf):
    c = duckdb.connect()
    c.sql("set timezone = 'UTC'")
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_its_oracle(name, spark, sf, con):
    assert rows(QUERIES[name](spark, sf).toPandas()) == rows(con.sql(ORACLES[name]).df())
