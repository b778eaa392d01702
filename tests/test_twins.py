"""A part of the registered queries against their SQL twins on the smallest tables."""

import math

import duckdb
import pandas as pd
import pytest

from segspark import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["sentences_flat", "gold_composites", "windows_sp", "windows_ss4", "cohesion_predictions", "weights_loss", "aggregated_linear", "prf_overall", "overlap_ablation", "chunks", "tiling_lexical", "top_chunk_exact", "stream_sentences", "weighting_selected_test", "overlap_by_capacity_test", "vector_self_topk", "tiling_embedding", "stream_sessions", "stream_deduplicated", "split_by_text", "rel_join_asof", "session_segments", "rel_cube"]


def rows(frame):
    def cell(x):
        if x is None or x is pd.NA or x is pd.NaT or isinstance(x, float) and math.isnan(x):
            return "null"
        if type(x).__name__ in ("bool", "bool_"):
            return str(bool(x))
        return f"{float(x):.9g}" if isinstance(x, int | float) or getattr(getattr(x, "dtype", None), "kind", "") in "if" and hasattr(x, "dtype") else str(x)

    return sorted(tuple(map(cell, r)) for r in frame[sorted(frame.columns)].itertuples(index=False))


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got, want = registry.queries()[name](spark, sf).toPandas(), con.execute(registry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and rows(got) == rows(want)


def test_every_twin_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_entry_without_the_optional_parts():
    import __spark_entry__ as e

    assert "prf_overall" in e.queries() and set(e.oracle_sql()) <= set(e.queries())
