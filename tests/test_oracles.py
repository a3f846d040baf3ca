"""Queries against DuckDB on the same tables."""

from __future__ import annotations

import decimal
import datetime
import math

import duckdb
import pytest

from reclink.plans import linkqueries, tablequeries
from reclink.streaming import streamqueries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
LINK = ["quality_coexistence", "abbreviation_scores", "encode_closed_alphabet", "encode_open_simple", "suggest_width", "full_linkage_empty", "assign_greedy", "link_components", "household_pass", "metaphone_keys", "phonetic_pt_keys", "dense_kernel_file_links", "encode_kernel", "group_kernel", "pruning_candidates", "quality_registry_missing", "quality_select_fields", "standardize_documents", "encode_k2", "encode_keyed", "full_linkage", "full_linkage_pairwise_drop", "multibit_links", "sorted_neighbourhood", "plaintext_links", "tb_mart", "incidence_by_benefit", "longitudinal_links", "document_links", "embedding_links"]
CASES = [(linkqueries, n) for n in LINK] + [(tablequeries, n) for n in tablequeries.ORACLES] + [(streamqueries, n) for n in ("stream_tumbling", "stream_once", "stream_late", "stream_mart", "stream_linkage")]


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else float(f"{v:.9g}")
    if isinstance(v, decimal.Decimal) or isinstance(v, int) and not isinstance(v, bool):
        return float(f"{float(v):.9g}")
    if isinstance(v, datetime.datetime):
        return str(v.replace(tzinfo=None))
    return str([plain(x) for x in v]) if isinstance(v, (list, tuple)) else v


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    return c


@pytest.mark.parametrize("module,name", CASES, ids=[n for _, n in CASES])
def test_query_equals_sql(spark, tiny, con, module, name):
    df = module.QUERIES[name](spark, tiny)
    columns = sorted(df.columns)
    r = con.execute(module.ORACLES[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == columns
    want = sorted(repr(tuple(plain(row[names.index(c)]) for c in columns)) for row in r.fetchall())
    got = sorted(repr(tuple(plain(row[c]) for c in columns)) for row in df.collect())
    assert got == want
