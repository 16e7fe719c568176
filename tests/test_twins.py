"""A few queries against their DuckDB twins, streams against their batch, and the entry point."""

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = ["tok_positions", "hidden_multi", "topk_exact", "contam_seq", "mass_by_seq", "detox_report", "m_auc", "m_token_f1", "base_shingles", "ngram_counts", "fn_string", "join_theta_cosine", "ivf_full_probe", "ivf_assign", "ivf_search", "pq_codes", "pq_adc", "lsh_candidates", "pca_gram", "detox_budget", "audit_end_to_end", "base_latent_knn_tok", "stream_tumbling", "stream_sessions"]
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(x):
    return None if x is None or x != x else round(float(x), 6) if isinstance(x, float) else x


def compare(spark, sf, name, query, sql):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    rel = con.execute(sql)
    names = [c[0] for c in rel.description]
    want = sorted((tuple(plain(v) for v in r) for r in rel.fetchall()), key=repr)
    df = query(spark, sf)
    assert sorted(df.columns) == sorted(names), name
    got = sorted((tuple(plain(v) for v in r) for r in df.select(*names).collect()), key=repr)
    assert got == want, name


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, sf, name):
    compare(spark, sf, name, entry.queries()[name], entry.oracle_sql()[name])


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_twin_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
