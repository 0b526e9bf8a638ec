"""The driver contract: names, and SQL against some of the queries."""

import os

import duckdb
import pytest
from conftest import SF

import __spark_entry__ as entry
from agglib import queries as Q

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{SF}/{t}.parquet"):
            c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return c


def test_entry_has_rows_and_a_stable_schema(spark):
    df = entry.entry(spark)
    assert df.columns == ["query_id", "stat", "value", "n", "path", "nodes", "base_rows", "filled_chunks"] and df.count() == 20


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and set(Q.ORACLE_SQL) <= set(Q.QUERIES)
    assert set(Q.QUERIES) - set(Q.ORACLE_SQL) == {"access_by_mode", "scaling_rows", "scaling_columns", "chunk_sweep", "depth_and_choice_ablation", "pressure_run"}


@pytest.mark.parametrize("name", ["stat_corr", "stat_pairs_with_nulls", "leaf_sums_lineitem", "tree_nodes_orders", "cover_nodes_small", "cost_eqs", "hourly_biweekly_var", "workload_Zplus_answers", "online_access_counts", "update_answers", "delete_answers", "ml_gnb_params", "moving_chunks", "as_of_positions"])
def test_queries_equal_sql(spark, con, name):
    df = Q.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    rel = con.execute(Q.ORACLE_SQL[name])
    at = [d[0] for d in rel.description]
    assert sorted(at) == cols
    want = sorted((tuple(r[at.index(c)] for c in cols) for r in rel.fetchall()), key=str)
    assert sorted((tuple(r[c] for c in cols) for r in df.collect()), key=str) == want


def _vectors(con):
    import numpy as np

    rows = con.execute("SELECT vec_id, label::VARCHAR, embedding FROM embeddings ORDER BY vec_id").fetchall()
    return [r[0] for r in rows], np.array([r[1] for r in rows]), np.floor(np.array([r[2] for r in rows], float) * 1e6 + 0.5) / 1e6


def test_cf_predicts_every_row_and_dimension(spark, con):
    import numpy as np

    _, _, x = _vectors(con)
    got = {(r["row"], r["item"]): r.estimate for r in Q.ml_cf_predict(spark, SF).collect()}
    corr, off, mean = np.corrcoef(x.T), x - x.mean(axis=0), x.mean(axis=0)
    assert len(got) == x.size
    for i, c in enumerate(Q.DIMS):
        best = sorted((j for j in range(len(Q.DIMS)) if j != i), key=lambda j: (-corr[i, j], Q.DIMS[j]))[:7]
        want = mean[i] + off[:, best] @ corr[i, best] / np.abs(corr[i, best]).sum()
        assert np.allclose([got[k, c] for k in range(len(x))], want, atol=2e-6)


def test_gnb_learns_and_predicts_on_all_dimensions(spark, con):
    import numpy as np

    ids, labels, x = _vectors(con)
    names = sorted(set(labels))
    model = {(r["class"], r["col"]): r for r in Q.ml_gnb_params_labels(spark, SF).collect()}
    assert len(model) == len(names) * len(Q.DIMS)
    mean, var = (np.array([f(x[labels == n], axis=0) for n in names]) for f in (np.mean, np.var))
    assert np.allclose([[model[n, c]["mean"] for c in Q.DIMS] for n in names], mean, atol=1e-7)
    assert np.allclose([[model[n, c]["var"] for c in Q.DIMS] for n in names], var, atol=1e-7)
    prior = np.array([(labels == n).mean() for n in names])
    score = np.log(prior) + np.stack([(-0.5 * np.log(2 * np.pi * v) - (x - m) ** 2 / (2 * v)).sum(axis=1) for m, v in zip(mean, var, strict=True)], axis=1)
    want = dict(zip(ids, np.array(names)[score.argmax(axis=1)], strict=True))
    assert {r.vec_id: r["class"] for r in Q.ml_gnb_predict(spark, SF).collect()} == want


def test_deletions_reach_as_far_at_every_scale(spark):
    from conftest import SF_SMALL

    rows = Q.table(spark, SF_SMALL, "orders").count()
    got = {r.chunk: r.invalid for r in Q.invalid_counts(spark, SF_SMALL).collect()}
    assert sum(got.values()) == sum(p % 37 == 5 for p in range(rows * 14 // 15))
