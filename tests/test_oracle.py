"""Registered queries against DuckDB on the smallest tables."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.errors import AnalysisException

import __spark_entry__ as E
from widetrees.catalog.registry import ORACLE, QUERIES
from widetrees.sources.tables import TABLES

#: Learned on too few rows at this size: checked at the next one by the correctness gate.
TOO_SMALL = {"train_docs_auc", "train_quality_auc", "train_lang_auc", "train_basket_auc", "train_bigrams_auc", "embedding_null_auc", "exp_systems"}
NAMES = sorted(set(ORACLE) - TOO_SMALL)


def rows(df: pd.DataFrame) -> list[tuple]:
    def plain(v):
        if v is None or v is pd.NA or (isinstance(v, float) and np.isnan(v)):
            return None
        return float(v) if isinstance(v, (int, float, np.number)) and not isinstance(v, (bool, np.bool_)) else bool(v) if isinstance(v, (bool, np.bool_)) else str(v)

    return sorted((tuple(map(plain, r)) for r in df[sorted(df.columns)].itertuples(index=False)), key=repr)


@pytest.fixture(scope="module")
def duck(sf_small):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf_small}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, sf_small, name):
    got, want = QUERIES[name](spark, sf_small).toPandas(), duck.sql(ORACLE[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


#: Once made their data up; lineitem, orders or events carry the same job now.
ON_TABLES = ["cte_recursive", "features_sampled", "join_cross_small", "null_semantics", "p_sweep_model", "param_layout", "pull_size", "stream_late_data", "synthetic_wide", "table1_cost_model"]


@pytest.mark.parametrize("name", ON_TABLES)
def test_query_needs_its_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()


def test_registry_is_consistent():
    assert set(E.oracle_sql()) <= set(E.queries())
    assert len(E.queries()) > 160


def test_entry(spark):
    df = E.entry(spark)
    assert df.columns == ["row_id", "label", "margin", "prob"] and df.count() > 0
