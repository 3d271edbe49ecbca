"""Registered queries against their SQL in DuckDB, on the smallest tables."""

import glob
import os

import duckdb
import pandas as pd
import pytest

from keytide.operators import companions
from keytide.plans import queries

SF = "/root/testdata/sf0.001"
PICKED = [*companions.QUERIES, "sigma_nat5", "sigma_lab6", "sigma_part4nokey", "sigma_nulls6", "diffset_residual_part6", "fmin_part6", "sigma_change_lab6", "edge_changes_lab6", "violations_lab6", "removal_count_part6", "majority_repair_part6", "postings_sizes_ev6", "code_audit_ord6", "candidate_keys_cust5", "normal_form_breaches_nat5", "lossless_rejoin_nat5", "reduced_group_by_nat5"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def flat(df: pd.DataFrame) -> list[tuple]:
    cols = sorted(df.columns)
    text = lambda v: "NULL" if v is None or pd.isna(v) else str(int(v)) if isinstance(v, float) and v == int(v) else str(v)
    return sorted(tuple(map(text, r)) for r in df[cols].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_its_sql(spark, duck, name):
    got, want = queries.QUERIES[name](spark, SF).toPandas(), duck.execute(queries.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert flat(got) == flat(want)


def test_every_oracle_has_its_query():
    assert set(queries.ORACLES) <= set(queries.QUERIES) and len(queries.QUERIES) > 90
