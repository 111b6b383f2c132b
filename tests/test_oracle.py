"""Every query that SQL can express gives the rows of its SQL on DuckDB."""

import pytest

from patternlens import registry
from tests.conftest import MEDIUM, SMALL

SLOW = {"w9_corr"}
#: Fitted states that are the planted ones if there is enough traffic.
AT_MEDIUM = {"w5_states"}


def cell(v):
    if isinstance(v, float):
        return round(v, 6) + 0.0
    return str(v) if hasattr(v, "quantize") else v


def rows(data):
    return sorted((tuple(cell(x) for x in r) for r in data), key=str)


@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql()) - SLOW - AT_MEDIUM))
def test_matches_sql(name, spark, duck):
    df = registry.queries()[name](spark, SMALL)
    cols = sorted(df.columns)
    want = duck.sql(registry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    got = rows(df.select(*cols).collect())
    assert got == rows(want.select(*[f'"{c}"' for c in cols]).fetchall())


@pytest.mark.parametrize("name", sorted(AT_MEDIUM))
def test_matches_sql_at_medium(name, spark):
    import glob
    import os

    import duckdb

    con = duckdb.connect()
    for p in glob.glob(f"{MEDIUM}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    df = registry.queries()[name](spark, MEDIUM)
    cols = sorted(df.columns)
    assert rows(df.select(*cols).collect()) == rows(con.sql(registry.oracle_sql()[name]).select(*[f'"{c}"' for c in cols]).fetchall())


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["m_explained", "m_hull", "m_tendency", "m_mixture_diag", "m_kmeans", "m_mixture_full", "m_mine_roles", "m_tune_support", "m_greedy_longest", "m_profile", "m_render", "w1_top3", "w12_confusion", "w16_waypoints", "w20_ablation_reduction"])
def test_runs(name, spark):
    assert registry.queries()[name](spark, SMALL).count() > 0


@pytest.mark.parametrize("name", ["m_buckets", "m_candidates", "m_cover", "m_elbow", "m_elbow_falling", "m_format", "m_greedy_longest", "m_min_bic", "m_mine_challenges", "m_rank_frequency", "m_top3", "m_total_cover"])
def test_reads_a_given_table(name, spark, tmp_path):
    """Without the table there is no result."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        registry.queries()[name](spark, str(tmp_path)).count()
