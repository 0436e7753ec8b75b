"""Spark against DuckDB on the smallest tables, for every query with a SQL twin that isn't of the heavy workloads."""

import duckdb
import pytest

import __spark_entry__ as entry

HEAVY = ("w3_", "w4_", "w5_", "w6_", "w12_", "b_direct", "m_blocks", "op", "pipeline")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = [n for n in entry.oracle_sql() if not n.startswith(HEAVY)] + ["w3_dual_224", "w4_j1_dual", "w12_cut_225_1"]


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, sf_dir, duck, name):
    df = entry.queries()[name](spark, sf_dir)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=repr)
    rel = duck.execute(entry.oracle_sql()[name])
    names = [x[0] for x in rel.description]
    assert sorted(names) == columns
    assert got == sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in rel.fetchall()), key=repr)


def test_plans(spark, sf_dir):
    """Coding weights are literals, decoding weights are broadcast, nothing is a cartesian product, filters reach the scan."""
    text = lambda name: entry.queries()[name](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    coded = text("w1_dual_fold")
    assert coded.count("BroadcastHashJoin") >= 1 and "Cartesian" not in coded and "NestedLoop" not in coded
    # Each side is summed once over its places before the codes are made of it.
    assert coded.count("Generate explode") >= 2 and coded.count("SortMergeJoin") <= 2
    assert "PushedFilters: [IsNotNull(l_shipdate)" in text("s_scan_lineitem")
    assert "PartitionFilters: [isnotnull(bi" in text("s_block_pruning")


def test_entry(spark):
    assert entry.entry(spark).count() == 8


def test_all_cuts_of_the_grids_are_registered():
    from tessera.queries import QUERIES

    assert {f"w12_cut_{x}2{z}_{cut}" for x in (2, 3) for z in (3, 4, 5) for cut in range(1, z)} <= set(QUERIES)


#: Queries that once made their data up.
ON_TABLES = ["c_costs", "c_more_costs", "f_horner", "f_map_poly_mult", "f_powmod", "f_thresholds", "j_grid_cross", "m_chosen_grids", "m_code_plan", "m_expand_plan", "m_planner", "m_target_choices"]


@pytest.mark.parametrize("name", ON_TABLES)
def test_reads_a_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path)).collect()
