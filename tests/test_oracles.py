"""Queries against their SQL on the smallest tables, through DuckDB; every SQL text at least parses and binds."""

import math

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SQL = {k: v for k, v in entry.oracle_sql().items()}
CHECKED = """label_dictionary w_doc_tags_hubs w_user_day w_part_facets code_random code_clustered code_conditions encode_words decode_membership fp_audit cooccurrence hubs modularity
 elect_cluster decode_clustered_expected bound_cases uhl ptp_pfp prune_rank sensing_encode label_gram logistic_sql_steps repeat_summary relative_gap join_asof_events join_interval_events agg_cube
 win_rank_family win_rows_range set_except_all fn_string fn_date html_text stream_session udtf_pairs roundtrip_multilabel flagship""".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def text(v):
    if v is None or (isinstance(v, float) and np.isnan(v)):
        return "null"
    if isinstance(v, float):
        return f"{v:.6g}"
    return str(v)


@pytest.mark.parametrize("name", [n for n in CHECKED if n in SQL])
def test_same_rows(spark, sf, con, name):
    df = entry.queries()[name](spark, sf)
    rel = con.execute(SQL[name])
    names = [c[0] for c in rel.description]
    assert sorted(df.columns) == sorted(names)
    want = sorted(tuple(text(r[names.index(c)]) for c in df.columns) for r in rel.fetchall())
    assert sorted(tuple(map(text, r)) for r in df.collect()) == want


def test_day_window_rounds_seconds_as_its_sql(spark, tmp_path):
    times = ["01 10:00:00.400000", "02 10:00:00.600000", "02 10:00:01.499999", "03 10:00:00.500000", "03 10:00:01.500000", "03 10:00:02.500000", "04 10:00:01.700000", "04 10:00:02.400000"]
    rows = ", ".join(f"({i}, 1, TIMESTAMP '2024-01-{t}', 'click', {2**i}.5::DOUBLE)" for i, t in enumerate(times))
    c = duckdb.connect()
    c.execute(f"CREATE TABLE events AS SELECT * FROM (VALUES {rows}) v(event_id, user_id, ts, event_type, value)")
    c.execute(f"COPY events TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    got = entry.queries()["win_rows_range"](spark, str(tmp_path)).select("event_id", "near", "day_sum", "running")
    assert sorted(map(tuple, got.collect())) == sorted(c.execute(SQL["win_rows_range"]).fetchall())


@pytest.mark.parametrize("name", "cost_model cross_flip_grid cte_recursive figure2_codebook fp_theory w_planted".split())
def test_made_data_comes_from_a_table(spark, sf, con, name):
    with pytest.raises(duckdb.CatalogException):
        duckdb.connect().execute(SQL[name])
    test_same_rows(spark, sf, con, name)


def test_relative_gap_comes_from_a_table(spark, sf, con):
    test_made_data_comes_from_a_table(spark, sf, con, "relative_gap")


def test_recursion_makes_the_whole_binomial_table(spark, sf, con):
    m = int(con.execute("SELECT max(l_quantity) FROM lineitem").fetchone()[0])
    want = [(n, k, math.comb(n, k)) for n in range(1, m + 1) for k in range(n + 1)]
    assert sorted(map(tuple, entry.queries()["cte_recursive"](spark, sf).collect())) == want == sorted(con.execute(SQL["cte_recursive"]).fetchall())


def test_flipped_losses_are_those_of_the_joins(spark, sf, con, monkeypatch):
    from labelcode.operators import decode, selection
    from labelcode.plans import experiments

    with monkeypatch.context() as m:  # a draw is hashed once: no join over bits is made
        m.setattr(decode, "flipped", None)
        got = sorted(map(tuple, entry.queries()["choose_k"](spark, sf).collect()))
        curve = sorted(map(tuple, experiments.robustness_curve(spark, sf, (0.0, 0.05), (2,)).collect()))
    assert got == sorted(con.execute(SQL["choose_k"]).fetchall())
    monkeypatch.setattr(selection, "MOST_DENSE", 0)
    assert curve == sorted(map(tuple, experiments.robustness_curve(spark, sf, (0.0, 0.05), (2,)).collect())) and len(curve) == 6


def test_draws_are_hashed_column_wise_as_by_the_library():
    import pyarrow as pa

    from labelcode.functions.hashing import draw_local, draws_local

    ids = pa.array([*map(str, (0, 7, 12, 999, 9035999, -5, 10**15)), "x" * 31, "\u00e9" * 15, "y" * 60, ""])
    ends = [str(b) for b in range(0, 101, 7)]
    want = [[draw_local("flip", 0, i, b) for b in ends] for i in ids.to_pylist()]
    assert draws_local("flip:0", ids, ends).tolist() == want and draws_local("flip:0", ids.slice(3, 6), ends).tolist() == want[3:9]


def test_robustness_reads_the_relation_as_it_is_written(spark, sf, monkeypatch):
    from labelcode.plans import experiments

    monkeypatch.setattr(experiments, "written", None)  # the setting has written all tables already
    assert experiments.robustness_curve(spark, sf, (0.05,), (2,)).count() == 3


def test_every_sql_binds(con):
    for name, sql in SQL.items():
        con.execute("EXPLAIN " + sql)


def test_entry(spark):
    assert entry.entry(spark).count() == 25 and not set(entry.oracle_sql()) - set(entry.queries())
