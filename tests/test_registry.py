"""The registry is whole, and some of its queries agree with their SQL on the smallest tables."""

import duckdb
import pytest
from pyspark.errors import AnalysisException

from motifstream import workloads
from motifstream.operators import exact

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_names():
    assert set(workloads.ORACLE_SQL) <= set(workloads.QUERIES) and len(workloads.QUERIES) > 100


def test_sampled_classifier_is_registered():
    assert {f"threepass_{g}_sampled" for g in ("user_key", "cust_part", "order_part")} <= set(workloads.QUERIES)


@pytest.mark.parametrize("name", ["tri_exact_user_seq", "c4_exact_user_key", "tri_random_user_seq", "f2_user_key", "detect_order_part", "op_closing_semi"])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    sql = con.sql(workloads.ORACLE_SQL[name])
    df = workloads.QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    assert columns == sorted(sql.columns)

    def shown(rows, names):
        return sorted(str([round(v, 3) if isinstance(v := r[names.index(c)], float) else v for c in columns]) for r in rows)

    assert shown([tuple(r) for r in df.collect()], df.columns) == shown(sql.fetchall(), sql.columns)


MOVED = ["hard_c4_0", "hard_c4_1", "hard_triangles_0", "hard_triangles_1", "hard_prefix_leak", "op_bitops", "op_cross_hard", "op_interval_overlap", "op_median_of_means"]


@pytest.mark.parametrize("name", MOVED)
def test_made_up_data_is_gone(spark, name, tmp_path):
    test_against_sql(spark, name)
    with pytest.raises(AnalysisException):
        workloads.QUERIES[name](spark, str(tmp_path)).collect()


def test_sliding_counts_round_as_sql(spark, tmp_path):
    times = ["2024-01-01 05:59:59.7", "2024-01-01 11:59:59.5", "2024-01-01 17:59:58.5", "2024-01-02 05:59:59.4", "2024-01-02 11:59:59.8"]
    rows = ", ".join(f"({i}::BIGINT, timestamp '{t}', {i % 3}::BIGINT)" for i, t in enumerate(times))
    duckdb.sql(f"copy (select * from (values {rows}) t(event_id, ts, user_id)) to '{tmp_path}/events.parquet' (format parquet)")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet'")
    want = con.sql(workloads.ORACLE_SQL["stream_counts_sliding"]).fetchall()
    assert sorted(map(tuple, workloads.QUERIES["stream_counts_sliding"](spark, str(tmp_path)).select("start", "edges").collect())) == sorted(want)


def test_bounds_report_forms_no_codegrees(spark, monkeypatch):
    def never(edges):
        raise AssertionError("all wedges")

    monkeypatch.setattr(exact, "wedges", never)
    test_against_sql(spark, "bounds_report")
