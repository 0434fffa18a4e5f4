import pytest

from listmeet.queries import QUERIES, SQL

from ..conftest import SMALL, same_rows

# one of each kind; all of them run against the same SQL in the driver's correctness gate
SAMPLE = [
    "w_docs_meta4", "w_li_line4", "w_uniform_k4_s10", "w_corr_k16", "w_text_log_k3", "w_unsorted_k4", "w_multi_phase", "w_locate_by_scan", "m_fixed_order_probes__w_text_top4", "m_partition_exact", "m_selectivity__w_li_flags6",
    "build_scored", "scan_blocks", "sink_roundtrip_csv", "sink_bucketed_join", "j_asof", "j_range_zone", "a_gsets", "win_density", "win_rank", "app_search_attributes", "set_t_of_k", "arr_gap_encode", "bm_intersect_k", "fn_json",
    "st_tumbling", "st_running", "st_dedup", "st_append_blocks", "st_static_semi", "set_intersect_all", "set_except_all", "j_overlap", "w_many_ranges", "w_unsorted_text_k8",
]


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, duck, name):
    same_rows(QUERIES[name](spark, SMALL), duck.execute(SQL[name]).fetchdf())


@pytest.mark.parametrize("name", ["m_rank_error", "m_split_probes", "m_kernel_counters", "st_session", "st_late", "u_udtf_bounds", "a_sketches"])
def test_query_without_sql(spark, name):
    rows = QUERIES[name](spark, SMALL).collect()
    assert rows or name in ("st_session", "st_late")  # a small table may have no full session
    if name == "m_rank_error":
        assert max(r.error for r in rows) <= 0.012
    if name == "m_split_probes":
        assert rows[0].probes <= rows[0].fixed_probes


def test_sessions_equal_batch(spark):
    from pyspark.sql import functions as F

    from listmeet.plans.workloads import event_types
    from listmeet.sources.tables import table
    from listmeet.streaming.windows import type_mask

    types = event_types(spark, SMALL)
    batch = table(spark, SMALL, "events").withColumn("at", F.col("ts").cast("timestamp")).groupBy(F.session_window("at", "6 hours").alias("w"), "user_id").agg(F.bit_or(type_mask(types)).alias("m"))
    want = {(r.s, r.user_id) for r in batch.where(F.col("m") == (1 << len(types)) - 1).select(F.unix_seconds("w.start").alias("s"), "user_id").collect()}
    assert {(r.start, r.user_id) for r in QUERIES["st_session"](spark, SMALL).collect()} == want


def test_late_windows_equal_batch(spark):
    """Closed days only: those that end at least the watermark's hour before the last event."""
    from pyspark.sql import functions as F

    from listmeet.plans.workloads import event_types
    from listmeet.sources.tables import table
    from listmeet.streaming.windows import type_mask

    types = event_types(spark, SMALL)
    rows = table(spark, SMALL, "events").withColumn("at", F.col("ts").cast("timestamp"))
    last = rows.agg(F.max("at")).first()[0]
    batch = rows.groupBy(F.window("at", "1 day").alias("w"), "user_id").agg(F.bit_or(type_mask(types)).alias("m")).where(F.col("m") == (1 << len(types)) - 1)
    want = {(r.s, r.user_id) for r in batch.where(F.col("w.end") <= F.lit(last) - F.expr("INTERVAL 1 HOUR")).select(F.unix_seconds("w.start").alias("s"), "user_id").collect()}
    assert {(r.start, r.user_id) for r in QUERIES["st_late"](spark, SMALL).collect()} == want


def test_forgotten_users_start_anew(spark, tmp_path):
    import datetime as dt

    from listmeet.streaming.windows import run_to_end, running_masks

    day = lambda n: dt.datetime(2024, 1, 1) + dt.timedelta(days=n)
    schema = "at timestamp, user_id long, event_type string"
    for n, rows in enumerate([[(day(0), 1, "a"), (day(0), 2, "a"), (day(1), 2, "b")], [(day(60), 3, "a")], [(day(61), 1, "b"), (day(61), 3, "b")]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{n}"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    assert {r.user_id for r in run_to_end(running_masks(stream, ["a", "b"], days=30), "append").collect()} == {2, 3}


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
