import pytest

import __spark_entry__ as entry
from binflow.workloads import ORACLES, QUERIES

from .conftest import same_rows

CHOSEN = ["rank_pull", "rank_pb", "rank_dpb", "rank_cb_2d", "pb_bins", "dpb_plan", "edge_balanced_chunks", "frontier_traffic", "propagate_hops", "spmv_rect", "cache_dm_push", "l1_insertion_misses", "traffic_cb_counted", "labelling_effect", "degree_cutoff", "suite_stats", "page_url_parts", "interval_succession", "asof_rank_at_event", "stream_session_users", "ledger_cube", "advise_all_graphs", "suite_detail", "sweep_vertices", "rank_topk_per_group", "block_pruning"]


@pytest.mark.parametrize("name", CHOSEN)
def test_against_sql(spark, sf, duck, name):
    same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df(), 9)


def test_contract(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_outside_imports_the_training_data_operators():
    import re
    from pathlib import Path

    for p in Path(entry.__file__).parent.joinpath("binflow").rglob("*.py"):
        if "llm" not in p.parts:
            assert not re.search(r"\bllm\b", p.read_text()), p


def test_meter_reads_the_event_log(spark, tmp_path):
    from binflow.plans import meter

    log = tmp_path / "log"
    log.write_text('{"Event":"SparkListenerJobStart","Stage IDs":[1],"Properties":{"spark.jobGroup.id":"g"}}\n{"Event":"SparkListenerTaskEnd","Stage ID":1,"Task Metrics":{"Executor Run Time":5,"Disk Bytes Spilled":0,"Shuffle Write Metrics":{"Shuffle Bytes Written":7,"Shuffle Records Written":2},"Shuffle Read Metrics":{"Remote Bytes Read":1,"Local Bytes Read":2},"Input Metrics":{"Bytes Read":9}}}\n')
    r = meter.comm(spark, str(log)).first()
    assert (r["group_id"], r["shuffle_write_bytes"], r["shuffle_write_rows"], r["shuffle_read_bytes"], r["input_bytes"], r["run_ms"]) == ("g", 7, 2, 3, 9, 5)
    assert meter.shuffle_bytes(str(log)) == {"g": 7}


@pytest.mark.parametrize("name", ["advise_model_points", "best_strategy", "bin_memory", "bin_width_rule", "block_storage_choice", "break_even_all", "break_even_cb", "break_even_pull", "degree_cutoff", "gen_kron", "gen_uniform", "ledger_as_map"])
def test_made_of_a_given_table(spark, sf, duck, tmp_path, name):
    same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df(), 9)
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
