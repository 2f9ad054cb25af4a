import pytest

import __spark_entry__ as entry
from readbins import oracles, relational, workloads
from tests.helpers import rows_of_spark, rows_of_sql

#: Quick ones of each kind; the driver compares all of them.
NAMES = ["cc_order_customer", "cc_event_session", "cc_conversation", "cc_page_host", "cc_init_triples", "bucket_summary_first_sweep", "one_sweep_rewrite", "boundary_scan_minima", "sorted_buckets_span", "reads_cut", "kmer_counts", "powerlaw_edges", "read_pair_members", "read_interval_overlap", "approx_distinct_kmers", "kmer_spectrum", "incremental_bins", "bfs_levels", "label_edges", "event_asof_order", "rank_bins", "bins_by_lang_source_cube", "session_30m", "scalar_functions", "except_kmers_lang"]


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, sf, name):
    queries = workloads.QUERIES | relational.QUERIES
    assert rows_of_spark(queries[name](spark, sf)) == rows_of_sql(sf, (oracles.ORACLES | relational.ORACLES)[name])


def test_surface(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) >= 100


def test_active_rows_shrink_and_full_rows_stay(spark, sf):
    full = [r.rows for r in workloads.QUERIES["sweeps_full"](spark, sf).orderBy("sweep").collect()]
    active = [r.rows for r in workloads.QUERIES["sweeps_active"](spark, sf).orderBy("sweep").collect()]
    assert len(full) == len(active) and sum(active) < sum(full) and active[-1] < full[-1]
