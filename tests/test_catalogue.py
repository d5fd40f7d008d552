"""Registered queries beside their SQL."""

import pytest

from planpress import catalogue as C
from tests import oracle

#: Slow ones and the many family round trips are run by the driver; a few stand for them here.
PICKED = [
    n
    for n in C.ORACLE
    if not n.startswith(("rt_", "cmp_", "abl_", "relative_", "device_storage")) or n in ("rt_query_facts_x21", "rt_query_facts_w08", "rt_whole_lz_wdoc", "rt_column_lz_wemb", "rt_histogram_patched", "rt_encode_page", "rt_supplier_b", "rt_supplier_d", "rt_fine_w16", "rt_whole_lz_w12", "rt_column_lz_w10", "rt_heuristic")
    or n.removeprefix("rt_") in C._METHODS
]


@pytest.fixture(scope="module")
def other(tiny):
    return oracle.connect(tiny)


@pytest.mark.parametrize("name", PICKED)
def test_same_as_sql(spark, tiny, other, name):
    assert oracle.differ(spark, tiny, C.QUERIES[name], C.ORACLE[name], other) is None


@pytest.mark.parametrize("name", ["device_access", "opt_seconds"])
def test_runs(spark, tiny, name):
    assert C.QUERIES[name](spark, tiny).count() > 0


def test_row_counts_of_workloads(spark, small):
    from planpress.sources import workloads as W

    want = {"x21_literal": 28048, "x21_bounded": 1918, "w01": 57784, "w09": 7697, "w16": 6549}
    assert {n: W.result(spark, small, n).count() for n in want} == want


@pytest.mark.parametrize("name", ["cmp_ratio_per_workload", "cmp_order_of_families", "cmp_overall_performance", "cmp_rate_sweep", "relative_gains", "abl_grouping", "device_storage_order"])
def test_directions_over_all_workloads(spark, small, name):
    assert oracle.differ(spark, small, C.QUERIES[name], C.ORACLE[name]) is None


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 207
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_break_even_by_the_published_averages():
    """One formula over averages gives 0.76 and 0.13 MB/s; the published curves, averages of formulas, 0.9 and 0.2."""
    from planpress.plans import cost

    stops = {p: cost.break_even(r, e, d) for p, r, e, d in C.AVERAGE_RUNS}
    assert 0.7 <= max(stops.values()) <= 0.9 and min(stops, key=stops.get) == "FINE_COLUMN_LZ"
    assert 0.1 < cost.crossover(C.AVERAGE_RUNS[1][1:], C.AVERAGE_RUNS[2][1:]) < 0.2


#: Queries that were on fixed values, or looked at plans only.
READ = ("break_even", "cost_components", "cost_presets", "endtoend_modem", "know_fds_from_query", "know_fds_of_keys", "know_pair_from_query")


@pytest.mark.parametrize("name", READ)
def test_reads_a_given_table(spark, tiny, name, tmp_path):
    """Tables with whole footers but zeros for pages: who reads rows fails."""
    import os
    import shutil

    for t in os.listdir(tiny):
        shutil.copy(f"{tiny}/{t}", tmp_path / t)
    for t in ("lineitem", "orders", "customer"):
        raw = (tmp_path / f"{t}.parquet").read_bytes()
        end = len(raw) - 8 - int.from_bytes(raw[-8:-4], "little")
        (tmp_path / f"{t}.parquet").chmod(0o644)
        (tmp_path / f"{t}.parquet").write_bytes(raw[:4] + bytes(end - 4) + raw[end:])
    with pytest.raises(Exception, match="(?i)parquet|page|stage"):
        C.QUERIES[name](spark, str(tmp_path)).collect()


def test_endtoend_seconds_as_published():
    """The model of end-to-end time, given published ratios and rates, against the published seconds."""
    from planpress.plans import cost

    runs = {p: cost.end_to_end_seconds(9961600, r, e * 1e6, d * 1e6, C.MODEM) for p, r, e, d in C.SUPPLIER_RUNS} | {"NONE": 9961600 / C.MODEM}
    assert runs == {p: pytest.approx(s, abs=1) for p, s in C.SECONDS.items()}
