"""Every one of these reads a given table in Spark's tasks."""

import pytest

from hashsample import queries as methods


@pytest.mark.parametrize("name", ["h_perm_bins", "h_srp_opcount", "net_init", "net_layer_index", "rel_asof_rehash", "th_fpfn", "th_rho", "th_srp_collision", "th_threshold_curve", "th_union_curve", "th_vanilla_curve", "udtf_probe_sequence"])
def test_reads_a_table(spark, sf, name):
    assert methods.QUERIES[name](spark, sf).inputFiles()
