"""Queries that once made their data up read the given tables: without these they fail."""

import pytest

from mirrorgraph import catalog

MOVED = [
    "complete_ablation",
    "conflict_graph",
    "disjoint_exact_fixture",
    "disjoint_greedy_fixture",
    "edgelist_source",
    "exact_optimum_tiny",
    "shrink_list",
    "stream_late_rows_dropped",
]


@pytest.mark.parametrize("name", MOVED)
def test_query_reads_a_given_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        catalog.QUERIES[name](spark, str(tmp_path)).collect()
