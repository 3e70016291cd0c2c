"""Reports and by-schema queries are about the rows of given tables."""

import pytest

from citeviews.queries import QUERIES

from conftest import SF


@pytest.mark.parametrize("name", ["a1_sla", "a2_sla", "w_p1_sla", "w_q4_sla", "partition_report", "ambiguity_report", "rewriting_report"])
def test_a_given_table_is_read(spark, name):
    assert QUERIES[name](spark, SF).inputFiles()
