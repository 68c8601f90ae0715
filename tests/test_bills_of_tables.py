import pytest

from streamwalk import registry


@pytest.mark.parametrize("name, table", [("conductance_bracket", "orders"), ("cost_table", "lineitem"), ("fn_math_bills", "lineitem")])
def test_bills_come_from_a_table(spark, sf_dir, name, table):
    """They were worked out on the driver or over a range, and no task read a table."""
    read = registry.queries()[name](spark, sf_dir).inputFiles()
    assert read and all(f.endswith(f"{table}.parquet") for f in read)
