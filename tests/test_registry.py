import pytest

import __spark_entry__ as entry
from latticecube import registry
from verify import compare

#: Of the matrix, every option at one density and every density with one option, for each shape.
MATRIX = [n for n in registry.MATRIX if n.endswith("_3d") or "_d10_" in n]
NAMES = [n for n in registry.QUERIES if n not in registry.MATRIX or n in MATRIX]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, con, sf, name):
    said = compare(spark, con, name, registry.QUERIES[name], registry.ORACLES.get(name), sf)
    assert said.startswith(("ok", "rows")), said


def test_matrix_is_complete():
    """Three options at each density of six shapes, five more where there are sixteen blocks; cuts as their names say."""
    assert len(registry.MATRIX) == 4 * 4 * 3 + 3 * 3 + 3 * 8
    for name, (side, n, _, cuts) in registry.MATRIX.items():
        assert len(cuts) == n and all(1 << c <= side for c in cuts)
        if "opt" not in name:
            axes, p = int(name.split("_")[3][0]), 2 if name.endswith("p2") else 3
            assert sum(c > 0 for c in cuts) == axes and sum(cuts) == p, name


def test_queries_without_sql_are_the_sketches():
    assert set(registry.QUERIES) - set(registry.ORACLES) == {"agg_distinct_hll_cube", "agg_percentile_sketch_cube"}


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
