import pytest

from edgeveil.plans import relational, workloads
from edgeveil.sources.graphs import load

DIR = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["channel_table", "transition_matrix_23", "random_graph_stats", "sql_functions", "normal_quantiles"])
def test_the_query_reads_a_given_table(spark, name):
    run = {**workloads.QUERIES, **relational.QUERIES}[name]
    files = run(spark, DIR).inputFiles()
    assert files and all(f.startswith(f"file://{DIR}/") for f in files)


@pytest.mark.parametrize("recipe", ["literal", "literal_more"])
def test_small_graphs_come_from_lineitem(spark, recipe):
    """Of exact_23_literal_upper, graph_stats_literal, graph_stats_literal_more and sql_table_function_literal."""
    g = load(spark, DIR, recipe)
    assert any(f.endswith("/lineitem.parquet") for f in g.edges.inputFiles())
    assert 0 < g.edges.count() and g.edges.where(f"u < 0 or v < 0 or u >= {g.n1} or v >= {g.n2}").count() == 0
