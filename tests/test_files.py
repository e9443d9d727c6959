"""Files: round trips, and label pairs read alone."""

import pytest

from motifspark.operators.matcher import match
from motifspark.plans.pattern import QueryGraph
from motifspark.queries.core import DEMO, demo
from motifspark.sources import files


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_round_trips(spark, tmp_path):
    g = demo(spark)
    want = rows(match(g, DEMO, method="edge_join"))
    files.write_text_graph(g, str(tmp_path / "text"))
    t = files.read_text_graph(spark, str(tmp_path / "text"))
    assert rows(t.edges) == rows(g.edges) and rows(match(t, DEMO, method="edge_join")) == want
    for fmt in ("parquet", "orc"):
        files.write_graph(g, str(tmp_path / fmt), fmt)
        back = files.read_graph(spark, str(tmp_path / fmt), fmt)
        assert rows(match(back, DEMO, method="edge_join")) == want
    edge = match(back, QueryGraph((0, 1), ((0, 1),)), method="edge_join")
    assert "PartitionFilters: [isnotnull(src_label" in edge._jdf.queryExecution().toString()
    for fmt in ("csv", "json"):
        g.edges.write.format(fmt).save(str(tmp_path / fmt))
        assert rows(files.read_edges(spark, str(tmp_path / fmt), fmt)) == rows(g.edges)
    (tmp_path / "bad.csv").write_text("1,x\n")
    with pytest.raises(Exception):  # noqa: B017
        files.read_edges(spark, str(tmp_path / "bad.csv")).collect()


def test_example_is_found_in_the_tables(spark, tmp_path):
    """the example's graph, given as order lines, has the example's two matches; further lines have none."""
    from motifspark.queries.core import QUERIES

    part = {0: 0, 1: 1, 2: 2, 3: 5, 4: 3}  # the example's vertices as parts, whose keys' remainders by 4 are their labels
    pairs = [(0, 1), (0, 2), (0, 3), (1, 2), (2, 3), (2, 4)]
    lines = [(k, part[v], "N", "O") for k, pair in enumerate(pairs) for v in pair] + [(90, 6, "N", "O"), (90, 7, "N", "O"), (91, 6, "N", "O"), (91, 4, "A", "O")]
    spark.createDataFrame([(k, "Brand#1", 1) for k in range(8)], "p_partkey long, p_brand string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long, l_returnflag string, l_linestatus string").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert rows(QUERIES["example_matches"](spark, str(tmp_path))) == [(0, 1, 2, 3), (0, 5, 2, 3)]


def test_pattern_rows_of_a_table(spark, tmp_path):
    """pattern texts come from a table's rows."""
    from motifspark.queries.extras import QUERIES

    spark.createDataFrame([(1, 7.0), (1, 7.0), (2, 9.0), (None, 1.0), (3, None)], "l_linenumber int, l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")
    one, two = "(a:1)-(b:7),(b)-(c:2),(a)-(c)", "(a:2)-(b:9),(b)-(c:2),(a)-(c)"
    want = [(one, 2, 0, 1, 1, 7), (one, 2, 0, 2, 1, 2), (one, 2, 1, 2, 7, 2), (two, 1, 0, 1, 2, 9), (two, 1, 0, 2, 2, 2), (two, 1, 1, 2, 9, 2)]
    assert rows(QUERIES["fn_pattern_udtf"](spark, str(tmp_path)).select("pattern", "n", "u1", "u2", "label1", "label2")) == want
