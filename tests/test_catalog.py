"""Every registered query with SQL gives the rows that DuckDB gives, on the smallest tables."""

import pytest

import __spark_entry__ as entry
from partialgraph.catalog import engine, graphs, loops, surroundings
from partialgraph.streaming import events
from tests.conftest import DATA, rows

OWN = graphs.QUERIES | engine.QUERIES | loops.QUERIES | surroundings.QUERIES | events.QUERIES
ORACLES = graphs.ORACLES | engine.ORACLES | loops.ORACLES | surroundings.ORACLES | events.ORACLES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_oracle(spark, duck, name):
    assert rows(OWN[name](spark, f"{DATA}/sf0.001").toPandas()) == rows(duck.execute(ORACLES[name]).df())


@pytest.mark.parametrize("name", ["op_agg_approx", "agg_guided", "w_tri_answers", "w_no_ag", "w_vs_early_stop", "m_merge_bytes"])
def test_runs(spark, name):
    assert OWN[name](spark, f"{DATA}/sf0.001").count() > 0


def test_registration():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(ORACLES) <= set(OWN) <= set(entry.queries())


def test_entry(spark):
    found = entry.entry(spark)
    assert found.columns == ["entity_id", "size"] and found.count() >= 0


def test_approximate_counts(spark):
    exact = {r.o_orderpriority: r.customers for r in OWN["op_agg_distinct"](spark, f"{DATA}/sf0.001").collect()}
    for r in OWN["op_agg_approx"](spark, f"{DATA}/sf0.001").collect():
        assert abs(r.customers - exact[r.o_orderpriority]) <= 0.1 * exact[r.o_orderpriority]
        assert abs(r.sketched - exact[r.o_orderpriority]) <= 0.1 * exact[r.o_orderpriority]


def test_text_edge_list(spark, tmp_path):
    from partialgraph.sources.tables import edge_list

    (tmp_path / "e.txt").write_text("# a comment\n1 2 5\n1\t2\t3\n2 3\nbroken line\n\n")
    got = sorted((r.src, r.dst, r.w) for r in edge_list(spark, str(tmp_path / "e.txt")).collect())
    assert got == [(1, 2, 3), (2, 3, 1)]
