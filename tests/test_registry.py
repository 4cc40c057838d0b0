"""Every registered query against its SQL twin, and plans."""

from __future__ import annotations

import datetime
import os

import duckdb
import pytest

from tests.conftest import SF
from treesearch import instances, plans, registry

QUERIES, SQL = registry.load()


@pytest.fixture(scope="session")
def db():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SF}/{f}')")
    return con


def plain(x):
    if isinstance(x, float):
        return repr(round(x, 6))
    if isinstance(x, (datetime.date, datetime.datetime)):
        return x.isoformat()[:19].replace("T00:00:00", "")
    return str(x)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, db, name):
    df = QUERIES[name](spark, SF)
    rows = sorted(tuple(plain(r[c]) for c in sorted(df.columns)) for r in df.collect())
    want = db.sql(SQL[name])
    columns = want.columns
    assert sorted(df.columns) == sorted(columns)
    at = [columns.index(c) for c in sorted(columns)]
    assert rows == sorted(tuple(plain(r[i]) for i in at) for r in want.fetchall())


def test_plans(spark):
    e = instances.supplier_pairs(spark, SF)
    assert plans.nested_loops(e) == 0 and plans.python_nodes(e) == []
    assert all("l_quantity" not in s for s in plans.read_schemas(e))
    from treesearch.bounds import live

    f = live(instances.table(spark, SF, "part").selectExpr("p_partkey", "p_retailprice as lb"), 950.0)
    assert any("LessThan(p_retailprice,950.0)" in x for x in plans.pushed_filters(f))
    s = QUERIES["stats_cube"](spark, SF)
    assert plans.exchanges(s) <= 2


def test_without_the_other_folders():
    """The rest neither imports nor needs the training-data operators."""
    import subprocess
    import sys

    code = "import sys; sys.modules['treesearch.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; assert len(e.queries()) > 60; assert not any(k.startswith('op') and k[2].isdigit() for k in e.queries())"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def test_sketches_are_not_held_by_key(spark):
    plan = QUERIES["distinct_vertices"](spark, SF)._jdf.queryExecution().sparkPlan().toString()
    held = [x for x in plan.splitlines() if "Aggregate" in x and "approx_count_distinct" in x]
    assert held and all("keys=[]" in x for x in held)


@pytest.mark.parametrize("name", ["live_ancestors", "orphan_check", "path_codec", "path_prefixes", "tree_generator", "tree_source"])
def test_trees_come_from_tables(spark, name):
    assert any("p_partkey" in x or "o_orderkey" in x for x in plans.read_schemas(QUERIES[name](spark, SF)))


def test_positions_of_numbers(spark):
    from treesearch.sources.formats import complete_tree, position

    from pyspark.sql import functions as F

    path, depth = position(F.col("id"))
    want = sorted((bytes(r["path"]), r["depth"]) for r in complete_tree(spark, 3, 4).collect())
    got = spark.range(121).select(path.alias("p"), depth.alias("d")).collect()
    assert sorted((bytes(r["p"]), r["d"]) for r in got) == want
    assert [len(r["p"]) for r in sorted(got, key=lambda r: (r["d"], bytes(r["p"])))] == [r["d"] for r in got]


def _lines(spark, path, lines, suppliers):
    spark.createDataFrame(lines, "l_orderkey long, l_suppkey long").write.parquet(f"{path}/lineitem.parquet")
    spark.createDataFrame([(s,) for s in suppliers], "s_suppkey long").write.parquet(f"{path}/supplier.parquet")
    return str(path)


def test_graph_is_made_once(spark):
    """The edges that ``from_frames`` counts and fetches, and the pairs of several graphs, are not made again."""
    from treesearch.problems.steiner import Graph

    made = spark.sparkContext.accumulator(0)

    def seen(batches):
        for batch in batches:
            made.add(batch.num_rows)
            yield batch

    edges = spark.range(4).selectExpr("id AS u", "id + 1 AS v", "1L AS w").mapInArrow(seen, "u long, v long, w long")
    graph = Graph.from_frames(spark.range(5).selectExpr("id AS v", "id IN (0, 4) AS is_terminal"), edges)
    assert len(graph.edges) == 4 and made.value == 4


@pytest.mark.parametrize("buckets", [1, 7])
def test_strongest_pairs(spark, monkeypatch, tmp_path, buckets):
    """Pairs by buckets, in many small turns, against the plain join: repeated rows, keys of both signs, groups longer than a batch, rows without a key."""
    import random

    draw = random.Random(5)
    lines = [(draw.randrange(60), draw.randrange(-9, 9) * 10**12) for _ in range(400)] + [(77, s) for s in range(50)] * 2 + [(None, 1), (None, 2), (3, None)]
    sf = _lines(spark, tmp_path, lines, range(50))
    items = instances.table(spark, sf, "lineitem")
    monkeypatch.setattr(instances, "HELD_PAIRS", 64)
    monkeypatch.setattr(instances, "BUCKET_ROWS", -(-len(lines) // buckets))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "16")
    try:
        got = sorted(tuple(r) for r in instances._strongest_within(items, "l_orderkey", "l_suppkey", 3).select("a", "b", "n", "rk").collect())
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = instances.ranked_partners(instances.supplier_pairs(spark, _lines(spark, tmp_path / "known", [x for x in lines if None not in x], range(50))), 3)
    assert got == sorted(tuple(r) for r in want.select("a", "b", "n", "rk").collect()) and got


def test_graphs_by_top(spark):
    for top, graph in zip((2, 5), instances.steiner_by_top(spark, SF, "supplier", (2, 5), 4), strict=True):
        alone = instances.steiner(spark, SF, "supplier", top, 4)
        assert (graph.names, graph.edges, graph.terminals) == (alone.names, alone.edges, alone.terminals)


def test_open_certificate_without_a_tree(spark, tmp_path):
    """Terminals in parts that no pair joins: no tree is known and none is found, so nothing is gained and nothing lost."""
    sf = _lines(spark, tmp_path, [(o + 100 * part, s + 20 * part) for part in (0, 1) for o in range(30) for s in (o % 20, (o * 7 + 1) % 20)], range(40))
    assert all(r.bounds_hold and r.gain_not_negative and r.told for r in QUERIES["steiner_open_certificate"](spark, sf).collect())
