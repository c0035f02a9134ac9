"""Every query against its SQL twin at the smallest scale."""

import duckdb
import pytest

import __spark_entry__ as entry
from steadyframe.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(small):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_query(spark, small, con, name):
    con.register("got", registry.queries()[name](spark, small).toArrow())
    sql = registry.sql()[name]
    con.execute(f"CREATE OR REPLACE TABLE want AS {sql}")
    columns = [sorted((r[0], r[1]) for r in con.sql(f"DESCRIBE {t}").fetchall()) for t in ("got", "want")]
    assert columns[0] == columns[1]
    names = ", ".join(f'"{c}"' for c, _ in columns[0])
    for a, b in (("got", "want"), ("want", "got")):
        assert con.sql(f"SELECT * FROM (SELECT {names} FROM {a} EXCEPT ALL SELECT {names} FROM {b}) LIMIT 3").fetchall() == []


def test_entry(spark):
    assert entry.entry(spark).count() == 62
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_the_engine_does_not_need_the_training_data_operators():
    import ast
    import pathlib

    root = pathlib.Path(entry.__file__).parent / "steadyframe"
    for f in root.rglob("*.py"):
        if "llm" in f.relative_to(root).parts:
            continue
        for node in ast.walk(ast.parse(f.read_text())):
            names = [a.name for a in node.names] if isinstance(node, ast.Import | ast.ImportFrom) else []
            names += [node.module or ""] if isinstance(node, ast.ImportFrom) else []
            assert not any("llm" in n.split(".") or n == "corpus_pipeline" for n in names), f


@pytest.mark.parametrize("name", [n for n in sorted(registry.sql()) if n.startswith("ext_")])
def test_surrounding_queries_read_whole_tables(name):
    import re

    assert not re.search(r"key\s*(<=?|BETWEEN)\s*\d", registry.sql()[name])


@pytest.mark.parametrize("name", ["ext_udtf", "fig2_scan", "fig6_spread", "fig7_join", "measure_cost_model", "measure_network_counts"])
def test_queries_that_made_their_rows_up_read_a_table(con, name):
    tables = con.execute("SELECT json_serialize_sql(?)", [registry.sql()[name]]).fetchone()[0]
    assert any(f'"table_name":"{t}"' in tables for t in TABLES)


def test_slots_of_a_run_are_unfolded_in_chunks(spark, small, monkeypatch):
    from steadyframe.plans import op_queries

    want = sorted(map(tuple, op_queries.QUERIES["op_aligned_slot"](spark, small).collect()))
    monkeypatch.setattr(op_queries, "SLOT_CHUNK", 3)
    assert sorted(map(tuple, op_queries.QUERIES["op_aligned_slot"](spark, small).collect())) == want
