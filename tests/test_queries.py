"""Registered queries against DuckDB on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["bom_counts", "grow_frontier_bom", "settle_lanes", "flights_exact", "flights_stopover", "critical_orders", "method_matrix_steps", "tc_handoff", "visits_steps", "op_compose", "agg_cube_region", "join_asof_next_flight", "stream_tumbling_steps", "stream_incremental_closure"]


def rows(frame):
    columns = sorted(frame.columns)
    return sorted(map(repr, frame[columns].astype(object).itertuples(index=False, name=None)))


@pytest.mark.skipif(not os.path.isdir(D), reason="needs the given tables")
@pytest.mark.parametrize("name", SOME)
def test_query_equals_oracle(spark, name):
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    found, wanted = entry.queries()[name](spark, D).toPandas(), db.execute(entry.oracle_sql()[name]).df()
    assert sorted(found.columns) == sorted(wanted.columns) and rows(found) == rows(wanted)


@pytest.mark.skipif(not os.path.isdir(D), reason="needs the given tables")
def test_every_part_of_an_assembly_has_a_cost(spark):
    found = {r.src: r.cents for r in entry.queries()["bom_cost"](spark, D).collect()}
    parts = duckdb.sql(f"select p_partkey, round(p_retailprice * 100)::bigint, p_size from '{D}/part.parquet'").fetchall()
    wanted = {p: cents for p, cents, _ in parts if p}  # part 0 stands in no assembly and holds none
    for p, _, size in sorted(parts, reverse=True):  # larger numbers are finished before they are added
        for above, count in [(p // 4, 1 + size % 5)] * (p >= 4) + [(p // 6, 1 + size % 3)] * (p >= 6):
            wanted[above] = wanted.get(above, 0) + count * wanted[p]
    assert found == wanted


@pytest.mark.skipif(not os.path.isdir(D), reason="needs the given tables")
def test_costs_on_a_graph_of_the_tables(spark):
    """Naive growing makes the most products, squaring takes no more rounds than single lengths, and all methods find the same number of pairs."""
    cost = {r.method: r for r in entry.queries()["cost_table_geo"](spark, D).collect()}
    assert len({r.pairs for r in cost.values()}) == 1
    assert cost["naive"].times_ops > cost["frontier"].times_ops
    assert cost["doubling"].rounds <= cost["frontier"].rounds


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.skipif(not os.path.isdir(D), reason="needs the given tables")
def test_page_faults_come_from_the_line_items(spark):
    """against a pager that looks the last use of each page up; the matrix is ranked by DuckDB."""
    found = {(r.density, r.access): r.faults for r in entry.queries()["page_fault_table"](spark, D).collect()}
    cells = duckdb.sql(f"select l_partkey % 200, l_orderkey % 200 from '{D}/lineitem.parquet' group by all order by count(*) desc, 1, 2").fetchall()
    for density in (0.002, 0.05):
        links = {i: set() for i in range(200)}
        for i, j in cells[: round(density * 40_000)]:
            links[i].add(j)
        touched = []
        for k in range(200):
            for i in range(200):
                touched.append(i)
                if k in links[i]:
                    touched.append(k)
                    links[i] |= links[k]
        last, faults = {}, 0
        for at, page in enumerate(touched):
            faults += page not in last or sum(t > last[page] for p, t in last.items() if p != page) >= 20
            last[page] = at
        assert found[density, "column"] == faults
    assert len(found) == 8 and found[0.002, "row"] < found[0.002, "column"]
