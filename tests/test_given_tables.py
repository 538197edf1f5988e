"""Queries that once made their rows up: they read given tables, and equal their SQL on changed ones."""

import pytest

from relaxq import catalog, measures
from relaxq.plans import strategies

from .test_whole_tables import brute_rows, same

NAMES = {
    "four_list_example": ["part", "lineitem"], "lattice_nodes": ["lineitem"], "measure_trace_accesses": ["customer", "orders"],
    "running_example_j": ["part", "supplier"], "running_example_rj": ["part", "supplier"], "running_example_sj": ["part", "supplier"], "running_example_rsj": ["part", "supplier"],
}


@pytest.mark.parametrize("name", NAMES)
def test_results_come_from_the_tables(spark, data, tmp_path, name):
    given = data.replace("sf0.001", "sf0.01")
    for t in NAMES[name]:
        rows = spark.read.parquet(f"{given}/{t}.parquet")
        rows.where(f"{rows.columns[0]} % 3 < 2").write.parquet(f"{tmp_path}/{t}.parquet")
    names, want = brute_rows(tmp_path, catalog.SQL[name], NAMES[name])
    assert want and sorted(want) != sorted(brute_rows_of_files(given, catalog.SQL[name], NAMES[name]))
    same(catalog.QUERIES[name](spark, str(tmp_path)), names, want)


def brute_rows_of_files(folder, sql, tables):
    import duckdb

    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet'")
    return con.execute(sql).fetchall()


def test_traced_is_the_trace(spark, data):
    q = catalog._TRACED.bind(spark, data)
    c, o = q.side("c").orderBy("c_custkey").collect(), q.side("o").orderBy("o_orderkey").collect()
    made, seen = strategies.trace(c, o, [lambda r: r["rx_bal"]], [lambda r: r["rx_price"], lambda r: r["rx_day"]], lambda r, s: r["jl_ckey"] == s["jr_ckey"])
    want = [(i + 1, f"c{c[at]['c_custkey']}" if side == "R" else f"o{o[at]['o_orderkey']}", len(seen)) for i, (side, at) in enumerate(made)]
    for start in (4, 256):
        assert sorted(map(tuple, measures.traced(q, start).collect())) == want
    assert measures.traced(catalog._TRACED.bind(spark, data).relax("bal", "price", "day")).count() == len(want)
