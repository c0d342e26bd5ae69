"""Queries that once made their rows up read a given table."""

import duckdb
import pytest

TABLES = ("lineitem", "part")


@pytest.mark.parametrize("name", ["table1_arithmetic", "w9_accidental_link"])
def test_reads_line_items(spark, sf, name):
    from scenecut.registry import QUERIES

    df = QUERIES[name](spark, sf)
    assert df.select("film" if name == "table1_arithmetic" else "film_id").distinct().count() == spark.read.parquet(f"{sf}/lineitem.parquet").select("l_suppkey").distinct().count()
    if name == "table1_arithmetic":
        assert any(f.endswith("/lineitem.parquet") for f in df.inputFiles())


def test_ratios_of_the_reel_equal_sql(spark, sf):
    from scenecut.registry import ORACLES, QUERIES

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as from '{sf}/{t}.parquet'")
    want = sorted(con.sql(ORACLES["table1_arithmetic"]).fetchall())
    assert sorted(tuple(r) for r in QUERIES["table1_arithmetic"](spark, sf).collect()) == want and len(want) > 1


def test_cuts_and_links_cover_each_film_once(spark, sf):
    from scenecut.registry import QUERIES

    shots = {r.film_id: r.n for r in QUERIES["every_shot"](spark, sf).groupBy("film_id").count().withColumnRenamed("count", "n").collect()}
    seen: dict = {}
    for r in QUERIES["w9_accidental_link"](spark, sf).collect():
        seen.setdefault((r.method, r.film_id), []).extend(range(r.first_shot, r.last_shot + 1))
    assert {k: sorted(v) for k, v in seen.items()} == {(m, f): list(range(n)) for m in ("normalized cut", "pair links") for f, n in shots.items()}
