"""Every registered query of the engine against its SQL on the smallest tables."""

import math

import pytest

from flatjoin.workloads import catalog

SQL = catalog.oracle_sql()
QUERIES = catalog.queries()
#: Under the families w01-w14 run in ``test_execution`` and in the driver's comparison; a few stand for them here.
SLOW = {n for n in QUERIES if n.startswith("bgp_w") and n.count("_") > 1 and not n.startswith(("bgp_w04_", "bgp_w03_"))}
SLOW |= {"plan_space_study", "estimate_errors", "option_report", "job_counts"}


def plain(rows):
    def value(x):
        if isinstance(x, float):
            return "nan" if math.isnan(x) else round(x, 6)
        return float(x) if hasattr(x, "quantize") else x

    return sorted((tuple(map(value, r)) for r in rows), key=lambda r: [(x is not None, str(x)) for x in r])


def test_every_sql_has_a_query():
    assert set(SQL) <= set(QUERIES)


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_against_sql(name, spark, small, duck):
    df = QUERIES[name](spark, small)
    columns = sorted(df.columns)
    got = plain(df.select(*(f"`{c}`" for c in columns)).collect())
    want = plain(duck.execute(f"SELECT {', '.join(chr(34) + c + chr(34) for c in columns)} FROM ({SQL[name]})").fetchall())
    assert got == want


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - SLOW))
def test_without_sql_runs(name, spark, small):
    assert QUERIES[name](spark, small).count() > 0


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 14


def test_ntriples_data_source(spark, tmp_path):
    from flatjoin.sources import ntriples

    (tmp_path / "a.nt").write_text('<s> <p> <o> .\n<s> <p> "a \\"b\\"" .\nbroken\n')
    ntriples.register(spark)
    want = [("s", "p", 'a "b"', "lit"), ("s", "p", "o", "iri")]
    assert sorted(map(tuple, spark.read.format("ntriples").load(str(tmp_path)).collect())) == want
    assert sorted(map(tuple, ntriples.read_ntriples(spark, str(tmp_path)).collect())) == want
    assert spark.read.format("ntriples").option("keep_bad", "true").load(str(tmp_path)).count() == 3


def test_stars_over_batches(spark, tmp_path):
    """Arms of one subject in several batches, a subject whose state has gone, many subjects in one group."""
    from datetime import datetime, timedelta

    from flatjoin.streaming import star

    at = datetime(2024, 1, 1)
    schema = "s string, p string, o string, ts timestamp"
    batches = [
        [("a", "x", "2", 0), ("a", "x", "1", 1), ("b", "x", "1", 0), ("c", "x", "1", 0), ("c", "y", "1", 0), ("d", "z", "1", 0)],
        [("a", "y", "5", 10), ("c", "x", "0", 10), ("d", "x", "1", 10)],
        [("e", "x", "1", 300)],
        [("b", "y", "1", 300), ("e", "y", "1", 301), ("a", "x", "9", 301)],
    ]
    for k, batch in enumerate(batches):
        made = [(s, p, o, at + timedelta(minutes=m)) for s, p, o, m in batch]
        spark.createDataFrame(made, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    for groups in (1, 16):
        stream = star.event_stream(spark, str(tmp_path / "in"), spark.createDataFrame([], schema).schema).withWatermark("ts", "10 minutes")
        got = sorted(map(tuple, star.run_to_table(star.complete_stars(stream, ["x", "y"], groups=groups), f"stars{groups}").collect()))
        # b's first arm went with its state before the second came; a and c are told once.
        assert got == [("a", "x=1,y=5"), ("c", "x=1,y=1"), ("e", "x=1,y=1")], got


@pytest.mark.parametrize("name", ["bounds_table", "clique_table", "option_comparison", "plan_counts_chain", "plan_counts_micro", "plan_counts_workload", "udf_canonical_plan", "udtf_bgp_plans"])
def test_studies_read_a_given_table(name, spark, small):
    plan = QUERIES[name](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan and "Relation" in plan
