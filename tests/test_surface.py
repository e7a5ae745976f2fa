import os
import shutil
import subprocess
import sys

import duckdb
import pytest
from pyspark.sql import functions as F

from relmend import queries, twins
from relmend.functions.sqlapi import publish, register
from relmend.sources.tables import check, read_any, without_nan, write_bucketed, write_state
from relmend.streaming import monitor

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _plain(value):
    if value is None:
        return "null"
    if isinstance(value, float):
        return f"{value:.4f}".replace("-0.0000", "0.0000")
    return str(value)


@pytest.mark.parametrize("name", ["missing_profile", "parent_age_by_role", "explicit_links", "link_check", "shrunk_cpd", "interval_trim", "detection_confusion", "corrupt_levels", "preclean_dedup", "neighbor_average", "blanket_components", "hist_vs_normal", "linear_coefficients", "linear_predictions", "link_suggestions", "sensor_preclean"])
def test_queries_match_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = queries.QUERIES[name](spark, sf)
    want = con.execute(f"select {', '.join(got.columns)} from ({twins.SQL[name]})").fetchall()
    assert sorted(tuple(map(_plain, r)) for r in got.collect()) == sorted(tuple(map(_plain, r)) for r in want)


def test_every_twin_has_a_query():
    assert set(twins.SQL) <= set(queries.QUERIES)


def test_plans_push_down_and_stay_native(spark, sf):
    plan = queries.QUERIES["parent_age_hist"](spark, sf)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "Python" not in plan and "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz>" in plan
    votes = queries.QUERIES["vote_start"](spark, sf)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in votes and "Python" not in votes


def test_sources_and_sinks(spark, tmp_path):
    df = spark.createDataFrame([(1, 2.0), (2, float("nan")), (3, None)], "id long, v double")
    assert without_nan(df).where("v is null").count() == 2
    for kind in ("parquet", "orc", "json", "csv"):
        df.where("v = 2.0").write.format(kind).save(str(tmp_path / kind))
        assert read_any(spark, kind, str(tmp_path / kind), "id long, v double").collect()[0].v == 2.0
    write_state(df, str(tmp_path / "s"))
    write_state(df, str(tmp_path / "s"), "overwrite", ("id",))
    assert spark.read.parquet(str(tmp_path / "s")).count() == 3
    with pytest.raises(ValueError):
        check(df, "id long, w double")
    with pytest.raises(ValueError):
        check(df, "id int")
    write_bucketed(df, "bucketed_state", "id", 2)
    assert check(spark.table("bucketed_state"), "v double, id long").columns == ["v", "id"]
    spark.sql("drop table bucketed_state")


def test_sql_functions(spark):
    register(spark)
    df = spark.sql("select named_struct('lo', 3L, 'mass', array(0.5D, 0.5D)) p, named_struct('lo', 1L, 'mass', array(1.0D)) q")
    df.createOrReplaceTempView("pdfs")
    row = spark.sql("select pdf_convolve(p, q) c, pdf_trim(p) t, pdf_elect(p) e from pdfs").first()
    assert (row.c.lo, row.c.mass) == (4, [0.5, 0.5]) and row.t.lo == 3 and row.e.mass == [0.5, 0.5]
    assert spark.sql("select pdf_hist(x) h from values (1), (1), (3), (null) t(x)").first().h == pytest.approx([1.0, 2 / 3, 0, 1 / 3])
    rows = spark.sql("select e.bin, e.mass from pdfs, lateral pdf_explode(p.lo, p.mass) e").collect()
    assert [(r.bin, r.mass) for r in rows] == [(3, 0.5), (4, 0.5)]
    publish(spark.createDataFrame([(1, True), (2, False)], "nid long, suspect boolean"))
    assert spark.sql("select count(*) from suspects").first()[0] == 1


def test_streams_agree_with_batches(spark, sf, tmp_path):
    batch = spark.read.parquet(f"{sf}/events.parquet")
    source = tmp_path / "in"
    batch.orderBy("event_id").coalesce(1).write.parquet(str(source))
    stream = monitor.read_events(spark, str(source), batch.schema)
    for name, make, mode in (("w", lambda d: monitor.meter_windows(d), "complete"), ("s", lambda d: monitor.sessions(d), "append"), ("d", lambda d: monitor.one_report(d).select("user_id", "epoch"), "append"), ("m", lambda d: monitor.watch(d), "append")):
        q = make(stream).writeStream.format("memory").queryName(f"out_{name}").outputMode(mode).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / name)).start()
        q.awaitTermination(120)
        got = spark.table(f"out_{name}")
        if name == "w":
            assert sorted(map(str, got.select("start", "n").collect())) == sorted(map(str, monitor.meter_windows(batch).select("start", "n").collect()))
        elif name == "m":
            assert got.count() == batch.count() and got.where("suspect and expected is null").count() == 0
        else:
            assert got.count() <= make(batch).count()
    q = monitor.stream_repair(stream, lambda d: d.select("event_id", F.coalesce("value", F.lit(0.0)).alias("value")), str(tmp_path / "fixed"), str(tmp_path / "c"))
    q.awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "fixed")).count() == batch.count()


def test_the_rest_stands_without_the_extra_package(tmp_path):
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(os.path.join(root, "relmend"), tmp_path / "relmend", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(root, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'vote_start' in q and not any(k.startswith('op') and k[2].isdigit() for k in q) and set(e.oracle_sql()) <= set(q); print(len(q))"
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={**os.environ, "PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
    assert done.returncode == 0 and int(done.stdout) > 50, done.stderr
