"""Every named query against its SQL counterpart on the smallest tables, and streams against batches."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sigmamatch.plans import queries as engine
from sigmamatch.sources.io import load
from sigmamatch.streaming import stream

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(engine.ORACLES))
def test_same_as_sql(spark, db, name):
    df = engine.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = db.execute(engine.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    want = sorted(tuple(str(r[i]) for i in at) for r in cur.fetchall())
    assert sorted(tuple(str(v) for v in r) for r in df.select(*cols).collect()) == want


@pytest.mark.parametrize("name", sorted(set(engine.QUERIES) - set(engine.ORACLES)))
def test_others_run(spark, name):
    assert engine.QUERIES[name](spark, SF).count() > 0


def test_entry(spark):
    assert entry.entry(spark).count() == 300
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_filters_and_columns_reach_the_scan(spark):
    plan = engine.F1.pfv(spark, SF).select("mu")._jdf.queryExecution().toString()
    assert "ReadSchema: struct<embedding:array<float>>" in plan


def test_windows_on_a_stream_agree_with_the_batch(spark, tmp_path):
    events = load(spark, SF, "events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    arriving = stream.available(spark, str(tmp_path / "in"), events.schema)
    # all files arrive before the watermark moves, so nothing is late
    run = stream.windowed_pfv(arriving, late="400 days").writeStream.format("memory").queryName("win").outputMode("complete").trigger(availableNow=True)
    run.option("checkpointLocation", str(tmp_path / "c1")).start().awaitTermination()
    key = lambda df: sorted((str(r.start), r.user_id, r.event_type, r.n, round(r.mu, 9), round(r.sigma, 9)) for r in df.collect())
    assert key(spark.table("win")) == key(stream.windowed_pfv(events))


def test_running_vectors_and_repeats(spark, tmp_path):
    events = load(spark, SF, "events")
    events.union(events).repartition(2).write.parquet(str(tmp_path / "in"))
    arriving = stream.available(spark, str(tmp_path / "in"), events.schema)
    once = stream.without_repeats(arriving, "400 days")
    once.writeStream.format("memory").queryName("once").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c2")).start().awaitTermination()
    assert spark.table("once").count() == events.select("event_id").distinct().count()
    plain = stream.available(spark, str(tmp_path / "in"), events.schema)
    stream.running_pfv(plain).writeStream.format("memory").queryName("run").outputMode("update").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c3")).start().awaitTermination()
    last = {r.user_id: r for r in spark.table("run").orderBy("n").collect()}
    both = events.union(events).where("value > 0")
    want = both.groupBy("user_id").agg(F.count("*").alias("n"), F.avg(F.log("value")).alias("mu")).collect()
    assert all(last[r.user_id].n == r.n and abs(last[r.user_id].mu - r.mu) < 1e-9 for r in want)
    assert stream.session_pfv(events).agg(F.sum("n")).first()[0] > 0 and stream.windowed_pfv(events, "7 days", "1 day").count() > 0


def test_split_rules_are_compared_over_all_rows(spark, monkeypatch):
    seen, whole = [], engine.build.build
    monkeypatch.setattr(engine.build, "build", lambda db, *a, **o: seen.append(db.count()) or whole(db, *a, **o))
    assert engine.QUERIES["split_rule_ablation"](spark, SF).count() == 6
    assert seen == [load(spark, SF, "orders").count()] * 6


def test_split_rules_are_compared_without_floors(spark, monkeypatch):
    asked, look = [], engine.search._look
    monkeypatch.setattr(engine.search, "_look", lambda *a: asked.append(a[5]) or look(*a))
    assert engine.QUERIES["split_rule_ablation"](spark, SF).count() == 6
    assert len(asked) >= 6 and not any(asked)


@pytest.mark.parametrize("name", ["fig1_example", "hull_sectors"])
def test_examples_read_a_given_table(spark, name):
    df = engine.QUERIES[name](spark, SF)
    assert any("customer.parquet" in f for f in df.inputFiles())
    assert df.count() == load(spark, SF, "customer").count()
    if name == "hull_sectors":
        assert {r.sector for r in df.select("sector").collect()} == set(range(1, 8))
