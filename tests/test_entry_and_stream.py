import ast
import os
import pathlib

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from privmargins.functions.noise import NoiseSource
from privmargins.operators.accountant import Budget
from privmargins.operators.domain import Domain
from privmargins.plans import fixtures as fx
from privmargins.sources import scratch
from privmargins.sources.scratch import cut, cut_in_order
from privmargins.streaming import windows

SF = "/root/testdata/sf0.001"
ROOT = pathlib.Path(entry.__file__).parent


def test_entry(spark):
    out = entry.entry(spark)
    assert out.columns == ["mask", "mask_order", "cell", "cnt"] and out.count() == 8


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.oracle_sql()) > 60


@pytest.mark.parametrize("name", ["w2_lineitem_single_marginal_fast", "w1_orders_all_2way_noisy_coef", "w4_overlap_sets", "w11_consistency_independent", "w15_zero_noise_orders_max_coef"])
def test_against_duckdb(spark, name):
    import duckdb

    con = duckdb.connect()
    for p in pathlib.Path(SF).glob("*.parquet"):
        con.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    df = entry.queries()[name](spark, SF)
    names = sorted(df.columns)
    want = con.sql(f"SELECT {', '.join(names)} FROM ({entry.oracle_sql()[name]})").fetchall()
    assert sorted(tuple(r[n] for n in names) for r in df.collect()) == sorted(want)


def test_nothing_else_imports_the_corpus_operators():
    for path in (ROOT / "privmargins").rglob("*.py"):
        if "llm" in path.parts:
            continue
        for node in ast.walk(ast.parse(path.read_text())):
            names = [a.name for a in node.names] if isinstance(node, ast.Import) else [node.module or ""] if isinstance(node, ast.ImportFrom) else []
            assert not any("llm" in n.split(".") for n in names), path


def stream(spark, tmp_path, name):
    files = cut(spark.read.parquet(f"{SF}/events.parquet").repartitionByRange(5, "ts"), "s")
    schema = files.schema.simpleString()[7:-1].replace(":", " ")
    return windows.event_stream(spark, files.inputFiles()[0].rsplit("/", 1)[0], schema)


def test_closed_windows_are_released_once(spark, tmp_path):
    domain = Domain([fx.F5.domain["type"]])
    budget = Budget(100.0)
    sink = windows.WindowReleaser(domain, [7], 1.0, str(tmp_path / "out"), source=NoiseSource("s42"), budget=budget)
    windows.run_to_end(windows.windowed_cells(stream(spark, tmp_path, "a"), domain, dedup="event_id"), sink, str(tmp_path / "state"))
    got = sink.read(spark)
    days = spark.read.parquet(f"{SF}/events.parquet").select(F.to_date("ts")).distinct().count()
    closed = got.select("window_start").distinct().count()
    assert 0 < closed < days and budget.spent == pytest.approx(closed)
    first = got.select("window_start").first()[0]
    rows = lambda sink: sorted(map(tuple, sink.read(spark).select("window_start", "cell", "cnt").collect()))
    before, epochs = rows(sink), [int(p.name[6:]) for p in (tmp_path / "out").glob("epoch=*")]
    replay = spark.createDataFrame([(first, 0, 5)], "window_start string, cell bigint, cnt bigint").withColumn("window_start", F.to_timestamp("window_start"))
    again = windows.WindowReleaser(domain, [7], 1.0, str(tmp_path / "out"), source=NoiseSource("other"), budget=Budget(100.0))
    for epoch in epochs:  # a restarted stream sends its last batches again
        again.release(replay, epoch)
    again.release(replay, 99)
    assert rows(again) == before and again.budget.spent == 0


def test_public_windows_are_released_with_or_without_rows(spark, tmp_path):
    domain, days = Domain([fx.F5.domain["type"]]), [f"2024-01-{d:02d} 00:00:00" for d in range(1, 8)]
    sink = windows.WindowReleaser(domain, [7], 1.0, str(tmp_path / "out"), source=NoiseSource("s42"), budget=Budget(100.0), calendar=days)
    batch = lambda *starts: spark.createDataFrame([(s, 1, 5) for s in starts], "window_start string, cell bigint, cnt bigint").withColumn("window_start", F.to_timestamp("window_start"))
    sink.release(batch(days[1], days[4], "2024-01-02 12:00:00"), 0)
    assert {r[0] for r in sink.read(spark).select("window_start").distinct().collect()} == set(days[:5])
    sink.release(batch(days[5]), 1)
    sink.finish(spark)
    got = sink.read(spark)
    assert got.count() == 7 * 8 and got.select("window_start").distinct().count() == 7 and sink.budget.spent == pytest.approx(7.0)
    assert len({round(r["cnt"], 9) for r in got.where("cell = 6").collect()}) == 7


def test_sliding_and_sessions(spark, tmp_path):
    domain = Domain([fx.F5.domain["type"]])
    assert windows.windows_per_event(7, 1) == 7 and windows.windows_per_event(7, None) == 1
    sliding = windows.windowed_cells(stream(spark, tmp_path, "b"), domain, "7 days", "1 day")
    query = sliding.writeStream.outputMode("complete").format("memory").queryName("sliding").trigger(availableNow=True).start()
    query.awaitTermination()
    n = spark.read.parquet(f"{SF}/events.parquet").count()
    assert spark.table("sliding").agg(F.sum("cnt")).first()[0] == 7 * n
    sessions = windows.session_counts(stream(spark, tmp_path, "c"), "user_id", "1 hour")
    query = sessions.writeStream.outputMode("append").format("memory").queryName("sessions").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("sessions").count() > 0


def test_files_of_a_stream_come_in_order_of_time(spark, tmp_path, monkeypatch):
    """The first range is written last, after all later ones; no row is late for that."""
    events = spark.range(0, 31 * 24).selectExpr("id", "'view' AS event_type", "timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, int(id)) AS ts")
    files = cut_in_order(events, 6, "ts", "order")
    names = sorted(f.removeprefix("file://") for f in files.inputFiles())
    times = [pathlib.Path(f).stat().st_mtime for f in names]
    assert len(names) == 6 and times == sorted(set(times))
    late = scratch.cut

    def backwards(df, tag):
        out = late(df, tag)
        for k, f in enumerate(sorted(f.removeprefix("file://") for f in out.inputFiles())):
            os.utime(f, (1_700_000_000 - 10 * k,) * 2)
        return out

    monkeypatch.setattr(scratch, "cut", backwards)
    domain, days = Domain([fx.F5.domain["type"]]), [f"2024-01-{d:02d} 00:00:00" for d in range(1, 32)]
    files = scratch.cut_in_order(events, 6, "ts", "order")
    sink = windows.WindowReleaser(domain, [7], 1.0, str(tmp_path / "out"), source=NoiseSource("s42", "none"), calendar=days)
    windows.run_to_end(windows.windowed_cells(windows.event_stream(spark, files.inputFiles()[0].rsplit("/", 1)[0], "id bigint, event_type string, ts timestamp"), domain), sink, str(tmp_path / "state"))
    got = sink.read(spark).groupBy("window_start").agg(F.sum("cnt").alias("n")).collect()
    shift = windows.shift_amount(8, 1.0, 3.0)
    assert len(got) == 29 and all(r["n"] == pytest.approx(24 + shift) for r in got)


def test_rows_are_randomised_once(spark):
    from privmargins import workloads

    f = fx.F3
    m = workloads.randomised(f.rows(spark, SF), f, [1, 2], "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber)").marginals
    assert m.inputFiles() and not any("lineitem" in name for name in m.inputFiles())


@pytest.mark.parametrize("name", ["baseline_amplification", "cells_of_masks", "closure_of_masks", "choose_method", "fit_costs", "plan_release"])
def test_reads_a_table(spark, name):
    """Without its tables a query has nothing to work on."""
    with pytest.raises(Exception, match="(?i)path"):
        entry.queries()[name](spark, "/nowhere").collect()
    if name in entry.oracle_sql():
        test_against_duckdb(spark, name)


def test_fits_of_all_pairs_whatever_the_cells(spark, tiny_dir):
    got = {r["k"]: r for r in entry.queries()["fit_costs"](spark, tiny_dir).collect()}
    assert sorted(got) == [4, 6, 8, 10, 12, 16]
    for k, r in got.items():
        assert r["cells"] == 1 << k and r["needed"] == 1 + k + k * (k - 1) // 2
