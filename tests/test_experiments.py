"""The experiments run and show what they should."""

from __future__ import annotations

from pyspark.sql import functions as F

from tilecurve.measures import timing
from tilecurve.measures.timing import fluctuation, part_of, ratio_to, slowdown
from tilecurve.workloads import experiments as ex


def test_padding_and_work(spark):
    rows = ex.padding_study(spark, (513, 1000)).collect()
    at = {(r["policy"], r["m"]): r for r in rows}
    assert at["range", 513]["work_ratio"] < 1.2 < at["fixed", 513]["work_ratio"]
    par = {r["alg"]: r["parallelism"] for r in ex.work_span_table(spark).collect()}
    assert abs(par["std8"] - 40) < 2 and abs(par["fast18"] - 23) < 1 and abs(par["fast15"] - 23) < 1


def test_picture(spark):
    assert ex.layout_picture(spark, "hilbert", 1) == " 0 3\n 1 2"
    assert ex.locality_picture(spark, "std8", 2).count() == 2 * 64


def test_timed_experiments(spark, sf_dir):
    rows = ex.sweep_layout_algorithm(spark, sf_dir, ns=(20,), layouts=("col", "z"), repeats=1).collect()
    assert len(rows) == 7 and all(r["seconds"] > 0 for r in rows)
    assert {r["t"] for r in ex.sweep_tile(spark, sf_dir, n=32, tiles=(8, 16), repeats=1).collect()} == {0, 8, 16}
    serial = ratio_to(ex.compare_serial(spark, sf_dir, ns=(70,), repeats=1, truncate=20), "peel").collect()
    assert len(serial) == 5 and {r["ratio"] for r in serial if r["alg"] == "peel"} == {1.0}
    assert {r["variant"] for r in ex.addressing_ablation(spark, sf_dir, n=40, repeats=1).collect()} == {"naive", "incremental", "embedded"}
    space = {r["schedule"]: r for r in ex.space_ablation(spark, sf_dir, n=40).collect()}
    assert {k: r["spare_blocks"] for k, r in space.items()} == {"parallel": 15, "serial": 2} and space["serial"]["peak_bytes"] > 0


def test_derived_measures(spark):
    rows = [("w", "direct", "col", 100, "", 2.0), ("w", "std8", "z", 100, "", 3.0), ("w", "std8", "col", 100, "", 5.0), ("w", "direct", "col", 200, "", 8.0), ("w", "std8", "z", 200, "", 48.0)]
    df = spark.createDataFrame(rows, "workload string, alg string, layout string, n bigint, variant string, seconds double")
    assert {r["n"]: r["slowdown"] for r in slowdown(df).collect()} == {100: 1.5, 200: 6.0}
    assert {(r["n"], r["layout"]): r["ratio"] for r in ratio_to(df.where("alg = 'std8' OR layout = 'col'"), "direct").collect()}[100, "z"] == 1.5
    flat = {(r["alg"], r["layout"]): (r["max_min"], round(r["variation"], 6)) for r in fluctuation(df).collect()}
    assert flat["std8", "z"] == (2.0, round(1 / 3, 6)) and flat["std8", "col"] == (1.0, 0.0)
    parts = df.withColumn("variant", F.when(F.col("alg") == "direct", "convert").otherwise("whole"))
    assert {r["n"]: round(r["share"], 6) for r in part_of(parts, "convert", "whole").collect()} == {100: round(2 / 3, 6), 200: round(1 / 6, 6)}


def test_protocol(monkeypatch):
    runs = []
    monkeypatch.setattr(timing, "seconds", lambda make: runs.append(1) or float(len(runs)))
    assert timing.timed(None, 499) == sum(range(2, 12)) / 10 and len(runs) == 11
    runs.clear()
    assert timing.timed(None, 500) == 2.0 and len(runs) == 4


def test_communication(spark, sf_dir):
    rows = ex.communication(spark, sf_dir, n=100).collect()
    total = lambda alg, levels: sum(r["bytes_written"] for r in rows if (r["alg"], r["levels"]) == (alg, levels))
    assert all(total(a, 0) > 0 for a in ("std8", "fast15")) and total("fast15", 1) > total("fast15", 0)
