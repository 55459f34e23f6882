"""Queries that once made their data up: what they say follows from the table that they are given."""

from datetime import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F

from slabwave import catalog, relational  # noqa: F401
from slabwave.functions import codec
from slabwave.operators.kernel import simulate
from slabwave.plans import costmodel

HEIGHTS = {(1995, 3): 700, (1996, 3): 40, (1996, 12): 9}


@pytest.fixture(scope="module")
def lines(spark, tmp_path_factory):
    """749 line items of three ship months."""
    d = str(tmp_path_factory.mktemp("lines"))
    rows = [(y, m, k) for (y, m), n in HEIGHTS.items() for k in range(n)]
    values = [(k % 97, (k * 7919) % 200, 1 + k % 7, float(1 + k % 50), 901.5 + 100.25 * k, k % 11 / 100, k % 9 / 100, datetime(y, m, 1 + k % 28)) for y, m, k in rows]
    spark.createDataFrame(values, "l_orderkey long, l_partkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_shipdate timestamp_ntz").write.parquet(f"{d}/lineitem.parquet")
    return d


def predicted(spark, **options):
    """(year, month, scheme, t): milliseconds of a job as high as the month's line items."""
    return {(y, m, r["scheme"], r["t"]): r["total_ms"] for (y, m), n in HEIGHTS.items() for r in costmodel.sweep(spark, costmodel.Job(height=n), **options).collect()}


def test_best_by_min_by(spark, lines):
    got = {(r["year"], r["month"], r["scheme"]): r["t"] for r in catalog.QUERIES["best_by_min_by"](spark, lines).collect()}
    ms = predicted(spark)
    assert got == {(y, m, s): min((v, k[3]) for k, v in ms.items() if k[:3] == (y, m, s) and k[3] > 1)[1] for y, m in HEIGHTS for s in costmodel.RATIO}


def test_codec_error_bounds(spark, lines):
    rows = catalog.QUERIES["codec_error_bounds"](spark, lines).collect()
    got = {(r["name"], r["bits"], r["rounding"]): r for r in rows}
    assert len(rows) == 16 and {r["name"]: r["n"] for r in rows} == {"l_quantity": 6, "l_discount": -3, "l_tax": -3, "l_extendedprice": 17}
    for (name, bits, how), r in got.items():
        spec = codec.CodecSpec(bits, r["n"], how)
        v = np.array([x[0] for x in spark.read.parquet(f"{lines}/lineitem.parquet").select(name).collect()], np.float32)
        assert (r["bound"], r["attained"]) == codec.error_bound(spec) and r["within"]
        assert r["max_abs"] == np.abs(codec.quantise_array(v, spec).astype(float) - v).max()


def test_codec_error_bounds_without_values(spark, tmp_path):
    spark.createDataFrame([], "l_quantity double, l_discount double, l_tax double, l_extendedprice double").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert catalog.QUERIES["codec_error_bounds"](spark, str(tmp_path)).collect() == []


def test_cum_rows(spark, lines):
    parts = [r[0] % 1024 for r in spark.read.parquet(f"{lines}/lineitem.parquet").select("l_partkey").collect()]
    rows = catalog.QUERIES["cum_rows"](spark, lines).collect()
    assert rows and all(r["items"] == sum(p < r["upto"] for p in parts) for r in rows)
    assert all(r["upto"] == 1024 and r["items"] == len(parts) for r in {(r["t"], r["ratio"], r["width"]): r for r in sorted(rows, key=lambda r: r["slab"])}.values())


def test_faster_pairs(spark, lines):
    got = {tuple(r) for r in catalog.QUERIES["faster_pairs"](spark, lines).select("year", "month", "t", "faster", "slower").collect()}
    ms = predicted(spark)
    assert got == {(*a[:2], a[3], a[2], b) for a in ms for b in costmodel.RATIO if ms[a] < ms.get((*a[:2], b, a[3]), 0)}


def test_json_run_configs(spark, lines):
    got = sorted(tuple(r) for r in catalog.QUERIES["json_run_configs"](spark, lines).select("year", "month", "height", "scheme", "t", "lam").collect())
    assert got == sorted((y, m, HEIGHTS[y, m], s, t, costmodel.RATIO[s]) for y, m, s, t in predicted(spark))


def test_lattice_source(spark, lines):
    got = {(r["y"], r["x"]): tuple(r[f"p{i}"] for i in range(4)) for r in catalog.QUERIES["lattice_source"](spark, lines).collect()}
    want = {(y, x): float((y, x) == (11, 32)) for y in range(22) for x in range(64)}
    for r in spark.read.parquet(f"{lines}/lineitem.parquet").collect():
        want[(r["l_shipdate"].year - 1995) * 12 + r["l_shipdate"].month - 3, r["l_partkey"] % 64] += r["l_quantity"] / 65536
    assert got == {k: (v,) * 4 for k, v in want.items()}


def test_lattice_source_without_items(spark, tmp_path, lines):
    spark.read.parquet(f"{lines}/lineitem.parquet").where("false").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert catalog.QUERIES["lattice_source"](spark, str(tmp_path)).collect() == []


def curve_of(lines, spark, name):
    """Largest errors at twenty steps of the density field, greatest value one, by the kernel in one piece."""
    start = np.zeros((22, 64))
    for r in spark.read.parquet(f"{lines}/lineitem.parquet").collect():
        start[(r["l_shipdate"].year - 1995) * 12 + r["l_shipdate"].month - 3, r["l_partkey"] % 64] += r["l_quantity"]
    start /= start.max()
    runs = [[simulate([start.astype(kind)] * 4, n, catalog.K, spec)[0].astype(float) for n in range(1, 21)] for kind, spec in ((np.float32, codec.SCHEMES[name]), (float, codec.CodecSpec.none()))]
    return [float(np.abs(a - b).max()) for a, b in zip(*runs, strict=True)]


def test_measure_error_curve(spark, lines):
    rows = catalog.QUERIES["measure_error_curve"](spark, lines).collect()
    for name in codec.SCHEMES:
        assert [r["max_abs"] for r in sorted(rows, key=lambda r: r["step"]) if r["scheme"] == name] == curve_of(lines, spark, name)


def test_measure_error_curve_without_items(spark, tmp_path, lines):
    spark.read.parquet(f"{lines}/lineitem.parquet").where("false").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert catalog.QUERIES["measure_error_curve"](spark, str(tmp_path)).collect() == []


def test_measure_min_runtime(spark, lines):
    got = {(r["workload"], r["scheme"], r["t"]): (r["min_ms"], r["mean_ms"], r["reps"]) for r in catalog.QUERIES["measure_min_runtime"](spark, lines).collect()}
    log = {}
    for (y, _, scheme, t), ms in predicted(spark).items():
        log.setdefault((str(y), scheme, t), []).append(ms)
    assert got == {k: (min(v), pytest.approx(sum(v) / len(v), abs=1e-3), len(v)) for k, v in log.items()}


def test_measure_lambda_scaling(spark, lines):
    got = {(r["workload"], r["scheme"]): (r["measured"], r["expected"]) for r in catalog.QUERIES["measure_lambda_scaling"](spark, lines).collect()}
    least = {}
    for (y, _, scheme, t), ms in predicted(spark).items():
        if t == 1:
            least[str(y), scheme] = min(ms, least.get((str(y), scheme), ms))
    assert got == {k: (ms / least[k[0], "none"], costmodel.RATIO[k[1]]) for k, ms in least.items()}


def test_measure_linear_fit(spark, lines):
    got = {r["scheme"]: (r["slope_e9"], r["r2"]) for r in catalog.QUERIES["measure_linear_fit"](spark, lines).collect()}
    for name in codec.SCHEMES:
        top = curve_of(lines, spark, name)
        assert got[name] == (pytest.approx(np.polyfit(range(1, 21), top, 1)[0] * 1e9, abs=1e-3), pytest.approx(np.corrcoef(range(1, 21), top)[0, 1] ** 2, abs=1e-8))


def test_measure_model_fit(spark, lines):
    got = {(r["year"], r["month"], r["scheme"]): (r["mape"], r["same_best"]) for r in catalog.QUERIES["measure_model_fit"](spark, lines).collect()}
    ms, model = predicted(spark, overlap=False), predicted(spark)
    assert set(got) == {k[:3] for k in model}
    for k, (mape, same) in got.items():
        ts = [x for x in model if x[:3] == k]
        assert mape == pytest.approx(sum(abs(model[x] - ms[x]) / ms[x] for x in ts) / len(ts), abs=1e-8)
        assert same == (min((ms[x], x[3]) for x in ts)[1] == min((model[x], x[3]) for x in ts)[1])


def test_measure_period(spark, lines):
    got = {r["scheme"]: r["period"] for r in catalog.QUERIES["measure_period"](spark, lines).collect()}
    for name in codec.SCHEMES:
        d = np.diff(curve_of(lines, spark, name))
        assert got[name] == max(range(2, 11), key=lambda k: np.corrcoef(d[:-k], d[k:])[0, 1])
