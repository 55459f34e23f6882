import numpy as np
import pytest
from pyspark.sql import functions as F

from slabwave.functions import codec
from slabwave.functions.codec import CodecSpec
from slabwave.functions.physics import Lattice, Medium, cfl, coefficients, d1t_backward, d2t_backward, d2t_central, d3t, stability_report
from slabwave.operators import kernel, metrics, slabs
from slabwave.operators.cells import roi, run_cells, run_cells_sparse
from slabwave.plans import costmodel, slicing
from slabwave.sources import grids
from slabwave.sources.levels import LevelStore

K = coefficients(Medium.stable())


def test_time_differences_on_polynomials():
    def at(deg):
        return [float(t) ** deg for t in (1, 0, -1, -2, -3)]

    assert d2t_central(*at(2)[:3]) == 2
    assert [round(d3t(*at(d)), 9) for d in range(4)] == [0, 0, 0, 12]
    assert round(d3t(*at(3), third_diff="consistent"), 9) == 6
    assert [round(d1t_backward(*at(d)[1:]), 9) for d in range(4)] == [0, 1, 0, 0]
    assert [round(d2t_backward(*at(d)[1:]), 9) for d in range(4)] == [0, 0, 2, 0]


def test_stability():
    assert not stability_report(Medium.printed()).ok
    assert round(stability_report(Medium.printed()).growth, 3) == 1.290
    assert round(stability_report(Medium.printed(), third_diff="consistent").growth, 3) == 1.707
    assert stability_report(Medium.stable()).ok
    assert cfl(Lattice(), 1500.0) == pytest.approx(0.15)


def field(n=24, m=20, seed=1, kind=np.float64):
    r = np.random.default_rng(seed)
    return [r.uniform(-1, 1, (n, m)).astype(kind) for _ in range(4)]


def test_impulse_by_hand():
    a = np.zeros((9, 9))
    a[4, 4] = 1.0
    z = np.zeros((9, 9))
    k = coefficients(Medium.stable().linear().lossless())
    new = kernel.simulate([a, z, z, z], 1, k)[0]
    assert new[4, 4] == pytest.approx(2 - 60 / 12 * k.kx)
    assert new[4, 5] == pytest.approx(16 / 12 * k.kx)
    assert new[6, 4] == pytest.approx(-1 / 12 * k.kx)
    assert np.allclose(new, new.T)


def test_nonlinear_term_matters_when_loud():
    quiet = kernel.simulate(field(), 3, K)[0]
    loud = kernel.simulate([v * 1e6 for v in field()], 3, K)[0]
    assert np.abs(loud / 1e6 - quiet).max() > 1e-6
    lin = coefficients(Medium.stable().linear())
    assert np.allclose(kernel.simulate([v * 1e6 for v in field()], 3, lin)[0] / 1e6, kernel.simulate(field(), 3, lin)[0])


def by_slabs(levels, bounds, t, steps, spec=None, halo=None, at="step"):
    height, width = levels[0].shape
    if spec is not None and spec.bits:
        levels = [codec.quantise_array(v, spec) for v in levels]
    done = 0
    while done < steps:
        n = min(t, steps - done)
        reach = 2 * n if halo is None else halo
        parts = []
        for lo, hi in zip(bounds, bounds[1:], strict=False):
            a, z = max(0, lo - reach), min(height, hi + reach)
            parts.append(kernel.advance([v[a:z] for v in levels], a, 0, (lo, hi, 0, width), (height, width), n, K, spec, at) if halo is None else short_halo(levels, a, z, lo, hi, n, width, height))
        levels = [np.vstack([p[i] for p in parts]) for i in range(4)]
        done += n
    return levels


def short_halo(levels, a, z, lo, hi, n, width, height):
    wide = [np.vstack([np.zeros((a, width)), v[a:z], np.zeros((height - z, width))]) for v in levels]
    return kernel.advance(wide, 0, 0, (lo, hi, 0, width), (height, width), n, K)


@pytest.mark.parametrize("t", [1, 2, 3, 4, 5, 11])
@pytest.mark.parametrize("bounds", [[0, 24], [0, 11, 24], [0, 3, 5, 14, 24]])
@pytest.mark.parametrize("spec", [None, CodecSpec(23), CodecSpec(15)])
def test_slabs_equal_the_whole(t, bounds, spec):
    kind = np.float64 if spec is None else np.float32
    want = kernel.simulate(field(kind=kind), 11, K, spec)
    got = by_slabs(field(kind=kind), bounds, t, 11, spec)
    assert all(np.array_equal(a, b) for a, b in zip(want, got, strict=True))


@pytest.mark.parametrize("short", [4, 7])
def test_a_narrower_halo_is_wrong(short):
    want = kernel.simulate(field(40), 4, K)[0]
    got = by_slabs(field(40), [0, 20, 40], 4, 4, halo=short)[0]
    assert np.abs(want - got).max() > 0


def test_codec_bounds_and_edges():
    r = np.random.default_rng(2)
    v = r.uniform(-4, 4, 20_000).astype(np.float32)
    for spec in (CodecSpec(23), CodecSpec(15), CodecSpec(15, rounding="nearest")):
        bound, _ = codec.error_bound(spec)
        q = codec.quantise_array(v, spec)
        assert np.abs(q.astype(float) - v).max() <= bound
        assert np.array_equal(codec.quantise_array(q, spec), q)
        assert np.array_equal(codec.quantise_array(-v, spec), -q)
        o = np.argsort(v)
        assert (np.diff(q[o]) >= 0).all()
        data = codec.pack(v, spec)
        assert len(data) == len(v) * spec.bytes
        assert np.array_equal(codec.unpack(data, spec), q)
    edge = np.array([np.nextafter(np.float32(4), np.float32(0)), 4.0, 7.0, -0.0, 0.0], np.float32)
    assert codec.quantise_array(edge, CodecSpec(23))[0] == np.float32(4) - np.float32(2**-21)
    assert codec.quantise_array(edge, CodecSpec(23, overflow="wrap"))[0] == 0
    with pytest.raises(ValueError):
        codec.encode_array(edge, CodecSpec(23, overflow="error"))
    assert len(codec.pack(v[:4], CodecSpec(23))) == 12 and len(codec.pack(v[:2], CodecSpec(15))) == 4


def test_codec_columns_match_arrays(spark):
    r = np.random.default_rng(3)
    v = np.concatenate([r.uniform(-4, 4, 500), [0.0, 2**-21, 3.9999998, 4.0, 5.5, -7.0]]).astype(np.float32)
    df = spark.createDataFrame([(i, float(x)) for i, x in enumerate(v)], "i int, v double")
    for spec in (CodecSpec(23), CodecSpec(15), CodecSpec(15, rounding="nearest"), CodecSpec(23, overflow="wrap"), CodecSpec(15, overflow="wrap")):
        got = df.select("i", codec.encode(F.col("v"), spec).alias("c")).orderBy("i").toPandas()["c"].to_numpy()
        want = codec.encode_array(v, spec)
        assert np.array_equal(got, want), spec
    packed = df.agg(F.transform(F.sort_array(F.collect_list(F.struct("i", codec.encode(F.col("v"), CodecSpec(23)).alias("c")))), lambda s: s["c"]).alias("c")).select(codec.pack_column(F.col("c"), 23).alias("b"), "c")
    row = packed.select("b", (codec.unpack_column(F.col("b"), 23) == F.col("c")).alias("same")).first()
    assert bytes(row["b"]) == codec.pack(v, CodecSpec(23)) and row["same"]


def test_plans():
    p = slicing.plan_slabs(1024, 40960, 17, 1.0, 200e6)
    assert p.bounds[0] == 0 and p.bounds[-1] == 1024
    sizes = np.diff(p.bounds)
    assert sizes.max() - sizes.min() <= 1
    assert slicing.fits(40960, int(sizes.max()), 17, 1.0, 200e6)
    assert -(-1024 // (p.slabs - 1)) > slicing.max_rows(40960, 17, 1.0, 200e6)
    q = slicing.plan_slabs(1000, 64, 2, 1.0, 400_000, row_multiple=16)
    assert (q.bounds[-1] - q.bounds[-2]) % 16 == 0
    with pytest.raises(ValueError):
        slicing.plan_slabs(1024, 40960, 31, 1.0, 200e6)


GOLDEN = {  # width, memory, ratio: y(1), most t, total at 1, best t, best, crossover
    ("none", 40960, 200e6): (118, 30, 8597, 17, 1265.1, None),
    ("3-byte", 40960, 200e6): (158, 40, 6698, 17, 802.3, 19),
    ("2-byte", 40960, 200e6): (240, 60, 4792, 17, 555.3, 15),
    ("none", 64512, 1e9): (383, 96, 14393, 31, 1033.6, 32),
    ("3-byte", 64512, 1e9): (512, 128, 9600, 25, 1171.9, 18),
    ("2-byte", 64512, 1e9): (771, 193, 9605, 50, 924.8, 15),
}


@pytest.mark.parametrize("width,memory", [(40960, 200e6), (64512, 1e9)])
def test_predicted_times(spark, width, memory):
    p = costmodel.sweep(spark, costmodel.Job(width), costmodel.Machine(memory)).cache()
    best = {r["scheme"]: r for r in costmodel.best_t(p).collect()}
    cross = {r["scheme"]: r["crossover_t"] for r in costmodel.crossover_t(p).collect()}
    first = {r["scheme"]: r for r in p.where("t = 1").collect()}
    for s in ("none", "3-byte", "2-byte"):
        y1, _, one, bt, ms, cr = GOLDEN[s, width, memory]
        assert first[s]["rows_per_slab"] == y1 and round(first[s]["total_ms"]) == one
        assert best[s]["best_t"] == bt and round(best[s]["best_ms"], 1) == ms and cross[s] == cr
    assert costmodel.jumps(p).count() > 0


def strips_of(spark, f, history):
    return slabs.to_strips(history, f)


@pytest.mark.parametrize("spec,precision", [(CodecSpec.none(), "double"), (CodecSpec.none(), "single"), (CodecSpec(23), "single"), (CodecSpec(15), "single")])
def test_slab_engine_equals_the_reference(spark, tmp_path, spec, precision):
    height, width = 40, 32
    r = np.random.default_rng(5)
    base = r.uniform(-1, 1, (height, width))
    cells = grids.all_levels(spark.createDataFrame([(y, x, float(base[y, x])) for y in range(height) for x in range(width)], "y int, x int, p double"))
    for chunk, tiles in ((width, False), (8, True)):
        f = slabs.Field(height, width, chunk, precision, spec)
        store = LevelStore(spark, f"file://{tmp_path}/{chunk}{spec.bits}{precision}")
        if tiles:
            plan = lambda t: slicing.TilePlan(slicing.SlabPlan(height, width, t, (0, 13, 40)), (0, 16, 32))
        else:
            plan = lambda t: slicing.SlabPlan(height, width, t, (0, 9, 23, 40))
        out = slabs.run_field(slabs.to_strips(cells, f), plan, f, 7, 3, K, store)
        got = slabs.to_cells(out, f).orderBy("y", "x").toPandas()
        want = kernel.simulate([base.astype(f.kind)] * 4, 7, K, spec)
        for i in range(4):
            assert np.array_equal(got[f"p{i}"].to_numpy().reshape(height, width), want[i].astype(float))
        assert store.committed() == [6, 7]


def test_sparse_strips_are_those_of_the_cells(spark):
    f = slabs.Field(20, 30, 8, "single", CodecSpec(23))
    points = spark.createDataFrame([(3, 4, 1.0), (3, 4, 0.5), (19, 29, 2.0)], "y int, x int, amp double")
    a = slabs.to_cells(slabs.sparse_strips(points, f), f)
    b = grids.densify(spark, points.groupBy("y", "x").agg(F.max("amp").alias("amp")), 20, 30)
    assert a.count() == 600 and a.exceptAll(b).count() == b.exceptAll(a).count() == 0


def test_quiet_regions_and_resume(spark, tmp_path):
    height, width = 64, 16
    cells = grids.centre_pulse(spark, height, width)
    f = slabs.Field(height, width, width)
    plan = lambda t: slicing.SlabPlan(height, width, t, (0, 16, 32, 48, 64))
    strips = slabs.to_strips(cells, f).cache()
    assert sorted(r["region"] for r in slabs.quiet_regions(strips, plan(2), f).collect()) == [0, 3]
    a = slabs.run_field(strips, plan, f, 4, 2, K, LevelStore(spark, f"file://{tmp_path}/a"), skip_quiet=True)
    b = slabs.run_field(strips, plan, f, 4, 2, K, LevelStore(spark, f"file://{tmp_path}/b"))
    assert slabs.to_cells(a, f).exceptAll(slabs.to_cells(b, f)).count() == 0
    again = LevelStore(spark, f"file://{tmp_path}/a")
    again.resume(strips)
    assert again.level == 4


def test_cell_engines_agree(spark):
    r = np.random.default_rng(6)
    base = r.uniform(-1, 1, (10, 12))
    cells = grids.all_levels(spark.createDataFrame([(y, x, float(base[y, x])) for y in range(10) for x in range(12)], "y int, x int, p double"))
    want = kernel.simulate([base] * 4, 3, K)[0]
    got = run_cells(cells, 3, K).orderBy("y", "x").toPandas()["p0"].to_numpy().reshape(10, 12)
    assert np.array_equal(got, want)
    sparse = run_cells_sparse(cells, 3, K, (10, 12)).orderBy("y", "x").toPandas()
    assert np.allclose(sparse["p0"], want.ravel(), atol=1e-12)
    part = roi(cells, (2, 5), (3, 8), 2, K, (10, 12)).orderBy("y", "x").toPandas()["p0"].to_numpy().reshape(3, 5)
    assert np.array_equal(part, kernel.simulate([base] * 4, 2, K)[0][2:5, 3:8])


def test_error_order_and_growth(spark):
    curve = metrics.error_curve(spark, 64, 64, 25, K).cache()
    top = {(r["scheme"], r["step"]): r["max_abs"] for r in curve.collect()}
    assert all(top["none", s] < top["3-byte", s] < top["2-byte", s] for s in range(2, 26))
    fit = {r["scheme"]: r for r in metrics.linear_fit(curve).collect()}
    assert fit["3-byte"]["r2"] > 0.8 and fit["2-byte"]["r2"] > 0.8
    assert metrics.dominant_period(curve).count() == 3


@pytest.mark.parametrize("hold", ["values", "codes"])
@pytest.mark.parametrize("spec", [CodecSpec.none(), CodecSpec(23), CodecSpec(15)])
def test_a_task_keeps_to_the_memory_of_the_plan(spec, hold):
    """Grids, temporaries and output of a slab's step against the plan's bytes, for every ratio of the code."""
    import tracemalloc

    width, t, memory = 2048, 5, 24e6
    f = slabs.Field(4096, width, width, "single", spec)
    plan = slicing.plan_slabs(f.height, width, t, f.ratio, memory)
    lo, hi = plan.bounds[1:3]
    row = codec.pack(np.linspace(-1, 1, width, dtype=np.float32), spec)
    list(slabs.stored(kernel.Region((0, 4, 0, width), (4, width), 1), f, 4, ("y", "xc", *slabs.LEVELS)))  # Arrow's own imports
    tracemalloc.start()
    region = kernel.Region((lo, hi, 0, width), (f.height, width), t, f.kind, spec, hold=hold)
    for y in range(lo - 2 * t, hi + 2 * t):
        for i in range(4):
            region.load(i, y, 0, row, width)
    region.advance(K)
    rows = sum(len(b) for b in slabs.stored(region, f, 4, ("y", "xc", *slabs.LEVELS)))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == hi - lo and (hi - lo + 4 * t) * width * 40 * f.ratio <= memory
    part = 0.4 if hold == "codes" else 0.4 / f.ratio
    assert peak <= part * memory + 2 * slabs.OUT_BYTES + (2 << 20), peak / memory


def test_a_block_writes_only_new_levels(spark, tmp_path):
    height, width = 24, 16
    cells = grids.centre_pulse(spark, height, width)
    f = slabs.Field(height, width, 8, "double")
    plan = lambda t: slicing.SlabPlan(height, width, t, (0, 9, 24))
    for t, steps in ((1, 3), (2, 6), (3, 7), (5, 5)):
        store = LevelStore(spark, f"file://{tmp_path}/{t}", keep=9)
        out = slabs.to_cells(slabs.run_field(slabs.to_strips(cells, f), plan, f, steps, t, K, store), f).orderBy("y", "x").toPandas()
        assert all(len(store.read(n).columns) == 2 + min(4, n - m) for m, n in zip([0, *store.committed()], store.committed(), strict=False))
        start = np.zeros((height, width))
        start[height // 2, width // 2] = 1
        for i, v in enumerate(kernel.simulate([start] * 4, steps, K)):
            assert np.array_equal(out[f"p{i}"].to_numpy().reshape(height, width), v)
        again = LevelStore(spark, f"file://{tmp_path}/{t}", keep=9)
        more = slabs.run_field(slabs.to_strips(cells, f), plan, f, steps + 2, t, K, again)  # goes on from what is there
        assert again.level == steps + 2 and more.count() == height * 2
