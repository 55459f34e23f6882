"""Queries of the wave engine and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabwave.functions import codec, physics
from slabwave.functions.codec import CodecSpec
from slabwave.functions.physics import Lattice, Medium, coefficients, number, steps_sql
from slabwave.operators import cells as cell_engine
from slabwave.operators import halo_exchange, kernel, metrics, slabs
from slabwave.plans import calibrate, costmodel, slicing
from slabwave.sources import grids
from slabwave.sources.grids import DENSITY_SQL, EVENT_SQL, MONTH_FIELDS_SQL, UNIT_DENSITY_SQL, VECTORS_SQL, history_sql
from slabwave.sources.levels import LevelStore
from slabwave.sources.tables import append_log, fresh_path, table, write_curve, write_strips

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
K = coefficients(Medium.stable())
B3, B2 = CodecSpec(23), CodecSpec(15)


def query(name: str, sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def vectors(spark: SparkSession, sf: str) -> DataFrame:
    return grids.all_levels(grids.grid_from_vectors(spark, sf))


#: A history whose levels differ: exact fractions of one field.
MOVING = (1.0, 0.875, 0.75, 0.625)
MOVING_SQL = f"SELECT y, x, p * 1e0 AS p0, p * 0.875e0 AS p1, p * 0.75e0 AS p2, p * 0.625e0 AS p3 FROM ({VECTORS_SQL}) AS c"


def moving(spark: SparkSession, sf: str) -> DataFrame:
    return grids.grid_from_vectors(spark, sf).select("y", "x", *[(F.col("p") * w).alias(f"p{i}") for i, w in enumerate(MOVING)])


# ---- finite differences



def _levels():
    return [F.col(f"p{i}") for i in range(4)]


RATE_SQL = f"(((p0 * {number(11 / 6)} + p1 * -3e0) + p2 * 1.5e0) + p3 * {number(-1 / 3)})"
CURV_SQL = "(((p0 * 2e0 + p1 * -5e0) + p2 * 4e0) + p3 * -1e0)"
SPACE_SQL = "((((lead(p0, 2, 0e0) OVER {w}) * -1e0 + (lead(p0, 1, 0e0) OVER {w}) * 16e0 + p0 * -30e0) + (lag(p0, 1, 0e0) OVER {w}) * 16e0) + (lag(p0, 2, 0e0) OVER {w}) * -1e0) / 12e0"
WX, WY = "(PARTITION BY y ORDER BY x)", "(PARTITION BY x ORDER BY y)"

query("fd_d2t_central", f"SELECT y, x, (p0 * 1e0 + p1 * -2e0) + p2 * 1e0 AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.d2t_central(*_levels()[:3]).alias("v")))
query("fd_d3t_printed", f"SELECT y, x, ((((p0 * 2e0) * 3e0 + p0 * -10e0) + p1 * 12e0) + p2 * -6e0) + p3 * 1e0 AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.d3t(_levels()[0] * 2.0, *_levels()).alias("v")))
query("fd_d3t_consistent", f"SELECT y, x, (((((p0 * 2e0) * 3e0 + p0 * -10e0) + p1 * 12e0) + p2 * -6e0) + p3 * 1e0) * 0.5e0 AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.d3t(_levels()[0] * 2.0, *_levels(), third_diff="consistent").alias("v")))
query("fd_d1t_backward", f"SELECT y, x, {RATE_SQL} AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.d1t_backward(*_levels()).alias("v")))
query("fd_d2t_backward", f"SELECT y, x, {CURV_SQL} AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.d2t_backward(*_levels()).alias("v")))
query("fd_nonlinear_term", f"SELECT y, x, {RATE_SQL} * {RATE_SQL} + p0 * {CURV_SQL} AS v FROM ({MOVING_SQL})")(lambda s, d: moving(s, d).select("y", "x", physics.nonlinear_term(*_levels()).alias("v")))
query("fd_d2x", f"SELECT y, x, {SPACE_SQL.format(w=WX)} AS sx FROM ({MOVING_SQL})")(lambda s, d: physics.d2x(moving(s, d)).select("y", "x", "sx"))
query("fd_d2y", f"SELECT y, x, {SPACE_SQL.format(w=WY)} AS sy FROM ({MOVING_SQL})")(lambda s, d: physics.d2y(moving(s, d)).select("y", "x", "sy"))
query("fd_laplacian", f"SELECT y, x, sx / {number(1e-5**2)} + sy / {number(1e-5**2)} AS lap FROM (SELECT y, x, {SPACE_SQL.format(w=WX)} AS sx, {SPACE_SQL.format(w=WY)} AS sy FROM ({MOVING_SQL}))")(lambda s, d: physics.laplacian(moving(s, d)).select("y", "x", "lap"))
query("fd_row_by_arrays", f"SELECT y, x, {SPACE_SQL.format(w=WX)} AS sx FROM ({MOVING_SQL})")(lambda s, d: grids.row_difference(grids.cells_to_rows(grids.grid_from_vectors(s, d))).select("y", F.posexplode("sx").alias("x", "sx")))


def _steps(name: str, steps: int, k, first: Callable, sql: str) -> None:
    query(name, steps_sql(sql, steps, k))(lambda s, d: cell_engine.run_cells(first(s, d), steps, k))


_steps("step_1", 1, K, vectors, history_sql())
_steps("step_2", 2, K, vectors, history_sql())
_steps("step_4", 4, K, vectors, history_sql())
_steps("step_moving_levels", 2, K, moving, MOVING_SQL)
_steps("step_consistent_third", 2, coefficients(Medium.stable(), third_diff="consistent"), vectors, history_sql())
_steps("step_printed_medium", 3, coefficients(Medium.printed()), vectors, history_sql())
_steps("step_linear", 2, coefficients(Medium.stable().linear()), vectors, history_sql())
_steps("step_lossless", 2, coefficients(Medium.stable().lossless()), vectors, history_sql())
_steps("step_oblong_lattice", 2, coefficients(Medium.stable(), Lattice(dx=1e-5, dy=2e-5)), vectors, history_sql())
_steps("step_loud", 2, K, lambda s, d: grids.scaled(vectors(s, d), 1e6), f"SELECT y, x, p0 * 1e6 AS p0, p1 * 1e6 AS p1, p2 * 1e6 AS p2, p3 * 1e6 AS p3 FROM ({history_sql()})")
_steps("step_density_field", 2, K, lambda s, d: grids.all_levels(grids.density_field(s, d)), history_sql(DENSITY_SQL))
_steps("step_event_field", 2, K, lambda s, d: grids.all_levels(grids.event_field(s, d)), history_sql(EVENT_SQL))

PULSES_SQL = "SELECT g.y::INT AS y, g.x::INT AS x, coalesce(c.amp, 0e0) AS p FROM (SELECT y, x FROM range(64) AS a(y), range(64) AS b(x)) AS g LEFT JOIN (SELECT (event_id * 7919 + 104729) % 4096 // 64 AS y, (event_id * 7919 + 104729) % 4096 % 64 AS x, 1e0 AS amp FROM events WHERE event_id < 1000) AS c ON g.y = c.y AND g.x = c.x"
_steps("step_many_pulses", 4, K, lambda s, d: grids.pulse_grid(s, d, 64, 64), history_sql(PULSES_SQL))
CENTRE_SQL = "SELECT y::INT AS y, x::INT AS x, CASE WHEN y = 16 AND x = 16 THEN 1e0 ELSE 0e0 END AS p FROM range(32) AS a(y), range(32) AS b(x)"
_steps("step_centre_pulse", 4, K, lambda s, d: grids.centre_pulse(s, 32, 32), history_sql(CENTRE_SQL))


@query("step_sparse_join", f"SELECT y, x, round(p0, 9) AS p0 FROM ({steps_sql(history_sql(CENTRE_SQL), 3, K)}) WHERE p0 <> 0")
def _sparse(s, d):
    start = grids.centre_pulse(s, 32, 32).where("p0 <> 0")
    return cell_engine.run_cells_sparse(start, 3, K, (32, 32)).where("p0 <> 0").select("y", "x", F.round("p0", 9).alias("p0"))


@query("step_roi", f"SELECT y, x, p0 FROM ({steps_sql(history_sql(), 3, K)}) WHERE y BETWEEN 100 AND 109 AND x BETWEEN 20 AND 39")
def _roi(s, d):
    return cell_engine.roi(vectors(s, d), (100, 110), (20, 40), 3, K, (1 << 30, 64)).select("y", "x", "p0")


def _speed_sql() -> str:
    """One step with a speed of its own for each point: step_varying() in SQL."""
    m, l = Medium.stable(), Lattice()
    a = f"(({number(2.0)} * p0 - p1) + (c2 * {number((l.dt / l.dx) ** 2)}) * sx) + (c2 * {number((l.dt / l.dy) ** 2)}) * sy"
    damp = f"({number(physics.THIRD['printed'] * m.delta / l.dt)} / c2)"
    damped = f"({a}) + {damp} * (((12e0 * p1 - 10e0 * p0) - 6e0 * p2) + p3)"
    return f"""SELECT y, x, (({damped}) + ({number(2.0 * m.beta / m.rho0)} / c2) * ({RATE_SQL} * {RATE_SQL} + p0 * {CURV_SQL})) / (1e0 - 3e0 * {damp}) AS p0 FROM (
        SELECT *, (1500e0 + p0 * 100e0) * (1500e0 + p0 * 100e0) AS c2, {SPACE_SQL.format(w=WX)} AS sx, {SPACE_SQL.format(w=WY)} AS sy FROM ({history_sql()}))"""


@query("step_speed_map", _speed_sql())
def _speed(s, d):
    speed = grids.grid_from_vectors(s, d).select("y", "x", (1500.0 + F.col("p") * 100.0).alias("c"))
    return physics.step_varying(vectors(s, d), speed, Medium.stable()).select("y", "x", "p0")


@query("cfl_numbers", f"SELECT label, 1500e0 * max(1e0 + m) * {number(1e-9)} / {number(1e-5)} AS cfl FROM (SELECT label, list_max(embedding)::DOUBLE AS m FROM embeddings) GROUP BY label")
def _cfl(s, d):
    fastest = table(s, d, "embeddings").groupBy("label").agg(F.max(1.0 + F.array_max("embedding").cast("double")).alias("m"))
    return fastest.select("label", (1500.0 * F.col("m") * 1e-9 / 1e-5).alias("cfl"))


# the roots of (3d - 1) z^2 - 4d z + d in closed form
STABLE_SQL = """SELECT medium, third, damp, round(greatest(abs((2e0 * damp + sqrt(damp * damp + damp)) / (3e0 * damp - 1e0)), abs((2e0 * damp - sqrt(damp * damp + damp)) / (3e0 * damp - 1e0))), 9) AS growth,
    greatest(abs((2e0 * damp + sqrt(damp * damp + damp)) / (3e0 * damp - 1e0)), abs((2e0 * damp - sqrt(damp * damp + damp)) / (3e0 * damp - 1e0))) < 1e0 AS ok
    FROM (SELECT medium, third, (f * delta) / ((1500e0 * 1500e0) * 1e-9::DOUBLE) AS damp FROM (VALUES ('printed', 4.5e-3::DOUBLE), ('stable', 4.5e-6::DOUBLE), ('lossless', 0e0)) AS m(medium, delta), (VALUES ('printed', 1e0), ('consistent', 0.5e0)) AS v(third, f))"""


@query("stability_by_diffusivity", STABLE_SQL)
def _stability(s, d):
    rows = [(m, v, r.damp, r.growth, r.ok) for m, med in (("printed", Medium.printed()), ("stable", Medium.stable()), ("lossless", Medium.stable().lossless())) for v in physics.THIRD for r in [physics.stability_report(med, third_diff=v)]]
    return s.createDataFrame(rows, "medium string, third string, damp double, growth double, ok boolean").withColumn("growth", F.round("growth", 9))


# ---- codes


def _codec(name: str, spec: CodecSpec) -> None:
    e = codec.encode_sql("p", spec)
    query(f"codec_encode_{name}", f"SELECT y, x, {e}::BIGINT AS code FROM ({VECTORS_SQL})")(lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", codec.encode(F.col("p"), spec).alias("code")))
    query(f"codec_error_{name}", f"SELECT y, x, {codec.decode_sql(e, spec)}::DOUBLE AS v, ({codec.decode_sql(e, spec)}::DOUBLE - p) AS err FROM ({VECTORS_SQL})")(lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", codec.quantise(F.col("p"), spec).cast("double").alias("v"), (codec.quantise(F.col("p"), spec).cast("double") - F.col("p")).alias("err")))


_codec("3byte", B3)
_codec("2byte", B2)
_codec("2byte_nearest", CodecSpec(15, rounding="nearest"))
_codec("3byte_exponent0", CodecSpec(23, n=0))
_codec("2byte_exponent0", CodecSpec(15, n=0))


def _wrap_sql(spec: CodecSpec) -> str:
    """The stored bits alone of values up to 7 * 2^n: the sum's fraction above its own power of two."""
    total = f"CAST(abs(CAST(p AS REAL)) + CAST({2.0**spec.n!r} AS REAL) AS DOUBLE) / {2.0**spec.n!r}e0"
    return f"SELECT y, x, (floor((t / CASE WHEN t >= 4 THEN 4e0 WHEN t >= 2 THEN 2e0 ELSE 1e0 END - 1e0) * {1 << spec.bits}e0)::BIGINT + CASE WHEN p < 0 THEN {1 << spec.bits} ELSE 0 END)::BIGINT AS code FROM (SELECT y, x, p, {total} AS t FROM ({VECTORS_SQL}))"


for _n, _spec in (("3byte", CodecSpec(23, n=-3, overflow="wrap")), ("2byte", CodecSpec(15, n=-3, overflow="wrap"))):
    query(f"codec_encode_{_n}_wrap", _wrap_sql(_spec))(lambda s, d, spec=_spec: grids.grid_from_vectors(s, d).select("y", "x", codec.encode(F.col("p"), spec).alias("code")))

BUSINESS = [("lineitem", "l_quantity", 6), ("lineitem", "l_discount", 0), ("lineitem", "l_tax", 0), ("lineitem", "l_extendedprice", 17), ("customer", "c_acctbal", 14), ("events", "value", 10), ("documents", "n_chars", 17)]


def _business_sql(spec_bits: int) -> str:
    parts = []
    for t, c, n in BUSINESS:
        spec = CodecSpec(spec_bits, n=n)
        v = codec.decode_sql(codec.encode_sql(c, spec), spec)
        parts.append(f"SELECT '{t}.{c}' AS name, count(*) AS rows, max(abs({v}::DOUBLE - {c}::DOUBLE)) AS max_abs FROM {t}")
    return " UNION ALL ".join(parts)


def _business(bits: int):
    def run(s, d):
        out = None
        for t, c, n in BUSINESS:
            spec = CodecSpec(bits, n=n)
            err = F.abs(codec.quantise(F.col(c).cast("double"), spec).cast("double") - F.col(c).cast("double"))
            one = table(s, d, t).agg(F.count(F.lit(1)).alias("rows"), F.max(err).alias("max_abs")).select(F.lit(f"{t}.{c}").alias("name"), "rows", "max_abs")
            out = one if out is None else out.unionByName(one)
        return out

    return run


query("codec_business_3byte", _business_sql(23))(_business(23))
query("codec_business_2byte", _business_sql(15))(_business(15))
query("codec_range_report", "SELECT 'c_acctbal' AS name, count(c_acctbal) AS rows, count(*) FILTER (WHERE NOT abs(c_acctbal) < 4e0) AS outside, max(abs(c_acctbal)) AS biggest FROM customer")(lambda s, d: codec.range_report(table(s, d, "customer"), ["c_acctbal"], 2))
query("codec_choose_exponent", "SELECT l_returnflag, max(abs(l_extendedprice)) AS biggest, (floor(log2(max(abs(l_extendedprice)))) + 1)::INT AS n FROM lineitem GROUP BY 1")(lambda s, d: codec.choose_exponent(table(s, d, "lineitem"), "l_extendedprice", ["l_returnflag"]))


@query("codec_slab_exponent", f"WITH c AS ({VECTORS_SQL}), n AS (SELECT y // 50 AS slab, (floor(log2(max(abs(p)))) + 1)::INT AS n FROM c GROUP BY 1) SELECT slab::INT AS slab, n, max(abs(p)) AS biggest, count(*) AS points FROM (SELECT y // 50 AS slab, p FROM c) JOIN n USING (slab) GROUP BY 1, 2")
def _slab_exponent(s, d):
    c = grids.grid_from_vectors(s, d).withColumn("slab", F.floor(F.col("y") / 50).cast("int"))
    n = codec.choose_exponent(c, "p", ["slab"]).select("slab", "n")
    return c.join(F.broadcast(n), "slab").groupBy("slab", "n").agg(F.max(F.abs("p")).alias("biggest"), F.count(F.lit(1)).alias("points"))


@query("codec_packed_rows", f"SELECT y, (octet_length(unhex(string_agg(lpad(to_hex({codec.encode_sql('p', B3)}), 6, '0'), '' ORDER BY x))))::INT AS bytes, md5(string_agg((SELECT concat(substr(h, 5, 2), substr(h, 3, 2), substr(h, 1, 2)) FROM (SELECT upper(lpad(to_hex({codec.encode_sql('p', B3)}), 6, '0')) AS h)), '' ORDER BY x)) AS digest FROM ({VECTORS_SQL}) GROUP BY y")
def _packed(s, d):
    codes = grids.cells_to_rows(grids.grid_from_vectors(s, d).select("y", "x", codec.encode(F.col("p"), B3).alias("p")))
    packed = codes.select("y", codec.pack_column(F.col("p"), 23).alias("b"))
    return packed.select("y", F.octet_length("b").alias("bytes"), F.md5(F.hex("b").cast("binary")).alias("digest"))


@query("codec_unpacked_rows", f"SELECT y, x, {codec.encode_sql('p', B2)}::BIGINT AS code FROM ({VECTORS_SQL})")
def _unpacked(s, d):
    codes = grids.cells_to_rows(grids.grid_from_vectors(s, d).select("y", "x", codec.encode(F.col("p"), B2).alias("p")))
    return codes.select("y", codec.pack_column(F.col("p"), 15).alias("b")).select("y", F.posexplode(codec.unpack_column(F.col("b"), 15)).alias("x", "code"))


@query("codec_sql_functions", f"SELECT y, x, {codec.encode_sql('p', B3)}::BIGINT AS code, {codec.decode_sql(codec.encode_sql('p', B3), B3)} AS v FROM ({VECTORS_SQL})")
def _sql_functions(s, d):
    codec.register_sql(s)
    c = grids.grid_from_vectors(s, d).selectExpr("y", "x", "fx_encode(CAST(p AS FLOAT), 2, 23) AS code")
    return c.selectExpr("y", "x", "code", "fx_decode(code, 2, 23) AS v")


@query("codec_arrow_udf", f"SELECT y, x, {codec.encode_sql('p', B2)}::BIGINT AS code FROM ({VECTORS_SQL})")
def _arrow(s, d):
    @F.pandas_udf("long")
    def fx_encode_arrow(v: pd.Series) -> pd.Series:
        v = v.to_numpy(np.float32)
        return pd.Series(codec.encode_array(v, B2).astype(np.int64))

    return grids.grid_from_vectors(s, d).select("y", "x", fx_encode_arrow("p").alias("code"))


@query("codec_distinct_codes", f"SELECT count(DISTINCT {codec.encode_sql('p', B3)}) AS n3, count(DISTINCT {codec.encode_sql('p', B2)}) AS n2 FROM ({VECTORS_SQL})")
def _distinct(s, d):
    return grids.grid_from_vectors(s, d).agg(F.countDistinct(codec.encode(F.col("p"), B3)).alias("n3"), F.countDistinct(codec.encode(F.col("p"), B2)).alias("n2"))


# the sketch itself has no SQL: the exact number beside whether it is within three of its standard errors
query("codec_approx_distinct", f"SELECT count(DISTINCT {codec.encode_sql('p', B2)}) AS n2, true AS near FROM ({VECTORS_SQL})")(
    lambda s, d: grids.grid_from_vectors(s, d).select(codec.encode(F.col("p"), B2).alias("c")).agg(F.countDistinct("c").alias("n2"), F.approx_count_distinct("c", 0.02).alias("about")).select("n2", (F.abs(F.col("about") - F.col("n2")) <= 0.06 * F.col("n2")).alias("near"))
)
query("codec_histogram", f"SELECT (({codec.encode_sql('p', B2)}) // 256)::BIGINT AS bin, count(*) AS n FROM ({VECTORS_SQL}) GROUP BY 1")(lambda s, d: grids.grid_from_vectors(s, d).groupBy(F.floor(codec.encode(F.col("p"), B2) / 256).alias("bin")).agg(F.count(F.lit(1)).alias("n")))
query("codec_error_by_label", f"SELECT label, max(abs({codec.decode_sql(codec.encode_sql('p', B2), B2)}::DOUBLE - p)) AS max_abs FROM ({VECTORS_SQL}) c JOIN embeddings e ON c.y = e.vec_id GROUP BY label")(
    lambda s, d: grids.grid_from_vectors(s, d).join(table(s, d, "embeddings").select(F.col("vec_id").cast("int").alias("y"), "label"), "y").groupBy("label").agg(F.max(F.abs(codec.quantise(F.col("p"), B2).cast("double") - F.col("p"))).alias("max_abs"))
)


BOUNDED = ("l_quantity", "l_discount", "l_tax", "l_extendedprice")
BOUNDS_SQL = f"""WITH c AS ({" UNION ALL ".join(f"SELECT '{c}' AS name, {c} AS v FROM lineitem WHERE {c} IS NOT NULL" for c in BOUNDED)}),
    e AS (SELECT name, CASE WHEN max(abs(v)) = 0 THEN -126 ELSE floor(log2(max(abs(v)))) + 1 END::INT AS n FROM c GROUP BY 1),
    k AS (SELECT *, pow(2e0, n) AS base, pow(2e0, bits - n) AS scale, CASE WHEN bits < 23 AND rounding = 'nearest' THEN 0.5e0 ELSE 0e0 END AS half FROM e, (VALUES (23), (15)) AS b(bits), (VALUES ('truncate'), ('nearest')) AS r(rounding)),
    m AS (SELECT name, n, bits, rounding, max(abs(least(floor((CAST(abs(CAST(v AS REAL)) + CAST(base AS REAL) AS DOUBLE) - base) * scale + half), pow(2e0, bits) - 1) / scale - abs(CAST(v AS REAL))::DOUBLE)) AS max_abs FROM c JOIN k USING (name) GROUP BY ALL)
    SELECT *, max_abs <= bound AS within FROM (SELECT name, bits::INT AS bits, n, rounding, CASE WHEN bits = 23 THEN pow(2e0, n - 23) / 2 WHEN rounding = 'nearest' THEN pow(2e0, n - bits) / 2 + pow(2e0, n - 23) / 2 ELSE pow(2e0, n - bits) + pow(2e0, n - 23) / 2 END AS bound, bits = 23 OR rounding = 'nearest' AS attained, max_abs FROM m)"""


@query("codec_error_bounds", BOUNDS_SQL)
def _bounds(s, d):
    """Bounds of the codes of lineitem's columns, under the least exponent that holds every value, beside the largest error of a single-precision value's coding."""
    l, least, errors = table(s, d, "lineitem"), None, []
    for c in BOUNDED:
        one = codec.choose_exponent(l, c).withColumn("name", F.lit(c))
        least = one if least is None else least.unionByName(one)
    for r in least.where("biggest is not null").collect():
        v = F.col(r["name"]).cast("float")
        for spec in (CodecSpec(b, r["n"], how) for b in (23, 15) for how in ("truncate", "nearest")):
            err = F.max(F.abs(codec.quantise(v, spec).cast("double") - v.cast("double")))
            bound, attained = codec.error_bound(spec)
            errors.append(F.struct(F.lit(r["name"]).alias("name"), F.lit(spec.bits).alias("bits"), F.lit(spec.n).alias("n"), F.lit(spec.rounding).alias("rounding"), F.lit(bound).alias("bound"), F.lit(attained).alias("attained"), err.alias("max_abs")))
    if not errors:
        return s.createDataFrame([], "name string, bits int, n int, rounding string, bound double, attained boolean, max_abs double, within boolean")
    return l.agg(F.array(*errors).alias("e")).select(F.explode("e").alias("e")).select("e.*").withColumn("within", F.col("max_abs") <= F.col("bound"))


HAAR_SQL = f"""WITH c AS ({VECTORS_SQL}), h AS (SELECT y, x // 2 AS j, max(p) FILTER (WHERE x % 2 = 0) AS a, max(p) FILTER (WHERE x % 2 = 1) AS b FROM c GROUP BY 1, 2),
    q AS (SELECT y, a, b, round_even((a + b) / 2 / {2.0**-12!r}e0, 0) AS m, round_even((a - b) / 2 / {2.0**-12!r}e0, 0) AS d FROM h)
    SELECT y, (3 * count(*) FILTER (WHERE m <> 0) + 3 * count(*) FILTER (WHERE d <> 0) + 2 * count(*) // 8)::BIGINT AS bytes, max(greatest(abs((m + d) * {2.0**-12!r}e0 - a), abs((m - d) * {2.0**-12!r}e0 - b))) AS max_abs FROM q GROUP BY y"""


@query("codec_haar_sizes", HAAR_SQL)
def _haar(s, d):
    def run(batches):
        for b in batches:
            rows = []
            for y, p in zip(b["y"], b["p"], strict=True):
                out, size = codec.haar_sizes(np.asarray(p, float), 2.0**-12)
                rows.append((y, size, float(np.abs(out - np.asarray(p, float)).max())))
            yield pd.DataFrame(rows, columns=["y", "bytes", "max_abs"])

    return grids.cells_to_rows(grids.grid_from_vectors(s, d)).mapInPandas(run, "y int, bytes long, max_abs double")


# ---- plans

SIZES = [(1024, 40960, t, lam, 200e6) for t in (1, 4, 15, 19, 25) for lam in (1.0, 0.75, 0.5)] + [(1024, 64512, t, lam, 1e9) for t in (1, 15, 31) for lam in (1.0, 0.75, 0.5)]
SIZES_SQL = "(VALUES " + ", ".join(f"({h}, {w}, {t}, {lam!r}e0, {m!r}::DOUBLE)" for h, w, t, lam, m in SIZES) + ") AS z(height, width, t, ratio, memory)"
PLAN_SQL = f"""SELECT height, width, t, ratio, slabs, slab, y_lo, y_hi, greatest(0, y_lo - 2 * t)::INT AS read_lo, least(height, y_hi + 2 * t)::INT AS read_hi, (y_hi - y_lo)::INT AS rows FROM (
    SELECT *, (slab * height // slabs)::INT AS y_lo, ((slab + 1) * height // slabs)::INT AS y_hi FROM (
    SELECT *, unnest(range(slabs))::INT AS slab FROM (SELECT *, ceil(height / most)::INT AS slabs FROM (
    SELECT *, (floor(memory / (40e0 * ratio * width)) - 4 * t)::BIGINT AS most FROM {SIZES_SQL}) WHERE most > 0)))"""


# ---- slabs and tiles

SLAB_MEMORY = 200e6 * 64 / 40960


def _field(s, d, spec=CodecSpec.none(), precision="single", chunk=64):
    height = table(s, d, "embeddings").count()
    return slabs.Field(height, 64, chunk, precision, spec)


def _run(s, d, spec, precision, steps, t, chunk=64, tiles=False, at="step", skip=False, hold="values", buffers=1):
    f = _field(s, d, spec, precision, chunk)
    strips = slabs.to_strips(vectors(s, d), f)

    def plan(n):
        if tiles:
            return slicing.plan_tiles(f.height, 64, n, f.ratio, SLAB_MEMORY / 4, chunk)
        return slicing.plan_slabs(f.height, 64, n, f.ratio, SLAB_MEMORY)

    out = slabs.run_field(strips, plan, f, steps, t, K, LevelStore(s), at, skip, hold=hold, buffers=buffers)
    return slabs.to_cells(out, f)


query("slabs_double", steps_sql(history_sql(), 5, K))(lambda s, d: _run(s, d, CodecSpec.none(), "double", 5, 2))
query("slabs_double_t1", steps_sql(history_sql(), 2, K))(lambda s, d: _run(s, d, CodecSpec.none(), "double", 2, 1))
query("tiles_double", steps_sql(history_sql(), 4, K))(lambda s, d: _run(s, d, CodecSpec.none(), "double", 4, 2, 16, True))
query("slabs_skip_quiet", steps_sql(history_sql(), 2, K))(lambda s, d: _run(s, d, CodecSpec.none(), "double", 2, 2, skip=True))
TALL_SQL = "SELECT y::INT AS y, x::INT AS x, CASE WHEN y = 48 AND x = 16 THEN 1e0 ELSE 0e0 END AS p FROM range(96) AS a(y), range(32) AS b(x)"


@query("slabs_skip_quiet_pulse", steps_sql(history_sql(TALL_SQL), 4, K))
def _quiet_pulse(s, d):
    """Six slabs, of which the outer ones stay quiet."""
    f = slabs.Field(96, 32, 32, "double")
    return slabs.to_cells(slabs.run_field(slabs.to_strips(grids.centre_pulse(s, 96, 32), f), lambda n: slicing.SlabPlan(96, 32, n, tuple(range(0, 97, 16))), f, 4, 2, K, LevelStore(s), skip_quiet=True), f)




def _single_sql(spec: CodecSpec, steps: int) -> str:
    v = "CAST(p AS REAL)" if not spec.bits else codec.decode_sql(codec.encode_sql("p", spec), spec)
    store = "{}"
    if spec.bits:
        # the value is named once, so that its long text isn't repeated in the code
        store = "(SELECT " + codec.decode_sql(codec.encode_sql("u", spec), spec) + " FROM (SELECT {} AS u))"
    first = history_sql(scale=v, kind="REAL")
    return f"SELECT y, x, p0::DOUBLE AS p0, p1::DOUBLE AS p1, p2::DOUBLE AS p2, p3::DOUBLE AS p3 FROM ({steps_sql(first, steps, K, 'REAL', store)})"


query("slabs_single", _single_sql(CodecSpec.none(), 3))(lambda s, d: _run(s, d, CodecSpec.none(), "single", 3, 2))
query("slabs_3byte", _single_sql(B3, 2))(lambda s, d: _run(s, d, B3, "single", 2, 2))
query("slabs_2byte", _single_sql(B2, 2))(lambda s, d: _run(s, d, B2, "single", 2, 2))
query("slabs_3byte_held_in_codes", _single_sql(B3, 3))(lambda s, d: _run(s, d, B3, "single", 3, 1, hold="codes"))
query("slabs_double_buffered", steps_sql(history_sql(), 5, K))(lambda s, d: _run(s, d, CodecSpec.none(), "double", 5, 2, buffers=2))
query("slabs_2byte_double_buffered", _single_sql(B2, 3))(lambda s, d: _run(s, d, B2, "single", 3, 2, buffers=2))
query("slabs_2byte_held_in_codes", _single_sql(B2, 3))(lambda s, d: _run(s, d, B2, "single", 3, 2, hold="codes"))
def _coded(c: str, spec: CodecSpec) -> str:
    return codec.decode_sql(codec.encode_sql(c, spec), spec)


# the field is coded before the block, and its four levels after it
BLOCK_SQL = "SELECT y, x, " + ", ".join(f"{_coded(f'p{i}', B2)}::DOUBLE AS p{i}" for i in range(4)) + f" FROM ({steps_sql(history_sql(scale=_coded('p', B2), kind='REAL'), 3, K, 'REAL')})"
query("slabs_2byte_block", BLOCK_SQL)(lambda s, d: _run(s, d, B2, "single", 3, 3, at="block"))


@query("halo_exchange_double", steps_sql(history_sql(), 5, K))
def _halo_exchange(s, d):
    f = _field(s, d, precision="double")
    run = halo_exchange.HaloRun(slabs.to_strips(vectors(s, d), f), slicing.SlabPlan(f.height, 64, 2, tuple(slicing.balanced(f.height, 6))), f)
    return slabs.to_cells(run.run(5, 2, K), f)


AGREE_SQL = f"SELECT max(abs(a.p0::DOUBLE - b.p0)) AS max_abs, max(abs(a.p0::DOUBLE - b.p0)) <= 1e-5 AS agrees FROM ({steps_sql(history_sql(kind='REAL'), 4, K, 'REAL')}) a JOIN ({steps_sql(history_sql(), 4, K)}) b USING (y, x)"


@query("agreement_single_double", AGREE_SQL)
def _agreement(s, d):
    one, two = _run(s, d, CodecSpec.none(), "single", 4, 2), cell_engine.run_cells(vectors(s, d), 4, K)
    return metrics.max_abs_error(one, two).crossJoin(metrics.agrees(one, two, 1e-5))


@query("sink_strips", "SELECT 3 AS level, least(vec_id * 4 // (SELECT count(*) FROM embeddings), 3)::INT AS slab, count(*) AS strips, sum(4 * len(embedding))::BIGINT AS bytes FROM embeddings GROUP BY 1, 2")
def _sink_strips(s, d):
    """Strips under level and slab, read back with one level's folders alone.

    Row y is in slab 4 * y // height, whether or not the height is a multiple of four; the last slab has no upper end.
    """
    f = _field(s, d)
    strips, path = slabs.to_strips(vectors(s, d), f), fresh_path(s, "strips")
    plan = slicing.SlabPlan(f.height, 64, 1, (*(-(-k * f.height // 4) for k in range(4)), (1 << 31) - 1)).frame(s)
    for level in (2, 3):
        write_strips(strips, level, plan, path)
    return s.read.schema(slabs.STRIP + ", level int, slab int").parquet(path).where("level = 3").groupBy("level", "slab").agg(F.count(F.lit(1)).alias("strips"), F.sum(F.octet_length("p0")).alias("bytes"))


@query("scan_levels", "SELECT 2 AS level, count(*) AS strips FROM embeddings")
def _scan_levels(s, d):
    f = _field(s, d)
    store = LevelStore(s)
    slabs.run_field(slabs.to_strips(vectors(s, d), f), lambda n: slicing.SlabPlan(f.height, 64, n, (0, f.height // 2, f.height)), f, 2, 1, K, store)
    return s.read.parquet(store.folder).where("level = 2").groupBy("level").agg(F.count(F.lit(1)).alias("strips"))


def _log_sql() -> str:
    """What a run log says that isn't time: slabs, blocks and bytes from the plan's rule, for each scheme and t."""
    size = ", ".join(f"(256, 64, {t}, {lam!r}e0, {SLAB_MEMORY!r}::DOUBLE)" for t in (1, 4) for lam in (1.0, 0.75, 0.5))
    plan = PLAN_SQL.replace(SIZES_SQL, f"(VALUES {size}) AS z(height, width, t, ratio, memory)")
    return f"""SELECT 'pulses' AS workload, CASE ratio WHEN 1 THEN 'none' WHEN 0.75 THEN '3-byte' ELSE '2-byte' END AS scheme, t::INT AS t, rep::INT AS rep, any_value(slabs)::INT AS slabs, ceil(4 / t)::INT AS blocks,
        (ceil(4 / t) * sum(read_hi - read_lo) * 16 * ratio * 64)::BIGINT AS bytes_in, (ceil(4 / t) * sum(rows) * least(t, 4) * 4 * ratio * 64)::BIGINT AS bytes_out, (256 * 64 * 4)::BIGINT AS cells, true AS timed FROM ({plan}), range(2) AS r(rep) GROUP BY t, ratio, rep
        UNION ALL SELECT 'pulses', 'resident', 4, rep, 1, 1, 16 * 256 * 64, 16 * 256 * 64, 256 * 64 * 4, true FROM range(2) AS r(rep)"""


@query("workload_run_log", _log_sql())
def _workload(s, d):
    job, machine = costmodel.Job(64, 256, 4), costmodel.Machine(SLAB_MEMORY)
    log = calibrate.run_workload(grids.pulse_grid(s, d, 256, 64), "pulses", job, machine, K, [1, 4], repeats=2)
    return log.withColumn("timed", F.col("runtime_ms") > 0).drop("runtime_ms")


@query("workload_model_fit")
def _workload_fit(s, d):
    job, machine = costmodel.Job(64, 256, 4), costmodel.Machine(SLAB_MEMORY, calibrate.calibrate_transfer(s, 4, 1))
    log = calibrate.run_workload(grids.pulse_grid(s, d, 256, 64), "pulses", job, machine, K, [1, 2, 4], repeats=1, resident=False)
    cost = calibrate.calibrate_compute(s, K, size=64, steps=4, repeats=1)
    return metrics.validate_model(log, costmodel.sweep(s, job, machine, [1, 2, 4], cost))


COST_SQL = " UNION ALL ".join(f"SELECT '{c}' AS name, {b} AS bits, count({c}) AS rows, count({c}) * 4 AS raw_bytes, count({c}) * {3 if b == 23 else 2} AS coded_bytes, true AS timed FROM lineitem" for c in ("l_quantity", "l_discount", "l_tax", "l_extendedprice") for b in (23, 15))


@query("codec_cost_lineitem", COST_SQL)
def _column_cost(s, d):
    out = None
    for t, c, n in BUSINESS:
        for b in (23, 15) if t == "lineitem" else ():
            one = calibrate.column_cost(table(s, d, t), c, CodecSpec(b, n=n)).withColumn("bits", F.lit(b)).withColumn("timed", (F.col("scan_s") > 0) & (F.col("code_s") > 0)).drop("scan_s", "code_s")
            out = one if out is None else out.unionByName(one)
    return out


@query("codec_overhead")
def _codec_overhead(s, d):
    r = calibrate.codec_overhead_steps(vectors(s, d), _field(s, d, B3), K, 4)
    return s.createDataFrame([(r["first_s"], r["last_s"], r["steps"])], "first_s double, last_s double, steps double")


@query("resident_double", steps_sql(history_sql(), 3, K))
def _resident(s, d):
    f = _field(s, d, precision="double")
    return slabs.to_cells(slabs.run_resident(slabs.to_strips(vectors(s, d), f), f, 3, K, LevelStore(s)), f)


@query("reference_double", steps_sql(history_sql(), 3, K))
def _reference(s, d):
    height = table(s, d, "embeddings").count()

    def run(t):
        import pyarrow as pa

        o = np.lexsort((t.column("x").to_numpy(), t.column("y").to_numpy()))
        v = [t.column(p).to_numpy()[o].reshape(height, 64) for p in grids.LEVELS]
        out = kernel.simulate(v, 3, K)
        yy, xx = np.divmod(np.arange(height * 64, dtype=np.int32), np.int32(64))
        return pa.table([yy, xx, *[g.ravel() for g in out]], names=["y", "x", *grids.LEVELS])

    return vectors(s, d).withColumn("whole", F.lit(0)).groupBy("whole").applyInArrow(run, "y int, x int, p0 double, p1 double, p2 double, p3 double")



@query("lattice_source", history_sql(f"SELECT y, x, p + CASE WHEN y = (max(y) OVER () + 1) // 2 AND x = 32 THEN 1e0 ELSE 0e0 END AS p FROM ({DENSITY_SQL})"))
def _lattice_source(s, d):
    """The source's centre pulse on top of the density field, as high as that is."""
    s.dataSource.register(grids.LatticeSource)
    field = grids.density_field(s, d)
    top = field.agg(F.max("y")).first()[0]
    points = s.read.format("slabwave_lattice").options(height=0 if top is None else top + 1, width=64).load()
    return points.join(field, ["y", "x"]).select("y", "x", *[(F.col(n) + F.col("p")).alias(n) for n in grids.LEVELS])


def _sizes(s):
    return s.createDataFrame(SIZES, "height int, width int, t int, ratio double, memory double")


query("plan_slabs", PLAN_SQL)(lambda s, d: slicing.plan_slabs_frame(_sizes(s)).select("height", "width", "t", "ratio", "slabs", "slab", "y_lo", "y_hi", "read_lo", "read_hi", "rows"))
# all slabs but the first are whole multiples of 32 rows
query("plan_slabs_multiple", """SELECT height, slab, y_lo, y_hi FROM (SELECT height, k::INT AS slab, CASE WHEN k = 0 THEN 0 ELSE k * (height // 32) // n * 32 + height % 32 END::INT AS y_lo, CASE WHEN k + 1 = n THEN height ELSE (k + 1) * (height // 32) // n * 32 + height % 32 END::INT AS y_hi FROM (
    SELECT height, n, unnest(range(n)) AS k FROM (VALUES (1024, 11), (1000, 11), (777, 8)) AS z(height, n)))""")(
    lambda s, d: s.createDataFrame([(h, k, a, b) for h in (1024, 1000, 777) for p in [slicing.plan_slabs(h, 40960, 2, 1.0, 200e6, 32)] for k, (a, b) in enumerate(zip(p.bounds, p.bounds[1:], strict=False))], "height int, slab int, y_lo int, y_hi int")
)
query("plan_max_rows", f"SELECT height, width, t, ratio, (floor(memory / (40e0 * ratio * width)) - 4 * t)::BIGINT AS most, 40e0 * ratio * width * (100 + 4 * t) <= memory AS fits_100 FROM {SIZES_SQL}")(
    lambda s, d: s.createDataFrame([(h, w, t, r, slicing.max_rows(w, t, r, m), slicing.fits(w, 100, t, r, m)) for h, w, t, r, m in SIZES], "height int, width int, t int, ratio double, most long, fits_100 boolean")
)
query("plan_ghosts", f"SELECT height, width, t, ratio, sum(rows)::BIGINT AS useful, sum(read_hi - read_lo - rows)::BIGINT AS ghost FROM ({PLAN_SQL}) GROUP BY ALL")(
    lambda s, d: slicing.plan_slabs_frame(_sizes(s)).groupBy("height", "width", "t", "ratio").agg(F.sum("rows").cast("long").alias("useful"), F.sum(F.col("read_hi") - F.col("read_lo") - F.col("rows")).cast("long").alias("ghost"))
)


OVER_SQL = PLAN_SQL.replace(SIZES_SQL, "(VALUES " + ", ".join(f"(1024, 40960, {t}, 0.5e0, 200e6)" for t in (1, 4, 15, 19)) + ") AS z(height, width, t, ratio, memory)")


@query("plan_ghost_overhead", f"""SELECT t::INT AS t, sum(rows)::BIGINT AS useful, sum(read_hi - read_lo - rows)::BIGINT AS ghost, sum(steps)::BIGINT AS computed, sum(read_hi - read_lo - rows) / sum(rows) AS share FROM (
    SELECT *, list_sum(list_transform(range(t), lambda r: least(read_hi, y_hi + 2 * r) - greatest(read_lo, y_lo - 2 * r))) AS steps FROM ({OVER_SQL})) GROUP BY t""")
def _overhead(s, d):
    out = None
    for t in (1, 4, 15, 19):
        p = slicing.plan_slabs(1024, 40960, t, 0.5, 200e6)
        one = slicing.ghost_overhead(p.frame(s), t).withColumn("t", F.lit(t))
        out = one if out is None else out.unionByName(one)
    return out


query("plan_bytes_moved", f"SELECT height, width, t, ratio, (sum(read_hi - read_lo) * 16 * ratio * width)::BIGINT AS bytes_in, (sum(rows) * least(t, 4) * 4 * ratio * width)::BIGINT AS bytes_out FROM ({PLAN_SQL}) GROUP BY height, width, t, ratio")(
    lambda s, d: slicing.plan_slabs_frame(_sizes(s)).groupBy("height", "width", "t", "ratio").agg((F.sum(F.col("read_hi") - F.col("read_lo")) * 16 * F.col("ratio") * F.col("width")).cast("long").alias("bytes_in"), (F.sum("rows") * F.least("t", F.lit(4)) * 4 * F.col("ratio") * F.col("width")).cast("long").alias("bytes_out"))
)
query("plan_vs_model", f"SELECT height, width, t, ratio, max(rows)::INT AS real_rows, any_value(most) AS model_rows FROM (SELECT p.*, (floor(m / (40e0 * ratio * width)) - 4 * t)::BIGINT AS most FROM (SELECT *, CASE WHEN width = 40960 THEN 200e6 ELSE 1e9 END AS m FROM ({PLAN_SQL})) AS p) GROUP BY height, width, t, ratio")(
    lambda s, d: slicing.plan_slabs_frame(_sizes(s)).groupBy("height", "width", "t", "ratio").agg(F.max("rows").alias("real_rows"), F.first("most").cast("long").alias("model_rows"))
)


# side 2^14, t = 16, ratio 0.75, 2 GB, chunks of 1024: tiles of whole chunks, about square, with a halo of 32 on all sides
TILES_SQL = """WITH a AS (SELECT 16384 AS n, 64 AS halo, 1024 AS chunk, 2e9::DOUBLE / (40e0 * 0.75e0) AS points),
    b AS (SELECT *, least(n, greatest(chunk, (floor(sqrt(points))::BIGINT - halo) // chunk * chunk)) AS wide FROM a),
    c AS (SELECT *, greatest(1, least(n, floor(points / (wide + halo))::BIGINT - halo)) AS tall, ceil(n / wide)::BIGINT AS across, n // chunk AS chunks FROM b),
    x AS (SELECT k AS tx, least(n, k * chunks // across * chunk) AS x_lo, CASE WHEN k + 1 = across THEN n ELSE least(n, (k + 1) * chunks // across * chunk) END AS x_hi FROM c, range(16384) AS r(k) WHERE k < across),
    w AS (SELECT c.*, (SELECT max(x_hi - x_lo) FROM x) AS widest FROM c),
    v AS (SELECT *, ceil(n / greatest(1, least(tall, floor(points / (widest + halo))::BIGINT - halo)))::BIGINT AS down FROM w),
    y AS (SELECT k AS ty, k * n // down AS y_lo, (k + 1) * n // down AS y_hi FROM v, range(16384) AS r(k) WHERE k < down)
    SELECT (ty * (SELECT count(*) FROM x) + tx)::INT AS tile, y_lo::INT AS y_lo, y_hi::INT AS y_hi, x_lo::INT AS x_lo, x_hi::INT AS x_hi, greatest(0, y_lo - 32)::INT AS read_lo, least(16384, y_hi + 32)::INT AS read_hi, greatest(0, x_lo - 32)::INT AS read_x_lo, least(16384, x_hi + 32)::INT AS read_x_hi FROM x, y"""


@query("plan_tiles_100tb", TILES_SQL)
def _tiles(s, d):
    return slicing.plan_tiles(1 << 14, 1 << 14, 16, 0.75, 2e9, 1024).frame(s).select("tile", "y_lo", "y_hi", "x_lo", "x_hi", "read_lo", "read_hi", "read_x_lo", "read_x_hi")


@query("halo_replicate", "SELECT y, slab FROM (SELECT vec_id::INT AS y FROM embeddings) r JOIN (SELECT slab::INT AS slab, slab * 50 - 8 AS lo, slab * 50 + 58 AS hi FROM (SELECT unnest(range((max(vec_id) + 50) // 50)) AS slab FROM embeddings) AS q) p ON y >= lo AND y < hi")
def _halo(s, d):
    rows = table(s, d, "embeddings").select(F.col("vec_id").cast("int").alias("y"))
    slabs = F.ceil((F.max("y") + 1) / 50).cast("long")
    p = rows.agg(slabs.alias("n")).where("n > 0").select(F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("id")).select(F.col("id").cast("int").alias("slab"), (F.col("id") * 50 - 8).alias("lo"), (F.col("id") * 50 + 58).alias("hi"))
    return rows.join(F.broadcast(p), (F.col("y") >= F.col("lo")) & (F.col("y") < F.col("hi"))).select("y", "slab")


# ---- cost model

MODEL_SQL = costmodel.predict_sql()
MONTHS_SQL = costmodel.predict_sql(fields=MONTH_FIELDS_SQL)
BIG = costmodel.Job(64512), costmodel.Machine(1e9)
BIG_SQL = costmodel.predict_sql(job=BIG[0], machine=BIG[1])
MS = "round(total_ms, 6) AS total_ms"


def _sweep(s, job=costmodel.Job(), machine=costmodel.Machine(), overlap=True):
    return costmodel.sweep(s, job, machine, overlap=overlap)


def _shown(p):
    return p.select("scheme", "t", "rows_per_slab", "blocks", "slabs", "cells_per_block", F.round("bytes_in", 3).alias("bytes_in"), F.round("bytes_out", 3).alias("bytes_out"), F.round("total_ms", 6).alias("total_ms"), "bound")


SHOWN = "scheme, t, rows_per_slab, blocks, slabs, cells_per_block, round(bytes_in, 3) AS bytes_in, round(bytes_out, 3) AS bytes_out, round(total_ms, 6) AS total_ms, bound"
query("model_sweep_200mb", f"SELECT {SHOWN} FROM ({MODEL_SQL})")(lambda s, d: _shown(_sweep(s)))
query("model_sweep_1gb", f"SELECT {SHOWN} FROM ({BIG_SQL})")(lambda s, d: _shown(_sweep(s, *BIG)))
query("model_no_overlap", f"SELECT {SHOWN} FROM ({costmodel.predict_sql(overlap=False)})")(lambda s, d: _shown(_sweep(s, overlap=False)))
query("model_best_t", f"SELECT scheme, arg_min(t, (total_ms, t)) AS best_t, round(min(total_ms), 6) AS best_ms FROM ({MODEL_SQL}) GROUP BY scheme")(lambda s, d: costmodel.best_t(_sweep(s)).withColumn("best_ms", F.round("best_ms", 6)))
query("model_best_t_1gb", f"SELECT scheme, arg_min(t, (total_ms, t)) AS best_t, round(min(total_ms), 6) AS best_ms FROM ({BIG_SQL}) GROUP BY scheme")(lambda s, d: costmodel.best_t(_sweep(s, *BIG)).withColumn("best_ms", F.round("best_ms", 6)))
query("model_crossover_t", f"SELECT scheme, min(t) FILTER (WHERE bound = 'compute') AS crossover_t FROM ({MODEL_SQL}) GROUP BY scheme")(lambda s, d: costmodel.crossover_t(_sweep(s)))
query("model_feasible_t", f"SELECT scheme, max(t) AS max_t, count(*) AS feasible FROM ({MODEL_SQL}) GROUP BY scheme")(lambda s, d: costmodel.feasible_t(_sweep(s)))
query("model_jumps", f"SELECT scheme, t, slabs, next_slabs, round(total_ms, 6) AS total_ms, round(next_ms, 6) AS next_ms FROM (SELECT *, lead(total_ms) OVER w AS next_ms, lead(slabs) OVER w AS next_slabs FROM ({MODEL_SQL}) WINDOW w AS (PARTITION BY scheme ORDER BY t)) WHERE next_ms > total_ms")(
    lambda s, d: costmodel.jumps(_sweep(s)).withColumns({"total_ms": F.round("total_ms", 6), "next_ms": F.round("next_ms", 6)})
)
query("model_double_precision", "SELECT t, round(total_ms, 6) AS total_ms FROM (" + MODEL_SQL.replace("('none', 1.0e0, 1.95e-10::DOUBLE), ('3-byte', 0.75e0, 2.61e-10::DOUBLE), ('2-byte', 0.5e0, 2.13e-10::DOUBLE)", "('double', 2e0, 3.9e-10::DOUBLE)") + ")")(
    lambda s, d: costmodel.predict(s.range(1, 60).select(F.lit("double").alias("scheme"), F.lit(2.0).alias("lam"), F.lit(3.9e-10).alias("cell_s"), F.col("id").cast("int").alias("t"), F.lit(40960).cast("long").alias("width"), F.lit(1024).cast("long").alias("height"), F.lit(50).cast("long").alias("steps"), F.lit(200e6).alias("memory"), F.lit(5.2e9).alias("rate"))).select("t", F.round("total_ms", 6).alias("total_ms"))
)


def _width_sql(memory: float, rule: str) -> str:
    inner = costmodel.predict_sql("(SELECT t, w FROM range(1, 51) AS a(t), range(2000, 142000, 4000) AS b(w))").replace("AS r(t)", "AS r(t, w)").replace("40960::BIGINT AS width", "w::BIGINT AS width").replace(" 200000000.0::DOUBLE AS memory", f" {memory!r}::DOUBLE AS memory")
    edge = "max(width) FILTER (WHERE NOT wins)" if rule == "last_loss" else "min(width) FILTER (WHERE wins)"
    return f"WITH b AS (SELECT scheme, width, min(total_ms) AS ms FROM ({inner}) GROUP BY 1, 2) SELECT scheme, {edge} AS width FROM (SELECT b.scheme, b.width, coalesce(b.ms < n.ms, true) AS wins FROM b LEFT JOIN (SELECT * FROM b WHERE scheme = 'none') n ON b.width = n.width WHERE b.scheme <> 'none') GROUP BY scheme"


for _m, _n in ((1e9, "1gb"), (200e6, "200mb")):
    for _r in ("last_loss", "first_win"):
        query(f"model_beneficial_{_n}_{_r}", _width_sql(_m, _r))(lambda s, d, m=_m, r=_r: costmodel.beneficial_width(s, costmodel.Machine(m), range(2000, 142000, 4000), rule=r))


@query("model_scale_free", f"SELECT count(*) AS rows, count(*) FILTER (WHERE NOT abs(a.total_ms - b.total_ms / 4) < 1e-6 * a.total_ms) AS differing FROM ({MODEL_SQL}) a FULL JOIN ({costmodel.predict_sql(job=costmodel.Job(4 * 40960), machine=costmodel.Machine(4 * 200e6))}) b USING (scheme, t)")
def _scale_free(s, d):
    a = _sweep(s).select("scheme", "t", "total_ms")
    b = _sweep(s, costmodel.Job(4 * 40960), costmodel.Machine(4 * 200e6)).select("scheme", "t", (F.col("total_ms") / 4).alias("b_ms"))
    both = a.join(b, ["scheme", "t"], "full")
    return both.agg(F.count(F.lit(1)).alias("rows"), F.count_if(~(F.abs(F.col("total_ms") - F.col("b_ms")) < 1e-6 * F.col("total_ms"))).alias("differing"))


BALANCED_SQL = MODEL_SQL.replace("WHERE rows_per_slab > 0)", "WHERE rows_per_slab > 0) AS z").replace(
    "SELECT *, ceil(steps / t)::BIGINT AS blocks, ceil(height / rows_per_slab)::BIGINT AS slabs FROM (",
    "SELECT *, ceil(steps / t)::BIGINT AS blocks, ceil(height / rows_per_slab)::BIGINT AS slabs FROM (SELECT * REPLACE (40e0 * lam * width * (rows_per_slab + 4 * t) AS memory) FROM (SELECT * REPLACE (ceil(height / ceil(height / rows_per_slab))::BIGINT AS rows_per_slab) FROM (",
).replace("AS z", "AS z WHERE rows_per_slab > 0)) AS b", 1)
query("model_balanced", f"SELECT {SHOWN} FROM ({BALANCED_SQL})")(lambda s, d: _shown(costmodel.sweep(s, balanced=True)))


# ---- measures, on the published run times where they are of run times

#: Published run times in milliseconds.
PUBLISHED = [("200MB", "none", 0, 1333.24), ("200MB", "3-byte", 0, 869.25), ("200MB", "2-byte", 0, 542.02), ("200MB", "resident", 0, 399.52), ("1GB", "none", 0, 970.37), ("1GB", "3-byte", 0, 1032.37), ("1GB", "2-byte", 0, 796.53), ("200MB", "none", 1, 8500.0), ("200MB", "3-byte", 1, 6500.0), ("200MB", "2-byte", 1, 3700.0)]
LOG_SQL = "(VALUES " + ", ".join(f"('{w}', '{s}', {t}, {ms!r}::DOUBLE)" for w, s, t, ms in PUBLISHED) + ") AS l(workload, scheme, t, runtime_ms)"


def _log(s):
    return s.createDataFrame(PUBLISHED, "workload string, scheme string, t int, runtime_ms double")


query("measure_speedup", f"WITH b AS (SELECT workload, scheme, min(runtime_ms) AS best_ms FROM {LOG_SQL} GROUP BY 1, 2) SELECT b.workload, b.scheme, b.best_ms, n.best_ms / b.best_ms AS speedup FROM b JOIN b n ON n.workload = b.workload AND n.scheme = 'none'")(lambda s, d: metrics.speedup(_log(s)))
# a log of runs as the model times them: a ship year is a workload, the fields of its months are the repeats
YEAR_LOG_SQL = f"(SELECT year::VARCHAR AS workload, scheme, t, total_ms AS runtime_ms FROM ({MONTHS_SQL}))"


def _year_log(s, d):
    return costmodel.sweep(s, fields=grids.month_fields(s, d)).select(F.col("year").cast("string").alias("workload"), "scheme", "t", F.col("total_ms").alias("runtime_ms"))


query("measure_min_runtime", f"SELECT workload, scheme, t, min(runtime_ms) AS min_ms, round(avg(runtime_ms), 3) AS mean_ms, count(*) AS reps FROM {YEAR_LOG_SQL} GROUP BY 1, 2, 3")(lambda s, d: metrics.min_runtime(_year_log(s, d)).withColumn("mean_ms", F.round("mean_ms", 3)))
query("measure_lambda_scaling", f"WITH b AS (SELECT workload, scheme, min(runtime_ms) AS ms FROM {YEAR_LOG_SQL} WHERE t = 1 GROUP BY 1, 2) SELECT a.workload, a.scheme, a.ms / n.ms AS measured, CASE a.scheme WHEN 'none' THEN 1e0 WHEN '3-byte' THEN 0.75e0 ELSE 0.5e0 END AS expected FROM b a JOIN b n ON n.scheme = 'none' AND a.workload = n.workload")(lambda s, d: metrics.lambda_scaling(_year_log(s, d), costmodel.RATIO))
query("measure_vs_resident", f"WITH b AS (SELECT workload, scheme, min(runtime_ms) AS ms FROM {LOG_SQL} GROUP BY 1, 2) SELECT b.scheme, b.ms / r.ms AS slowdown FROM b JOIN b r ON r.scheme = 'resident' AND r.workload = b.workload")(
    lambda s, d: _vs_resident(s)
)


def _vs_resident(s):
    best = _log(s).groupBy("workload", "scheme").agg(F.min("runtime_ms").alias("ms"))
    r = best.where("scheme = 'resident'").select("workload", F.col("ms").alias("r"))
    return best.join(r, "workload").select("scheme", (F.col("ms") / F.col("r")).alias("slowdown"))


# the model with overlap held against times without it, as if those were measured
query("measure_model_fit", f"""SELECT year, month, scheme, round(corr(ra, rb), 9) AS rank_corr, round(avg(abs(total_ms - ms) / ms), 9) AS mape, arg_min(t, (ms, t)) = arg_min(t, (total_ms, t)) AS same_best FROM (
    SELECT *, rank() OVER (PARTITION BY year, month, scheme ORDER BY ms)::DOUBLE AS ra, rank() OVER (PARTITION BY year, month, scheme ORDER BY total_ms)::DOUBLE AS rb FROM (
    SELECT a.year, a.month, a.scheme, a.t, a.total_ms AS ms, b.total_ms FROM ({costmodel.predict_sql(overlap=False, fields=MONTH_FIELDS_SQL)}) a JOIN ({MONTHS_SQL}) b USING (year, month, scheme, t))) GROUP BY ALL""")(
    lambda s, d: _model_fit(grids.month_fields(s, d))
)


def _model_fit(fields):
    s, by = fields.sparkSession, ("year", "month", "scheme")
    log = costmodel.sweep(s, overlap=False, fields=fields).select(*by, "t", F.col("total_ms").alias("runtime_ms"))
    return metrics.validate_model(log, costmodel.sweep(s, fields=fields), by).select(*by, F.round("rank_corr", 9).alias("rank_corr"), F.round("mape", 9).alias("mape"), "same_best")


ERR_SQL = f"SELECT y, x, p, {codec.decode_sql(codec.encode_sql('p', B2), B2)}::DOUBLE AS q FROM ({VECTORS_SQL})"


def _pair(s, d):
    c = grids.grid_from_vectors(s, d)
    return c.select("y", "x", codec.quantise(F.col("p"), B2).alias("p0")), c.select("y", "x", F.col("p").alias("p0"))


query("measure_max_abs", f"SELECT max(abs(q - p)) AS max_abs FROM ({ERR_SQL})")(lambda s, d: metrics.max_abs_error(*_pair(s, d)))
query("measure_max_rel", f"SELECT max(abs(q - p) / abs(p)) AS max_rel, count(*) AS points FROM ({ERR_SQL}) WHERE abs(p) > 1e-6")(lambda s, d: metrics.max_rel_error(*_pair(s, d)))
query("measure_error_summary", f"SELECT count(*) AS points, max(abs(q - p)) AS max_abs, round(avg(abs(q - p)), 12) AS mean_abs, round(sqrt(avg((q - p) * (q - p))), 12) AS rmse, round(avg(q - p), 12) AS bias FROM ({ERR_SQL})")(
    lambda s, d: metrics.error_summary(*_pair(s, d)).select("points", "max_abs", *[F.round(c, 12).alias(c) for c in ("mean_abs", "rmse", "bias")])
)
query("measure_agrees", f"SELECT max(abs(q - p)) <= 1e-3 AS agrees FROM ({ERR_SQL})")(lambda s, d: metrics.agrees(*_pair(s, d), tolerance=1e-3))
query("measure_field_stats", f"SELECT count(*) AS points, max(abs(p0)) AS max_abs, round(sum(p0 * p0), 6) AS energy, count(*) FILTER (WHERE abs(p0) >= 4e0) AS outside FROM ({steps_sql(history_sql(), 2, K)})")(lambda s, d: metrics.field_stats(cell_engine.run_cells(vectors(s, d), 2, K)).withColumn("energy", F.round("energy", 6)))
CURVE = 32, 20  # side and steps of the curve that SQL has too


def _curve_sql(field: str | None = None) -> str:
    """Errors of a centre pulse, or of a field, at each step: a chain of steps in double precision, and one in single for each code."""
    side, steps = CURVE
    cells = f"SELECT y::INT AS y, x::INT AS x, CASE WHEN y = {side // 2} AND x = {side // 2} THEN 1e0 ELSE 0e0 END AS p FROM range({side}) AS a(y), range({side}) AS b(x)"
    parts, rows, some = [], [], ""
    if field is not None:
        cells, some = "SELECT * FROM field", " HAVING count(*) > 0"
        parts.append(f"field AS MATERIALIZED ({field})")
    for name, kind, spec in (("exact", "DOUBLE", None), ("none", "REAL", None), ("3-byte", "REAL", B3), ("2-byte", "REAL", B2)):
        h = "h_" + name.replace("-", "_")
        store = "{}" if spec is None else "(SELECT " + codec.decode_sql(codec.encode_sql("u", spec), spec) + " FROM (SELECT {} AS u))"
        first = "p" if field is None or spec is None else _coded("p", spec)  # the pulse is its own code
        parts.append(f"{h}0 AS MATERIALIZED ({history_sql(cells, first, kind)})")
        parts += [f"{h}{k + 1} AS MATERIALIZED ({physics.step_sql(f'{h}{k}', K, kind, store)})" for k in range(steps)]
        if name != "exact":
            rows += [f"SELECT '{name}' AS scheme, {k} AS step, max(abs(a.p0::DOUBLE - b.p0)) AS max_abs, avg(abs(a.p0::DOUBLE - b.p0)) AS mean_abs, sqrt(avg((a.p0::DOUBLE - b.p0) * (a.p0::DOUBLE - b.p0))) AS rmse FROM {h}{k} a JOIN h_exact{k} b USING (y, x){some}" for k in range(1, steps + 1)]
    return f"WITH {', '.join(parts)} {' UNION ALL '.join(rows)}"


CURVE_SQL = _curve_sql()
FIELD_CURVE_SQL = _curve_sql(UNIT_DENSITY_SQL)
ROUNDED = "max_abs, round(mean_abs, 16) AS mean_abs, round(rmse, 15) AS rmse"


def _rounded(curve):
    return curve.select("scheme", "step", "max_abs", F.round("mean_abs", 16).alias("mean_abs"), F.round("rmse", 15).alias("rmse"))


def _curve(s):
    return metrics.error_curve(s, CURVE[0], CURVE[0], CURVE[1], K)


def _field_curve(s, d):
    return metrics.field_error_curve(grids.unit_density(s, d), 64, CURVE[1], K)


# sums over more points, in whatever order: fewer digits than of the pulse
query("measure_error_curve", f"SELECT scheme, step::INT AS step, max_abs, round(mean_abs, 12) AS mean_abs, round(rmse, 12) AS rmse FROM ({FIELD_CURVE_SQL})")(lambda s, d: _field_curve(s, d).withColumns({c: F.round(c, 12) for c in ("mean_abs", "rmse")}))
query("workload_error_slabs", f"SELECT scheme, step::INT AS step, {ROUNDED} FROM ({CURVE_SQL})")(lambda s, d: _rounded(calibrate.error_workload(s, *CURVE[:1], *CURVE, K)))
query("measure_linear_fit", f"SELECT scheme, round(regr_slope(max_abs, step::DOUBLE) * 1e9, 4) AS slope_e9, round(regr_r2(max_abs, step::DOUBLE), 9) AS r2 FROM ({FIELD_CURVE_SQL}) GROUP BY scheme")(
    lambda s, d: metrics.linear_fit(_field_curve(s, d)).select("scheme", F.round(F.col("slope") * 1e9, 4).alias("slope_e9"), F.round("r2", 9).alias("r2"))
)
PERIOD_SQL = f"""WITH e AS MATERIALIZED (SELECT scheme, step, max_abs - lag(max_abs) OVER (PARTITION BY scheme ORDER BY step) AS d FROM ({FIELD_CURVE_SQL})),
    r AS (SELECT a.scheme, l.lag, corr(a.d, b.d) AS r FROM e a, range(2, 11) AS l(lag), e b WHERE a.scheme = b.scheme AND b.step = a.step + l.lag AND a.d IS NOT NULL GROUP BY 1, 2)
    SELECT scheme, arg_max(lag, r)::INT AS period FROM r GROUP BY scheme"""
query("measure_period", PERIOD_SQL)(lambda s, d: metrics.dominant_period(_field_curve(s, d), 2, 10))
query("measure_stored_bytes", "SELECT sum(3 * len(embedding))::BIGINT AS bytes, count(*) AS strips FROM embeddings")(lambda s, d: slabs.to_strips(vectors(s, d), _field(s, d, B3)).agg(F.sum(F.octet_length("p0")).alias("bytes"), F.count(F.lit(1)).alias("strips")))
query("sink_curve", f"SELECT scheme, step::INT AS step, max_abs FROM ({CURVE_SQL})")(lambda s, d: write_curve(_curve(s).select("scheme", "step", "max_abs"), fresh_path(s, "curve")))


@query("sink_run_log", f"SELECT workload, scheme, t, count(*) AS rows, min(runtime_ms) AS ms FROM {LOG_SQL}, range(2) AS r(k) GROUP BY 1, 2, 3")
def _sink_log(s, d):
    path = fresh_path(s, "run-log")
    append_log(_log(s), path)
    return append_log(_log(s), path).groupBy("workload", "scheme", "t").agg(F.count(F.lit(1)).alias("rows"), F.min("runtime_ms").alias("ms"))
