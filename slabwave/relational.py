"""The relational and streaming surface around the methods, on the given tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from slabwave.catalog import B2, B3, MODEL_SQL, MONTHS_SQL, PLAN_SQL, SIZES, VECTORS_SQL, K, query, vectors
from slabwave.functions import codec
from slabwave.functions.codec import CodecSpec
from slabwave.functions.physics import SPACE_WEIGHTS, d1t_backward, d2t_backward, steps_sql
from slabwave.plans import costmodel, slicing
from slabwave.sources import grids
from slabwave.sources.tables import events, round_trip, table
from slabwave.streaming import signals

PRICE = CodecSpec(15, n=17)
PRICE_ERR_SQL = f"(l_extendedprice - {codec.decode_sql(codec.encode_sql('l_extendedprice', PRICE), PRICE)}::DOUBLE)"


def price_error():
    return F.col("l_extendedprice") - codec.quantise(F.col("l_extendedprice"), PRICE).cast("double")


def sweep(s: SparkSession) -> DataFrame:
    return costmodel.sweep(s)


def month_sweep(s: SparkSession, d: str) -> DataFrame:
    """Predictions for the fields of the ship months."""
    return costmodel.sweep(s, fields=grids.month_fields(s, d))


# ---- sources, projections, filters

query("scan_embeddings", "SELECT vec_id, label, len(embedding)::INT AS n FROM embeddings")(lambda s, d: table(s, d, "embeddings").select("vec_id", "label", F.size("embedding").alias("n")))
query("scan_lineitem_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '2000-01-01' AND l_quantity > 40")(lambda s, d: table(s, d, "lineitem").where("l_shipdate >= timestamp_ntz'2000-01-01' and l_quantity > 40").select("l_orderkey", "l_quantity"))
for _kind in ("json", "orc", "csv"):
    query(f"round_trip_{_kind}", "SELECT c_custkey, c_acctbal, c_mktsegment FROM customer")(lambda s, d, k=_kind: round_trip(table(s, d, "customer").select("c_custkey", "c_acctbal", "c_mktsegment"), k))
query("grid_from_vectors", VECTORS_SQL)(grids.grid_from_vectors)
query("cells_to_rows", "SELECT vec_id::INT AS y, len(embedding)::INT AS n, embedding[1]::DOUBLE AS first, embedding[64]::DOUBLE AS last FROM embeddings")(
    lambda s, d: grids.cells_to_rows(grids.grid_from_vectors(s, d)).select("y", F.size("p").alias("n"), F.get("p", F.lit(0)).alias("first"), F.get("p", F.lit(63)).alias("last"))
)
query("normalize_amplitude", f"SELECT y, x, p / max(abs(p)) OVER (PARTITION BY y) AS p FROM ({VECTORS_SQL})")(lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", (F.col("p") / F.max(F.abs("p")).over(Window.partitionBy("y"))).alias("p")))
query("roi_rows", f"SELECT y, x, p FROM ({VECTORS_SQL}) WHERE y BETWEEN 10 AND 19 AND x < 8")(lambda s, d: grids.grid_from_vectors(s, d).where("y between 10 and 19 and x < 8"))
query("nonzero_cells", "SELECT count(*) AS n FROM (SELECT DISTINCT (event_id * 7919 + 104729) % 4096 AS c FROM events WHERE event_id < 1000)")(lambda s, d: grids.pulse_grid(s, d, 64, 64).where("p0 <> 0").agg(F.count(F.lit(1)).alias("n")))
query("out_of_range_cells", f"SELECT y, x, p FROM ({VECTORS_SQL}) WHERE NOT abs(p) < 0.25e0")(lambda s, d: grids.grid_from_vectors(s, d).where(~codec.in_range(F.col("p"), -2)))
query("density_field", grids.DENSITY_SQL)(grids.density_field)
query("event_field", grids.EVENT_SQL)(grids.event_field)

# ---- joins

query("lineitem_orders_codec", f"SELECT o_orderpriority, count(*) AS n, max(abs({PRICE_ERR_SQL})) AS max_abs FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")(
    lambda s, d: table(s, d, "lineitem").hint("merge").join(table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.max(F.abs(price_error())).alias("max_abs"))
)
query("nation_region_balance", "SELECT r_name, count(*) AS n, max(c_acctbal) AS top FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")(
    lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"), F.max("c_acctbal").alias("top"))
)
query("parts_hash_join", "SELECT p_size, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")(lambda s, d: table(s, d, "lineitem").join(table(s, d, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_size").agg(F.count(F.lit(1)).alias("n")))
query("sweep_cross", "SELECT scheme, t FROM (VALUES ('none'), ('3-byte'), ('2-byte')) AS s(scheme), range(1, 60) AS r(t)")(lambda s, d: costmodel.schemes_frame(s).select("scheme").crossJoin(s.range(1, 60).select(F.col("id").alias("t"))))
query("faster_pairs", f"WITH p AS ({MONTHS_SQL}) SELECT a.year, a.month, a.t, a.scheme AS faster, b.scheme AS slower FROM p a JOIN p b ON a.year = b.year AND a.month = b.month AND a.t = b.t AND a.total_ms < b.total_ms")(
    lambda s, d: _faster_pairs(month_sweep(s, d))
)


def _faster_pairs(p):
    same = [F.col(f"a.{c}") == F.col(f"b.{c}") for c in ("year", "month", "t")]
    return p.alias("a").join(p.alias("b"), [*same, F.col("a.total_ms") < F.col("b.total_ms")]).select("a.year", "a.month", "a.t", F.col("a.scheme").alias("faster"), F.col("b.scheme").alias("slower"))


# the workload's thousand pulses on 4096 x 64 points, in slabs of two rows: some have none
CELLS_SQL = "SELECT DISTINCT (event_id * 7919 + 104729) % 262144 // 64 AS y FROM events WHERE event_id < 1000"
query("active_slabs", f"SELECT slab FROM range(2048) AS r(slab) WHERE EXISTS (SELECT 1 FROM ({CELLS_SQL}) c WHERE c.y // 2 = slab)")(lambda s, d: s.range(2048).withColumnRenamed("id", "slab").join(grids.pulse_cells(s, d, 4096, 64).select(F.floor(F.col("y") / 2).alias("slab")), "slab", "left_semi"))
query("quiet_slabs", f"SELECT slab FROM range(2048) AS r(slab) WHERE NOT EXISTS (SELECT 1 FROM ({CELLS_SQL}) c WHERE c.y // 2 = slab)")(lambda s, d: s.range(2048).withColumnRenamed("id", "slab").join(grids.pulse_cells(s, d, 4096, 64).select(F.floor(F.col("y") / 2).alias("slab")), "slab", "left_anti"))
query("compare_sparse", "SELECT coalesce(a.k, b.k) AS k, a.n AS a, b.n AS b FROM (SELECT user_id % 50 AS k, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) a FULL JOIN (SELECT user_id % 70 AS k, count(*) AS n FROM events WHERE event_type = 'click' GROUP BY 1) b ON a.k = b.k")(
    lambda s, d: events(s, d).where("event_type = 'purchase'").groupBy((F.col("user_id") % 50).alias("k")).agg(F.count(F.lit(1)).alias("a")).join(events(s, d).where("event_type = 'click'").groupBy((F.col("user_id") % 70).alias("k")).agg(F.count(F.lit(1)).alias("b")), "k", "full")
)


@query("events_asof_prev_purchase", "SELECT event_id, max(CASE WHEN event_type = 'purchase' THEN event_id END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) IS NOT NULL AS has_prev, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM events")
def _asof(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("value"))
    return events(s, d).select("event_id", F.last(bought, True).over(w).isNotNull().alias("has_prev"), F.last(bought, True).over(w).alias("prev"))


@query("neighbour_sum", f"SELECT y, x, round(coalesce(lag(p) OVER wx, 0e0) + coalesce(lead(p) OVER wx, 0e0) + coalesce(lag(p) OVER wy, 0e0) + coalesce(lead(p) OVER wy, 0e0), 9) AS v FROM ({VECTORS_SQL}) WINDOW wx AS (PARTITION BY y ORDER BY x), wy AS (PARTITION BY x ORDER BY y)")
def _neighbours(s, d):
    c = grids.grid_from_vectors(s, d)
    moved = c.select(F.explode(F.array(*[F.struct((F.col("y") + dy).alias("y"), (F.col("x") + dx).alias("x")) for dy, dx in ((0, 1), (0, -1), (1, 0), (-1, 0))])).alias("o"), "p").select("o.y", "o.x", "p")
    return c.select("y", "x").join(moved, ["y", "x"], "left").groupBy("y", "x").agg(F.round(F.coalesce(F.sum("p"), F.lit(0.0)), 9).alias("v"))


# ---- aggregates, sets, windows

query("codec_error_cube", f"SELECT l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::BIGINT AS g, count(*) AS n, max(abs({PRICE_ERR_SQL})) AS max_abs FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")(
    lambda s, d: table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("g"), F.count(F.lit(1)).alias("n"), F.max(F.abs(price_error())).alias("max_abs"))
)
query("error_rollup", f"SELECT l_returnflag, l_shipmode, count(*) AS n, max(abs({PRICE_ERR_SQL})) AS max_abs FROM (SELECT *, l_linenumber AS l_shipmode FROM lineitem) GROUP BY ROLLUP (l_returnflag, l_shipmode)")(
    lambda s, d: table(s, d, "lineitem").withColumn("l_shipmode", F.col("l_linenumber")).rollup("l_returnflag", "l_shipmode").agg(F.count(F.lit(1)).alias("n"), F.max(F.abs(price_error())).alias("max_abs"))
)


@query("grouping_sets_quality", "SELECT quality, toxic, lang, count(*) AS n, max(n_chars)::BIGINT AS top FROM documents JOIN labels USING (doc_id) GROUP BY GROUPING SETS ((quality), (toxic, lang), ())")
def _sets(s, d):
    table(s, d, "documents").select("doc_id", "lang", "n_chars").join(table(s, d, "labels"), "doc_id").createOrReplaceTempView("slabwave_labelled")
    return s.sql("SELECT quality, toxic, lang, count(*) AS n, CAST(max(n_chars) AS BIGINT) AS top FROM slabwave_labelled GROUP BY GROUPING SETS ((quality), (toxic, lang), ())")


# of equal times the smaller t
query("best_by_min_by", f"SELECT year, month, scheme, arg_min(t, (total_ms, t)) AS t FROM ({MONTHS_SQL}) WHERE t > 1 GROUP BY ALL")(lambda s, d: month_sweep(s, d).where("t > 1").groupBy("year", "month", "scheme").agg(F.min_by("t", F.struct("total_ms", "t")).alias("t")))
query("topk_error_cells", f"SELECT y, x, abs(p - {codec.decode_sql(codec.encode_sql('p', B2), B2)}::DOUBLE) AS err FROM ({VECTORS_SQL}) ORDER BY err DESC, y, x LIMIT 20")(lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", F.abs(F.col("p") - codec.quantise(F.col("p"), B2).cast("double")).alias("err")).orderBy(F.desc("err"), "y", "x").limit(20))
query("topk_pressure", f"SELECT y, x, p FROM ({VECTORS_SQL}) ORDER BY p DESC, y, x LIMIT 10")(lambda s, d: grids.grid_from_vectors(s, d).orderBy(F.desc("p"), "y", "x").limit(10))
query("runtime_jumps", f"SELECT scheme, t, round(lead(total_ms) OVER (PARTITION BY scheme ORDER BY t) - total_ms, 6) AS step FROM ({MODEL_SQL})")(lambda s, d: sweep(s).select("scheme", "t", F.round(F.lead("total_ms").over(Window.partitionBy("scheme").orderBy("t")) - F.col("total_ms"), 6).alias("step")))
# every line item lies in one of 1024 rows of parts: rows of the field up to each slab's end, and items in them
ITEMS_SQL = "SELECT l_partkey % 1024 AS y, count(*) AS items FROM lineitem GROUP BY 1"
query("cum_rows", f"SELECT t, ratio, width, slab, sum(rows) OVER w::BIGINT AS upto, sum(items) OVER w::BIGINT AS items FROM (SELECT t, ratio, width, slab, rows, coalesce(sum(i.items), 0) AS items FROM ({PLAN_SQL}) p LEFT JOIN ({ITEMS_SQL}) i ON i.y >= p.y_lo AND i.y < p.y_hi GROUP BY ALL) WINDOW w AS (PARTITION BY t, ratio, width ORDER BY slab)")(
    lambda s, d: _cum_rows(_plans(s), table(s, d, "lineitem").groupBy((F.col("l_partkey") % 1024).alias("y")).agg(F.count(F.lit(1)).alias("items")))
)


def _cum_rows(plans, items):
    by = ("t", "ratio", "width", "slab")
    own = F.broadcast(plans).join(items, (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi"))).groupBy(*by).agg(F.sum("items").alias("items"))
    w = Window.partitionBy("t", "ratio", "width").orderBy("slab")
    return plans.join(own, list(by), "left").select(*by, F.sum("rows").over(w).cast("long").alias("upto"), F.sum(F.coalesce("items", F.lit(0))).over(w).cast("long").alias("items"))




def _plans(s):
    return slicing.plan_slabs_frame(s.createDataFrame(SIZES, "height int, width int, t int, ratio double, memory double"))


query("moving_max", f"SELECT y, x, max(p) OVER (PARTITION BY y ORDER BY x ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS m FROM ({VECTORS_SQL})")(lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", F.max("p").over(Window.partitionBy("y").orderBy("x").rowsBetween(-4, 0)).alias("m")))
query("range_window_ts", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda s, d: events(s, d).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_micros("ts")).rangeBetween(-3_600_000_000, 0)).alias("n"))
)
query("rank_slabs", f"SELECT t, ratio, width, slab, rank() OVER (PARTITION BY t, ratio, width ORDER BY rows DESC)::INT AS r FROM ({PLAN_SQL})")(lambda s, d: _plans(s).select("t", "ratio", "width", "slab", F.rank().over(Window.partitionBy("t", "ratio", "width").orderBy(F.desc("rows"))).alias("r")))
query("ntile_rows", "SELECT vec_id, ntile(4) OVER (PARTITION BY label ORDER BY vec_id)::INT AS q FROM embeddings")(lambda s, d: table(s, d, "embeddings").select("vec_id", F.ntile(4).over(Window.partitionBy("label").orderBy("vec_id")).alias("q")))
query("first_last", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: events(s, d).groupBy("user_id").agg(F.min_by("event_id", F.struct("ts", "event_id")).alias("f"), F.max_by("event_id", F.struct("ts", "event_id")).alias("l"))
)
query("union_runs", "SELECT l_returnflag AS k, count(*) AS n FROM lineitem GROUP BY 1 UNION ALL SELECT o_orderpriority, count(*) FROM orders GROUP BY 1")(lambda s, d: table(s, d, "lineitem").groupBy(F.col("l_returnflag").alias("k")).agg(F.count(F.lit(1)).alias("n")).unionByName(table(s, d, "orders").groupBy(F.col("o_orderpriority").alias("k")).agg(F.count(F.lit(1)).alias("n"))))
_A, _B = "SELECT user_id FROM events WHERE event_type = 'purchase'", "SELECT user_id FROM events WHERE event_type = 'click'"


def _users(s, d, kind):
    return events(s, d).where(F.col("event_type") == kind).select("user_id")


query("intersect_active", f"{_A} INTERSECT {_B}")(lambda s, d: _users(s, d, "purchase").intersect(_users(s, d, "click")))
query("intersect_all_active", f"{_A} INTERSECT ALL {_B}")(lambda s, d: _users(s, d, "purchase").intersectAll(_users(s, d, "click")))
query("except_all_active", f"{_A} EXCEPT ALL {_B}")(lambda s, d: _users(s, d, "purchase").exceptAll(_users(s, d, "click")))
query("pivot_schemes", f"SELECT t, round(max(total_ms) FILTER (WHERE scheme = 'none'), 6) AS plain, round(max(total_ms) FILTER (WHERE scheme = '3-byte'), 6) AS three, round(max(total_ms) FILTER (WHERE scheme = '2-byte'), 6) AS two FROM ({MODEL_SQL}) GROUP BY t")(
    lambda s, d: sweep(s).groupBy("t").pivot("scheme", ["none", "3-byte", "2-byte"]).agg(F.round(F.max("total_ms"), 6)).select("t", F.col("none").alias("plain"), F.col("3-byte").alias("three"), F.col("2-byte").alias("two"))
)
query("unpivot_levels", f"SELECT y, x, 'p' || l AS level, p * (1e0 - l * 0.125e0) AS v FROM ({VECTORS_SQL}), range(4) AS r(l)")(
    lambda s, d: grids.grid_from_vectors(s, d).select("y", "x", *[(F.col("p") * (1.0 - k * 0.125)).alias(f"p{k}") for k in range(4)]).unpivot(["y", "x"], ["p0", "p1", "p2", "p3"], "level", "v")
)

# ---- scalar functions, subqueries, functions of our own

query("doc_line_stats", "SELECT doc_id, length(text)::BIGINT AS chars, (length(text) - length(replace(text, chr(10), '')) + 1)::BIGINT AS lines FROM documents")(lambda s, d: table(s, d, "documents").select("doc_id", F.length("text").cast("long").alias("chars"), F.size(F.split("text", "\n")).cast("long").alias("lines")))
query("page_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")(lambda s, d: table(s, d, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n")))
query("event_props", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda s, d: events(s, d).select("event_id", F.get_json_object("props", "$.k").alias("k")))
query("daily_values", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n, max(value) AS top FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.max("value").alias("top")))
query("sample_cells", f"SELECT y, x, p FROM ({VECTORS_SQL}) WHERE (y * 7919 + x * 104729) % 97 < 5")(lambda s, d: grids.grid_from_vectors(s, d).where("(y * 7919 + x * 104729) % 97 < 5"))
query("bits_and_maths", f"SELECT y, x, c & 255 AS low, c >> 8 AS high, floor(sqrt(c))::BIGINT AS root, sign(p)::INT AS sgn FROM (SELECT y, x, p, {codec.encode_sql('p', B3)}::BIGINT AS c FROM ({VECTORS_SQL}))")(
    lambda s, d: grids.grid_from_vectors(s, d).withColumn("c", codec.encode(F.col("p"), B3)).select("y", "x", F.col("c").bitwiseAND(F.lit(255)).alias("low"), F.shiftright("c", 8).alias("high"), F.floor(F.sqrt("c")).alias("root"), F.signum("p").cast("int").alias("sgn"))
)
query("array_functions", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE)), 9) AS energy, len(list_filter(embedding, lambda v: v > 0))::INT AS ups FROM embeddings")(
    lambda s, d: table(s, d, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double")), 9).alias("energy"), F.size(F.filter("embedding", lambda v: v > 0)).alias("ups"))
)


@query("cte_two_steps", steps_sql(grids.history_sql(), 2, K))
def _cte(s, d):
    vectors(s, d).createOrReplaceTempView("slabwave_history")
    return s.sql(steps_sql("SELECT y, x, p0, p1, p2, p3 FROM slabwave_history", 2, K))


@query("scalar_subquery_speedup", f"WITH p AS ({MODEL_SQL}) SELECT scheme, t, round((SELECT min(total_ms) FROM p WHERE scheme = 'none') / total_ms, 9) AS speedup FROM p")
def _subquery(s, d):
    sweep(s).createOrReplaceTempView("slabwave_sweep")
    return s.sql("SELECT scheme, t, round((SELECT min(total_ms) FROM slabwave_sweep WHERE scheme = 'none') / total_ms, 9) AS speedup FROM slabwave_sweep")


@query("correlated_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000)")
def _exists(s, d):
    table(s, d, "customer").createOrReplaceTempView("slabwave_customer")
    table(s, d, "orders").createOrReplaceTempView("slabwave_orders")
    return s.sql("SELECT c_custkey FROM slabwave_customer c WHERE EXISTS (SELECT 1 FROM slabwave_orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000)")


@udtf(returnType="slab int, y_lo int, y_hi int")
class SlabBounds:
    """slab_bounds(height, width, t, ratio, memory): a row for each slab of the plan."""

    def eval(self, height: int, width: int, t: int, ratio: float, memory: float):
        p = slicing.plan_slabs(height, width, t, ratio, memory)
        for k in range(p.slabs):
            yield k, p.bounds[k], p.bounds[k + 1]


@query("udtf_slab_bounds", f"SELECT t, slab, y_lo, y_hi FROM ({PLAN_SQL}) WHERE width = 40960 AND ratio = 0.5e0")
def _udtf(s, d):
    s.udtf.register("slab_bounds", SlabBounds)
    return s.sql("SELECT t, slab, y_lo, y_hi FROM VALUES (1), (4), (15), (19), (25) AS v(t), LATERAL slab_bounds(1024, 40960, t, 0.5e0, 2e8)")


@udtf(returnType="x int, v float")
class DecodeStrip:
    """decode_strip(data, bits, n): a row for each value of a strip's stored bytes."""

    def eval(self, data: bytes, bits: int, n: int):
        for x, v in enumerate(codec.unpack(bytes(data), CodecSpec(bits, n))):
            yield x, float(v)


@query("udtf_decode_strip", f"SELECT y, x, {codec.decode_sql(codec.encode_sql('p', B3), B3)} AS v FROM ({VECTORS_SQL})")
def _decode_strip(s, d):
    s.udtf.register("decode_strip", DecodeStrip)
    codes = grids.cells_to_rows(grids.grid_from_vectors(s, d).select("y", "x", codec.encode(F.col("p"), B3).alias("p")))
    codes.select("y", codec.pack_column(F.col("p"), 23).alias("b")).createOrReplaceTempView("slabwave_strips")
    return s.sql("SELECT y, x, v FROM slabwave_strips, LATERAL decode_strip(b, 23, 2)")


@query("udaf_max_abs", f"SELECT label, max(abs(p)) AS m FROM ({VECTORS_SQL}) c JOIN embeddings e ON c.y = e.vec_id GROUP BY label")
def _udaf(s, d):
    @F.pandas_udf("double")
    def max_abs(v: pd.Series) -> float:
        return float(v.abs().max())

    e = table(s, d, "embeddings")
    return e.select("label", F.explode("embedding").alias("p")).groupBy("label").agg(max_abs(F.col("p").cast("double")).alias("m"))


CHARS = CodecSpec(15, n=17)
CHARS_SQL = codec.decode_sql(codec.encode_sql("n_chars", CHARS), CHARS) + "::DOUBLE"
query("codec_error_by_quality", f"SELECT quality, toxic, count(*) AS n, max(abs({CHARS_SQL} - n_chars)) AS max_abs FROM documents JOIN labels USING (doc_id) GROUP BY quality, toxic")(
    lambda s, d: table(s, d, "documents").select("doc_id", "n_chars").join(table(s, d, "labels"), "doc_id").groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("n"), F.max(F.abs(codec.quantise(F.col("n_chars").cast("double"), CHARS).cast("double") - F.col("n_chars"))).alias("max_abs"))
)
query("json_run_configs", f"SELECT year, month, height, scheme, t, lam FROM ({MONTHS_SQL})")(
    lambda s, d: month_sweep(s, d).select(F.from_json(F.to_json(F.struct("year", "month", "height", "scheme", "t", "lam")), "year int, month int, height long, scheme string, t int, lam double").alias("c")).select("c.*")
)
query("densify_pulses", "SELECT g.y::INT AS y, g.x::INT AS x, coalesce(c.amp, 0e0) AS p0 FROM (SELECT y, x FROM range(128) AS a(y), range(64) AS b(x)) AS g LEFT JOIN (SELECT (event_id * 7919 + 104729) % 8192 // 64 AS y, (event_id * 7919 + 104729) % 8192 % 64 AS x, 1e0 AS amp FROM events WHERE event_id < 1000) AS c ON g.y = c.y AND g.x = c.x")(
    lambda s, d: grids.pulse_grid(s, d, 128, 64).select("y", "x", "p0")
)
query("map_of_weights", f"SELECT y, round(sum(p * CASE x % 5 WHEN 0 THEN -1e0 WHEN 1 THEN 16e0 WHEN 2 THEN -30e0 WHEN 3 THEN 16e0 ELSE -1e0 END), 9) AS v FROM ({VECTORS_SQL}) GROUP BY y")(
    lambda s, d: grids.cells_to_rows(grids.grid_from_vectors(s, d)).select("y", F.round(F.aggregate(F.zip_with("p", F.sequence(F.lit(0), F.size("p") - 1), lambda v, x: v * F.element_at(F.map_from_entries(F.array(*[F.struct(F.lit(k), F.lit(w)) for k, w in enumerate(SPACE_WEIGHTS)])), (x % 5).cast("int"))), F.lit(0.0), lambda a, v: a + v), 9).alias("v"))
)

# ---- streams, each run to the end of its input

SIGNAL_SQL = codec.encode_sql("value", signals.SIGNAL)
SIGNAL_BACK = codec.decode_sql(SIGNAL_SQL, signals.SIGNAL) + "::DOUBLE"
query("stream_coded", f"SELECT event_id, {SIGNAL_SQL}::BIGINT AS code, {SIGNAL_BACK} AS restored, {SIGNAL_BACK} - value AS error, abs(value) < 1024e0 AS ok FROM events")(lambda s, d: signals.drain(signals.coded(signals.read_events(s, d)).drop("ts"), "coded"))
query("stream_windows", f"SELECT date_trunc('day', ts)::TIMESTAMP + INTERVAL (hour(ts) // 6 * 6) HOUR AS start, count(*) AS rows, max(abs({SIGNAL_BACK} - value)) AS max_error FROM events GROUP BY 1")(
    lambda s, d: signals.drain(signals.window_errors(signals.read_events(s, d)), "windows", "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "rows", "max_error")
)
_local = lambda c: F.col(c).cast("timestamp_ntz").alias(c)
query("stream_sliding", f"""SELECT start, start + INTERVAL 6 HOUR AS "end", count(*) AS rows, max(e) AS max_error FROM (
    SELECT date_trunc('day', ts)::TIMESTAMP + INTERVAL (hour(ts) // 2 * 2 - 2 * k) HOUR AS start, abs({SIGNAL_BACK} - value) AS e FROM events, range(3) AS r(k)) GROUP BY 1""")(
    lambda s, d: signals.drain(signals.window_errors(signals.read_events(s, d), "6 hours", "2 hours"), "sliding", "complete").select(_local("start"), _local("end"), "rows", "max_error")
)
query("stream_sessions", """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS "end", count(*) AS rows FROM (
    SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")(
    lambda s, d: signals.drain(signals.session_counts(signals.read_events(s, d)), "sessions", "complete").select("user_id", _local("start"), _local("end"), "rows")
)


@query("stream_run_log", f"SELECT scheme, t, round(total_ms, 6) AS total_ms FROM ({MODEL_SQL}) QUALIFY t = max(t) OVER (PARTITION BY scheme)")
def _stream_log(s, d):
    """Monitoring of a run: rows of a log come in two batches, and the newest of each scheme stands."""
    log = sweep(s).select("scheme", "t", F.round("total_ms", 6).alias("total_ms"))
    return signals.upsert(signals.in_turn(log, [F.col("t") < 30, F.col("t") >= 30]), ["scheme"], "t", "run-log")


@query("stream_late", """WITH first AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events WHERE event_id % 4 = 0)
    SELECT count(*) FILTER (WHERE event_id % 2 = 0 OR ts > mark) AS kept, count(*) FILTER (WHERE event_id % 2 = 1 AND ts <= mark) AS late FROM events, first""")
def _late(s, d):
    """Three batches: events of odd numbers come last, and those behind the first batch's watermark, which holds from the batch after the next, are dropped and counted."""
    parts = signals.in_turn(events(s, d).withColumn("ts", F.col("ts").cast("timestamp")), [F.col("event_id") % 4 == 0, F.col("event_id") % 4 == 2, F.col("event_id") % 2 == 1])
    out, late = signals.dropped_late(signals.once(parts), "late")
    return out.agg(F.count(F.lit(1)).alias("kept")).withColumn("late", F.lit(late).cast("long"))
query("stream_static_join", "SELECT event_id, user_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")(lambda s, d: signals.drain(signals.with_customers(signals.read_events(s, d), table(s, d, "customer")), "joined"))
query("stream_dedup", "SELECT event_id, value FROM events")(lambda s, d: signals.drain(signals.once(signals.read_events(s, d)), "once"))


@query("stream_upsert", "SELECT user_id, max(event_id) AS event_id, arg_max(value, event_id) AS value FROM events GROUP BY user_id")
def _upsert(s, d):
    return signals.upsert(signals.read_events(s, d).select("user_id", "event_id", "value"), ["user_id"], "event_id", "upsert")


RATE_STATE_SQL = """SELECT user_id, event_id, CASE WHEN p3 IS NOT NULL THEN ((value * 1.8333333333333333e0 + p1 * -3e0) + p2 * 1.5e0) + p3 * -0.3333333333333333e0 END AS rate,
    CASE WHEN p3 IS NOT NULL THEN ((value * 2e0 + p1 * -5e0) + p2 * 4e0) + p3 * -1e0 END AS curvature
    FROM (SELECT user_id, event_id, value, lag(value, 1) OVER w AS p1, lag(value, 2) OVER w AS p2, lag(value, 3) OVER w AS p3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id))"""


@query("stream_state_rates", RATE_STATE_SQL)
def _rates(s, d):
    key, rocks = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = s.conf.get(key)
    s.conf.set(key, rocks)
    try:
        return signals.drain(signals.signal_rates(signals.read_events(s, d)), "rates")
    finally:
        s.conf.set(key, before)


@query("batch_state_rates", RATE_STATE_SQL)
def _batch_rates(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    past = [F.col("value"), *[F.lag("value", k).over(w) for k in (1, 2, 3)]]
    e = events(s, d).select("user_id", "event_id", *[v.alias(f"v{k}") for k, v in enumerate(past)])
    v = [F.col(f"v{k}") for k in range(4)]
    return e.select("user_id", "event_id", d1t_backward(*v).alias("rate"), d2t_backward(*v).alias("curvature"))
