"""Fields from the given tables and from nothing, as (y, x, p0..p3) cells."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from slabwave.sources.tables import events, table

LEVELS = ("p0", "p1", "p2", "p3")


def all_levels(cells: DataFrame, p: str = "p") -> DataFrame:
    """A history whose four levels are the same."""
    return cells.select("y", "x", *[F.col(p).alias(n) for n in LEVELS])


def grid_from_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, x, p): a vector is a row of points."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").cast("int").alias("y"), F.posexplode("embedding").alias("x", "v")).select("y", "x", F.col("v").cast("double").alias("p"))


#: The same for DuckDB.
VECTORS_SQL = "SELECT vec_id::INT AS y, (generate_subscripts(embedding, 1) - 1)::INT AS x, unnest(embedding)::DOUBLE AS p FROM embeddings"


def history_sql(cells: str = VECTORS_SQL, scale: str = "p", kind: str = "DOUBLE") -> str:
    return f"SELECT y, x, CAST({scale} AS {kind}) AS p0, CAST({scale} AS {kind}) AS p1, CAST({scale} AS {kind}) AS p2, CAST({scale} AS {kind}) AS p3 FROM ({cells}) AS c"


def lattice(spark: SparkSession, height: int, width: int) -> DataFrame:
    """(y, x) of every point, made where it is used."""
    return spark.range(height * width).select(F.floor(F.col("id") / width).cast("int").alias("y"), (F.col("id") % width).cast("int").alias("x"))


def pulse_cells(spark: SparkSession, sf_dir: str, height: int, width: int, pulses: int = 1000) -> DataFrame:
    """(y, x, amp): ``pulses`` different points, dealt by an affine rule from event ids; 7919 must share no factor with the size."""
    at = (F.col("event_id") * 7919 + 104729) % (height * width)
    return events(spark, sf_dir).where(F.col("event_id") < pulses).select(F.floor(at / width).cast("int").alias("y"), (at % width).cast("int").alias("x"), F.lit(1.0).alias("amp"))


def densify(spark: SparkSession, sparse: DataFrame, height: int, width: int) -> DataFrame:
    """A full history from (y, x, amp): the amplitude at four levels, zero elsewhere."""
    full = lattice(spark, height, width).join(sparse, ["y", "x"], "left").withColumn("p", F.coalesce("amp", F.lit(0.0)))
    return all_levels(full)


def pulse_grid(spark: SparkSession, sf_dir: str, height: int, width: int, pulses: int = 1000) -> DataFrame:
    return densify(spark, pulse_cells(spark, sf_dir, height, width, pulses), height, width)


def centre_pulse(spark: SparkSession, height: int, width: int, amp: float = 1.0) -> DataFrame:
    here = (F.col("y") == height // 2) & (F.col("x") == width // 2)
    return all_levels(lattice(spark, height, width).withColumn("p", F.when(here, amp).otherwise(0.0)))


def density_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, x, p): quantity by ship month and part class, whole sums scaled by 2^-16, zero where nothing was shipped."""
    l = table(spark, sf_dir, "lineitem")
    month = (F.year("l_shipdate") * 12 + F.month("l_shipdate")).cast("int")
    sums = l.groupBy(month.alias("m"), (F.col("l_partkey") % 64).cast("int").alias("x")).agg(F.sum("l_quantity").alias("q"))
    span = l.agg(F.min(month).alias("a"), F.max(month).alias("z"))
    points = span.select("a", F.explode(F.sequence(F.col("a"), F.col("z"))).alias("m")).crossJoin(F.broadcast(spark.range(64).select(F.col("id").cast("int").alias("x"))))
    return points.join(sums, ["m", "x"], "left").select((F.col("m") - F.col("a")).cast("int").alias("y"), "x", (F.coalesce("q", F.lit(0.0)) / 65536.0).alias("p"))


DENSITY_SQL = """SELECT (g.m - g.a)::INT AS y, g.x::INT AS x, coalesce(s.q, 0e0) / 65536e0 AS p FROM
    (SELECT a, unnest(range(a, z + 1)) AS m, x FROM (SELECT min(year(l_shipdate) * 12 + month(l_shipdate)) AS a, max(year(l_shipdate) * 12 + month(l_shipdate)) AS z FROM lineitem), range(64) AS r(x)) AS g
    LEFT JOIN (SELECT year(l_shipdate) * 12 + month(l_shipdate) AS m, l_partkey % 64 AS x, sum(l_quantity) AS q FROM lineitem GROUP BY 1, 2) AS s ON g.m = s.m AND g.x = s.x"""


def unit_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, x, p): density_field() with its greatest value as one, like a pulse's; all zero stays so."""
    c = density_field(spark, sf_dir)
    top = c.agg(F.nullif(F.max("p"), F.lit(0.0)).alias("top"))
    return c.crossJoin(F.broadcast(top)).select("y", "x", F.coalesce(F.col("p") / F.col("top"), F.lit(0.0)).alias("p"))


UNIT_DENSITY_SQL = f"SELECT y, x, coalesce(p / nullif(max(p) OVER (), 0e0), 0e0) AS p FROM ({DENSITY_SQL})"


def event_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, x, p): events by user class and hour of the month, scaled by 2^-8, zero where there are none."""
    e = events(spark, sf_dir)
    hour = (F.dayofmonth("ts") - 1) * 24 + F.hour("ts")
    counts = e.groupBy((F.col("user_id") % 64).cast("int").alias("y"), hour.cast("int").alias("x")).agg(F.count(F.lit(1)).alias("n"))
    return lattice(spark, 64, 744).join(counts, ["y", "x"], "left").select("y", "x", (F.coalesce("n", F.lit(0)).cast("double") / 256.0).alias("p"))


EVENT_SQL = """SELECT g.y::INT AS y, g.x::INT AS x, coalesce(c.n, 0)::DOUBLE / 256e0 AS p FROM (SELECT y, x FROM range(64) AS a(y), range(744) AS b(x)) AS g
    LEFT JOIN (SELECT user_id % 64 AS y, (day(ts) - 1) * 24 + hour(ts) AS x, count(*) AS n FROM events GROUP BY 1, 2) AS c ON g.y = c.y AND g.x = c.x"""


def month_fields(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(year, month, height): a field for each ship month, with a row of points for each line item."""
    l = table(spark, sf_dir, "lineitem")
    return l.groupBy(F.year("l_shipdate").alias("year"), F.month("l_shipdate").alias("month")).agg(F.count(F.lit(1)).alias("height"))


MONTH_FIELDS_SQL = "SELECT year(l_shipdate)::INT AS year, month(l_shipdate)::INT AS month, count(*) AS height FROM lineitem GROUP BY 1, 2"


def scaled(history: DataFrame, by: float) -> DataFrame:
    return history.select("y", "x", *[(F.col(n) * by).alias(n) for n in LEVELS])


def cells_to_rows(cells: DataFrame, p: str = "p") -> DataFrame:
    """(y, p array<double>): a row of points in order."""
    return cells.groupBy("y").agg(F.transform(F.array_sort(F.collect_list(F.struct("x", F.col(p).alias("p")))), lambda s: s["p"]).alias("p"))


def row_difference(rows: DataFrame, p: str = "p") -> DataFrame:
    """(y, sx array): the five-point difference within one row by array functions alone, no exchange."""
    a = F.col(p)

    def at(i: Column, k: int) -> Column:
        return F.when((i + k >= 0) & (i + k < F.size(a)), F.get(a, (i + k).cast("int"))).otherwise(0.0)

    out = F.transform(a, lambda v, i: ((((at(i, 2) * -1.0 + at(i, 1) * 16.0) + v * -30.0) + at(i, -1) * 16.0) + at(i, -2) * -1.0) / 12.0)
    return rows.select("y", out.alias("sx"))


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class LatticeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.height, self.width = int(options.get("height", 64)), int(options.get("width", 64))
        self.parts, self.amp = int(options.get("parts", 4)), float(options.get("amp", 1.0))

    def partitions(self):
        n = max(1, min(self.parts, self.height))
        return [_Part(k * self.height // n, (k + 1) * self.height // n) for k in range(n)]

    def read(self, part):
        for y in range(part.lo, part.hi):
            for x in range(self.width):
                p = self.amp if (y, x) == (self.height // 2, self.width // 2) else 0.0
                yield (y, x, p, p, p, p)


class LatticeSource(DataSource):
    """format("slabwave_lattice"): a centre pulse's history, made partition by partition (options height, width, parts, amp)."""

    @classmethod
    def name(cls) -> str:
        return "slabwave_lattice"

    def schema(self) -> str:
        return "y int, x int, p0 double, p1 double, p2 double, p3 double"

    def reader(self, schema) -> LatticeReader:
        return LatticeReader(self.options)
