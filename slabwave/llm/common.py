"""What the operators of this subpackage share: scratch tables, text rules, components."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of every contract: space and the five ASCII controls from tab to carriage return.
WHITE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

_ROOTS: dict[str, str] = {}
_MADE: list[str] = []  # paths of scratch tables, in the order they were made


def delete_path(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def scratch_root(spark: SparkSession) -> str:
    """A folder of this application under spark.checkpoint.dir; where that is unset, a temporary one if driver and executors are one process, else an error."""
    app = spark.sparkContext.applicationId
    if app not in _ROOTS:
        base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not base:
            if not spark.sparkContext.master.startswith("local["):
                raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
            base = f"file://{tempfile.mkdtemp(prefix='slabwave-')}"
        _ROOTS[app] = f"{base.rstrip('/')}/slabwave-{app}"

        def clean() -> None:
            try:
                delete_path(spark, _ROOTS[app])
            except Exception:  # the session has ended; the folder belongs to whoever set it
                pass

        atexit.register(clean)
    return _ROOTS[app]


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"


class Scratch:
    """Tables written to the shared folder: they cut lineage and outlive lost executors."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.paths: dict[int, str] = {}

    def table(self, df: DataFrame, name: str) -> DataFrame:
        path = scratch_path(self.spark, name)
        _MADE.append(path)
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = path
        out._scratch = self  # keeps id(out) valid while it is listed
        return out

    def drop(self, df: DataFrame) -> None:
        path = self.paths.pop(id(df), None)
        if path:
            delete_path(self.spark, path)

    def sweep(self, mark: int, keep: DataFrame) -> None:
        """Deletes the tables made by any operator since ``mark``, a length of _MADE, but for ``keep``."""
        for path in _MADE[mark:]:
            if path != self.paths.get(id(keep)):
                delete_path(self.spark, path)
        del _MADE[mark:]


def squeezed(text: Column) -> Column:
    """Text (null: empty) with each run of white space replaced by one space.

    Single spaces are left alone, which spares the matcher most of the text.
    """
    return F.regexp_replace(F.coalesce(text, F.lit("")), r"[\x09-\x0D][\x20\x09-\x0D]*|\x20[\x20\x09-\x0D]+", " ")


def sized_partitions(spark: SparkSession, at_least: int = 0) -> int:
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), at_least)


def ids_are_keys(docs: DataFrame, id_col: str = "doc_id") -> bool:
    """Whether no id is null or repeated; a pass over the id column only."""
    bad = docs.groupBy(id_col).agg(F.count(F.lit(1)).alias("_n")).where((F.col("_n") > 1) | F.col(id_col).isNull())
    return bad.limit(1).count() == 0


def keyed(docs: DataFrame, text: Column, id_col: str = "doc_id") -> DataFrame:
    """(_key, id, _text) rows whose _key is unique, not null and in the order of (id nulls last, text).

    Where ids are already unique the id is the key. Else equal (id, text) rows
    become one and keys are dealt by a range sort.
    """
    base = docs.select(F.col(id_col).cast("long").alias("_id"), text.alias("_text"))
    if ids_are_keys(base, "_id"):
        return base.select(F.col("_id").alias("_key"), F.col("_id").alias(id_col), "_text")
    rows = base.dropDuplicates(["_id", "_text"]).withColumn("_h", F.sha2("_text", 256))
    s = Scratch(docs.sparkSession)
    return numbered(rows, [F.col("_id").asc_nulls_last(), F.col("_h")], "_key").select("_key", F.col("_id").alias(id_col), "_text")


def numbered(rows: DataFrame, order: list[Column], name: str) -> DataFrame:
    """``rows`` with their number (from 0) in ``order`` as column ``name``: a range sort, written, and the sizes of its partitions.

    What is broadcast has a row for each shuffle partition. The numbers don't
    depend on how the rows are dealt where ``order`` has no ties.
    """
    s = Scratch(rows.sparkSession)
    rows = s.table(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "numbered")
    sizes = F.array_sort(F.collect_list(F.struct("_part", "_n")))
    sums = rows.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).agg(sizes.alias("_s"))
    # running sums over the partitions: (part, rows before it)
    walk = F.aggregate("_s", F.struct(F.lit(0).cast("long").alias("n"), F.array().cast("array<struct<_part:int,_before:bigint>>").alias("out")), lambda a, x: F.struct((a["n"] + x["_n"]).alias("n"), F.concat(a["out"], F.array(F.struct(x["_part"].alias("_part"), a["n"].alias("_before")))).alias("out")), lambda a: a["out"])
    sums = sums.select(F.inline(walk))
    return rows.join(F.broadcast(sums), "_part").withColumn(name, F.col("_before") + F.col("_at")).drop("_part", "_at", "_before")


#: Rows of ids and hashes (some 20 bytes each) that are broadcast at most; beyond it both sides are shuffled.
SMALL_ROWS = 200_000


def without(rows: DataFrame, gone: DataFrame, on: Column) -> DataFrame:
    """``rows`` that match none of ``gone``, a scratch table: broadcast where its counted rows are few, so whole texts stay where they are."""
    few = gone.limit(SMALL_ROWS + 1).count() <= SMALL_ROWS
    return rows.join(F.broadcast(gone) if few else gone.hint("shuffle_hash"), on, "left_anti")


def boxed(docs: DataFrame, **keys: Column) -> DataFrame:
    """``docs`` as one column _row beside ``keys``, so that none of its names can clash; see unboxed().

    Keys are expressions over the columns of ``docs``.
    """
    return docs.select(F.struct("*").alias("_row"), *[v.alias(k) for k, v in keys.items()])


def unboxed(rows: DataFrame) -> DataFrame:
    return rows.select("_row.*")


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of an edge table (a long, b long): root is the least node reachable.

    Alternating large-star and small-star rounds on DataFrames. A node's least
    neighbour is a partial aggregate and the join that applies it is one Spark
    can split, so a hub with many edges isn't gathered in one task. Each round
    is a table in the shared folder. Nodes without an edge to another are left
    out; no edges give no rows.
    """
    s = Scratch(edges.sparkSession)

    def step(e: DataFrame, large: bool) -> DataFrame:
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both if large else both.where("b <= a")
        low = near.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        moved = near.join(low, "a")
        if large:
            return moved.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        return moved.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()

    now = s.table(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark = None
    for _ in range(max_rounds):
        seen = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if seen["n"] == 0 or mark == (seen["n"], seen["h"]):
            break
        mark = (seen["n"], seen["h"])
        new = s.table(step(step(now, True), False), "edges")
        s.drop(now)
        now = new
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def give_back() -> None:
    """Returns freed memory to the system at a task's end: Python workers live on for other stages."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # no glibc
        ctypes.CDLL(None).malloc_trim(0)


def small_slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The rows of Arrow batches a few at a time, so that few texts at once are Python objects."""
    for b in batches:
        for lo in range(0, len(b), rows):
            yield b.slice(lo, rows)
