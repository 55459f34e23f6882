"""Exact dedup by progressive refinement: length, then prefix hash, then full hash."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, boxed, squeezed, unboxed, without

GROUP = ("n_len", "p_hash", "full_hash")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: int = 256, digest_all: bool = False) -> DataFrame:
    """One row per (id, text): id, t_hash, full_hash, keep_id, group_size, copies, kept.

    Texts are equal when they agree after white-space runs become one space;
    a null text is empty. Lengths that occur once settle their document, then
    (length, hash of the first ``prefix`` characters) pairs that occur once do;
    the full SHA-256 decides among the rest. It is computed for the survivors
    only, null elsewhere, unless ``digest_all`` asks for every document's.
    The least id of a group stays; a null id is never kept before another.
    Rows that repeat an id and its text are one document, of ``copies`` rows,
    and all of them count in group_size. An empty table gives no rows. Other
    columns are ignored, whatever their names.
    """
    s = Scratch(docs.sparkSession)
    base = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    norm = squeezed(F.col("_text"))
    cheap = base.select("_id", F.xxhash64("_text").alias("t_hash"), norm.alias("_norm")).select("_id", "t_hash", F.length("_norm").alias("n_len"), F.xxhash64(F.substring("_norm", 1, prefix)).alias("p_hash"))
    keys = s.table(cheap, "lengths")
    # one row for each (length, prefix), so that a large group is one row from here on
    pairs = s.table(keys.groupBy("n_len", "p_hash").agg(F.count(F.lit(1)).alias("_c")), "pairs")
    by_len = pairs.groupBy("n_len").agg((F.sum("_c") > 1).alias("_many")).where("_many").select("n_len")
    by_prefix = pairs.join(by_len, "n_len", "left_semi").where("_c > 1").select("n_len", "p_hash", F.lit(True).alias("_open"))
    by_prefix = s.table(by_prefix, "prefixes")
    text = base.select("_id", F.xxhash64("_text").alias("t_hash"), norm.alias("_norm")).select("_id", "t_hash", F.length("_norm").alias("n_len"), F.xxhash64(F.substring("_norm", 1, prefix)).alias("p_hash"), "_norm")
    if digest_all:
        full = text.select("_id", "t_hash", "n_len", "p_hash", F.sha2("_norm", 256).alias("full_hash")).join(by_prefix, ["n_len", "p_hash"], "left")
    else:
        open_rows = text.join(by_prefix.drop("_open"), ["n_len", "p_hash"], "left_semi").select("_id", "t_hash", "n_len", "p_hash", F.sha2("_norm", 256).alias("full_hash"), F.lit(True).alias("_open"))
        shut = keys.join(by_prefix.drop("_open"), ["n_len", "p_hash"], "left_anti").select("_id", "t_hash", "n_len", "p_hash", F.lit(None).cast("string").alias("full_hash"), F.lit(None).cast("boolean").alias("_open"))
        full = open_rows.unionByName(shut)
    rows = s.table(full.groupBy("_id", "t_hash", "_open", *GROUP).agg(F.count(F.lit(1)).alias("copies")), "hashes")
    groups = s.table(rows.where("_open").groupBy(*GROUP).agg(F.min("_id").alias("_keep"), F.sum("copies").alias("_size")), "groups")
    # a row whose text is its own alone has no group; coalesce() would hide a group of null ids
    out = rows.join(groups, list(GROUP), "left")
    alone = F.col("_size").isNull()
    return out.select(
        F.col("_id").alias(id_col), "t_hash", "full_hash",
        F.when(alone, F.col("_id")).otherwise(F.col("_keep")).alias("keep_id"),
        F.when(alone, F.col("copies")).otherwise(F.col("_size")).alias("group_size"),
        "copies",
        F.col("_id").eqNullSafe(F.when(alone, F.col("_id")).otherwise(F.col("_keep"))).alias("kept"),
    )


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: int = 256) -> DataFrame:
    """``docs`` without the rows whose text a kept row has, all columns as they were.

    Only ids and hashes of dropped rows are joined, as the build side. Of rows
    that repeat an id and its text one stays.
    """
    s = Scratch(docs.sparkSession)
    found = s.table(exact_groups(docs, id_col, text_col, prefix).select(F.col(id_col).alias("_id"), F.col("t_hash").alias("_th"), "kept", "copies"), "decisions")
    gone = s.table(found.where("not kept").select("_id", "_th"), "gone")
    rows = boxed(docs, _k=F.col(id_col), _h=F.xxhash64(F.col(text_col)))
    rows = without(rows, gone, F.col("_h").eqNullSafe(F.col("_th")) & F.col("_k").eqNullSafe(F.col("_id")))
    if found.where("copies > 1").limit(1).count():
        rows = rows.dropDuplicates(["_k", "_h"])
    return unboxed(rows)
