"""Mixing sources to target weights by Pareto order sampling."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import WORD, Scratch, boxed, ids_are_keys, numbered, unboxed

BUCKETS = 4096
#: The golden section of 2^32, an odd number: its multiples fill the circle evenly.
GOLDEN = 2_654_435_769


def source_targets(sized: DataFrame, weights: Sequence[float], share: float, most: float) -> DataFrame:
    """(_src, source_size, documents, target) of each source of (_src, _size) rows, as a table.

    Sources in the order of their code points, null last, have ``weights``,
    repeating, and share ``share`` times all sizes by weight; none gets over
    ``most`` times its size, and what is cut off is shared again by weight. The
    level at which the others are filled is found by rounds of one aggregate
    over the sources; only that number comes to the driver.
    """
    s = Scratch(sized.sparkSession)
    totals = sized.groupBy("_src").agg(F.sum("_size").alias("source_size"), F.count(F.lit(1)).alias("documents"))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("_place") % len(weights) + 1).cast("int"))
    totals = numbered(totals, [F.col("_src").asc_nulls_last()], "_place").withColumn("_w", weight).withColumn("_cap", F.col("source_size") * F.lit(float(most)))
    totals = s.table(totals, "sources")
    level = 0.0
    while True:
        full = F.col("_cap") < F.lit(level) * F.col("_w")
        r = totals.agg(F.sum("source_size").alias("all"), F.sum(F.when(full, F.col("_cap")).otherwise(0.0)).alias("full"), F.sum(F.when(full, 0.0).otherwise(F.col("_w"))).alias("w")).first()
        new = (share * r["all"] - r["full"]) / r["w"] if r["w"] else level
        if not new > level * (1 + 1e-12):  # no source is above its cap any more
            break
        level = new
    return totals.select("_src", "source_size", "documents", F.least("_cap", F.lit(level) * F.col("_w")).alias("target"))


def even_numbers(rows: DataFrame, order: list[Column], seed: int) -> DataFrame:
    """``rows`` with a random number _u in (0, 1) each, spread evenly over every stretch of ``order``.

    The n-th row has the fraction of (start + n * golden section), start from
    the seed, and a hash of the row (_tie) below the 32nd bit. Each number alone
    is uniform; those of neighbours are far apart, so of any stretch of rows
    about the right part is drawn.
    """
    start = F.pmod(F.xxhash64(F.lit(seed), F.lit("start")), F.lit(1 << 32))
    low = (F.pmod(F.col("_tie"), F.lit(1 << 20)) + 0.5) / float(1 << 20)
    turned = (F.col("_place") % (1 << 30) * GOLDEN + start) % (1 << 32)
    return numbered(rows, order, "_place").withColumn("_u", (turned + low) / float(1 << 32)).drop("_place")


def pareto_sample(rows: DataFrame, size: int) -> DataFrame:
    """``rows`` (_u, _p, _tie, ...) with _drawn: whether a row is among the ``size`` first in Pareto order.

    The order is that of (u / (1 - u)) / (p / (1 - p)), least first, ties to the
    lesser _tie. The last row drawn is found by counts over 4096 ranges of the
    order, then over 4096 ranges of one of those, and the few rows left there.
    """
    odds = (F.col("_u") / (1 - F.col("_u"))) * ((1 - F.col("_p")) / F.nullif(F.col("_p"), F.lit(0.0)))
    rows = Scratch(rows.sparkSession).table(rows.withColumn("_key", F.when(F.col("_p") > 0, odds / (1 + odds))), "ranked")  # in (0, 1), in the same order
    near, scale, left = rows.where("_key is not null").select("_key", "_tie"), 1, size
    last = None
    for _ in range(2):
        at = F.floor(F.col("_key") * (scale * BUCKETS))
        for r in sorted(near.groupBy(at.alias("b")).agg(F.count(F.lit(1)).alias("n")).collect()):
            if left <= r["n"]:
                break
            left -= r["n"]
        else:
            left = 0
        if left <= 0:
            break
        near, scale = near.where(at == r["b"]), scale * BUCKETS
    if left > 0:
        last = near.orderBy("_key", "_tie").limit(left).agg(F.max(F.struct("_key", "_tie")).alias("m")).first()["m"]
    if last is None:  # none, or all
        return rows.withColumn("_drawn", F.col("_key").isNotNull() & F.lit(size > 0))
    upto = (F.col("_key") < F.lit(last["_key"])) | ((F.col("_key") == F.lit(last["_key"])) & (F.col("_tie") <= F.lit(last["_tie"])))
    return rows.withColumn("_drawn", F.coalesce(upto, F.lit(False)))


def mix_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = (3, 1, 2), share: float = 1.5, most: float = 2.0, seed: int = 7) -> DataFrame:
    """(id, _th, _src, size, source_size, target, copies): how many whole copies of each document the mix takes.

    Size is the number of words (null text: 0). Sources in the order of their
    code points, null last, weigh ``weights``, repeating, and share ``share``
    times all words; a target stops at ``most`` times its source's size and
    the excess is shared again. A document of a source with f = target / size
    is to have f copies: floor(f) are certain, and the rest p = f - floor(f) is
    its odds of one more. Over the documents of all sources, whose p differ,
    one Pareto sample of fixed size (the sum of all p, rounded) is drawn: least
    u/(1-u) over p/(1-p) first. The u are uniform and spread evenly over each
    source's documents in the order of their sizes, so the words drawn come
    near what is wanted, as near as the source's longest documents allow; no
    document is passed over for its length. Reruns agree, however rows are
    dealt. Rows that repeat an id and its text are one document here; a null id
    is a document too. Documents and sources without words take none. An empty
    table gives no rows.
    """
    s = Scratch(docs.sparkSession)
    sized = docs.select(F.col(id_col).alias("_id"), F.xxhash64(text_col).alias("_th"), F.col(source_col).cast("string").alias("_src"), F.regexp_count(F.coalesce(F.col(text_col), F.lit("")), F.lit(WORD)).cast("long").alias("_size"))
    sized = s.table(sized.dropDuplicates(["_id", "_th", "_src"]).withColumn("_tie", F.xxhash64(F.lit(seed), "_id", "_th", "_src")), "sizes")
    frac = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    target = s.table(source_targets(sized, weights, share, most).withColumn("_f", frac).withColumn("_whole", F.floor("_f").cast("long")).withColumn("_p", F.col("_f") - F.col("_whole")).withColumnRenamed("_src", "_tsrc"), "targets")
    # exact sums, so that the size of the sample doesn't hang on the order of adding
    size = target.agg(F.round(F.sum((F.col("documents") * F.col("_p")).cast("decimal(38,6)")))).first()[0]
    rows = even_numbers(sized, [F.col("_src").asc_nulls_last(), F.col("_size"), F.col("_tie"), F.col("_id"), F.col("_th")], seed)
    rows = rows.join(target, F.col("_src").eqNullSafe(F.col("_tsrc"))).drop("_tsrc")
    drawn = pareto_sample(rows, int(size or 0))
    copies = F.when(F.col("_size") > 0, F.col("_whole") + F.col("_drawn").cast("long")).otherwise(F.lit(0).cast("long"))
    return drawn.select(F.col("_id").alias(id_col), "_th", "_src", F.col("_size").alias("size"), "source_size", "target", copies.alias("copies"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """``docs`` in as many copies as the mix takes, all columns as they were; documents it takes no copy of go.

    Empty texts and texts of white space have no words and go; very long ones
    are taken whole or not. Rows that repeat id, text and source are one.
    """
    s = Scratch(docs.sparkSession)
    n = s.table(mix_counts(docs, id_col, text_col, source_col, **options).where("copies > 0").select(F.col(id_col).alias("_mid"), F.col("_th").alias("_mth"), F.col("_src").alias("_msrc"), F.col("copies").cast("int").alias("_copies")), "counts")
    rows = boxed(docs, _k=F.col(id_col), _h=F.xxhash64(F.col(text_col)), _c=F.col(source_col).cast("string"))
    if not ids_are_keys(docs, id_col):
        rows = rows.dropDuplicates(["_k", "_h", "_c"])
    rows = rows.join(n.hint("shuffle_hash"), F.col("_k").eqNullSafe(F.col("_mid")) & (F.col("_h") == F.col("_mth")) & F.col("_c").eqNullSafe(F.col("_msrc")))
    return unboxed(rows.withColumn("_again", F.explode(F.sequence(F.lit(1), F.col("_copies")))))
