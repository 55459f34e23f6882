"""Substring dedup by hashing lines or paragraphs."""

from __future__ import annotations

import hashlib
import itertools
import re
import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slabwave.llm import common
from slabwave.llm.common import Scratch, ids_are_keys, keyed, small_slices

BREAKS = {"line": re.compile("\n"), "paragraph": re.compile("\n[ \t\r]*\n+")}
#: A line's sentence: what ends with full stops, exclamation or question marks (the wide ones too), or with the line.
SENTENCE = re.compile(r"[^.!?。！？\n]+[.!?。！？]*")
WORD = re.compile(common.WORD)
#: Lines are never left out. Sentences are joined up to so many words; none is left out either.
LEAST_WORDS = {"paragraph": 5, "line": 1, "sentence": 8}
GAP = 4  # characters that may stand between two units of a run: their breaks
#: Bytes that weigh a word where text has no spaces; a sentence of over LONG times the least is cut; so is a unit of over MOST times.
WORD_BYTES, LONG, MOST = 8, 3, 8


def units_of(text: str, unit: str = "line") -> Iterator[tuple[int, int, int]]:
    """(number, start, end) of each line or paragraph in characters of the text, breaks not included."""
    at = 0
    for k, m in enumerate([*BREAKS[unit].finditer(text), None]):
        end = m.start() if m else len(text)
        yield k, at, end
        at = m.end() if m else end


def words_of(unit: str) -> bytes:
    """The unit's words, A-Z lower-cased and joined by spaces."""
    return b" ".join(unit.encode("utf-8", "surrogatepass").lower().split())


def _cut(row: list[tuple[int, int, int, int]], least: int) -> Iterator[tuple[int, int]]:
    """(start, end) of the units of a row of short sentences, or of a long one's words, each (start, end, weight, hash).

    A cut follows a part whose hash is the least of all within a weight of
    ``least``, so the same parts are cut alike whatever stands before them, and
    units weigh ``least`` at least. What is left under that at either end joins
    its neighbour.
    """
    ends = list(itertools.accumulate(x[2] for x in row))
    first = last = 0
    for k, (_, end, _, h) in enumerate(row):
        at, i, j = ends[k], k - 1, k + 1
        if at - last < least:
            continue
        if ends[-1] - at < least:
            break
        while i >= 0 and at - ends[i] < least and row[i][3] > h:
            i -= 1
        low = i < 0 or at - ends[i] >= least
        while low and j < len(row) and ends[j] - at < least:
            low = row[j][3] >= h
            j += 1
        if low or at - last >= MOST * least:
            yield row[first][0], end
            first, last = k + 1, at
    yield row[first][0], row[-1][1]


def _parts(text: str, lo: int, hi: int) -> list[tuple[int, int, int, int]]:
    """The words of a long sentence for _cut(), weighed in bytes and told by the next word too; those of many bytes by characters."""
    found = [(m.start(), m.end(), words_of(m[0])) for m in WORD.finditer(text, lo, hi)]
    out = []
    for (start, end, word), after in zip(found, [*(x[2] for x in found[1:]), b""], strict=True):
        if len(word) < WORD_BYTES * WORD_BYTES:
            out.append((start, end, max(len(word), WORD_BYTES), zlib.crc32(word + b" " + after)))
        else:
            out += [(k, k + 1, len(words_of(text[k])), zlib.crc32(words_of(text[k : min(k + 4, end)]))) for k in range(start, end)]
    return out


def fine_units(text: str, least: int) -> Iterator[tuple[int, int, int, int, bytes]]:
    """(start, end, from, to, mark) of the fine units of each line; the digest is that of ``mark`` and the words of [from, to).

    A sentence of ``least`` words (or as many times WORD_BYTES bytes) is a unit,
    or some where it is long. Shorter ones in a row are joined, see _cut(). Where a whole row of them
    weighs less, it is told by the sentence before it too, or after it where
    the line starts, so it goes only as a part of a longer passage; a whole
    line of that kind is left to the lines.
    """
    for _, lo, hi in units_of(text):
        row, before = [], None
        for m in [*SENTENCE.finditer(text, lo, hi), None]:
            if m:
                words = words_of(m[0])
                weight = max(words.count(b" ") + 1, len(words) // WORD_BYTES) if words else 0
                if weight < least:
                    row.append((m.start(), m.end(), weight, zlib.crc32(words)))
                    continue
            if row and sum(x[2] for x in row) >= least:
                for a, z in _cut(row, least):
                    yield a, z, a, z, b""
            elif row and before is not None:
                yield row[0][0], row[-1][1], before, row[-1][1], b"\0"
            elif row and m:
                yield row[0][0], row[-1][1], row[0][0], m.end(), b"\1"
            if m:
                for a, z in _cut(_parts(text, m.start(), m.end()), least * WORD_BYTES) if weight > LONG * least else [m.span()]:
                    yield a, z, a, z, b""
                row, before = [], m.start()


def heft(words: bytes) -> int:
    """Words of a unit, or as many as its bytes would be where they are written without spaces."""
    return max(words.count(b" ") + 1, len(words) // WORD_BYTES)


def digests_of(text: str, unit: str, least_words: int) -> Iterator[tuple[int, int, int, bytes, int]]:
    """(number, start, end, digest, heft) of each unit that isn't white space or under the least of lines and paragraphs."""
    if unit == "sentence":
        found = ((k, *x) for k, x in enumerate(fine_units(text, least_words)))
    else:
        found = ((k, start, end, start, end, b"") for k, start, end in units_of(text, unit))
    least = 1 if unit == "sentence" else least_words
    for k, start, end, a, z, mark in found:
        words = words_of(text[a:z])
        if words and words.count(b" ") + 1 >= least:
            yield k, start, end, hashlib.sha256(mark + words).digest()[:16], heft(words if (a, z) == (start, end) else words_of(text[start:end]))


LEVEL_MARK = np.uint64(0x9E3779B97F4A7C15)  # tells levels apart in a digest's first half


def unit_digests(texts: DataFrame, units: Sequence[str], least_words: dict[str, int]) -> DataFrame:
    """(key, level, unit, start, end, words, d1 long, d2 int) of the units of (_key, _text) rows; level counts ``units`` from 0.

    d1 and d2 are 96 bits of the digest, the level in them.
    """

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        key, level, unit, start, end, digest, words = zip(*rows, strict=True) if rows else [()] * 7
        d = np.frombuffer(b"".join(digest), "<u8").reshape(-1, 2)
        level = np.array(level, np.int32)
        d1, d2 = d[:, 0] + level.astype(np.uint64) * LEVEL_MARK, d[:, 1].astype(np.uint32)
        cols = [pa.array(key, pa.int64()), pa.array(level), *(pa.array(x, pa.int32()) for x in (unit, start, end, words)), pa.array(d1.view(np.int64)), pa.array(d2.view(np.int32))]
        return pa.RecordBatch.from_arrays(cols, names=["key", "level", "unit", "start", "end", "words", "d1", "d2"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for b in small_slices(batches, 64):
            for key, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for level, unit in enumerate(units):
                    rows += [(key, level, *x) for x in digests_of(text, unit, least_words[unit])]
            if len(rows) >= 20_000:
                yield batch(rows)
                rows = []
        yield batch(rows)

    return texts.select("_key", "_text").mapInArrow(run, "key long, level int, unit int, start int, end int, words int, d1 long, d2 int")


def repeated_units(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", units: Sequence[str] = ("line", "sentence"), least_words: dict[str, int] = LEAST_WORDS, rank: str | None = None, least_run: int = 1) -> DataFrame:
    """One row for each unit that goes: id, level, unit, start, end, keep_id, keep_unit, keep_start, group_size.

    ``units`` are from coarse to fine, of 'paragraph', 'line' and 'sentence'
    (of a line: it finds passages that stand within longer lines; shorter
    sentences are joined, see fine_units()). Lines and paragraphs of
    ``least_words`` words at least (a line: any) are equal when their words
    are, A-Z lower-cased. Of equal units of a level the one in the document of least
    ``rank`` (default: of least id), and there the first, stays; a fine unit
    within a coarse one that goes isn't listed again. With ``least_run`` a
    unit goes only in a run of units that go one after another, with nothing
    but a few breaks between them, of so many words together: a passage goes
    whole, its short lines too, and a phrase or a line that many texts happen
    to share stays where it stands alone. Offsets are those of the
    original text, in characters, end not included. Half digests are counted by
    partial aggregates and held against the units by a join that Spark can
    split; whole ones are grouped among what is left of that, so a unit that every document has is gathered in no task. Null texts
    have no units; rows that repeat an id and its text are one document; null
    ids and null ranks come last; an empty table gives no rows.
    """
    s = Scratch(docs.sparkSession)
    text = keyed(docs, F.coalesce(F.col(text_col), F.lit("")), id_col)
    found = unit_digests(text, tuple(units), dict(least_words))
    named = text.select(F.col("_key").alias("key"), F.col(id_col).alias("_id"))
    if rank:
        ranks = docs.groupBy(F.col(id_col).alias("_rid")).agg(F.min(rank).alias("_rank"))
        found = found.join(named.join(ranks, F.col("_id").eqNullSafe(F.col("_rid"))).select("key", "_rank"), "key")
    found = s.table(found, "units")
    # by half a digest alone: what is repeated at most; a count is a partial aggregate of eight bytes a unit
    many = s.table(found.groupBy("d1").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("d1"), "many")
    # two plain exchanges, which Spark can split where a digest is common
    first = F.struct(F.col("_rank").isNull().alias("no"), F.col("_rank"), "key", "unit", "start") if rank else F.struct("key", "unit", "start")
    some = s.table(found.join(many, "d1", "left_semi"), "some").withColumn("_first", first)
    groups = s.table(some.groupBy("d1", "d2").agg(F.min("_first").alias("_keep"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1"), "groups")
    gone = some.join(groups, ["d1", "d2"]).where("_first <> _keep").select("key", "level", "unit", F.col("start").cast("long").alias("start"), F.col("end").cast("long").alias("end"), "words", F.col("_keep.key").alias("_keep_key"), F.col("_keep.unit").alias("keep_unit"), F.col("_keep.start").cast("long").alias("keep_start"), "group_size")
    if len(units) > 1:
        # of units that start together or overlap, a coarser one that goes hides the finer: a running reach over a document's spans
        w = Window.partitionBy("key").orderBy("start", "level").rowsBetween(Window.unboundedPreceding, -1)
        gone = gone.withColumn("_reach", F.max("end").over(w)).where(F.col("_reach").isNull() | (F.col("_reach") < F.col("end"))).drop("_reach")
    if least_run > 1:
        w = Window.partitionBy("key").orderBy("start", "end")
        gone = gone.withColumn("_new", F.coalesce((F.col("start") > F.max("end").over(w.rowsBetween(Window.unboundedPreceding, -1)) + GAP).cast("int"), F.lit(1)))
        gone = gone.withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
        gone = gone.withColumn("_all", F.sum("words").over(Window.partitionBy("key", "_run"))).where(F.col("_all") >= least_run).drop("_new", "_run", "_all")
    if named.where("_id is null or _id <> key").limit(1).count():
        gone = gone.join(named.select("key", "_id"), "key").join(named.select(F.col("key").alias("_keep_key"), F.col("_id").alias("keep_id")), "_keep_key")
    else:
        gone = gone.withColumn("_id", F.col("key")).withColumn("keep_id", F.col("_keep_key"))
    level = F.element_at(F.array(*[F.lit(u) for u in units]), F.col("level") + 1)
    return gone.select(F.col("_id").alias(id_col), level.alias("level"), "unit", "start", "end", "keep_id", "keep_unit", "keep_start", "group_size")


def without_units(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id, text, spans): texts without the units that go, and the spans of the original that are left out.

    A line's or paragraph's break goes with it. Ids that are null or repeat are
    an error.
    """
    if not ids_are_keys(docs, id_col):
        raise ValueError(f"{id_col} must be a key")
    gone = repeated_units(docs, id_col, text_col, **options).groupBy(F.col(id_col).alias("_gid")).agg(F.sort_array(F.collect_list(F.struct("start", (F.col("end") + F.when(F.col("level") == "sentence", 0).otherwise(1)).alias("end")))).alias("spans"))
    text = docs.select(id_col, F.coalesce(F.col(text_col), F.lit("")).alias("t")).join(gone.hint("shuffle_hash"), F.col(id_col) == F.col("_gid"), "left")
    spans = F.coalesce("spans", F.array().cast("array<struct<start:bigint,end:bigint>>"))
    begins = F.concat(F.array(F.lit(0).cast("long")), F.transform(spans, lambda x: x["end"]))
    ends = F.concat(F.transform(spans, lambda x: x["start"]), F.array(F.length("t").cast("long")))
    kept = F.transform(F.arrays_zip(begins.alias("a"), ends.alias("z")), lambda x: F.substring(F.col("t"), (x["a"] + 1).cast("int"), F.greatest(x["z"] - x["a"], F.lit(0)).cast("int")))
    return text.select(id_col, F.array_join(kept, "").alias("text"), spans.alias("spans"))
