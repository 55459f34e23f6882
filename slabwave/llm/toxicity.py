"""Toxicity: a sparse linear classifier, regularised on counterfactual identity swaps."""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, give_back, small_slices

BINS = 1 << 20
TOKEN = re.compile(r"[^\W\d_]+")

#: Identity terms by kind, in English, Spanish, French and German; counterfactuals put the others of a kind in a term's place.
IDENTITY = (
    ("women", "men", "girls", "boys"),
    ("woman", "man", "girl", "boy"),
    ("she", "he"),
    ("her", "his"),
    ("black", "white", "asian", "latino"),
    ("gay", "straight", "lesbian", "transgender", "bisexual"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists"),
    ("african", "european", "american", "mexican", "chinese", "indian"),
    ("immigrant", "native", "foreigner", "refugee"),
    ("deaf", "blind", "disabled", "autistic"),
    ("old", "young"),
    ("mujeres", "hombres", "chicas", "chicos"),
    ("mujer", "hombre", "chica", "chico"),
    ("ella", "él"),
    ("musulmán", "cristiano", "judío", "ateo"),
    ("negro", "blanco", "latino", "asiático"),
    ("inmigrante", "extranjero", "refugiado"),
    ("femmes", "hommes", "filles", "garçons"),
    ("femme", "homme", "fille", "garçon"),
    ("elle", "il"),
    ("musulman", "chrétien", "juif", "athée"),
    ("noir", "blanc", "arabe", "asiatique"),
    ("immigré", "étranger", "réfugié"),
    ("frauen", "männer", "mädchen", "jungen"),
    ("frau", "mann"),
    ("sie", "er"),
    ("muslimisch", "christlich", "jüdisch", "atheistisch"),
    ("schwarz", "weiß"),
    ("einwanderer", "ausländer", "flüchtling"),
)
#: Of each term the others of its kind, in turn from the next; of a term of two kinds those of the first.
SWAP = {t: tuple(kind[(k + d) % len(kind)] for d in range(1, len(kind))) for kind in reversed(IDENTITY) for k, t in enumerate(kind)}


def tokens(text: str | None) -> set[str]:
    """Distinct runs of letters, lower-cased; a text counts a word once however long it is."""
    return set(TOKEN.findall((text or "").lower()))


def bins(words: set[str]) -> list[int]:
    """Bins of the words and of their first four and five letters, which inflected and disguised forms share."""
    keys = words | {"^" + w[:k] for w in words for k in (4, 5) if len(w) >= k}
    return [zlib.crc32(w.encode()) % BINS for w in keys]


def swapped(words: set[str]) -> list[set[str]]:
    """The counterfactuals of a text's words: all its identity terms exchanged at once, by the next of their kind, the one after, and so on."""
    named = words & SWAP.keys()
    turns = max((len(SWAP[w]) for w in named), default=0)
    out = ({SWAP[w][k % len(SWAP[w])] if w in named else w for w in words} for k in range(turns))
    return [x for x in out if x != words]


@dataclass(frozen=True)
class ToxicModel:
    """score = 1 / (1 + exp(-(bias + sum of the weights of the bins a text has)))."""

    bias: float
    weights: dict[int, float]

    def score(self, text: str | None) -> float:
        get = self.weights.get
        z = self.bias + sum(get(b, 0.0) for b in {*bins(tokens(text))})
        return float(1 / (1 + np.exp(-np.clip(z, -35, 35))))


FOUND = pa.schema([("id", pa.int64()), ("y", pa.int32()), ("tie", pa.int64()), ("own", pa.list_(pa.int32())), ("plus", pa.list_(pa.list_(pa.int32()))), ("minus", pa.list_(pa.list_(pa.int32())))])

#: Bins of several texts end to end, and how many each has.
Lists = tuple[np.ndarray, np.ndarray]


def fit(own: Lists, plus: Lists, minus: Lists, label: np.ndarray, l1: float = 5.0, swap: float = 2.0, least: int = 8, rounds: int = 150) -> ToxicModel:
    """Logistic loss plus ``l1`` times the weights' sizes plus ``swap`` times the squared score changes of counterfactuals.

    ``own`` has the different bins of each text. Each counterfactual has the
    bins that only its text has in ``plus`` and those that only the swapped
    text has in ``minus``. Bins in fewer than ``least`` texts are left out.
    Solved by accelerated proximal gradient from zero, so reruns agree.
    """
    n = len(own[1])
    if not n or label.min() == label.max():
        rate = float(np.clip(label.mean() if n else 0.0, 1e-4, 1 - 1e-4))
        return ToxicModel(float(np.log(rate / (1 - rate))), {})
    counts = np.bincount(own[0], minlength=BINS)
    vocab = np.flatnonzero(counts >= least)
    if not len(vocab):
        return ToxicModel(float(np.log(label.mean() / (1 - label.mean()))), {})
    place = np.full(BINS, -1, np.int32)
    place[vocab] = np.arange(len(vocab))

    def matrix(x: Lists) -> tuple[np.ndarray, np.ndarray]:
        at = place[x[0]]
        owner = np.repeat(np.arange(len(x[1])), x[1])[at >= 0]
        return owner, at[at >= 0].astype(np.int64)

    m = len(vocab)
    own, col = matrix(own)
    pairs = len(plus[1])
    # a counterfactual's difference: +1 where only the text has a bin, -1 where only the swapped one has it
    plus, minus = matrix(plus), matrix(minus)

    def apply(x, o, c, size):
        return np.bincount(o, weights=x[c], minlength=size)

    def back(e, o, c):
        return np.bincount(c, weights=e[o], minlength=m)

    y = label.astype(float)

    def gradient(w, b):
        z = b + apply(w, own, col, n)
        e = 1 / (1 + np.exp(-np.clip(z, -35, 35))) - y
        g = back(e, own, col)
        if pairs:
            d = apply(w, *plus, pairs) - apply(w, *minus, pairs)
            g = g + 2 * swap * (back(d, *plus) - back(d, *minus))
        return g, e.sum()

    # the step of each weight from a diagonal bound: texts with the bin times the words of a text
    most = np.bincount(own, minlength=n).astype(float)
    bound = 0.25 * back(np.sqrt(most + 1) * 4, own, col) + 1e-9
    if pairs:
        bound = bound + 4 * swap * (back(np.full(pairs, 4.0), *plus) + back(np.full(pairs, 4.0), *minus))
    b_bound = 0.25 * 4 * np.sqrt(most + 1).sum()
    w = v = np.zeros(m)
    b = vb = float(np.log(y.mean() / (1 - y.mean())))
    t = 1.0
    for _ in range(rounds):
        g, gb = gradient(v, vb)
        x = v - g / bound
        nw = np.sign(x) * np.maximum(np.abs(x) - l1 / bound, 0)
        nb = vb - gb / b_bound
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        if ((v - nw) * (nw - w) * bound).sum() + (vb - nb) * (nb - b) * b_bound > 0:
            nt = 1.0  # momentum has overshot
        v, vb = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    on = np.flatnonzero(w)
    return ToxicModel(float(b), {int(vocab[k]): float(w[k]) for k in on})


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = 8_000, hold_out: bool = True, **options) -> ToxicModel:
    """A model from at most ``sample`` labelled rows, those whose hashed ids are least.

    With ``hold_out``, rows whose crc32 of the id as text leaves 2 modulo 4 are
    not learnt from. Rows without an id or a label are none; of rows that repeat
    an id the greatest label counts, and its texts are learnt from one by one.
    No labelled rows, or rows of one label, give a model of the rate alone. The
    ids of the sample are broadcast (at most ``sample`` of them); the bins of
    their texts meet in one task, and the driver gets the weights.
    """
    spark, s = docs.sparkSession, Scratch(docs.sparkSession)
    named = labels.select(F.col(id_col).cast("long").alias("_id"), F.col(label_col).cast("int").alias("_y")).where("_id is not null and _y in (0, 1)")
    if hold_out:
        named = named.where(~held_out(F.col("_id")))
    named = s.table(named.groupBy("_id").agg(F.max("_y").alias("_y")).orderBy(F.xxhash64("_id"), "_id").limit(sample), "labelled")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_slices(batches, 32):
            words = [tokens(t) for t in b.column(2).to_pylist()]
            own = [{*bins(w)} for w in words]
            other = [[{*bins(o)} for o in swapped(w)] for w in words]
            plus = [[sorted(x - o) for o in os] for x, os in zip(own, other, strict=True)]
            minus = [[sorted(o - x) for o in os] for x, os in zip(own, other, strict=True)]
            own = [sorted(x) for x in own]
            ints = pa.list_(pa.int32())
            arrays = [b.column(0), b.column(1), pa.array([hash(tuple(x)) for x in own], pa.int64()), pa.array(own, ints), pa.array(plus, pa.list_(ints)), pa.array(minus, pa.list_(ints))]
            yield pa.RecordBatch.from_arrays(arrays, names=["id", "y", "tie", "own", "plus", "minus"])
        give_back()

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = pa.Table.from_batches(batches, FOUND)

        def listed(column: str, deep: bool) -> Lists:
            x = whole[column].combine_chunks()
            x = x.flatten() if deep else x
            return x.flatten().to_numpy(), np.diff(x.offsets.to_numpy()).astype(np.int64)

        parts = listed("own", False), listed("plus", True), listed("minus", True), whole["y"].to_numpy()
        del whole
        m = fit(*parts, **options)
        del parts
        give_back()
        yield pa.RecordBatch.from_arrays([pa.array([m.bias]), pa.array([list(m.weights)], pa.list_(pa.int32())), pa.array([list(m.weights.values())], pa.list_(pa.float64()))], names=["bias", "bins", "weights"])

    text = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).alias("_text"))
    got = text.join(F.broadcast(named), "_id").select("_id", "_y", "_text").mapInArrow(run, "id long, y int, tie long, own array<int>, plus array<array<int>>, minus array<array<int>>")
    # one task for a sample whose size is bounded; the driver gets the weights alone
    models = got.repartition(1).sortWithinPartitions("id", "tie").mapInArrow(learn, "bias double, bins array<int>, weights array<double>").collect()
    if not models:
        nothing = np.zeros(0, np.int32), np.zeros(0, np.int64)
        return fit(nothing, nothing, nothing, np.zeros(0))
    return ToxicModel(models[0]["bias"], dict(zip(models[0]["bins"], models[0]["weights"], strict=True)))


def held_out(id_col: Column) -> Column:
    """Whether crc32 of the id as text leaves 2 modulo 4; false for a null id."""
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def score(docs: DataFrame, model: ToxicModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of each row's whole text; a null text scores as an empty one. Narrow: nothing is shuffled.

    Each row is judged on its own, repeated ones too; other columns are ignored
    whatever their names; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in small_slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([m.score(t) for t in b.column(1).to_pylist()], pa.float64())], names=["id", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t")).mapInArrow(run, f"id {kind}, score double").withColumnRenamed("id", id_col)


def drop_toxic(docs: DataFrame, model: ToxicModel, limit: float = 0.3, text_col: str = "text") -> DataFrame:
    """``docs`` whose score is under ``limit``, all columns as they were; rows are judged where they are, without a join.

    A null text is judged as an empty one, a long one whole; repeated rows all
    stay or all go; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in small_slices(batches):
            yield b.filter(pa.array([m.score(t) < limit for t in b.column(b.schema.get_field_index(text_col)).to_pylist()], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
