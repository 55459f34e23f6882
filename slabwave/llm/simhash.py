"""SimHash near-dedup: pigeonhole blocks over distinct fingerprints."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, boxed, connected_components, give_back, small_slices, unboxed, without

SEED = 42
CHUNK = 255 * 4096  # shingles counted at a time; a multiple of 255


def _count_bits(h: np.ndarray) -> np.ndarray:
    bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    pad = -len(bits) % 255
    if pad:
        bits = np.concatenate([bits, np.zeros((pad, 64), np.uint8)])
    return bits.reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)


def fingerprint(text: str | None, width: int = 3) -> int:
    """64 bits, each set if set in over half of the hashes of the text's shingles.

    A-Z are lower-cased; words are runs of anything but white space; shingles
    are ``width`` words joined by spaces, repeats included; a text of fewer
    words is one shingle and one without words has fingerprint zero.
    """
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) < width:
        return digest(line, SEED)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = np.concatenate([[0], ends[:-1]])
    n = len(words) - width + 1
    a, b = starts[:n].tolist(), (ends[width - 1 :] - 1).tolist()
    total = np.zeros(64, np.int64)
    for lo in range(0, n, CHUNK):
        h = np.fromiter((digest(line[x:y], SEED) for x, y in zip(a[lo : lo + CHUNK], b[lo : lo + CHUNK], strict=True)), np.uint64)
        total += _count_bits(h)
    return int(sum(1 << k for k in np.flatnonzero(total * 2 > n).tolist()))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(id, fp long) of each row; fp's 64 bits are the fingerprint's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_slices(batches):
            fp = np.array([fingerprint(t, width) for t in b.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp)], names=["id", "fp"])
        give_back()

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("t")).mapInArrow(run, "id long, fp long")


def _masks(bits: int) -> list[int]:
    """Pairs of distance at most ``bits`` agree on two of ``bits`` + 2 blocks at least: one mask for each two blocks."""
    cuts = [round(64 * k / (bits + 2)) for k in range(bits + 3)]
    blocks = [(1 << hi) - (1 << lo) for lo, hi in zip(cuts, cuts[1:], strict=False)]
    return [a | b for a, b in combinations(blocks, 2)]


def _bucket_links(fp: np.ndarray, bits: int, small: int) -> tuple[np.ndarray, np.ndarray]:
    """Links within one bucket that join its close fingerprints, at most a few for each: never all pairs of a large bucket."""
    if len(fp) <= small:
        i, j = np.triu_indices(len(fp), 1)
        near = np.bitwise_count(fp[i] ^ fp[j]) <= bits
        return fp[i[near]], fp[j[near]]
    if bits > 2:
        out = [(_one_against(fp, k, bits)) for k in range(len(fp))]
        return np.concatenate([x for x, _ in out]), np.concatenate([y for _, y in out])
    flips = np.concatenate([[0], np.uint64(1) << np.arange(64, dtype=np.uint64)]).astype(np.uint64)
    if bits < 2:  # a neighbour is itself a one-bit variant
        want = (fp[:, None] ^ flips[None, 1 : 1 + 64 * bits]).ravel()
        at = np.minimum(np.searchsorted(fp, want), len(fp) - 1)
        hit = fp[at] == want
        return np.repeat(fp, 64 * bits)[hit], want[hit]
    # two within two bits share a variant within one bit of both, and all that share one are within two
    variants, owner = (fp[:, None] ^ flips[None, :]).ravel(), np.repeat(fp, len(flips))
    order = np.argsort(variants, kind="stable")
    v, o = variants[order], owner[order]
    same = v[1:] == v[:-1]
    return o[:-1][same], o[1:][same]


def _one_against(fp: np.ndarray, k: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
    near = fp[k + 1 :][np.bitwise_count(fp[k + 1 :] ^ fp[k]) <= bits]
    return np.full(len(near), fp[k], np.uint64), near


def _shared_variants(fps: DataFrame) -> DataFrame:
    """(a, b) links that connect fingerprints within two bits: those that share a variant within one bit of both link to the least of them.

    65 rows a fingerprint, dealt by variant, so a crowd of any size spreads.
    """
    flips = [0, *((1 << k) - (1 << 64 if k == 63 else 0) for k in range(64))]
    v = fps.select("fp", F.explode(F.array(*[F.col("fp").bitwiseXOR(F.lit(x).cast("long")) for x in flips])).alias("v"))
    low = v.groupBy("v").agg(F.min("fp").alias("m"), F.count(F.lit(1)).alias("c")).where("c > 1").select("v", "m")
    return v.join(low, "v").where("fp <> m").select(F.col("fp").alias("a"), F.col("m").alias("b")).distinct()


def near_links(distinct: DataFrame, bits: int = 2, small: int = 48, crowd: int = 100_000) -> DataFrame:
    """(a, b) links among distinct fingerprints (column fp) that connect all pairs within ``bits``.

    Fingerprints meet in a bucket when they agree on two of ``bits`` + 2
    blocks. A bucket of up to ``small`` gives its close pairs; a larger one
    gives links along shared one-bit variants, linear in its size. Of buckets
    of over ``crowd`` the fingerprints leave their buckets, and variants are
    dealt out one by one. (Above two bits a larger bucket holds one row at a
    time against the others.)
    """
    s = Scratch(distinct.sparkSession)
    masks = _masks(bits)
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    spread = distinct.select("fp", F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(m)) for m in signed])).alias("k", "key"))
    # only keys that two share go on; the count is a partial aggregate
    shared = s.table(spread.groupBy("k", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "buckets")
    crowded = bits == 2 and shared.where(F.col("n") > crowd).limit(1).count() > 0
    few = shared.where(F.col("n") <= crowd) if crowded else shared
    rows = spread.join(few, ["k", "key"], "left_semi").repartition("k", "key").sortWithinPartitions("k", "key", "fp")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def links(fp: list[np.ndarray]) -> pa.RecordBatch:
            a, b = _bucket_links(np.unique(np.concatenate(fp).view(np.uint64)), bits, small)
            return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in (a, b)], names=["a", "b"])

        held: list[np.ndarray] = []
        at = None
        for batch in batches:
            fp, k, key = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1, 2))
            if not len(fp):
                continue
            edges = np.flatnonzero((k[1:] != k[:-1]) | (key[1:] != key[:-1])) + 1
            for lo, hi in zip([0, *edges], [*edges, len(fp)], strict=True):
                if at is not None and at != (k[lo], key[lo]):
                    yield links(held)
                    held = []
                at = (k[lo], key[lo])
                held.append(fp[lo:hi])
        if held:
            yield links(held)

    links = rows.select("fp", "k", "key").mapInArrow(run, "a long, b long").distinct()
    if crowded:
        many = spread.join(shared.where(F.col("n") > crowd), ["k", "key"], "left_semi").select("fp").distinct()
        links = links.unionByName(_shared_variants(many))
    return links


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, bits: int = 2) -> DataFrame:
    """(id, fp, component_id): component_id is the least id reachable over links of at most ``bits`` differing bits.

    Rows are reduced to distinct fingerprints first, so copies meet no one and
    a group of copies costs one row. Null texts and texts without words have
    fingerprint zero and link as any other. A null id is passed through and
    names no component. An empty table gives no rows.
    """
    s = Scratch(docs.sparkSession)
    prints = s.table(fingerprints(docs, id_col, text_col, width), "prints")
    distinct = s.table(prints.groupBy("fp").agg(F.min("id").alias("low")), "distinct")
    comp = connected_components(near_links(distinct, bits))
    nodes = distinct.join(comp.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    nodes = s.table(nodes, "nodes")
    lows = nodes.groupBy("root").agg(F.min("low").alias("component_id"))
    named = nodes.join(lows, "root").select("fp", "component_id")
    return prints.join(named, "fp").select(F.col("id").alias(id_col), "fp", "component_id")


def simhash_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, bits: int = 2) -> DataFrame:
    """``docs`` with the least id of each component, all columns as they were; rows without an id stay.

    Null, empty and white texts have fingerprint zero and are one component;
    long texts are read whole; rows that repeat an id stay or go together.
    """
    s = Scratch(docs.sparkSession)
    comp = simhash_components(docs, id_col, text_col, width, bits).where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).alias("_gone"))
    gone = s.table(comp.distinct(), "gone")
    rows = boxed(docs, _k=F.col(id_col).cast("long"))
    return unboxed(without(rows, gone, F.col("_k") == F.col("_gone")))
