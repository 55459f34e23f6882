"""Suffix-array dedup: bytes covered by a long string that also starts earlier go."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, keyed, sized_partitions
from slabwave.llm.suffix_sort import permuted_common_prefixes, suffix_array

SEED_BYTES = 32  # a window's anchor is the least hash among its substrings of so many bytes
SHARD_BYTES = 1 << 20
BUCKET_BYTES = 8 << 20  # of text for each bucket of anchors, which have some 30 bytes a run of windows
CROWD = 20_000  # different contexts of an anchor beyond which its windows are dealt out one by one
PIECE = 1 << 18  # bytes whose anchors are found at a time: their arrays stay in a core's cache
HELD = 300_000  # anchors of which copies are dropped before they leave a task; bounds a worker's memory

_C = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)
_TABLE = np.random.Generator(np.random.PCG64(20)).integers(1, 1 << 63, 256, dtype=np.uint64)
_TABLE2 = np.random.Generator(np.random.PCG64(21)).integers(1, 1 << 63, 256, dtype=np.uint64)
_BASE, _BASE2 = 0x2545F4914F6CDD1D, 0x9FB21C651E98DF25
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(n: int, base: int = _BASE) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base modulo 2^64, and of its inverse."""
    if base not in _POWERS or len(_POWERS[base][0]) < n:
        rows = []
        for b in (base, pow(base, -1, 1 << 64)):
            x = np.full(n, b, np.uint64)
            x[0] = 1
            rows.append(np.cumprod(x))
        _POWERS[base] = rows[0], rows[1]
    return _POWERS[base][0][:n], _POWERS[base][1][:n]


def _mixed(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(32)
    h *= _C[3]
    h ^= h >> np.uint64(29)
    return h


def anchors(data: np.ndarray, starts: np.ndarray, window: int, k: int = SEED_BYTES) -> tuple[np.ndarray, ...]:
    """(document, first start, number of starts, anchor hash, two context hashes) of each run of window starts with one anchor.

    ``data`` is documents end to end, ``starts`` their starts and the end of
    the last. The anchor of a window is the leftmost least hash among its
    substrings of ``k`` bytes, so equal windows have equal anchors. The context
    of a run is all that its windows cover; its hashes are sums of independent
    numbers for its bytes times powers of independent bases, 128 bits together.
    """
    n, none = len(data), np.zeros(0, np.int64)
    if n < window:
        return none, none, none, *[none.astype(np.uint64)] * 3
    words = np.ndarray((n - 7,), "<u8", np.ascontiguousarray(data).data, 0, (1,))
    m = n - k + 1
    h = words[:m] * _C[0]
    for q in range(8, k - 7, 8):
        h ^= h >> np.uint64(31)
        h += words[q : q + m]
        h *= _C[q // 8 % 4]
    h = _mixed(h)
    low = np.uint64((1 << 28) - 1)
    best = (h & ~low) | np.arange(m, dtype=np.uint64)
    want, span = window - k + 1, 1
    while span * 2 <= want:
        best = np.minimum(best[:-span], best[span:])
        span *= 2
    if want > span:
        best = np.minimum(best[: len(best) - (want - span)], best[want - span :])
    best &= low
    stop = np.maximum(starts[1:] - window + 1, starts[:-1])  # windows from here on leave the document
    cuts = np.unique(np.concatenate([[0], np.flatnonzero(best[1:] != best[:-1]) + 1, starts[:-1], stop]))
    cuts = cuts[cuts < len(best)]
    lo, hi = cuts, np.append(cuts[1:], len(best))
    doc = np.searchsorted(starts, lo, "right") - 1
    ok = lo < stop[doc]
    lo, hi, doc = lo[ok], hi[ok], doc[ok]
    ctx = []
    for table, base in ((_TABLE, _BASE), (_TABLE2, _BASE2)):
        up, back = _powers(n, base)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(table[data] * up)])
        ctx.append(_mixed((sums[hi + window - 1] - sums[lo]) * back[lo] + (hi - lo).astype(np.uint64) * _C[1]))
    return doc, lo - starts[doc], hi - lo, h[best[lo].astype(np.int64)], *ctx


KINDS = ("<u8", "<u8", "<u8", "<i8", "<u4", "<u2")


def _groups(x: np.ndarray) -> Iterator[tuple[int, int]]:
    """(from, to) of each stretch of equal values."""
    if len(x):
        cut = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]]))
        yield from zip(cut.tolist(), [*cut[1:].tolist(), len(x)], strict=True)


def _pack(h, c, c2, key, lo, n) -> bytes:
    return np.uint32(len(h)).tobytes() + b"".join(np.asarray(x).astype(kind).tobytes() for x, kind in zip((h, c, c2, key, lo, n), KINDS, strict=True))


def _unpack(blobs: list[bytes]) -> list[np.ndarray]:
    out = []
    for b in blobs:
        m, at, cols = int(np.frombuffer(b, "<u4", 1)[0]), 4, []
        for kind in KINDS:
            cols.append(np.frombuffer(b, kind, m, at))
            at += m * np.dtype(kind).itemsize
        out.append(cols)
    return [np.concatenate(x) for x in zip(*out, strict=True)]


def _spans(key: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(document key, its spans joined where they touch, as pairs of 4-byte numbers)."""
    if not len(key):
        return
    o = np.lexsort((lo, key))
    key, lo, hi = key[o], lo[o].astype(np.int64), hi[o].astype(np.int64)
    new = np.concatenate([[True], key[1:] != key[:-1]])
    group = np.cumsum(new) - 1
    wide = int(hi.max()) + 1
    reach = np.maximum.accumulate(hi + group * wide) - group * wide
    new[1:] |= lo[1:] > reach[:-1]
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(key)) - 1
    pairs = np.stack([lo[first], reach[last]], 1).astype("<u4")
    owner = key[first]
    for a, b in _groups(owner):
        yield int(owner[a]), pairs[a:b].tobytes()


def _batch_firsts(h: np.ndarray, c: np.ndarray, c2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As _firsts() for rows in the order of (key, lo) already, by one sort of two hashes in one.

    Should two triples meet in one value, some that aren't first count as first.
    """
    o = np.argsort(h * _C[0] + c, kind="stable")
    first = np.ones(len(o), bool)
    for x in (h[o], c[o], c2[o]):
        first[1:] &= x[1:] == x[:-1]
    first[1:] = ~first[1:]
    return o, first


def _firsts(h: np.ndarray, c: np.ndarray, c2: np.ndarray, key: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers in the order of (h, c, key, lo), and whether each is the first with its (h, c, c2)."""

    def ends(o: np.ndarray, *some: np.ndarray) -> np.ndarray:
        out = np.zeros(len(o), bool)
        for x in some:
            out[1:] |= x[o][1:] != x[o][:-1]
        out[:1] = True
        return out

    o = np.lexsort((lo, key, c, h))
    first = ends(o, h, c)
    if (ends(o, c2) & ~first).any():  # two contexts share a hash and only the other one tells them apart
        o = np.lexsort((lo, key, c2, c, h))
        first = ends(o, h, c, c2)
    return o, first


MIXED = "bucket int, key long, blob binary"


def _mixed_batch(rows: list[tuple]) -> pa.RecordBatch:
    b, k, x = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(b, pa.int32()), pa.array(k, pa.int64()), pa.array(x, pa.binary())], names=["bucket", "key", "blob"])


def _by_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[int], list[bytes]]]:
    """Rows of (bucket, key, blob) sorted by bucket, a bucket at a time."""
    at, keys, blobs = None, [], []
    for b in batches:
        for bucket, key, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            if at is not None and bucket != at:
                yield at, keys, blobs
                keys, blobs = [], []
            at = bucket
            keys.append(key)
            blobs.append(blob)
    if blobs:
        yield at, keys, blobs


def _pieces(b: pa.RecordBatch, window: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(keys, offsets into their texts, bytes end to end, starts) of about PIECE bytes; longer texts come in overlapping parts."""
    keys = b.column(0).to_numpy()
    order = np.argsort(keys, kind="stable")
    some: list[tuple[int, int, bytes]] = []
    size = 0

    def out():
        starts = np.cumsum([0, *(len(x[2]) for x in some)])
        return np.array([x[0] for x in some], np.int64), np.array([x[1] for x in some], np.int64), np.frombuffer(b"".join(x[2] for x in some), np.uint8), starts

    for k in order.tolist():
        text = b.column(1)[k].as_buffer()
        at = 0
        while True:
            part = text.slice(at, min(PIECE, len(text) - at)).to_pybytes()
            if len(part) >= window:
                some.append((int(keys[k]), at, part))
                size += len(part)
            if size >= PIECE:
                yield out()
                some, size = [], 0
            if at + PIECE >= len(text):
                break
            at += PIECE - window + 1
    if some:
        yield out()


def _travel(window: int, buckets: int):
    """Texts to anchors by bucket (bucket 0 up) and spans that an earlier text of the batch already has (bucket -1 - part of the key)."""

    def send(found: list[tuple]) -> pa.RecordBatch:
        key, lo, n, h, c, c2 = (np.concatenate(x) for x in zip(*found, strict=True))
        o, first = _batch_firsts(h, c, c2)
        again, o = o[~first], o[first]
        rows = [(-1 - k % buckets, k, x) for k, x in _spans(key[again], lo[again], lo[again] + n[again] + window - 1)]
        to = (h[o] >> np.uint64(20)) % np.uint64(buckets)
        o = o[np.argsort(to, kind="stable")]
        to = np.sort(to)
        for x, y in _groups(to):
            w = o[x:y]
            rows.append((int(to[x]), 0, _pack(h[w], c[w], c2[w], key[w], lo[w], n[w])))
        return _mixed_batch(rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found: list[tuple] = []
            for keys, base, data, starts in _pieces(b, window):
                doc, lo, n, h, c, c2 = anchors(data, starts, window)
                found.append((keys[doc], lo + base[doc], n, h, c, c2))
                if sum(len(x[0]) for x in found) >= HELD:
                    yield send(found)
                    found = []
            if found:
                yield send(found)

    return run


def _meet(window: int):
    """All anchors of a bucket: contexts that occur earlier give spans (bucket -1), anchors with several contexts give requests (bucket 0 up)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, keys, blobs in _by_bucket(batches):
            if bucket < 0:
                yield _mixed_batch([(-1, k, x) for k, x in zip(keys, blobs, strict=True)])
                continue
            h, c, c2, key, lo, n = _unpack(blobs)
            o, first = _firsts(h, c, c2, key, lo)
            again, o = o[~first], o[first]
            rows = [(-1, k, x) for k, x in _spans(key[again], lo[again], lo[again].astype(np.int64) + n[again] + window - 1)]
            hh = h[o]
            new = np.concatenate([[True], hh[1:] != hh[:-1]])
            group = np.cumsum(new) - 1
            crowd = np.bincount(group)[group]
            o, crowd = o[crowd > 1], crowd[crowd > 1]
            order = np.argsort(key[o], kind="stable")
            o, crowd = o[order], crowd[order]
            owner = key[o]
            for a, b in _groups(owner):
                w = o[a:b]
                rows.append((0, int(owner[a]), _pack(h[w], crowd[a:b] > CROWD, np.zeros(b - a), key[w], lo[w], n[w])))
            for at in range(0, len(rows), 20_000):
                yield _mixed_batch(rows[at : at + 20_000])

    return run


def _window_hash(text: np.ndarray, window: int) -> np.ndarray:
    up, back = _powers(len(text))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_TABLE[text] * up)])
    m = len(text) - window + 1
    return _mixed((sums[window : window + m] - sums[:m]) * back[:m])


def _contexts(window: int, buckets: int):
    """Requested contexts with their bytes, by bucket of the anchor; crowded anchors' windows each by a hash of their own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            parts: dict[int, list[tuple]] = {}
            seen: dict[bytes, bool] = {}
            gone: list[tuple[int, int]] = []
            keys = b.column(0).to_numpy()
            for k in np.argsort(keys, kind="stable").tolist():
                text, key = b.column(1)[k].as_buffer(), int(keys[k])
                h, crowded, _, _, lo, n = _unpack(b.column(2)[k].as_py())
                h, crowded, lo, n = (x[np.argsort(lo, kind="stable")] for x in (h, crowded, lo, n))
                for x, full, at, m in zip(h.tolist(), crowded.tolist(), lo.tolist(), n.tolist(), strict=True):
                    ctx = text.slice(at, m + window - 1).to_pybytes()
                    if not full:
                        parts.setdefault((x >> 20) % buckets, []).append((x, key, at, m, ctx))
                        continue
                    for q, y in enumerate(_window_hash(np.frombuffer(ctx, np.uint8), window).tolist()):
                        one = ctx[q : q + window]
                        if one in seen:
                            gone.append((key, at + q))
                        else:
                            seen[one] = True
                            parts.setdefault((y >> 20) % buckets, []).append((y, key, at + q, 1, one))
            rows = []
            if gone:
                g = np.array(gone, np.int64)
                rows = [(-1, k, x) for k, x in _spans(g[:, 0], g[:, 1], g[:, 1] + window)]
            for bucket, items in parts.items():
                h, key, lo, n, ctx = zip(*items, strict=True)
                head = _pack(np.array(h, np.uint64), *[np.zeros(len(h))] * 2, np.array(key, np.int64), np.array(lo), np.array(n))
                rows.append((bucket, 0, np.uint32(len(head)).tobytes() + head + b"".join(ctx)))
            yield _mixed_batch(rows)

    return run


def repeated_starts(contexts: list[bytes], counts: np.ndarray, key: np.ndarray, lo: np.ndarray, window: int) -> np.ndarray:
    """(row, offset) of the window starts whose window also starts earlier, over the first ``counts`` starts of each context.

    One suffix array over the contexts; neighbours that share ``window`` bytes
    are one string, and its least (key, position) is the one that stays.
    """
    size = np.array([len(x) for x in contexts])
    begin = np.cumsum(np.append(0, size[:-1] + 1))
    text = np.frombuffer(b"\0".join(contexts) + b"\0\0", np.uint8).astype(np.int64) + 2
    text[begin + size] = 1  # ends of contexts; one string stands for no other across them
    text[-1] = 0
    sa = suffix_array(text, 258)
    shared = permuted_common_prefixes(np.frombuffer(b"\0".join(contexts) + b"\0\0", np.uint8), sa, window)
    # a prefix that runs over the end of a context is cut there
    row = np.repeat(np.arange(len(contexts)), size + 1)
    left = np.append((begin + size)[row] - np.arange(len(row)), 0)
    before = np.full(len(text), 0, np.int64)
    before[sa[1:]] = sa[:-1]
    shared = np.minimum(shared, np.minimum(left, left[before]))
    string = np.cumsum(shared[sa] < window)
    owned = np.append(np.arange(len(row)) - begin[row] < counts[row], False)[sa]
    at, string = sa[owned], string[owned]
    r = row[at]
    off = at - begin[r]
    o = np.lexsort((lo[r] + off, key[r], string))
    later = np.append(False, string[o][1:] == string[o][:-1])
    return np.stack([r[o][later], off[o][later]], 1)


def _shared_parts(contexts: list[bytes], counts: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, first start, number of starts) of the contexts of which a window's hash occurs twice, cut to the starts from the first such to the last.

    Equal windows have equal hashes, so what is left out repeats nowhere.
    """
    size = np.array([len(x) for x in contexts])
    begin, ends = np.cumsum(size) - size, np.cumsum(counts)
    row = np.repeat(np.arange(len(counts)), counts)
    off = np.arange(ends[-1]) - (ends - counts)[row]
    h = _window_hash(np.frombuffer(b"".join(contexts), np.uint8), window)[begin[row] + off]
    o = np.argsort(h)
    twice = np.zeros(len(h), bool)
    same = h[o][1:] == h[o][:-1]
    twice[o[1:][same]] = True
    twice[o[:-1][same]] = True
    row, off = row[twice], off[twice]
    stretch = list(_groups(row))
    first, last = np.array([off[a] for a, _ in stretch], np.int64), np.array([off[b - 1] for _, b in stretch], np.int64)
    return np.array([row[a] for a, _ in stretch], np.int64), first, last - first + 1


def _solve(window: int):
    """Contexts of a bucket to spans: shards of about SHARD_BYTES, an anchor's contexts always in one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, keys, blobs in _by_bucket(batches):
            if bucket < 0:
                yield _mixed_batch([(-1, k, x) for k, x in zip(keys, blobs, strict=True)])
                continue
            heads, ctx = [], []
            for x in blobs:
                m = int(np.frombuffer(x, "<u4", 1)[0])
                heads.append(x[4 : 4 + m])
                n, at = _unpack([heads[-1]])[5], 4 + m
                for size in (n.astype(int) + window - 1).tolist():
                    ctx.append(x[at : at + size])
                    at += size
            h, _, _, key, lo, n = _unpack(heads)
            rows, first, n = _shared_parts(ctx, n.astype(np.int64), window)
            if not len(rows):
                continue
            ctx = [ctx[r][a : a + m + window - 1] for r, a, m in zip(rows.tolist(), first.tolist(), n.tolist(), strict=True)]
            h, key, lo = h[rows], key[rows], lo[rows].astype(np.int64) + first
            order = np.argsort(h, kind="stable")
            new = np.flatnonzero(np.concatenate([[True], h[order][1:] != h[order][:-1]]))
            total = np.cumsum(n[order] + window)
            cut, full = [0], SHARD_BYTES
            for g in new[1:].tolist():
                if total[g - 1] > full:
                    cut.append(g)
                    full = int(total[g - 1]) + SHARD_BYTES
            for a, b in zip(cut, [*cut[1:], len(order)], strict=True):
                w = order[a:b]
                found = repeated_starts([ctx[k] for k in w.tolist()], n[w], key[w], lo[w], window)
                k, at = key[w][found[:, 0]], lo[w][found[:, 0]] + found[:, 1]
                yield _mixed_batch([(-1, x, y) for x, y in _spans(k, at, at + window)])

    return run


def _cut(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, n, gone, runs, sha, spans = b.column(0), [], [], [], [], []
            for k in range(len(b)):
                text, blobs = b.column(1)[k].as_buffer(), b.column(2)[k].as_py()
                pairs = np.zeros((0, 2), np.uint32)
                if blobs:
                    p = np.frombuffer(b"".join(blobs), "<u4").reshape(-1, 2)
                    for _, joined in _spans(np.zeros(len(p), np.int64), p[:, 0], p[:, 1]):
                        pairs = np.frombuffer(joined, "<u4").reshape(-1, 2)
                digest, at = hashlib.sha256(), 0
                view = memoryview(text)
                for lo, hi in pairs.tolist():
                    digest.update(view[at:lo])
                    at = hi
                digest.update(view[at:])
                n.append(len(text))
                gone.append(int((pairs[:, 1].astype(np.int64) - pairs[:, 0]).sum()))
                runs.append(len(pairs))
                sha.append(digest.hexdigest())
                spans.append([{"lo": x, "hi": y} for x, y in pairs.tolist()])
            kind = pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))
            yield pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.int64()), pa.array(sha, pa.string()), pa.array(spans, kind)], names=["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"])

    return run


def repeated_bytes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 100) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256, spans array<struct<lo, hi>>) of each document's UTF-8 bytes.

    A byte is removed when a string of ``window`` bytes that covers it also
    starts earlier: in a document of a smaller id, or before it in the same.
    Texts are judged as they are given. Windows are grouped by their anchor,
    the least hash of 32 bytes in them. Contexts of an anchor that are the same
    are settled by two 64-bit hashes, the first staying; where an anchor has several, a
    suffix array over the shard settles their windows. Only the first of equal
    contexts leaves a batch of texts, so a passage that all documents share
    travels once a batch, and the windows of anchors with very many different
    contexts are dealt out one by one.

    Null texts are empty. Rows that repeat an id and its text are one document;
    null ids come last. An empty table gives no rows; other columns are
    ignored. ``window`` is at least 40, at most 287.
    """
    if not 40 <= window <= 287:
        raise ValueError("window must be from 40 to 287")
    spark, s = docs.sparkSession, Scratch(docs.sparkSession)
    text = keyed(docs, F.coalesce(F.col(text_col), F.lit("")), id_col).select("_key", id_col, F.col("_text").cast("binary").alias("_bytes"))
    # as many buckets as the bytes ask for, so that what a bucket gathers doesn't grow with the input
    size = text.agg(F.sum(F.octet_length("_bytes"))).first()[0] or 0
    buckets = max(8 * sized_partitions(spark), -(-size // BUCKET_BYTES))
    parts = sized_partitions(spark, -(-buckets // 8))
    sent = text.select("_key", "_bytes").mapInArrow(_travel(window, buckets), MIXED)
    met = s.table(sent.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_meet(window), MIXED), "met")
    asked = met.where("bucket >= 0").groupBy("key").agg(F.collect_list("blob").alias("_blobs"))
    fetched = text.join(asked.hint("shuffle_hash"), text["_key"] == asked["key"]).select("_key", "_bytes", "_blobs")
    solved = fetched.mapInArrow(_contexts(window, buckets), MIXED).repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_solve(window), MIXED)
    solved = s.table(solved, "solved")
    spans = met.where("bucket < 0").unionByName(solved).groupBy("key").agg(F.collect_list("blob").alias("_spans"))
    out = text.join(spans.hint("shuffle_hash"), text["_key"] == spans["key"], "left").select(F.col(id_col).alias("id"), "_bytes", "_spans")
    return out.mapInArrow(_cut(window), "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<lo:long,hi:long>>").withColumnRenamed("id", id_col)


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 100) -> DataFrame:
    """(id, kept binary): what is left of each document's bytes. A span may end within a character, so bytes are returned."""
    found = repeated_bytes(docs, id_col, text_col, window).select(F.col(id_col).alias("_sid"), "spans")
    text = keyed(docs, F.coalesce(F.col(text_col), F.lit("")), id_col).select(id_col, F.col("_text").cast("binary").alias("b"))
    joined = text.join(found, F.col(id_col).eqNullSafe(F.col("_sid")))
    ends = F.concat(F.transform("spans", lambda x: x["lo"]), F.array(F.octet_length("b").cast("long")))
    begins = F.concat(F.array(F.lit(0).cast("long")), F.transform("spans", lambda x: x["hi"]))
    kept = F.transform(F.arrays_zip(begins.alias("a"), ends.alias("z")), lambda x: F.hex(F.substring(F.col("b"), (x["a"] + 1).cast("int"), (x["z"] - x["a"]).cast("int"))))
    return joined.select(id_col, F.unhex(F.array_join(kept, "")).alias("kept"))
