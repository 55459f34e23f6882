"""Byte-level BPE: merge ranks in a priority queue over a doubly linked symbol list."""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import small_slices

#: Fixed value: the split pattern of byte-level BPE vocabularies.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in a byte-level vocabulary."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class Pieces(dict):
    """Results by piece, made when first asked for; of two generations of ``most`` / 2 pieces the older goes when the newer is full.

    So pieces that are asked for again and again stay, and memory is bounded.
    Pieces of over 64 characters aren't kept.
    """

    def __init__(self, make: Callable[[str], tuple[str, int, bytes]], most: int):
        super().__init__()
        self.make, self.half, self.old = make, max(1, most // 2), {}

    def __missing__(self, word: str) -> tuple[str, int, bytes]:
        got = self.old.get(word) or self.make(word)
        if len(self) >= self.half:
            self.old = dict(self)
            self.clear()
        if len(word) <= 64:
            self[word] = got
        return got


class ByteBpe:
    """A tokenizer from the JSON of a byte-level BPE file; encodes as that file's library does.

    ``words`` bounds the number of pieces whose ids are kept for the next time.
    """

    def __init__(self, spec: str, words: int = 240_000):
        d = json.loads(spec)
        model = d["model"]
        if model["type"] != "BPE" or model.get("byte_fallback") or model.get("unk_token") or d.get("normalizer"):
            raise ValueError("only byte-level BPE without a normalizer is known")
        sym = byte_symbols()
        raw = {c: bytes([b]) for b, c in enumerate(sym)}
        self.vocab = model["vocab"]
        self.byte_ids = [self.vocab[c] for c in sym]
        self.bytes_of = {i: b"".join(raw[c] for c in t) for t, i in self.vocab.items()}
        # by left id: right id to rank; made has the id that each rank's merge gives
        self.ranks: list[dict[int, int]] = [{} for _ in range(max(self.vocab.values()) + 1)]
        self.made: list[int] = []
        for rank, m in enumerate(model["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            self.ranks[self.vocab[a]].setdefault(self.vocab[b], rank)
            self.made.append(self.vocab[a + b])
        added = {t["content"]: t["id"] for t in d.get("added_tokens", [])}
        self.bytes_of |= {i: t.encode() for t, i in added.items()}
        self.added = added
        self.cut = regex.compile("|".join(map(regex.escape, sorted(added, key=len, reverse=True)))) if added else None
        self.split = regex.compile(SPLIT)
        self.known = Pieces(self.make, words)

    def encode_piece(self, data: bytes) -> list[int]:
        """Ids of one piece: the pair of least rank, leftmost first, is merged until none is left.

        The queue holds rank and place as one number. An entry is stale when
        the pair now at its place has another rank or none.
        """
        byte_ids, ranks, made_by = self.byte_ids, self.ranks, self.made
        ids = [byte_ids[b] for b in data]
        n = len(ids)
        if n < 2:
            return ids
        queue = [r << 40 | k for k in range(n - 1) if (r := ranks[ids[k]].get(ids[k + 1])) is not None]
        if not queue:
            return ids
        heapq.heapify(queue)
        nxt, prv = list(range(1, n + 1)), list(range(-1, n - 1))
        pop, push = heapq.heappop, heapq.heappush
        while queue:
            at = pop(queue)
            k = at & 0xFFFFFFFFFF
            left, j = ids[k], nxt[k]
            if left < 0 or j == n or ranks[left].get(ids[j]) != at >> 40:
                continue
            ids[k] = left = made_by[at >> 40]
            ids[j] = -1
            after, before = nxt[j], prv[k]
            nxt[k] = after
            if after < n:
                prv[after] = k
                if (r := ranks[left].get(ids[after])) is not None:
                    push(queue, r << 40 | k)
            if before >= 0 and (r := ranks[ids[before]].get(left)) is not None:
                push(queue, r << 40 | before)
        return [i for i in ids if i >= 0]

    def make(self, word: str) -> tuple[str, int, bytes]:
        """(ids joined by commas, number of ids, decoded bytes) of one piece of the split."""
        ids = self.encode_piece(word.encode("utf-8", "replace"))
        return ",".join(map(str, ids)), len(ids), self.decode_bytes(ids)

    def pieces(self, text: str) -> list[tuple[str, int, bytes]]:
        if not self.cut or not self.cut.search(text):
            return list(map(self.known.__getitem__, self.split.findall(text)))
        out, at = [], 0
        for m in self.cut.finditer(text):
            out += map(self.known.__getitem__, self.split.findall(text[at : m.start()]))
            i = self.added[m.group()]
            out.append((str(i), 1, self.bytes_of[i]))
            at = m.end()
        return out + list(map(self.known.__getitem__, self.split.findall(text[at:])))

    def encode(self, text: str | None) -> list[int]:
        return [int(i) for p in self.pieces(text or "") for i in p[0].split(",")]

    def decode_bytes(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))

    def decode(self, ids: list[int]) -> str:
        """Vocabulary strings joined; ids outside the vocabulary give nothing; bytes that aren't UTF-8 give U+FFFD."""
        return b"".join(self.bytes_of.get(i, b"") for i in ids).decode("utf-8", "replace")


_LOADED: dict[int, ByteBpe] = {}


def _loaded(spec: str) -> ByteBpe:
    """One tokenizer for each worker process."""
    k = hash(spec)
    if k not in _LOADED:
        _LOADED.clear()
        _LOADED[k] = ByteBpe(spec)
    return _LOADED[k]


def read_spec(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()


def bpe_encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) of each row's whole text; a null text is empty and has no ids.

    ``vocabulary`` is the path of a byte-level BPE file, read by the driver; its
    size is that of the vocabulary and doesn't depend on the rows.
    """
    spec = docs.sparkSession.sparkContext.broadcast(read_spec(vocabulary))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = _loaded(spec.value)
        for b in small_slices(batches):
            ids = [bpe.encode(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["id", "ids"])

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t")).mapInArrow(run, f"id {docs.schema[id_col].dataType.simpleString()}, ids array<int>").withColumnRenamed("id", id_col)


def bpe_decode(ids: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, text) of rows of ids; null ids give an empty text."""
    spec = ids.sparkSession.sparkContext.broadcast(read_spec(vocabulary))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = _loaded(spec.value)
        for b in batches:
            text = [bpe.decode(x or []) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(text, pa.string())], names=["id", "text"])

    return ids.select(F.col(id_col).alias("id"), F.col(ids_col).alias("x")).mapInArrow(run, f"id {ids.schema[id_col].dataType.simpleString()}, text string").withColumnRenamed("id", id_col)


def bpe_digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256) of each row, and its ids array<int> ``with_ids``: encoded, then decoded from the ids.

    Narrow: nothing is shuffled. Repeated rows give a row each, null ids pass
    through, an empty table gives no rows, other columns are ignored.
    """
    spec = docs.sparkSession.sparkContext.broadcast(read_spec(vocabulary))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = _loaded(spec.value)
        for b in small_slices(batches):
            n, ids_sha, text_sha, every = [], [], [], []
            for t in b.column(1).to_pylist():
                got = bpe.pieces(t or "")
                ids, counts, data = zip(*got, strict=True) if got else ((), (), ())
                n.append(sum(counts))
                joined = ",".join(ids)
                ids_sha.append(hashlib.sha256(joined.encode()).hexdigest())
                if with_ids:
                    every.append(np.fromstring(joined, np.int32, sep=",") if joined else np.zeros(0, np.int32))
                text_sha.append(hashlib.sha256(b"".join(data).decode("utf-8", "replace").encode()).hexdigest())
            cols = {"id": b.column(0), "n_tokens": pa.array(n, pa.int64()), "ids_sha256": pa.array(ids_sha, pa.string()), "decoded_sha256": pa.array(text_sha, pa.string())}
            if with_ids:
                cols["ids"] = pa.array(every, pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

    kind = docs.schema[id_col].dataType.simpleString()
    shape = f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if with_ids else "")
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t")).mapInArrow(run, shape).withColumnRenamed("id", id_col)
