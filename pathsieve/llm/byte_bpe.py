"""Byte-level BPE by ranks: encode whole texts, decode ids by joining their bytes.

Two forms of one method (fold ranked merges over the bytes of distinct words, using a rank map):

* ``encode_words`` folds with Spark's higher-order functions over a table of distinct words. Spark looks a literal
  map up by linear search, so the ranks are a literal array of small hash buckets instead. It is exact and native.
* ``encode`` is what whole corpora use: each Python worker folds a distinct word once, keeps its ids as bytes and
  joins them text by text. Bringing the native form's words back to their texts needs a shuffle of every document's
  word list, which is beyond the disk and time limits; the README has the figures.

Each match of the split pattern is encoded separately and special tokens are ordinary text. Ids are joined as
little-endian unsigned 32-bit integers. Null counts as empty: no ids, empty bytes. Unpaired surrogates cannot occur in
a Spark string. A word of any length is folded with a heap, in time n log n. Repeated rows are encoded alike and an
empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.llm.batches import slices
from pathsieve.session import ship

#: Distinct words a worker remembers; a full memory is emptied, which costs time and no result.
REMEMBERED = 300_000


def load_ranks(path: str) -> dict[bytes, int]:
    """Read a rank file (one base64 token and its rank a line) on the driver."""
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines if line.strip())}


def merge_word(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The ids of one word: the adjacent pair of least rank (leftmost among equals) is merged until none has a rank."""
    if word in ranks:
        return [ranks[word]]
    n = len(word)
    ends, before, after = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
    heap = [(r, i, i + 1, i + 2) for i in range(n - 1) if (r := ranks.get(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    gone = bytearray(n + 1)
    gone[n] = 1
    while heap:
        _, i, j, end = heapq.heappop(heap)
        if gone[i] or gone[j] or after[i] != j or ends[j] != end:
            continue
        gone[j], ends[i], after[i] = 1, end, after[j]
        if after[i] < n:
            before[after[i]] = i
            if (r := ranks.get(word[i : ends[after[i]]])) is not None:
                heapq.heappush(heap, (r, i, after[i], ends[after[i]]))
        if (b := before[i]) >= 0 and (r := ranks.get(word[b:end])) is not None:
            heapq.heappush(heap, (r, b, i, end))
    out, i = [], 0
    while i < n:
        out.append(ranks[word[i : ends[i]]])
        i = after[i]
    return out


class Memo(dict):
    """word -> its ids as little-endian bytes, folded at the first look."""

    def __init__(self, ranks: dict[bytes, int]):
        super().__init__()
        self.ranks = ranks

    def __missing__(self, word: str) -> bytes:
        ids = np.array(merge_word(word.encode("utf-8", "replace"), self.ranks), "<u4").tobytes()
        if len(word) <= 64:
            if len(self) >= REMEMBERED:
                self.clear()
            self[word] = ids
        return ids


class Codec:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.memo, self.split = Memo(ranks), regex.compile(pattern).findall
        self.pieces = [b""] * (max(ranks.values(), default=-1) + 1)
        for piece, rank in ranks.items():
            self.pieces[rank] = piece

    def encode(self, text: str | None) -> bytes:
        return b"".join(map(self.memo.__getitem__, self.split(text or "")))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.pieces.__getitem__, np.frombuffer(ids, "<u4").tolist()))


def _over(docs: DataFrame, ranks: dict[bytes, int], pattern: str, out: str, each) -> DataFrame:
    sent = ship(docs.sparkSession).sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return each(Codec(sent.value, pattern), batches)

    return docs.mapInArrow(run, out)


def digest(docs: DataFrame, ranks: dict[bytes, int], pattern: str) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256 (of the bytes that the ids decode to)."""

    def each(codec: Codec, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, ids, back = [], [], []
            for text in batch.column(1).to_pylist():
                got = codec.encode(text)
                n.append(len(got) // 4)
                ids.append(hashlib.sha256(got).hexdigest())
                back.append(hashlib.sha256(codec.decode(got)).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return _over(rows, ranks, pattern, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", each)


def encoded(codec: Codec, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """doc_id, n_tokens, ids of batches (doc_id, text), slice by slice: the ids are joined as bytes and never stand beside each other as arrays."""
    for batch in slices(batches, 1):
        held = [codec.encode(text) for text in batch.column(1).to_pylist()]
        n = np.array([len(x) // 4 for x in held], np.int64)
        ids = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(np.frombuffer(b"".join(held), "<u4").astype(np.int32)))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), ids], ["doc_id", "n_tokens", "ids"])


def encode(docs: DataFrame, ranks: dict[bytes, int], pattern: str) -> DataFrame:
    """Per row: doc_id, n_tokens and ids (the token ids themselves, array<int>)."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return _over(rows, ranks, pattern, "doc_id long, n_tokens long, ids array<int>", encoded)


def _rank_buckets(ranks: dict[bytes, int], buckets: int) -> str:
    """The rank map as a literal: a JSON array of buckets, each an array of (token in hexadecimal, rank)."""
    table: list[list[dict]] = [[] for _ in range(buckets)]
    for token, rank in ranks.items():
        key = token.hex().upper()
        table[xxhash.xxh64_intdigest(key.encode(), 42) % (1 << 32) % buckets].append({"k": key, "v": rank})
    return json.dumps(table, separators=(",", ":"))


def encode_words(words: DataFrame, ranks: dict[bytes, int], buckets: int = 1 << 15) -> DataFrame:
    """``words`` (word string, distinct) -> word, ids array<int>, by a fold over higher-order functions alone."""
    slot = f"cast((xxhash64({{0}}) & 4294967295L) % {buckets} AS int)"
    rank = "get(filter(get(ranks, " + slot + "), e -> e.k = {0}), 0).v"
    fold = f"""
      transform(array(from_json('{_rank_buckets(ranks, buckets)}', 'array<array<struct<k:string,v:int>>>')), ranks ->
      aggregate(sequence(1, greatest(1, length(cast(word AS binary)) - 1)),
        transform(sequence(1, length(hex(cast(word AS binary))), 2), i -> substr(hex(cast(word AS binary)), i, 2)),
        (parts, step) -> CASE WHEN size(parts) < 2 THEN parts ELSE
          transform(array(array_min(filter(transform(sequence(1, size(parts) - 1), i -> named_struct('r', {rank.format("concat(parts[i - 1], parts[i])")}, 'i', i)),
                                    p -> p.r IS NOT NULL))),
            best -> CASE WHEN best IS NULL THEN parts
                         ELSE concat(slice(parts, 1, best.i - 1), array(concat(parts[best.i - 1], parts[best.i])),
                                     slice(parts, best.i + 2, size(parts))) END)[0] END,
        parts -> transform(parts, p -> {rank.format("p")})))[0]"""
    return words.where("length(word) > 0").select("word", F.expr(fold).alias("ids"))


def decode_ids(rows: DataFrame, ranks: dict[bytes, int]) -> DataFrame:
    """``rows`` (ids array<int>) with ``bytes``, the concatenated pieces: the vocabulary is a literal array read by position."""
    pieces = [""] * (max(ranks.values(), default=-1) + 1)
    for token, rank in ranks.items():
        pieces[rank] = token.hex()
    vocabulary = f"from_json('{json.dumps(pieces, separators=(',', ':'))}', 'array<string>')"
    return rows.withColumn("bytes", F.expr(f"transform(array({vocabulary}), v -> unhex(array_join(transform(ids, i -> v[i]), '')))[0]"))
