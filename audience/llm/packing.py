"""Token ids as fixed-size rows: best-fit-decreasing packing, cumulative segment lengths and position resets.

Documents are encoded, overlong ones are split without loss, and the pieces are dealt into shards of bounded
size. In a shard the pieces are placed by falling length, each into the row with the least room that still
takes it; a segment tree over the room left finds that row.
"""

from __future__ import annotations

import base64
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.bpe import TwoGenerations
from audience.llm.common import batch, ship, table

ROW_TOKENS, END_ID, PAD_ID = 2048, 50256, 50256
VOCABULARY = "byte_bpe_50k.tiktoken"
#: Bytes of text of a shard, and words that a worker keeps.
SHARD_BYTES, KEPT_WORDS = 12 << 20, 600_000
#: Ids are written as little-endian unsigned integers of this many bytes.
ID_BYTES = 2

_PACKED = "shard int, row int, n_tokens int, n_segments int, ids binary, cu_seqlens array<int>, position_resets array<int>, doc_ids array<bigint>, pieces array<int>"


class Encoder:
    """Byte-level BPE; a space before a word is where tokens never join, so words are looked up one by one."""

    def __init__(self, path: str | None = None):
        from audience import _tokenizer_assets
        import tiktoken

        with open(path or _tokenizer_assets.path(VOCABULARY), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.library = tiktoken.Encoding("words", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.words = TwoGenerations(KEPT_WORDS)

    def word(self, word: str) -> bytes:
        if (ids := self.words.find(word)) is None:
            ids = np.array(self.library.encode_ordinary(word), "<u2").tobytes()
            self.words.put(word, ids)
        return ids

    def __call__(self, text: str | None) -> bytes:
        """Ids of a text, two bytes each; runs of spaces take the whole text through the library."""
        if not text:
            return b""
        if "  " in text:
            return np.array(self.library.encode_ordinary(text), "<u2").tobytes()
        first, *rest = text.split(" ")
        get, word = self.words.get, self.word
        return b"".join([word(first) if first else b"", *[get(w := f" {x}") or word(w) for x in rest]])


@lru_cache(maxsize=2)
def encoder(path: str | None) -> Encoder:
    return Encoder(path)


class CapacityTree:
    """Counts of rows by room left, from 0 to `most`; finds the least room that is at least what is asked."""

    def __init__(self, most: int):
        self.size = 1 << most.bit_length()
        self.count = [0] * (2 * self.size)

    def add(self, room: int, by: int = 1) -> None:
        k = room + self.size
        while k:
            self.count[k] += by
            k >>= 1

    def least(self, wanted: int) -> int:
        """-1 if no row has the room."""
        k = wanted + self.size
        if self.count[k]:
            return wanted
        while k > 1:
            if not k & 1 and self.count[k + 1]:
                k += 1
                break
            k >>= 1
        else:
            return -1
        while k < self.size:
            k = 2 * k if self.count[2 * k] else 2 * k + 1
        return k - self.size


def best_fit(sizes: list[int], capacity: int) -> list[list[int]]:
    """Item numbers of each row: items by falling size (then number), each into the fullest row that takes it."""
    tree, open_rows, rows = CapacityTree(capacity), {}, []
    for item in sorted(range(len(sizes)), key=lambda k: (-sizes[k], k)):
        size = sizes[item]
        room = tree.least(size)
        if room < 0:
            rows.append([item])
            row, room = len(rows) - 1, capacity
        else:
            row = open_rows[room].pop()
            tree.add(room, -1)
            rows[row].append(item)
        tree.add(room - size)
        open_rows.setdefault(room - size, []).append(row)
    return rows


class _Pieces:
    def __init__(self, path, capacity, end_id):
        self.path, self.capacity, self.end_id = path, capacity, end_id

    def __call__(self, batches):
        encode = encoder(self.path)
        schema = pa.schema([("row_key", pa.int64()), ("doc_id", pa.int64()), ("piece", pa.int32()), ("ids", pa.binary())])
        end = b"" if self.end_id is None else np.array([self.end_id], "<u2").tobytes()
        step = self.capacity * ID_BYTES
        for b in batches:
            rows = []
            for key, doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                ids = encode(text.as_py()) + end
                rows += [(key, doc, k, ids[at : at + step]) for k, at in enumerate(range(0, len(ids), step))]
            if rows:
                yield batch(schema, *zip(*rows))


def _pack(capacity, pad_id):
    def pack(shard: pd.DataFrame) -> pd.DataFrame:
        shard = shard.sort_values(["row_key", "piece"], kind="stable")
        ids, docs, pieces = shard["ids"].tolist(), shard["doc_id"].tolist(), shard["piece"].tolist()
        sizes = [len(x) // ID_BYTES for x in ids]
        pad = np.array([pad_id], "<u2").tobytes()
        out = []
        for n, row in enumerate(best_fit(sizes, capacity)):
            ends = np.cumsum([0, *(sizes[k] for k in row)]).tolist()
            doc_ids = [None if pd.isna(docs[k]) else int(docs[k]) for k in row]
            out.append((int(shard["shard"].iloc[0]), n, ends[-1], len(row), b"".join([ids[k] for k in row]) + pad * (capacity - ends[-1]), ends, ends[:-1], doc_ids, [pieces[k] for k in row]))
        return pd.DataFrame(out, columns=[f.split()[0] for f in _PACKED.split(", ")])

    return pack


def pack(docs: DataFrame, capacity: int = ROW_TOKENS, end_id: int | None = END_ID, pad_id: int = PAD_ID, path: str | None = None, id_col: str = "doc_id", text_col: str = "text", shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """One row per packed sequence of `capacity` ids, padded at its end.

    ids: little-endian 16-bit; cu_seqlens: 0 and the end of each segment; position_resets: where positions start
    again at 0; doc_ids, pieces: whose segment it is, and its number within a split document. Every document,
    null and empty too, ends with end_id (None: no such id; documents without ids then leave no segment).
    """
    ship(docs.sparkSession)
    size = docs.agg(F.sum(F.octet_length(F.col(text_col).cast("string")))).first()[0] or 0
    shards = -(-size // shard_bytes) or 1
    rows = docs.select(F.monotonically_increasing_id().alias("row_key"), F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    pieces = rows.mapInArrow(_Pieces(path, capacity, end_id), "row_key bigint, doc_id bigint, piece int, ids binary")
    dealt = pieces.withColumn("shard", F.pmod(F.xxhash64("row_key", "piece"), F.lit(shards)).cast("int"))
    return dealt.groupBy("shard").applyInPandas(_pack(capacity, pad_id), _PACKED)


def unpack(packed: DataFrame) -> DataFrame:
    """(doc_id, piece, ids) of every segment: what pack() was given, token for token."""
    one = F.explode(F.sequence(F.lit(1), F.col("n_segments"))).alias("k")
    start, end = (F.element_at("cu_seqlens", F.col("k") + i) for i in (0, 1))
    return packed.where("n_segments > 0").select("*", one).select(F.element_at("doc_ids", F.col("k")).alias("doc_id"), F.element_at("pieces", F.col("k")).alias("piece"), F.substring("ids", start * ID_BYTES + 1, (end - start) * ID_BYTES).alias("ids"))


def positions(cu_seqlens, capacity: int = ROW_TOKENS) -> np.ndarray:
    """Position ids of a row: they start at 0 with every segment, and at 0 with the padding."""
    out = np.arange(capacity)
    for start in cu_seqlens:
        out[start:] = np.arange(capacity - start)
    return out


def write_packed(packed: DataFrame, path: str) -> None:
    """Rows as Parquet, uncompressed where ids are: the id matrix of a file is its ids column, row after row."""
    packed.write.option("parquet.enable.dictionary", "false").parquet(path)


def matrix(rows, capacity: int = ROW_TOKENS) -> np.ndarray:
    """The id matrix of some packed rows."""
    return np.frombuffer(b"".join(bytes(r.ids) for r in rows), "<u2").reshape(-1, capacity)


def op5_packed_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as packed rows."""
    return pack(table(spark, sf_dir, "documents"))
