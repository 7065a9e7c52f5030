"""BPE encoding and decoding with reuse of content-defined chunks.

A rolling hash cuts each text where its content says so, so passages that documents share fall into equal
chunks, whatever stands before them. A worker process encodes a distinct chunk once (its words by a memo of words)
and keeps it for all tasks it runs; nothing is sent between workers, as ids are as long as the text they stand for.
Of words only those that a second batch has are kept.
A word that a cut goes through is open at the join: it is encoded again in a window with the word on either side,
and the window is widened, from one word to 4, 16 and so on up to the whole text, until it begins and ends with the
ids that its outermost words have by themselves.

White space is where this vocabulary forgets its context (it is dropped, and merges never cross it), so a
window that starts and ends at white space and agrees there settles the join exactly.
"""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.common import batch, ship, table, take_over

#: Mean bytes of a chunk is 2 ** CHUNK_BITS; the hash sees 16 bytes.
CHUNK_BITS = 11
#: Entries and bytes that a worker keeps at most, of words and of chunks; when full, the older half goes.
KEPT_WORDS, KEPT_BYTES = 900_000, 48 << 20
#: Places (a power of two) where a word leaves a mark when it is first seen; all are cleared once half of them are taken.
MARKS = 1 << 22
#: Words given to the library at once; what it returns for each is far larger than the ids.
AT_ONCE = 4096
VOCABULARY = "word_bpe_49k.json"

_GEAR = np.random.default_rng(20240131).integers(0, 1 << 32, 256, dtype=np.uint32)
#: Letters and then signs only: two tokens that don't merge.
_PUNCTUATED = re.compile(rb"([a-z]+)([^a-z0-9'A-Z\x80-\xff]+)").fullmatch
_SPACE = b" \t\n\r\x0b\x0c"


def default_vocabulary() -> str:
    """Where the installed public vocabulary lies; called on the executors too, as the path may differ there."""
    from audience import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def cut_points(data: bytes, bits: int = CHUNK_BITS) -> list[int]:
    """Ends of the content-defined chunks of UTF-8 text, the last being its length."""
    if not data:
        return []
    b = np.frombuffer(data, np.uint8)
    h = _GEAR[b]
    for step in (1, 2, 4, 8):
        h[step:] += h[:-step] << np.uint32(step)
    at = np.flatnonzero(h[:-1] >> np.uint32(32 - bits) == 0) + 1
    at = at[(b[at] & 0xC0) != 0x80]
    return [*at.tolist(), len(data)]


class TwoGenerations(dict):
    """A cache that forgets what was not used since it was last half full."""

    def __init__(self, weight: int, weigh=lambda value: 1):
        super().__init__()
        self.weight, self.weigh, self.used, self.old = weight, weigh, 0, {}

    def find(self, key):
        value = self.get(key)
        if value is None and (value := self.old.get(key)) is not None:
            self.put(key, value)
        return value

    def put(self, key, value):
        if self.used * 2 >= self.weight:
            self.old = dict(self)
            self.clear()
            self.used = 0
        self[key] = value
        self.used += self.weigh(value)


class Codec:
    """Encodes and decodes exactly as the tokenizers library does with this vocabulary."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.words = TwoGenerations(KEPT_WORDS)
        self.now: dict[bytes, bytes] = {}  # of the batch at hand
        self.marks, self.marked = bytearray(MARKS), 0
        self.chunks = TwoGenerations(KEPT_BYTES, lambda x: 3000 + len(x[2]) if x else 500)
        self.tokens = [self.library.decode([i], skip_special_tokens=False).encode() for i in range(self.library.get_vocab_size())]

    def decode(self, ids: bytes) -> bytes:
        """The library has no decoder for this vocabulary: it sets a space between the tokens."""
        return b" ".join([self.tokens[i] for i in memoryview(ids).cast("I")])

    def by_library(self, texts: list[bytes]) -> list[bytes]:
        return [array("I", e.ids).tobytes() for e in self.library.encode_batch_fast([t.decode("utf-8", "replace") for t in texts], add_special_tokens=False)]

    def learn(self, words) -> None:
        """Have the ids of single words at hand. Punctuation after letters is a token of its own, so it is looked up apart."""
        new = [w for w in words if not self._at_hand(w)]
        split = [(w, m) for w in new if (m := _PUNCTUATED(w))]
        plain = dict.fromkeys(w for w in new if not _PUNCTUATED(w))
        plain.update((x, None) for _, m in split for x in m.groups() if not self._at_hand(x))
        plain = list(plain)
        for at in range(0, len(plain), AT_ONCE):
            for w, ids in zip(plain[at : at + AT_ONCE], self.by_library(plain[at : at + AT_ONCE])):
                self._learnt(w, ids)
        for w, m in split:
            self.now[w] = self.now[m[1]] + self.now[m[2]]

    def _at_hand(self, word: bytes) -> bool:
        if word not in self.now:
            if (known := self.words.find(word)) is None:
                return False
            self.now[word] = known
        return True

    def _learnt(self, word: bytes, ids: bytes) -> None:
        """Kept for the batch, and for good from the second time on."""
        self.now[word] = ids
        place = hash(word) & (MARKS - 1)
        if self.marks[place]:
            self.words.put(word, ids)
            return
        if self.marked * 2 >= MARKS:
            self.marks, self.marked = bytearray(MARKS), 0
        self.marks[place] = 1
        self.marked += 1

    def word(self, word: bytes) -> bytes:
        """Ids of one word."""
        if not self._at_hand(word):
            self._learnt(word, self.by_library([word])[0])
        return self.now[word]

    def chunk(self, data: bytes) -> tuple:
        """Of a chunk: first word and ids, ids of the inner words, last word and ids, number of words, white space at either end, second word and last but one."""
        found = data.split()
        if not found:
            return ()
        known = [self.now.get(w) or self.word(w) for w in found]
        two = len(found) > 1
        return found[0], known[0], b"".join(known[1:-1]), found[-1], known[-1], len(found), data[:1] in _SPACE, data[-1:] in _SPACE, found[1] if two else b"", found[-2] if two else b""

    def settle(self, joins: list[tuple[bytes, bytes, bytes]]) -> list[bytes | None]:
        """Ids of words that a cut went through, each given with the word on either side (empty at an end of the text).

        A join is encoded between its neighbours; it holds when the window begins and ends with the very ids
        that the neighbours have alone. None: it doesn't, and needs a wider window.
        """
        out = []
        for (left, word, right), ids in zip(joins, self.by_library([b" ".join(x for x in j if x) for j in joins])):
            a, z = self.word(left) if left else b"", self.word(right) if right else b""
            agrees = ids.startswith(a) and ids.endswith(z) and len(ids) >= len(a) + len(z)
            out.append(ids[len(a) : len(ids) - len(z)] if agrees else None)
        return out

    def widen(self, text: bytes) -> bytes:
        """Ids of a text some of whose joins don't agree at one word: runs of 4, 16, ... words, until the runs do.

        A run holds if it and what follows it, encoded together, are what each gives alone; else both are one run.
        """
        words, size = text.split(), 4
        while size < len(words):
            runs = [b" ".join(words[k : k + size]) for k in range(0, len(words), size)]
            alone = self.by_library(runs)
            both = self.by_library([x + b" " + y for x, y in zip(runs, runs[1:])])
            if all(x + y == z for x, y, z in zip(alone, alone[1:], both)):
                return b"".join(alone)
            size *= 4
        return self.by_library([text])[0]

    def encode_batch(self, texts: list[bytes | None]) -> list[bytes]:
        """The ids of each text as little-endian 32-bit integers; null is empty."""
        self.now = {}
        parts, whole = [], []
        for t in texts:
            t = t or b""
            t = t if b"<|" in t else t.lower()  # the library lowers letters anyway, but for what spells a special token
            a, own = 0, []
            for z in cut_points(t):
                own.append(t[a:z])
                a = z
            parts.append(own)
            whole.append(t)
        fresh = dict.fromkeys(c for own in parts for c in own if self.chunks.find(c) is None)
        self.learn({w for c in fresh for w in c.split()})
        local = {c: self.chunk(c) for c in fresh}
        joins: dict[tuple, bytes | None] = {}
        made = [self._assemble(own, local, joins) for own in parts]
        self.learn({w for j in joins for w in (j[0], j[2]) if w})
        for j, ids in zip(list(joins), self.settle(list(joins))):
            joins[j] = ids
        for c in fresh:
            self.chunks.put(c, local[c])
        out = []
        for text, own in zip(whole, made):
            ids = [joins[x] if type(x) is tuple else x for x in own]
            out.append(self.widen(text) if None in ids else b"".join(ids))
        self.now = {}
        return out

    def _assemble(self, chunks: list[bytes], local: dict, joins: dict) -> list:
        """Ids of a text's chunks in order, with a place (left word, word, right word) for every word that a cut went through."""
        out, cut, left = [], b"", b""  # cut: what stands open of a word at the end of the last chunk

        def close(right: bytes) -> None:
            nonlocal cut
            if cut:
                joins[(left, cut, right)] = b""
                out.append((left, cut, right))
                cut = b""

        for c in chunks:
            x = local[c] if c in local else self.chunks.find(c)
            if not x:  # white space only
                close(b"")
                continue
            first, first_ids, inner, last, last_ids, n, starts, ends, second, before = x
            if starts:
                close(first)
            if n == 1:
                if ends and not cut:
                    out.append(first_ids)
                else:
                    left, cut = left if cut else b"", cut + first
                    if ends:
                        close(b"")
                continue
            if cut:
                cut += first
                close(second)
            else:
                out.append(first_ids)
            out.append(inner)
            if ends:
                out.append(last_ids)
            else:
                cut, left = last, before
        close(b"")
        return out


@lru_cache(maxsize=2)
def codec(path: str | None) -> Codec:
    """The worker's codec; kept from task to task with what it has learnt."""
    return Codec(path or default_vocabulary())


class _Encode:
    def __init__(self, path: str | None, with_ids: bool, with_text: bool):
        self.path, self.with_ids, self.with_text = path, with_ids, with_text

    def __call__(self, batches):
        take_over("bpe", codec.cache_clear)
        own = codec(self.path)
        schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string()), ("ids", pa.list_(pa.int32())), ("decoded", pa.string())])
        schema = pa.schema([f for f in schema if (f.name != "ids" or self.with_ids) and (f.name != "decoded" or self.with_text)])
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                got = own.encode_batch(part.column(1).to_pylist())
                texts = list(map(own.decode, got))
                columns = [part.column(0), [len(i) // 4 for i in got], [hashlib.sha256(i).hexdigest() for i in got], [hashlib.sha256(t).hexdigest() for t in texts]]
                if self.with_ids:
                    ends = np.cumsum([0, *(len(i) // 4 for i in got)])
                    columns.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(got), "<u4").astype(np.int32))))
                if self.with_text:
                    columns.append([t.decode() for t in texts])
                yield batch(schema, *columns)


def encode(docs: DataFrame, path: str | None = None, with_ids: bool = True, with_text: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, as asked for, ids and decoded, of every row of docs.

    Null and empty texts have no tokens; repeated rows stay repeated; an empty table gives an empty result;
    other columns of docs are ignored. ids_sha256 is over little-endian 32-bit ids, decoded_sha256 over UTF-8.
    """
    ship(docs.sparkSession)
    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids + ", decoded string" * with_text
    return docs.select(F.col(id_col).cast("bigint"), F.col(text_col).cast("string").cast("binary")).mapInArrow(_Encode(path, with_ids, with_text), schema)


def decode(encoded: DataFrame, path: str | None = None, ids_col: str = "ids") -> DataFrame:
    """The frame with a column decoded: the text of its ids (null ids: null)."""
    ship(encoded.sparkSession)

    @F.pandas_udf("string")
    def text(ids):
        take_over("bpe", codec.cache_clear)
        own = codec(path)
        return ids.map(lambda x: None if x is None else own.decode(x.astype("<u4").tobytes()).decode())

    return encoded.withColumn("decoded", text(F.col(ids_col)))


def encode_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Last pipeline stage: ids and digests of every document left."""
    return encode(docs)


def op2_bpe_encoding_decoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's token count and the digests of its ids and of their decoded text."""
    return encode(table(spark, sf_dir, "documents"), with_ids=False)
