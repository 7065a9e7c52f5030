"""Benchmark decontamination with a positional inverted index over the training documents.

The index is cut by document into segments. A segment holds, for every term kept, the sorted positions of
the term in the segment's own numbering; documents lie apart by more than any window, so no match crosses
from one to the next. A phrase is answered inside each segment: the list of its rarest term is shifted to
possible starts and then intersected with the shifted lists of the other terms, rarest first. Segments need
no shuffle, are written to the shared folder and are read by as many tasks as there are files.
"""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.common import batch, free_name, materialize, ship, table

WINDOW = 10
#: Words and documents after which a segment is closed: bounds the memory of a segment.
SEGMENT_WORDS, SEGMENT_DOCS = 1 << 20, 4096
#: Characters of test items that are broadcast at once; larger test sets are matched block by block.
BLOCK_CHARS = 16 << 20

_TO_WORDS = bytes(c + 32 if 0x41 <= c <= 0x5A else c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))
_SEGMENT = "keys array<bigint>, bases array<int>, n_words array<int>, terms array<binary>, ends array<int>, positions array<int>"


def words(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) runs of letters and digits, any non-ASCII character being a letter, as UTF-8."""
    return (text or "").encode("utf-8", "surrogatepass").translate(_TO_WORDS).split()


class _Build:
    def __init__(self, vocabulary: frozenset | None, gap: int):
        self.vocabulary, self.gap = vocabulary, gap

    def __call__(self, batches):
        self.start()
        for b in batches:
            for key, text in zip(b.column(0).to_pylist(), b.column(1)):
                found = words(text.as_py())
                ids = np.fromiter(map(self.ids.__getitem__, found), np.int32, len(found))
                at = np.flatnonzero(ids >= 0)
                self.keys.append(key)
                self.bases.append(self.size)
                self.counts.append(len(found))
                self.found.append(ids[at])
                self.at.append(at.astype(np.int32) + np.int32(self.size))
                self.size += len(found) + self.gap
                if self.size >= SEGMENT_WORDS or len(self.keys) >= SEGMENT_DOCS:
                    yield self.close()
        if self.keys:
            yield self.close()

    def start(self):
        self.ids = _Terms() if self.vocabulary is None else _Known((t, i) for i, t in enumerate(sorted(self.vocabulary)))
        self.keys, self.bases, self.counts, self.found, self.at, self.size = [], [], [], [], [], 0

    def close(self):
        ids, at = np.concatenate(self.found), np.concatenate(self.at)
        order = np.argsort(ids, kind="stable")
        present, counts = np.unique(ids, return_counts=True)
        names = list(self.ids) if self.vocabulary is None else sorted(self.vocabulary)
        schema = pa.schema([("keys", pa.list_(pa.int64())), ("bases", pa.list_(pa.int32())), ("n_words", pa.list_(pa.int32())), ("terms", pa.list_(pa.binary())), ("ends", pa.list_(pa.int32())), ("positions", pa.list_(pa.int32()))])
        out = batch(schema, [self.keys], [self.bases], [self.counts], [[names[i] for i in present]], [np.cumsum(counts)], [at[order]])
        self.start()
        return out


class _Terms(dict):
    def __missing__(self, term):
        self[term] = n = len(self)
        return n


class _Known(dict):
    def __missing__(self, term):
        return -1


def build_index(docs: DataFrame, key_col: str, text_col: str = "text", vocabulary: frozenset | None = None, gap: int = 4 * WINDOW) -> DataFrame:
    """One row per segment of docs, for positions of all terms, or of those of a vocabulary.

    key_col holds a bigint for each row, null allowed. Null and empty texts have no words. gap is the distance
    between documents in a segment and must exceed the longest span that is searched for.
    """
    ship(docs.sparkSession)
    return docs.select(F.col(key_col).cast("bigint"), F.col(text_col).cast("string")).mapInArrow(_Build(vocabulary, gap), _SEGMENT)


class Segment:
    """Posting lists of one segment row."""

    def __init__(self, row: dict, numbers: dict[bytes, int]):
        self.bases, self.n_words = np.asarray(row["bases"]), np.asarray(row["n_words"])
        self.lists = [np.empty(0, np.int32)] * len(numbers)
        first = 0
        positions = np.asarray(row["positions"], np.int32)
        for term, end in zip(row["terms"], row["ends"]):
            if (k := numbers.get(term)) is not None:
                self.lists[k] = positions[first:end]
            first = end
        self.sizes = np.array([len(x) for x in self.lists] or [0])

    def phrase(self, terms: tuple[int, ...], slop: int = 0) -> np.ndarray:
        """Starts at which each term lies at its own offset, or at most `slop` words from it."""
        order = sorted(range(len(terms)), key=lambda j: self.sizes[terms[j]])
        at = self.lists[terms[order[0]]] - order[0]
        for j in order[1:]:
            if not len(at):
                break
            there, want = self.lists[terms[j]], at + j
            i = np.searchsorted(there, want - slop)
            at = at[(i < len(there)) & (there[np.minimum(i, len(there) - 1)] <= want + slop)] if len(there) else at[:0]
        return at

    def doc_of(self, at: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.bases, at, side="right") - 1


def windows_of(items: list[tuple], width: int = WINDOW) -> tuple[dict[bytes, int], list[tuple[int, ...]], list[list]]:
    """Term numbers, distinct windows as term numbers, and the item ids of each window."""
    numbers, found = _Terms(), {}
    for item, text in items:
        ids = [numbers[w] for w in words(text)]
        for i in range(max(1, len(ids) - width + 1) if ids else 0):
            found.setdefault(tuple(ids[i : i + width]), set()).add(item)
    return dict(numbers), list(found), [sorted(x, key=str) for x in found.values()]


class _Match:
    """Segments -> per document: words, words hit and the items found."""

    def __init__(self, items, width):
        self.items, self.width, self.made = items, width, None

    def __call__(self, batches):
        numbers, windows, owners = windows_of(self.items, self.width)
        by_length = {}
        for k, w in enumerate(windows):
            by_length.setdefault(len(w), []).append(k)
        by_length = {n: (np.array(ks), np.array([windows[k] for k in ks])) for n, ks in by_length.items()}
        schema = pa.schema([("row_key", pa.int64()), ("n_words", pa.int64()), ("spans", pa.list_(pa.int32())), ("item_ids", pa.list_(pa.string()))])
        for b in batches:
            for k in range(b.num_rows):
                row = {n: b.column(n)[k].as_py() if n in ("keys", "terms") else b.column(n)[k].values.to_numpy() for n in b.schema.names}
                seg = Segment(row, numbers)
                starts, sizes, items = [], [], {}
                for n, (ks, terms) in by_length.items():
                    for w in ks[seg.sizes[terms].min(axis=1) > 0].tolist():
                        at = seg.phrase(windows[w])
                        if len(at):
                            starts.append(at)
                            sizes.append(np.full(len(at), n))
                            for d in np.unique(seg.doc_of(at)).tolist():
                                items.setdefault(d, set()).update(owners[w])
                spans = {}
                if starts:
                    at, size = np.concatenate(starts), np.concatenate(sizes)
                    edge = np.zeros(int((at + size).max()) + 2, np.int32)
                    np.add.at(edge, at, 1)
                    np.add.at(edge, at + size, -1)
                    inside = np.cumsum(edge) > 0
                    turn = np.flatnonzero(np.diff(np.r_[False, inside, False].astype(np.int8)))
                    for a, z, d in zip(turn[::2].tolist(), turn[1::2].tolist(), seg.doc_of(turn[::2]).tolist()):
                        spans.setdefault(d, []).extend((a - int(seg.bases[d]), z - int(seg.bases[d])))
                docs = range(len(row["keys"]))
                yield batch(schema, row["keys"], seg.n_words.astype(np.int64), [spans.get(d, []) for d in docs], [sorted(items.get(d, ())) for d in docs])


def _blocks(benchmark: DataFrame, id_col: str, text_col: str):
    """Test items in blocks of bounded size; a streamed read, so the driver holds one block."""
    block, size = [], 0
    for r in benchmark.select(F.col(id_col).cast("string").alias("i"), F.col(text_col).cast("string").alias("t")).distinct().toLocalIterator():
        block.append((r.i, r.t))
        size += len(r.t or "")
        if size >= BLOCK_CHARS:
            yield block
            block, size = [], 0
    yield block


def find(docs: DataFrame, key_col: str, benchmark: DataFrame, text_col: str = "text", id_col: str = "item_id", item_col: str = "text", width: int = WINDOW) -> DataFrame:
    """(row_key, n_words, spans, item_ids) for every row of docs whose key_col is unique.

    spans: flat [from, to) word ranges, disjoint and in order, that occurrences of test windows cover; item_ids:
    sorted strings. A window is `width` consecutive words of an item, or all words of a shorter item. An item
    whose id is null counts as the id "null". The index is built once: with the terms of the items only, or with all
    terms where the test set is of several blocks.
    """
    parts, blocks = [], _blocks(benchmark, id_col, item_col)
    first, second = next(blocks), next(blocks, None)
    vocabulary = frozenset(w for _, t in first for w in words(t)) if second is None else None
    index = materialize(build_index(docs, key_col, text_col, vocabulary, 2 * width))
    for block in chain([first] if second is None else [first, second], blocks):
        items = [("null" if i is None else i, t) for i, t in block]
        parts.append(index.mapInArrow(_Match(items, width), "row_key bigint, n_words bigint, spans array<int>, item_ids array<string>"))
    if len(parts) == 1:
        return parts[0]
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    return every.groupBy("row_key").agg(F.max("n_words").alias("n_words"), F.collect_list("spans").alias("s"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("item_ids")))).alias("item_ids")).select("row_key", "n_words", _merged(F.col("s")).alias("spans"), "item_ids")


def _merged(column):
    """A union of span lists, as one list."""

    def merge(lists):
        out = []
        for a, z in sorted((x[i], x[i + 1]) for x in lists for i in range(0, len(x), 2)):
            if out and a <= out[-1]:
                out[-1] = max(out[-1], z)
            else:
                out += [a, z]
        return out

    return F.udf(merge, "array<int>")(column)


def matches(docs: DataFrame, key_col: str, phrases: list[str], text_col: str = "text", slop: int = 0) -> DataFrame:
    """(row_key, phrase, start) of exact (slop 0) or proximity matches of stated phrases.

    In a proximity match every term lies within `slop` words of its place after the start.
    """
    numbers = _Terms()
    terms = [tuple(numbers[w] for w in words(p)) for p in phrases]
    longest = max([1, *map(len, terms)])
    numbers = dict(numbers)

    def match(batches):
        schema = pa.schema([("row_key", pa.int64()), ("phrase", pa.string()), ("start", pa.int32())])
        for b in batches:
            for k in range(b.num_rows):
                row = {n: b.column(n)[k].as_py() for n in b.schema.names}
                seg = Segment(row, numbers)
                for p, t in zip(phrases, terms):
                    at = seg.phrase(t, slop) if t else np.empty(0, np.int32)
                    d = seg.doc_of(np.maximum(at, 0))
                    at, d = at[at >= seg.bases[d]], d[at >= seg.bases[d]]
                    yield batch(schema, [row["keys"][x] for x in d.tolist()], [p] * len(d), (at - seg.bases[d]).astype(np.int32))

    return build_index(docs, key_col, text_col, frozenset(numbers), 2 * (longest + slop)).mapInArrow(match, "row_key bigint, phrase string, start int")


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for every row; repeated rows stay repeated."""
    found = find(docs, "doc_id", benchmark, width=width)
    n_hit = F.aggregate(F.sequence(F.lit(1), F.greatest(F.size("spans"), F.lit(1))), F.lit(0).cast("bigint"), lambda s, i: s + F.when(i > F.size("spans"), 0).when(i % 2 == 0, F.get(F.col("spans"), i - 1)).otherwise(-F.get(F.col("spans"), i - 1)))
    return found.select(
        F.col("row_key").alias("doc_id"), "n_words", n_hit.alias("n_hit"), F.size("item_ids").cast("bigint").alias("n_items"),
        F.sha2(F.concat_ws(",", "item_ids"), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"),
    )


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: rows in which any test window occurs go."""
    key = free_name(docs, "row_key")
    numbered = materialize(docs.withColumn(key, F.monotonically_increasing_id()))
    dirty = find(numbered, key, table(spark, sf_dir, "benchmark")).where(F.size("spans") > 0).select(F.col("row_key").alias(key))
    return numbered.join(dirty, key, "left_anti").select(*docs.columns)


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its words, words hit and items found."""
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


OP7_SQL = r"""
WITH dw AS (
  SELECT row_number() OVER () AS rid, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents),
bw AS (
  SELECT item_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark),
bwin AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS k, array_to_string(list_slice(w, i, i + least(10, len(w)) - 1), ' ') AS g
  FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - 9))) AS i FROM bw WHERE len(w) > 0)),
widths AS (SELECT DISTINCT k FROM bwin),
dwin AS (
  SELECT rid, k, i, array_to_string(list_slice(w, i, i + k - 1), ' ') AS g
  FROM (SELECT rid, w, k, unnest(generate_series(1, len(w) - k + 1)) AS i FROM dw, widths WHERE len(w) >= k)),
hit AS (SELECT rid, dwin.k, i, item_id FROM dwin JOIN bwin ON dwin.g = bwin.g AND dwin.k = bwin.k),
hw AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(generate_series(i, i + k - 1)) AS p FROM (SELECT DISTINCT rid, i, k FROM hit)) GROUP BY rid),
it AS (SELECT rid, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT rid, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN hw USING (rid) LEFT JOIN it USING (rid)
"""
