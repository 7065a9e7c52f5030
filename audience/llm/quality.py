"""Quality classifier: a similarity-weighted vote of the nearest labelled documents in a latent-semantic space.

A document is a bag of terms: its words, hashed, and how it is written (letter case, signs, word lengths,
repeats in a row). A truncated singular-value decomposition of a bounded sample of labelled documents gives
the space; the sample's vectors and labels go to all tasks, whose size the sample bound fixes. Every document
of the table is folded into the space and compared with every labelled vector, block by block, exactly.

A labelled document has no vote on its own text: vectors of the very text that is scored are passed over. Of
equally similar neighbours those first in the sample vote (it is ordered by hash of doc_id, then doc_id).
Repeated rows of the table have one score; repeated rows among the labelled ones vote once each.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from audience.llm.common import batch, free_name, ship, table, take_over

#: Labelled documents that the model is fitted on at most; they are chosen by a hash of doc_id.
MAX_LABELLED = 4096
BUCKETS, RANK, NEIGHBOURS, SHARPNESS = 4096, 64, 15, 20
#: Weight of how a text is written against what words it has.
STYLE_WEIGHT = 1.5
KEEP_AT = 0.3
#: Words in a row among which repeats count; a text is cut into such windows from its start to its end.
WINDOW = 400
#: Words whose terms a worker keeps at most, and documents compared at once.
KEPT_WORDS, BLOCK = 300_000, 256

_STYLES = (
    lambda w, c: c.isupper() and len(c) > 1,
    lambda w, c: c.istitle(),
    lambda w, c: c.islower(),
    lambda w, c: not c,
    lambda w, c: any(x.isdigit() for x in c),
    lambda w, c: bool(re.search(r"[^\w\s.,;:!?'\"()\-]", w)),
    lambda w, c: bool(re.search(r"[!?.]{2}", w)),
    lambda w, c: w[-1:] in (".", "!", "?"),
    lambda w, c: w[-1:] == ",",
    lambda w, c: len(w) <= 3,
    lambda w, c: 4 <= len(w) <= 8,
    lambda w, c: 9 <= len(w) <= 16,
    lambda w, c: len(w) > 16,
    lambda w, c: "/" in w or "@" in w,
    lambda w, c: bool(c) and not c.isascii(),
)
N_STYLES = len(_STYLES) + 2


class _Terms(dict):
    """Word -> number; buckets and style bits by number."""

    def __init__(self):
        super().__init__()
        self.buckets, self.styles = [], []

    def __missing__(self, word):
        core = "".join(x for x in word if x.isalnum())
        self.buckets.append(zlib.crc32(core.lower().encode("utf-8", "replace")) % BUCKETS)
        self.styles.append(sum(1 << k for k, f in enumerate(_STYLES) if f(word, core)))
        self[word] = n = len(self.buckets) - 1
        return n


_terms = _Terms()


def _let_go() -> None:
    global _terms
    _terms = _Terms()


def features(texts: list[str | None]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(buckets, counts, style shares) of each text; null is empty."""
    global _terms
    out = []
    if len(_terms) > KEPT_WORDS:
        _terms = _Terms()
    found = []
    for t in texts:
        w = (t or "").split()
        found.append(np.fromiter(map(_terms.__getitem__, w), np.int32, len(w)))
    buckets, styles = np.array(_terms.buckets, np.int32), np.array(_terms.styles, np.uint16)
    for ids in found:
        style = np.zeros(N_STYLES, np.float32)
        if len(ids):
            bits = np.unpackbits(styles[ids].astype("<u2").view(np.uint8).reshape(-1, 2), axis=1, bitorder="little")
            style[: len(_STYLES)] = bits.sum(axis=0, dtype=np.int64)[: len(_STYLES)]
            style[-2] = np.count_nonzero(ids[1:] == ids[:-1])
            style[-1] = len(ids) - len(np.unique(np.arange(len(ids)) // WINDOW << 32 | ids))
            style /= len(ids)
        b, n = np.unique(buckets[ids], return_counts=True)
        out.append((b, n, style))
    return out


def digest(text: str | None) -> int:
    """64 bits that tell a text from others, signed; null is empty."""
    return xxhash.xxh64_intdigest((text or "").encode("utf-8", "surrogatepass")) - 2**63


def nearest(sims: np.ndarray, k: int) -> np.ndarray:
    """Columns of the k largest values of each row, smaller columns first among equals."""
    k = min(k, sims.shape[1])
    near = np.argpartition(-sims, k - 1, axis=1)[:, :k]
    least = np.take_along_axis(sims, near, axis=1).min(axis=1, keepdims=True)
    for row in np.flatnonzero((sims >= least).sum(axis=1) > k):
        near[row] = np.argsort(-sims[row], kind="stable")[:k]
    return near


@dataclass
class Model:
    """Global term weights, the space, the labelled vectors and their texts' digests: at most MAX_LABELLED + BUCKETS rows of RANK floats."""

    weights: np.ndarray
    space: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    digests: np.ndarray

    def __post_init__(self):
        self.own: dict[int, list[int]] = {}
        for k, d in enumerate(self.digests.tolist()):
            self.own.setdefault(d, []).append(k)

    def fold(self, found) -> np.ndarray:
        """Unit vectors of the documents' features; a document without words has the zero vector."""
        out = np.zeros((len(found), self.space.shape[1]), np.float32)
        for k, (b, n, style) in enumerate(found):
            if len(b):
                w = np.log1p(n).astype(np.float32) * self.weights[b]
                norm = np.sqrt(w @ w) or 1.0
                out[k] = (w / norm) @ self.space[b] + (STYLE_WEIGHT * np.sqrt(style)) @ self.space[BUCKETS:]
        norms = np.linalg.norm(out, axis=1, keepdims=True)
        return out / np.where(norms > 0, norms, 1)

    def score(self, texts: list[str | None]) -> np.ndarray:
        """Weighted share of good neighbours; where nothing is similar, the share of good documents in the sample."""
        out = np.full(len(texts), float(self.labels.mean()) if len(self.labels) else 1.0)
        if not len(self.labels):
            return out
        for at in range(0, len(texts), BLOCK):
            sims = self.fold(features(texts[at : at + BLOCK])) @ self.vectors.T
            for row, d in enumerate(map(digest, texts[at : at + BLOCK])):
                if d in self.own:
                    sims[row, self.own[d]] = -1
            near = nearest(sims, NEIGHBOURS)
            w = np.clip(np.take_along_axis(sims, near, axis=1), 0, 1).astype(np.float64) ** SHARPNESS
            total = w.sum(axis=1)
            votes = (w * self.labels[near]).sum(axis=1)
            out[at : at + BLOCK] = np.where(total > 0, votes / np.where(total > 0, total, 1), out[at : at + BLOCK])
        return np.clip(out, 0, 1)


def decompose(found, labels: np.ndarray, rank: int = RANK, digests: np.ndarray | None = None) -> Model:
    """A model from features, labels (0 or 1) and text digests of the sample; randomized range finding with a fixed seed."""
    m = len(found)
    digests = np.zeros(0, np.int64) if digests is None else digests
    matrix = np.zeros((m, BUCKETS + N_STYLES), np.float32)  # the only large array: worked on in place, by blocks of columns
    for k, (b, n, style) in enumerate(found):
        matrix[k, b] = n
        matrix[k, BUCKETS:] = STYLE_WEIGHT * np.sqrt(style)
    weights = np.ones(BUCKETS, np.float32)
    for at in range(0, BUCKETS, 256):
        block = matrix[:, at : at + 256][:, : BUCKETS - at]
        share = block / np.maximum(block.sum(axis=0), 1)
        weights[at : at + 256] = np.clip(1 + (share * np.log(np.where(share > 0, share, 1))).sum(axis=0) / max(np.log(max(m, 2)), 1e-9), 0, 1)
        block[:] = np.log1p(block) * weights[at : at + 256]
    for at in range(0, m, 256):
        words = matrix[at : at + 256, :BUCKETS]
        words /= np.maximum(np.linalg.norm(words, axis=1, keepdims=True), 1e-9)
    if not m:
        return Model(weights, np.zeros((BUCKETS + N_STYLES, 1), np.float32), np.zeros((0, 1), np.float32), labels, digests)
    rng = np.random.default_rng(7)
    basis = rng.standard_normal((matrix.shape[1], min(rank + 16, *matrix.shape)), dtype=np.float32)
    for _ in range(4):
        basis, _r = np.linalg.qr(matrix.T @ (matrix @ basis))
    _u, _s, right = np.linalg.svd(matrix @ basis, full_matrices=False)
    model = Model(weights, np.ascontiguousarray((right @ basis.T)[:rank].T), None, labels, digests)
    model.vectors = model.fold(found)
    return model


class _Features:
    def __call__(self, batches):
        take_over("quality", _let_go)
        schema = pa.schema([("doc_id", pa.int64()), ("b", pa.list_(pa.int32())), ("n", pa.list_(pa.int32())), ("s", pa.list_(pa.float32())), ("d", pa.int64())])
        for b in batches:
            texts = b.column(1).to_pylist()
            found = features(texts)
            yield batch(schema, b.column(0), *([x[k].tolist() for x in found] for k in range(3)), list(map(digest, texts)))


def fit(documents: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> Model:
    """A model of labels.quality, from at most `max_labelled` documents whose crc32(doc_id) mod 5 isn't 0."""
    ship(documents.sparkSession)
    known = labels.where(F.col("quality").isNotNull() & (F.crc32(F.col("doc_id").cast("string")) % 5 != 0))
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    known = {r.doc_id: r.quality for r in known.collect()}  # at most max_labelled rows
    spark = documents.sparkSession
    wanted = spark.createDataFrame([(k,) for k in known], "doc_id bigint")
    rows = documents.select("doc_id", "text").join(F.broadcast(wanted), "doc_id").mapInArrow(_Features(), "doc_id bigint, b array<int>, n array<int>, s array<float>, d bigint")
    rows = rows.orderBy(F.xxhash64("doc_id"), "doc_id", F.xxhash64("b", "n"), "d").limit(max_labelled).collect()
    found = [(np.array(r.b, np.int64), np.array(r.n), np.array(r.s, np.float32)) for r in rows]
    return decompose(found, np.array([float(known[r.doc_id] >= 1) for r in rows]), digests=np.array([r.d for r in rows], np.int64))


class _Score:
    def __init__(self, model: Model, column: str, keep: float | None):
        self.model, self.column, self.keep = model, column, keep

    def __call__(self, batches):
        take_over("quality", _let_go)
        for b in batches:
            scores = self.model.score(b.column(b.schema.get_field_index(self.column)).to_pylist())
            if self.keep is None:
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(scores)], names=[*b.schema.names, "score"])
            else:
                yield b.filter(pa.array(scores >= self.keep))


def score(docs: DataFrame, model: Model, text_col: str = "text", name: str = "score") -> DataFrame:
    """docs with a further column, each row's score from 0 to 1 (empty and null texts: the sample's share of good ones)."""
    name = free_name(docs, name)
    return docs.mapInArrow(_Score(model, text_col, None), T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: rows that score under 0.3 go."""
    model = fit(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return docs.mapInArrow(_Score(model, "text", KEEP_AT), docs.schema)


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's score and decision, and whether it was held out from fitting."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held_out.alias("held_out"), "score", F.when(F.col("score") >= KEEP_AT, 1).otherwise(0).alias("predicted"))
