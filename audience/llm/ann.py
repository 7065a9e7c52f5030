"""Approximate nearest neighbours by learned partitions.

Fitting takes a bounded sample: its neighbour graph is cut into balanced parts (recursive bisection, refined
by swaps), and a small classifier learns which parts hold a vector's neighbours. All rows are then indexed
under the part that the classifier finds likeliest, queries go to their few likeliest parts, and the rows
there are compared exactly. The number of parts grows with the square root of the number of rows, and the
sample with the parts, up to MOST_PARTS. How many parts a query visits is fitted on the sample: few where the
vectors have clusters, most of them where they have none, as no partition can tell neighbours apart then.

Parts are dealt in cells of bounded size, so a part that very many rows share is split among tasks. A cell's
rows come first and are held; its queries follow in batches. Rows move once as long as a part has no more than
CELL_QUERIES visitors, queries once for each cell that they visit. A table that is too small for two parts (64
rows) is one part, that is searched whole; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from audience.llm.common import batch, materialize, ship, table

TOP, QUERY_STEP = 20, 20
#: Rows of the sample for each part, and the least sample; parts at most (a power of two; fewer if the sample is small).
SAMPLE_A_PART, SAMPLE, MOST_PARTS = 64, 6144, 4096
#: Neighbours in the graph; share of the sample's true neighbours that the routed parts must hold.
GRAPH_DEGREE, TARGET = 12, 0.95
#: Rows of a part that a cell holds, and queries that meet them there.
CELL_ROWS, CELL_QUERIES = 1 << 15, 1 << 17


def parts_for(rows: int) -> int:
    """The power of two next above an eighth of the square root of the number of rows."""
    return min(MOST_PARTS, 1 << max(0, int(np.ceil(np.log2(max(1.0, np.sqrt(rows) / 8))))))


def neighbour_graph(x: np.ndarray, degree: int = GRAPH_DEGREE) -> np.ndarray:
    """The `degree` rows with the largest inner product with each row, itself left out."""
    out = np.empty((len(x), min(degree, len(x) - 1)), np.int64)
    for at in range(0, len(x), 512):
        s = x[at : at + 512] @ x.T
        s[np.arange(len(s)), np.arange(at, at + len(s))] = -np.inf
        out[at : at + 512] = np.argpartition(-s, out.shape[1] - 1, axis=1)[:, : out.shape[1]]
    return out


def bisect(members: np.ndarray, a: np.ndarray, b: np.ndarray, rng) -> np.ndarray:
    """Sides (0, 1) of the members, equal in number up to one, with few edges a-b (positions in members) across."""
    n = len(members)
    degree = np.bincount(a, minlength=n) + 1.0
    v = rng.standard_normal(n)
    for _ in range(40):  # towards the slowest mode of the graph
        v = 0.5 * v + 0.5 * (np.bincount(a, weights=v[b], minlength=n) + v) / degree
        v -= (v * degree).sum() / degree.sum()
        v /= np.linalg.norm(v) or 1.0
    side = np.zeros(n, np.int64)
    side[np.argsort(v, kind="stable")[n // 2 :]] = 1
    for _ in range(12):  # swaps of equally many from either side
        across = np.bincount(a, weights=side[a] != side[b], minlength=n)
        gain = 2 * across - np.bincount(a, minlength=n)
        left, right = (np.flatnonzero(side == s) for s in (0, 1))
        left, right = left[np.argsort(-gain[left], kind="stable")], right[np.argsort(-gain[right], kind="stable")]
        m = min(len(left), len(right))
        k = int(np.count_nonzero(gain[left[:m]] + gain[right[:m]] > 0)) // 2
        if not k:
            break
        was, cut = side.copy(), np.count_nonzero(side[a] != side[b])
        side[left[:k]], side[right[:k]] = 1, 0
        if np.count_nonzero(side[a] != side[b]) >= cut:
            side = was
            break
    return side


def balanced_parts(graph: np.ndarray, parts: int, seed: int = 5) -> np.ndarray:
    """Part of each node of a neighbour graph: `parts` (a power of two) parts of equal size up to rounding."""
    rng = np.random.default_rng(seed)
    n, degree = graph.shape
    src, dst = np.repeat(np.arange(n), degree), graph.ravel()
    src, dst = np.r_[src, dst], np.r_[dst, src]
    part = np.zeros(n, np.int64)
    for _ in range(parts.bit_length() - 1):
        new = part * 2
        same = part[src] == part[dst]
        for p in range(int(part.max()) + 1):
            members = np.flatnonzero(part == p)
            if len(members) < 2:
                continue
            at = np.full(n, -1)
            at[members] = np.arange(len(members))
            inside = same & (part[src] == p)
            new[members] += bisect(members, at[src[inside]], at[dst[inside]], rng)
        part = new
    return part


class Router:
    """One hidden layer; probabilities of the parts that hold a vector's neighbours."""

    def __init__(self, x: np.ndarray, target: np.ndarray, hidden: int = 128, epochs: int = 40, seed: int = 6):
        rng = np.random.default_rng(seed)
        self.scale = 1 / (np.linalg.norm(x, axis=1).mean() or 1.0)
        z, d, k = (x * self.scale * 4).astype(np.float32), x.shape[1], target.shape[1]
        w = [rng.standard_normal((d, hidden)).astype(np.float32) * np.sqrt(2 / d), np.zeros(hidden, np.float32), rng.standard_normal((hidden, k)).astype(np.float32) * np.sqrt(1 / hidden), np.zeros(k, np.float32)]
        first, second = [np.zeros_like(v) for v in w], [np.zeros_like(v) for v in w]
        step = 0
        for epoch in range(epochs):
            order = rng.permutation(len(z))
            for at in range(0, len(z), 256):
                i = order[at : at + 256]
                h = np.maximum(z[i] @ w[0] + w[1], 0)
                p = self._soft(h @ w[2] + w[3])
                g = (p - target[i]) / len(i)
                back = (g @ w[2].T) * (h > 0)
                grads = [z[i].T @ back, back.sum(0), h.T @ g, g.sum(0)]
                step += 1
                for v, gr, m, s in zip(w, grads, first, second):
                    m += 0.1 * (gr - m)
                    s += 0.001 * (gr * gr - s)
                    v -= 0.004 * (1 - epoch / epochs) * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.999**step)) + 1e-8)
        self.w = w

    @staticmethod
    def _soft(s):
        e = np.exp(s - s.max(axis=1, keepdims=True))
        return e / e.sum(axis=1, keepdims=True)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        z = (x * self.scale * 4).astype(np.float32)
        return self._soft(np.maximum(z @ self.w[0] + self.w[1], 0) @ self.w[2] + self.w[3])


class Partitions:
    """The fitted index: a router and the number of parts that a query visits."""

    def __init__(self, sample: np.ndarray, parts: int = 32):
        sample = np.unique(sample, axis=0)
        sample = sample[np.random.default_rng(8).permutation(len(sample))]
        self.parts = 1 << (max(1, min(parts, len(sample) // 32)).bit_length() - 1)
        self.router, self.probes = None, 1
        if self.parts == 1:
            return
        graph = neighbour_graph(sample)
        part = balanced_parts(graph, self.parts)
        target = np.zeros((len(sample), self.parts), np.float32)
        np.add.at(target, (np.repeat(np.arange(len(sample)), graph.shape[1]), part[graph].ravel()), 1 / (graph.shape[1] + 2))
        target[np.arange(len(sample)), part] += 2 / (graph.shape[1] + 2)
        # a tenth is kept back to tell how many parts to visit
        held = len(sample) // 10
        self.router = Router(sample[held:], target[held:])
        likely = self.router(sample)
        rank = np.argsort(np.argsort(-likely[:held], axis=1), axis=1)
        need = rank[np.arange(held)[:, None], likely.argmax(axis=1)[graph[:held]]]
        self.probes = next((p for p in range(1, self.parts) if (need < p).mean() >= TARGET), self.parts)

    def likely(self, x: np.ndarray) -> np.ndarray:
        return np.ones((len(x), 1), np.float32) if self.router is None else self.router(x)

    def visits(self, x: np.ndarray, counts: np.ndarray, least: int) -> list[list[int]]:
        """Parts of each query in order of likelihood: the fitted number, and more while they hold under `least` rows."""
        order = np.argsort(-self.likely(x), axis=1, kind="stable")
        held = np.cumsum(counts[order], axis=1)
        return [o[: max(self.probes, int(np.searchsorted(h, least)) + 1)].tolist() for o, h in zip(order, held)]


class _Assign:
    def __init__(self, index: Partitions):
        self.index = index

    def __call__(self, batches):
        schema = pa.schema([("row_key", pa.int64()), ("vec_id", pa.int64()), ("v", pa.binary()), ("part", pa.int32())])
        for b in batches:
            if b.num_rows:
                x = np.array(b.column(2).flatten().to_numpy(zero_copy_only=False), np.float64).reshape(b.num_rows, -1)
                yield batch(schema, b.column(0), b.column(1), [r.tobytes() for r in x], self.index.likely(x).argmax(axis=1).astype(np.int32))


class _Visit:
    def __init__(self, index: Partitions, counts: np.ndarray, least: int):
        self.index, self.counts, self.least = index, counts, least

    def __call__(self, batches):
        schema = pa.schema([("row_key", pa.int64()), ("vec_id", pa.int64()), ("v", pa.binary()), ("visits", pa.list_(pa.int32()))])
        for b in batches:
            if b.num_rows:
                x = np.frombuffer(b"".join(b.column(2).to_pylist()), np.float64).reshape(b.num_rows, -1)
                yield batch(schema, b.column(0), b.column(1), b.column(2), self.index.visits(x, self.counts, self.least))


def nearest_in(queries: np.ndarray, own: np.ndarray, rows: np.ndarray, keys: np.ndarray, ids: np.ndarray, top: int):
    """For each query: (row numbers, scores) of its `top` rows by (score falling, id rising), rows with its own key left out.

    A product of matrices finds who can be among them; their scores are then summed in one fixed way, so equal
    vectors have equal scores wherever they are compared.
    """
    for at in range(0, len(queries), 256):
        s = queries[at : at + 256] @ rows.T
        for q, line, key in zip(queries[at : at + 256], s, own[at : at + 256]):
            k = min(top + 1, len(line))
            least = np.partition(line, len(line) - k)[len(line) - k]
            can = np.flatnonzero(line >= least - 1e-9 * max(1.0, abs(least)))
            can = can[keys[can] != key]
            score = (rows[can] * q).sum(axis=1)
            best = np.lexsort((ids[can], -score))[:top]
            yield can[best], score[best]


class _Search:
    """Rows (part, block, wave, asks, row_key, vec_id, v), a cell's rows before its queries: the nearest of the cell for each query."""

    def __init__(self, top: int):
        self.top = top

    def __call__(self, batches):
        schema = pa.schema([("query_key", pa.int64()), ("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])
        cell, held, rows = None, [], None
        for b in batches:
            key = np.stack([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in b.columns[:4]], axis=1)
            edges = [0, *(np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1).tolist(), len(key)]
            for lo, hi in zip(edges, edges[1:]):
                if hi == lo:
                    continue
                if cell != (now := tuple(key[lo, :3].tolist())):
                    cell, held, rows = now, [], None
                part = b.slice(lo, hi - lo)
                x = np.frombuffer(b"".join(part.column(6).to_pylist()), np.float64).reshape(hi - lo, -1)
                mine = (x, part.column(4).to_numpy(), part.column(5).to_numpy())
                if not key[lo, 3]:
                    held.append(mine)
                    continue
                if rows is None and held:
                    rows, held = [np.concatenate(c) for c in zip(*held)], []
                if rows is None:
                    continue
                found = [(np.full(len(i), mine[1][k]), np.full(len(i), mine[2][k]), rows[2][i], score) for k, (i, score) in enumerate(nearest_in(x, mine[1], *rows, self.top))]
                yield batch(schema, *(np.concatenate(c) for c in zip(*found)))


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, embedding) of the rows that take part.

    Rows without id, and vectors that are null, empty, zero, or hold null or non-finite components don't;
    of several lengths the commonest takes part (of equally common ones the longest).
    """
    x = vectors.select(F.col(id_col).cast("bigint").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("embedding"))
    bad = lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    x = x.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(~F.exists("embedding", bad) & F.exists("embedding", lambda c: c != 0))
    size = x.groupBy(F.size("embedding").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).first()
    return x.where(F.size("embedding") == (size.n if size else -1))


def search(vectors: DataFrame, top: int = TOP, step: int = QUERY_STEP, sample: int | None = None, parts: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: the nearest rows found for every row whose vec_id is divisible by `step`.

    Nearness is the inner product; ties go to the smaller vec_id. A repeated row is a candidate for its twin.
    sample and parts follow the number of rows unless given.
    """
    spark = vectors.sparkSession
    ship(spark)
    x = usable(vectors)
    parts = parts or parts_for(x.count())
    sample = sample or max(SAMPLE, SAMPLE_A_PART * parts)
    fitted = x.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("embedding").collect()  # at most `sample` rows
    dim = len(fitted[0].embedding) if fitted else 1
    index = Partitions(np.array([r.embedding for r in fitted], np.float64).reshape(-1, dim), parts) if fitted else Partitions(np.ones((1, 1)))
    base = materialize(x.select(F.monotonically_increasing_id().alias("row_key"), "vec_id", "embedding").mapInArrow(_Assign(index), "row_key bigint, vec_id bigint, v binary, part int"))
    queries = base.where(F.col("vec_id") % step == 0)
    counts = np.zeros(index.parts, np.int64)
    for r in base.groupBy("part").count().collect():  # a row a part
        counts[r.part] = r["count"]
    asked = materialize(queries.select("row_key", "vec_id", "v").mapInArrow(_Visit(index, counts, 2 * top + 1), "row_key bigint, vec_id bigint, v binary, visits array<int>"))
    visits = np.zeros(index.parts, np.int64)
    for r in asked.select(F.explode("visits").alias("part")).groupBy("part").count().collect():
        visits[r.part] = r["count"]
    blocks = np.maximum(1, -(-counts // CELL_ROWS))
    waves = np.maximum(1, -(-visits // CELL_QUERIES))
    of = lambda sizes, part: F.element_at(F.array(*(F.lit(int(s)) for s in sizes)), part + 1)
    part = F.col("part")
    rows = base.withColumn("block", F.pmod(F.xxhash64("row_key"), of(blocks, part)).cast("int")).withColumn("wave", F.explode(F.sequence(F.lit(0), of(waves, part) - 1)))
    asks = asked.select("row_key", "vec_id", "v", F.explode("visits").alias("part"))
    asks = asks.withColumn("wave", F.pmod(F.xxhash64("row_key"), of(waves, part)).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), of(blocks, part) - 1)))
    keys = ["part", "block", "wave"]
    cells = rows.withColumn("asks", F.lit(0)).unionByName(asks.withColumn("asks", F.lit(1))).select(*keys, "asks", "row_key", "vec_id", "v")
    found = cells.repartition(*keys).sortWithinPartitions(*keys, "asks").mapInArrow(_Search(top), "query_key bigint, query_id bigint, vec_id bigint, score double")
    order = Window.partitionBy("query_key").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op8_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest vectors found for every twentieth vector, against all."""
    return search(table(spark, sf_dir, "embeddings"))
