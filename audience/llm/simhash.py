"""SimHash near-duplicates: fingerprints, and a self-join of their binary trie within a Hamming budget.

The trie is cut for a cluster by pigeonhole: with a budget of b bits and b + 1 blocks, two fingerprints in
reach of each other agree in a whole block. Each block in turn is the top of a trie; below an equal top, a
task walks pairs of nodes together, adding up differing bits, and leaves a pair as soon as the budget is
exceeded. Where a top has very many fingerprints, the bits left are cut into blocks again, as often as it takes:
only those rows are copied once more, and no task takes an unbounded group. Tasks stream their groups one after
the other and return a spanning forest of the links that they find, never all pairs of a group.

The pipeline's stage has a looser rule than op3's four bits: texts that have 0.8 of their five-word shingles in
common are copies. Fingerprints of five-word shingles are joined by the trie first, and each link is compared
exactly; that settles copies with few edits. Others are up to 14 bits apart, too many for blocks, so min-hash bands
bring together what the trie has left in different components, and those pairs are compared exactly, too. Their
number can grow with the square of a group of texts just below the rule, so pairs are no rows: tasks get the
members of a group, compare them in memory and return spanning forests.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from audience.llm.common import batch, forget, free_name, materialize, ship, table, take_over
from audience.llm.components import connected_components

SEED, WIDTH, BUDGET = 42, 4, 4
#: What the pipeline takes for a near copy (words of a shingle, least Jaccard index), and the min-hash bands that find candidates:
#: a pair at just that index shares none of them with a chance of (1 - 0.8 ** 6) ** 40 = 5e-6.
COPY_WIDTH, COPY_AT, BANDS, BAND_ROWS = 5, 0.8, 40, 6
#: Bytes of a min-hash signature, and the share of them that must agree before texts are compared: five deviations below 0.8.
SIGNATURE, ALIKE_AT = 160, 0.64
#: Nodes and bytes of text of a family of like signatures, and nodes of a bucket of a band, above which they are cut into blocks.
CROWDED, FAMILY_BYTES, BUCKET = 512, 4 << 20, 1 << 13
#: Pairs of signatures compared at once.
PAIRS = 1 << 16
#: Fingerprints below one top before the rest of their bits is cut again, and rows that a task joins at once (whole groups).
SPLIT_ABOVE, AT_ONCE = 1 << 19, 1 << 17
#: Node pairs walked at once, and products of node sizes that are compared outright.
FRONTIER, LEAF = 1 << 18, 48


def shingles(text: str | None, width: int) -> np.ndarray:
    """The hashes of all word shingles of a text, repeats included; fewer words: of the whole sequence; none without words."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([digest(joined, SEED)] if words else [], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.r_[0, ends[:-width] + 1]
    del words
    out, view = np.empty(len(starts), np.uint64), memoryview(joined)
    for at in range(0, len(starts), 1 << 14):
        piece = zip(starts[at : at + (1 << 14)].tolist(), ends[width - 1 :][at : at + (1 << 14)].tolist())
        found = [digest(view[a:b], SEED) for a, b in piece]
        out[at : at + len(found)] = found
    return out


def majority(hashes: np.ndarray) -> int:
    """The 64 majority bits of hashes; 0 without any."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        part = hashes[at : at + (1 << 14)].astype("<u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, width: int = WIDTH) -> int:
    """The 64 majority bits of the hashes of all word shingles; 0 without words (null and empty too)."""
    return majority(shingles(text, width))


def _fingerprints(batches):
    take_over("simhash")
    schema = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])
    for b in batches:
        prints = np.array([fingerprint(t) for t in b.column(1).to_pylist()], np.uint64).view(np.int64)
        yield batch(schema, b.column(0), prints)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp) of every row; fp holds the 64 bits as a signed integer."""
    ship(docs.sparkSession)
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(_fingerprints, "doc_id bigint, fp bigint")


def rotations(rows: DataFrame, budget: int) -> DataFrame:
    """(path, bits, rest, fp) -> a row for each of budget + 1 blocks of the `bits` uppermost bits of rest.

    path gets the block's number and bits added; rest has the other bits in their order, shifted to the top.
    """
    blocks = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(budget))).alias("k"))
    edge = lambda k: f"int(bits * ({k}) div {budget + 1})"
    blocks = blocks.withColumns({"start": F.expr(edge("k")), "width": F.expr(f"{edge('k + 1')} - {edge('k')}")})
    head = "if(start = 0, 0L, shiftleft(shiftrightunsigned(rest, 64 - start), 64 - start))"
    blocks = blocks.withColumn("turned", F.expr(f"shiftleft(rest, start) | shiftrightunsigned({head}, bits - start)"))
    top = F.expr("if(width = 0, 0L, shiftrightunsigned(turned, 64 - width))")
    return blocks.select(F.concat_ws("/", "path", F.concat(F.conv(F.col("k").cast("string"), 10, 36), F.lit(":"), F.hex(top))).alias("path"), F.expr("bits - width").alias("bits"), F.expr("if(width = 0, turned, shiftleft(turned, width))").alias("rest"), "fp")


def components_of(n: int, a: np.ndarray, b: np.ndarray, label: np.ndarray) -> np.ndarray:
    """label: a forest of roots so far (label[i] <= i); returns it with the links a-b taken in, paths cut short."""
    while len(a):
        ra, rb = label[a], label[b]
        keep = ra != rb
        if not keep.any():
            break
        a, b, ra, rb = a[keep], b[keep], ra[keep], rb[keep]
        np.minimum.at(label, np.maximum(ra, rb), np.minimum(ra, rb))
        while True:
            up = label[label]
            if np.array_equal(up, label):
                break
            label = up
    return label


def trie_join(group: np.ndarray, side: np.ndarray, value: np.ndarray, bits: int, budget: int, frontier: int = FRONTIER) -> np.ndarray:
    """Roots (row numbers) after linking all rows of a group whose values differ in at most `budget` of the top `bits`.

    Rows are sorted by (group, side, value). A group of side 2 is linked with itself, one of sides 0 and 1 only
    across the sides. A node is a range of rows with one prefix. Pairs of nodes go
    down bit by bit; a pair all of whose rows are one component already has nothing to add and is left.
    """
    n = len(value)
    label = np.arange(n)
    if n < 2:
        return label
    starts = np.flatnonzero(np.r_[True, (group[1:] != group[:-1]) | (side[1:] != side[:-1])])
    ends = np.r_[starts[1:], n]
    two = np.r_[(group[starts[1:]] == group[starts[:-1]]), False] if len(starts) > 1 else np.zeros(1, bool)
    second = np.r_[False, two[:-1]]
    single = ~two & ~second & (side[starts] == 2)
    i, s = np.flatnonzero(two), np.flatnonzero(single)
    pairs = np.concatenate([np.stack([starts[s], ends[s], starts[s], ends[s], 0 * s]), np.stack([starts[i], ends[i], starts[i + 1], ends[i + 1], 0 * i])], axis=1)
    stack = [(0, pairs)]
    while stack:
        depth, p = stack.pop()
        if p.shape[1] > frontier:
            half = p.shape[1] // 2
            stack += [(depth, p[:, half:]), (depth, p[:, :half])]
            continue
        run = np.cumsum(np.r_[0, label[1:] != label[:-1]])
        same = (run[p[0]] == run[p[1] - 1]) & (run[p[2]] == run[p[3] - 1]) & (label[p[0]] == label[p[2]])
        p = p[:, ~same]
        own = p[0] == p[2]
        sizes = (p[1] - p[0]) * (p[3] - p[2])
        sure = p[4] + bits - depth <= budget
        small = (sizes <= LEAF) & ~sure
        if sure.any():
            # whatever the bits left, the budget holds: link each row to the first of the other node
            q = p[:, sure]
            for lo, hi, other in ((q[0], q[1], q[2]), (q[2], q[3], q[0])):
                size = hi - lo
                label = components_of(n, np.repeat(lo, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size), np.repeat(other, size), label)
        if small.any():
            q = p[:, small]
            size, width = sizes[small], q[3] - q[2]
            k = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            w = np.repeat(width, size)
            a, b = np.repeat(q[0], size) + k // w, np.repeat(q[2], size) + k % w
            near = (a != b) & (np.bitwise_count(value[a] ^ value[b]) <= budget)
            label = components_of(n, a[near], b[near], label)
        rest = ~small & ~sure
        p, own = p[:, rest], own[rest]
        if not p.shape[1] or depth == bits:
            continue
        ones = np.cumsum(np.r_[0, (value >> np.uint64(63 - depth)) & np.uint64(1)]).astype(np.int64)
        mid_a, mid_b = p[1] - (ones[p[1]] - ones[p[0]]), p[3] - (ones[p[3]] - ones[p[2]])
        kids = [(p[0], mid_a, p[2], mid_b, p[4]), (mid_a, p[1], mid_b, p[3], p[4]), (p[0], mid_a, mid_b, p[3], p[4] + 1)]
        cross = ~own
        kids.append((mid_a[cross], p[1][cross], p[2][cross], mid_b[cross], p[4][cross] + 1))
        down = np.concatenate([np.stack(k) for k in kids], axis=1)
        down = down[:, (down[0] < down[1]) & (down[2] < down[3]) & (down[4] <= budget)]
        if down.shape[1]:
            stack.append((depth + 1, down))
    return label


class _Join:
    """Rows (path, fp, rest) with the rows of a path next to each other; whole groups, about AT_ONCE rows of them, are joined at a time."""

    def __init__(self, budget: int):
        self.budget = budget

    def __call__(self, batches):
        held, rows, enough = [], 0, AT_ONCE
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            rows += b.num_rows
            if rows >= enough:
                whole = pa.Table.from_batches(held).combine_chunks()
                path = whole.column(0).combine_chunks()
                last = np.flatnonzero(pc.not_equal(path.slice(1), path.slice(0, len(path) - 1)).to_numpy(zero_copy_only=False))
                if len(last):
                    end = int(last[-1]) + 1
                    yield from self.join(whole.slice(0, end))
                    held, rows = whole.slice(end).to_batches(), len(whole) - end
                enough = max(AT_ONCE, 2 * rows)
        if held:
            yield from self.join(pa.Table.from_batches(held).combine_chunks())

    def join(self, table):
        schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
        path = table.column(0).combine_chunks()
        new = pc.not_equal(path.slice(1), path.slice(0, len(path) - 1)).to_numpy(zero_copy_only=False)
        group = np.cumsum(np.r_[0, new])
        fp, rest = table.column(1).to_numpy(), table.column(2).to_numpy().view(np.uint64)
        order = np.lexsort((rest, group))
        group, fp, rest = group[order], fp[order], rest[order]
        root = trie_join(group, np.full(len(group), 2), rest, 64, self.budget)
        linked = np.flatnonzero(root != np.arange(len(root)))
        for at in range(0, len(linked), 1 << 16):
            k = linked[at : at + (1 << 16)]
            yield batch(schema, fp[k], fp[root[k]])


def links(distinct: DataFrame, budget: int = BUDGET, split_above: int = SPLIT_ABOVE) -> DataFrame:
    """(u, v): a spanning forest, task by task, of all links between distinct fingerprints within the budget.

    A path with more than `split_above` fingerprints is cut again below: two of them in reach agree in one of the
    blocks of the bits that are left. With r bits left a path has 2 ** r fingerprints at most, so this ends.
    """
    at = distinct.select(F.lit(None).cast("string").alias("path"), F.lit(64).alias("bits"), F.col("fp").alias("rest"), "fp")
    ready = None
    while True:
        turned = rotations(at, budget)
        hot = materialize(turned.groupBy("path").agg(F.count("*").alias("n")).where(F.col("n") > split_above).select("path"))
        if hot.isEmpty():
            break
        cool = turned.join(hot, "path", "left_anti")
        ready = cool if ready is None else ready.unionAll(cool)
        at = materialize(turned.join(hot, "path", "left_semi"))
    ready = turned if ready is None else ready.unionAll(turned)
    return ready.select("path", "fp", "rest").repartition("path").sortWithinPartitions("path").mapInArrow(_Join(budget), "u bigint, v bigint")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: int = BUDGET, split_above: int = SPLIT_ABOVE) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of docs.

    Rows without words have fingerprint zero and are linked like any other. Repeated rows stay repeated.
    component_id is the smallest id that links reach (null only where a whole component has null ids). An
    empty table gives an empty result; other columns of docs are ignored, whatever their names.
    """
    prints = materialize(fingerprints(docs, id_col, text_col))
    firsts = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    roots = connected_components(links(firsts.select("fp"), budget, split_above))
    labelled = firsts.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "first_id")
    smallest = labelled.groupBy("root").agg(F.min("first_id").alias("component_id"))
    classes = labelled.join(smallest, "root").select("fp", "component_id")
    return prints.join(classes, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def near_copy(a: np.ndarray, b: np.ndarray, at: float = COPY_AT) -> bool:
    """Whether two sets of shingles, each as the sorted hashes of its own, have a Jaccard index of at least `at`.

    Hashes have 64 bits: that two of a million shingles are taken for one has a chance of 3e-8.
    """
    if min(len(a), len(b)) < at * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= at * (len(a) + len(b) - both)


#: Odd factors: each permutes the numbers of 64 bits, whose order after it is another one.
_FACTORS = np.random.default_rng(SEED).integers(0, 2**63, BANDS * BAND_ROWS, dtype=np.uint64)[:, None] * np.uint64(2) + np.uint64(1)


def bands(hashes: np.ndarray) -> tuple[list[int], bytes]:
    """BANDS keys of a set of hashes, each equal for two sets with the chance of their Jaccard index to the power BAND_ROWS, and its signature."""
    if not len(hashes):
        return [], b""
    least = np.full(len(_FACTORS), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), 1 << 11):
        np.minimum(least, (hashes[at : at + (1 << 11)] * _FACTORS).min(axis=1), out=least)
    rows = least.reshape(BANDS, BAND_ROWS)
    return [xxhash.xxh64_intdigest(r.tobytes(), k) - 2**63 for k, r in enumerate(rows)], (least[:SIGNATURE] >> np.uint64(40)).astype(np.uint8).tobytes()


def _sketches(batches):
    take_over("simhash")
    schema = pa.schema([("node", pa.int64()), ("words", pa.binary()), ("fp", pa.int64()), ("bands", pa.list_(pa.int64())), ("sig", pa.binary())])
    for b in batches:
        words, prints, keys = [], [], []
        for t in b.column(1):
            t = t.as_py()
            words.append(hashlib.blake2b(b" ".join((t or "").encode("utf-8", "surrogatepass").lower().split()), digest_size=16).digest())
            found = shingles(t, COPY_WIDTH)
            prints.append(majority(found))
            keys.append(bands(np.unique(found)))
        yield batch(schema, b.column(0), words, np.array(prints, np.uint64).view(np.int64), *map(list, zip(*keys)))


def _alike(batches):
    """The (u, v) of (u, v, a, z) whose signatures a and z agree often enough."""
    for b in batches:
        if b.num_rows:
            a, z = (np.frombuffer(b"".join(b.column(k).to_pylist()), np.uint8).reshape(b.num_rows, SIGNATURE) for k in (2, 3))
            yield b.select([0, 1]).filter(pa.array((a == z).mean(axis=1) >= ALIKE_AT))


def _near_pairs(batches):
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
    of, right = None, None
    for b in batches:
        found = []
        for u, v, a, z in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3)):
            if v != of:
                of, right = v, np.unique(shingles(z.as_py(), COPY_WIDTH))
            if near_copy(np.unique(shingles(a.as_py(), COPY_WIDTH)), right):
                found.append((u, v))
        if found:
            yield batch(schema, *zip(*found))


def _checked(pairs: DataFrame, texts: DataFrame, signatures: DataFrame) -> DataFrame:
    """The (u, v) whose texts are near copies; texts: (node, text). Only texts of pairs with like signatures are moved."""
    spark = pairs.sparkSession
    sign = lambda k, t: signatures.select(F.col("node").alias(k), F.col("sig").alias(t)).where(F.length(t) > 0)
    alike = materialize(pairs.join(sign("u", "a"), "u").join(sign("v", "z"), "v").select("u", "v", "a", "z").mapInArrow(_alike, "u bigint, v bigint"))
    named = materialize(alike.select(F.explode(F.array("u", "v")).alias("node")).distinct())
    own = materialize(texts.join(named, "node", "left_semi"))
    side = lambda k, t: own.select(F.col("node").alias(k), F.col("text").alias(t))
    out = materialize(alike.join(side("u", "a"), "u").join(side("v", "z"), "v").select("u", "v", "a", "z").mapInArrow(_near_pairs, "u bigint, v bigint"))
    for x in (alike, named, own):
        forget(spark, x)
    return out


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(node, root) for every row of docs: rows linked by chains of texts with COPY_AT of their 5-word shingles in common.

    Rows with the same words are one node first (no words too). The trie's links between fingerprints, and nodes of
    one fingerprint, are compared exactly. Then nodes that share a band but no component are: each with the smallest
    of its band, then, family by family, all that are still apart; a cluster of many copies is so not compared pair by
    pair, and no pair that shares a band goes without. Ids must be distinct.
    """
    spark = docs.sparkSession
    ship(spark)
    texts = docs.select(F.col(id_col).cast("bigint").alias("node"), F.col(text_col).cast("string").alias("text"))
    sketched = materialize(texts.mapInArrow(_sketches, "node bigint, words binary, fp bigint, bands array<bigint>, sig binary"))
    firsts = materialize(sketched.groupBy("words").agg(F.min("node").alias("node"), *(F.first(c).alias(c) for c in ("fp", "bands", "sig"))))
    found = _checked(_trie_pairs(firsts), texts, firsts)
    rooted = firsts.select("node", "bands").join(connected_components(found), "node", "left").select("node", F.coalesce("root", "node").alias("root"), "bands")
    w = Window.partitionBy("k", "band")
    dealt = rooted.select("node", "root", F.posexplode("bands").alias("k", "band"))
    dealt = dealt.withColumns({"centre": F.min(F.struct("node", "root")).over(w), "least": F.min("root").over(w), "most": F.max("root").over(w)})
    buckets = materialize(dealt.where("least <> most").select("k", "band", "node", "root", "centre"))
    pairs = materialize(buckets.where("root <> centre.root").select(F.col("node").alias("u"), F.col("centre.node").alias("v")).distinct())
    found = materialize(found.union(_checked(pairs, texts, firsts)))
    second = connected_components(found)
    labelled = buckets.select("k", "band", "node").join(second, "node", "left").select("k", "band", "node", F.coalesce("root", "node").alias("root"))
    labelled = labelled.withColumns({"least": F.min("root").over(w), "most": F.max("root").over(w), "n": F.count("*").over(w)})
    apart = labelled.where("least <> most").select("k", "band", "node", "root", "n")
    rest = _compared(_families(apart, firsts), texts, firsts, second)
    roots = connected_components(found.union(rest)).withColumnRenamed("node", "first")
    for x in (buckets, pairs):
        forget(spark, x)
    rows = sketched.select("node", "words").join(firsts.select("words", F.col("node").alias("first")), "words")
    return rows.join(roots, "first", "left").select("node", F.coalesce("root", "first").alias("root"))


def _dealt(rows: DataFrame, blocks, *group: str) -> DataFrame:
    """Rows of a group, whose nodes fall into `blocks` blocks, once for each pair of blocks (i, j) that has theirs; the rows of a pair are next to each other.

    side: 2 where i = j, else 0 and 1. A group of one block is dealt once; every two nodes of a group meet in just one cell.
    """
    dealt = rows.withColumn("own", F.pmod(F.xxhash64("node"), blocks)).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), blocks - 1)))
    dealt = dealt.withColumns({"i": F.least("own", "other"), "j": F.greatest("own", "other"), "side": F.expr("case when own = other then 2 when own < other then 0 else 1 end")})
    keys = [*group, "i", "j"]
    return dealt.repartition(*keys).sortWithinPartitions(*keys)


def _begins(whole, keys: int) -> np.ndarray:
    """Numbers of the rows, besides the first, that differ from the one before in the first `keys` columns."""
    new = np.zeros(max(len(whole) - 1, 0), bool)
    for k in range(keys):
        c = whole.column(k).to_numpy()
        new |= c[1:] != c[:-1]
    return np.flatnonzero(new) + 1


def _whole_groups(batches, keys: int, at_once: int):
    """Tables of whole groups (equal first `keys` columns, next to each other), of about at_once rows."""
    held, rows, enough = [], 0, at_once
    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        rows += b.num_rows
        if rows >= enough:
            whole = pa.Table.from_batches(held).combine_chunks()
            begins = _begins(whole, keys)
            if len(begins):
                end = int(begins[-1])
                yield whole.slice(0, end)
                held, rows = whole.slice(end).to_batches(), len(whole) - end
            enough = max(at_once, 2 * rows)
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _signatures(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, SIGNATURE)


def _alike_forest(batches):
    """(k, band, i, j, side, node, root, sig) -> (u, v): a spanning forest of the pairs of a cell that have like signatures and different roots."""
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
    for t in _whole_groups(batches, 4, 1 << 14):
        side, root, sig = t.column(4).to_numpy(), t.column(6).to_numpy(), _signatures(t.column(7))
        node, at = np.unique(t.column(5).to_numpy(), return_inverse=True)
        label = np.arange(len(node))
        begins = np.r_[0, _begins(t, 4), len(t)]
        left = np.repeat(begins[1:], np.diff(begins)) - np.arange(len(t)) - 1
        total = np.r_[0, np.cumsum(left)]
        lo = 0
        while lo < len(t):
            hi = max(lo + 1, int(np.searchsorted(total, total[lo] + PAIRS, "right")) - 1)
            a = np.repeat(np.arange(lo, hi), left[lo:hi])
            b = a + 1 + np.arange(len(a)) - (total[a] - total[lo])
            keep = (root[a] != root[b]) & ((side[a] == 2) | (side[a] != side[b])) & (label[at[a]] != label[at[b]])
            a, b, lo = a[keep], b[keep], hi
            for x in range(0, len(a), PAIRS):
                p, q = a[x : x + PAIRS], b[x : x + PAIRS]
                like = (sig[p] == sig[q]).mean(axis=1) >= ALIKE_AT
                label = components_of(len(node), at[p[like]], at[q[like]], label)
        linked = np.flatnonzero(label != np.arange(len(label)))
        if len(linked):
            yield batch(schema, node[linked], node[label[linked]])


def _families(apart: DataFrame, firsts: DataFrame) -> DataFrame:
    """(node, family): nodes with a like signature of another root in one of their buckets, and the family that chains of these make."""
    signed = apart.join(firsts.select("node", "sig"), "node")
    cells = _dealt(signed, F.ceil(F.col("n") / F.lit(BUCKET)), "k", "band").select("k", "band", "i", "j", "side", "node", "root", "sig")
    chained = connected_components(cells.mapInArrow(_alike_forest, "u bigint, v bigint"))
    return materialize(chained.select("node", F.col("root").alias("family")).union(chained.select("root", "root").distinct()))


def copies_within(node: np.ndarray, root: np.ndarray, side: np.ndarray, sig: np.ndarray, sets: list[np.ndarray], at: float = COPY_AT) -> list[tuple[int, int]]:
    """A spanning forest of the near copies (see near_copy) of a cell, rows of one root being linked before.

    Each row is compared with all later ones that are not linked with it yet and whose signatures are like its own.
    """
    n, found = len(node), []
    known, ids = np.unique(np.concatenate(sets), return_inverse=True)
    size = np.array([len(x) for x in sets])
    of, marked = np.split(ids, np.cumsum(size)[:-1]), np.zeros(len(known), bool)
    label = np.unique(root, return_inverse=True)[1]
    for i in range(n - 1):
        js = np.arange(i + 1, n)
        js = js[(label[js] != label[i]) & ((side[i] == 2) | (side[js] != side[i]))]
        js = js[np.minimum(size[js], size[i]) >= at * np.maximum(size[js], size[i])]
        js = js[(sig[js] == sig[i]).mean(axis=1) >= ALIKE_AT]
        if not len(js):
            continue
        marked[of[i]] = True
        for j in js:
            both = np.count_nonzero(marked[of[j]]) if label[j] != label[i] else 0
            if both and both >= at * (size[i] + size[j] - both):
                label[label == label[j]] = label[i]
                found.append((int(node[i]), int(node[j])))
        marked[of[i]] = False
    return found


def _copies(batches):
    """(family, i, j, side, node, root, sig, text) -> (u, v): spanning forests of the near copies of a cell."""
    take_over("simhash")
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
    for t in _whole_groups(batches, 3, 256):
        begins = [0, *_begins(t, 3).tolist(), len(t)]
        for lo, hi in zip(begins, begins[1:]):
            g = t.slice(lo, hi - lo)
            side, node, root = (g.column(k).to_numpy() for k in (3, 4, 5))
            sets = [np.unique(shingles(x.as_py(), COPY_WIDTH)) for x in g.column(7)]
            if found := copies_within(node, root, side, _signatures(g.column(6)), sets):
                yield batch(schema, *zip(*found))


def _compared(families: DataFrame, texts: DataFrame, signatures: DataFrame, roots: DataFrame) -> DataFrame:
    """(u, v): near copies of different roots in a family, as spanning forests; a text is moved once for each block of its family."""
    own = materialize(texts.join(families, "node"))
    sizes = own.groupBy("family").agg(F.greatest(F.ceil(F.count("*") / F.lit(max(CROWDED, 1))), F.ceil(F.sum(F.octet_length("text")) / F.lit(FAMILY_BYTES))).alias("blocks"))
    rows = own.join(sizes, "family").join(signatures.select("node", "sig"), "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    cells = _dealt(rows, F.col("blocks"), "family").select("family", "i", "j", "side", "node", "root", "sig", "text")
    out = materialize(cells.mapInArrow(_copies, "u bigint, v bigint"))
    forget(texts.sparkSession, own)
    return out


def _trie_pairs(firsts: DataFrame) -> DataFrame:
    """(u, v): nodes of one fingerprint, each with the smallest, and the smallest ones of fingerprints that the trie links."""
    by_print = materialize(firsts.groupBy("fp").agg(F.min("node").alias("centre")))
    same = firsts.join(by_print, "fp").where("node <> centre").select(F.col("node").alias("u"), F.col("centre").alias("v"))
    side = lambda fp, n: by_print.select(F.col("fp").alias(fp), F.col("centre").alias(n))
    linked = links(by_print.select("fp")).toDF("a", "z").join(side("a", "u"), "a").join(side("z", "v"), "z").select("u", "v")
    return materialize(same.unionByName(linked))


def keep_one(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each group of near copies (see near_copies) the row with the smallest doc_id stays.

    Repeated doc_ids can't be told apart by id, so rows are numbered first; of rows with equal ids and texts
    one stays. Rows with a null id are kept only if their group has no row with an id.
    """
    key = free_name(docs, "row_key")
    numbered = materialize(docs.withColumn(key, F.monotonically_increasing_id()))
    ids = numbered.select("doc_id", F.col(key).alias("row_key"))
    found = near_copies(numbered, key)
    chosen = (
        found.select(F.col("node").alias("row_key"), "root")
        .join(ids, "row_key")
        .groupBy("root")
        .agg(F.min(F.struct(F.col("doc_id").isNull().alias("missing"), F.col("doc_id").alias("id"), F.col("row_key").alias("row_key"))).alias("best"))
        .select(F.col("best.row_key").alias(key))
    )
    return numbered.join(chosen, key, "left_semi").select(*docs.columns)


def op3_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its fingerprint and the smallest doc_id of its component."""
    return near_duplicates(table(spark, sf_dir, "documents"))
