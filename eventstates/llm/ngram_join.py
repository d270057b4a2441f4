"""Jaccard self-join on word shingles: MinHash LSH forest, then exact verification.

Equal texts are folded into one first. The forest keeps, for each of its trees, the signature of every
text as a sorted label: a sorted list of labels is a prefix tree, whose nodes are runs of labels with a
common prefix. The join climbs all trees from whole labels towards the root, level by level. A level
brings up the nodes that branch there; inside a node the whole signatures of its texts are compared, and
only pairs that agree in enough components become links, so that texts that merely share a passage stay
apart. Each new pair tells how likely the level was to bring it up, and so how many links are still
missing; climbing ends as soon as the recall estimated in this way reaches the target, and at the latest
where a pair at the threshold meets the target by itself.

Linked texts form candidate clusters, and inside a cluster the shingle sets of all texts are compared
exactly, chunk against chunk, which counts every link without listing pairs.

Edge cases: a text of fewer words than a shingle has one shingle, of all its words; null, empty and blank
texts have none and are linked to nothing but equal texts; very long texts count with all their shingles;
rows that repeat a text (or an id) stay, with the class of their text; ties of class ids fall to the least
id, then the least digest; an empty table gives no rows; only the id and the text of the input are used,
whatever its other columns are called.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts
from .common import free_name, keep, read, whole_text
from .components import connected_components
from .text_hash import hash_words, mix, shingles, windows

WIDTH, THRESHOLD = 5, 0.8
TREES, DEPTH, TARGET_RECALL = 20, 6, 0.9999
#: Share of equal components that makes a pair of a node a link: 5.5 standard errors under the threshold of 0.8.
NEAR = 0.6
#: Large nodes are cut into pieces of PIECE texts; a text joins the first leader of its piece with at least LEADER of its
#: components, and leaders of different pieces are linked from FAR on.
PIECE, LEADER, FAR = 512, 0.7, 0.4
#: Texts of a chunk, most texts and most bytes of text of a chunk in very large clusters, and owners of a rare shingle.
CHUNK, MOST_CHUNK, CHUNK_BYTES, RARE = 1024, 8192, 32 << 20, 16
#: Texts of a side that are compared at once, and rows of dense matrices that are worked on at once.
TILE, ROWS = 512, 128
#: Most large nodes that are broadcast.
MOST_BROADCAST = 200_000
_FACTORS = np.random.Generator(np.random.Philox(77)).integers(0, 2**63, TREES * DEPTH * 4, np.uint64) * np.uint64(2) + np.uint64(1)


def found_share(similarity: float, depth: int, trees: int = TREES) -> float:
    """Chance that two texts of this similarity agree in ``depth`` components or more in one of the trees."""
    return 1 - (1 - similarity**depth) ** trees


def lowest_level(threshold: float, trees: int = TREES, depth: int = DEPTH, target: float = TARGET_RECALL) -> int:
    """The level where even a pair at the threshold is found with the target's chance: no need to climb further."""
    while depth > 1 and found_share(threshold, depth, trees) < target:
        depth -= 1
    return depth


def estimated_recall(pairs: dict[int, float], level: int, threshold: float, trees: int, depth: int) -> float:
    """Share of all links that levels down to ``level`` have brought up.

    ``pairs`` counts the pairs found by their number of equal components. A pair found with chance p stands for 1/p
    pairs. Similarities are taken one standard error lower than measured, but not under the threshold, and one link
    at the threshold is supposed to be missing from the start, so that few pairs prove little.
    """
    components = trees * depth
    error = (threshold * (1 - threshold) / components) ** 0.5

    def missing(similarity: float) -> float:
        p = found_share(similarity, level, trees)
        return (1 - p) / p

    found, missed = 0.0, missing(threshold)
    for equal, n in pairs.items():
        if equal >= components * (threshold - 2 * error):
            found += n
            missed += n * missing(max(threshold, equal / components - error))
    return found / (found + missed)


def signatures(texts: list[str], width: int, trees: int, depth: int) -> list[bytes | None]:
    """The labels of all trees of each text, 16 bits per component; None where a text has no shingle."""
    (words,), offsets = hash_words(texts)
    sizes = np.diff(offsets)
    sets = windows(words, width)
    # windows that reach into the next text are left out; short texts get a shingle of their own
    starts = np.arange(len(sets))
    inside = starts + width <= np.repeat(offsets[1:], sizes)[: len(sets)]
    values, owner = sets[inside], np.repeat(np.arange(len(texts)), sizes)[: len(sets)][inside]
    short = [k for k in range(len(texts)) if 0 < sizes[k] < width]
    if short:
        values = np.r_[values, np.concatenate([shingles(words[offsets[k] : offsets[k + 1]], width) for k in short])]
        owner = np.r_[owner, short]
        order = np.argsort(owner, kind="stable")
        values, owner = values[order], owner[order]
    out: list[bytes | None] = [None] * len(texts)
    if len(values):
        first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
        low = np.empty((len(first), trees * depth), np.uint64)
        for k in range(trees * depth):
            low[:, k] = np.minimum.reduceat(values * _FACTORS[k], first)
        labels = (mix(low) >> np.uint64(48)).astype(">u2")
        for k, label in zip(owner[first], labels, strict=True):
            out[k] = label.tobytes()
    return out


def _signed(df: DataFrame, width: int, trees: int, depth: int) -> DataFrame:
    def start():
        return lambda texts: (((s,), 2 * trees * depth) for s in signatures(texts, width, trees, depth))

    return map_texts(df, "text", T.StructType([T.StructField("signature", T.BinaryType())]), start)


NODES = "level int, node binary, child int, tid long"


def forest_nodes(texts: DataFrame, lowest: int, trees: int, depth: int) -> DataFrame:
    """(tid, signature) -> members of all nodes from ``lowest`` on that branch, or hold equal labels.

    Labels are range-sorted once; every level is a prefix of the same order. Runs at the edge of a batch may go on in
    the next one, so their members are always given; nodes that turn out to have one child compare nothing later.
    """
    size = 2 * depth
    labels = texts.filter("signature is not null").select(
        "tid", F.explode(F.transform(F.sequence(F.lit(0), F.lit(trees - 1)), lambda t: F.struct(t.alias("tree"), F.substring("signature", t * size + 1, F.lit(size)).alias("label")))).alias("x")
    )
    labels = labels.select("tid", "x.tree", "x.label")
    spread = labels.repartitionByRange("tree", "label", "tid").sortWithinPartitions("tree", "label", "tid")

    def walk(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            tid, tree = batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.uint8)
            label = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint8).reshape(n, size)
            parts = label.reshape(n, depth, 2).astype(np.int32)
            parts = parts[:, :, 0] * 256 + parts[:, :, 1]
            same = (tree[1:] == tree[:-1])[:, None] & np.logical_and.accumulate(parts[1:] == parts[:-1], axis=1)
            for level in range(lowest, depth + 1):
                joined = same[:, level - 1]
                run = np.r_[0, np.cumsum(~joined)]
                branches = np.bincount(run[1:], joined & ~same[:, level] if level < depth else joined, minlength=run[-1] + 1) > 0
                branches[[0, -1]] = True
                at = np.flatnonzero(branches[run])
                keys = np.hstack([tree[at, None], label[at, : 2 * level]])
                child = parts[at, level] if level < depth else np.full(len(at), -1, np.int32)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(at), level, np.int32)), pa.array([k.tobytes() for k in keys], pa.binary()), pa.array(child, pa.int32()), pa.array(tid[at], pa.int64())],
                    names=["level", "node", "child", "tid"],
                )

    return spread.mapInArrow(walk, NODES)


def agreement(signatures: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of pairs of rows (texts x trees x components): equal components, deepest common prefix, and trees that share it so deep."""
    same = signatures[a] == signatures[b]
    common = np.logical_and.accumulate(same, axis=2).sum(axis=2)
    deepest = common.max(axis=1)
    return same.sum(axis=(1, 2)), deepest, (common == deepest[:, None]).sum(axis=1)


def roots_of(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least index that each of n items reaches over the edges (a, b)."""
    root = np.arange(n)
    while len(a):
        before = root.copy()
        np.minimum.at(root, a, before[b])
        np.minimum.at(root, b, before[a])
        root = root[root]
        if np.array_equal(root, before):
            break
    return root


def pairs_within(sizes: np.ndarray, most: int = 20_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (i < j) inside neighbouring groups of the given sizes, some ``most`` at a time."""
    start = np.repeat(np.cumsum(np.r_[0, sizes[:-1]]), sizes)
    before = np.arange(len(start)) - start  # members ahead in the same group: each is the partner of one pair
    total = np.cumsum(before)
    at = 0
    while at < len(start):
        end = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + most, side="right")))
        n = before[at:end]
        j = np.repeat(np.arange(at, end), n)
        i = np.arange(len(j)) - np.repeat(np.cumsum(np.r_[0, n[:-1]]) if len(n) else n, n) + start[j]
        if len(j):
            yield i, j
        at = end


FOUND = "a long, b long, node binary, equal int, n double"


def node_links(members: DataFrame, texts: DataFrame, level: int, trees: int, depth: int, near: float = NEAR, piece: int = PIECE) -> DataFrame:
    """Members of the nodes of one level -> links (a, b), leaders (node, a) of nodes in several pieces, and pair counts (equal, n).

    A pair counts at the level of its deepest common prefix in all trees, in equal parts in each of the trees that
    share it so deep, hence once; pairs that agree deeper were compared at an earlier level.
    """
    large = keep(members.groupBy("node").agg(F.count("*").alias("_n")).filter(F.col("_n") > piece), "large-nodes")
    if large.count() <= MOST_BROADCAST:  # keys of some ten bytes; beyond, the join is left to Spark, which splits hot nodes
        large = F.broadcast(large)
    cut = members.join(large, "node", "left").withColumn("pieces", F.coalesce(F.ceil(F.col("_n") / piece), F.lit(1)).cast("int"))
    cut = cut.withColumn("piece", F.pmod(F.xxhash64("tid"), F.col("pieces")).cast("int"))
    dealt = cut.join(texts.select("tid", "signature"), "tid").select("node", "piece", "pieces", "child", "tid", "signature")
    dealt = dealt.repartition("node", "piece").sortWithinPartitions("node", "piece", "tid")
    enough, lead, width = ceil(near * trees * depth), ceil(LEADER * trees * depth), 2 * trees * depth

    def compare(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        held: list[tuple[tuple, list[tuple]]] = []
        load = 0
        for group in _groups(batches, 3):
            if len(group[1]) < 2 and group[0][2] == 1:
                continue
            held.append(group)
            load += len(group[1]) ** 2
            if load > 200_000:
                yield from compared(held, seen)
                held, load = [], 0
        if held:
            yield from compared(held, seen)
        if seen:
            yield _found(equal=list(seen), n=list(seen.values()))

    def compared(held: list[tuple[tuple, list[tuple]]], seen: Counter) -> Iterator[pa.RecordBatch]:
        sizes = np.array([len(rows) for _, rows in held])
        child = np.array([r[0] for _, rows in held for r in rows])
        tid = np.array([r[1] for _, rows in held for r in rows], np.int64)
        signatures = np.frombuffer(b"".join(r[2] for _, rows in held for r in rows), np.uint8).reshape(-1, width).view(np.uint16).reshape(-1, trees, depth)
        cut = np.repeat([key[2] > 1 for key, _ in held], sizes)
        edges: list[tuple[np.ndarray, np.ndarray]] = []
        led: list[tuple[np.ndarray, np.ndarray]] = []
        for i, j in pairs_within(sizes):
            asked = np.flatnonzero((child[i] != child[j]) | (level == depth) | cut[i])
            i, j = i[asked], j[asked]
            equal, deepest, times = agreement(signatures, i, j)
            fresh = (deepest == level) & (equal >= enough)
            for e, n in zip(*_summed(equal[fresh], 1 / times[fresh]), strict=True):
                seen[e] += n
            edges.append((i[equal >= enough], j[equal >= enough]))
            led.append((i[(equal >= lead) & cut[i]], j[(equal >= lead) & cut[i]]))
        a, b = (np.concatenate(x) for x in zip(*edges, strict=True)) if edges else (np.empty(0, int), np.empty(0, int))
        root = roots_of(len(tid), a, b)
        moved = np.flatnonzero(root != np.arange(len(root)))
        if len(moved):
            yield _found(a=tid[moved], b=tid[root[moved]])
        if cut.any():
            leaders = _leaders(np.flatnonzero(cut), led)
            node = [key[0] for key, rows in held for _ in rows]
            yield _found(a=tid[leaders], node=[node[k] for k in leaders])

    return dealt.mapInArrow(compare, FOUND)


def _summed(keys: np.ndarray, weights: np.ndarray) -> tuple[list[int], list[float]]:
    total = np.bincount(keys, weights) if len(keys) else np.empty(0)
    return np.flatnonzero(total).tolist(), total[total > 0].tolist()


def _leaders(rows: np.ndarray, led: list[tuple[np.ndarray, np.ndarray]]) -> list[int]:
    """In order, each row that no earlier leader leads; ``led`` holds the pairs (i < j) close enough for it."""
    i, j = (np.concatenate(x) for x in zip(*led, strict=True)) if led else (np.empty(0, int), np.empty(0, int))
    order = np.argsort(i, kind="stable")
    i, j = i[order], j[order]
    follows: set[int] = set()
    out = []
    for row in rows.tolist():
        if row not in follows:
            out.append(row)
            follows.update(j[np.searchsorted(i, row) : np.searchsorted(i, row, side="right")].tolist())
    return out


def _found(a=None, b=None, node=None, equal=None, n=None) -> pa.RecordBatch:
    given = {"a": a, "b": b, "node": node, "equal": equal, "n": n}
    size = len(next(x for x in given.values() if x is not None))
    types = {"a": pa.int64(), "b": pa.int64(), "node": pa.binary(), "equal": pa.int32(), "n": pa.float64()}
    return pa.RecordBatch.from_arrays([pa.nulls(size, t) if given[c] is None else pa.array(given[c], t) for c, t in types.items()], names=list(types))


def leader_links(leaders: DataFrame, texts: DataFrame, trees: int, depth: int, far: float = FAR, piece: int = PIECE) -> DataFrame:
    """Links between the leaders (node, a) of one node's pieces, block by block; near copies leave few leaders."""
    numbers = leaders.groupBy("node").agg(F.ceil(F.count("*") / piece).cast("int").alias("parts"))
    own = leaders.join(numbers, "node").withColumn("part", F.pmod(F.xxhash64("a"), F.col("parts")).cast("int"))
    blocks = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    blocks = blocks.select("node", F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"), F.col("a").alias("tid"))
    dealt = blocks.join(texts.select("tid", "signature"), "tid").repartition("node", "i", "j").sortWithinPartitions("node", "i", "j", "tid")
    dealt = dealt.select("node", "i", "j", "tid", "signature")
    enough = ceil(far * trees * depth)

    def compare(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in _groups(batches, 3):
            tid = np.array([r[0] for r in rows], np.int64)
            signatures = np.frombuffer(b"".join(r[1] for r in rows), np.uint16).reshape(-1, trees, depth)
            edges = []
            for i, j in pairs_within(np.array([len(rows)])):
                linked = (signatures[i] == signatures[j]).sum(axis=(1, 2)) >= enough
                edges.append((i[linked], j[linked]))
            if edges:
                root = roots_of(len(tid), *(np.concatenate(x) for x in zip(*edges, strict=True)))
                moved = np.flatnonzero(root != np.arange(len(root)))
                if len(moved):
                    yield pa.RecordBatch.from_arrays([pa.array(tid[moved]), pa.array(tid[root[moved]])], names=["a", "b"])

    return dealt.mapInArrow(compare, "a long, b long")


@dataclass(frozen=True)
class Climb:
    """What the forest brought up: links (a, b), the level where climbing ended and the recall estimated there."""

    links: DataFrame
    level: int
    recall: float


def climb_forest(texts: DataFrame, threshold: float, trees: int, depth: int, target: float, near: float = NEAR, piece: int = PIECE) -> Climb:
    """Candidate links of (tid, signature): whole labels first, then shorter and shorter prefixes until the target recall."""
    lowest = lowest_level(threshold, trees, depth, target)
    nodes = keep(forest_nodes(texts, lowest, trees, depth), "nodes")
    parts: list[DataFrame] = []
    pairs: Counter = Counter()
    level, recall = depth + 1, 0.0
    while level > lowest and recall < target:
        level -= 1
        found = keep(node_links(nodes.filter(F.col("level") == level).drop("level"), texts, level, trees, depth, near, piece), "node-links")
        parts.append(found.filter("b is not null").select("a", "b"))
        leaders = found.filter("node is not null").select("node", "a")
        if not leaders.isEmpty():
            parts.append(leader_links(leaders, texts, trees, depth, piece=piece))
        for r in found.filter("equal is not null").groupBy("equal").agg(F.sum("n").alias("n")).collect():  # one row per number of equal components
            pairs[r["equal"]] += r["n"]
        recall = estimated_recall(pairs, level, threshold, trees, depth)
    links = parts[0]
    for part in parts[1:]:
        links = links.unionByName(part)
    return Climb(links, level, recall)


def chunks_of(n: Column, size: Column) -> Column:
    """Chunks of a cluster of n texts and ``size`` bytes: of CHUNK texts each; in very large clusters chunks grow with the root
    of n, which moves fewer rows, up to MOST_CHUNK texts. Blocks are compared in tiles of TILE texts in any case.
    """
    few = F.greatest(F.lit(16), F.ceil(F.sqrt(n / 64)), F.ceil(n / MOST_CHUNK))
    return F.greatest(F.lit(1), F.least(F.ceil(n / CHUNK), few), F.ceil(size / CHUNK_BYTES)).cast("int")


def compare_chunks(sets: list[np.ndarray], copies: np.ndarray, side: np.ndarray, threshold: float, tile: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Links inside one block: (linked documents, linked texts, index of the first text of its component) per text.

    ``side`` is 0 for all where a chunk meets itself; else only texts of different sides are compared. At most ``tile``
    (TILE) texts of a side are compared at once, so that dense matrices have a bounded size whatever the block.
    """
    n, tile = len(sets), tile or TILE
    if n <= 2 * tile:
        return _compare_tile(sets, copies, side, threshold)
    halves = [[part[k : k + tile] for k in range(0, len(part), tile)] for part in (np.flatnonzero(side == 0), np.flatnonzero(side))]
    if side.any():
        pairs = [(a, b) for a in halves[0] for b in halves[1]]
    else:
        pairs = [(a, b) for k, a in enumerate(halves[0]) for b in halves[0][k:]]
    documents, texts, root = np.zeros(n, np.int64), np.zeros(n, np.int64), list(range(n))

    def first(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b in pairs:
        both = a if a is b else np.r_[a, b]
        sides = np.zeros(len(both), np.int64)
        if a is not b:
            sides[len(a) :] = 1
        d, t, r = _compare_tile([sets[k] for k in both], copies[both], sides, threshold)
        documents[both] += d
        texts[both] += t
        for x in np.flatnonzero(r != np.arange(len(r))):
            low, high = sorted((first(int(both[x])), first(int(both[r[x]]))))
            root[high] = low
    return documents, texts, np.array([first(x) for x in range(n)], np.int64)


def _compare_tile(sets: list[np.ndarray], copies: np.ndarray, side: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The links of :func:`compare_chunks` in one tile. Shingles that one text alone has count in its size only; those of a
    few texts add to the counts of their pairs, and the others become columns of 0/1 matrices, a slice at a time.
    """
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    values = np.concatenate(sets) if n else np.empty(0, np.uint64)
    owner = np.repeat(np.arange(n), sizes)
    order = np.argsort(values, kind="stable")
    values, owner = values[order], owner[order]
    new = np.r_[True, values[1:] != values[:-1]] if len(values) else np.empty(0, bool)
    column = np.cumsum(new) - 1
    shared = np.bincount(column, minlength=1)[column] > 1 if len(values) else new
    owner, column = owner[shared], column[shared]
    owners = np.bincount(column, minlength=1)
    rare = owners[column] <= RARE
    common = _rare_pairs(owner[rare], column[rare], n)
    owner, column = owner[~rare], column[~rare]
    column = np.unique(column, return_inverse=True)[1] if len(column) else column
    columns = int(column[-1]) + 1 if len(column) else 0
    width = min(columns, max(256, (1 << 21) // max(1, n)))
    for low in range(0, columns, max(1, width)):
        a, b = np.searchsorted(column, [low, low + width])
        cells = np.zeros((n, width), np.float32)
        cells[owner[a:b], column[a:b] - low] = 1
        common += cells @ cells.T
    linked = np.empty((n, n), bool)
    slices = [slice(k, min(n, k + ROWS)) for k in range(0, n, ROWS)]
    for part in slices:
        joint = sizes[part, None] + sizes[None, :] - common[part]
        linked[part] = (common[part] >= threshold * joint - 1e-6) & (joint > 0)
        if side.any():
            linked[part] &= side[part, None] != side[None, :]
    np.fill_diagonal(linked, False)
    root = np.arange(n)
    while n:
        least = np.concatenate([np.minimum(root[part], np.where(linked[part], root[None, :], n).min(axis=1)) for part in slices])
        least = least[least]
        if np.array_equal(least, root):
            break
        root = least
    documents = np.concatenate([linked[part] @ copies for part in slices]) if n else np.zeros(0, np.int64)
    return documents, linked.sum(axis=1), root


def _rare_pairs(owner: np.ndarray, column: np.ndarray, n: int) -> np.ndarray:
    """How many of these shingles, sorted by column, each two texts share."""
    cells = []
    for lag in range(1, RARE):
        same = column[lag:] == column[:-lag]
        if not same.any():
            break
        cells.append(owner[:-lag][same] * n + owner[lag:][same])
    one_way = np.bincount(np.concatenate(cells), minlength=n * n).reshape(n, n).astype(np.float32) if cells else np.zeros((n, n), np.float32)
    return one_way + one_way.T


def _groups(batches: Iterable[pa.RecordBatch], n_keys: int) -> Iterator[tuple[tuple, list[tuple]]]:
    """Rows of sorted batches, gathered by their first columns."""
    key, rows = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if row[:n_keys] != key:
                if rows:
                    yield key, rows
                key, rows = row[:n_keys], []
            rows.append(row[n_keys:])
    if rows:
        yield key, rows


BLOCK_LINKS = "tid long, n_links long, n_text_links long, root long"


def verified_links(docs: DataFrame, members: DataFrame, width: int, threshold: float) -> DataFrame:
    """Texts of (key, first_id, tid, copies, cluster, chunk, chunks) -> one row per text and block it is in."""
    docs = docs.select("doc_id", "key", "text")
    # texts are dealt by key at every size: a plan that broadcasts members while they are few says nothing about large inputs
    own = docs.join(members.hint("merge"), (docs["key"] == members["key"]) & docs["doc_id"].eqNullSafe(members["first_id"])).select("text", "tid", "copies", "cluster", "chunk", "chunks")

    def start():
        def kernel(texts: list[str]) -> Iterator[tuple[tuple, int]]:
            (words,), offsets = hash_words(texts)
            for k in range(len(texts)):
                blob = shingles(words[offsets[k] : offsets[k + 1]], width).tobytes()
                yield (blob,), len(blob)

        return kernel

    sets = map_texts(own, "text", T.StructType([T.StructField("shingles", T.BinaryType())]), start)
    blocks = sets.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    blocks = blocks.select("cluster", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "tid", "chunk", "copies", "shingles")
    dealt = blocks.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "tid")

    def verify(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for (_, i, j), group in _groups(batches, 3):
            group = [g for k, g in enumerate(group) if k == 0 or g[0] != group[k - 1][0]]  # an id may repeat in the input
            tid = [g[0] for g in group]
            side = np.array([int(g[1] == j and i != j) for g in group])
            found = compare_chunks([np.frombuffer(g[3], np.uint64) for g in group], np.array([g[2] for g in group], np.int64), side, threshold)
            rows += [(t, int(a), int(b), tid[r]) for t, a, b, r in zip(tid, *found, strict=True)]
            if len(rows) > 50_000:
                yield _rows(rows)
                rows = []
        if rows:
            yield _rows(rows)

    def _rows(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=["tid", "n_links", "n_text_links", "root"])

    return dealt.mapInArrow(verify, BLOCK_LINKS)


def jaccard_join(
    df: DataFrame, key: str = "doc_id", text: str = "text", width: int = WIDTH, threshold: float = THRESHOLD, trees: int = TREES, depth: int = DEPTH, target_recall: float = TARGET_RECALL
) -> DataFrame:
    """One row per document: doc_id, class_id (least id of its class), n_links (other documents at or above the threshold,
    equal texts included), n_text_links (other texts), text_key (digest of the text), class_no (unlike class_id, distinct even
    where ids repeat) and ``is_first`` (the document bears its class's id).
    """
    docs = df.select(F.col(key).alias("doc_id"), whole_text(text).alias("text"))
    docs = docs.withColumns({"key": F.md5(F.col("text").cast("binary")), "bytes": F.octet_length("text").cast("long")})
    signed = keep(_signed(docs, width, trees, depth), "signed")
    texts = signed.groupBy("key").agg(F.count("*").alias("copies"), F.min("doc_id").alias("first_id"), F.first("bytes").alias("bytes"), F.first("signature").alias("signature"))
    texts = keep(texts.withColumn("tid", F.monotonically_increasing_id()), "texts")
    climbed = climb_forest(texts, threshold, trees, depth, target_recall)
    clusters = connected_components(climbed.links).withColumnRenamed("root", "cluster")
    sized = clusters.join(texts.select(F.col("tid").alias("node"), "bytes"), "node")
    sizes = keep(sized.groupBy("cluster").agg(F.count("*").alias("n"), F.sum("bytes").alias("size")), "cluster-sizes")
    chunks = chunks_of(F.col("n"), F.col("size"))
    members = clusters.join(sizes, "cluster").select("node", "cluster", chunks.alias("chunks"), F.pmod(F.xxhash64("node"), chunks).cast("int").alias("chunk"))
    members = keep(members.join(texts.drop("signature", "bytes"), members["node"] == texts["tid"]).drop("node"), "members")
    found = keep(verified_links(docs, members, width, threshold), "verified")
    counts = found.groupBy("tid").agg(F.sum("n_links").alias("n_links"), F.sum("n_text_links").alias("n_text_links"))
    classes = connected_components(found.select(F.col("tid").alias("a"), F.col("root").alias("b"))).withColumnRenamed("root", "class")
    wide = texts.drop("signature", "bytes").join(classes, texts["tid"] == classes["node"], "left").drop("node")
    wide = keep(wide.withColumn("class", F.coalesce("class", "tid")).join(counts, "tid", "left"), "classes")
    names = keep(wide.groupBy("class").agg(F.min("first_id").alias("class_id")), "class-ids")
    named = wide.join(names, "class").select(
        "key", "class_id", F.col("class").alias("class_no"), (F.coalesce("n_links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("n_text_links", F.lit(0)).alias("n_text_links")
    )
    named = keep(named, "named")
    out = signed.select("doc_id", "key").join(named, "key")
    return out.select("doc_id", "class_id", "n_links", "n_text_links", F.col("key").alias("text_key"), "class_no", F.col("doc_id").eqNullSafe(F.col("class_id")).alias("is_first"))


def one_of_each_class(df: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of ``df`` that stand for their class of near copies: least id, then least digest; equal rows leave one."""
    found = jaccard_join(df, key, text, **options).filter("is_first")
    mine = free_name(df, "near_key")
    named = lambda text_key, of: F.concat_ws("/", text_key, of.cast("string"))  # noqa: E731  one name for text and id: both steps below are dealt by it
    firsts = found.groupBy("class_no").agg(F.min("text_key").alias("k"), F.first("class_id").alias("id"))
    firsts = keep(firsts.select(named(F.col("k"), F.col("id")).alias(mine)), "firsts")
    keyed = df.withColumn(mine, named(F.md5(whole_text(text).cast("binary")), F.col(key)))
    return keyed.join(firsts.hint("merge"), mine, "left_semi").dropDuplicates([mine]).drop(mine)


def op8_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join(read(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "class_id", "n_links", "n_text_links")


OP8_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws, md5(coalesce(text, '')) AS k FROM documents
), t AS (
  SELECT k, min(doc_id) AS tid, count(*) AS copies, any_value(ws) AS ws FROM d GROUP BY k
), g AS (
  SELECT tid, unnest(generate_series(1, greatest(len(ws) - 4, 1))) AS p, ws FROM t WHERE len(ws) > 0
), s AS (
  SELECT DISTINCT tid, array_to_string(list_slice(ws, p, p + 4), ' ') AS g FROM g
), n AS (
  SELECT tid, count(*) AS n FROM s GROUP BY tid
), c AS (
  SELECT a.tid AS a, b.tid AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.tid <> b.tid GROUP BY 1, 2
), e AS (
  SELECT c.a, c.b FROM c JOIN n x ON x.tid = c.a JOIN n y ON y.tid = c.b WHERE 10 * c.c >= 8 * (x.n + y.n - c.c)
), r AS (
  SELECT tid AS node, tid AS root FROM t
  UNION
  SELECT e.b, r.root FROM r JOIN e ON e.a = r.node
), m AS (
  SELECT node, min(root) AS class_id FROM r GROUP BY node
), l AS (
  SELECT e.a AS tid, sum(t.copies) AS n_links, count(*) AS n_text_links FROM e JOIN t ON t.tid = e.b GROUP BY e.a
)
SELECT d.doc_id, m.class_id, CAST(coalesce(l.n_links, 0) + t.copies - 1 AS BIGINT) AS n_links, CAST(coalesce(l.n_text_links, 0) AS BIGINT) AS n_text_links
FROM d JOIN t ON t.k = d.k JOIN m ON m.node = t.tid LEFT JOIN l ON l.tid = t.tid
"""
