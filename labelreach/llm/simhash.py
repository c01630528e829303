"""SimHash near-duplicates by a binary trie self-join.

A text's fingerprint has a bit set where more than half of its shingle hashes have it. Distinct fingerprints are joined
with themselves: node pairs of their binary trie are walked together from the root, differing bits add up, and a pair is
dropped when they exceed the budget. To spread the walk there are budget + 1 tries, each of which begins with another run
of the bits; two fingerprints within the budget agree on one run at least, so in that run's trie no pair of different
nodes need be followed as long as the run lasts. The first few levels, as many as leave about ``ROOT`` fingerprints under
a node, are thus plain prefixes, whose subtries are dealt to the tasks and walked there: so a fingerprint goes to
budget + 1 subtries, whatever the number of all. A prefix that too many fingerprints share is extended to its whole run,
then cut again over the bits that are left, down to subtries of some thousands; nothing is capped. A task gives a forest
of its links, not all pairs, and connected components come from alternating star contractions.

Copies of a fingerprint are counted before anything is joined, so a group of copies is one fingerprint. Only ids and
fingerprints are shuffled, never texts.

Defined cases: null, empty and white-space texts have the fingerprint zero, linked like any other; texts shorter than a
shingle are one shingle; repeated rows are copies; null ids belong to the component of their fingerprint, which has the
smallest other id; an empty table gives an empty result; other columns don't travel.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, released, settle
from .overlap import similar_links, text_key

BUDGET, SHINGLE, SEED = 2, 3, 42
#: Fingerprints under a root, about; a root with more than SUBTRIE is cut again, and so many times at most.
ROOT, SUBTRIE, CUTS = 1024, 4096, 4
#: Node pairs walked at once, and most member pairs of a leaf.
PAIRS_AT_ONCE, LEAF = 100_000, 64
#: Rows of two equal fingerprints that are compared at once.
BLOCK = 512


def majority(hashes: np.ndarray) -> int:
    """The bits set in more than half of some unsigned hashes."""
    counts = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 65536):
        counts += np.unpackbits(hashes[i : i + 65536].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(hashes)).tobytes(), "big")


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split()  # both know ASCII alone


def simhash(text: str, shingle: int = SHINGLE) -> int:
    """Fingerprint as an unsigned integer."""
    words = words_of(text)
    if not words:
        return 0
    joined = b" ".join(words)
    end = np.cumsum([len(w) + 1 for w in words]) - 1
    start = np.concatenate([[0], end[:-1] + 1])
    n = max(1, len(words) - shingle + 1)
    last = end[min(shingle, len(words)) - 1 :]
    digest = xxhash.xxh64_intdigest
    return majority(np.fromiter((digest(joined[a:b], SEED) for a, b in zip(start[:n].tolist(), last.tolist(), strict=True)), np.uint64, n))


def mixed(hashes: np.ndarray, turn: int) -> np.ndarray:
    """Another hash of hashes, one for each turn."""
    x = hashes + np.uint64((0x9E3779B97F4A7C15 * (turn + 1)) % 2**64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def copy_prints(text: str, turns: int) -> list[int]:
    """A text's key, its five-word fingerprint, then fingerprints of its set of words under several hashes."""
    every = words_of(text)
    words = set(every)
    hashes = np.fromiter((xxhash.xxh64_intdigest(w, SEED) for w in words), np.uint64, len(words))
    with np.errstate(over="ignore"):
        return [text_key(every) % 2**64, simhash(text, 5), *(majority(mixed(hashes, t)) if len(words) else 0 for t in range(turns))]


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp long)."""

    def work(batches):
        for b in cut(batches):
            fps = np.array([simhash(t or "", shingle) for t in b.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(released(work), "doc_id long, fp long")


def _crossed(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All (i, j) of node pairs given as ranges, i < j where a node meets itself."""
    wide = at[:, 3] - at[:, 2]
    cells = (at[:, 1] - at[:, 0]) * wide
    which = np.repeat(np.arange(len(at)), cells)
    nth = np.arange(len(which)) - np.repeat(np.cumsum(cells) - cells, cells)
    i, j = at[which, 0] + nth // wide[which], at[which, 2] + nth % wide[which]
    fresh = (at[which, 0] != at[which, 2]) | (i < j)
    return i[fresh], j[fresh]


def _halves(pair: np.ndarray) -> list[np.ndarray]:
    """A node pair as smaller ones, its first range cut in two; a node with itself gives three."""
    a0, a1, b0, b1, d = pair.tolist()
    m = (a0 + a1) // 2
    if a0 == b0:
        return [np.array([x], np.int64) for x in ((a0, m, a0, m, d), (m, a1, m, a1, d), (a0, m, m, a1, d))]
    return [np.array([x], np.int64) for x in ((a0, m, b0, b1, d), (m, a1, b0, b1, d))]


def trie_pairs(values: np.ndarray, budget: int, counts: Counter | None = None):
    """Pairs of indices into sorted unsigned values that differ in at most ``budget`` bits, in arrays. Node pairs are
    ranges of the values; those of one level are walked together, a bounded number at once. Node pairs with few members
    are leaves, whose members are compared. ``counts`` adds up node pairs walked and pruned, and member pairs compared."""
    n, counts = len(values), Counter() if counts is None else counts
    shifts = [s for s in range(63, -1, -1) if 0 < int(((values >> np.uint64(s)) & np.uint64(1)).sum()) < n]
    ones = {s: np.concatenate([[0], np.cumsum((values >> np.uint64(s)) & np.uint64(1)).astype(np.int64)]) for s in shifts}
    stack = [(0, np.array([[0, n, 0, n, 0]], np.int64))]
    while stack:
        depth, at = stack.pop()
        cells = (at[:, 1] - at[:, 0]) * (at[:, 3] - at[:, 2])
        leaf = cells <= LEAF if depth < len(shifts) else np.ones(len(at), bool)
        if len(at) > PAIRS_AT_ONCE or cells[leaf].sum() > 4 * PAIRS_AT_ONCE:
            stack += [(depth, half) for half in (np.array_split(at, 2) if len(at) > 1 else _halves(at[0]))]
            continue
        if leaf.any():
            i, j = _crossed(at[leaf])
            counts["compared"] += len(i)
            near = np.bitwise_count(values[i] ^ values[j]) <= budget
            if near.any():
                yield i[near], j[near]
            at = at[~leaf]
        if not len(at):
            continue
        counts["walked"] += len(at)
        c = ones[shifts[depth]]
        a0, a1, b0, b1, d = at.T
        am, bm = a1 - (c[a1] - c[a0]), b1 - (c[b1] - c[b0])
        same = a0 == b0
        parts = [(a0, am, b0, bm, d), (am, a1, bm, b1, d), (a0, am, bm, b1, d + 1)]
        down = [np.stack(p, 1) for p in parts] + [np.stack((am, a1, b0, bm, d + 1), 1)[~same]]
        down = np.concatenate(down)
        there = (down[:, 1] > down[:, 0]) & (down[:, 3] > down[:, 2])
        keep = there & (down[:, 4] <= budget)
        counts["pruned"] += int(there.sum() - keep.sum())
        stack.append((depth + 1, down[keep]))


def link(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Gives linked indices the same label, the smallest of their groups, in place."""
    while True:
        a, b = label[i], label[j]
        low, high = np.minimum(a, b), np.maximum(a, b)
        if (low == high).all():
            break
        np.minimum.at(label, high, low)
        while True:
            up = label[label]
            if (up == label).all():
                break
            label[:] = up


def forest(n: int, pairs) -> np.ndarray:
    """The smallest index that each of n is linked to, over batches of pairs."""
    label = np.arange(n)
    for i, j in pairs:
        link(label, i, j)
    return label


def _link_blocks(label: np.ndarray, checks: np.ndarray, a: tuple[int, int], b: tuple[int, int], budget: int) -> None:
    """Links rows of two ranges, or of a range with itself, whose checks differ in at most ``budget`` bits. Blocks that
    lie in one component already can join nothing and are passed over."""
    for i in range(*a, BLOCK):
        x = np.arange(i, min(i + BLOCK, a[1]))
        for j in range(i if a == b else b[0], b[1], BLOCK):
            y = np.arange(j, min(j + BLOCK, b[1]))
            root = label[x[0]]
            if (label[x] == root).all() and (label[y] == root).all():
                continue
            p, q = np.nonzero(np.bitwise_count(checks[x][:, None] ^ checks[y][None, :]) <= budget)
            link(label, x[p], y[q])


def row_forest(fps: np.ndarray, checks: np.ndarray, budget: int, check_budget: int) -> np.ndarray:
    """The smallest index that each row is linked to; rows are sorted by fp, and many may have the same one."""
    label = np.arange(len(fps))
    start = np.concatenate([[0], np.flatnonzero(np.diff(fps)) + 1])
    end = np.concatenate([start[1:], [len(fps)]])
    one = end - start == 1
    for s, e in zip(start[~one].tolist(), end[~one].tolist(), strict=True):
        near = np.flatnonzero(np.bitwise_count(checks[s:e] ^ checks[s]) <= check_budget) + s
        link(label, np.full(len(near), s), near)
        _link_blocks(label, checks, (s, e), (s, e), check_budget)
    for i, j in trie_pairs(fps[start], budget):
        single = one[i] & one[j]
        p, q = start[i[single]], start[j[single]]
        ok = np.bitwise_count(checks[p] ^ checks[q]) <= check_budget
        link(label, p[ok], q[ok])
        for x, y in zip(i[~single].tolist(), j[~single].tolist(), strict=True):
            _link_blocks(label, checks, (int(start[x]), int(end[x])), (int(start[y]), int(end[y])), check_budget)
    return label


def _runs(mask: int, budget: int) -> list[int]:
    """The free bits of a mask in budget + 1 runs, each with the mask."""
    free = [b for b in range(64) if not mask >> b & 1]
    return [mask | sum(1 << b for b in part.tolist()) for part in np.array_split(np.array(free, dtype=object), budget + 1)]


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def first_cuts(n: int, budget: int, root: int) -> tuple[list[int], dict[int, list[int]]]:
    """Masks of the tries' roots, deep enough for about ``root`` of n fingerprints under each, and the masks that follow
    where one is crowded. Few fingerprints are one trie."""
    deep = max(0, math.ceil(math.log2(max(n, 1) / root)))
    runs = [part.tolist() for part in np.array_split(np.arange(63, -1, -1), budget + 1)]
    mask = lambda bits: sum(1 << b for b in bits)
    if not deep:
        return [0], {0: [mask(run) for run in runs]}
    return [mask(run[:deep]) for run in runs], {mask(run[:deep]): [mask(run)] for run in runs}


def links(prints: DataFrame, budget: int = BUDGET, check_budget: int = 64, root: int | None = None) -> DataFrame:
    """(a, b), a < b: a spanning forest, over nodes, of the links within every subtrie. ``prints`` has fp, check and node;
    two rows link when their fps differ in at most ``budget`` bits and their checks in at most ``check_budget``."""
    begin, follow = first_cuts(prints.agg(F.approx_count_distinct("fp")).first()[0], budget, root or ROOT)
    masks = {0}
    # Rows of one fp are never parted by a cut, so subtries are cut by their distinct fps: one row of each counts.
    first = F.row_number().over(Window.partitionBy("fp").orderBy("node")) == 1
    rows = prints.select("fp", "check", "node", F.lit(0).cast("long").alias("mask"), first.cast("int").alias("first"))
    ready = []
    for cut in range(CUTS + 1):
        options = {0: begin} if cut == 0 else follow if cut == 1 else {m: _runs(m, budget) for m in masks}
        masks = {x for xs in options.values() for x in xs}
        choice: Column = F.array().cast("array<bigint>")
        for m, xs in options.items():
            choice = F.when(F.col("mask") == _signed(m), F.array(*[F.lit(_signed(x)) for x in xs])).otherwise(choice)
        rows = rows.select("fp", "check", "node", "first", F.explode(choice).alias("mask")).withColumn("value", F.col("fp").bitwiseAND(F.col("mask")))
        sizes = settle(rows.groupBy("mask", "value").agg(F.count("*").alias("rows"), F.sum("first").alias("n")).filter("rows > 1").drop("rows"), "subtries")
        rows = rows.join(sizes, ["mask", "value"])
        if cut == CUTS or sizes.filter(F.col("n") > SUBTRIE).isEmpty():
            ready.append(rows.select("mask", "value", "fp", "check", "node"))
            break
        rows = settle(rows, "crowded")
        ready.append(rows.filter(F.col("n") <= SUBTRIE).select("mask", "value", "fp", "check", "node"))
        rows = rows.filter(F.col("n") > SUBTRIE).select("fp", "check", "node", "mask", "first")
    together = ready[0]
    for r in ready[1:]:
        together = together.union(r)

    def ends(table: np.ndarray) -> np.ndarray:
        return np.flatnonzero((np.diff(table[0]) != 0) | (np.diff(table[1]) != 0)) + 1

    def walk(batches):
        held: list[np.ndarray] = [np.zeros((5, 0), np.int64)]
        for b in batches:
            held.append(np.stack([b.column(i).to_numpy() for i in range(5)]))
            table = np.concatenate(held, 1)
            cuts = ends(table)
            last = cuts[-1] if len(cuts) else 0
            held = [table[:, last:]]
            yield from found(table[:, :last])
        yield from found(np.concatenate(held, 1))

    def found(table: np.ndarray):
        """Links of whole subtries that lie one after the other."""
        if not table.shape[1]:
            return
        bits = lambda x, y: np.bitwise_count(x.view(np.uint64) ^ y.view(np.uint64))
        cuts = ends(table)
        start, end = np.concatenate([[0], cuts]), np.concatenate([cuts, [table.shape[1]]])
        two = start[end - start == 2]
        near = (bits(table[2, two], table[2, two + 1]) <= budget) & (bits(table[3, two], table[3, two + 1]) <= check_budget)
        out = [np.stack([table[4, two], table[4, two + 1]])[:, near]]
        for i, j in zip(start[end - start > 2], end[end - start > 2], strict=True):
            part = table[2:, i:j]
            part = part[:, np.argsort(part[0].view(np.uint64), kind="stable")]
            label = row_forest(part[0].view(np.uint64), part[1].view(np.uint64), budget, check_budget)
            own = np.flatnonzero(label != np.arange(len(label)))
            out.append(np.stack([part[2, own], part[2, label[own]]]))
        got = np.concatenate(out, 1)
        yield pa.RecordBatch.from_arrays([pa.array(got.min(0)), pa.array(got.max(0))], names=["a", "b"])

    return together.repartition("mask", "value").sortWithinPartitions("mask", "value").mapInArrow(released(walk), "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node that each linked node reaches, by alternating large-star and small-star steps."""
    state = settle(edges.filter("a <> b").distinct(), "edges")
    mark = None
    while True:
        # Large star: neighbours above a node go to its smallest neighbour (or itself).
        both = state.select(F.col("a").alias("u"), F.col("b").alias("v")).union(state.select(F.col("b").alias("u"), F.col("a").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        state = settle(both.filter("v > u").join(low, "u").select(F.col("m").alias("a"), F.col("v").alias("b")).filter("a <> b").distinct(), "edges")
        # Small star: a node and its lower neighbours go to the smallest of them.
        down = state.select(F.col("b").alias("u"), F.col("a").alias("v"))
        low = down.groupBy("u").agg(F.min("v").alias("m"))
        moved = down.join(low, "u").select(F.col("m").alias("a"), F.col("v").alias("b")).union(low.select(F.col("m").alias("a"), F.col("u").alias("b")))
        state = settle(moved.filter("a <> b").distinct(), "edges")
        seen = state.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if mark == tuple(seen):
            return state.select(F.col("b").alias("node"), F.col("a").alias("root"))
        mark = tuple(seen)


def near_duplicates(docs: DataFrame, budget: int = BUDGET, shingle: int = SHINGLE, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp, component_id): the smallest doc_id that a document reaches over links of fingerprints."""
    marked = settle(fingerprints(docs, shingle, id_col, text), "fingerprints")
    reps = settle(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    roots = components(links(reps.select("fp", F.lit(0).cast("long").alias("check"), F.col("fp").alias("node")), budget))
    rooted = reps.join(roots, reps["fp"] == roots["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    where = rooted.join(named, "root").select("fp", "component_id")
    return marked.join(where, "fp").select("doc_id", "fp", "component_id")


#: Of the copy search: fingerprints of the word set, most differing bits of each, and of the five-word fingerprint, where
#: texts of five-word similarity 0.8 differ in 10 of 64 bits on average.
TURNS, WORD_BUDGET, FIVE_BUDGET = 3, 5, 14


def same_prints(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) of rows equal in fp and check to the smallest node of these, and that row, whose other links are
    those of all of them."""
    first = settle(rows.groupBy("fp", "check").agg(F.min("node").alias("centre"), F.count("*").alias("n")), "same")
    several = rows.join(first.filter("n > 1"), ["fp", "check"]).filter("node <> centre")
    return several.select(F.col("centre").alias("a"), F.col("node").alias("b")), first.select("fp", "check", F.col("centre").alias("node"))


def copies(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, same, component_id, root), ``same`` being Spark's hash of the text and ``root`` the component's own name,
    as different texts may have one id: components of all texts whose five-word shingles are similar by 0.8 or more, which
    ``overlap`` finds exactly, and of those whose fingerprints are near.

    The five-word fingerprints of such texts differ in too many bits for a trie join, so the join runs over fingerprints
    of the word set, which few changed words alter about half as much, under ``TURNS`` hashes, and a link must hold for
    the five-word fingerprint as well. Unrelated texts meet both budgets with a chance under 1e-11. These links go first;
    the exact ones add copies with cut or added passages, whose word sets differ nearly as much as their shingles."""

    def work(batches):
        for b in cut(batches):
            table = np.array([copy_prints(t or "", TURNS) for t in b.column(2).to_pylist()], np.uint64).reshape(-1, TURNS + 2).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *[pa.array(c) for c in table.T.copy()]], names=["doc_id", "same", "key", *names])

    names = ["check", *[f"fp{t}" for t in range(TURNS)]]
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    hashed = texts.select("doc_id", F.xxhash64("text").alias("same"), "text")
    marked = settle(hashed.mapInArrow(released(work), "doc_id long, same long, key long, " + ", ".join(f"{n} long" for n in names)), "prints")
    named = marked.filter("doc_id IS NOT NULL")
    reps = settle(named.groupBy("key", *names).agg(F.min("doc_id").alias("first")).withColumnRenamed("key", "node"), "distinct")
    edges = None
    for t in range(TURNS):
        stars, rest = same_prints(reps.select(F.col(f"fp{t}").alias("fp"), "check", "node"))
        # Six tries of a budget of five bits prune little below their roots, which are therefore small.
        both = stars.union(links(rest, WORD_BUDGET, FIVE_BUDGET, root=ROOT // 16))
        edges = both if edges is None else edges.union(both)
    edges = settle(edges, "near")
    roots = components(edges.union(similar_links(texts.filter("doc_id IS NOT NULL"), components, edges)))
    rooted = reps.join(roots, "node", "left").select("node", "first", F.coalesce("root", "node").alias("root"))
    where = rooted.join(rooted.groupBy("root").agg(F.min("first").alias("component_id")), "root").select(F.col("node").alias("key"), "component_id", "root")
    return marked.join(where, "key").select("doc_id", "same", "component_id", "root")


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """One row of each group of copies, that of the smallest id, with all columns; rows without an id stay. Rows of one
    id and different texts are told apart by their text."""
    found = settle(copies(docs, id_col, text), "copies")
    firsts = found.filter("doc_id = component_id")
    # Of several texts of the smallest id in one group, the one of the smallest hash stays.
    several = firsts.groupBy("root").agg(F.min("same").alias("one"), F.max("same").alias("other")).filter("one <> other")
    beside = firsts.join(several, "root").filter("same <> one").select("doc_id", "same")
    extra = found.filter("doc_id <> component_id").select("doc_id", "same").union(beside).distinct()
    name = lambda df: df.select(F.col("doc_id").alias(id_col), F.col("same").alias("_same"))
    # The rows to drop have no bound, so they are never broadcast.
    marked = docs.withColumn("_same", F.xxhash64(F.col(text).cast("string")))
    kept = marked.join(name(extra).hint("merge"), [id_col, "_same"], "left_anti")
    twice = name(found.filter("doc_id IS NOT NULL").groupBy("doc_id", "same").count().filter("count > 1"))
    if twice.isEmpty():
        return kept.select(*docs.columns)
    once = kept.join(twice, [id_col, "_same"], "left_semi").dropDuplicates([id_col, "_same"])
    return kept.join(twice, [id_col, "_same"], "left_anti").unionByName(once).select(*docs.columns)
