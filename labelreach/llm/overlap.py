"""Exact links of texts whose sets of five-word shingles are similar by 0.8 or more.

A prefix-filtered set-similarity join. Shingles have one order over the corpus, seldom ones first; of n shingles of a
text, the first n - ceil(0.8 n) + 1 are its prefix, and two texts of that similarity share a shingle of their prefixes.
The order rests on counts by hash bucket over a sample of texts: it decides the work, never the result. Texts that share
a prefix shingle are candidates, less those that lengths and places rule out, and those whose shingle counts by hash
bucket share too little: the sum of the lesser counts is no less than the true overlap. What is left is verified on both
whole sets.

As links serve connected components, a shingle that more than ``FEW`` texts share links all of them to its smallest text
first; once those candidates are verified, only its pairs of different components are left. Their counts are compared
where they meet, and of those that stay possible a turn verifies a forest over the components, one link for each text at
most. When a turn joins nothing, or after ``TURNS`` of them, every possible pair of different components is verified. So
a large group costs some pairs for each text, and no pair that could join two components is left out.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, released, settle

SHINGLE, SEED = 5, 42
#: Hash buckets of the counts, and the share of texts they are taken from (one of so many).
BUCKETS, SAMPLE = 1 << 16, 16
#: Texts under one shingle that are compared pair by pair at once.
FEW = 4
#: Words of the filter on candidates (64 bits each), texts and hashed words that a worker remembers, rows of a batch.
FILTER, KEPT, KEPT_WORDS, ROWS = 1 << 18, 500_000, 100_000, 200_000
#: Buckets of a text's own shingle counts.
CELLS = 256
#: Turns over forests before all that is left is verified, and pairs whose counts are compared at once.
TURNS, TESTED = 3, 2_000


class WordHashes(dict):
    """Hashes of words, computed once while they are kept."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > KEPT_WORDS:
            self.clear()
        got = self[word] = xxhash.xxh64_intdigest(word, SEED)
        return got


def stirred(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def text_key(words: list[bytes]) -> int:
    """Of the words in order; a signed integer."""
    got = xxhash.xxh3_64_intdigest(b" ".join(words), SEED)
    return got - (1 << 64) if got >> 63 else got


def shingle_set(words: list[bytes], hashes: WordHashes) -> np.ndarray:
    """Sorted distinct hashes of five-word shingles; a shorter text is one shingle."""
    of = np.fromiter((hashes[w] for w in words), np.uint64, len(words))
    wide = min(SHINGLE, len(words))
    if not wide:
        return of
    n = len(of) - wide + 1
    out = np.full(n, wide, np.uint64)
    for k in range(wide):
        out = stirred(out * np.uint64(0x9E3779B97F4A7C15) + of[k : k + n])
    return np.unique(out)


def prefix(shingles: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The seldom shingles of which similar texts share one, in order."""
    n = len(shingles)
    order = np.lexsort((shingles, counts[(shingles >> np.uint64(48)).astype(np.int64)]))
    return shingles[order[: n - -(-4 * n // 5) + 1]] if n else shingles


def _words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def _counts(texts: DataFrame) -> np.ndarray:
    """Shingles of a sample of texts by bucket."""

    def work(batches):
        hashes, total = WordHashes(), np.zeros(BUCKETS, np.int64)
        for b in cut(batches):
            for t in b.column(0).to_pylist():
                total += np.bincount((shingle_set(_words(t), hashes) >> np.uint64(48)).astype(np.int64), minlength=BUCKETS)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["bucket", "n"])

    sample = texts.filter(F.pmod(F.xxhash64("doc_id"), F.lit(SAMPLE)) == 0).select("text")
    out = np.zeros(BUCKETS, np.int64)
    # At most BUCKETS rows come back.
    for r in sample.mapInArrow(released(work), "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        out[r["bucket"]] = r["n"]
    return out.astype(np.uint32)


def _postings(texts: DataFrame, counts: np.ndarray) -> DataFrame:
    """(token, key, n, at, cells): the prefix shingles of every text, with the size of its set and their places in it; the
    first one has the text's shingle counts."""

    def batch(held):
        columns = [pa.array(np.concatenate(c)) for c in zip(*(h[:4] for h in held), strict=True)]
        cells = pa.array([c for h in held for c in [h[4], *[None] * (len(h[0]) - 1)][: len(h[0])]], pa.binary())
        return pa.RecordBatch.from_arrays([*columns, cells], names=["token", "key", "n", "at", "cells"])

    def work(batches):
        hashes, seen, held, size = WordHashes(), set(), [], 0
        for b in cut(batches):
            for t in b.column(0).to_pylist():
                words = _words(t)
                key = text_key(words)
                if key in seen:
                    continue
                if len(seen) > KEPT:
                    seen.clear()
                seen.add(key)
                shingles = shingle_set(words, hashes)
                p = prefix(shingles, counts)
                held.append((p.view(np.int64), np.full(len(p), key, np.int64), np.full(len(p), len(shingles), np.int32), np.arange(len(p), dtype=np.int32), np.bincount((shingles >> np.uint64(40) & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS).astype("<u4").tobytes()))
                size += len(p)
                if size > ROWS:
                    yield batch(held)
                    held, size = [], 0
        if held:
            yield batch(held)

    return texts.select("text").mapInArrow(released(work), "token long, key long, n int, at int, cells binary")


def _by_token(width: int, pairs: Callable, celled: bool = False):
    """A worker over rows sorted by token (their first column): whole tokens at once go to ``pairs``, which gives arrays
    a, b and token. ``celled``: the column after the others has the texts' counts, which ``pairs`` takes as well."""

    def work(batches):
        held, cells, size = [np.zeros((width, 0), np.int64)], [np.zeros((0, CELLS), np.uint32)], 0
        for b in batches:
            held.append(np.stack([b.column(i).to_numpy().astype(np.int64) for i in range(width)]))
            if celled:
                cells.append(np.frombuffer(b"".join(b.column(width).to_pylist()), "<u4").reshape(-1, CELLS))
            size += b.num_rows
            if size < (ROWS // 10 if celled else ROWS):
                continue
            table, counts = np.concatenate(held, 1), np.concatenate(cells)
            cuts = np.flatnonzero(np.diff(table[0])) + 1
            last = cuts[-1] if len(cuts) else 0
            held, cells, size = [table[:, last:]], [counts[last:]], 0
            yield from out(table[:, :last], counts[:last])
        yield from out(np.concatenate(held, 1), np.concatenate(cells))

    def out(table, counts):
        if table.shape[1]:
            for got in pairs(table, counts) if celled else pairs(table):
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in got], names=["a", "b", "token"])

    return work


def _possible(table: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Whether lengths and places of a shared shingle leave a similarity of 0.8 possible. Rows: token, key, n, at."""
    n, m, p, q = table[2, i], table[2, j], table[3, i], table[3, j]
    most = np.minimum(p, q) + np.minimum(n - p, m - q)
    return 9 * most >= 4 * (n + m)


def _fresh(table: np.ndarray) -> np.ndarray:
    """Rows but those that repeat a key of a token."""
    fresh = np.ones(table.shape[1], bool)
    fresh[1:] = (table[0, 1:] != table[0, :-1]) | (table[1, 1:] != table[1, :-1])
    return fresh


def _lists(table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The table without repeated keys of a token, and first and last row of each token that several keys share."""
    table = table[:, _fresh(table)]
    edge = np.flatnonzero(np.diff(table[0])) + 1
    start, end = np.concatenate([[0], edge]), np.concatenate([edge, [table.shape[1]]])
    many = end - start > 1
    return table, start[many], end[many]


def _first_pairs(table: np.ndarray):
    """Pairs of a token's few texts; of many, each with the smallest, and the token with key -1 as a mark."""
    table, start, end = _lists(table)
    size = end - start
    few = size <= FEW
    out = [np.zeros((3, 0), np.int64)]
    for x in range(FEW):
        for y in range(x + 1, FEW):
            at = start[few & (size > y)]
            ok = _possible(table, at + x, at + y)
            out.append(np.stack([table[1, at + x], table[1, at + y], table[0, at]])[:, ok])
    big, wide = start[~few], size[~few]
    centre = np.repeat(big, wide - 1)
    other = centre + 1 + np.arange(len(centre)) - np.repeat(np.cumsum(wide - 1) - (wide - 1), wide - 1)
    ok = _possible(table, centre, other)
    out.append(np.stack([table[1, centre], table[1, other], table[0, centre]])[:, ok])
    got = np.concatenate(out, 1)
    _, once = np.unique(got[:2], axis=1, return_index=True)
    yield got[0, once], got[1, once], np.zeros(len(once), np.int64)
    # A crowded token, so that the second turn reads it again.
    yield table[0, big], table[0, big], np.ones(len(big), np.int64)


def _shares_enough(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Whether shingle counts by bucket, a row for each text, leave a similarity of 0.8 possible."""
    return 9 * np.minimum(x, y).sum(1, dtype=np.int64) >= 4 * (x.sum(1, dtype=np.int64) + y.sum(1, dtype=np.int64))


def _cross_pairs(table: np.ndarray, counts: np.ndarray, every: bool = False):
    """Possible pairs of a token's texts that stand in different components: a forest over the components, or all of them.
    Rows: token, key, n, at, root."""
    counts = counts[_fresh(table)]
    table, start, end = _lists(table)
    out: list[np.ndarray] = []
    for s, e in zip(start.tolist(), end.tolist(), strict=True):
        own = np.unique(table[4, s:e], return_inverse=True)[1]
        for i in range(s, e - 1):
            if not every and (own == own[0]).all():
                break
            j = np.arange(i + 1, e)
            j = j[own[j - s] != own[i - s]]
            j = j[_possible(table, np.full(len(j), i), j)]
            some = [j[k : k + TESTED] for k in range(0, len(j), TESTED)]
            j = np.concatenate([np.zeros(0, np.int64), *[part[_shares_enough(counts[i : i + 1], counts[part])] for part in some]])
            if not every:  # one text of each component, which is then joined to this one
                j = j[np.unique(own[j - s], return_index=True)[1]]
                own[np.isin(own, own[j - s])] = own[i - s]
            if len(j):
                out.append(np.stack([np.full(len(j), table[1, i]), table[1, j]]))
        if sum(x.shape[1] for x in out) > ROWS:
            got = np.unique(np.concatenate(out, 1), axis=1)
            yield got[0], got[1], np.zeros(got.shape[1], np.int64)
            out = []
    if out:
        got = np.unique(np.concatenate(out, 1), axis=1)
        yield got[0], got[1], np.zeros(got.shape[1], np.int64)


def _sets(texts: DataFrame, pairs: DataFrame) -> DataFrame:
    """(key, shingles) of the texts in some pairs. A filter of fixed size keeps most other texts from the shuffle."""
    ends = pairs.select(F.col("a").alias("key")).union(pairs.select("b"))
    word = F.expr(f"shiftrightunsigned(key, 6) & {FILTER - 1}L")  # keys are hashes already
    bits = ends.select(word.alias("w"), F.expr("shiftleft(1L, cast(key & 63 as int))").alias("m")).groupBy("w").agg(F.bit_or("m").alias("m"))
    some = np.zeros(FILTER, np.int64)
    # At most FILTER rows come back.
    for r in bits.collect():
        some[r["w"]] = r["m"]

    def work(batches):
        hashes, seen = WordHashes(), set()
        for b in cut(batches):
            keys, sets = [], []
            for t in b.column(0).to_pylist():
                words = _words(t)
                k = text_key(words)
                if not int(some[k >> 6 & FILTER - 1]) >> (k & 63) & 1 or k in seen:
                    continue
                if len(seen) > KEPT:
                    seen.clear()
                seen.add(k)
                keys.append(k)
                sets.append(shingle_set(words, hashes).view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(sets, pa.list_(pa.int64()))], names=["key", "shingles"])

    found = texts.select("text").mapInArrow(released(work), "key long, shingles array<long>")
    return found.join(ends.distinct().hint("merge"), "key", "left_semi").dropDuplicates(["key"])


def _hopeful(postings: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs whose shingle counts leave a similarity of 0.8 possible."""

    def work(batches):
        for b in cut(batches):
            ok = _shares_enough(*(np.frombuffer(b"".join(b.column(i).to_pylist()), "<u4").reshape(-1, CELLS) for i in (2, 3)))
            yield pa.RecordBatch.from_arrays([b.column(i).filter(pa.array(ok)) for i in (0, 1)], names=["a", "b"])

    cells = postings.filter("cells IS NOT NULL").select("key", "cells").dropDuplicates(["key"])
    left = cells.select(F.col("key").alias("a"), F.col("cells").alias("x"))
    right = cells.select(F.col("key").alias("b"), F.col("cells").alias("y"))
    both = pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b")
    return both.select("a", "b", "x", "y").mapInArrow(released(work), "a long, b long")


def _verified(texts: DataFrame, postings: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs whose whole sets are similar by 0.8 or more."""
    pairs = settle(_hopeful(postings, pairs), "hopeful")
    sets = settle(_sets(texts, pairs), "sets")
    left = sets.select(F.col("key").alias("a"), F.col("shingles").alias("x"))
    right = sets.select(F.col("key").alias("b"), F.col("shingles").alias("y"))
    both = pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b")
    return both.filter(9 * F.size(F.array_intersect("x", "y")) >= 4 * (F.size("x") + F.size("y"))).select("a", "b")


def similar_links(texts: DataFrame, components: Callable[[DataFrame], DataFrame], known: DataFrame | None = None) -> DataFrame:
    """(a, b) of keys: links of similarity 0.8 or more, whose components are those of all such links. ``texts`` has
    doc_id and text; ``known`` are links (a, b) found before, whose components aren't tested within."""
    counts = _counts(texts)
    postings = settle(_postings(texts, counts), "postings")
    order = lambda df, *by: df.repartition("token").sortWithinPartitions("token", *by)
    first = settle(order(postings.drop("cells"), "key").mapInArrow(released(_by_token(4, _first_pairs)), "a long, b long, token long"), "first")
    pairs = first.filter("token = 0").select("a", "b").distinct()
    if known is not None:
        # What is one component already needs no test.
        old = settle(components(known), "roots")
        for end in ("a", "b"):
            pairs = pairs.join(old.select(F.col("node").alias(end), F.col("root").alias(f"of_{end}")), end, "left")
        pairs = pairs.filter("coalesce(of_a, a) <> coalesce(of_b, b)").select("a", "b")
    links = settle(_verified(texts, postings, pairs), "links")
    crowded = first.filter("token = 1").select(F.col("a").alias("token"))
    if crowded.isEmpty():
        return links
    cells = postings.filter("cells IS NOT NULL").select("key", "cells")
    crowd = settle(postings.drop("cells").join(crowded, "token"), "crowd")
    turn = 0
    while True:
        turn += 1
        roots = settle(components(links if known is None else links.union(known)), "roots")
        rooted = crowd.join(roots, crowd["key"] == roots["node"], "left").select("token", "key", "n", "at", F.coalesce("root", "key").alias("root"))
        # A token within one component has nothing to test.
        apart = rooted.groupBy("token").agg(F.min("root").alias("low"), F.max("root").alias("high")).filter("low <> high").select("token")
        left = settle(rooted.join(apart, "token"), "apart")
        if left.isEmpty():
            return links
        mine = cells.join(left.select("key").distinct(), "key", "left_semi").dropDuplicates(["key"])
        left = left.join(mine, "key").select("token", "key", "n", "at", "root", "cells")
        seek = lambda every, rows=left: settle(order(rows, "key").mapInArrow(released(_by_token(5, partial(_cross_pairs, every=every), True)), "a long, b long, token long").select("a", "b").distinct(), "pairs")
        pairs = seek(turn > TURNS)
        if pairs.isEmpty():
            return links
        found = settle(_verified(texts, postings, pairs), "links")
        if turn <= TURNS and found.isEmpty():
            turn, found = TURNS + 1, settle(_verified(texts, postings, seek(True)), "links")
        links = links.union(found)
        if turn > TURNS:
            return links
