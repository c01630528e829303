"""Top-k, sharding, SimHash, toxicity, WARC and the pipeline: small fixtures against brute force."""

import base64
import hashlib
import struct
import tracemalloc
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

pytest.importorskip("labelreach.llm")
from pyspark.sql import functions as F  # noqa: E402

from labelreach.llm import overlap, registry, sharding, simhash, topk, toxicity, warc  # noqa: E402


def brute_topk(vectors, k, every):
    rows = [(i, np.floor(64 * np.array(v, float)).astype(int)) for i, v in vectors if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out, seen = [], set()
    for q, a in rows:
        if q % every == 0 and q not in seen:
            seen.add(q)
            best = sorted(((-int(a @ b), i) for i, b in rows if i != q))[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    return sorted(out)


def test_topk_equals_brute_force(spark, monkeypatch):
    monkeypatch.setattr(topk, "BLOCK_ROWS", 7)
    monkeypatch.setattr(topk, "GROUP_BLOCKS", 4)
    monkeypatch.setattr(topk, "CELLS", 3)
    monkeypatch.setattr(topk, "PILOT", 11)
    rng = np.random.default_rng(3)
    vectors = [(i, [float(np.float32(x)) for x in rng.normal(size=6).round(1)]) for i in range(120)]
    vectors += [(i, vectors[0][1]) for i in range(120, 180)]  # a large group of equal vectors
    vectors += [(200, None), (201, [float("nan")] * 6), (202, [None] * 6), (None, vectors[0][1]), (203, [float("inf")] * 6)]
    frame = spark.createDataFrame([(i, v, "x") for i, v in vectors], "vec_id bigint, embedding array<float>, rank string").repartition(6)
    got = sorted(tuple(r) for r in topk.exact_topk(frame, F.col("vec_id") % 20 == 0, k=20).collect())
    assert got == brute_topk(vectors, 20, 20)
    assert topk.exact_topk(frame.limit(0), F.col("vec_id") % 20 == 0).count() == 0
    few = spark.createDataFrame(vectors[:3], "vec_id bigint, embedding array<float>")
    assert topk.exact_topk(few, F.col("vec_id") % 20 == 0).count() == 2


def test_topk_prunes_blocks():
    rng = np.random.default_rng(1)
    centres = rng.normal(size=(40, 8)) * 100
    blocks = [(np.arange(50 * c, 50 * c + 50), (centres[c] + rng.normal(size=(50, 8))).astype(np.int64)) for c in range(40)]
    queries = np.stack([b[1][0] for b in blocks])
    search = topk.Search(np.array([b[0][0] for b in blocks]), queries, np.full(40, topk.NONE), 5)
    search.run(blocks, np.stack([b[1].max(0) for b in blocks]), np.stack([b[1].min(0) for b in blocks]))
    assert search.scored < 40 * 2000 / 2
    allv, ids = np.concatenate([b[1] for b in blocks]), np.concatenate([b[0] for b in blocks])
    for q in range(40):
        want = sorted((-int(queries[q] @ v), int(i)) for i, v in zip(ids, allv, strict=True) if i != search.ids[q])[:5]
        assert [(-int(s), int(i)) for s, i in zip(search.scores[q], search.found[q], strict=True)] == want


def test_topk_prunes_across_the_table(spark):
    """Clustered vectors in any order: queries go to few groups and score a small part of the rows there."""
    rng = np.random.default_rng(7)
    centres = rng.normal(size=(60, 16))
    vectors = [(i, (centres[i % 60] * 3 + 0.05 * rng.normal(size=16)).tolist()) for i in range(6000)]
    frame = spark.createDataFrame(vectors, "vec_id bigint, embedding array<double>").repartition(5)
    sent = topk.exact_topk(frame, F.col("vec_id") % 20 == 0, k=20, stats=True).first()
    assert sent["scored"] < 0.35 * 300 * 6000
    got = sorted(tuple(r) for r in topk.exact_topk(frame, F.col("vec_id") % 600 == 0, k=20).collect())
    assert got == brute_topk(vectors, 20, 600)


def test_sharding_law(spark):
    rows = [(i, f"t{i % 60}", 10 + i % 7) for i in range(600)] + [(i, "hot", 20) for i in range(600, 900)] + [(None, None, None), (5, "t5", 15), (5, "t5", 15)]
    frame = spark.createDataFrame(rows, "doc_id bigint, key string, size bigint").withColumn("h", F.xxhash64("key")).withColumn("slot", F.lit("own"))
    placed = sharding.split_by_size(frame, "h", "doc_id", "size", shards=8, cells_per_shard=16).toPandas()
    assert len(placed) == len(rows) and set(placed["shard"]) == set(range(8))
    sums = placed.groupby("shard")["size"].sum()
    assert sums.max() - sums.min() <= 0.2 * sums.mean()
    for _, g in placed.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    spread = placed[placed["key"] != "hot"].groupby("key")["shard"].nunique()
    assert (spread > 1).sum() <= 8  # keys stay whole but for those at an edge
    assert sharding.split_by_size(frame.limit(0), "h", "doc_id", "size").count() == 0


def test_fingerprint_definition():
    import xxhash

    for text in ["", " ", "a", "A b", "a b c", "The of É and the of É and the", "x " * 500]:
        words = text.encode().lower().split()
        grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
        assert simhash.simhash(text) == want


def test_trie_join_finds_all_pairs(monkeypatch):
    monkeypatch.setattr(simhash, "LEAF", 4)
    monkeypatch.setattr(simhash, "PAIRS_AT_ONCE", 50)
    rng = np.random.default_rng(5)
    for budget in (0, 2, 5):
        base = [int(x) for x in rng.integers(0, 2**63, 4)]
        values = [b ^ sum({1 << int(x) for x in rng.integers(0, 64, rng.integers(0, 6))}) for b in base for _ in range(40)]
        v = np.sort(np.array([*values, values[0], values[0]], np.uint64))
        got = {(min(a, b), max(a, b)) for i, j in simhash.trie_pairs(v, budget) for a, b in zip(i.tolist(), j.tolist(), strict=True)}
        want = {(i, j) for i in range(len(v)) for j in range(i + 1, len(v)) if bin(int(v[i]) ^ int(v[j])).count("1") <= budget}
        assert got == want


def brute_components(fps):
    root = {i: i for i in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(fps)
    for n, i in enumerate(ids):
        for j in ids[n + 1 :]:
            if bin(fps[i] ^ fps[j]).count("1") <= 2:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_near_duplicates_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(simhash, "ROOT", 4)
    monkeypatch.setattr(simhash, "SUBTRIE", 8)  # so that crowded prefixes are cut again
    rng = np.random.default_rng(2)
    words = [f"w{i}" for i in range(400)]
    bases = [list(rng.choice(words, 120)) for _ in range(6)]
    texts = []
    for b in bases:
        for _ in range(30):
            t = list(b)
            for _ in range(rng.integers(0, 3)):
                t[rng.integers(120)] = "changed"
            texts.append(" ".join(t))
    texts += [None, "", " ", "a", "a", "b"]
    frame = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id bigint, text string, fp int").repartition(5)
    rows = simhash.near_duplicates(frame).collect()
    fps = {r["doc_id"]: r["fp"] % 2**64 for r in rows}
    assert {i: simhash.simhash(t or "") for i, t in enumerate(texts)} == fps
    assert {r["doc_id"]: r["component_id"] for r in rows} == brute_components(fps)
    assert simhash.near_duplicates(frame.limit(0)).count() == 0


def test_trie_walk_prunes_on_documents(spark):
    """Fingerprints of the documents: the links are those of all pairs, and come from walked and pruned node pairs."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    prints = simhash.fingerprints(docs)
    fps = np.unique(np.array([r["fp"] % 2**64 for r in prints.collect()], np.uint64))
    near = lambda a, b: bin(int(a) ^ int(b)).count("1") <= 2
    want = {(i, j) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps[i] ^ fps[i + 1 :]) <= 2) + i + 1}
    starts, _ = simhash.first_cuts(len(fps), 2, 128)
    got, counts = set(), Counter()
    assert len(starts) == 3
    for mask in starts:
        value = fps & np.uint64(mask)
        for v in np.unique(value):
            at = np.flatnonzero(value == v)
            got |= {(int(at[a]), int(at[b])) for i, j in simhash.trie_pairs(fps[at], 2, counts) for a, b in zip(i, j, strict=True)}
    assert got == want and all(near(fps[i], fps[j]) for i, j in got)
    assert counts["walked"] > 500 and counts["pruned"] > 500 and counts["compared"] < 3 * len(fps) ** 2 / 2


def test_fingerprints_of_very_long_texts(spark):
    long_text = " ".join(f"w{i % 5000}" for i in range(400_000))
    frame = spark.createDataFrame([(1, long_text, "x"), (2, long_text + " end", "x"), (3, "x" * 2_000_000, "x"), (None, long_text, "x")], "doc_id bigint, text string, component_id string")
    got = {r["doc_id"]: r for r in simhash.near_duplicates(frame).collect()}
    assert got[1]["fp"] % 2**64 == simhash.simhash(long_text) and got[2]["component_id"] == got[1]["component_id"] == 1 and got[3]["component_id"] == 3


def test_drop_copies(spark):
    rng = np.random.default_rng(4)
    words = [f"w{i}" for i in range(3000)]
    texts = [" ".join(rng.choice(words, 300)) for _ in range(20)]
    near = texts[0].split()
    near[50] = "other"
    near[200] = "word"
    rows = [(i, t) for i, t in enumerate(texts)] + [(100, " ".join(near)), (101, texts[3]), (102, texts[3]), (5, texts[5]), (5, texts[5]), (None, texts[7])]
    kept = sorted((r["doc_id"] if r["doc_id"] is not None else -1) for r in simhash.drop_copies(spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert kept == [-1, *range(20)]


def shingles_of(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def test_cut_and_extended_copies_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(overlap, "FEW", 2)  # so that small groups take the second turn
    rng = np.random.default_rng(8)
    words = [f"w{i}" for i in range(5000)]
    shared = list(rng.choice(words, 60))
    texts = []
    for n in (100, 300, 600):
        for _ in range(12):
            base = list(rng.choice(words, n)) + (shared if n == 100 else [])
            cut = int(len(base) * rng.uniform(0.1, 0.3))
            texts += [base, base[cut:], base + list(rng.choice(words, cut)), base[: len(base) // 2] + base[len(base) // 2 + cut :]]
    texts = [" ".join(t) for t in texts] + ["", "a b", "a b", "a b c d e f g"]
    sets = [shingles_of(t) for t in texts]
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if 9 * len(sets[i] & sets[j]) >= 4 * (len(sets[i]) + len(sets[j])):
                low, high = sorted((root[i], root[j]))
                root = [low if r == high else r for r in root]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").repartition(5)
    keys = {overlap.text_key(simhash.words_of(t)): i for i, t in reversed(list(enumerate(texts)))}
    near = list(range(len(texts)))
    for a, b in overlap.similar_links(frame, simhash.components).collect():
        low, high = sorted((near[keys[a]], near[keys[b]]))
        near = [low if r == high else r for r in near]
    firsts = sorted(keys.values())
    assert [near[i] for i in firsts] == [root[i] for i in firsts]
    got = {r["doc_id"]: r["component_id"] for r in simhash.copies(frame).collect()}
    for i, r in enumerate(root):
        assert got[i] == got[r]
    assert simhash.copies(frame.limit(0)).count() == 0


def test_crowded_shingle_gives_a_forest_and_loses_no_link():
    rng = np.random.default_rng(9)
    base = rng.integers(0, 3, overlap.CELLS).astype(np.uint32)
    n = int(base.sum())
    # Forty like texts under one shingle, each its own component, and a large one that is like none of them.
    counts = np.stack([base + 50, *[base] * 40])
    table = np.array([[7] * 41, range(41), [n + 50 * overlap.CELLS, *[n] * 40], [0] * 41, range(41)], np.int64)
    pairs = lambda every: {p for a, b, _ in overlap._cross_pairs(table, counts, every) for p in zip(a.tolist(), b.tolist(), strict=True)}
    assert pairs(True) == {(i, j) for i in range(1, 41) for j in range(i + 1, 41)}
    assert len(pairs(False)) == 39
    label = np.arange(41)
    simhash.link(label, *np.array(sorted(pairs(False))).T)
    assert label.tolist() == [0, *[1] * 40]


def test_turns_go_on_where_a_forest_joins_nothing(spark, monkeypatch):
    monkeypatch.setattr(overlap, "FEW", 2)
    # With one bucket every pair of like size is possible, so that forests hold pairs that fail.
    monkeypatch.setattr(overlap, "_shares_enough", lambda x, y: np.ones(len(x), bool))
    monkeypatch.setattr(overlap, "_counts", lambda texts: np.arange(overlap.BUCKETS, dtype=np.uint32))
    rng = np.random.default_rng(10)
    shared, words = [f"s{i}" for i in range(30)], [f"w{i}" for i in range(3000)]
    tails = [list(rng.choice(words, 40)) for _ in range(8)]
    texts = [" ".join([*shared, *t[:-k]]) for t in tails for k in (1, 3)]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").repartition(3)
    keys = {overlap.text_key(simhash.words_of(t)): i for i, t in enumerate(texts)}
    label = np.arange(len(texts))
    got = [(keys[a], keys[b]) for a, b in overlap.similar_links(frame, simhash.components).collect()]
    simhash.link(label, *np.array(got).T)
    assert label.tolist() == [i - i % 2 for i in range(len(texts))]


def test_near_dedup_workers_hold_little(monkeypatch):
    """Walks of a full subtrie, count tests of a crowded shingle, and texts that come in one batch each stay within a bound."""

    def peak(run):
        tracemalloc.start()
        for _ in run:
            pass
        at = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        return at / 1e6

    rng = np.random.default_rng(5)
    values = np.unique(rng.integers(0, 2**64, simhash.SUBTRIE, np.uint64))
    assert peak(simhash.trie_pairs(values, 5)) < 60

    n = 6000
    table = np.stack([np.zeros(n, np.int64), np.arange(n), np.full(n, 20), np.zeros(n, np.int64), np.arange(n)])
    counts = rng.integers(0, 2, (n, overlap.CELLS)).astype(np.uint32)
    # A copy of the table and of its counts, and the test of one row.
    assert peak(overlap._cross_pairs(table, counts)) < 3 * counts.nbytes / 1e6

    class Taken:
        def select(self, *_):
            return self

        def mapInArrow(self, work, schema):  # noqa: N802
            return work

    texts = pa.RecordBatch.from_arrays([pa.array([" ".join(map(str, rng.integers(0, 1000, 300))) for _ in range(6000)])], names=["text"])
    monkeypatch.setattr(overlap, "ROWS", 20_000)
    work = overlap._postings(Taken(), np.zeros(overlap.BUCKETS, np.uint32))
    rows = []
    assert peak(rows.append(b.num_rows) for b in work(iter([texts]))) < 7
    assert sum(rows) == sum(b.num_rows for i in range(0, 6000, 1000) for b in work(iter([texts.slice(i, 1000)])))


def test_equal_fingerprints_keep_all_links(spark, monkeypatch):
    monkeypatch.setattr(simhash, "SUBTRIE", 8)
    monkeypatch.setattr(simhash, "BLOCK", 4)
    low = lambda n: (1 << n) - 1
    # (fp, check): a near b near c of one fp, a far from c; d of a neighbouring fp is near c's like alone.
    rows = [(7, 0), (7, low(14)), (7, low(28)), (15, low(42)), (7, low(14))]
    rng = np.random.default_rng(6)
    for fp in (1 << 40, (1 << 40) + 3, 5 << 50):
        check = 0
        for _ in range(40):
            for bit in rng.integers(0, 63, rng.integers(3, 12)):
                check ^= 1 << int(bit)
            rows.append((fp, check))
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if (rows[i][0] ^ rows[j][0]).bit_count() <= 5 and (rows[i][1] ^ rows[j][1]).bit_count() <= 14:
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    frame = spark.createDataFrame([(f, c, i) for i, (f, c) in enumerate(rows)], "fp bigint, check bigint, node bigint").repartition(3)
    stars, rest = simhash.same_prints(frame)
    got = {r["node"]: r["root"] for r in simhash.components(stars.union(simhash.links(rest, 5, 14))).collect()}
    assert [got.get(i, i) for i in range(len(rows))] == root


def test_drop_copies_with_clashing_ids(spark):
    rng = np.random.default_rng(5)
    words = [f"w{i}" for i in range(3000)]
    texts = [" ".join(rng.choice(words, 200)) for _ in range(6)]
    # Id 2 has a copy of id 1 and a text of its own; id 3 two texts and a repeated row; id 4 two near copies.
    rows = [(1, texts[0]), (2, texts[0]), (2, texts[1]), (3, texts[2]), (3, texts[3]), (3, texts[3]), (4, texts[4]), (4, texts[4] + " more"), (9, texts[5]), (8, texts[3])]
    kept = sorted((r["doc_id"], r["text"][:40]) for r in simhash.drop_copies(spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert kept == sorted((i, texts[k][:40]) for i, k in [(1, 0), (2, 1), (3, 2), (3, 3), (4, 4), (9, 5)])


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
    return row[-1]


def test_automaton_equals_edit_distance():
    terms = ["idiot", "scum", "worthless", "pathetic", "trash"]
    lexicon = toxicity.Lexicon([(t, False, 1.0) for t in terms] + [("vequ", True, 1.0)])
    rng = np.random.default_rng(0)
    for _ in range(3000):
        word = list(terms[rng.integers(5)])
        for _ in range(rng.integers(0, 4)):
            at, how = rng.integers(0, len(word) + 1), rng.integers(3)
            word[at : at + (how != 0)] = [] if how == 1 else ["abtsi"[rng.integers(5)]]
        word = "".join(word)
        best = min(((levenshtein(word, t), i) for i, t in enumerate(terms) if levenshtein(word, t) <= toxicity.edits_for(t)), default=None)
        assert lexicon.find(word) == best, word
    assert lexicon.find("vequxyz") == (0, 5) and lexicon.find("veq") is None


def test_quotation_counts_less():
    hits = toxicity.Hits(toxicity.Lexicon([("idiot", False, 4.0)]))
    abuse = toxicity.features("you are an idiot and that is all there is to it".split(), hits)
    quote = toxicity.features('they found the word "idiot" in the old letter'.split(), hits)
    typo = toxicity.features("what an idiiot".split(), hits)
    assert abuse == (4.0, 0.0, 0.0) and quote == (0.0, 0.0, 4.0) and typo == (0.0, 4.0, 0.0)


def test_toxicity_held_out(spark):
    rows = registry.op6_toxicity_automata(spark, "/root/testdata/sf0.1").join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").filter("held_out").select("toxic", "predicted").collect()
    toxic = [r["predicted"] for r in rows if r["toxic"]]
    clean = [r["predicted"] for r in rows if not r["toxic"]]
    assert sum(toxic) >= 0.85 * len(toxic) and sum(clean) <= 0.01 * len(clean)


def test_misspelled_terms_raise_the_fitted_score(spark):
    rng = np.random.default_rng(3)
    vocabulary = ["".join(rng.choice(list("abcdefghiklmnoprstu"), 7)) for _ in range(400)]
    text = lambda extra: " ".join([*rng.choice(vocabulary, 40), *extra])
    # A stem with rare inflections, a whole word, and a clean word one letter from that.
    endings = ["a", "be", "cam", "do", "era", "fim", "gol"]
    rows = [(i, text(["grobian"] if i % 10 == 0 else ["zentral" + endings[i // 10 % 7]] if i % 10 == 5 else ["probian"]), int(i % 5 == 0)) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")
    model = toxicity.fit(docs, docs.select("doc_id", "toxic"))
    told = {t: s for t, s, _ in model.terms}
    assert told["grobian"] == toxicity.WORD and any(s == toxicity.STEM and "zentral".startswith(t) for t, s in told.items())
    assert model.weights[2] > 0.3 and "probian" in model.ordinary
    asked = ["plain words here", "what a grobian", "what a grobxan", "what a probian", "zentralcam stands here", "zenxralcam stands here"]
    got = {r["doc_id"]: r["score"] for r in toxicity.score(spark.createDataFrame(list(enumerate(asked)), "doc_id bigint, text string"), model).collect()}
    assert got[1] > got[2] > got[0] and got[3] == got[0] and got[4] > got[5] > got[0]


def brute_score(text, model):
    """The score by edit distances to every term, without an automaton."""
    words = (text or "").lower().split()
    sums = [0.0, 0.0, 0.0]
    for i, word in enumerate(words):
        core, best = toxicity.bare(word), None
        for at, (term, kind, _) in enumerate(model.terms):
            if kind == toxicity.STEM:
                edits = 0 if core.startswith(term) else 99
            else:
                edits = levenshtein(core, term) if abs(len(core) - len(term)) <= 2 else 99
                edits = edits if edits <= toxicity.edits_for(term, kind) else 99
            if edits < 99 and (best is None or (edits, at) < best):
                best = (edits, at)
        if best and not (best[0] and core in model.ordinary):
            sums[2 if toxicity.quoted(words, i) else 1 if best[0] else 0] += model.terms[best[1]][2]
    z = model.weights[0] + sum(w * min(x, 8.0) for w, x in zip(model.weights[1:], sums, strict=True))
    return 1 / (1 + np.exp(-z))


def test_query_scores_equal_brute_force(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    rows = {r["doc_id"]: r for r in registry.op6_toxicity_automata(spark, "/root/testdata/sf0.01").collect()}
    assert len(rows) == docs.count()
    some = sorted(texts)[::6]
    assert sum(len(texts[i] or "") for i in some) > 100_000
    for i in some:
        want = brute_score(texts[i], model)
        assert abs(rows[i]["score"] - want) < 1e-9 and rows[i]["predicted"] == int(rows[i]["score"] >= 0.5) and rows[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0)


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (2, "fine text", "x"), (None, "idiot " * 50_000, "x")], "doc_id bigint, text string, score string")
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    model = toxicity.fit(docs, labels)
    rows = toxicity.score(docs, model).collect()
    assert len(rows) == 4 and all(r["score"] < 0.5 and r["predicted"] == 0 for r in rows)
    assert toxicity.without_toxic(docs, model).columns == docs.columns
    assert toxicity.score(docs.limit(0), model).count() == 0


PAGES = "page_id bigint, url string, html string, error string"


@pytest.mark.parametrize("hot", [warc.HOT_PART, 5])
def test_warc_round_trip(spark, monkeypatch, hot):
    monkeypatch.setattr(warc, "HOT_PART", hot)  # 5: some repeated payloads are joined by shuffle
    pages = [(i, f"http://x/{i}", f"<p>{'body ' * 40}{i % 7}</p>", None) for i in range(60)] + [(60, None, None, None), (61, "http://x/ \n", "", None), (None, "u", "z", None), (62, "u", "é" * 200_000, None), (62, "u", "é" * 200_000, None)]
    got = warc.archive_and_read(spark.createDataFrame(pages, PAGES).repartition(3)).collect()
    assert len(got) == len(pages)
    last = {}
    for i, _, h, _ in pages:
        last[h or ""] = max(last.get(h or "", -1), -1 if i is None else i)
    want = {(i, len((h or "").encode()), base64.b32encode(hashlib.sha1((h or "").encode()).digest()).decode(), "response" if i is None or last[h or ""] == i else "revisit", None if i is None or last[h or ""] == i else last[h or ""]) for i, _, h, _ in pages}
    assert {(r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in got} == want
    assert {r["payload"].decode() for r in got if r["record_type"] == "response"} == set(last)
    assert warc.archive_and_read(spark.createDataFrame([], PAGES)).count() == 0


def test_warc_faults(spark):
    import zstandard

    trained = zstandard.train_dictionary(4096, [f"<html>{i} some body text {i * 7}".encode() * 3 for i in range(300)]).as_bytes()
    press = zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(trained))
    head = warc.archive_head(trained)
    good = warc.response(1, "u", b"hello")
    assert struct.unpack_from("<I", head)[0] == 0x184D2A5D
    ok = head + press.compress(good) + press.compress(good.replace(b"hello", b"hullo"))
    packed = warc.archive_head(zstandard.ZstdCompressor().compress(trained)) + press.compress(good)
    cut = ok[:-3]
    rows = {r["archive"]: r["content"] for r in spark.createDataFrame([("ok", ok), ("packed", packed), ("cut", cut), ("noise", b"abcdefgh"), ("empty", b"")], "archive string, content binary").collect()}
    read = warc.read_archives(spark.createDataFrame(list(rows.items()), "archive string, content binary"), strict=False).collect()
    faults = {a: [r["error"] for r in read if r["archive"] == a] for a in rows}
    assert faults["ok"][0] is None and "digest" in faults["ok"][1]
    assert faults["packed"] == [None] and "ends inside" in faults["cut"][-1] and faults["noise"] == ["neither a zstd frame nor a skippable one"] and faults["empty"] == []
    with pytest.raises(Exception, match="digest"):
        warc.read_archives(spark.createDataFrame([("ok", ok)], "archive string, content binary")).collect()


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as P
    from labelreach.llm.common import settle

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for k, (_, stage) in enumerate(P.STAGES):
        out = settle(stage(spark, docs, sf))
        if k < len(P.STAGES) - 1:
            assert out.columns == columns and 0 < out.count() <= before
            assert out.join(docs, "doc_id", "left_anti").count() == 0
            docs, before = out, out.count()
    assert out.select("doc_id").distinct().count() == before
    ids = {r[0] for r in docs.select("doc_id").collect()}
    assert len({simhash.simhash(r["text"], 5) for r in docs.collect()}) == len(ids)
    labels = spark.read.parquet(f"{sf}/labels.parquet").filter("quality = 1 AND toxic = 0").select("doc_id")
    first = spark.read.parquet(f"{sf}/documents.parquet").join(labels, "doc_id", "left_semi")
    kept = P.quality_stage(spark, first, sf).count()
    long_enough = sum(len((r["text"] or "").split()) >= 50 for r in first.collect())
    assert kept >= 0.95 * long_enough


def test_sharding_query_columns(spark):
    """Every column of the query over the documents, against values computed row by row."""
    sf = "/root/testdata/sf0.01"
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = registry.op3_sampled_splitters(spark, sf).collect()
    assert sorted(r["doc_id"] for r in rows) == sorted(texts)
    assert all(r["size"] == len(texts[r["doc_id"]]) + 16 and r["text_crc32"] == zlib.crc32(texts[r["doc_id"]]) and r["law"] == "bytes" and r["grown_shard"] is None for r in rows)
    shards = {}
    for r in rows:
        shards.setdefault(r["shard"], []).append(r)
    assert sorted(shards) == list(range(40))
    assert all(sorted(r["slot"] for r in part) == list(range(len(part))) for part in shards.values())
    sums = [sum(r["size"] for r in part) for part in shards.values()]
    largest = max(r["size"] for r in rows)
    assert max(sums) - min(sums) <= 2 * largest + sum(sums) / 40 * 0.05


def test_sharding_edges(spark):
    """Equal texts beyond any share, a very long one, nulls, repeated rows, clashing columns and an empty table."""
    rows = [(i, "same text " * 20, 5, 5) for i in range(400)] + [(1000, "x" * 300_000, 5, 5), (1001, None, 5, 5), (None, "", 5, 5), (1002, "twice", 5, 5), (1002, "twice", 5, 5)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, shard int, slot bigint")
    sized = frame.withColumn("size", F.coalesce(F.octet_length("text"), F.lit(0)) + 16).withColumn("key", F.xxhash64("text"))
    got = sharding.split_by_size(sized, "key", "doc_id", "size", shards=8).collect()
    assert len(got) == len(rows)
    used = {s: sorted(r["slot"] for r in got if r["shard"] == s) for s in {r["shard"] for r in got}}
    assert all(slots == list(range(len(slots))) for slots in used.values()) and set(used) <= set(range(8))
    assert len({r["shard"] for r in got if r["text"] == rows[0][1]}) > 1  # the overfull range is subdivided
    assert sharding.split_by_size(sized.limit(0), "key", "doc_id", "size").count() == 0


def test_pipeline_defined_cases(spark, tmp_path):
    """Null, empty and very long texts, repeated rows, clashing columns and an empty table go through every stage."""
    import corpus_pipeline as P
    from labelreach.llm.common import settle

    prose = " ".join(r["text"] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").filter("lang = 'en'").orderBy("doc_id").limit(40).collect() if r["text"])
    words = prose.split()
    good = " ".join(words[:400])
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, kept boolean, score double, component_id bigint, length bigint"
    texts = [(1, None), (2, ""), (3, good), (3, good), (4, good), (5, prose * 3), (None, " ".join(words[400:800])), (6, " ".join(words[800:1200]))]
    docs = spark.createDataFrame([(i, t, None, None, 0, False, 9.0, 9, 9) for i, t in texts], schema)
    spark.createDataFrame([(3, 1, 0), (None, 1, 1), (6, None, None)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    counts = []
    for frame in (docs, docs.limit(0)):
        for k, (_, stage) in enumerate(P.STAGES):
            out = settle(stage(spark, frame, str(tmp_path)))
            if k < len(P.STAGES) - 1:
                assert out.columns == docs.columns
                frame = out
        counts.append(frame.count())
        ids = [r["doc_id"] for r in out.collect()]
        kept = [r["doc_id"] for r in frame.collect()]
        assert set(ids) == set(kept)
    assert counts[1] == 0 and kept == [] and ids == []
    firsts = [r["doc_id"] for r in P.dedup_stage(spark, docs.filter("doc_id IN (3, 4)"), str(tmp_path)).collect()]
    assert firsts == [3]
