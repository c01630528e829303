"""Golden worked example, counter-examples, random graphs against the closure, invariants."""

import itertools
import os
import random
import time

import pytest
from pyspark.sql import functions as F

from labelreach.api import Reachability
from labelreach.functions import masks as M
from labelreach.operators import contract as C
from labelreach.operators import graph as G
from labelreach.operators import independent as I
from labelreach.operators import prune as P
from labelreach.plans import baselines as B
from labelreach.plans import cost, hierarchy, sweep
from labelreach.plans import workloads as W
from labelreach.plans.search import OutOfBudget
from labelreach.sources import views as V
from labelreach.storage import scratch_dir


def build(spark, rows, extra=()):
    raw = V.constant(spark, rows)
    more = spark.createDataFrame([(v,) for v in extra], "v bigint") if extra else None
    return G.LabelGraph.from_raw(raw, G.label_codes(raw), more).settled()


def rows_of(df):
    return sorted((r["src"], r["dst"], tuple(r["phi"])) for r in df.collect())


def closure(rows):
    """Minimal masks of all pairs by plain search; rows are (src, dst, mask)."""
    names = {v for s, d, _ in rows for v in (s, d)}
    found = {}
    for s in names:
        seen, todo = {(s, 0)}, [(s, 0)]
        while todo:
            v, m = todo.pop()
            for a, b, x in rows:
                if a == v and (b, m | x) not in seen:
                    seen.add((b, m | x))
                    todo.append((b, m | x))
        for v, m in seen:
            found.setdefault((s, v), set()).add(m)
    return found


@pytest.fixture(scope="module")
def paper(spark):
    return build(spark, V.PAPER12)


def test_mask_algebra(spark):
    sets = [list(c) for n in (1, 2) for c in itertools.combinations(range(8), n)]
    pairs = spark.createDataFrame([(a, b, d) for a in sets for b in sets[::5] for d in (0, 3, 5, 7)], "a array<bigint>, b array<bigint>, d bigint")
    a, b, d = F.col("a"), F.col("b"), F.col("d")
    same = lambda x, y: F.sum((x == y).cast("int")) == F.count("*")
    laws = pairs.agg(
        same(M.merge(a, b), M.merge(b, a)), same(M.merge(a, a), M.minimal(a)), same(M.cross(a, b), M.cross(b, a)),
        same(M.admits(M.cross(a, b), d), M.admits(a, d) & M.admits(b, d)), same(M.admits(M.merge(a, b), d), M.admits(a, d) | M.admits(b, d)),
        same(M.covers(a, b) & M.admits(b, d) & ~M.admits(a, d), F.lit(False)),
    ).first()
    assert all(laws)


def test_wide_masks(spark):
    r = spark.range(1).select(M.wide_minimal(F.array(M.wide_of(F.array(F.lit(1), F.lit(70)), 2), M.wide_of(F.array(F.lit(70)), 2))).alias("m"), M.wide_admits(F.array(M.wide_of(F.array(F.lit(70)), 2)), M.wide_of(F.array(F.lit(70), F.lit(3)), 2)).alias("ok")).first()
    assert [list(x) for x in r["m"]] == [[0, 256]] and r["ok"]


def test_golden_layers(spark, paper):
    assert [r["v"] for r in I.visit_rank(paper).orderBy("rank").collect()] == [0, 2, 3, 8, 9, 10, 11, 4, 5, 7, 6, 1]
    h = hierarchy.build_index(paper, 0, tie="id", prune_order="id", max_layers=2, min_shrink=-1)
    layer = {r["v"]: r["layer"] for r in h.layers.collect()}
    assert {v for v, x in layer.items() if x == 0} == {0, 2, 3, 8, 9} and {v for v, x in layer.items() if x == 1} == {1, 6, 10}
    assert rows_of(h.core.edges) == [(4, 5, (2,)), (5, 4, (2,)), (7, 11, (1,)), (11, 7, (7,))]
    assert rows_of(h.up.filter("layer = 0")) == [(0, 1, (1,)), (2, 5, (2,)), (3, 1, (2,)), (9, 10, (2,))]
    assert rows_of(h.up.filter("layer = 1")) == [(1, 5, (2,)), (6, 5, (2,)), (6, 7, (1,)), (10, 7, (1,))]
    assert rows_of(h.down.filter("layer = 0")) == [(1, 2, (2,)), (4, 3, (2,)), (6, 8, (1,)), (7, 8, (1,)), (11, 9, (4,))]
    assert rows_of(h.down.filter("layer = 1")) == [(4, 1, (2,)), (11, 10, (6,))]
    assert sweep.reach(h, 9, 8, 3) and sweep.reach(h, 0, 5, 3) and not sweep.reach(h, 6, 9, 1)
    assert tuple(hierarchy.file_order_violations(h).first()) == (0, 0, 0)
    assert hierarchy.preservation_violations(paper, h.core).first()[0] == 0


def test_golden_contract_and_prune(spark, paper):
    mis = I.greedy_mis(paper, mode="forward")
    assert sorted(r["v"] for r in mis.collect()) == sorted(r["v"] for r in I.greedy_mis(paper, mode="rounds").collect()) == [0, 2, 3, 8, 9]
    made = C.contract(paper, mis)
    assert rows_of(made.graph.edges) == rows_of(C.contract_each(paper, mis).edges)
    assert sorted((r["src"], r["dst"]) for r in C.incident(paper, mis).collect()) == [(0, 1), (1, 2), (2, 5), (3, 1), (4, 3), (6, 8), (7, 8), (9, 10), (11, 9)]
    g = made.graph.settled()
    assert sorted((r["src"], r["dst"]) for r in P.prune(g, "id")[1].collect()) == [(6, 1), (6, 4)]
    left, batches, gone = P.prune_batched(g, 200)
    assert batches > 1 and sorted((r["src"], r["dst"]) for r in gone.collect()) == [(6, 1), (6, 4)]


A9 = {"mutual": ([(1, 2, "b"), (2, 1, "b"), (1, 3, "b"), (2, 3, "b")]), "split": [(1, 5, "b"), (4, 1, "b"), (5, 4, "b"), (6, 1, "b"), (6, 4, "b"), (6, 5, "b"), (12, 1, "c"), (12, 5, "c"), (12, 6, "c")]}


@pytest.mark.parametrize("name", A9)
def test_pruning_loses_no_reach(spark, name):
    g = build(spark, A9[name])
    want = closure([(r["src"], r["dst"], m) for r in g.edges.collect() for m in r["phi"]]).keys()
    for small in (P.prune(g, "id")[0], P.prune(g, "hash")[0], P.prune(g, detour="pooled")[0], P.prune_batched(g, 48)[0], P.prune_each(g)):
        assert closure([(r["src"], r["dst"], m) for r in small.edges.collect() for m in r["phi"]]).keys() == want


def test_contraction_makes_no_loop(spark):
    g = C.contract_one(build(spark, [(1, 2, "a"), (2, 1, "b"), (2, 3, "a")]), 2)
    assert rows_of(g.edges) == [(1, 3, (1,))]


def test_parallel_and_isolated(spark):
    g = build(spark, [(1, 2, "a"), (1, 2, "b"), (3, 3, "a")], extra=[9])
    assert rows_of(g.edges) == [(1, 2, (1, 2))] and {r["v"] for r in g.vertices.collect()} == {1, 2, 3, 9}
    assert {r["v"]: r["deg"] for r in G.degrees(g).collect()} == {1: 1, 2: 1, 3: 0, 9: 0}
    h = hierarchy.build_index(g, 0)
    assert not sweep.reach(h, 9, 1, 3) and sweep.reach(h, 9, 9, 0) and not sweep.reach(h, 77, 1, 3)


OPTIONS = [{}, {"prune_scope": "none"}, {"prune_scope": "all", "prune_order": "id"}, {"order": "prune_first"}, {"detour": "pooled", "tie": "id"}]


@pytest.mark.parametrize("seed", range(4))
def test_random_graphs(spark, seed):
    rng = random.Random(seed)
    n = rng.randint(5, 9)
    rows = [(rng.randrange(n), rng.randrange(n), rng.choice("abc")) for _ in range(rng.randint(6, 22))]
    g = build(spark, [*rows, (0, 0, "a"), (0, 0, "b"), (0, 0, "c")])
    edges = [(r["src"], r["dst"], m) for r in g.edges.collect() for m in r["phi"]]
    truth = closure(edges)
    asked = [(i, s, t, d) for i, (s, t, d) in enumerate(itertools.product(range(n), range(n), range(8)))]
    want = {i: s == t or any(m & ~d == 0 for m in truth.get((s, t), ())) for i, s, t, d in asked}
    queries = spark.createDataFrame(asked, "qid bigint, s bigint, t bigint, delta bigint")
    h = hierarchy.build_index(g, 0, max_layers=2, min_shrink=-1, **OPTIONS[seed % len(OPTIONS)])
    for answers in (sweep.reach_batch(h, queries), sweep.reach_batch(h, queries, "cones"), sweep.reach_batch(h, queries, "single_pass"), B.memory_bfs(g, queries), B.external_bfs(g, queries)[0], B.semi_external_bfs(g, queries)[0], B.HubLabels.build(g).query(queries)):
        assert {r["qid"]: r["reachable"] for r in answers.collect()} == want
    for tie in ("id", "hash", "random"):
        assert tuple(I.mis_violations(g, I.greedy_mis(g, tie=tie, mode="rounds")).first()) == (0, 0)
    assert P.prune_residue(P.prune(g)[0].settled()).first()[0] == 0


def test_over_budget_is_told(spark, paper):
    with pytest.raises(OutOfBudget):
        B.HubLabels.build(paper, 100)
    queries = spark.createDataFrame([(0, 9, 8, 3)], "qid bigint, s bigint, t bigint, delta bigint")
    answers, run = B.semi_external_bfs(paper, queries, state_bytes=1)
    assert run.status == "over_memory" and answers.first()["reachable"]
    core = sweep.core_reach(paper, queries.select("qid", F.col("s").alias("v"), "delta"), resident=1)
    assert 8 in {r["v"] for r in core.collect()}


def test_save_load_and_sql_views(spark, paper, tmp_path):
    h = hierarchy.build_index(paper, 0, max_layers=2, min_shrink=-1)
    h.save(str(tmp_path / "index"))
    again = hierarchy.Hierarchy.load(spark, str(tmp_path / "index"))
    assert again.k == h.k and rows_of(again.up) == rows_of(h.up) and rows_of(again.core.edges) == rows_of(h.core.edges)
    again.register("t_")
    assert spark.sql("SELECT count(*) FROM t_layers").first()[0] == 12


def test_cost_model(spark, paper):
    assert cost.scan_blocks(8193) == 2 and cost.sort_blocks(10_000_000, 1 << 20) == 1221 * 2
    assert cost.external_blocks(10, 1 << 20, 1000, 1 << 16) > cost.external_blocks(4, 1 << 20, 1000, 1 << 16)
    h = hierarchy.build_index(paper, 0, max_layers=2, min_shrink=-1)
    assert cost.sweep_blocks(h) == cost.scan_blocks(h.size_bytes())
    grown = [hierarchy.build_index(paper, b, tie="id").k for b in (10_000, 200, 100)]
    assert grown == sorted(grown) and grown[0] == 0


def test_case_study(spark):
    r = Reachability(V.family(spark)).index(0)
    assert r.reach(1, 2, ["child", "spouse"]) and not r.reach(1, 5, ["child", "spouse"]) and r.reach(1, 5, None)
    assert r.reach_expr(1, 2, "(child|spouse)*") and not r.reach_expr(1, 2, "(alumni)*")
    with pytest.raises(ValueError):
        r.reach_expr(1, 2, "child+spouse")


def test_workloads(spark, sf):
    raw = V.part_chain(spark, sf, 4)
    g = G.LabelGraph.from_raw(raw, G.label_codes(raw)).settled()
    by = W.by_labels(g, 8, count=5)
    assert by.count() == 20 and B.memory_bfs(g, by).filter("NOT reachable").count() == 0
    far = W.by_distance(g, 8, groups=(2, 4), count=5)
    hops = {r["qid"]: r["hops"] for r in B.hops(g, far.withColumn("delta", F.lit((1 << 62) - 1))).collect()}
    assert all(hops[r["qid"]] == r["distance"] for r in far.collect())
    h = hierarchy.build_index(g, 24 * g.edges.count() // 2, max_layers=1)
    runs = W.run_methods(g, h, far, "x", methods=("sweep", "semi_external"))
    assert len({r["positives"] for r in runs}) == 1 and all(r["status"] == "ok" for r in runs)


def test_many_labels_agree_with_the_closure(spark):
    """80 labels: graph, contraction, pruning in every form, index, sweep in every mode and baselines against plain search."""
    mix = random.Random(5)
    rows = sorted({(s, d, f"x{label:02d}") for s, d, label in ((mix.randrange(12), mix.randrange(12), mix.randrange(80)) for _ in range(24)) if s != d})
    rows += [(100, 101, f"x{i:02d}") for i in range(80)]
    raw = V.constant(spark, rows)
    r = Reachability(raw).index(0, tie="id", max_layers=2)
    bit = {x: i for i, x in enumerate(sorted({x for _, _, x in rows}))}
    truth = closure([(s, d, 1 << bit[x]) for s, d, x in rows])
    ends = sorted({v for s, d, _ in rows for v in (s, d)})
    asked = [(i, s, t, sorted(mix.sample(range(80), 60))) for i, (s, t) in enumerate(itertools.product(ends[:12], ends[:12]))]
    want = {i: s == t or any(m & ~sum(1 << b for b in bits) == 0 for m in truth.get((s, t), ())) for i, s, t, bits in asked}
    assert 20 < sum(want.values()) < len(want)
    queries = spark.createDataFrame([(i, s, t, M.bits_mask(bits, 80)) for i, s, t, bits in asked], "qid bigint, s bigint, t bigint, delta array<bigint>")
    answers = lambda df: {x["qid"]: x["reachable"] for x in df.collect()}
    assert r.hierarchy.k > 0
    for mode in ("layers", "single_pass", "cones"):
        assert answers(r.reach_batch(queries, mode)) == want, mode
    g = r.graph.settled("many")
    assert answers(B.external_bfs(g, queries)[0]) == want
    assert answers(B.semi_external_bfs(g, queries)[0]) == want
    assert answers(B.memory_bfs(g, queries)) == want
    assert answers(B.HubLabels.build(g).query(queries)) == want
    assert r.reach(100, 101, ["x79"]) and r.reach(100, 101, None) and not r.reach(100, 101, [])
    assert r.reach_expr(100, 101, "(x03|x64)*")
    least = lambda found: {p: {m for m in ms if not any(o != m and o & ~m == 0 for o in ms)} for p, ms in found.items() if p[0] != p[1]}
    for pruned in (P.prune(g, mode="rounds")[0], P.prune_batched(g, 1000)[0]):
        left = [(x["src"], x["dst"], M.whole(m)) for x in pruned.edges.collect() for m in x["phi"]]
        assert least(closure(left)) == least(truth)
    assert hierarchy.file_order_violations(r.hierarchy).first().asDict() == {"up_rows": 0, "down_rows": 0, "twice": 0}


def test_search_of_a_graph_beyond_a_task_answers_all(spark):
    rng = random.Random(12)
    g = build(spark, [(rng.randrange(40), rng.randrange(40), rng.choice("abcd")) for _ in range(90)])
    q = W.mixed_queries(g, 30, 4, 2)
    answers = lambda df: sorted((r["qid"], r["delta"], r["reachable"]) for r in df.collect())
    assert answers(B.memory_bfs(g, q, resident=5)) == answers(B.memory_bfs(g, q))
    index, state = B.two_hop(g, q, 1000)
    assert state == "over_memory" and answers(index) == answers(B.memory_bfs(g, q)) == answers(B.two_hop(g, q)[0])


def test_no_edge_passes_the_driver(spark, monkeypatch):
    rng = random.Random(13)
    g = build(spark, [(i, i + 1, "abc"[i % 3]) for i in range(20)] + [(rng.randrange(20), rng.randrange(20), "d") for _ in range(10)])

    def refused(*_):
        raise AssertionError("edges came to the driver")

    monkeypatch.setattr(type(g.edges), "toPandas", refused)
    q = W.by_distance(g, 4, groups=(2, 3), count=5, bounded=True)
    found = {r["qid"]: r["hops"] for r in B.hops(g, q).collect()}
    assert found and all(found[r["qid"]] == r["distance"] for r in q.collect())
    assert all(r["reachable"] for df in (q, W.by_labels(g, 4, sizes=(2, 3), count=5)) for r in B.memory_bfs(g, df).collect())
    seeds = q.select("qid", F.col("s").alias("v"), "delta")
    assert sorted(sweep.core_reach(g, seeds).collect()) == sorted(sweep.core_reach(g, seeds, resident=0).collect())


def test_sliding_windows_round_times_as_their_twin(spark, tmp_path):
    import duckdb

    from labelreach.queries import surroundings

    rows = [(i, f"2024-01-0{1 + i} {t}", "view") for i, t in enumerate(("05:59:59.4", "05:59:59.5", "17:59:59.75", "12:00:00"))]
    spark.createDataFrame(rows, "event_id bigint, at string, event_type string").selectExpr("event_id", "CAST(at AS timestamp_ntz) AS ts", "1L AS user_id", "event_type", "1.0D AS value", "'' AS props").coalesce(1).write.parquet(str(tmp_path / "made"))
    next((tmp_path / "made").glob("*.parquet")).rename(tmp_path / "events.parquet")
    duckdb.sql(f"CREATE OR REPLACE VIEW events AS FROM '{tmp_path}/events.parquet'")
    want = sorted((str(a), b, c) for a, b, c in duckdb.sql(surroundings.SQL["stream_sliding"]).fetchall())
    got = surroundings.QUERIES["stream_sliding"](spark, str(tmp_path)).collect()
    assert sorted((str(r["start"]), r["label"], r["n"]) for r in got) == want


def test_nearest_vectors_come_from_blocks(spark, tmp_path, monkeypatch):
    import numpy as np

    monkeypatch.setattr(V, "KNN_BLOCK", 16)
    rng = np.random.default_rng(14)
    x = rng.normal(size=(90, 8)).astype(np.float32)
    x[40:60] = x[:20]  # copies, so that cosines tie
    spark.createDataFrame([(i, e.tolist(), i % 3) for i, e in enumerate(x)], "vec_id bigint, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    y = x.astype(float)
    cos = np.round(y @ y.T / np.linalg.norm(y, axis=1)[:, None] / np.linalg.norm(y, axis=1)[None], 6)
    want = sorted((i, j, f"c{j % 3}") for i in range(90) for j in sorted((j for j in range(90) if j != i), key=lambda j, i=i: (-cos[i, j], j))[:3])
    plan = V.vector_knn(spark, str(tmp_path))
    assert sorted(map(tuple, plan.collect())) == want


def test_batched_pruning_of_hub(spark):
    """A hub's edges are compared with the few edges at their other end."""
    rows = [(0, i, [1]) for i in range(1, 20_001)] + [(i, 0, [1]) for i in range(1, 20_001)] + [(1, 2, [1]), (2, 3, [2])]
    edges = spark.createDataFrame(rows, "src bigint, dst bigint, phi array<bigint>")
    g = G.LabelGraph(edges.select(F.col("src").alias("v")).distinct(), edges)
    began = time.perf_counter()
    _, batches, gone = P.prune_batched(g, 1 << 30)
    assert batches == 1 and sorted((r["src"], r["dst"]) for r in gone.collect()) == [(0, 2), (1, 0)]
    assert time.perf_counter() - began < 30


@pytest.mark.parametrize("labels", [4, 80])
def test_detours_are_those_of_every_third_vertex(spark, labels):
    r = random.Random(labels)
    names = [f"l{i:02d}" for i in range(labels)]
    rows = sorted({(a, b, r.choice(names[:6])) for a, b in ((r.randrange(14), r.randrange(14)) for _ in range(150)) if a != b} | {(20, 21, x) for x in names})
    g = build(spark, rows)
    phi = {(x["src"], x["dst"]): [M.whole(m) for m in x["phi"]] for x in g.edges.collect()}
    covered = lambda ways, goal: all(any(m & ~y == 0 for m in ways) for y in goal)
    want = {(u, v, w) for u, v in phi for w in range(14) if (u, w) in phi and (w, v) in phi and covered([a | b for a in phi[u, w] for b in phi[w, v]], phi[u, v])}
    assert want and {tuple(x) for x in P.detours(g).collect()} == want
    near = g.edges.filter("(src + dst) % 3 = 0").select("src", "dst")
    assert {tuple(x) for x in P.detours(g, touched=near).collect()} == {x for x in want if any((a + b) % 3 == 0 for a, b in ((x[0], x[1]), (x[0], x[2]), (x[2], x[1])))}


def test_stalled_round_is_not_pruned(spark, monkeypatch):
    """A round that no pruning can make small enough ends the build before its detours are all sought."""
    r = random.Random(5)
    ends = {(a, b) for a in range(40) for b in r.sample(range(40), 8) if a != b}
    g = build(spark, [(a, b, f"l{(3 * a + 5 * b) % 8}") for a, b in sorted(ends)])
    calls = []

    def counted(*args, **more):
        calls.append(args)
        return P.prune(*args, **more)

    monkeypatch.setattr(hierarchy, "prune", counted)
    h = hierarchy.build_index(g, 0)
    assert h.stopped == "stalled" and len(calls) == h.k
    monkeypatch.setattr(hierarchy, "stays_beyond", lambda *_: False, raising=False)
    plain = hierarchy.build_index(g, 0)
    assert len(calls) == 2 * h.k + 1 and plain.stopped == h.stopped
    assert [x | {"seconds": 0} for x in plain.trace_rows] == [x | {"seconds": 0} for x in h.trace_rows] and rows_of(plain.core.edges) == rows_of(h.core.edges)


def test_set_is_the_same_where_a_task_ends_the_rounds(spark):
    r = random.Random(9)
    g = build(spark, sorted({(r.randrange(60), r.randrange(60), "a") for _ in range(160)}))
    rank = I.visit_rank(g, "hash")
    pairs, vertices = I.orient(g, rank).localCheckpoint(), g.vertices
    sets = [sorted(x["v"] for x in I._rounds(pairs, vertices, size).collect()) for size in (0, 1 << 20)]
    assert sets[0] == sets[1] == sorted(x["v"] for x in I.greedy_mis(g, "hash", mode="forward").collect())


def test_disk_search_keeps_a_row_for_many_queries(spark, monkeypatch):
    """70 queries over a chain of 30: answers, rounds and visited pairs, with visited tables of a row for each vertex and word."""
    g = build(spark, [(i, i + 1, "ab"[i % 7 == 0]) for i in range(30)])
    asked = [(q, q % 10, (3 * q) % 31, 1 + 2 * (q % 2)) for q in range(70)]
    sizes, settle = [], B.settle

    def seen(df, label="part"):
        table = settle(df, label)
        if label in ("front", "visited"):
            sizes.append(table.count())
        return table

    monkeypatch.setattr(B, "settle", seen)
    answers, run = B.external_bfs(g, spark.createDataFrame(asked, "qid bigint, s bigint, t bigint, delta bigint"))
    admits = lambda i, d: d == 3 or i % 7 != 0
    want = {q: s == t or s < t and all(admits(i, d) for i in range(s, t)) for q, s, t, d in asked}
    assert {r["qid"]: r["reachable"] for r in answers.collect()} == want
    assert max(sizes) <= 2 * 31


def test_disk_search_reads_few_tables_at_a_level(spark, monkeypatch):
    """A chain of 14 levels, also where all that a level visits is put to the rest at once: answers, rounds, visited pairs, and
    no level reads a table for each of those before it."""
    g = build(spark, [(i, i + 1, "ab"[i % 7 == 0]) for i in range(14)])
    asked = spark.createDataFrame([(0, 0, 14, 3), (1, 1, 6, 1), (2, 1, 9, 1), (3, 25, 3, 3), (4, 4, 4, 3)], "qid bigint, s bigint, t bigint, delta bigint")
    read, settle = [], B.settle

    def seen(df, label="part"):
        read.append(len({os.path.dirname(x) for x in df.inputFiles()}))
        return settle(df, label)

    monkeypatch.setattr(B, "settle", seen)
    for rows in (50_000, 3):
        monkeypatch.setattr(B, "RECENT_ROWS", rows, raising=False)
        answers, run = B.external_bfs(g, asked)
        assert {r["qid"]: r["reachable"] for r in answers.collect()} == {0: True, 1: True, 2: False, 3: False, 4: True}
        assert (run.rounds, run.visited) == (14, 15 + 6 + 7 + 1 + 11) and max(read) <= 4


def test_set_by_rounds_is_the_scan_and_leaves_no_old_pairs(spark):
    r = random.Random(4)
    g = build(spark, sorted({(r.randrange(60), r.randrange(60), "a") for _ in range(160)}))
    assert sorted(map(tuple, I.oriented(g, "hash").collect())) == sorted(map(tuple, I.orient(g, I.visit_rank(g, "hash")).collect()))
    tables = f"{scratch_dir(spark)}/tables".removeprefix("file:")
    before = set(os.listdir(tables))
    rounds = sorted(x["v"] for x in I.greedy_mis(g, "hash", mode="rounds").collect())
    made = [x.split("-")[0] for x in set(os.listdir(tables)) - before]
    assert rounds == sorted(x["v"] for x in I.greedy_mis(g, "hash", mode="forward").collect())
    assert made.count("decided") >= 2 and made.count("pairs") == 1 and "neighbours" not in made
