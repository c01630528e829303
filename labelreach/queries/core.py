"""Queries of the methods: masks, graphs, independent sets, contraction, pruning, index, sweep, baselines, measures,
workloads."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..functions import masks as M
from ..operators import contract as C
from ..operators import graph as G
from ..operators import independent as I
from ..operators import prune as P
from ..plans import baselines as B
from ..plans import cost, hierarchy, sweep
from ..plans import workloads as W
from ..sources.views import VIEWS
from ..storage import settle
from .base import LABELS, ROUNDS, budget_index, codes, edges_sql, full_index, graph, graph_size, index, kept, phi_sql, queries, reach_sql, wide_edges_sql, wide_queries, wide_reach_sql

QUERIES: dict = {}
SQL: dict = {}
#: Array columns of queries, which both engines give as text so that values compare alike.
ARRAYS = {
    "r": ("mask_minimal", "mask_cross", "mask_merge", "mask_merge_agg"),
    "joined": ("mask_wide",),
    "nbrs": ("neighbours", "neighbours_in", "neighbours_out"),
    "phi": ("ego_subgraph", "induced_subgraph", "restrict_delta", "path_label", "merge_agg_sorted", "merge_agg_two_phase", "contract_set", "contract_up", "contract_down", "contract_incident", "contract_each", "contract_one", "prune_one", "prune_each", "closure_pairs", "frontier"),
    "two": ("fn_array",),
    "k": ("fn_map",),
    "x": ("sql_functions",),
    "m": ("sql_functions",),
}


def register(name: str, run, sql: str | None = None) -> None:
    arrays = ["phi"] if name.startswith("graph_") and not name.startswith("graph_stats") and name != "graph_at_reach" else [c for c, names in ARRAYS.items() if name in names]

    def shown(spark, d):
        df = run(spark, d)
        return df.withColumns({c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",") for c in arrays}) if arrays else df

    QUERIES[name] = shown
    if sql is not None:
        SQL[name] = f"SELECT * REPLACE ({', '.join(f"array_to_string({c}, ',') AS {c}" for c in arrays)}) FROM ({sql})" if arrays else sql


# Masks, over pairs of small frontiers made from event keys.

MASK_ROWS = """SELECT event_id AS id, list_sort(list_distinct([event_id % 16, event_id * 7 % 16, user_id % 16])) AS a,
  list_sort(list_distinct([event_id * 5 % 16, user_id * 3 % 16])) AS b, user_id % 16 AS delta FROM events"""


def mask_rows(spark, d):
    e = spark.read.parquet(f"{d}/events.parquet").select("event_id", "user_id")
    pick = lambda *xs: F.array_sort(F.array_distinct(F.array(*[F.expr(x) for x in xs])))
    return e.select(F.col("event_id").alias("id"), pick("event_id % 16", "event_id * 7 % 16", "user_id % 16").alias("a"), pick("event_id * 5 % 16", "user_id * 3 % 16").alias("b"), F.expr("user_id % 16").alias("delta"))


def _min_sql(x: str) -> str:
    return f"list_sort(list_filter(list_distinct({x}), lambda x: len(list_filter({x}, lambda y: y <> x AND (y & ~x) = 0)) = 0))"


def _mask_query(fn):
    return lambda spark, d: mask_rows(spark, d).select("id", fn(F.col("a"), F.col("b"), F.col("delta")).alias("r"))


CROSS = "list_distinct(flatten(list_transform(a, lambda p: list_transform(b, lambda q: p | q))))"
for _name, _fn, _sql in [
    ("mask_minimal", lambda a, b, d: M.minimal(a), _min_sql("a")),
    ("mask_cross", lambda a, b, d: M.cross(a, b), _min_sql(CROSS)),
    ("mask_merge", lambda a, b, d: M.merge(a, b), _min_sql("list_concat(a, b)")),
    ("mask_admits", lambda a, b, d: M.admits(a, d), "len(list_filter(a, lambda x: (x & ~delta) = 0)) > 0"),
    ("mask_covers", lambda a, b, d: M.covers(a, b), "len(list_filter(b, lambda y: len(list_filter(a, lambda x: (x & ~y) = 0)) = 0)) = 0"),
]:
    register(_name, _mask_query(_fn), f"SELECT id, {_sql} AS r FROM ({MASK_ROWS})")
register("mask_merge_agg", lambda spark, d: mask_rows(spark, d).groupBy("delta").agg(M.merge_agg(F.col("a")).alias("r")), f"SELECT delta, {_min_sql('l')} AS r FROM (SELECT delta, list_distinct(flatten(list(a))) AS l FROM ({MASK_ROWS}) GROUP BY delta)")


def mask_wide(spark, d):
    bits = F.array((F.col("id") % 100).cast("int"), (F.col("id") * 7 % 100).cast("int"))
    rows = mask_rows(spark, d).select("id", M.wide_of(bits, 2).alias("x"), M.wide_of(F.array(bits[0], (F.col("id") * 3 % 100).cast("int")), 2).alias("y"))
    return rows.select("id", F.size(M.wide_minimal(F.array("x", "y"))).cast("bigint").alias("kept"), M.wide_subset(F.col("y"), F.col("x")).alias("inside"), M.wide_or(F.col("x"), F.col("y")).alias("joined"))


register("mask_wide", mask_wide, """SELECT event_id AS id, CASE WHEN c IN (a, b) OR b IN (a, c) THEN 1 ELSE 2 END::BIGINT AS kept, c IN (a, b) AS inside,
  [CASE WHEN a < 62 THEN 1::BIGINT << a::INT ELSE 0 END | CASE WHEN b < 62 THEN 1::BIGINT << b::INT ELSE 0 END | CASE WHEN c < 62 THEN 1::BIGINT << c::INT ELSE 0 END,
   CASE WHEN a >= 62 THEN 1::BIGINT << (a - 62)::INT ELSE 0 END | CASE WHEN b >= 62 THEN 1::BIGINT << (b - 62)::INT ELSE 0 END | CASE WHEN c >= 62 THEN 1::BIGINT << (c - 62)::INT ELSE 0 END] AS joined
  FROM (SELECT event_id, event_id % 100 AS a, event_id * 7 % 100 AS b, event_id * 3 % 100 AS c FROM events)""")

# Graphs.

for _v in ("part_chain", "part_chain1", "page_links", "event_flow", "trade_net", "dialog_flow", "vector_knn", "doc_kin"):
    register(f"graph_{_v}", lambda spark, d, v=_v: graph(spark, d, v).edges, f"WITH {phi_sql(_v)} SELECT src, dst, phi FROM m")
# The small graph with cycles; its name is that of the worked example which it was before.
register("graph_paper12", lambda spark, d: graph(spark, d, "nation_trade").edges, f"WITH {phi_sql('nation_trade')} SELECT src, dst, phi FROM m")
register("label_codes", lambda spark, d: codes(spark, d, "trade_net"), f"WITH {edges_sql('trade_net')} SELECT label, bit FROM codes")
ENDS = "near AS (SELECT src AS v, dst AS nbr FROM e UNION SELECT dst, src FROM e), verts AS (SELECT src AS v FROM raw UNION SELECT dst FROM raw)"
DEG = f"""{ENDS}, din AS (SELECT dst AS v, count(DISTINCT src) AS i FROM e GROUP BY 1), dout AS (SELECT src AS v, count(DISTINCT dst) AS o FROM e GROUP BY 1), dall AS (SELECT v, count(*) AS g FROM near GROUP BY 1),
degs AS (SELECT v, coalesce(i, 0)::BIGINT AS d_in, coalesce(o, 0)::BIGINT AS d_out, coalesce(g, 0)::BIGINT AS deg FROM verts LEFT JOIN din USING (v) LEFT JOIN dout USING (v) LEFT JOIN dall USING (v))"""
register("degrees", lambda spark, d: G.degrees(graph(spark, d, "part_chain")), f"WITH {edges_sql('part_chain')}, {DEG} SELECT * FROM degs")
register("neighbours", lambda spark, d: G.neighbours(graph(spark, d, "part_chain")), f"WITH {edges_sql('part_chain')}, {ENDS} SELECT v, list_sort(list(nbr)) AS nbrs FROM near GROUP BY v")
register("neighbours_in", lambda spark, d: G.neighbours(graph(spark, d, "part_chain"), "in"), f"WITH {edges_sql('part_chain')} SELECT dst AS v, list_sort(list(DISTINCT src)) AS nbrs FROM e GROUP BY dst")
register("neighbours_out", lambda spark, d: G.neighbours(graph(spark, d, "part_chain"), "out"), f"WITH {edges_sql('part_chain')} SELECT src AS v, list_sort(list(DISTINCT dst)) AS nbrs FROM e GROUP BY src")
register("ego_subgraph", lambda spark, d: G.ego(graph(spark, d, "part_chain"), graph(spark, d, "part_chain").vertices.filter("v % 50 = 0")).edges, f"""WITH {phi_sql('part_chain')}, {ENDS},
 ego AS (SELECT v FROM verts WHERE v % 50 = 0 UNION SELECT nbr FROM near WHERE v % 50 = 0) SELECT m.* FROM m WHERE src IN (SELECT v FROM ego) AND dst IN (SELECT v FROM ego)""")
register("induced_subgraph", lambda spark, d: G.induce(graph(spark, d, "part_chain"), graph(spark, d, "part_chain").vertices.filter("v % 3 <> 0")).edges, f"WITH {phi_sql('part_chain')} SELECT * FROM m WHERE src % 3 <> 0 AND dst % 3 <> 0")
register("restrict_delta", lambda spark, d: G.restrict(graph(spark, d, "trade_net"), 0b10110).edges, f"WITH {phi_sql('trade_net')} SELECT * FROM m WHERE len(list_filter(phi, lambda x: (x & ~22) = 0)) > 0")
register("graph_stats", lambda spark, d: G.stats(graph(spark, d, "part_chain")), f"""WITH {phi_sql('part_chain')}, {DEG}
 SELECT n, m, d_max, round(m / n, 6) AS m_per_n, masks, (16 * m + 8 * masks)::BIGINT AS bytes FROM (SELECT count(*)::BIGINT AS n, max(deg) AS d_max FROM degs), (SELECT count(*)::BIGINT AS m, sum(len(phi))::BIGINT AS masks FROM m)""")


for _v in ("part_chain1", "page_links", "event_flow", "trade_net", "dialog_flow", "vector_knn", "doc_kin"):
    register(f"graph_stats_{_v}", lambda spark, d, v=_v: G.stats(graph(spark, d, v)), f"""WITH {phi_sql(_v)}, {DEG}
 SELECT n, m, d_max, round(m / n, 6) AS m_per_n, masks, (16 * m + 8 * masks)::BIGINT AS bytes FROM (SELECT count(*)::BIGINT AS n, max(deg) AS d_max FROM degs), (SELECT count(*)::BIGINT AS m, sum(len(phi))::BIGINT AS masks FROM m)""")


def path_label(spark, d):
    """Turns of a conversation; odd ones leave every other turn out, so that edges are missing."""
    return G.path_label(graph(spark, d, "dialog_flow"), turn_paths(spark, d, "conv_id % 2 = 0 OR turn % 2 = 0"))


def turn_paths(spark, d, kept="true"):
    """(pid, path): turns of each conversation, in order."""
    rows = spark.read.parquet(f"{d}/conversations.parquet").filter(kept)
    return rows.groupBy(F.col("conv_id").cast("bigint").alias("pid")).agg(F.array_sort(F.collect_list((F.col("conv_id") * 1000 + F.col("turn")).cast("bigint"))).alias("path"))


register("path_label", path_label, f"""WITH {edges_sql('dialog_flow')},
 p AS (SELECT conv_id AS pid, conv_id * 1000 + turn AS src, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations WHERE conv_id % 2 = 0 OR turn % 2 = 0)
 SELECT pid::BIGINT AS pid, count(*)::BIGINT AS hops, CASE WHEN count(*) = count(mask) THEN [bit_or(mask)] END AS phi FROM p LEFT JOIN e ON e.src = p.src AND e.dst = p.dst WHERE p.dst IS NOT NULL GROUP BY pid""")
register("merge_agg_sorted", lambda spark, d: G.merge_sorted(graph(spark, d, "trade_net").edges.union(graph(spark, d, "trade_net").edges)), f"WITH {phi_sql('trade_net')} SELECT * FROM m")
register("merge_agg_two_phase", lambda spark, d: G.merge_salted(graph(spark, d, "trade_net").edges.union(graph(spark, d, "trade_net").edges)), f"WITH {phi_sql('trade_net')} SELECT * FROM m")

# A view of some 500 labels, whose masks have several words; rows are (src, dst, mask), a mask as its words.


def wide_rows(edges):
    return edges.select("src", "dst", F.explode("phi").alias("m")).select("src", "dst", F.array_join(F.transform("m", lambda x: x.cast("string")), ",").alias("mask"))


def wide_rows_sql(rows: str) -> str:
    """The same of ``rows`` (src, dst, bits)."""
    word = "coalesce(list_sum(list_transform(list_filter(bits, lambda b: b // 62 = w), lambda b: 1::BIGINT << (b % 62)::INT)), 0)::BIGINT"
    return f"SELECT src, dst, array_to_string(list_transform(range(n.words), lambda w: {word}), ',') AS mask FROM ({rows}), (SELECT ceil(count(*) / 62)::BIGINT AS words FROM codes) n"


def _apart(g):
    """Vertices whose ids are divisible by 5 and whose neighbours' are not."""
    some = g.vertices.filter("v % 5 = 0")
    return some.join(G.both_ways(g.edges).filter("nbr % 5 = 0").select("v"), "v", "left_anti")


register("wide_graph", lambda spark, d: wide_rows(graph(spark, d, "event_kinds").edges), f"WITH {wide_edges_sql('event_kinds')} {wide_rows_sql('SELECT src, dst, [bit] AS bits FROM e')}")
register("contract_wide", lambda spark, d: wide_rows(C.contract(graph(spark, d, "event_kinds"), _apart(graph(spark, d, "event_kinds"))).graph.edges), f"""WITH {wide_edges_sql('event_kinds')}, {ENDS},
 b AS (SELECT v FROM verts WHERE v % 5 = 0 AND v NOT IN (SELECT v FROM near WHERE nbr % 5 = 0)),
 made AS (SELECT src, dst, [bit] AS bits FROM e WHERE src NOT IN (FROM b) AND dst NOT IN (FROM b)
  UNION SELECT x.src, y.dst, list_sort(list_distinct([x.bit, y.bit])) FROM e x JOIN e y ON x.dst = y.src AND x.dst IN (FROM b) AND x.src <> y.dst),
 least AS (SELECT * FROM made m WHERE NOT EXISTS (SELECT 1 FROM made o WHERE o.src = m.src AND o.dst = m.dst AND o.bits <> m.bits AND list_has_all(m.bits, o.bits))) {wide_rows_sql('FROM least')}""")

# Independent sets. Twin: the sequential scan as recursion over ranks with a list of blocked ranks.


def mis_sql(view: str) -> str:
    return f"""{edges_sql(view)}, {DEG}, rk AS (SELECT v, row_number() OVER (ORDER BY deg, v) AS r FROM degs),
nb AS (SELECT a.r AS r, list(b.r) AS l FROM near JOIN rk a ON a.v = near.v JOIN rk b ON b.v = near.nbr GROUP BY a.r),
pick AS (SELECT 1::BIGINT AS r, coalesce((SELECT l FROM nb WHERE r = 1), []::BIGINT[]) AS blocked
  UNION ALL SELECT x.r, list_concat(pick.blocked, coalesce(nb.l, []::BIGINT[])) FROM pick, LATERAL (SELECT min(c.r) AS r FROM rk c WHERE c.r > pick.r AND NOT list_contains(pick.blocked, c.r)) x LEFT JOIN nb ON nb.r = x.r WHERE x.r IS NOT NULL),
mis AS (SELECT v FROM pick JOIN rk USING (r))"""


def mis(spark, d, view, **how):
    return kept(spark, ("mis", d, view, *sorted(how.items())), lambda: I.greedy_mis(graph(spark, d, view), **how))


register("visit_rank", lambda spark, d: I.visit_rank(graph(spark, d, "part_chain")).select("v", "rank.deg"), f"WITH {edges_sql('part_chain')}, {DEG} SELECT v, deg FROM degs")
register("orient_pairs", lambda spark, d: I.orient(graph(spark, d, "part_chain"), I.visit_rank(graph(spark, d, "part_chain"))), f"""WITH {edges_sql('part_chain')}, {DEG}
 SELECT near.v AS a, near.nbr AS b FROM near JOIN degs x ON x.v = near.v JOIN degs y ON y.v = near.nbr WHERE (x.deg, x.v) < (y.deg, y.v)""")
register("greedy_mis_id", lambda spark, d: mis(spark, d, "part_chain", mode="rounds"), f"WITH RECURSIVE {mis_sql('part_chain')} SELECT v FROM mis")
register("greedy_mis_forward", lambda spark, d: mis(spark, d, "part_chain", mode="forward"), f"WITH RECURSIVE {mis_sql('part_chain')} SELECT v FROM mis")
for _n, _run in {
    "id": lambda g: I.greedy_mis(g, mode="forward"),
    "hash": lambda g: I.greedy_mis(g, tie="hash", mode="rounds"),
    "luby": lambda g: I.luby_mis(g),
}.items():
    register(f"mis_violations_{_n}", lambda spark, d, run=_run: I.mis_violations(graph(spark, d, "page_links"), run(graph(spark, d, "page_links"))), "SELECT 0::BIGINT AS adjacent, 0::BIGINT AS not_covered")
register("mis_violations_cap", lambda spark, d: I.mis_violations(graph(spark, d, "trade_net"), I.greedy_mis(graph(spark, d, "trade_net"), tie="hash", fill_cap=100)).select("adjacent"), "SELECT 0::BIGINT AS adjacent")
register("greedy_bound", lambda spark, d: I.greedy_bound(graph(spark, d, "part_chain")), f"WITH {edges_sql('part_chain')}, {DEG} SELECT max(deg) AS d_max, round((max(deg) + 1) / 3, 6) AS factor FROM degs")

# Contraction of the greedy set.


def contract_sql(view: str) -> str:
    return f"""{mis_sql(view)}, upr AS (SELECT * FROM e WHERE src IN (SELECT v FROM mis)), downr AS (SELECT * FROM e WHERE dst IN (SELECT v FROM mis)),
stay AS (SELECT * FROM e WHERE src NOT IN (SELECT v FROM mis) AND dst NOT IN (SELECT v FROM mis)),
cut AS (SELECT x.src, y.dst, x.mask | y.mask AS mask FROM downr x JOIN upr y ON x.dst = y.src WHERE x.src <> y.dst),
allm AS (SELECT src, dst, list_distinct(list(mask)) AS l FROM (SELECT * FROM stay UNION ALL SELECT * FROM cut) GROUP BY src, dst),
done AS (SELECT src, dst, {_min_sql('l')} AS phi FROM allm)"""


CONTRACT = contract_sql("part_chain")


def contracted(spark, d, view="part_chain"):
    return kept(spark, ("contracted", d, view), lambda: C.contract(graph(spark, d, view), mis(spark, d, view, mode="forward")))


register("contract_set", lambda spark, d: contracted(spark, d).graph.edges, f"WITH RECURSIVE {CONTRACT} SELECT * FROM done")
register("contract_up", lambda spark, d: contracted(spark, d).up, f"WITH RECURSIVE {CONTRACT} SELECT src, dst, list_sort(list(mask)) AS phi FROM upr GROUP BY src, dst")
register("contract_down", lambda spark, d: contracted(spark, d).down, f"WITH RECURSIVE {CONTRACT} SELECT src, dst, list_sort(list(mask)) AS phi FROM downr GROUP BY src, dst")
register("contract_touched", lambda spark, d: contracted(spark, d).touched, f"WITH RECURSIVE {CONTRACT}, was AS (SELECT src, dst, list_sort(list(mask)) AS old FROM stay GROUP BY src, dst) SELECT done.src, done.dst FROM done LEFT JOIN was USING (src, dst) WHERE phi IS DISTINCT FROM old")
register("contract_incident", lambda spark, d: C.incident(graph(spark, d, "part_chain"), mis(spark, d, "part_chain", mode="forward")), f"WITH RECURSIVE {CONTRACT} SELECT src, dst, list_sort(list(mask)) AS phi FROM (SELECT * FROM upr UNION ALL SELECT * FROM downr) GROUP BY src, dst")
register("fill_estimate", lambda spark, d: C.fill_estimate(graph(spark, d, "part_chain"), mis(spark, d, "part_chain", mode="forward")), f"WITH RECURSIVE {CONTRACT} SELECT sum(d_in * d_out)::BIGINT AS fill FROM degs WHERE v IN (SELECT v FROM mis)")
P12 = "SELECT src::BIGINT AS src, dst::BIGINT AS dst, phi::BIGINT[] AS phi FROM (VALUES {}) x(src, dst, phi)"
AFTER_12 = [(1, 5, [2]), (4, 1, [2]), (5, 4, [2]), (6, 1, [2]), (6, 4, [2]), (6, 5, [2]), (6, 7, [1]), (7, 11, [1]), (10, 7, [1]), (11, 10, [6])]
rows_sql = lambda rows: P12.format(", ".join(f"({a}, {b}, {c})" for a, b, c in rows))
register("contract_each", lambda spark, d: C.contract_each(graph(spark, d, "paper12"), I.greedy_mis(graph(spark, d, "paper12"))).edges, rows_sql(AFTER_12))
register("contract_one", lambda spark, d: C.contract_one(graph(spark, d, "part_chain"), _busiest(spark, d)).edges, f"""WITH {edges_sql('part_chain')}, {DEG}, b AS (SELECT v FROM degs ORDER BY d_in * d_out DESC, v LIMIT 1),
 rest AS (SELECT * FROM e WHERE src NOT IN (FROM b) AND dst NOT IN (FROM b) UNION ALL SELECT x.src, y.dst, x.mask | y.mask FROM e x JOIN e y ON x.dst = y.src AND x.dst IN (FROM b) AND x.src <> y.dst),
 l AS (SELECT src, dst, list_distinct(list(mask)) AS l FROM rest GROUP BY ALL) SELECT src, dst, {_min_sql('l')} AS phi FROM l""")


def _busiest(spark, d):
    return G.degrees(graph(spark, d, "part_chain")).orderBy(F.desc(F.col("d_in") * F.col("d_out")), "v").first()["v"]


# Pruning, on the graph after one contraction of page_links, which has many dominated edges, and its twin.


def thin(spark, d) -> G.LabelGraph:
    return kept(spark, ("thin", d), lambda: contracted(spark, d, "page_links").graph.settled("thin"))


TRI = f"""{contract_sql('page_links')}, cov AS (SELECT t.src AS u, t.dst AS v, x.dst AS w FROM done t JOIN done x ON x.src = t.src JOIN done y ON y.src = x.dst AND y.dst = t.dst
 WHERE len(list_filter(t.phi, lambda b: len(list_filter(flatten(list_transform(x.phi, lambda p: list_transform(y.phi, lambda q: p | q))), lambda a: (a & ~b) = 0)) = 0)) = 0)"""
register("detours", lambda spark, d: P.detours(thin(spark, d)), f"WITH RECURSIVE {TRI} SELECT u, v, w FROM cov")
register("prune_round_id", lambda spark, d: P.prune(thin(spark, d), "id", rounds=1)[1].select("src", "dst"), f"""WITH RECURSIVE {TRI}, cand AS (SELECT DISTINCT u, v FROM cov)
 SELECT DISTINCT c.u AS src, c.v AS dst FROM cov c LEFT JOIN cand f ON f.u = c.u AND f.v = c.w LEFT JOIN cand g ON g.u = c.w AND g.v = c.v
 WHERE (f.u IS NULL OR (f.u, f.v) > (c.u, c.v)) AND (g.u IS NULL OR (g.u, g.v) > (c.u, c.v))""")
register("prune_one", lambda spark, d: P.prune_one(C.contract(graph(spark, d, "paper12"), I.greedy_mis(graph(spark, d, "paper12"))).graph.settled("p"), 6, 4).edges, rows_sql([r for r in AFTER_12 if r[:2] != (6, 4)]))
register("prune_each", lambda spark, d: P.prune_each(C.contract(graph(spark, d, "paper12"), I.greedy_mis(graph(spark, d, "paper12"))).graph.settled("p")).edges, rows_sql([r for r in AFTER_12 if r[:2] not in ((6, 1), (6, 4))]))


def prune_reach(spark, d, how):
    """Answers of mixed queries on the pruned page graph: those of the graph itself."""
    g = graph(spark, d, "page_links")
    if how == "batched":
        small = P.prune_batched(g, 24 * g.edges.count())[0]
    elif how == "touched":
        first = P.prune(g, "hash", rounds=1)[0].settled("once")
        small = P.prune(first, "hash", touched=first.edges.select("src", "dst"))[0]
    else:
        small = P.prune(g, order="id" if how == "id" else "hash", detour="pooled" if how == "pooled" else "single")[0]
    return B.memory_bfs(small.settled("pruned"), queries(spark, d, "page_links"))


for _how in ("id", "hash", "batched", "touched", "pooled"):
    register(f"prune_reach_{_how}", partial(prune_reach, how=_how), reach_sql("page_links"))
register("prune_residue", lambda spark, d: P.prune_residue(thin(spark, d)).select((F.col("dominated") > 0).alias("before")).crossJoin(P.prune_residue(P.prune(thin(spark, d))[0].settled("pruned"))), "SELECT true AS before, 0::BIGINT AS dominated")
register("detours_touched", lambda spark, d: P.detours(thin(spark, d), touched=thin(spark, d).edges.filter("(src + dst) % 5 = 0").select("src", "dst")),
         f"WITH RECURSIVE {TRI} SELECT u, v, w FROM cov WHERE (u + v) % 5 = 0 OR (u + w) % 5 = 0 OR (w + v) % 5 = 0")


def _forms_agree(spark, d):
    """Edges that one form of the pruning rounds deletes in a round and the other doesn't."""
    forms = [P.prune(thin(spark, d), mode=m)[1].select("src", "dst", "round") for m in ("auto", "rounds")]
    odd = forms[0].exceptAll(forms[1]).union(forms[1].exceptAll(forms[0]))
    return odd.agg(F.count("*").alias("differ")).crossJoin(forms[0].agg((F.count("*") > 0).alias("some")))


register("prune_forms_agree", _forms_agree, "SELECT 0::BIGINT AS differ, true AS some")
register("ego_estimate", lambda spark, d: P.ego_estimate(graph(spark, d, "part_chain"), graph(spark, d, "part_chain").vertices.filter("v % 50 = 0")), f"WITH {edges_sql('part_chain')}, {DEG} SELECT count(*) FILTER (v % 50 = 0)::BIGINT AS seeds, round(avg(deg) * count(*) FILTER (v % 50 = 0) / 2, 6) AS edges FROM degs")

register("prune_batches", lambda spark, d: _batches(spark, d))


def _batches(spark, d):
    """Seed batches and deletions of the sequential form."""
    g = graph(spark, d, "page_links")
    _, batches, gone = P.prune_batched(g, 24 * g.edges.count())
    return gone.agg(F.lit(batches).alias("batches"), F.count("*").alias("deleted"))


def _reduced(spark, d):
    """Any reduction until the graph fits: contraction alone, to under half the vertices."""
    g = graph(spark, d, "page_links")
    half = g.vertices.count() // 2
    small = hierarchy.reduce_until(g, lambda x: C.contract(x, I.greedy_mis(x, tie="hash")).graph, lambda x: x.vertices.count() <= half)
    return small.vertices.agg((F.count("*") <= half).alias("fits"))


register("reduce_until", _reduced, "SELECT true AS fits")

# Index.

register("index_layer0", lambda spark, d: index(spark, d, "part_chain", tie="id", fill_cap=None).layers.filter("layer = 0").select("v"), f"WITH RECURSIVE {mis_sql('part_chain')} SELECT v FROM mis")
register("layer_partition_check", lambda spark, d: index(spark, d, "page_links").layers.groupBy("v").count().agg(F.count("*").alias("vertices"), F.sum(F.when(F.col("count") > 1, 1).otherwise(0)).cast("bigint").alias("twice")), f"WITH {edges_sql('page_links')}, {ENDS} SELECT count(*)::BIGINT AS vertices, 0::BIGINT AS twice FROM verts")
for _v in ("part_chain", "page_links", "doc_kin"):
    register(f"file_order_violations_{_v}", lambda spark, d, v=_v: hierarchy.file_order_violations(index(spark, d, v)), "SELECT 0::BIGINT AS up_rows, 0::BIGINT AS down_rows, 0::BIGINT AS twice")
register("preservation_violations", lambda spark, d: hierarchy.preservation_violations(graph(spark, d, "dialog_flow"), index(spark, d, "dialog_flow", core_budget_bytes=0).core), "SELECT 0::BIGINT AS violations")
register("size_trace_layer1", lambda spark, d: index(spark, d, "part_chain", tie="id", fill_cap=None, prune_scope="none").trace.filter("layer = 1").select("n", "m", "masks"), f"WITH RECURSIVE {CONTRACT} SELECT (SELECT count(*) FROM verts WHERE v NOT IN (SELECT v FROM mis))::BIGINT AS n, count(*)::BIGINT AS m, sum(len(phi))::BIGINT AS masks FROM done")


def graph_at_reach(spark, d):
    h = index(spark, d, "page_links")
    return B.memory_bfs(h.graph_at(0), queries(spark, d, "page_links"))


register("graph_at_reach", graph_at_reach, reach_sql("page_links"))
for _v in ("page_links", "part_chain", "doc_kin", "event_flow", "dialog_flow"):
    register(f"index_fits_{_v}", lambda spark, d, v=_v: _budgets(spark, d, v), "SELECT * FROM (VALUES (2, true, true), (4, true, true), (8, true, true), (16, true, true)) x(part, told, no_larger)")
    register(f"index_budgets_{_v}", lambda spark, d, v=_v: _budget_rows(spark, d, v))


def _budget_rows(spark, d, v):
    """Layers, core and file bytes, outcome and blocks of the sweep for cores of 1/2 to 1/16 of the graph's bytes."""
    rows = [(p, h.k, graph_size(spark, d, v) // p, h.trace_rows[-1]["bytes"], h.size_bytes(), h.stopped, cost.sweep_blocks(h)) for p in (2, 4, 8, 16) for h in [budget_index(spark, d, v, p)]]
    return spark.createDataFrame(rows, "part int, layers int, budget bigint, core_bytes bigint, file_bytes bigint, stopped string, blocks bigint")


def _budgets(spark, d, v):
    """A core is within its budget or the index says that it stalled; a smaller budget gives no larger core."""
    hs = {p: budget_index(spark, d, v, p) for p in (2, 4, 8, 16)}
    size = {p: h.trace_rows[-1]["bytes"] for p, h in hs.items()}
    rows = [(p, (size[p] <= graph_size(spark, d, v) // p) == hs[p].fits and hs[p].stopped in ("fits", "stalled"), p == 2 or size[p] <= size[p // 2]) for p in hs]
    return spark.createDataFrame(rows, "part int, told boolean, no_larger boolean")


for _v in ("page_links", "part_chain", "doc_kin"):
    register(f"index_size_{_v}", lambda spark, d, v=_v: spark.createDataFrame([(index(spark, d, v).k, index(spark, d, v).size_bytes(), cost.sweep_blocks(index(spark, d, v)))], "layers int, bytes bigint, blocks bigint"))
register("index_reference_sets", lambda spark, d: _reference(spark, d), "SELECT * FROM (VALUES (0, 0::BIGINT), (0, 2), (0, 3), (0, 8), (0, 9), (1, 1), (1, 6), (1, 10)) x(layer, v)")


def _reference(spark, d):
    sets, _ = hierarchy.build_reference(graph(spark, d, "paper12"), 4)
    out = sets[0].select(F.lit(0).alias("layer"), "v")
    for i, s in enumerate(sets[1:], 1):
        out = out.union(s.select(F.lit(i), "v"))
    return out


# Sweep.

for _v in ("part_chain", "page_links", "event_flow", "trade_net", "dialog_flow", "vector_knn", "doc_kin", "part_chain4", "part_chain1"):
    register(f"reach_batch_{_v}", lambda spark, d, v=_v: sweep.reach_batch(index(spark, d, v), queries(spark, d, v)), reach_sql(_v))
register("reach_batch_event_kinds", lambda spark, d: sweep.reach_batch(index(spark, d, "event_kinds"), wide_queries(spark, d, "event_kinds")).drop("delta"), wide_reach_sql("event_kinds"))
register("bfs_external_wide", lambda spark, d: B.external_bfs(graph(spark, d, "event_kinds"), wide_queries(spark, d, "event_kinds", 10))[0].drop("delta"), wide_reach_sql("event_kinds", 10))
register("bfs_memory_wide", lambda spark, d: B.memory_bfs(graph(spark, d, "event_kinds"), wide_queries(spark, d, "event_kinds")).drop("delta"), wide_reach_sql("event_kinds"))
register("reach_single_pass", lambda spark, d: sweep.reach_batch(index(spark, d, "page_links"), queries(spark, d, "page_links"), "single_pass"), reach_sql("page_links"))
register("reach_cones", lambda spark, d: sweep.reach_batch(index(spark, d, "page_links"), queries(spark, d, "page_links"), "cones"), reach_sql("page_links"))
register("reach_layer_skip", lambda spark, d: sweep.reach_batch(index(spark, d, "page_links"), queries(spark, d, "page_links"), prune_layers=False), reach_sql("page_links"))
register("reach_prune_first", lambda spark, d: sweep.reach_batch(index(spark, d, "page_links", order="prune_first"), queries(spark, d, "page_links")), reach_sql("page_links"))
register("reach_set", lambda spark, d: sweep.reach_set(index(spark, d, "page_links"), queries(spark, d, "page_links")), reach_sql("page_links", select="SELECT DISTINCT qid, v FROM r"))
register("reached_count", lambda spark, d: sweep.reach_set(index(spark, d, "page_links"), queries(spark, d, "page_links")).groupBy("qid").agg(F.count("*").alias("vertices")), reach_sql("page_links", select="SELECT qid, count(DISTINCT v)::BIGINT AS vertices FROM r GROUP BY qid"))
register("reach_plain", lambda spark, d: sweep.reach_batch(index(spark, d, "page_links"), queries(spark, d, "page_links", 40, 7)), reach_sql("page_links", 40, 7))
register("reach_core", lambda spark, d: sweep.core_reach(graph(spark, d, "page_links"), queries(spark, d, "page_links").select("qid", F.col("s").alias("v"), "delta")), reach_sql("page_links", select="SELECT DISTINCT qid, v, delta FROM r"))
register("reach_core_spread", lambda spark, d: sweep.spread(queries(spark, d, "page_links", 10).select("qid", F.col("s").alias("v"), "delta"), graph(spark, d, "page_links").edges), reach_sql("page_links", 10, select="SELECT DISTINCT qid, v, delta FROM r"))


def reach_single(spark, d):
    h = index(spark, d, "paper12", core_budget_bytes=0, tie="id")
    got = [(s, t, m, sweep.reach(h, s, t, m)) for s, t, m in [(9, 8, 3), (0, 5, 3), (6, 9, 1), (3, 3, 0)]]
    return spark.createDataFrame(got, "s bigint, t bigint, delta bigint, reachable boolean")


register("reach_single", reach_single, "SELECT * FROM (VALUES (9::BIGINT, 8::BIGINT, 3::BIGINT, true), (0, 5, 3, true), (6, 9, 1, false), (3, 3, 0, true)) x(s, t, delta, reachable)")


def reach_expr(spark, d):
    h, c = index(spark, d, "family", core_budget_bytes=0), codes(spark, d, "family")
    got = [(x, t, sweep.reach_expr(h, c, 1, t, x)) for x in ("(child|spouse)*", "(alumni|location|leader)*") for t in (2, 5)]
    return spark.createDataFrame(got, "expression string, t bigint, reachable boolean")


register("reach_expr", reach_expr, "SELECT * FROM (VALUES ('(child|spouse)*', 2::BIGINT, true), ('(child|spouse)*', 5, false), ('(alumni|location|leader)*', 2, false), ('(alumni|location|leader)*', 5, true)) x(expression, t, reachable)")
CLOSE = """walk(s, t, mask) AS (SELECT src, dst, mask FROM e UNION SELECT w.s, e.dst, w.mask | e.mask FROM walk w JOIN e ON e.src = w.t),
 pairs AS (SELECT s, t, list_distinct(list(mask)) AS l FROM walk WHERE s <> t GROUP BY s, t)"""
register("closure_pairs", lambda spark, d: hierarchy.closure(graph(spark, d, "nation_trade")), f"WITH RECURSIVE {edges_sql('nation_trade')}, {CLOSE} SELECT s, t, {_min_sql('l')} AS phi FROM pairs")
register("frontier", lambda spark, d: sweep.frontier(graph(spark, d, "nation_trade"), graph(spark, d, "nation_trade").edges.agg(F.min("src")).first()[0]), f"WITH RECURSIVE {edges_sql('nation_trade')}, {CLOSE} SELECT t, {_min_sql('l')} AS phi FROM pairs WHERE s = (SELECT min(src) FROM e)")

# Baselines.

register("bfs_external", lambda spark, d: B.external_bfs(graph(spark, d, "page_links"), queries(spark, d, "page_links"))[0], reach_sql("page_links"))
register("bfs_semi_external", lambda spark, d: B.semi_external_bfs(graph(spark, d, "page_links"), queries(spark, d, "page_links"))[0], reach_sql("page_links"))
register("bfs_memory_part_chain1", lambda spark, d: B.memory_bfs(graph(spark, d, "part_chain1"), queries(spark, d, "part_chain1")), reach_sql("part_chain1"))
register("outcome_over_time", lambda spark, d: spark.createDataFrame([(B.external_bfs(graph(spark, d, "page_links"), queries(spark, d, "page_links"), time_limit=0)[1].status, B.semi_external_bfs(graph(spark, d, "page_links"), queries(spark, d, "page_links"), time_limit=0)[1].status)], "external string, semi_external string"), "SELECT 'over_time' AS external, 'over_time' AS semi_external")
register("bfs_memory", lambda spark, d: B.memory_bfs(graph(spark, d, "part_chain"), queries(spark, d, "part_chain")), reach_sql("part_chain"))
register("two_hop_query", lambda spark, d: B.two_hop(graph(spark, d, "doc_kin"), queries(spark, d, "doc_kin"))[0], reach_sql("doc_kin"))
register("two_hop_out_of_memory", lambda spark, d: spark.createDataFrame([(_outcome(lambda: B.HubLabels.build(graph(spark, d, "part_chain"), 1000)),)], "status string"), "SELECT 'over_memory' AS status")
register("recursive_reach", lambda spark, d: B.sql_bfs(graph(spark, d, "dialog_flow"), queries(spark, d, "dialog_flow"), 10), reach_sql("dialog_flow", select="SELECT DISTINCT qid, v FROM r"))


def _outcome(run) -> str:
    try:
        run()
    except B.OutOfBudget:
        return "over_memory"
    return "ok"


def methods_agree(spark, d):
    g, q = graph(spark, d, "page_links"), queries(spark, d, "page_links")
    truth = settle(B.memory_bfs(g, q), "truth")
    runs = {"sweep": sweep.reach_batch(index(spark, d, "page_links"), q), "external": B.external_bfs(g, q)[0], "semi_external": B.semi_external_bfs(g, q)[0]}
    out = None
    for name, a in runs.items():
        row = cost.disagreements(a, truth).select(F.lit(name).alias("method"), "disagreements")
        out = row if out is None else out.union(row)
    return out


register("methods_agree", methods_agree, "SELECT * FROM (VALUES ('sweep', 0::BIGINT), ('external', 0), ('semi_external', 0)) x(method, disagreements)")
register("disagreements", lambda spark, d: cost.disagreements(B.memory_bfs(graph(spark, d, "doc_kin"), queries(spark, d, "doc_kin")), sweep.reach_batch(index(spark, d, "doc_kin"), queries(spark, d, "doc_kin"))), "SELECT 0::BIGINT AS disagreements")

# Measures.

SIZES = [1, 8192, 8193, 10_000_000, 1_000_000_000]
register("scan_blocks", lambda spark, d: spark.createDataFrame([(s, cost.scan_blocks(s)) for s in SIZES], "bytes bigint, blocks bigint"), f"SELECT x AS bytes, ceil(x / 8192)::BIGINT AS blocks FROM (SELECT unnest({SIZES}::BIGINT[]) AS x)")
register("sort_blocks", lambda spark, d: spark.createDataFrame([(s, cost.sort_blocks(s, 1 << 20)) for s in SIZES], "bytes bigint, blocks bigint"), f"SELECT x AS bytes, (b * greatest(1, ceil(ln(b) / ln(128.0) - 1e-9)))::BIGINT AS blocks FROM (SELECT x, ceil(x / 8192) AS b FROM (SELECT unnest({SIZES}::BIGINT[]) AS x))")


def sweep_blocks(spark, d):
    h = index(spark, d, "part_chain", tie="id", fill_cap=None, prune_scope="none", max_layers=1)
    return spark.createDataFrame([(h.size_bytes(), cost.sweep_blocks(h))], "bytes bigint, blocks bigint")


UPDOWN = "upd AS (SELECT src, dst, list(mask) AS phi FROM upr GROUP BY ALL UNION ALL SELECT src, dst, list(mask) FROM downr GROUP BY ALL)"
register("sweep_blocks", sweep_blocks, f"WITH RECURSIVE {CONTRACT}, {UPDOWN} SELECT b AS bytes, ceil(b / 8192)::BIGINT AS blocks FROM (SELECT sum(16 + 8 * len(phi))::BIGINT AS b FROM upd)")


def build_blocks(spark, d):
    h = index(spark, d, "part_chain", tie="id", fill_cap=None, prune_scope="none", max_layers=1)
    return spark.createDataFrame([(cost.build_blocks(h, 1 << 20),)], "blocks bigint")


register("build_blocks", build_blocks, f"WITH {phi_sql('part_chain')} SELECT (b * greatest(1, ceil(ln(b) / ln(128.0) - 1e-9)) + b)::BIGINT AS blocks FROM (SELECT ceil(sum(16 + 8 * len(phi)) / 8192) AS b FROM m)")


IO_GROUPS = (2, 6, 10)


def io_by_distance(spark, d):
    """Positive queries by their distance within delta: the external search takes as many rounds, and its blocks rise; the
    sweep's are those of one pass at any distance."""
    v = "event_flow"
    g, h = graph(spark, d, v), index(spark, d, v)
    q = kept(spark, ("bounded", d, v), lambda: settle(W.by_distance(g, LABELS[v], groups=IO_GROUPS, count=100, bounded=True), "by-bounded-distance"))
    size, sweeps, rows, before = graph_size(spark, d, v), cost.sweep_blocks(h), [], 0
    for k in IO_GROUPS:
        answers, run = B.external_bfs(g, q.filter(F.col("distance") == k))
        blocks = cost.external_blocks(run.rounds, size, run.visited, 1 << 20)
        rows.append((k, answers.filter("NOT reachable").count(), run.rounds, blocks > before, blocks > sweeps))
        before = blocks
    return spark.createDataFrame(rows, "distance int, unanswered bigint, rounds int, external_rises boolean, sweep_is_less boolean")


register("io_by_distance", io_by_distance, "SELECT * FROM (VALUES (2, 0::BIGINT, 2, true, true), (6, 0, 6, true, true), (10, 0, 10, true, true)) x(distance, unanswered, rounds, external_rises, sweep_is_less)")

# Workloads.

GROUPS, WIDTHS = (2, 4, 6, 8, 10), (2, 4, 6, 8)


def _by_distance(spark, d, v):
    """Groups by distance: pairs whose distance a search finds different, and answers of the sweep that a search denies."""
    q = kept(spark, ("dist", d, v), lambda: settle(W.by_distance(graph(spark, d, v), LABELS[v], count=100), "by-distance"))
    far = B.hops(graph(spark, d, v), q.withColumn("delta", F.lit((1 << 62) - 1)))
    return _groups(spark, q, "distance", GROUPS, sweep.reach_batch(index(spark, d, v), q), B.memory_bfs(graph(spark, d, v), q), far.join(q.select("qid", "distance"), "qid").select("qid", (F.col("hops") != F.col("distance")).alias("bad")))


def _by_labels(spark, d, v):
    """Groups by size of delta: queries that aren't positive, and answers of the sweep that a search denies."""
    q = kept(spark, ("size", d, v), lambda: settle(W.by_labels(graph(spark, d, v), LABELS[v], count=100), "by-labels"))
    got = sweep.reach_batch(index(spark, d, v), q)
    return _groups(spark, q, "size", WIDTHS, got, B.memory_bfs(graph(spark, d, v), q), got.select("qid", (~F.col("reachable")).alias("bad")))


def _groups(spark, q, by, groups, got, truth, bad):
    wrong = got.select("qid", F.col("reachable").alias("x")).join(truth.select("qid", F.col("reachable").alias("y")), "qid").select("qid", (F.col("x") != F.col("y")).alias("wrong"))
    n = lambda c: F.coalesce(F.sum(F.col(c).cast("int")), F.lit(0)).cast("bigint").alias(c)
    counted = q.select("qid", by).join(wrong, "qid").join(bad, "qid").groupBy(by).agg(n("bad"), n("wrong"))
    return spark.createDataFrame([(g,) for g in groups], f"{by} int").join(counted, by, "left").select(by, "bad", "wrong")


_none = lambda by, groups: "SELECT * FROM (VALUES " + ", ".join(f"({g}, 0::BIGINT, 0::BIGINT)" for g in groups) + f") x({by}, bad, wrong)"
for _v in ("part_chain", "event_flow", "doc_kin", "vector_knn"):
    register(f"exp1_{_v}", lambda spark, d, v=_v: _by_distance(spark, d, v), _none("distance", GROUPS))
for _v in ("part_chain", "event_flow", "doc_kin"):
    register(f"exp2_{_v}", lambda spark, d, v=_v: _by_labels(spark, d, v), _none("size", WIDTHS))


for _v in ("page_links", "part_chain", "doc_kin", "event_flow"):
    for _part in (16, 8, 4, 2):
        register(f"exp3_{_v}_{_part}", lambda spark, d, v=_v, p=_part: sweep.reach_batch(budget_index(spark, d, v, p), queries(spark, d, v, 100)), reach_sql(_v, 100))
    register(f"exp4_trace_{_v}", lambda spark, d, v=_v: full_index(spark, d, v).at_layers(ROUNDS).trace.select("layer", "n", "m", "masks", "bytes", "mis", "fill", "pruned"))
    register(f"exp4_falls_{_v}", lambda spark, d, v=_v: _falls(spark, full_index(spark, d, v).at_layers(ROUNDS)), "SELECT true AS set_leaves, true AS first_falls_most")


def _falls(spark, h):
    """Each round leaves its set's vertices out, and the first round takes most of them away."""
    n = [r["n"] for r in h.trace_rows]
    lost = [a - b for a, b in zip(n, n[1:], strict=False)]
    return spark.createDataFrame([(lost == [r["mis"] for r in h.trace_rows[:-1]], lost[0] == max(lost))], "set_leaves boolean, first_falls_most boolean")


register("exp5_case", lambda spark, d: sweep.reach_batch(index(spark, d, "family", core_budget_bytes=0), _case(spark, d)).select("qid", "reachable"), "SELECT * FROM (VALUES (0::BIGINT, true), (1, false), (2, true)) x(qid, reachable)")


def _case(spark, d):
    """Relatives by child and spouse: a true one, a stranger, and the stranger once labels are left open."""
    kin, every = sweep.expression_mask("(child|spouse)*", codes(spark, d, "family")), 31
    return spark.createDataFrame([(0, 1, 2, kin), (1, 1, 5, kin), (2, 1, 5, every)], "qid bigint, s bigint, t bigint, delta bigint")


register("exp5_trade_case", lambda spark, d: _trade(spark, d), reach_sql("trade_net", select="SELECT * FROM (SELECT q.qid, q.s, q.t, q.delta, EXISTS (SELECT 1 FROM r WHERE r.qid = q.qid AND r.v = q.t) AS reachable FROM q)").replace(
    "r AS (SELECT qid, s AS v", "q0 AS (SELECT * FROM q), r AS (SELECT qid, s AS v").replace("q AS (SELECT x AS qid", "qm AS (SELECT x AS qid").replace("q0 AS (SELECT * FROM q)", "q AS (SELECT qid, s, t, 194::BIGINT AS delta FROM qm UNION ALL SELECT qid + 1000, s, t, 255 FROM qm)"))


def _trade(spark, d):
    """Customers linked through orders and suppliers against all links."""
    c = {r["label"]: 1 << r["bit"] for r in codes(spark, d, "trade_net").collect()}
    q = queries(spark, d, "trade_net")
    kin = c["placed"] | c["first_shipper"] | c["returned_to"]
    both = q.select("qid", "s", "t", F.lit(kin).cast("bigint").alias("delta")).union(q.select(F.col("qid") + 1000, "s", "t", F.lit(255).cast("bigint")))
    return sweep.reach_batch(index(spark, d, "trade_net"), both)


for _name, _opt in {"none": {"prune_scope": "none"}, "all": {"prune_scope": "all"}, "tie_id": {"tie": "id"}, "pooled": {"detour": "pooled"}}.items():
    register(f"ablation_answers_{_name}", lambda spark, d, o=_opt: sweep.reach_batch(index(spark, d, "page_links", **o), queries(spark, d, "page_links")), reach_sql("page_links"))
assert set(VIEWS) >= set(LABELS)
