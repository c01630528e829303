"""What the query groups share: cached graphs and indexes of a session, and the SQL of a view's merged edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.masks import WORD, wide_of
from ..operators.graph import LabelGraph, label_codes
from ..plans.hierarchy import Hierarchy, Options, build_index, graph_bytes
from ..plans.workloads import mixed_queries, queries_sql
from ..sources.views import VIEW_SQL, VIEW_WITH, VIEWS
from ..storage import release, settle

#: Labels of each view at the test scales.
LABELS = {"part_chain": 8, "part_chain1": 8, "part_chain4": 8, "part_chain32": 8, "event_flow": 8, "trade_net": 8, "page_links": 7, "dialog_flow": 3, "doc_kin": 8, "vector_knn": 10, "paper12": 3, "family": 5}
_kept: dict = {}


def _key(spark: SparkSession, *rest) -> tuple:
    return (spark.sparkContext.applicationId, *rest)


def kept(spark: SparkSession, key: tuple, make):
    """One table or index for all queries of a session that need it."""
    at = _key(spark, *key)
    if at not in _kept:
        _kept[at] = make()
    return _kept[at]


def codes(spark: SparkSession, d: str, view: str) -> DataFrame:
    return kept(spark, ("codes", d, view), lambda: settle(label_codes(VIEWS[view](spark, d)), "codes"))


def graph(spark: SparkSession, d: str, view: str) -> LabelGraph:
    """The graph of a view, whose rows are worked out once for its labels, vertices and edges."""
    def make() -> LabelGraph:
        raw = settle(VIEWS[view](spark, d), "raw")
        g = LabelGraph.from_raw(raw, kept(spark, ("codes", d, view), lambda: settle(label_codes(raw), "codes"))).settled(view)
        release(raw)
        return g

    return kept(spark, ("graph", d, view), make)


#: The smallest budget that the experiments give an index, as a part of the graph's bytes, and the rounds they show.
LEAST_PART, ROUNDS = 16, 7


def graph_size(spark: SparkSession, d: str, view: str) -> int:
    return kept(spark, ("bytes", d, view), lambda: graph_bytes(graph(spark, d, view))[3])


def full_index(spark: SparkSession, d: str, view: str) -> Hierarchy:
    """The index that goes on until the smallest budget fits or the graph stalls."""
    return kept(spark, ("full", d, view), lambda: build_index(graph(spark, d, view), graph_size(spark, d, view) // LEAST_PART))


def index(spark: SparkSession, d: str, view: str, part: int = 2, **options) -> Hierarchy:
    """The index for a core of one in ``part`` of the graph's bytes."""
    def make() -> Hierarchy:
        return build_index(graph(spark, d, view), options=Options(**({"core_budget_bytes": graph_size(spark, d, view) // part} | options)))

    return kept(spark, ("index", d, view, part, *sorted(options.items())), make)


def budget_index(spark: SparkSession, d: str, view: str, part: int) -> Hierarchy:
    """The same out of the full index, which holds it."""
    return full_index(spark, d, view).at_budget(graph_size(spark, d, view) // part)


def queries(spark: SparkSession, d: str, view: str, count: int = 40, width: int = 4) -> DataFrame:
    return kept(spark, ("queries", d, view, count, width), lambda: settle(mixed_queries(graph(spark, d, view), count, LABELS[view], width), "queries"))


def edges_sql(view: str) -> str:
    """Subqueries raw, codes and e(src, dst, mask): one row for each edge and label, loops dropped."""
    return f"""{VIEW_WITH.get(view, '')}raw AS ({VIEW_SQL[view]}),
codes AS (SELECT label, (row_number() OVER (ORDER BY label) - 1)::INT AS bit FROM (SELECT DISTINCT label FROM raw)),
e AS (SELECT DISTINCT src::BIGINT AS src, dst::BIGINT AS dst, 1::BIGINT << bit AS mask FROM raw JOIN codes USING (label) WHERE src <> dst)"""


def phi_sql(view: str) -> str:
    """The same, and m(src, dst, phi): merged edges."""
    return edges_sql(view) + ", m AS (SELECT src, dst, list_sort(list(mask)) AS phi FROM e GROUP BY src, dst)"


def wide_queries(spark: SparkSession, d: str, view: str, count: int = 40) -> DataFrame:
    """(qid, s, t, delta) on a view of many labels: delta has seven of eight labels, other ones for every query."""
    def make() -> DataFrame:
        labels, ends = codes(spark, d, view).count(), mixed_queries(graph(spark, d, view), count, 8)
        allowed = F.filter(F.sequence(F.lit(0), F.lit(labels - 1)), lambda b: b % 8 != F.col("qid") % 8)
        return settle(ends.select("qid", "s", "t", wide_of(allowed, -(-labels // WORD)).alias("delta")), "queries")

    return kept(spark, ("wide_queries", d, view, count), make)


def wide_edges_sql(view: str) -> str:
    """Subqueries raw, codes and e(src, dst, bit) of a view of many labels."""
    return f"""{VIEW_WITH.get(view, '')}raw AS ({VIEW_SQL[view]}), codes AS (SELECT label, row_number() OVER (ORDER BY label) - 1 AS bit FROM (SELECT DISTINCT label FROM raw)),
e AS (SELECT DISTINCT src::BIGINT AS src, dst::BIGINT AS dst, bit FROM raw JOIN codes USING (label) WHERE src <> dst)"""


def wide_reach_sql(view: str, count: int = 40) -> str:
    """Answers of wide_queries by recursive search."""
    return f"""WITH RECURSIVE {wide_edges_sql(view)}, {queries_sql(count, 8)},
r AS (SELECT qid, s AS v FROM q UNION SELECT r.qid, e.dst FROM r JOIN e ON e.src = r.v AND e.bit % 8 <> r.qid % 8)
SELECT q.qid, q.s, q.t, EXISTS (SELECT 1 FROM r WHERE r.qid = q.qid AND r.v = q.t) OR q.s = q.t AS reachable FROM q"""


def reach_sql(view: str, count: int = 40, width: int = 4, select: str = "SELECT q.qid, q.s, q.t, q.delta, EXISTS (SELECT 1 FROM r WHERE r.qid = q.qid AND r.v = q.t) AS reachable FROM q") -> str:
    """Answers of mixed queries by recursive search."""
    return f"""WITH RECURSIVE {edges_sql(view)}, {queries_sql(count, LABELS[view], width)},
r AS (SELECT qid, s AS v, delta FROM q UNION SELECT r.qid, e.dst, r.delta FROM r JOIN e ON e.src = r.v AND (e.mask & ~r.delta) = 0)
{select}"""
