"""Graph views over the given tables: each gives raw edges (src, dst, label). Every view has a DuckDB twin in VIEW_SQL."""

from __future__ import annotations

from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..storage import settle
from .tables import load

#: Bytes of benchmark texts that a join may broadcast.
ITEM_BYTES = 256 << 20
HOST, TOPIC, QUOTE = 1_000_000_000, 2_000_000_000, 1_000_000_000
#: Offsets of typed entities in trade_net.
ORDER, PART, SUPPLIER, NATION, REGION = (10_000_000 * k for k in range(1, 6))

# The worked example's edges.
PAPER12 = [(0, 1, "a"), (1, 2, "b"), (1, 5, "b"), (2, 5, "b"), (3, 1, "b"), (4, 3, "b"), (4, 1, "b"), (5, 4, "b"), (6, 1, "b"), (6, 4, "b"), (6, 5, "b"), (6, 7, "a"), (6, 8, "a"), (7, 8, "a"), (7, 11, "a"), (9, 10, "b"), (10, 7, "a"), (11, 9, "c")]
# Invented people: 1 and 2 are relatives through 3; 1 and 5 only share a place through 4.
FAMILY = [(1, 3, "child"), (3, 2, "spouse"), (1, 4, "alumni"), (4, 6, "location"), (6, 5, "leader")]


def constant(spark: SparkSession, rows: list[tuple[int, int, str]]) -> DataFrame:
    return spark.createDataFrame(rows, "src bigint, dst bigint, label string")


def paper12(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    return constant(spark, PAPER12)


def family(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    return constant(spark, FAMILY)


def part_chain(spark: SparkSession, sf_dir: str, mod: int = 16) -> DataFrame:
    """Part to next part of an order; synthetic labels by integer mixing."""
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    lines = load(spark, sf_dir, "lineitem").filter(F.col("l_orderkey") % mod == 0)
    mix = 31 * F.col("l_partkey") + 17 * F.col("l_suppkey") + F.col("l_linenumber")
    return lines.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst"), F.concat(F.lit("h"), (mix % 8).cast("string")).alias("label")).filter("dst IS NOT NULL AND src <> dst")


def event_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event to next event of the same user, and of the same key."""
    events = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"))
    following = lambda c: F.lead("event_id").over(Window.partitionBy(c).orderBy("ts", "event_id"))
    user = events.select(F.col("event_id").alias("src"), following("user_id").alias("dst"), F.col("event_type").alias("label"))
    key = events.select("event_id", following("k"), F.concat(F.lit("k"), (F.col("event_id") % 3).cast("string")))
    return user.union(key).filter("dst IS NOT NULL")


def event_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event to next event of the same user, labelled by type and key, and of the same key, labelled by type: some 500
    labels, beyond what one word of a mask holds."""
    events = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    following = lambda c: F.lead("event_id").over(Window.partitionBy(c).orderBy("ts", "event_id"))
    user = events.select(F.col("event_id").alias("src"), following("user_id").alias("dst"), F.concat("event_type", F.lit("_"), F.coalesce("k", F.lit("none"))).alias("label"))
    return user.union(events.select("event_id", following("k"), "event_type")).filter("dst IS NOT NULL")


def trade_net(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Typed entities of the trade tables under eight natural relations."""
    t = lambda name: load(spark, sf_dir, name)
    line = t("lineitem").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    first = line.filter("l_linenumber = 1")
    edge = lambda df, src, dst, label: df.select(src.cast("bigint").alias("src"), dst.cast("bigint").alias("dst"), F.lit(label).alias("label"))
    c = F.col
    parts = [
        edge(t("orders"), c("o_custkey"), c("o_orderkey") + ORDER, "placed"),
        edge(line, c("l_orderkey") + ORDER, c("l_partkey") + PART, "contains"),
        edge(first, c("l_orderkey") + ORDER, c("l_suppkey") + SUPPLIER, "first_shipper"),
        edge(t("lineitem").filter("l_linestatus = 'O' AND l_linenumber = 1"), c("l_partkey") + PART, c("l_suppkey") + SUPPLIER, "open_supply"),
        edge(first.filter("l_returnflag = 'R'"), c("l_suppkey") + SUPPLIER, c("o_custkey"), "returned_to"),
        edge(t("customer"), c("c_custkey"), c("c_nationkey") + NATION, "located_in"),
        edge(t("supplier"), c("s_suppkey") + SUPPLIER, c("s_nationkey") + NATION, "located_in"),
        edge(t("nation"), c("n_nationkey") + NATION, c("n_regionkey") + REGION, "in_region"),
        edge(t("supplier"), c("s_nationkey") + NATION, c("s_suppkey") + SUPPLIER, "hosts"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.distinct()


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nation of a customer to nation of a supplier, labelled by the state of the lines that link them: a small graph with
    cycles."""
    t = lambda name: load(spark, sf_dir, name)
    line = t("lineitem").select("l_orderkey", "l_suppkey", F.concat("l_returnflag", "l_linestatus").alias("label"))
    rows = line.join(t("orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey")), "l_orderkey")
    rows = rows.join(t("customer").select("c_custkey", "c_nationkey"), "c_custkey").join(t("supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey")
    return rows.select(F.col("c_nationkey").cast("bigint").alias("src"), F.col("s_nationkey").cast("bigint").alias("dst"), "label").distinct()


def _numbered(df: DataFrame, col: str, offset: int, name: str) -> DataFrame:
    """Distinct texts with dense numbers in text order."""
    return df.select(col).distinct().select(col, (F.row_number().over(Window.orderBy(col)) + offset).cast("bigint").alias(name))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages, the tokens they link to, and their hosts."""
    p = load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)/", 1).alias("host"), F.regexp_extract("url", "://[^/]+/([a-z]+)/", 1).alias("lang"), F.expr("regexp_extract_all(html, 'href=\"/([^\"]+)\"', 1)").alias("hrefs"))
    links = p.select("page_id", "lang", F.explode("hrefs").alias("tok")).join(_numbered(p.select(F.explode("hrefs").alias("tok")), "tok", TOPIC, "tid"), "tok")
    hosted = p.select("page_id", "host").join(_numbered(p, "host", HOST, "hid"), "host")
    out = links.select(F.col("page_id").alias("src"), F.col("tid").alias("dst"), F.concat(F.lit("link_"), "lang").alias("label"))
    return out.union(hosted.select("page_id", "hid", F.lit("host"))).union(hosted.select("hid", "page_id", F.lit("serves"))).union(links.select("tid", "page_id", F.lit("topic"))).distinct()


def dialog_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn to next turn of a conversation, labelled by role."""
    node = F.col("conv_id") * 1000 + F.col("turn")
    rows = load(spark, sf_dir, "conversations").select(node.alias("src"), F.lead(node).over(Window.partitionBy("conv_id").orderBy("turn")).alias("dst"), F.col("role").alias("label"))
    return rows.filter("dst IS NOT NULL")


def doc_kin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents: next of the same source, exact copies as a star about the first, quoted benchmark items, next good document
    of the same thousand."""
    docs = load(spark, sf_dir, "documents")
    slim = docs.select("doc_id", "lang", "source")
    following = slim.select(F.col("doc_id").alias("src"), F.lead("doc_id").over(Window.partitionBy("source").orderBy("doc_id")).alias("dst"), F.col("lang").alias("label")).filter("dst IS NOT NULL")
    same = docs.filter("text IS NOT NULL").select("doc_id", F.sha2("text", 256).alias("x"))
    star = same.join(same.groupBy("x").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).filter("n > 1"), "x").filter("doc_id <> first")
    copies = star.select("first", "doc_id", F.lit("copy")).union(star.select("doc_id", "first", F.lit("copy")))
    # Benchmark items are a reference set, held by every task of the nested loop join; its size is checked.
    items = load(spark, sf_dir, "benchmark").select("item_id", "text")
    size = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    if size > ITEM_BYTES:
        raise ValueError(f"benchmark texts take {size} bytes; {ITEM_BYTES} may be broadcast")
    quoted = docs.select("doc_id", F.col("text").alias("body")).join(F.broadcast(items), F.contains("body", "text")).select("doc_id", (F.col("item_id") + QUOTE).alias("item"))
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    good = labels.filter("quality = 1 AND toxic = 0").select("doc_id", F.lead("doc_id").over(Window.partitionBy(F.floor(F.col("doc_id") / 1000)).orderBy("doc_id")).alias("next")).filter("next IS NOT NULL")
    out = following.union(copies).union(quoted.select("doc_id", "item", F.lit("quotes"))).union(quoted.select("item", "doc_id", F.lit("quoted_by"))).union(good.select("doc_id", "next", F.lit("clean")))
    return out.distinct()


#: Vectors of a block; products of two blocks are held at once, 32 MB.
KNN_BLOCK = 2048


def _sums(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Inner products of rows, summed from the first component to the last."""
    out = np.zeros(np.broadcast_shapes(x.shape[:-1], y.shape[:-1]))
    for i in range(x.shape[-1]):
        out = out + x[..., i] * y[..., i]
    return out


def _cosine(dot: np.ndarray, norms: np.ndarray) -> np.ndarray:
    """To six places, halves away from zero by their shortest decimal form, as Spark rounds."""
    raw = dot / norms
    out = np.round(raw, 6)
    for i in np.flatnonzero(np.abs(np.abs(raw * 1e6) % 1 - 0.5) < 1e-6):
        out[i] = float(Decimal(repr(float(raw[i]))).quantize(Decimal("0.000001"), ROUND_HALF_UP))
    return out


def _nearest(x: np.ndarray, xs: np.ndarray, y: np.ndarray, ys: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every row of x its k nearest of y, itself left out: places in x and y, and cosines. Products by matrix tell which
    rows may be among them; these are summed in order."""
    with np.errstate(divide="ignore", invalid="ignore"):
        n, m = np.sqrt(_sums(x, x)), np.sqrt(_sums(y, y))
        near = x @ y.T / (n[:, None] * m[None, :])
        near[xs[:, None] == ys[None, :]] = -np.inf
        # A cosine that isn't a number comes first where rows are ranked.
        near[np.isnan(near)] = np.inf
        least = np.partition(near, max(near.shape[1] - k, 0), axis=1)[:, max(near.shape[1] - k, 0)]
        i, j = np.nonzero((near >= least[:, None] - 3e-6) & (near > -np.inf))
        cos = _cosine(_sums(x[i], y[j]), n[i] * m[j])
    order = np.lexsort((ys[j], -np.where(np.isnan(cos), np.inf, cos), i))
    i, j, cos = i[order], j[order], cos[order]
    keep = np.arange(len(i)) - np.searchsorted(i, i) < k
    return i[keep], j[keep], cos[keep]


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """Vector to its nearest by cosine, labelled by the target's class. All pairs are compared, a block of vectors with a
    block; of each two blocks only a vector's k nearest go on."""
    v = load(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"), "label")
    plain = v.filter("vec_id IS NOT NULL AND e IS NOT NULL AND NOT exists(e, x -> x IS NULL)")
    blocks = max(1, -(-plain.count() // KNN_BLOCK))
    dealt = plain.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    packed = dealt.groupBy("block").agg(F.collect_list(F.struct("vec_id", "e")).alias("rows")).select("block", F.transform("rows", lambda r: r["vec_id"]).alias("ids"), F.transform("rows", lambda r: r["e"]).alias("es"))
    packed = settle(packed, "blocks")
    pairs = packed.crossJoin(packed.select(F.col("block").alias("other"), F.col("ids").alias("ids2"), F.col("es").alias("es2"))).repartition(blocks * blocks, "block", "other")

    def work(batches):
        for b in batches:
            for r in range(b.num_rows):
                ids, es, ids2, es2 = (b.column(c)[r].values for c in (1, 2, 4, 5))
                x, y = (e.flatten().to_numpy().reshape(len(e), -1) for e in (es, es2))
                xs, ys = ids.to_numpy(), ids2.to_numpy()
                i, j, cos = _nearest(x, xs, y, ys, k)
                yield pa.RecordBatch.from_arrays([pa.array(xs[i]), pa.array(ys[j]), pa.array(cos)], names=["src", "dst", "cos"])

    near = pairs.mapInArrow(work, "src bigint, dst bigint, cos double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cos"), "dst"))
    best = near.withColumn("r", rank).filter(F.col("r") <= k)
    classes = v.select(F.col("vec_id").alias("dst"), F.col("label").alias("c"))
    return best.join(classes, "dst").select("src", "dst", F.concat(F.lit("c"), F.col("c").cast("string")).alias("label"))


VIEWS = {
    "part_chain": part_chain,
    "part_chain1": lambda spark, d: part_chain(spark, d, 1),
    "part_chain4": lambda spark, d: part_chain(spark, d, 4),
    "part_chain32": lambda spark, d: part_chain(spark, d, 32),
    "event_flow": event_flow,
    "event_kinds": event_kinds,
    "trade_net": trade_net,
    "nation_trade": nation_trade,
    "page_links": page_links,
    "dialog_flow": dialog_flow,
    "doc_kin": doc_kin,
    "vector_knn": vector_knn,
    "paper12": paper12,
    "family": family,
}


def _part_chain_sql(mod: int) -> str:
    return f"""SELECT src, dst, label FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst,
  'h' || ((31 * l_partkey + 17 * l_suppkey + l_linenumber) % 8) AS label FROM lineitem WHERE l_orderkey % {mod} = 0) WHERE dst IS NOT NULL AND src <> dst"""


def _values_sql(rows: list[tuple[int, int, str]]) -> str:
    body = ", ".join(f"({s}::BIGINT, {d}::BIGINT, '{x}')" for s, d, x in rows)
    return f"SELECT * FROM (VALUES {body}) c(src, dst, label)"


VIEW_SQL = {
    "part_chain": _part_chain_sql(16),
    "part_chain1": _part_chain_sql(1),
    "part_chain4": _part_chain_sql(4),
    "part_chain32": _part_chain_sql(32),
    "event_flow": """SELECT src, dst, label FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, event_type AS label FROM events
  UNION ALL SELECT event_id, lead(event_id) OVER (PARTITION BY CAST(props->>'$.k' AS INT) ORDER BY ts, event_id), 'k' || (event_id % 3) FROM events) WHERE dst IS NOT NULL""",
    "event_kinds": """SELECT src, dst, label FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, event_type || '_' || coalesce(props->>'$.k', 'none') AS label FROM events
  UNION ALL SELECT event_id, lead(event_id) OVER (PARTITION BY props->>'$.k' ORDER BY ts, event_id), event_type FROM events) WHERE dst IS NOT NULL""",
    "trade_net": f"""SELECT o_custkey AS src, {ORDER} + o_orderkey AS dst, 'placed' AS label FROM orders
UNION SELECT {ORDER} + l_orderkey, {PART} + l_partkey, 'contains' FROM lineitem JOIN orders ON l_orderkey = o_orderkey
UNION SELECT {ORDER} + l_orderkey, {SUPPLIER} + l_suppkey, 'first_shipper' FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_linenumber = 1
UNION SELECT {PART} + l_partkey, {SUPPLIER} + l_suppkey, 'open_supply' FROM lineitem WHERE l_linestatus = 'O' AND l_linenumber = 1
UNION SELECT {SUPPLIER} + l_suppkey, o_custkey, 'returned_to' FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND l_linenumber = 1
UNION SELECT c_custkey, {NATION} + c_nationkey, 'located_in' FROM customer
UNION SELECT {SUPPLIER} + s_suppkey, {NATION} + s_nationkey, 'located_in' FROM supplier
UNION SELECT {NATION} + n_nationkey, {REGION} + n_regionkey, 'in_region' FROM nation
UNION SELECT {NATION} + s_nationkey, {SUPPLIER} + s_suppkey, 'hosts' FROM supplier""",
    "nation_trade": """SELECT DISTINCT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, l_returnflag || l_linestatus AS label
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey""",
    "page_links": f"""SELECT page_id AS src, tid AS dst, 'link_' || lang AS label FROM pl_links
UNION SELECT page_id, hid, 'host' FROM pl_hosts UNION SELECT hid, page_id, 'serves' FROM pl_hosts UNION SELECT tid, page_id, 'topic' FROM pl_links""",
    "dialog_flow": """SELECT src, dst, label FROM (SELECT conv_id * 1000 + turn AS src, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, role AS label FROM conversations) WHERE dst IS NOT NULL""",
    "doc_kin": f"""SELECT src, dst, label FROM (SELECT doc_id AS src, lead(doc_id) OVER (PARTITION BY source ORDER BY doc_id) AS dst, lang AS label FROM documents) WHERE dst IS NOT NULL
UNION SELECT unnest([first, doc_id]), unnest([doc_id, first]), 'copy' FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS first FROM documents WHERE text IS NOT NULL) WHERE doc_id <> first
UNION SELECT d.doc_id, {QUOTE} + b.item_id, 'quotes' FROM documents d JOIN benchmark b ON contains(d.text, b.text)
UNION SELECT {QUOTE} + b.item_id, d.doc_id, 'quoted_by' FROM documents d JOIN benchmark b ON contains(d.text, b.text)
UNION SELECT a.doc_id, b.dst, 'clean' FROM labels a JOIN (SELECT doc_id, lead(doc_id) OVER (PARTITION BY doc_id // 1000 ORDER BY doc_id) AS dst FROM labels WHERE quality = 1 AND toxic = 0) b USING (doc_id) WHERE b.dst IS NOT NULL""",
    "vector_knn": """SELECT a AS src, b AS dst, 'c' || lb AS label FROM (SELECT x.vec_id AS a, y.vec_id AS b, y.label AS lb,
  row_number() OVER (PARTITION BY x.vec_id ORDER BY round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 6) DESC, y.vec_id) AS r
  FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE r <= 3""",
    "paper12": _values_sql(PAPER12),
    "family": _values_sql(FAMILY),
}
#: Named subqueries that a view's twin needs before it.
VIEW_WITH = {
    "page_links": f"""pl AS (SELECT page_id, regexp_extract(url, '://([^/]+)/', 1) AS host, regexp_extract(url, '://[^/]+/([a-z]+)/', 1) AS lang, regexp_extract_all(html, 'href="/([^"]+)"', 1) AS hrefs FROM pages),
pl_hosts AS (SELECT page_id, hid FROM pl JOIN (SELECT host, {HOST} + row_number() OVER (ORDER BY host) AS hid FROM (SELECT DISTINCT host FROM pl)) USING (host)),
pl_toks AS (SELECT page_id, lang, unnest(hrefs) AS tok FROM pl),
pl_links AS (SELECT page_id, lang, tid FROM pl_toks JOIN (SELECT tok, {TOPIC} + row_number() OVER (ORDER BY tok) AS tid FROM (SELECT DISTINCT tok FROM pl_toks)) USING (tok)), """,
}
