"""Graphs over the given tables, each with an equal SQL text for the oracle.

An edge frame has src, dst, cost and where it makes sense delay, bandwidth and
loss_pct, all BIGINT.  Self-loops and null ends are left out and parallel edges grouped.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netrecur.sources.tables import cents, read


def mirror(edges: DataFrame) -> DataFrame:
    """Undirected edges as two directed ones."""
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))


def clean(edges: DataFrame) -> DataFrame:
    return edges.where("src is not null and dst is not null and src != dst")


#: Fixed example graph: vertices a..g as 1..7, c (3) isolated; the route over e is as long as the one over d, or longer.
EXAMPLE_LINKS = ((1, 2), (2, 4), (2, 5), (4, 6), (5, 6), (6, 7))


def worked_example(spark: SparkSession, kind: str = "tie") -> DataFrame:
    rows = [(s, d, 2 if (s, d) == (5, 6) and kind == "skewed" else 1) for s, d in EXAMPLE_LINKS]
    return spark.createDataFrame(rows, "src bigint, dst bigint, cost bigint")


def overlay(spark: SparkSession, sf_dir: str, per: int = 3, most: int = 1000) -> DataFrame:
    """``per`` undirected links per vertex on up to ``most`` vertices; cost 1, delay and bandwidth from the lines.

    The number of links wanted is a definition of the graph, so this keeps a top-k.
    """
    n = min(most, read(spark, sf_dir, "part", "p_partkey").count())
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount")
    ends = lines.select((F.col("l_partkey") % n).alias("x"), ((F.col("l_suppkey") * 31 + F.col("l_orderkey")) % n).alias("y"), "l_orderkey", "l_quantity", "l_extendedprice", "l_discount")
    pairs = (
        ends.where("x != y")
        .groupBy(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
        .agg(F.min("l_orderkey").alias("k"), F.min(F.col("l_quantity").cast("bigint")).alias("delay"), F.max(cents(F.col("l_extendedprice"))).alias("bandwidth"), F.min(cents(F.col("l_discount"))).alias("loss_pct"))
    )
    links = pairs.orderBy("k", "a", "b").limit(per * n)
    return mirror(links.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(1).cast("bigint").alias("cost"), "delay", "bandwidth", "loss_pct"))


OVERLAY_SQL = """
ends AS (SELECT l_partkey % n AS x, (l_suppkey * 31 + l_orderkey) % n AS y, l_orderkey, l_quantity, l_extendedprice, l_discount
  FROM lineitem, (SELECT least(1000, count(*)) AS n FROM part)),
links AS (SELECT least(x, y) AS a, greatest(x, y) AS b, min(l_orderkey) AS k, min(CAST(trunc(l_quantity) AS BIGINT)) AS delay,
  max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS bandwidth, min(CAST(round(l_discount * 100) AS BIGINT)) AS loss_pct
  FROM ends WHERE x <> y GROUP BY 1, 2 ORDER BY k, a, b LIMIT (SELECT 3 * least(1000, count(*)) FROM part)),
edge AS (SELECT a AS src, b AS dst, CAST(1 AS BIGINT) AS cost, delay, bandwidth, loss_pct FROM links
  UNION ALL SELECT b, a, CAST(1 AS BIGINT), delay, bandwidth, loss_pct FROM links)"""


def nation_trade(spark: SparkSession, sf_dir: str, top: int = 3) -> DataFrame:
    """Supplier nation to customer nation over the lines; the ``top`` cheapest per source."""
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    customer = read(spark, sf_dir, "customer", "c_custkey", F.col("c_nationkey").cast("bigint").alias("dst"))
    supplier = read(spark, sf_dir, "supplier", "s_suppkey", F.col("s_nationkey").cast("bigint").alias("src"))
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    price = cents(F.col("l_extendedprice"))
    pairs = joined.where("src != dst").groupBy("src", "dst").agg(F.min(price).alias("cost"), F.min(F.col("l_quantity").cast("bigint")).alias("delay"), F.max(price).alias("bandwidth"), F.min(cents(F.col("l_discount"))).alias("loss_pct"))
    order = Window.partitionBy("src").orderBy("cost", "dst")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).drop("rank")


NATION_SQL = """
pairs AS (SELECT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst, min(CAST(round(l_extendedprice * 100) AS BIGINT)) AS cost,
  min(CAST(trunc(l_quantity) AS BIGINT)) AS delay, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS bandwidth, min(CAST(round(l_discount * 100) AS BIGINT)) AS loss_pct
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  WHERE s_nationkey <> c_nationkey GROUP BY 1, 2),
edge AS (SELECT src, dst, cost, delay, bandwidth, loss_pct FROM pairs QUALIFY row_number() OVER (PARTITION BY src ORDER BY cost, dst) <= 3)"""


def part_chain(spark: SparkSession, sf_dir: str, key: str = "l_partkey") -> DataFrame:
    """Consecutive lines of an order: ends are parts, or suppliers with ``key`` l_suppkey."""
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", key, "l_quantity", "l_extendedprice")
    a = lines.select("l_orderkey", F.col("l_linenumber").alias("n"), F.col(key).alias("src"), F.col("l_quantity").cast("bigint").alias("q"))
    b = lines.select("l_orderkey", (F.col("l_linenumber") - 1).alias("n"), F.col(key).alias("dst"), cents(F.col("l_extendedprice")).alias("p"))
    both = a.join(b, ["l_orderkey", "n"]).where("src != dst")
    return both.groupBy("src", "dst").agg(F.lit(1).cast("bigint").alias("cost"), F.min("q").alias("delay"), F.max("p").alias("bandwidth"))


def supplier_handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return part_chain(spark, sf_dir, "l_suppkey")


HANDOFF_SQL = """
edge AS (SELECT a.l_suppkey AS src, b.l_suppkey AS dst, CAST(1 AS BIGINT) AS cost, min(CAST(trunc(a.l_quantity) AS BIGINT)) AS delay,
  max(CAST(round(b.l_extendedprice * 100) AS BIGINT)) AS bandwidth
  FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1
  WHERE a.l_suppkey <> b.l_suppkey GROUP BY 1, 2)"""


def _successors(frame: DataFrame, by: str, order: list[str], key: str, keep: tuple = ()) -> DataFrame:
    following = F.lead(key).over(Window.partitionBy(by).orderBy(*order))
    return clean(frame.select(F.col(key).alias("src"), following.alias("dst"), F.lit(1).cast("bigint").alias("cost"), *keep))


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _successors(read(spark, sf_dir, "events", "event_id", "user_id", "ts"), "user_id", ["ts"], "event_id", ("user_id",))


def order_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _successors(read(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey")


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = read(spark, sf_dir, "conversations", "conv_id", "turn").distinct()
    return _successors(turns.withColumn("id", F.col("conv_id") * 1000 + F.col("turn")), "conv_id", ["turn"], "id")


EVENT_SQL = "edge AS (SELECT * FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts) AS dst, CAST(1 AS BIGINT) AS cost FROM events) WHERE dst IS NOT NULL AND src <> dst)"
ORDER_SQL = "edge AS (SELECT * FROM (SELECT o_orderkey AS src, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst, CAST(1 AS BIGINT) AS cost FROM orders) WHERE dst IS NOT NULL AND src <> dst)"


def event_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Link updates: user to the number in ``props``; an error event reports the link down."""
    events = read(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value", "props")
    return clean(
        events.select(
            F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("bigint").alias("dst"), cents(F.col("value")).alias("cost"), (F.col("event_type") != "error").alias("up"), "ts", "event_id"
        )
    )


FEED_SQL = """
feed AS (SELECT user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst, CAST(round(value * 100) AS BIGINT) AS cost,
  event_type <> 'error' AS up, ts, event_id FROM events WHERE user_id <> CAST(json_extract_string(props, '$.k') AS BIGINT))"""


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, host, anchor): root-relative links of the pages."""
    pages = read(spark, sf_dir, "pages", "page_id", "url", "html")
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    return pages.select("page_id", host.alias("host"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="(/[^"]+)"'), 1))).alias("anchor"))


#: The page-anchor graph over all anchors: pages are linked by any anchor they share.
ANCHOR_SQL = """
links AS (SELECT DISTINCT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, unnest(regexp_extract_all(html, 'href="(/[^"]+)"', 1)) AS anchor FROM pages)"""

RING_BITS = 16


def ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, position): suppliers on a ring of 2^16 places by multiplicative hashing."""
    return read(spark, sf_dir, "supplier", F.col("s_suppkey").alias("id")).select("id", (F.col("id") * 2654435761 % (1 << RING_BITS)).alias("position"))


RING_SQL = "ring AS (SELECT s_suppkey AS id, s_suppkey * 2654435761 % 65536 AS position FROM supplier)"


def peer_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(peer, item): which source holds which text."""
    return read(spark, sf_dir, "documents", "source", "text").select(F.col("source").alias("peer"), F.md5(F.coalesce("text", F.lit(""))).alias("item")).distinct()


FILES_SQL = "replica AS (SELECT DISTINCT source AS peer, md5(coalesce(text, '')) AS item FROM documents)"


def placed(ids: DataFrame, order: list) -> DataFrame:
    """``ids`` with ``place`` (from 0) in the stated order: sorted by ranges, each range counted on its own."""
    parts = ids.repartitionByRange(*order).select("*", F.spark_partition_id().alias("__part"))
    parts = parts.withColumn("__at", F.row_number().over(Window.partitionBy("__part").orderBy(*order)))
    sizes = parts.groupBy("__part").agg(F.max("__at").alias("n"))
    # One row per range: as many as shuffle partitions.
    before = sizes.select(F.col("__part").alias("__b"), F.coalesce(F.sum("n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    return parts.join(F.broadcast(before), F.col("__part") == F.col("__b")).select(*ids.columns, (F.col("__at") - 1 + F.col("__before")).alias("place"))


def askers(edges: DataFrame, count: int | None = None, by: int = 7919) -> DataFrame:
    """(id, place): vertices in a scattered order; the first ``count`` are the askers of an experiment."""
    ids = edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()
    order = placed(ids, [F.col("id") * by % F.lit(ids.count()), F.col("id")])
    return order if count is None else order.where(F.col("place") < count)


def asking(edges: DataFrame, count: int) -> list[int]:
    """The ids of ``askers`` as a list, for a stated small number."""
    return [r["id"] for r in askers(edges, count).orderBy("place").collect()]


CONNECTED_SQL = OVERLAY_SQL.replace("edge AS", "loose AS") + """,
every AS (SELECT CAST(unnest(range(least(1000, count(*)))) AS BIGINT) AS id FROM part),
label(id, least) USING KEY (id) AS (SELECT id, id FROM every
  UNION SELECT e.dst, min(x.least) FROM label x JOIN loose e ON e.src = x.id JOIN recurring.label r ON r.id = e.dst WHERE x.least < r.least GROUP BY e.dst),
giant AS (SELECT least FROM label GROUP BY least ORDER BY count(*) DESC, least LIMIT 1),
repair AS (SELECT DISTINCT l.least AS a, g.least AS b FROM label l, giant g WHERE l.least <> g.least),
edge AS (SELECT src, dst, cost FROM loose UNION ALL SELECT a, b, CAST(1 AS BIGINT) FROM repair UNION ALL SELECT b, a, CAST(1 AS BIGINT) FROM repair)"""
