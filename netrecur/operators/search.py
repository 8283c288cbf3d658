"""Keyword search: postings, intersections, rare items, hybrid search, model and feasibility."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netrecur.functions.hashing import scattered
from netrecur.operators import lists
from netrecur.operators.monitor import flood
from netrecur.operators.pairs import rare_by_pair
from netrecur.plans.storage import materialize

#: Terms are runs of ASCII letters after lower-casing; equal in both engines.
TERM = "[^a-z]+"


def publish(docs: DataFrame) -> DataFrame:
    """Inverted index of (item, text): distinct (term, item); its rows are the publish messages."""
    words = F.explode(F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), TERM))).alias("term")
    return docs.select("item", words).where("term != ''").distinct()


def keyword_queries(texts: DataFrame, terms: int = 3) -> DataFrame:
    """(query, term) of the first distinct terms of each (query, text)."""
    words = F.slice(F.filter(F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), TERM)), lambda w: w != ""), 1, terms)
    return texts.select("query", F.explode(words).alias("term"))


def keyword_search(posting: DataFrame, queries: DataFrame, cap: int | None = None) -> DataFrame:
    """Items that hold all terms of a query: query, item.

    ``posting`` is an index, (term, item) or (item, text); see ``lists``.  ``cap`` shortens
    every posting list to its first items, which trades recall for bytes (an experiment,
    off by default).
    """
    kind, out = queries.schema["query"].dataType, []
    for asked, held in lists.blocks(posting, queries):
        if cap is None:
            out.append(lists.found(asked, held, kind))
        else:
            short = lists.blocks(materialize(lists.first_items(asked, held, cap)), asked)
            out += [lists.found(*block, kind) for block in short]
    return lists.united(out)


def shipped_postings(posting: DataFrame, queries: DataFrame, order: str = "smallest") -> DataFrame:
    """Postings that travel per query: query, shipped.

    The first site's list travels to the second, and from each site the intersection so
    far to the next; ``smallest`` visits the shortest list first, ``largest`` the longest.
    The last intersection is the answer and is not counted.
    """
    kind = queries.schema["query"].dataType
    sent = lists.united([lists.shipped(asked, held, kind, order) for asked, held in lists.blocks(posting, queries, staged=True)])
    return queries.select("query").distinct().join(sent, "query", "left").select("query", F.coalesce("n", F.lit(0)).cast("bigint").alias("shipped"))


def bloom_search(posting: DataFrame, queries: DataFrame, bits_per_item: int = 10, probes: int = 3) -> DataFrame:
    """Intersection by Bloom filters that travel instead of lists: query, bits, candidates, hits.

    Each site sends the next one a filter of ``bits_per_item`` bits for each of its
    candidates; a site's candidates are its items that pass the filter it was sent.  The
    last site's candidates come back as postings and are checked against all lists.
    """
    spark = queries.sparkSession
    rows = lists.united([spark.createDataFrame(lists.bloom(asked, held, bits_per_item, probes)) for asked, held in lists.blocks(posting, queries, staged=True)])
    joined = queries.select("query").distinct().join(rows, "query", "left")
    return joined.select("query", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("bits", "candidates", "hits")])


#: Items of one list that one array may hold.
LIST_ITEMS = 10_000


def search_by_arrays(posting: DataFrame, queries: DataFrame) -> DataFrame:
    """The same answers with posting lists as sorted arrays, folded by intersection: query, item.

    Lists are cut in slices of at most ``LIST_ITEMS`` items; slices of the same items are intersected.
    """
    kind = queries.schema["query"].dataType
    return lists.united([lists.found_by_arrays(asked, held, kind, LIST_ITEMS) for asked, held in lists.blocks(posting, queries)])


def answered(posting: DataFrame, queries: DataFrame) -> DataFrame:
    """The items that answer any query, with how many they answer and their number of terms: item, n, terms."""
    out = lists.united([lists.per_item(asked, held) for asked, held in lists.blocks(posting, queries)])
    return out.groupBy("item").agg(F.sum("n").alias("n"), F.max("terms").alias("terms"))


def least_answers(posting: DataFrame, queries: DataFrame) -> DataFrame:
    """item, least: over the queries that an item answers, the fewest answers that one of them has."""
    out = [lists.per_item(asked, held, lists.query_sizes(asked, held)) for asked, held in lists.blocks(posting, queries, staged=True)]
    return lists.united(out).groupBy("item").agg(F.min("least").alias("least"))


def replica_counts(replicas: DataFrame) -> DataFrame:
    return replicas.groupBy("item").agg(F.count_distinct("peer").alias("copies"))


def replica_histogram(replicas: DataFrame) -> DataFrame:
    """copies, items: how many items are held by so many peers."""
    return replica_counts(replicas).groupBy("copies").agg(F.count(F.lit(1)).alias("items"))


def item_words(index: DataFrame) -> DataFrame:
    """item, words: the distinct terms of every item of an index, (term, item) or (item, text)."""
    if "text" in index.columns:
        words = F.filter(F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), TERM)), lambda w: w != "")
        return index.select("item", words.alias("words")).dropDuplicates(["item"])
    return index.groupBy("item").agg(F.collect_set("term").alias("words"))


def rare_items(replicas: DataFrame, scheme: str, theta: int, posting: DataFrame | None = None, past_results: DataFrame | None = None, share: int = 10, past_queries: DataFrame | None = None) -> DataFrame:
    """item, rare (boolean) under one scheme.

    copies: at most ``theta`` peers hold it.  term: its least frequent term is in at most
    ``theta`` items.  pair: its least frequent pair of terms is, of all pairs of its terms.
    sample: at most ``theta`` copies on a fixed ``share`` percent of the peers, by hash.  results: a past query that returned it returned at most ``theta`` items.
    (``past_results``, or the answers of ``past_queries`` by ``posting``, which are then only counted).
    random: ``share`` percent of the items by hash.
    """
    items = replicas.select("item").distinct()
    if scheme == "copies":
        marked = replica_counts(replicas).select("item", (F.col("copies") <= theta).alias("rare"))
    elif scheme == "term":
        df = posting.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        marked = posting.join(df, "term").groupBy("item").agg((F.min("df") <= theta).alias("rare"))
    elif scheme == "pair":
        marked = rare_by_pair(item_words(posting), theta)
    elif scheme == "sample":
        seen = replicas.where(scattered(F.col("peer")) % 100 < share)
        marked = replica_counts(seen).select("item", (F.col("copies") <= theta).alias("rare"))
        marked = items.join(marked, "item", "left").select("item", F.coalesce("rare", F.lit(True)).alias("rare"))
    elif scheme == "results" and past_results is None:
        marked = least_answers(posting, past_queries).select("item", (F.col("least") <= theta).alias("rare"))
    elif scheme == "results":
        size = past_results.groupBy("query").agg(F.count_distinct("item").alias("n"))
        marked = past_results.join(size, "query").groupBy("item").agg((F.min("n") <= theta).alias("rare"))
    elif scheme == "random":
        marked = items.select("item", (scattered(F.col("item")) % 100 < share).alias("rare"))
    else:
        raise ValueError(f"no scheme {scheme}")
    return items.join(marked, "item", "left").select("item", F.coalesce("rare", F.lit(False)).alias("rare"))


def hybrid_search(edges: DataFrame, start: int, ttl: int, files: DataFrame, posting: DataFrame, queries: DataFrame, rare: DataFrame) -> DataFrame:
    """Flooding for what is near, the index for rare items only: query, item, via (flood, index or both).

    ``files`` is (id, item): which vertex holds what.
    """
    reached, _ = flood(edges, start, ttl)
    near = F.broadcast(reached).join(files, "id").select("item").distinct().withColumn("near", F.lit(1))
    marked = rare.where("rare").select("item", F.lit(2).alias("far"))
    kind, out = queries.schema["query"].dataType, []
    for asked, held in lists.blocks(posting, queries):
        # Only lists of items that one of the two ways can find.
        way = held.join(near, "item", "left").join(marked, "item", "left").withColumn("way", F.coalesce("near", F.lit(0)) + F.coalesce("far", F.lit(0)))
        out.append(lists.found(asked, way.where("way > 0"), kind, ("way",)))
    return lists.united(out).select("query", "item", F.when(F.col("way") == 3, "both").when(F.col("way") == 2, "index").otherwise("flood").alias("via"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Per query: items found, items there are, their share (1 where there are none)."""
    there = truth.groupBy("query").agg(F.count_distinct("item").alias("items"))
    got = found.join(truth, ["query", "item"], "left_semi").groupBy("query").agg(F.count_distinct("item").alias("found"))
    return there.join(got, "query", "left").select("query", F.coalesce("found", F.lit(0)).alias("found"), "items", F.round(F.coalesce("found", F.lit(0)) / F.col("items"), 6).alias("recall"))


def term_counts(posting: DataFrame) -> DataFrame:
    """item, terms: how many different terms an item has, if any."""
    if "text" in posting.columns:
        words = F.filter(F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), TERM)), lambda w: w != "")
        return posting.select("item", F.size(words).cast("bigint").alias("terms")).distinct().where("terms > 0")
    return posting.groupBy("item").agg(F.count(F.lit(1)).alias("terms"))


def capped_recall(posting: DataFrame, queries: DataFrame, cap: int) -> DataFrame:
    """``recall`` of lists cut to their first ``cap`` items; the answers of whole lists are counted, not listed."""
    kind, out = queries.schema["query"].dataType, []
    for asked, held in lists.blocks(posting, queries, staged=True):
        there = lists.per_query(asked, held, kind).select("query", F.col("n").alias("items"))
        ((_, short),) = lists.blocks(materialize(lists.first_items(asked, held, cap)), asked)
        out.append(there.join(lists.per_query(asked, short, kind).select("query", F.col("n").alias("found")), "query", "left"))
    both = lists.united(out).withColumn("found", F.coalesce("found", F.lit(0)))
    return both.select("query", "found", "items", F.round(F.col("found") / F.col("items"), 6).alias("recall"))


def partial_deployment(replicas: DataFrame, posting: DataFrame, queries: DataFrame, near: DataFrame, theta: int, percents: list[int]) -> DataFrame:
    """Recall when only some peers publish to the index: percent, answers, found, recall, published.

    Peers publish the items they hold of which there are at most ``theta`` copies;
    ``percent`` of the peers, by hash, take part.  ``near`` (item) is what flooding meets.
    """
    # Items that answer queries, with the number of their answers; every term of an item is published.
    truth = materialize(answered(posting, queries))
    rare = replica_counts(replicas).where(F.col("copies") <= theta).select("item")
    held = replicas.join(rare, "item").select("item", "peer", (scattered(F.col("peer")) % 100).alias("lot"))
    first = held.groupBy("item").agg(F.min("lot").alias("lot"))
    met = near.select("item", F.lit(True).alias("near")).distinct()
    seen = truth.join(first, "item", "left").join(met, "item", "left")
    # A stated, short list of percentages.
    steps = F.explode(F.array(*[F.lit(p).cast("bigint") for p in percents])).alias("percent")
    swept = seen.select("n", "lot", "near", steps)
    hit = F.coalesce(F.col("near"), F.lit(False)) | F.coalesce(F.col("lot") < F.col("percent"), F.lit(False))
    out = swept.groupBy("percent").agg(F.sum("n").alias("answers"), F.sum(F.when(hit, F.col("n")).otherwise(0)).alias("found"))
    sent = held.join(term_counts(posting), "item").select("lot", "terms", steps).where(F.col("lot") < F.col("percent")).groupBy("percent").agg(F.sum("terms").alias("published"))
    return out.join(sent, "percent", "left").select("percent", "answers", "found", F.round(F.col("found") / F.col("answers"), 6).alias("recall"), F.coalesce("published", F.lit(0)).cast("bigint").alias("published"))


def recall_of_designs(edges: DataFrame, start: int, ttl: int, files: DataFrame, posting: DataFrame, queries: DataFrame, rare: DataFrame) -> DataFrame:
    """Flooding alone, the index for rare items alone, both, and a full index: design, queries, found, recall (mean per query), latency (hops to the first result).

    An index answers a query in two hops (ask, answer) of the structured overlay's
    service; flooding at the depth of the nearest holder.  Latency is the mean over the
    queries that get any result.
    """
    reached, _ = flood(edges, start, ttl)
    depth = F.broadcast(reached).join(files, "id").groupBy("item").agg(F.min("hop").alias("hop"))
    marked = rare.where("rare").select("item", F.lit(True).alias("rare"))
    kind, out = queries.schema["query"].dataType, []
    for asked, held in lists.blocks(posting, queries):
        # An item's kind: twice its depth and two (0 if no flood meets it), and one more if it is indexed as rare.
        kinds = held.join(depth, "item", "left").join(marked, "item", "left")
        kinds = kinds.withColumn("kind", (F.coalesce(F.col("hop") + 1, F.lit(0)) * 2 + F.coalesce(F.col("rare").cast("int"), F.lit(0))).cast("bigint"))
        out.append(lists.per_query(asked, kinds, kind, "kind"))
    met = materialize(lists.united(out)).select("query", "n", F.when(F.col("kind") >= 2, F.floor(F.col("kind") / 2) - 1).alias("hop"), (F.col("kind") % 2 == 1).alias("rare"))
    near = F.col("hop").isNotNull()
    designs = (
        ("flood", near, F.col("hop")),
        ("index of rare", F.col("rare"), F.lit(2)),
        ("hybrid", near | F.col("rare"), F.least(F.col("hop"), F.when(F.col("rare"), F.lit(2)))),
        ("full index", F.lit(True), F.lit(2)),
    )
    rows = None
    for name, found, hop in designs:
        each = met.groupBy("query").agg(F.sum("n").alias("items"), F.sum(F.when(found, F.col("n")).otherwise(0)).alias("found"), F.min(F.when(found, hop.cast("bigint"))).alias("hop"))
        row = each.agg(F.count(F.lit(1)).alias("queries"), F.sum("found").cast("bigint").alias("found"), F.round(F.avg(F.col("found") / F.col("items")), 6).alias("recall"), F.round(F.avg("hop"), 6).alias("latency"))
        row = row.select(F.lit(name).alias("design"), "queries", "found", "recall", "latency")
        rows = row if rows is None else rows.unionByName(row)
    return rows


def hybrid_model(histogram: DataFrame, peers: int, reached: int, thetas: list[int], exact: bool = False) -> DataFrame:
    """Expected recall and publish overhead over thresholds: theta, recall, published.

    An item with r copies is met by a flood over h of N peers with probability
    1 - (1 - h/N)^r, or ``exact``, as a peer holds one copy at most, 1 less the product of
    (N - h - i) / (N - i) for i under r; items with at most theta copies are indexed and
    always found.
    """
    spark = histogram.sparkSession
    sweep = spark.createDataFrame([(t,) for t in thetas], "theta bigint")
    met = 1 - F.pow(F.lit(1 - reached / peers), F.col("copies"))
    if exact:
        missed = F.transform(F.sequence(F.lit(0), (F.col("copies") - 1).cast("int")), lambda i: F.greatest(F.lit(0.0), (F.lit(float(peers - reached)) - i) / (F.lit(float(peers)) - i)))
        met = 1 - F.aggregate(missed, F.lit(1.0), lambda a, b: a * b)
    # A stated, short list of thresholds against the histogram, which has at most one row per peer count.
    joined = histogram.withColumn("theta", F.explode(F.array(*[F.lit(t).cast("bigint") for t in thetas])))
    row = joined.groupBy("theta").agg(
        F.round(F.sum(F.when(F.col("copies") <= F.col("theta"), 1.0).otherwise(met) * F.col("items")) / F.sum("items"), 6).alias("recall"),
        F.sum(F.when(F.col("copies") <= F.col("theta"), F.col("copies") * F.col("items")).otherwise(0)).cast("bigint").alias("published"),
    )
    return sweep.join(row, "theta")


def feasibility(posting: DataFrame, queries: DataFrame, peers: int, degree: int = 6, query_bytes: int = 100, posting_bytes: int = 20) -> DataFrame:
    """Bytes of one average query: flooding every link against shipping posting lists: design, bytes."""
    flood_bytes = float(peers * degree * query_bytes)
    mean = shipped_postings(posting, queries).agg(F.round(F.avg("shipped") * posting_bytes, 6).alias("bytes"))
    return mean.select(F.lit("index").alias("design"), "bytes").unionByName(posting.sparkSession.createDataFrame([("flood", flood_bytes)], "design string, bytes double"))
