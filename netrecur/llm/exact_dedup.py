"""Exact deduplication by two-pass Bloom filtering, in DataFrame functions only.

Pass 1 hashes every text to ``probes`` positions of a bit table and keeps the
positions that were hit at least twice (counted with map-side partial sums, so
a text with millions of copies is one number per task).  Pass 2 probes the
table: a row with a position hit only once cannot have a copy and passes
straight through; only the others shuffle, as (digest, doc_id), and are grouped
exactly.  Texts never shuffle.  Groups that hold more than 1/HOT_GROUPS of the
suspects (so few that they are broadcast) reach their rows without a shuffle.

The table has ``bits_per_row`` bits a row, at most ``MAX_BITS``.  It is
broadcast while it has a proven bound of ``BROADCAST_BYTES``, and joined by
bucket beyond it.

Defined results: null text counts as empty, empty texts are copies of each
other, rows that share a doc_id are rows of their own, a null doc_id sorts
after all others, an empty table gives an empty result, other columns of the
input are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import BUCKET_BITS, SPACE_RUN, bit_set, free_names, stage, table, thin, without

MAX_BITS = 1 << 40
BROADCAST_BYTES = 32 << 20
#: No more groups than this can be hot, so they may be broadcast.
HOT_GROUPS = 512


def normalised(text: F.Column) -> F.Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE_RUN, " ")


def table_bits(rows: int, bits_per_row: int) -> int:
    return min(MAX_BITS, max(BUCKET_BITS, 1 << (max(rows, 1) * bits_per_row - 1).bit_length()))


def _positions(df: DataFrame, bits: int, probes: int) -> DataFrame:
    return df.select("*", *[F.pmod(F.xxhash64("digest", F.lit(i)), F.lit(bits)).alias(f"p{i}") for i in range(probes)])


def repeated_positions(keyed: DataFrame, bits: int, probes: int) -> DataFrame:
    """(bucket, bitmap) of positions hit at least twice."""
    hits = keyed.select(F.explode(F.array(*[f"p{i}" for i in range(probes)])).alias("p")).groupBy("p").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return hits.groupBy(F.expr(f"p div {BUCKET_BITS}").alias("bucket")).agg(F.expr(f"bitmap_construct_agg(p % {BUCKET_BITS})").alias("bitmap"))


def duplicate_groups(docs: DataFrame, bits_per_row: int = 8, probes: int = 2) -> DataFrame:
    """Per document: doc_id, text_sha256, keep_id, group_size, kept."""
    base = thin(docs, "doc_id", "text").select("doc_id", F.sha2(normalised(F.col("text")).cast("binary"), 256).alias("digest"))
    base = stage(base, "digests")
    bits = table_bits(base.count(), bits_per_row)
    keyed = _positions(base, bits, probes)
    bitmaps = repeated_positions(keyed, bits, probes)
    if bits // 8 <= BROADCAST_BYTES:
        bitmaps = F.broadcast(bitmaps)
    probed = keyed
    for i in range(probes):
        side = bitmaps.select(F.col("bucket").alias(f"b{i}"), F.col("bitmap").alias(f"m{i}"))
        probed = probed.join(side, F.expr(f"p{i} div {BUCKET_BITS}") == F.col(f"b{i}"), "left").withColumn(f"h{i}", bit_set(f"m{i}", f"p{i}")).drop(f"m{i}", f"b{i}")
    suspect = F.col("h0")
    for i in range(1, probes):
        suspect = suspect & F.col(f"h{i}")
    probed = probed.select("doc_id", "digest", suspect.alias("suspect"))
    maybe = probed.where("suspect").select("doc_id", "digest")
    groups = stage(maybe.groupBy("digest").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")), "groups")
    # At most HOT_GROUPS groups can each hold more than their share of the suspects; these, and no others, are broadcast.
    share = (groups.agg(F.sum("group_size")).first()[0] or 0) // HOT_GROUPS + 1
    hot = groups.where(F.col("group_size") >= share)
    is_hot = probed.join(F.broadcast(hot.withColumnRenamed("digest", "hot_digest")), F.col("suspect") & (F.col("digest") == F.col("hot_digest")), "left")
    settled = is_hot.where(~F.col("suspect") | F.col("hot_digest").isNotNull()).select("doc_id", "digest", F.coalesce("keep_id", "doc_id").alias("keep_id"), F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"))
    rest = is_hot.where(F.col("suspect") & F.col("hot_digest").isNull()).select("doc_id", "digest")
    grouped = rest.join(groups.where(F.col("group_size") < share), "digest").select("doc_id", "digest", "keep_id", "group_size")
    return settled.unionByName(grouped).select("doc_id", "keep_id", "group_size", F.coalesce(F.col("doc_id") == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"), F.col("digest").alias("text_sha256"))


def drop_copies(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row per distinct text, that of the smallest doc_id; all columns as they were.

    Rows that repeat both doc_id and text are one document: one of them stays.
    """
    groups = stage(duplicate_groups(docs, **options).where("group_size > 1"), "verdicts")
    # Columns of ours under names that no column of the documents has.
    gone_id, gone_digest, again_id, own = free_names(docs.columns, ["gone_id", "gone_digest", "again_id", "own_digest"])
    gone = groups.where(~F.col("kept")).select(F.col("doc_id").alias(gone_id), F.col("text_sha256").alias(gone_digest)).distinct()
    # Not an equality on purpose: the digest is computed only where the ids agree.
    rest = without(docs, "doc_id", stage(gone, "gone"), lambda rows: ~(F.sha2(normalised(rows["text"]).cast("binary"), 256) != F.col(gone_digest)))
    again = stage(groups.where("kept").groupBy("doc_id", "text_sha256").count().where("count > 1").select(F.col("doc_id").alias(again_id)).distinct(), "again")
    if not again.head(1):
        return rest
    repeated = rest.join(again, rest["doc_id"].eqNullSafe(again[again_id]), "left_semi")
    once = repeated.withColumn(own, F.sha2(normalised(F.col("text")).cast("binary"), 256)).dropDuplicates(["doc_id", own]).drop(own)
    return rest.join(again, rest["doc_id"].eqNullSafe(again[again_id]), "left_anti").unionByName(once)


def op1_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return duplicate_groups(table(spark, sf_dir, "documents"))


ORACLE = {
    "op1_exact_dedup": r"""
WITH base AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM base WINDOW w AS (PARTITION BY text_sha256)"""
}
