"""MinHash near-deduplication with sequential Bayesian verification.

1. Every text becomes its set of word shingles, a fingerprint of that set and a
   MinHash signature.  Texts with equal sets form one class; only the class
   representative (smallest doc_id) goes on, so copies cost nothing further.
2. Signatures are cut in bands; a bucket is what shares a band.  In every bucket
   each member is first paired with one member, the first by one of ``PIVOT_ORDERS``
   orders, so that a group of copies has a few pairs per member and no member has all.
3. A candidate pair compares its signatures batch by batch.  With a flat prior,
   after m agreements in n the similarity is at least the threshold with
   probability P(Binomial(n + 1, threshold) <= m); the pair is dropped once that is
   under ``miss``.  Survivors are confirmed on full sets.
4. Links join into components.  Buckets whose members are not yet in one
   component are searched pair by pair, but only across components; large ones
   in blocks, so that no task holds more than two blocks, and members of a bucket's
   largest component are not dealt out against each other.  Nothing is skipped
   but pairs that are already connected.

At similarity 0.8 a pair shares none of the 40 bands of 5 with probability 1.2e-7,
and is dropped by batches with probability near ``miss`` = 1e-6.

Defined results: null and wordless texts have no shingles, are linked with nothing
and kept; a text of fewer words than a shingle is one shingle; rows that repeat a
doc_id and text are one document; a null doc_id is never a representative while
another is there; an empty table gives an empty result; extra columns are not read
(``near_duplicates``) or pass through (``drop_near_duplicates``).
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import FOLD, NOT_SPACE, free_names, hashed_words, mix64, near_ids, slices, stage, table, text_bytes, thin, without

BANDS, ROWS = 40, 5
HASHES = BANDS * ROWS
BATCH = 40
BLOCK = 256
PIVOT_ORDERS = 4

_RANDOM = mix64(np.arange(1, 2 * HASHES + 1, dtype=np.uint64))
_SCALE = (_RANDOM[:HASHES] >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
_SHIFT = (_RANDOM[HASHES:] >> np.uint64(32)).astype(np.uint32)
_STEP = np.uint64(0x9E3779B97F4A7C15)


def shingle_sets(texts: list[bytes], size: int) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text."""
    words, counts = hashed_words(texts, NOT_SPACE, FOLD)
    ends = np.cumsum(counts)
    with np.errstate(over="ignore"):
        rolled = words.copy()
        for j in range(1, min(size, len(words))):
            rolled[: len(words) - j] = rolled[: len(words) - j] * _STEP + words[j:]
        rolled = mix64(rolled)
        out = []
        for n, end in zip(counts.tolist(), ends.tolist(), strict=True):
            if n >= size:
                out.append(np.unique(rolled[end - n : end - size + 1]))
            elif n:
                whole = np.uint64(n)
                for w in words[end - n : end]:
                    whole = whole * _STEP + w
                out.append(mix64(np.array([whole])))
            else:
                out.append(np.zeros(0, np.uint64))
    return out


def signature(shingles: np.ndarray) -> np.ndarray:
    low = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    short = (shingles >> np.uint64(32)).astype(np.uint32)
    with np.errstate(over="ignore"):
        for i in range(0, len(short), 256):
            np.minimum(low, (np.multiply.outer(_SCALE, short[i : i + 256]) + _SHIFT[:, None]).min(axis=1), out=low)
    return low


def _signed(batches, size: int):
    for batch in batches:
        for some in slices(batch, "text"):
            sets = shingle_sets(text_bytes(some.column("text")), size)
            with np.errstate(over="ignore"):
                prints = [(int(mix64(s).sum().view(np.int64)), int(mix64(s ^ _STEP).sum().view(np.int64))) if len(s) else (None, None) for s in sets]
            yield pa.RecordBatch.from_arrays(
                [some.column("doc_id"), some.column("row_hash"), pa.array([len(s) for s in sets], pa.int64()), *(pa.array(p, pa.int64()) for p in zip(*prints, strict=True)), pa.array([signature(s).tobytes() if len(s) else None for s in sets], pa.binary())],
                names=["doc_id", "row_hash", "n_shingles", "print_a", "print_b", "signature"],
            )


def _bands(batches):
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = np.frombuffer(b"".join(batch.column("signature").to_pylist()), np.uint32).reshape(-1, BANDS, ROWS).astype(np.uint64)
        with np.errstate(over="ignore"):
            keys = np.tile(np.arange(1, BANDS + 1, dtype=np.uint64), (len(rows), 1))
            for j in range(ROWS):
                keys = mix64(keys * _STEP + rows[:, :, j])
        yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(np.repeat(batch.column("id").to_numpy(), BANDS))], names=["bucket", "id"])


def fewest_matches(threshold: float, miss: float) -> list[int]:
    """For 1, 2, ... batches: the agreements that a pair needs to go on."""
    out = []
    for n in range(BATCH, HASHES + 1, BATCH):
        at_most, m = 0.0, -1
        while at_most < miss:
            m += 1
            at_most += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        out.append(m)
    return out


def plausible(one: np.ndarray, many: np.ndarray, needed: list[int]) -> np.ndarray:
    """Which rows of ``many`` (signatures) may reach the threshold with ``one``, batch after batch."""
    alive, matches = np.arange(len(many)), np.zeros(len(many), np.int64)
    for i, least in enumerate(needed):
        cut = slice(i * BATCH, (i + 1) * BATCH)
        a = one[cut] if one.ndim == 1 else one[alive, cut]
        matches[alive] += (many[alive, cut] == a).sum(axis=1)
        alive = alive[matches[alive] >= least]
    return alive


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if percent * max(len(a), len(b)) > 100 * min(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _survivors(batches, needed: list[int]):
    for batch in batches:
        if not batch.num_rows:
            continue
        a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(-1, HASHES) for c in ("sig_a", "sig_b"))
        alive = pa.array(plausible(a, b, needed))
        yield pa.RecordBatch.from_arrays([batch.column("a").take(alive), batch.column("b").take(alive)], names=["a", "b"])


def _confirmed(batches, percent: int):
    for batch in batches:
        good = [similar(np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64), percent) for x, y in zip(batch.column("set_a"), batch.column("set_b"), strict=True)]
        mask = pa.array(good, pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], names=["a", "b"])


def _sets(batches, size: int):
    for batch in batches:
        for some in slices(batch, "text"):
            sets = shingle_sets(text_bytes(some.column("text")), size)
            yield pa.RecordBatch.from_arrays([some.column("doc_id"), pa.array([s.tobytes() for s in sets], pa.binary())], names=["id", "shingles"])


def _across(frame: pd.DataFrame, needed: list[int], percent: int) -> pd.DataFrame:
    """Links between members of one block pair that are in different components, confirmed on full sets."""
    ids, home = frame["id"].to_numpy(), {}
    signatures = np.frombuffer(b"".join(frame["signature"]), np.uint32).reshape(-1, HASHES)
    sets = [np.frombuffer(s, np.uint64) for s in frame["shingles"]]
    names = frame["component"].tolist()

    def root(c):
        while home.get(c, c) != c:
            home[c] = home.get(home[c], home[c])
            c = home[c]
        return c

    links = []
    side = frame["block"].to_numpy()
    split = len(set(side.tolist())) > 1
    for i in range(len(ids)):
        others = np.arange(i)
        if split:
            others = others[side[:i] != side[i]]
        mine = root(names[i])
        others = others[[root(names[j]) != mine for j in others]] if len(others) else others
        if not len(others):
            continue
        for j in others[plausible(signatures[i], signatures[others], needed)]:
            if root(names[i]) != root(names[j]) and similar(sets[i], sets[j], percent):
                links.append((ids[j], ids[i]))
                home[root(names[i])] = root(names[j])
    return pd.DataFrame(links, columns=["a", "b"], dtype="int64")


def components(links: DataFrame) -> DataFrame:
    """(id, component): the smallest id reachable over ``links`` (a, b), for every id that has one.

    Labels go to the least neighbour, hook their roots and jump to the label of their
    label, so the rounds grow with the logarithm of the longest chain.
    """
    edges = stage(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = stage(edges.groupBy(F.col("a").alias("id")).agg(F.least(F.first("a"), F.min("b")).alias("component")), "labels")
    while labels.head(1):
        near = edges.join(labels.select(F.col("id").alias("b"), "component"), "b").groupBy(F.col("a").alias("id")).agg(F.min("component").alias("near"))
        lowered = labels.join(near, "id").select("id", "component", F.least("component", "near").alias("low"))
        hooked = lowered.groupBy(F.col("component").alias("id")).agg(F.min("low").alias("hook"))
        moved = stage(lowered.join(hooked, "id", "left").select("id", F.col("component").alias("was"), F.least("low", F.coalesce("hook", "low")).alias("component")), "moved")
        jumped = moved.join(moved.select(F.col("id").alias("component"), F.col("component").alias("next")), "component").select("id", "was", F.least("component", "next").alias("component"))
        jumped = stage(jumped, "labels")
        labels = jumped.select("id", "component")
        if not jumped.where("was != component").head(1):
            break
    return labels


class NearDuplicates:
    """The staged tables of one run."""

    def __init__(self, docs: DataFrame, size: int = 2, percent: int = 80, miss: float = 1e-6):
        self.size, self.percent = size, percent
        self.needed = fewest_matches(percent / 100, miss)
        self.docs = thin(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
        with_hash = self.docs.withColumn("row_hash", F.xxhash64("text"))
        self.signed = stage(with_hash.mapInArrow(lambda b: _signed(b, size), "doc_id long, row_hash long, n_shingles long, print_a long, print_b long, signature binary"), "signed")

    def sets_of(self, ids: DataFrame) -> DataFrame:
        """(id, shingles) of all ``ids``, and where these are many of some others, which the joins that follow leave out."""
        size = self.size
        chosen = near_ids(self.docs, "doc_id", ids)
        return stage(chosen.mapInArrow(lambda b: _sets(b, size), "id long, shingles binary").dropDuplicates(["id"]), "sets")

    def confirm(self, pairs: DataFrame, signatures: DataFrame) -> DataFrame:
        """The pairs (a, b) whose full sets are similar enough."""
        needed, percent = self.needed, self.percent
        sides = [signatures.select(F.col("id").alias(c), F.col("signature").alias(f"sig_{c}")) for c in "ab"]
        survivors = stage(pairs.join(sides[0], "a").join(sides[1], "b").select("a", "b", "sig_a", "sig_b").mapInArrow(lambda b: _survivors(b, needed), "a long, b long"), "survivors")
        wanted = stage(survivors.select(F.explode(F.array("a", "b")).alias("wanted")).distinct(), "wanted")
        sets = self.sets_of(wanted)
        sides = [sets.select(F.col("id").alias(c), F.col("shingles").alias(f"set_{c}")) for c in "ab"]
        return survivors.join(sides[0], "a").join(sides[1], "b").select("a", "b", "set_a", "set_b").mapInArrow(lambda b: _confirmed(b, percent), "a long, b long")

    def across(self, live: DataFrame, homes: DataFrame, signatures: DataFrame) -> DataFrame:
        """Links that the first pass missed: buckets with several components, block by block."""
        needed, percent = self.needed, self.percent
        placed = live.join(homes, "id", "left").withColumn("component", F.coalesce("component", "id"))
        by = placed.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("n"))
        mixed = by.groupBy("bucket").agg(F.max_by("component", "n").alias("top"), F.max("n").alias("majors"), F.sum("n").alias("members")).where("members > 2 and majors < members")
        members = stage(placed.select("bucket", "id", "component").join(mixed, "bucket"), "mixed")
        sets = self.sets_of(stage(members.select(F.col("id").alias("wanted")).distinct(), "wanted"))
        # Members of a bucket's largest component need no comparison with each other: they lie in one
        # block each, once per block of the others; only the others are dealt to many blocks.
        major_blocks, minor_blocks = F.ceil(F.col("majors") / BLOCK).cast("int"), F.ceil((F.col("members") - F.col("majors")) / BLOCK).cast("int")
        is_major = F.col("component") == F.col("top")
        own = F.pmod(F.xxhash64("id"), F.when(is_major, major_blocks).otherwise(minor_blocks)).cast("int")
        dealt = members.select("bucket", "id", "component", is_major.alias("major"), own.alias("own"), major_blocks.alias("majors"), minor_blocks.alias("minors"))
        upto = lambda n: F.sequence(F.lit(0), n - 1)
        place = lambda kind, low, high, side: F.struct(F.lit(kind).alias("kind"), low.alias("low"), high.alias("high"), side.alias("block"))
        with_minors = F.transform(upto(F.col("minors")), lambda j: place(0, F.col("own"), j, F.lit(-1)))
        with_majors = F.transform(upto(F.col("majors")), lambda i: place(0, i, F.col("own"), F.col("own")))
        among = F.transform(upto(F.col("minors")), lambda j: place(1, F.least("own", j), F.greatest("own", j), F.col("own")))
        spread = dealt.select("bucket", "id", "component", F.explode(F.when(F.col("major"), with_minors).otherwise(F.concat(with_majors, among))).alias("at")).select("bucket", "at.*", "id", "component")
        full = spread.join(signatures, "id").join(sets, "id")
        return full.groupBy("bucket", "kind", "low", "high").applyInPandas(lambda f: _across(f, needed, percent), "a long, b long")

    def classes(self) -> DataFrame:
        """(print_a, print_b, n_shingles, component) of every class of equal sets."""
        reps = stage(self.signed.where("n_shingles > 0").groupBy("print_a", "print_b", "n_shingles").agg(F.min("doc_id").alias("id")), "classes")
        chosen = reps.where("id is not null").select(F.col("id").alias("doc_id"), "print_a", "print_b", "n_shingles")
        signatures = stage(self.signed.join(chosen, ["doc_id", "print_a", "print_b", "n_shingles"], "left_semi").select(F.col("doc_id").alias("id"), "signature").dropDuplicates(["id"]), "signatures")
        banded = signatures.mapInArrow(_bands, "bucket long, id long")
        # A few orders of the ids: members of a tight group meet the same few pivots in all their bands, not one per band.
        turn = F.xxhash64("id", F.pmod("bucket", F.lit(PIVOT_ORDERS)))
        shared = banded.groupBy("bucket").agg(F.count(F.lit(1)).alias("members"), F.min_by("id", turn).alias("pivot")).where("members > 1")
        live = stage(banded.join(shared, "bucket"), "live")
        pairs = live.where("id != pivot").select(F.least("id", "pivot").alias("a"), F.greatest("id", "pivot").alias("b")).distinct()
        homes = components(stage(self.confirm(pairs, signatures), "links"))
        more = stage(self.across(live.select("bucket", "id"), homes, signatures), "links")
        if more.head(1):
            ends = [homes.select(F.col("id").alias(c), F.col("component").alias(f"c_{c}")) for c in "ab"]
            raised = more.join(ends[0], "a", "left").join(ends[1], "b", "left").select(F.coalesce("c_a", "a").alias("a"), F.coalesce("c_b", "b").alias("b"))
            top = components(raised.where("a != b")).select(F.col("id").alias("component"), F.col("component").alias("top"))
            known = homes.unionByName(top.select(F.col("component").alias("id"), "component").join(homes.select("id"), "id", "left_anti"))
            homes = stage(known.join(top, "component", "left").select("id", F.coalesce("top", "component").alias("component")), "labels")
        return stage(reps.join(homes, "id", "left").select("print_a", "print_b", "n_shingles", F.coalesce("component", "id").alias("component")), "classes")

    def verdicts(self) -> DataFrame:
        """Per document: doc_id, row_hash, n_shingles, component_id, kept."""
        thin_rows = self.signed.select("doc_id", "row_hash", "n_shingles", "print_a", "print_b")
        joined = thin_rows.join(self.classes(), ["print_a", "print_b", "n_shingles"], "left")
        named = joined.select("doc_id", "row_hash", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))
        return named.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, miss: float = 1e-6) -> DataFrame:
    return NearDuplicates(docs, size, percent, miss).verdicts().drop("row_hash")


def drop_near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, miss: float = 1e-6) -> DataFrame:
    """``docs`` with the document of the smallest doc_id of every group; all columns as they were."""
    verdicts = NearDuplicates(docs, size, percent, miss).verdicts()
    gone_id, gone_hash = free_names(docs.columns, ["gone_id", "gone_hash"])
    gone = stage(verdicts.where(~F.col("kept")).select(F.col("doc_id").alias(gone_id), F.col("row_hash").alias(gone_hash)).distinct(), "gone")
    return without(docs, "doc_id", gone, lambda rows: ~(F.xxhash64(rows["text"]) != F.col(gone_hash)))


def op7_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), size=2)
