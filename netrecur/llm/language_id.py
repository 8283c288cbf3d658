"""Language identification with bit-sliced Bloom filters over character n-grams.

One filter per language, stored bit-sliced: a slot holds one bit per language, in as
many 64-bit words as the languages need, so one look-up of a gram's slots, and-ed,
gives the mask of all languages that have it.  Per text and language the set bits are counted (a popcount per bit slice),
corrected for the share of false positives that each filter's fill implies, and
the language with the largest corrected count wins.

A gram belongs to a language if at least ``LEAST_SHARE`` of the language's training
documents have it, and a share of at least ``KEEP_SHARE`` of its largest share in any
language.  Every such gram goes into the filters: they have at most ``MOST_BITS`` slots
a word, built on the executors, and where they are crowded the corrected counts take
the false positives out.  Learning uses documents outside the held-out fifth with a
language and a letter, about ``DOCS_PER_LANGUAGE`` of each language (by hash of doc_id,
whole texts), and every language with a training row is learned.

Defined results: null texts and texts without a letter are ``und`` with score 0; a
text none of whose grams is known gets the most frequent language with that
language's share; without training rows every text is ``und``; ties go to the
language first in order of name; repeated rows are judged alike; texts of any length are
read whole; an empty table gives an empty result; extra columns pass through.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import annotate, held_out, mix64, slices, stage, table, thin
from netrecur.llm.fitting import share

DOCS_PER_LANGUAGE = 2_000
LEAST_SHARE = 0.001
MOST_BITS = 23
KEEP_SHARE = 0.25
SIZES = (2, 3, 4, 5)
PROBES = 3

#: A letter of any script.
_LETTER = re.compile(r"[^\W\d_]")
#: Bytes of letters stay, all others become one space.
_KEPT = np.full(256, 0x20, np.uint8)
_KEPT[0x61:0x7B] = np.arange(0x61, 0x7B)
_KEPT[0x80:] = np.arange(0x80, 0x100)


def grams(text: str) -> np.ndarray:
    """64-bit codes of the byte n-grams of the lower-cased letters, spaces marking the ends of words."""
    raw = _KEPT[np.frombuffer(f" {text.lower()} ".encode(), np.uint8)]
    kept = np.ones(len(raw), bool)
    kept[1:] = (raw[1:] != 0x20) | (raw[:-1] != 0x20)
    raw = raw[kept].astype(np.uint64)
    out, code = [], raw
    for n in range(2, max(SIZES) + 1):
        if len(code) < 2:
            break
        code = (code[:-1] << np.uint64(8)) | raw[n - 1 :]
        if n in SIZES:
            out.append(code | np.uint64(n << 56))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def probes(codes: np.ndarray, bits: int):
    """The slots of each code, one array per probe."""
    with np.errstate(over="ignore"):
        for i in range(PROBES):
            yield (mix64(codes + np.uint64(i + 1) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)).astype(np.int64)


class SlicedFilters:
    """Bloom filters of any number of languages, bit-sliced; ``masks`` has a row of 64-bit words per code."""

    def __init__(self, languages: list[str], shares: list[float], slots: np.ndarray):
        self.languages, self.shares, self.slots = languages, np.array(shares), slots
        self.bits = slots.shape[1].bit_length() - 1
        one = np.uint64(1)
        fill = np.array([((slots[i // 64] >> np.uint64(i % 64)) & one).mean() for i in range(len(languages))])
        self.chance = fill**PROBES

    def masks(self, codes: np.ndarray) -> np.ndarray:
        found = np.full((len(self.slots), len(codes)), 0xFFFFFFFFFFFFFFFF, np.uint64)
        for probe in probes(codes, self.bits):
            found &= self.slots[:, probe]
        return found

    def decide(self, text: str | None) -> tuple[str, float]:
        if not text or not self.languages or not _LETTER.search(text):
            return "und", 0.0
        codes = grams(text)
        masks = self.masks(codes)
        hits = np.array([np.count_nonzero(masks[i // 64] & np.uint64(1 << i % 64)) for i in range(len(self.languages))])
        own = np.maximum(hits - len(codes) * self.chance, 0) / np.maximum(1 - self.chance, 1e-9)
        if not own.any():
            own = self.shares
        # Ahead of the field: counts relative to the best, sharpened so that a clear lead is near 1.
        weight = (own / own.max()) ** 4
        best = int(np.argmax(own))
        return self.languages[best], float(weight[best] / weight.sum())


def _gram_counts(batches, place: dict[str, int]):
    """Distinct grams of each training document, counted by language."""
    for batch in batches:
        for some in slices(batch, "text"):
            by: dict[int, list] = {}
            for text, lang in zip(some.column("text").to_pylist(), some.column("lang").to_pylist(), strict=True):
                by.setdefault(place[lang], []).append(np.unique(grams(text)))
            for index, parts in by.items():
                codes, counts = np.unique(np.concatenate(parts), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(codes.view(np.int64)), pa.array(np.full(len(codes), index, np.int32)), pa.array(counts.astype(np.int64))], names=["gram", "place", "n"])


def _slots(batches, bits: int):
    """The slots that grams set: (slot, word of the mask, mask), combined within a batch."""
    for batch in batches:
        if not batch.num_rows:
            continue
        codes, near = batch.column("gram").to_numpy().view(np.uint64), batch.column("near")
        owner, places = np.repeat(np.arange(len(codes)), near.value_lengths().to_numpy()), near.flatten().to_numpy()
        masks = np.uint64(1) << (places % 64).astype(np.uint64)
        for probe in probes(codes, bits):
            keys = probe[owner] << 16 | places // 64
            order = np.argsort(keys, kind="stable")
            keys, starts = np.unique(keys[order], return_index=True)
            yield pa.RecordBatch.from_arrays([pa.array(keys >> 16), pa.array((keys & 0xFFFF).astype(np.int32)), pa.array(np.bitwise_or.reduceat(masks[order], starts).view(np.int64))], names=["slot", "row", "mask"])


def train(docs: DataFrame) -> SlicedFilters:
    """Filters from (doc_id, text, lang) rows outside the held-out fifth."""
    rows = thin(docs, "doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}") & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    languages = sorted(counts)
    if not languages:
        return SlicedFilters([], [], np.zeros((1, 1 << 10), np.uint64))
    place = {lang: i for i, lang in enumerate(languages)}
    fraction = F.create_map(*[F.lit(x) for lang in languages for x in (lang, min(1.0, DOCS_PER_LANGUAGE / counts[lang]))])[F.col("lang")]
    sample = stage(rows.where(share(F.col("doc_id"), fraction)).select("text", "lang"), "languages")
    sizes = {r["lang"]: r["n"] for r in sample.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    counted = sample.mapInArrow(lambda batches: _gram_counts(batches, place), "gram long, place int, n long")
    by_language = counted.groupBy("gram", "place").agg(F.sum("n").alias("n"))
    size = F.element_at(F.array(*[F.lit(float(max(sizes.get(lang, 0), 1))) for lang in languages]), F.col("place") + 1)
    # One row per gram: its languages within reach of its largest share.
    shared = by_language.withColumn("share", F.col("n") / size).where(F.col("share") >= LEAST_SHARE)
    folded = shared.groupBy("gram").agg(F.max("share").alias("top"), F.collect_list(F.struct("place", "share")).alias("all"))
    near = F.filter("all", lambda x: x["share"] >= KEEP_SHARE * F.col("top"))
    held = stage(folded.select("gram", F.transform(near, lambda x: x["place"]).alias("near")), "grams")
    bits = min(MOST_BITS, max(10, int(16 * max(held.count(), 1) - 1).bit_length()))
    # At most 2^MOST_BITS rows a word of the mask reach the driver.
    found = held.mapInArrow(lambda batches: _slots(batches, bits), "slot long, row int, mask long").groupBy("slot", "row").agg(F.bit_or("mask").alias("mask")).toArrow()
    slots = np.zeros((-(-len(languages) // 64), 1 << bits), np.uint64)
    slots[found.column("row").to_numpy(), found.column("slot").to_numpy()] = found.column("mask").to_numpy().view(np.uint64)
    total = sum(counts.values())
    return SlicedFilters(languages, [counts[lang] / total for lang in languages], slots)


def identify(docs: DataFrame, filters: SlicedFilters) -> tuple[DataFrame, list[str]]:
    """``docs`` with the predicted language and a score, and the names of these columns."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)

    def compute(batch):
        decided = [shared.value.decide(t) for t in batch.column("text").to_pylist()]
        return [pa.array([d[0] for d in decided], pa.string()), pa.array([d[1] for d in decided], pa.float64())]

    return annotate(docs, compute, "lang_pred string, score double")


def op3_language_id(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found, (lang, score) = identify(thin(docs, "doc_id", "text"), train(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.col(lang).alias("lang_pred"), F.col(score).alias("score"))
