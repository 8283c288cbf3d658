"""Benchmark decontamination by multi-pattern search over words (Wu-Manber).

Patterns are the windows of ``window`` consecutive words of every benchmark item;
an item of fewer words is one shorter window.  Patterns of one length share sorted
arrays of 64-bit word hashes:

* the shift of every two-word block: how far the nearest end of a pattern is.  A text
  is probed at every (length - 1)-th word, so every window covers one probed block: an
  unknown block skips all ends up to the next probe, a known one the ends nearer than
  its shift;
* at the ends that are left, the suffix block must have shift 0 and the hash of the
  whole window selects a bucket of patterns;
* the words of the window are compared with those of the bucket's patterns, byte by byte.

All texts of a slice are searched at once.  The items are cut on the executors in
pieces that overlap by a window less one word, and searched in blocks of about
``BLOCK_BYTES`` of their text, one pass over the documents for each: only one block
is broadcast at a time, as arrays of about 24 bytes a word and 9 bytes a two-word
block.  A larger benchmark takes more passes, never a cut.

Defined results: null texts have no words; a document without words is clean; items
without words match nothing; equal items and repeated rows each count under their
own item_id; a null item_id is the empty string; an empty benchmark leaves
everything clean; texts and items of any length are searched whole; extra columns
pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import FOLD, annotate, free_names, hashed_words_at, mix64, stage, table, text_bytes, thin

#: Fixed by the contract: words are runs of ASCII digits and letters and of all bytes over 0x7F; A-Z folds.
_FOLDED = bytes(b + 32 if 0x41 <= b <= 0x5A else b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))
_IN_WORD = np.frombuffer(_FOLDED, np.uint8) != 0x20
_STEP = np.uint64(0x9E3779B97F4A7C15)

#: Item text that one pass searches for, and words of one piece of an item.
BLOCK_BYTES = 16 << 20
PIECE_WORDS = 50_000


def _blocks(words: np.ndarray, size: int) -> np.ndarray:
    """Hash of the ``size`` (1 or 2) words that end at each word."""
    if size == 1 or not len(words):
        return words
    with np.errstate(over="ignore"):
        return mix64(np.concatenate([words[:1], words[:-1]]) * _STEP + words)


def _windows(words: np.ndarray, first: np.ndarray, length: int) -> np.ndarray:
    """Hash of the ``length`` words from each of the ``first`` words on."""
    out = np.zeros(len(first), np.uint64)
    with np.errstate(over="ignore"):
        for j in range(length):
            out = mix64(out * _STEP + words[first + j])
    return out


def _spelled(text: bytes, begin: int, end: int) -> list[bytes]:
    return text[begin:end].translate(_FOLDED).split()


class Patterns:
    """All patterns of one length in one block of items."""

    def __init__(self, length: int, pieces: list[bytes], items: np.ndarray):
        self.length, self.block = length, min(2, length)
        self.far = max(1, length - 1)
        words, counts, begin, end = hashed_words_at(pieces, _IN_WORD, FOLD)
        owner = np.repeat(np.arange(len(counts)), counts)
        place = np.arange(len(words)) - np.repeat(np.cumsum(counts) - counts, counts)
        first = np.flatnonzero(place + length <= counts[owner])
        keys = _windows(words, first, length)
        order = np.argsort(keys, kind="stable")
        first = first[order]
        self.text = b"\n".join(pieces)
        self.keys, self.items = keys[order], items[owner[first]].astype(np.int32)
        self.begin, self.end = begin[first].astype(np.int32), end[first + length - 1].astype(np.int32)
        inside = np.flatnonzero(place >= self.block - 1)
        blocks, shifts = _blocks(words, self.block)[inside], np.maximum(length - 1 - place[inside], 0).astype(np.uint8)
        order = np.lexsort((shifts, blocks))
        blocks, shifts = blocks[order], shifts[order]
        least = np.concatenate([[True], blocks[1:] != blocks[:-1]]) if len(blocks) else np.zeros(0, bool)
        self.blocks, self.shifts = blocks[least], shifts[least]

    def _shift(self, wanted: np.ndarray) -> np.ndarray:
        """Shift of each block; ``far`` where no pattern has it."""
        at = np.minimum(np.searchsorted(self.blocks, wanted), len(self.blocks) - 1)
        return np.where(self.blocks[at] == wanted, self.shifts[at], self.far).astype(np.int64)

    def search(self, words: np.ndarray, owner: np.ndarray, spelled) -> list[tuple[int, list[int]]]:
        """(first word, items) of every occurrence; ``spelled(first)`` gives the words of a window of the text."""
        if not len(words) or not len(self.keys):
            return []
        blocks = _blocks(words, self.block)
        probes = np.arange(0, len(words), self.far)
        shift = self._shift(blocks[probes])
        probes, shift = probes[shift < self.far], shift[shift < self.far]
        left = self.far - shift
        ends = np.repeat(probes + shift, left) + np.arange(left.sum()) - np.repeat(np.cumsum(left) - left, left)
        ends = ends[(ends >= self.length - 1) & (ends < len(words))]
        ends = ends[owner[ends] == owner[ends - self.length + 1]]
        ends = ends[self._shift(blocks[ends]) == 0]
        first = ends - self.length + 1
        keys = _windows(words, first, self.length)
        low, high = np.searchsorted(self.keys, keys, side="left"), np.searchsorted(self.keys, keys, side="right")
        found, known = [], {}
        for i in np.flatnonzero(high > low).tolist():
            bucket = known.get(low[i])
            if bucket is None:
                bucket = known[low[i]] = {}
                for at in range(low[i], high[i]):
                    bucket.setdefault(tuple(_spelled(self.text, self.begin[at], self.end[at])), set()).add(int(self.items[at]))
            items = bucket.get(tuple(spelled(int(first[i]), self.length)))
            if items:
                found.append((int(first[i]), items))
        return found


def pattern_tables(pieces: list[tuple[str, int, bytes]]) -> tuple[list[str], list[Patterns]]:
    """Item names and the patterns by length of (item, length, text) pieces."""
    names = sorted({item for item, _, _ in pieces})
    index = {name: i for i, name in enumerate(names)}
    by: dict[int, list] = {}
    for item, length, text in pieces:
        by.setdefault(length, []).append((index[item], text))
    return names, [Patterns(length, [t for _, t in some], np.array([i for i, _ in some])) for length, some in sorted(by.items())]


def _pieces(batches, window: int):
    for batch in batches:
        for item, text in zip(batch.column("item").to_pylist(), text_bytes(batch.column("text")), strict=True):
            _, counts, begin, end = hashed_words_at([text], _IN_WORD, FOLD)
            n = int(counts[0])
            length = min(window, n)
            for a in range(0, n - length + 1 if n else 0, PIECE_WORDS):
                piece = text[begin[a] : end[min(a + PIECE_WORDS + length - 1, n) - 1]]
                yield pa.RecordBatch.from_arrays([pa.array([item]), pa.array([length], pa.int32()), pa.array([piece], pa.binary())], names=["item", "length", "piece"])


def _scan(batch, names: list[str], tables: list[Patterns], earlier: list[str]):
    """Words, hits, spans and items of each text, with those of ``earlier`` passes."""
    texts = text_bytes(batch.column("text"))
    words, counts, begin, end = hashed_words_at(texts, _IN_WORD, FOLD)
    joined = b"\n".join(texts)
    owner = np.repeat(np.arange(len(counts)), counts)
    edge = np.zeros(len(words) + 1, np.int64)
    found: list[set] = [set() for _ in texts]
    base = np.cumsum(counts) - counts
    if earlier:
        for row, (spans, items) in enumerate(zip(batch.column(earlier[2]).to_pylist(), batch.column(earlier[3]).to_pylist(), strict=True)):
            found[row].update(items)
            for span in spans:
                edge[base[row] + span["first"]] += 1
                edge[base[row] + span["after"]] -= 1
    for patterns in tables:
        for first, items in patterns.search(words, owner, lambda a, n: _spelled(joined, begin[a], end[a + n - 1])):
            edge[first] += 1
            edge[first + patterns.length] -= 1
            found[owner[first]].update(names[i] for i in items)
    hit = np.cumsum(edge)[:-1] > 0
    same = np.concatenate([[False], (owner[1:] == owner[:-1])]) if len(owner) else np.zeros(0, bool)
    starts = np.flatnonzero(hit & ~(same & np.concatenate([[False], hit[:-1]]))) if len(hit) else np.zeros(0, np.int64)
    last = np.flatnonzero(hit & ~np.concatenate([same[1:] & hit[1:], [False]])) if len(hit) else np.zeros(0, np.int64)
    spans: list[list] = [[] for _ in texts]
    for a, b in zip(starts.tolist(), last.tolist(), strict=True):
        row = owner[a]
        spans[row].append({"first": a - base[row], "after": b + 1 - base[row]})
    pair = pa.struct([("first", pa.int32()), ("after", pa.int32())])
    hits = np.bincount(owner[hit], minlength=len(texts)) if len(hit) else np.zeros(len(texts), np.int64)
    return [pa.array(counts, pa.int64()), pa.array(hits, pa.int64()), pa.array(spans, pa.list_(pair)), pa.array([sorted(f) for f in found], pa.list_(pa.string()))]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 13) -> tuple[DataFrame, list[str]]:
    """``docs`` with n_words, n_hit, hit_spans (word positions) and hit_items; and the names these columns got."""
    spark = docs.sparkSession
    items = thin(benchmark, "item_id", "text").select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), F.coalesce("text", F.lit("")).alias("text"))
    pieces = stage(items.mapInArrow(lambda batches: _pieces(batches, window), "item string, length int, piece binary"), "pieces")
    blocks = -(-(pieces.agg(F.sum(F.octet_length("piece"))).first()[0] or 0) // BLOCK_BYTES) or 1
    fields = "n_words long, n_hit long, hit_spans array<struct<first:int,after:int>>, hit_items array<string>"
    found, names = docs, []
    for block in range(blocks):
        rows = pieces.where(F.pmod(F.xxhash64("item", "piece"), F.lit(blocks)) == block).toArrow().to_pylist()
        shared = spark.sparkContext.broadcast(pattern_tables([(r["item"], r["length"], r["piece"]) for r in rows]))
        again, new = annotate(found, lambda batch, s=shared, e=names: _scan(batch, *s.value, e), fields)
        found, names = again.drop(*names), new
        if block + 1 < blocks:
            found = stage(found, "scanned")
    # Several passes leave names that only stepped aside for each other.
    names = free_names(docs.columns, ["n_words", "n_hit", "hit_spans", "hit_items"])
    return found.toDF(*docs.columns, *names), names


def is_contaminated(n_words: F.Column, n_hit: F.Column) -> F.Column:
    """The contract's rule: at least one word in twenty is hit."""
    return (n_hit > 0) & (20 * n_hit >= n_words)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 13) -> DataFrame:
    found, names = contamination(docs, benchmark, window)
    return found.where(~is_contaminated(F.col(names[0]), F.col(names[1]))).drop(*names)


def op9_decontamination(spark, sf_dir: str) -> DataFrame:
    docs = thin(table(spark, sf_dir, "documents"), "doc_id", "text")
    found, (n_words, n_hit, _, hit_items) = contamination(docs, table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", n_words, n_hit, F.size(hit_items).cast("long").alias("n_items"), F.sha2(F.array_join(hit_items, ",").cast("binary"), 256).alias("items_sha256"), is_contaminated(F.col(n_words), F.col(n_hit)).alias("contaminated")
    )
