"""Token-id output: raw id payloads in shards, addressed by a minimal perfect hash.

File format.  A store is a folder of Parquet part files whose rows are shards in
ascending key order.  A shard row holds

* ``payload``: the ids of its documents one after another, little-endian unsigned 32-bit;
* ``seeds``: the minimal perfect hash: per bucket a seed (>= 0) or, as -1-slot, the slot of a lone key;
* ``prints``, ``keys``, ``offsets``, ``lengths``: per slot a 32-bit fingerprint of the key, the
  key (signed 64-bit) and its place in the payload in ids;
* ``part``, ``first_key``, ``last_key``, ``start``: which sorted part it belongs to, which keys
  it spans and how many ids of that part precede it.

A lookup hashes the key to its bucket, applies the seed, compares the stored
fingerprint, reads the one key of that slot and slices the payload: constant time, no
search, no scan.  Every shard is a row group of its own, so a lookup reads the shards
whose span of keys holds the key and skips the payload of all others.  Parquet rather
than bare files gives atomic commit and works on any store that Spark can write; the
payload column is exactly the raw id stream.

Defined results: null text is empty (only the end id); a null key is written as
the smallest key; rows that repeat a key are kept, each with an index entry of its
own (key and how many came before it); an empty table gives an empty store;
texts of any length are one entry, shards grow to hold them.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import crc32, mix64, shared_dir, slices, table, text_bytes, thin
from netrecur.llm.encoders import encoder, public_path

#: Ids after which a shard is closed.
SHARD_IDS = 1 << 20
FETCH_SPANS = 64
KEYS_PER_BUCKET = 4
NULL_KEY = -(1 << 63)
#: One shard per row group: the writer looks at the size after every row.
_ROW_GROUPS = {"parquet.block.size": str(1 << 20), "parquet.block.size.row.check.min": "1", "parquet.block.size.row.check.max": "1"}

_SHARD = "part int, shard int, first_key long, last_key long, start long, n_ids long, keys binary, seeds binary, prints binary, offsets binary, lengths binary, payload binary"


def _occurrences(keys: np.ndarray) -> np.ndarray:
    """How many equal keys precede each one; keys are sorted."""
    first = np.searchsorted(keys, keys, side="left")
    return np.arange(len(keys)) - first


def _key_hash(keys: np.ndarray, nth: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64(keys.view(np.uint64) ^ mix64(nth.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))


def _slot(hashes: np.ndarray, seeds: np.ndarray, n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return (mix64(hashes + (seeds.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD1342543DE82EF95)) % np.uint64(n)).astype(np.int64)


def build_index(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(seeds per bucket, slot per key, fingerprint per key) of sorted ``keys``: n keys on n slots."""
    n = len(keys)
    hashes = _key_hash(keys, _occurrences(keys))
    buckets = max(1, -(-n // KEYS_PER_BUCKET))
    of = ((hashes >> np.uint64(32)) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(of, kind="stable")
    sizes = np.bincount(of, minlength=buckets)
    begins = np.concatenate([[0], np.cumsum(sizes)])
    seeds, slots, taken = np.zeros(buckets, np.int32), np.zeros(n, np.int64), np.zeros(n, bool)
    tries = np.arange(64, dtype=np.int64)
    by_size = np.argsort(-sizes, kind="stable")
    for b in by_size[sizes[by_size] > 1]:
        members = order[begins[b] : begins[b + 1]]
        seed = 0
        while True:
            grid = _slot(hashes[members][:, None], (tries + seed)[None, :], n)
            free = ~taken[grid].any(axis=0)
            if len(members) > 1:
                ordered = np.sort(grid, axis=0)
                free &= (ordered[1:] != ordered[:-1]).all(axis=0)
            hit = np.flatnonzero(free)
            if len(hit):
                seeds[b], slots[members] = seed + hit[0], grid[:, hit[0]]
                taken[grid[:, hit[0]]] = True
                break
            seed += len(tries)
    lone = by_size[sizes[by_size] == 1]
    gaps = np.flatnonzero(~taken)[: len(lone)]
    seeds[lone] = -1 - gaps
    slots[order[begins[lone]]] = gaps
    return seeds, slots, (hashes & np.uint64(0xFFFFFFFF)).astype(np.uint32)


def look_up(keys: np.ndarray, nth: np.ndarray, seeds: np.ndarray, prints: np.ndarray) -> np.ndarray:
    """Slot of each key, -1 where the fingerprint tells that it is absent."""
    n = len(prints)
    if not n:
        return np.full(len(keys), -1)
    hashes = _key_hash(keys, nth)
    seed = seeds[((hashes >> np.uint64(32)) % np.uint64(len(seeds))).astype(np.int64)].astype(np.int64)
    slots = np.where(seed < 0, -1 - seed, _slot(hashes, np.maximum(seed, 0), n))
    return np.where(prints[slots] == (hashes & np.uint64(0xFFFFFFFF)).astype(np.uint32), slots, -1)


def _shards(batches, path: str, end_id: int):
    """Sorted (key, text) batches of one part to shard rows."""
    from pyspark import TaskContext

    part, number, start = TaskContext.get().partitionId(), 0, 0
    end = np.array([end_id], "<u4").tobytes()
    keys: list[int] = []
    payloads: list[bytes] = []
    held = 0

    def close():
        nonlocal number, start, keys, payloads, held
        k = np.array(keys, np.int64)
        sizes = np.array([len(p) // 4 for p in payloads], np.int64)
        seeds, slots, prints = build_index(k)
        by_slot = np.argsort(slots)
        offsets = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        row = [[part], [number], [int(k[0])], [int(k[-1])], [start], [int(sizes.sum())], [k[by_slot].tobytes()], [seeds.tobytes()], [prints[by_slot].tobytes()], [offsets[by_slot].tobytes()], [sizes[by_slot].tobytes()], [b"".join(payloads)]]
        types = [pa.int32(), pa.int32(), *[pa.int64()] * 4, *[pa.binary()] * 6]
        out = pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, types, strict=True)], names=[c.split()[0] for c in _SHARD.split(", ")])
        number, start, keys, payloads, held = number + 1, start + int(sizes.sum()), [], [], 0
        return out

    for batch in batches:
        for some in slices(batch, "text"):
            texts = text_bytes(some.column("text"))
            ids = [NULL_KEY if k is None else k for k in some.column("key").to_pylist()]
            for key, found in zip(ids, encoder(path).encode(texts), strict=True):
                keys.append(key)
                payloads.append(found + end)
                held += len(found) // 4 + 1
                if held >= SHARD_IDS:
                    yield close()
    if keys:
        yield close()


def write_store(docs: DataFrame, tokenizer_path: str, end_id: int, folder: str | None = None, key: str = "doc_id", text: str = "text") -> str:
    """Encode ``docs`` in ascending key order and write the store; returns its folder."""
    spark = docs.sparkSession
    folder = folder or f"{shared_dir(spark)}/token-store-{uuid.uuid4().hex}"
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = docs.select(F.col(f"`{key}`").cast("long").alias("key"), F.col(f"`{text}`").alias("text"))
    ordered = keyed.repartitionByRange(parts, "key").sortWithinPartitions("key")
    ordered.mapInArrow(lambda batches: _shards(batches, tokenizer_path, end_id), _SHARD).write.options(**_ROW_GROUPS).parquet(folder)
    return folder


def open_store(spark, folder: str) -> DataFrame:
    """Shard rows with ``base``: the ids of all parts before the shard's own.

    Parts are as many as shuffle partitions, a bounded number, so their totals
    may pass through the driver.
    """
    shards = spark.read.schema(_SHARD).parquet(folder)
    totals = sorted(shards.groupBy("part").agg(F.min("first_key").alias("k"), F.sum("n_ids").alias("n")).collect(), key=lambda r: (r.k, r.part))
    ends = np.cumsum([0, *[r.n for r in totals]]).tolist()
    bases = spark.createDataFrame([(r.part, b) for r, b in zip(totals, ends, strict=False)], "part int, base long")
    return shards.join(F.broadcast(bases), "part")


def _entries(batches, keep_ids: bool):
    for batch in batches:
        for row in range(batch.num_rows):
            at = {c: batch.column(c)[row] for c in ("start", "base", "keys", "seeds", "prints", "offsets", "lengths", "payload")}
            numbers = {c: np.frombuffer(at[c].as_buffer(), t) for c, t in (("keys", np.int64), ("seeds", np.int32), ("prints", np.uint32), ("offsets", np.int64), ("lengths", np.int64))}
            keys = np.sort(numbers["keys"])
            slots = look_up(keys, _occurrences(keys), numbers["seeds"], numbers["prints"])
            if (slots < 0).any() or (numbers["keys"][slots] != keys).any():
                raise ValueError("index and keys of a shard disagree")
            offsets, lengths = numbers["offsets"][slots], numbers["lengths"][slots]
            payload = memoryview(at["payload"].as_buffer())
            raw = [payload[4 * o : 4 * (o + n)] for o, n in zip(offsets.tolist(), lengths.tolist(), strict=True)]
            out = {
                "doc_id": pa.array(keys, pa.int64(), mask=keys == NULL_KEY),
                "start": pa.array(offsets + (at["start"].as_py() + at["base"].as_py()), pa.int64()),
                "n_tokens": pa.array(lengths, pa.int64()),
                "ids_crc32": pa.array([crc32(x) for x in raw], pa.int64()),
            }
            if keep_ids:
                out["ids"] = pa.array([bytes(x) for x in raw], pa.binary())
            yield pa.RecordBatch.from_pydict(out)


def read_store(spark, folder: str, keep_ids: bool = False) -> DataFrame:
    """Every document of a store, found through the index: doc_id, start, n_tokens, ids_crc32 (and ids)."""
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * keep_ids
    return open_store(spark, folder).drop("part", "shard", "first_key", "last_key", "n_ids").mapInArrow(lambda batches: _entries(batches, keep_ids), schema)


def fetch(spark, folder: str, keys: list[int]) -> DataFrame:
    """Ids of the stated keys (first occurrence of each): key, ids.

    Shards that span none of the keys are neither read nor opened: the spans of the
    keys, at most ``FETCH_SPANS`` of them, are pushed to the scan.
    """
    wanted = np.array(sorted(set(keys)), np.int64)

    def find(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                own, seeds, prints, offsets, lengths = (np.frombuffer(batch.column(c)[row].as_buffer(), t) for c, t in (("keys", np.int64), ("seeds", np.int32), ("prints", np.uint32), ("offsets", np.int64), ("lengths", np.int64)))
                first, last = batch.column("first_key")[row].as_py(), batch.column("last_key")[row].as_py()
                asked = wanted[np.searchsorted(wanted, first) : np.searchsorted(wanted, last, side="right")]
                slots = look_up(asked, np.zeros(len(asked), np.int64), seeds, prints)
                payload = memoryview(batch.column("payload")[row].as_buffer())
                found = [(int(k), bytes(payload[4 * offsets[s] : 4 * (offsets[s] + lengths[s])])) for k, s in zip(asked, slots, strict=True) if s >= 0 and own[s] == k]
                yield pa.RecordBatch.from_pydict({"key": pa.array([k for k, _ in found], pa.int64()), "ids": pa.array([x for _, x in found], pa.binary())})

    spans = F.lit(False)
    for some in np.array_split(wanted, min(FETCH_SPANS, max(1, len(wanted)))) if len(wanted) else ():
        spans = spans | ((F.col("first_key") <= int(some[-1])) & (F.col("last_key") >= int(some[0])))
    return spark.read.schema(_SHARD).parquet(folder).where(spans).select("first_key", "last_key", "keys", "seeds", "prints", "offsets", "lengths", "payload").mapInArrow(find, "key long, ids binary")


def op5_token_store(spark, sf_dir: str) -> DataFrame:
    docs = thin(table(spark, sf_dir, "documents"), "doc_id", "text")
    return read_store(spark, write_store(docs, public_path("word_bpe_49k.json"), end_id=1))
