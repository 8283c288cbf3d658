"""Shared pieces of the corpus operators: shared storage, staging, word scanning.

Nothing in here knows about one operator.  Everything that runs on executors
is module level, so Python workers that are reused keep their caches.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from netrecur.plans.storage import delete, shared_dir

#: One run of ASCII white space, as the data contract spells it.
SPACE_RUN = r"[\x20\x09-\x0D]+"


#: Names the staged tables of this driver process.
_RUN = uuid.uuid4().hex


def stage(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors.

    The tables stay until ``clear_staged``, as results that have not been read yet rest on them.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged-{_RUN}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def clear_staged(spark: SparkSession) -> None:
    """Delete all that this driver process has staged: to be called once the results have been written."""
    delete(spark, f"{shared_dir(spark)}/staged-{_RUN}")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def thin(docs: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, so extra columns never travel or clash."""
    return docs.select(*[F.col(f"`{c}`") for c in columns])


def held_out(doc_id: F.Column) -> F.Column:
    """True for the fifth of the documents that no model may learn from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def crc32(data: bytes) -> int:
    return zlib.crc32(data) & 0xFFFFFFFF


def slices(batch, text_column: str, limit: int = 1 << 20):
    """Row ranges of an Arrow batch that hold at most ``limit`` text bytes (one row at least)."""
    column = batch.column(text_column)
    start, held = 0, 0
    for row in range(batch.num_rows):
        size = len(column[row].as_buffer()) if column[row].is_valid else 0
        if row > start and held + size > limit:
            yield batch.slice(start, row - start)
            start, held = row, 0
        held += size
    if start < batch.num_rows:
        yield batch.slice(start)


def text_bytes(column) -> list[bytes]:
    """UTF-8 of every row of an Arrow string column; null is empty."""
    return [x or b"" for x in column.cast("binary").to_pylist()]


def mix64(x: np.ndarray) -> np.ndarray:
    """A public 64-bit finaliser (xor-shift-multiply), element by element."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE_CODES = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_POWERS = np.ones(1, np.uint64)
_BASE = np.uint64(0x9E3779B97F4A7C15)


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if n > len(_POWERS):
        with np.errstate(over="ignore"):
            _POWERS = np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(max(n, 64, 2 * len(_POWERS)), _BASE)]))
    return _POWERS


def hashed_words(texts: list[bytes], in_word: np.ndarray, fold: np.ndarray | None = None):
    """64-bit hash of every word of every text, and per text the count of words."""
    return hashed_words_at(texts, in_word, fold)[:2]


def hashed_words_at(texts: list[bytes], in_word: np.ndarray, fold: np.ndarray | None = None):
    """Hash of every word, words per text, and where each word begins and ends in the texts joined by a line feed.

    ``in_word`` tells by byte value what belongs to a word (a line feed does not),
    ``fold`` maps byte values first (lower-casing).  One pass of array operations over all texts.
    """
    joined = b"\n".join(texts)
    raw = np.frombuffer(joined, np.uint8)
    ends = np.cumsum([len(t) + 1 for t in texts])
    none = np.zeros(0, np.uint64), np.zeros(len(texts), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    if not len(raw):
        return none
    inside = in_word[raw]
    edge = np.diff(np.concatenate([[0], inside.view(np.int8), [0]]))
    begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if not len(begin):
        return none
    sizes = end - begin
    chars = raw[inside]
    if fold is not None:
        chars = fold[chars]
    first = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    place = np.arange(len(chars)) - np.repeat(first, sizes)
    with np.errstate(over="ignore"):
        hashes = mix64(np.add.reduceat(_BYTE_CODES[chars] * _powers(int(sizes.max()))[place], first) + sizes.astype(np.uint64))
    owner = np.searchsorted(ends, begin, side="right")
    return hashes, np.bincount(owner, minlength=len(texts)), begin, end


#: Byte tables.  ASCII white space ends a word; ASCII capitals fold to small letters.
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[[0x20, *range(0x09, 0x0E)]] = False
FOLD = np.arange(256, dtype=np.uint8)
FOLD[0x41:0x5B] += 0x20


def free_names(taken: list[str], wanted: list[str]) -> list[str]:
    """``wanted``, each lengthened by underscores until no column of ``taken`` has the name in any case."""
    used, out = {c.lower() for c in taken}, []
    for name in wanted:
        while name.lower() in used:
            name += "_"
        used.add(name.lower())
        out.append(name)
    return out


def annotate(docs: DataFrame, compute, fields: str) -> tuple[DataFrame, list[str]]:
    """``docs`` with the columns ``fields`` (DDL) that ``compute`` makes of every Arrow batch.

    ``compute(batch)`` returns one Arrow array per field.  New columns get free
    names, which are returned; all columns of ``docs`` pass through unchanged.
    """
    new = T._parse_datatype_string(fields)
    names = free_names(docs.columns, new.names)
    schema = T.StructType([*docs.schema.fields, *(T.StructField(n, f.dataType) for n, f in zip(names, new.fields, strict=True))])

    def run(batches):
        for batch in batches:
            for some in slices(batch, "text"):
                yield pa.RecordBatch.from_arrays([*some.columns, *compute(some)], names=[*some.schema.names, *names])

    return docs.mapInArrow(run, schema), names


#: Ids that may be broadcast: as a hash table some 100 bytes each, so 10 MB on the driver and on every executor.
BROADCAST_IDS = 100_000
#: More ids are broadcast as a bit table only: bits for each, and the most bits (16 MB).
ID_BITS, MOST_ID_BITS = 16, 1 << 27
#: Bits that one bitmap row of the built-in bitmap functions holds.
BUCKET_BITS = 32768


def bit_set(bitmap: str, position: str) -> F.Column:
    bit = F.expr(f"{position} % {BUCKET_BITS}")
    byte = F.conv(F.hex(F.substring(F.col(bitmap), F.expr(f"cast(({position} % {BUCKET_BITS}) div 8 + 1 as int)"), F.lit(1))), 16, 10).cast("int")
    return F.coalesce(F.getbit(byte, (bit % 8).cast("int")) == 1, F.lit(False))


def maybe_in(frame: DataFrame, key: str, ids: DataFrame, count: int) -> tuple[DataFrame, str]:
    """``frame`` with a boolean column (its name is returned): false only where ``key`` is none of the ``count`` ids.

    One bit by hash for every id, in a table of at most ``MOST_ID_BITS`` bits however many there are.
    """
    name, kind = ids.columns[0], ids.schema[0].dataType
    bits = min(MOST_ID_BITS, max(BUCKET_BITS, 1 << (max(count, 1) * ID_BITS - 1).bit_length()))
    place, bucket, bitmap, maybe = free_names(frame.columns, ["id_place", "id_bucket", "id_bitmap", "id_maybe"])
    at = lambda c: F.pmod(F.xxhash64(c.cast(kind)), F.lit(bits))
    table = ids.select(at(F.col(name)).alias(place)).groupBy(F.expr(f"{place} div {BUCKET_BITS}").alias(bucket)).agg(F.expr(f"bitmap_construct_agg({place} % {BUCKET_BITS})").alias(bitmap))
    placed = frame.withColumn(place, at(F.col(f"`{key}`")))
    probed = placed.join(F.broadcast(table), F.expr(f"{place} div {BUCKET_BITS}") == F.col(bucket), "left")
    return probed.select(*[F.col(f"`{c}`") for c in frame.columns], bit_set(bitmap, place).alias(maybe)), maybe


def near_ids(frame: DataFrame, key: str, ids: DataFrame) -> DataFrame:
    """The rows whose ``key`` is one of a staged table of ids; many ids let some others through, so a join must follow."""
    count = ids.count()
    if count <= BROADCAST_IDS:
        return frame.join(F.broadcast(ids), F.col(f"`{key}`") == F.col(ids.columns[0]), "left_semi")
    probed, maybe = maybe_in(frame, key, ids, count)
    return probed.where(F.col(maybe)).drop(maybe)


def without(frame: DataFrame, key: str, ids: DataFrame, same) -> DataFrame:
    """The rows that no row of a staged table of ids fits: its first column is ``key`` (null fits null) and ``same(frame)`` holds.

    Few ids are broadcast.  Of many only a bit table is, and only the rows that it cannot rule out are shuffled.
    """
    count = ids.count()
    if count <= BROADCAST_IDS:
        return frame.join(F.broadcast(ids), frame[key].eqNullSafe(F.col(ids.columns[0])) & same(frame), "left_anti")
    probed, maybe = maybe_in(frame, key, ids, count)
    clear, rest = probed.where(~F.col(maybe)).drop(maybe), probed.where(F.col(maybe)).drop(maybe)
    return clear.unionByName(rest.join(ids.hint("merge"), rest[key].eqNullSafe(F.col(ids.columns[0])) & same(rest), "left_anti"))


def collected(frame: DataFrame) -> dict[str, np.ndarray]:
    """Columns of a frame of bounded size as arrays, by Arrow: no row objects on the driver."""
    rows = frame.toArrow()
    return {name: rows.column(name).to_numpy() for name in rows.column_names}

