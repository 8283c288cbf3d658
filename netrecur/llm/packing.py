"""Best-fit packing of documents into fixed-length sequences, with swap-based local search.

Only lengths decide a packing, and there are at most ``capacity`` of them, so the
plan is made from the histogram of piece lengths: bins with the same content are
one class with a multiplicity.  Best fit decreasing makes the first classes;
local search then moves one piece, exchanges one for one or two for one between
underfull classes, each step raising the sum of squared fills, until nothing improves
or no packing could have fewer bins.  Plan size depends on ``capacity``, never on the
data; the index of partners takes 4 * ``capacity``^2 bytes of the driver.

Pieces are matched to the plan by their rank among the pieces of their length: a
rank inside the encoding task plus the offset of that task, so no length, however
frequent, is sorted or numbered in one task.

Defined results: null text is empty (one piece of the end id alone); a document
longer than the capacity is cut so that all its pieces but the first are full;
repeated rows and doc_ids are packed as rows of their own; an empty table gives
an empty result.
"""

from __future__ import annotations

import bisect
import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netrecur.llm.common import crc32, slices, stage, table, text_bytes, thin
from netrecur.llm.encoders import encoder, public_path

Content = tuple[tuple[int, int], ...]  # (length, pieces of it), longest first


class Bins:
    """Classes of equal bins: content and how many bins have it."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.count: dict[Content, int] = {}

    def add(self, content: Content, n: int) -> None:
        if n and content:
            self.count[content] = self.count.get(content, 0) + n

    def take(self, content: Content, n: int) -> None:
        self.count[content] -= n
        if not self.count[content]:
            del self.count[content]

    def room(self, content: Content) -> int:
        return self.capacity - sum(size * n for size, n in content)



def changed(content: Content, out: tuple[int, ...] = (), into: tuple[int, ...] = ()) -> Content:
    held = dict(content)
    for size in out:
        held[size] -= 1
    for size in into:
        held[size] = held.get(size, 0) + 1
    return tuple(sorted(((s, n) for s, n in held.items() if n), reverse=True))


def best_fit_decreasing(histogram: dict[int, int], capacity: int) -> Bins:
    """Longest pieces first, each into the fullest bin that still takes it; equal pieces at once."""
    done = Bins(capacity)
    rooms: list[int] = []  # sorted free rooms of open bins
    open_bins: dict[int, dict[Content, int]] = {}

    def put(content: Content, room: int, n: int) -> None:
        if not n:
            return
        if not room:
            done.add(content, n)
            return
        if room not in open_bins:
            bisect.insort(rooms, room)
            open_bins[room] = {}
        open_bins[room][content] = open_bins[room].get(content, 0) + n

    for size in sorted(histogram, reverse=True):
        left = histogram[size]
        at = bisect.bisect_left(rooms, size)
        while left and at < len(rooms):
            room = rooms.pop(at)
            each = room // size
            for content, n in open_bins.pop(room).items():
                whole = min(n, left // each)
                put(changed(content, into=(size,) * each), room - each * size, whole)
                left, n = left - whole * each, n - whole
                if n and left:
                    put(changed(content, into=(size,) * left), room - left * size, 1)
                    left, n = 0, n - 1
                put(content, room, n)
            at = bisect.bisect_left(rooms, size)
        each = capacity // size
        put(((size, each),), capacity - each * size, left // each)
        if left % each:
            put(((size, left % each),), capacity - (left % each) * size, 1)
    for room, contents in open_bins.items():
        for content, n in contents.items():
            done.add(content, n)
    return done


class Partners:
    """Underfull classes by what they hold and the room they have.

    ``fullest[b, r]`` is the least room of ``r`` or more among the classes that hold a
    piece of length b (0: any class); over the capacity where there is none.
    """

    def __init__(self, capacity: int):
        self.none = capacity + 1
        self.fullest = np.full((capacity + 1, capacity + 2), self.none, np.int32)
        self.classes: dict[tuple[int, int], dict[Content, None]] = {}

    def add(self, content: Content, room: int) -> None:
        for held in (0, *(size for size, _ in content)):
            same = self.classes.setdefault((held, room), {})
            if not same:
                row = self.fullest[held, : room + 1]
                np.minimum(row, room, out=row)
            same[content] = None

    def drop(self, content: Content, room: int) -> None:
        for held in (0, *(size for size, _ in content)):
            same = self.classes[held, room]
            del same[content]
            if not same:
                row = self.fullest[held]
                row[np.searchsorted(row[: room + 1], room) : room + 1] = row[room + 1]

    def best(self, content: Content, fill: int) -> tuple[Content, tuple[int, ...], tuple[int, ...]] | None:
        """The move, one-for-one or two-for-one exchange that raises the sum of squared fills most: (partner, out, back)."""
        outs = [((a,), 0) for a, _ in content]
        outs += [((a, b), 1) for i, (a, n) in enumerate(content) for b, _ in content[i:] if a != b or n > 1]
        top = (0, 0, 0, ())
        for out, least in outs:
            size = sum(out)
            back = np.arange(least, size)
            shift = size - back
            room = self.fullest[back, shift]
            gain = np.where(room < self.none, 2 * shift * (self.none - 1 - room - fill + shift), 0)
            at = int(gain.argmax()) if len(gain) else 0
            if len(gain) and gain[at] > top[0]:
                top = (int(gain[at]), int(back[at]), int(room[at]), out)
        gain, back, room, out = top
        return (next(iter(self.classes[back, room])), out, (back,) if back else ()) if gain else None


def local_search(bins: Bins) -> Bins:
    """Empty underfull bins by moves and exchanges that raise the sum of squared fills.

    Goes on, emptiest class first, until no step improves or the bins are as few as the
    pieces can fill; every step raises a bounded sum, so it ends.
    """
    total = sum(size * n * count for content, count in bins.count.items() for size, n in content)
    left, fewest = sum(bins.count.values()), -(-total // bins.capacity)
    partners = Partners(bins.capacity)
    under = {c: bins.room(c) for c in bins.count if bins.room(c)}
    for content, room in under.items():
        partners.add(content, room)
    queue = [(-room, content) for content, room in under.items()]
    heapq.heapify(queue)
    stuck: list[tuple[int, Content]] = []
    moved = False

    def put(content: Content, n: int) -> None:
        if content:
            new = content not in bins.count
            bins.add(content, n)
            if new and bins.room(content):
                under[content] = bins.room(content)
                partners.add(content, under[content])
                heapq.heappush(queue, (-under[content], content))

    def take(content: Content, n: int) -> None:
        bins.take(content, n)
        if content not in bins.count:
            partners.drop(content, under.pop(content))

    while left > fewest:
        if not queue:
            if not moved:
                break
            queue, stuck, moved = stuck, [], False
            heapq.heapify(queue)
        room, source = heapq.heappop(queue)
        if source not in under:
            continue
        # A bin is no partner of its own; another of the same class is.
        alone = bins.count[source] == 1
        if alone:
            partners.drop(source, -room)
        step = partners.best(source, bins.capacity + room)
        if alone:
            partners.add(source, -room)
        if step is None:
            stuck.append((room, source))
            continue
        other, out, back = step
        moved = True
        n = bins.count[source] // 2 if other == source else min(bins.count[source], bins.count[other])
        take(source, n)
        take(other, n)
        less = changed(source, out, back)
        put(less, n)
        put(changed(other, back, out), n)
        if not less:
            left -= n
        if source in under:
            heapq.heappush(queue, (room, source))
    return bins


def plan(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Rows (length, first rank, ranks, first bin, place in the bin) that cover every piece once."""
    bins = local_search(best_fit_decreasing(histogram, capacity))
    used = dict.fromkeys(histogram, 0)
    rows, first_bin = [], 0
    for content, n in bins.count.items():
        place = 0
        for size, pieces in content:
            for _ in range(pieces):
                rows.append((size, used[size], n, first_bin, place))
                used[size] += n
                place += size
        first_bin += n
    if used != histogram:
        raise AssertionError("the plan does not cover the pieces")
    return sorted(rows)


def _pieces(batches, path: str, end_id: int, capacity: int):
    """Encode and cut; rank pieces within this task by length."""
    from pyspark import TaskContext

    part, seen = TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
    end = np.array([end_id], "<u4").tobytes()
    for batch in batches:
        for some in slices(batch, "text"):
            rows: list[tuple] = []
            texts = text_bytes(some.column("text"))
            for key, found in zip(some.column("doc_id").to_pylist(), encoder(path).encode(texts), strict=True):
                data = found + end
                n = len(data) // 4
                cuts = [0, *range((n - 1) % capacity + 1, n + 1, capacity)]
                for piece, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                    rows.append((key, piece, a, b - a, part, int(seen[b - a]), data[4 * a : 4 * b]))
                    seen[b - a] += 1
            columns = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays(
                [*(pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64()), strict=False)), pa.array([crc32(x) for x in columns[6]], pa.int64()), pa.array(columns[6], pa.binary())],
                names=["doc_id", "piece", "start", "length", "part", "rank", "ids_crc32", "ids"],
            )


def _placed(batches, sizes, ranks, bins, places, columns):
    """Look up each piece's range in the plan; the plan is a few thousand numbers."""
    span = np.int64(1) << np.int64(48)
    marks = sizes * span + ranks
    for batch in batches:
        length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy() + batch.column("before").to_numpy()
        at = np.searchsorted(marks, length * span + rank, side="right") - 1
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in columns), pa.array(bins[at] + rank - ranks[at]), pa.array(places[at])], names=[*columns, "sequence_id", "offset"])


def pack(docs: DataFrame, tokenizer_path: str, end_id: int, capacity: int = 2048, keep_ids: bool = True) -> DataFrame:
    """Pieces of all ``docs`` with their sequence and place: doc_id, piece, start, length, ids_crc32, [ids,] sequence_id, offset."""
    schema = "doc_id long, piece int, start long, length long, part int, rank long, ids_crc32 long, ids binary"
    cut = thin(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text").mapInArrow(lambda batches: _pieces(batches, tokenizer_path, end_id, capacity), schema)
    cut = stage(cut if keep_ids else cut.drop("ids"), "pieces")
    counts = cut.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n"))
    earlier = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(F.col("part").alias("o_part"), F.col("length").alias("o_length"), F.coalesce(F.sum("n").over(earlier), F.lit(0).cast("long")).alias("before"))
    # At most ``capacity`` rows reach the driver here.
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    sizes, ranks, _, bins, places = (np.array(c, np.int64) for c in (zip(*plan(histogram, capacity), strict=True) if histogram else [()] * 5))
    ranked = cut.join(offsets, (F.col("part") == F.col("o_part")) & (F.col("length") == F.col("o_length"))).drop("o_part", "o_length")
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * keep_ids]
    out = "doc_id long, piece int, start long, length long, ids_crc32 long, " + "ids binary, " * keep_ids + "sequence_id long, offset long"
    return ranked.select(*columns, "rank", "before").mapInArrow(lambda batches: _placed(batches, sizes, ranks, bins, places, columns), out)


def op6_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), public_path("byte_bpe_50k.json"), end_id=0, capacity=2048, keep_ids=False)
