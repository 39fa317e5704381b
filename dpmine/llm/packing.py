"""Best-fit packing of token pieces into sequences, planned on the histogram of lengths.

Only pieces' lengths matter to the plan, and there are at most ``capacity`` different
ones, so the plan is made from counts by length, whatever the corpus' size. From the
longest length down, a piece's gap is filled exactly by one, two or three other
pieces: an index of the lengths that single pieces, sums of two and sums of three can
reach is asked for the gap, and each combination is consumed as often as the counts
allow. What finds no exact complement goes, longest first, into the open
sequence with the least room that still takes it, many alike sequences at a time.

The plan is a list of recipes (lengths in order, how many sequences). Placement is
distributed: the n-th piece of a length, counted over the corpus by one small
prefix sum a length and task, finds its recipe by bisection.

Defined results: a null or empty text is one piece with the end id alone; repeated rows
and equal ids are packed each; a null id stays null; an empty table gives no rows;
other columns are ignored. A piece has 1 to ``capacity`` tokens.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import BATCH_BYTES, text_or_empty, tidied, trim, written
from .tokens import encoder, slices

CAPACITY = 4_096
#: Characters that are encoded at once, about: what encoding holds meanwhile is many times as long.
SLICE_CHARS = 1_000_000


class _Sums:
    """Index of the lengths that are there: bit sets, one of lengths and one of their complements, whose overlap under a shift shows all pairs of a sum at once."""

    def __init__(self, count: list[int], capacity: int):
        self.count, self.capacity, self.there, self.mirror = count, capacity, 0, 0
        for length in range(1, capacity + 1):
            self.note(length)

    def note(self, length: int) -> None:
        """Bring the index up to date after a change of this length's count."""
        if bool(self.count[length]) != bool(self.there >> length & 1):
            self.there ^= 1 << length
            self.mirror ^= 1 << (self.capacity - length)

    def single(self, gap: int) -> tuple[int, ...] | None:
        return (gap,) if self.count[gap] else None

    def pair(self, gap: int, most: int | None = None) -> tuple[int, ...] | None:
        """The pair with the longest piece (of at most ``most``) that sums to gap."""
        both = self.there & (self.mirror >> (self.capacity - gap)) & ((1 << min(gap, (most or gap) + 1)) - 1)
        while both:
            a = both.bit_length() - 1
            if 2 * a < gap:
                return None
            if 2 * a > gap or self.count[a] > 1:
                return (a, gap - a)
            both ^= 1 << a
        return None

    def triple(self, gap: int) -> tuple[int, ...] | None:
        rest = self.there & ((1 << max(gap - 1, 0)) - 1)
        while rest:
            a = rest.bit_length() - 1
            if 3 * a < gap:
                return None
            rest ^= 1 << a
            self.count[a] -= 1
            self.note(a)
            two = self.pair(gap - a, a)
            self.count[a] += 1
            self.note(a)
            if two:
                return (a, *two)
        return None


def _often(need: dict[int, int], count: list[int]) -> int:
    return min(count[x] // n for x, n in need.items())


def plan(lengths: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """lengths: pieces of each length. Recipes (lengths, times), all pieces used."""
    count = [0] * (capacity + 1)
    for length, n in lengths.items():
        if not 1 <= length <= capacity:
            raise ValueError(f"a piece of {length} tokens")
        count[length] = n
    recipes: list[tuple[tuple[int, ...], int]] = []
    sums, rest = _Sums(count, capacity), []
    for length in range(capacity, 0, -1):
        while count[length]:
            gap = capacity - length
            if not gap:
                recipes.append(((length,), count[length]))
                count[length] = 0
                break
            count[length] -= 1
            sums.note(length)
            fill = sums.single(gap) or sums.pair(gap) or sums.triple(gap)
            count[length] += 1
            sums.note(length)
            if not fill:
                rest.append((length, count[length]))
                count[length] = 0
                break
            need: dict[int, int] = {}
            for x in (length, *fill):
                need[x] = need.get(x, 0) + 1
            times = _often(need, count)
            for x, n in need.items():
                count[x] -= n * times
                sums.note(x)
            recipes.append(((length, *fill), times))
        sums.note(length)
    return recipes + _best_fit(rest, capacity)


def _best_fit(rest: list[tuple[int, int]], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """rest: (length, pieces), longest first. Open sequences are held in kinds of equal room."""
    rooms: list[int] = []
    kinds: dict[int, list[list]] = {}

    def put(room: int, lengths: tuple[int, ...], times: int) -> None:
        if room not in kinds:
            kinds[room] = []
            insort(rooms, room)
        kinds[room].append([lengths, times])

    for length, n in rest:
        while n:
            k = bisect_left(rooms, length)
            if k == len(rooms):
                each = capacity // length  # a new sequence takes as many as fit, as best fit would
                if n >= each:
                    put(capacity - each * length, (length,) * each, n // each)
                if n % each:
                    put(capacity - (n % each) * length, (length,) * (n % each), 1)
                break
            room = rooms[k]
            lengths, times = kinds[room].pop()
            if not kinds[room]:
                del kinds[room]
                rooms.pop(k)
            fits = min(room // length, n)
            used = min(times, n // fits)
            if used < times:
                put(room, lengths, times - used)
            put(room - fits * length, lengths + (length,) * fits, used)
            n -= fits * used
    return [(lengths, times) for room in rooms for lengths, times in kinds[room]]


def pieces(docs: DataFrame, path: str, cut: str | None, end_id: int, capacity: int = CAPACITY, id_column: str = "doc_id", text_column: str = "text", with_ids: bool = False) -> DataFrame:
    """(part, nth, id, piece, start, length, ids_crc32): nth counts a task's pieces of that length. Written to the shared folder. with_ids adds the ids themselves (little-endian unsigned 32-bit)."""

    def run(batches):
        from pyspark import TaskContext

        enc, part, end = encoder(path, cut), TaskContext.get().partitionId(), np.asarray([end_id], "<u4").tobytes()
        seen = np.zeros(capacity + 1, np.int64)
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for at, texts in slices(batch.column(1).to_pylist(), SLICE_CHARS):
                out = []
                for key, ids in zip(keys[at : at + len(texts)], enc.encode_many(texts)):
                    ids += end
                    for k, low in enumerate(range(0, len(ids), 4 * capacity)):
                        own = ids[low : low + 4 * capacity]
                        n = len(own) // 4
                        out.append((part, int(seen[n]), key, k, low // 4, n, zlib.crc32(own)) + ((own,) if with_ids else ()))
                        seen[n] += 1
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), kinds)], names=["part", "nth", id_column, "piece", "start", "length", "ids_crc32", "ids"][: len(out[0])])
            trim()

    rows = docs.select(F.col(id_column).cast("long"), text_or_empty(text_column))
    return written(rows.mapInArrow(tidied(run), f"part long, nth long, {id_column} long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids), "pieces", batch_bytes=BATCH_BYTES)


def _lookup(recipes: list[tuple[tuple[int, ...], int]]) -> dict[int, tuple[np.ndarray, ...]]:
    """By length: first rank, first sequence, offset, ranks of each entry. Ranks of a length run through its entries in order."""
    out: dict[int, list] = {}
    sequence, used = 0, {}
    for lengths, times in recipes:
        offset = 0
        for x in lengths:
            first = used.get(x, 0)
            out.setdefault(x, []).append((first, sequence, offset))
            used[x] = first + times
            offset += x
        sequence += times
    return {x: tuple(np.array(c, np.int64) for c in zip(*rows)) for x, rows in out.items()}


def place(found: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """found: as of pieces(). Adds sequence_id and offset."""
    by_task = written(found.groupBy("length", "part").count(), "length-counts")
    histogram = {r[0]: r[1] for r in by_task.groupBy("length").agg(F.sum("count")).collect()}  # at most `capacity` rows
    tables = _lookup(plan(histogram, capacity))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = by_task.select("length", "part", F.coalesce(F.sum("count").over(before), F.lit(0).cast("long")).alias("base"))
    ranked = found.hint("merge").join(bases.hint("merge"), ["length", "part"])  # bases grow with the tasks: never broadcast
    names = [*found.columns, "base"]
    send = found.sparkSession.sparkContext.broadcast(tables)  # bounded by `capacity`, see plan()

    def run(batches):
        tables = send.value
        for batch in batches:
            columns = dict(zip(names, batch.columns))
            length, rank = columns["length"].to_numpy(), columns["base"].to_numpy() + columns["nth"].to_numpy()
            sequence, offset = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            order = np.argsort(length, kind="stable")
            for rows in np.split(order, np.flatnonzero(np.diff(length[order])) + 1) if len(order) else []:
                first, start, at = tables[int(length[rows[0]])]
                k = np.searchsorted(first, rank[rows], "right") - 1
                sequence[rows] = start[k] + rank[rows] - first[k]
                offset[rows] = at[k]
            yield pa.RecordBatch.from_arrays([*(columns[n] for n in kept), pa.array(sequence), pa.array(offset)], names=[*kept, "sequence_id", "offset"])

    kept = [n for n in found.columns if n not in ("part", "nth")]
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in found.schema.fields if f.name in kept)
    return ranked.select(*names).mapInArrow(run, fields + ", sequence_id long, offset long")


def pack(docs: DataFrame, path: str, cut: str | None, end_id: int, capacity: int = CAPACITY, id_column: str = "doc_id", text_column: str = "text", with_ids: bool = False) -> DataFrame:
    return place(pieces(docs, path, cut, end_id, capacity, id_column, text_column, with_ids), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """packed: as of pack(with_ids=True). (sequence_id, length, ids): each sequence's ids joined; a sequence has `capacity` ids at most."""
    ordered = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), ordered.alias("_p")).select("sequence_id", "length", F.expr("aggregate(_p, cast('' as binary), (a, x) -> concat(a, x.ids))").alias("ids"))


def fill(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """(n_sequences, n_tokens, least_possible, fill): least_possible is the number of sequences that the tokens need anyway."""
    return packed.agg(F.countDistinct("sequence_id").alias("n_sequences"), F.sum("length").alias("n_tokens")).select(
        "n_sequences", "n_tokens", F.ceil(F.col("n_tokens") / capacity).alias("least_possible"), (F.col("n_tokens") / (F.col("n_sequences") * capacity)).alias("fill")
    )
