"""Exact removal of repeated byte strings by prefix-free parsing.

A rolling hash of ``GRAM`` bytes triggers the parse: in every string of ``LENGTH`` bytes
the leftmost least hash is its trigger, so equal strings have the same trigger at the same
place wherever they stand, and no string is without one. Neighbouring strings
with one trigger make a phrase: the bytes from the first string's start to the last
one's end, overlapping the next phrase. The corpus becomes a parse (phrases in corpus order) over a
dictionary of distinct phrases, and all that follows works on the dictionary:

1. A phrase that stands earlier in the corpus repeats all its strings; it is removed
   as a whole. Only a phrase's first occurrence goes on.
2. A trigger that has one distinct phrase in the whole corpus has no other repeats.
3. Where a trigger has several distinct phrases (edges of repeated passages), they are a
   section of the dictionary, and its suffix array is built: the bytes of the section's
   phrases, in corpus order, get ranks of 8, 16, 32, 64 and at last ``LENGTH`` bytes by
   prefix doubling, and suffixes are sorted by them, equal ones by their place in the parse. Neighbours
   with a common prefix of ``LENGTH`` bytes are copies of one string, of which all but the first
   in corpus order repeat. A section is sorted in one task, many small ones at
   once, unless it has over ``MOST`` phrases; then each suffix goes by its own 128-bit
   digest instead, which spreads it over all tasks.

The order is built ``LENGTH`` bytes deep and no deeper: a phrase's suffixes that count are at
least that long, so a comparison never runs into the next phrase, and ranks of the parse's own
suffixes, which order what is equal to a phrase's end, would have nothing left to decide.

Skew: a batch of rows sends one witness of each phrase, and two distinct phrases of
each trigger; what it can already tell to be repeated or ambiguous bypasses the
trigger's partition. So no partition gets more of a frequent passage than a few rows a batch.

Defined results: a null or empty text has no bytes (digest of nothing); null ids come
first, ordered by a hash of the text; rows with one id are ordered by such a hash, too; rows
equal in id and text count as one document and both get its result; more than 16,384
different texts under one id are an error; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import text_or_empty, written

LENGTH, GRAM = 100, 24
SEGMENT = 1 << 19
MOST = 4_000
MOST_TURNS = 1 << 14
ONCE, WHOLE, EDGE = 0, 1, 2  # what is known of a phrase: nothing, a repeat, to be ranked by suffix

_rng = np.random.default_rng(20_240)
_BYTE = _rng.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if n not in _powers:
        up, down = np.empty(n, np.uint64), np.empty(n, np.uint64)
        up[0] = down[0] = 1
        up[1:], down[1:] = _BASE, pow(_BASE, -1, 1 << 64)
        _powers[n] = np.cumprod(up), np.cumprod(down)
    return _powers[n]


def rolling_hash(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """Hash of the gram that starts at each byte (SEGMENT + LENGTH bytes at most)."""
    up, down = _power_tables(SEGMENT + 2 * LENGTH)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[data] * up[: len(data)], out=sums[1:])
    h = (sums[gram:] - sums[:-gram]) * down[: len(data) - gram + 1]
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return h


def triggers(h: np.ndarray, span: int) -> np.ndarray:
    """Leftmost position of the least hash among the span ones from each position on."""
    value, at, width = h, np.arange(len(h), dtype=np.int32), 1
    while width < span:
        step = min(width, span - width)
        right = value[step:] < value[:-step]
        at = np.where(right, at[step:], at[:-step])
        value = np.where(right, value[step:], value[:-step])
        width += step
    return at


def parse(data: np.ndarray, ends: np.ndarray):
    """Phrases of documents laid end to end: (start, strings, trigger hash) arrays for each segment; ends: each document's end, rising."""
    n = len(data)
    for low in range(0, n, SEGMENT):
        own = data[low : low + SEGMENT + LENGTH - 1]
        if len(own) < LENGTH:
            break
        h = rolling_hash(own)
        at = triggers(h, LENGTH - GRAM + 1)
        good = np.ones(len(at) + 2, np.bool_)
        good[0] = good[-1] = False
        inside = ends[np.searchsorted(ends, low, "right") : np.searchsorted(ends, low + len(own) + LENGTH, "right")] - low
        for e in inside.tolist():
            good[max(e - LENGTH + 2, 1) : max(e + 1, 1)] = False
        good[-1] = False
        first = good[1:-1] & (~good[:-2] | np.append(True, at[1:] != at[:-1]))
        last = good[1:-1] & (~good[2:] | np.append(at[1:] != at[:-1], True))
        start = np.flatnonzero(first)
        yield start + low, np.flatnonzero(last) - start + 1, h[at[start]]


def _signed(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64, copy=False).view(np.int64)


def _laid_out(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all texts, end of each) without copying."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_binary())
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = np.frombuffer(texts.buffers()[2], np.uint8)[offsets[0] : offsets[-1]] if offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
    return data, offsets[1:] - offsets[0]


def _groups(*columns: np.ndarray) -> np.ndarray:
    """Whether each row of sorted columns begins a group."""
    new = np.ones(len(columns[0]), np.bool_)
    if len(new) > 1:
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return new


def _settle(trigger, phrase, doc, place):
    """On rows sorted by all four: (repeats, first of its phrase, distinct phrases of its trigger)."""
    new = _groups(trigger, phrase)
    lead = np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))
    repeats = (doc != doc[lead]) | (place >> 9 != place[lead] >> 9)
    run = np.cumsum(_groups(trigger)) - 1
    return repeats, new, np.bincount(run, new).astype(np.int64)[run] if len(run) else run


def _phrases(batches):
    """place: start << 9 | strings << 2 | what is known."""
    from xxhash import xxh3_64_intdigest

    for batch in batches:
        key, turn = (batch.column(k).to_numpy() for k in (0, 1))
        data, ends = _laid_out(batch.column(2))
        view, found = memoryview(data), []
        for start, strings, h in parse(data, ends):
            stop = start + strings + (LENGTH - 1)
            phrase = np.fromiter((xxh3_64_intdigest(view[a:b]) for a, b in zip(start.tolist(), stop.tolist())), np.uint64, len(start))
            d = np.searchsorted(ends, start, "right")
            begin = np.where(d > 0, ends[d - 1], 0)
            found.append(np.stack([_signed(h), _signed(phrase), key[d], (turn[d] << 49) + ((start - begin) << 9) + (strings << 2)]))
        if not found:
            continue
        rows = np.concatenate(found, axis=1)
        rows = rows[:, np.lexsort(rows[::-1])]
        repeats, first, kinds = _settle(*rows)
        # distinct phrases of a trigger, counted along its rows; the first two stay witnesses
        new = _groups(rows[0])
        nth = np.cumsum(first)
        nth -= np.maximum.accumulate(np.where(new, nth, 0)) - 1
        rows[3] += np.where(repeats, WHOLE, np.where(first & (nth > 2), EDGE, ONCE))
        rows = rows[:, first | repeats]
        for low in range(0, rows.shape[1], 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(c[low : low + 100_000]) for c in rows], names=["trigger", "phrase", "doc", "place"])


def _resolve(batches):
    """Rows sorted by (trigger, phrase, doc, place); returns those that repeat or need ranking."""
    held = np.zeros((4, 0), np.int64)
    for batch in batches:
        rows = np.stack([c.to_numpy() for c in batch.columns])
        known = rows[3] & 3
        if (known > 0).any():
            yield _units(rows[2, known > 0], rows[3, known > 0], rows[0, known > 0])
        held = np.concatenate([held, rows[:, known == 0]], axis=1)
        new = np.flatnonzero(_groups(held[0])) if held.shape[1] else np.zeros(0, np.int64)
        if len(new) > 1:
            yield from _resolved(held[:, : new[-1]])
            held = held[:, new[-1] :]
    if held.shape[1]:
        yield from _resolved(held)


def _resolved(rows):
    repeats, first, kinds = _settle(*rows)
    what = np.where(repeats, WHOLE, np.where(first & (kinds > 1), EDGE, ONCE))
    some = what > 0
    if some.any():
        yield _units(rows[2, some], rows[3, some] + what[some], rows[0, some])


def _units(doc, place, trigger):
    what = place & 3
    return pa.RecordBatch.from_arrays([pa.array(doc), pa.array(place >> 9), pa.array(place >> 2 & 127), pa.array(what), pa.array(np.where(what == EDGE, trigger, 0))], names=["doc", "start", "strings", "what", "trigger"])


_SUFFIX = ["spread", "high", "low", "doc", "place", "bytes"]


def _suffixes(batches):
    """Phrases to be ranked, as bytes under their trigger, or (spread) each string under its digest; place: start << 9 | strings << 2 | what is known."""
    from xxhash import xxh3_128_digest

    for batch in batches:
        docs, texts = batch.column(0).to_pylist(), batch.column(1).cast(pa.large_binary())
        whole, apart = [], []
        for doc, text, units in zip(docs, texts, batch.column(2).to_pylist()):
            view, turn = memoryview(text.as_buffer()), units[0]["start"] >> 40 << 40
            for u in units:
                if not u["spread"]:
                    at = u["start"] - turn
                    whole.append((False, u["trigger"], 0, doc, (u["start"] << 9) + (u["strings"] << 2), bytes(view[at : at + u["strings"] + LENGTH - 1])))
            spread = [np.arange(u["start"], u["start"] + u["strings"]) for u in units if u["spread"]]
            if spread:
                at = np.unique(np.concatenate(spread)) - turn
                digests = np.frombuffer(b"".join(xxh3_128_digest(view[p : p + LENGTH]) for p in at.tolist()), "<i8").reshape(-1, 2)
                apart.append(np.stack([digests[:, 0], digests[:, 1], np.full(len(at), doc), ((at + turn) << 9) + (1 << 2)]))
            if len(whole) >= 20_000:
                yield _suffix_batch(whole)
                whole = []
        if whole:
            yield _suffix_batch(whole)
        if apart:
            rows = np.concatenate(apart, axis=1)
            rows = rows[:, np.lexsort(rows[::-1])]
            rows[3] += np.where(_later(rows)[0], WHOLE, ONCE)
            for low in range(0, rows.shape[1], 100_000):
                own = rows[:, low : low + 100_000]
                yield pa.RecordBatch.from_arrays([pa.array(np.ones(own.shape[1], np.bool_)), *(pa.array(c) for c in own), pa.nulls(own.shape[1], pa.binary())], names=_SUFFIX)


def _suffix_batch(rows):
    kinds = (pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=_SUFFIX)


def _later(rows, before=None):
    """(whether an earlier place has the same string, the last group's leading row); before: the leading row of a group that may go on."""
    if before is not None:
        rows = np.concatenate([before[:, None], rows], axis=1)
    new = _groups(rows[0], rows[1])
    lead = np.maximum.accumulate(np.where(new, np.arange(rows.shape[1]), 0))
    later = (rows[2] != rows[2, lead]) | (rows[3] >> 9 != rows[3, lead] >> 9)
    return later[0 if before is None else 1 :], rows[:, lead[-1]].copy()


def dictionary_order(phrases: list[bytes], section: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The suffix array of dictionary sections to the depth of LENGTH bytes. phrases: of LENGTH bytes or more; section: the number of each one's section, rising.

    (phrase, offset, whether the one before has the same LENGTH bytes) of all suffixes of LENGTH bytes
    or more, sorted by section, LENGTH bytes and place in the list.
    """
    sizes = np.fromiter(map(len, phrases), np.int64, len(phrases))
    data = np.frombuffer(b"".join([*phrases, bytes(2 * LENGTH)]), np.uint8)
    rank = np.lib.stride_tricks.sliding_window_view(data, 8)[: len(data) - LENGTH].copy().view(">u8").ravel()
    depth = 8
    while depth < LENGTH:  # ranks of all places, each step of twice the depth, the last one of what is left
        step = min(depth, LENGTH - depth)
        rank = np.unique(rank, return_inverse=True)[1].astype(np.int64)
        ahead = np.append(rank[step:], np.zeros(step, np.int64))
        rank, depth = rank * (int(rank.max()) + 1) + ahead, depth + step
    phrase = np.repeat(np.arange(len(phrases)), sizes - LENGTH + 1)
    begin = np.cumsum(sizes) - sizes
    upto = np.cumsum(sizes - LENGTH + 1)
    offset = np.arange(len(phrase)) - (upto - (sizes - LENGTH + 1))[phrase]
    own = rank[begin[phrase] + offset]
    order = np.lexsort((own, section[phrase]))  # stable: equal suffixes stay in corpus order
    sorted_rank, sorted_section = own[order], section[phrase][order]
    same = np.append(False, (sorted_rank[1:] == sorted_rank[:-1]) & (sorted_section[1:] == sorted_section[:-1]))
    return phrase[order], offset[order], same


def _sections(trigger: list[int], doc: list[int], place: list[int], phrases: list[bytes]):
    """Runs of strings that stand earlier in their section."""
    new = _groups(np.array(trigger, np.int64))
    which, offset, same = dictionary_order(phrases, np.cumsum(new) - 1)
    which, offset = which[same], offset[same]
    order = np.lexsort((offset, which))
    which, offset = which[order], offset[order]
    if not len(which):
        return
    first = np.append(True, (which[1:] != which[:-1]) | (offset[1:] != offset[:-1] + 1))
    at = np.flatnonzero(first)
    run = np.diff(np.append(at, len(which)))
    start = (np.array(place, np.int64)[which[at]] >> 9) + offset[at]
    yield _units(np.array(doc, np.int64)[which[at]], (start << 9) + (run << 2) + WHOLE, 0)


#: Bytes of dictionary that a task sorts at once, whole sections only.
SORTED_BYTES = 4 << 20


def _rank(batches):
    """Rows sorted by (spread, high, low, doc, place); returns the strings that stand earlier, too."""
    before, last, n = None, None, 0
    held: tuple[list, list, list, list] = ([], [], [], [])
    for batch in batches:
        spread = batch.column(0).to_numpy(zero_copy_only=False)
        rows = np.stack([batch.column(k).to_numpy() for k in range(1, 5)])
        whole = np.flatnonzero(~spread)
        texts = batch.column(5).take(pa.array(whole)).to_pylist()
        for trigger, doc, place, text in zip(*(rows[j, whole].tolist() for j in (0, 2, 3)), texts):
            if (trigger, doc, place) == last:
                continue
            if n >= SORTED_BYTES and trigger != last[0]:
                yield from _sections(*held)
                held, n = ([], [], [], []), 0
            last, n = (trigger, doc, place), n + len(text)
            for column, x in zip(held, (trigger, doc, place, text)):
                column.append(x)
        rows = rows[:, spread]
        known = rows[3] & 3 == WHOLE
        if known.any():
            yield _units(rows[2, known], rows[3, known], 0)
        rows = rows[:, ~known]
        if rows.shape[1]:
            later, before = _later(rows, before)
            if later.any():
                yield _units(rows[2, later], rows[3, later] + WHOLE, 0)
    if held[0]:
        yield from _sections(*held)


def _keyed(docs: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """(id, doc, turn, text): doc orders the documents, turn those that share it."""
    text = text_or_empty(text_column)
    rows = docs.select(F.col(id_column).cast("long").alias("id"), text.alias("text"))
    least = F.lit(-(1 << 63)) + F.pmod(F.xxhash64("text"), F.lit(1 << 62))
    rows = rows.withColumn("doc", F.coalesce("id", least))
    if rows.groupBy("doc").count().where("count > 1").isEmpty():
        return rows.withColumn("turn", F.lit(0).cast("long"))
    order = Window.partitionBy("doc").orderBy(F.xxhash64("text"))
    turn = (F.dense_rank().over(order) - 1).cast("long")
    return rows.withColumn("turn", F.when(turn < MOST_TURNS, turn).otherwise(F.raise_error(F.lit(f"more than {MOST_TURNS} different texts share an id"))))


def repeated(rows: DataFrame, most: int = MOST) -> DataFrame:
    """rows: (doc, turn, text). (doc, start, strings): runs of starts of strings that stand earlier, too; start holds turn << 40."""
    found = rows.select("doc", "turn", "text").mapInArrow(_phrases, "trigger long, phrase long, doc long, place long")
    route = F.when(F.col("place").bitwiseAND(3) == ONCE, F.col("trigger")).otherwise(F.xxhash64("doc", "place"))
    unit = "doc long, start long, strings long, what long, trigger long"
    units = written(found.repartition(route).sortWithinPartitions("trigger", "phrase", "doc", "place").mapInArrow(_resolve, unit), "phrases")
    edges = units.where(F.col("what") == EDGE)
    common = written(edges.groupBy("trigger").count().where(F.col("count") > most).select("trigger", F.lit(True).alias("spread")), "common-triggers")  # a table of its own, so that Spark can split a frequent trigger in the join
    edges = edges.join(common, "trigger", "left").withColumn("spread", F.coalesce("spread", F.lit(False)))
    edges = edges.groupBy("doc", F.shiftright("start", 40).alias("turn")).agg(F.collect_list(F.struct("start", "strings", "trigger", "spread")).alias("units"))
    texts = rows.join(edges.hint("shuffle_hash"), ["doc", "turn"]).select("doc", "text", "units")
    suffixes = texts.mapInArrow(_suffixes, "spread boolean, high long, low long, doc long, place long, bytes binary")
    route = F.when(F.col("place").bitwiseAND(3) == ONCE, F.col("high")).otherwise(F.xxhash64("doc", "place"))
    ranked = written(suffixes.repartition(route).sortWithinPartitions("spread", "high", "low", "doc", "place").mapInArrow(_rank, unit), "suffixes")
    return units.where(F.col("what") == WHOLE).unionByName(ranked).select("doc", "start", "strings")


def _cut(batches):
    for batch in batches:
        texts = batch.column(1).cast(pa.large_binary())
        out = []
        for text, units in zip(texts, batch.column(2).to_pylist()):
            data = np.frombuffer(text.as_buffer(), np.uint8) if len(text.as_buffer()) else np.zeros(0, np.uint8)
            if not units:
                out.append((len(data), 0, 0, hashlib.sha256(data).hexdigest(), []))
                continue
            edge = np.zeros(len(data) + 1, np.int32)
            start = np.array([u["start"] for u in units]) & ((1 << 40) - 1)
            stop = start + np.array([u["strings"] for u in units]) + LENGTH - 1
            np.add.at(edge, start, 1)
            np.add.at(edge, stop, -1)
            gone = np.cumsum(edge)[:-1] > 0
            turns = np.flatnonzero(np.diff(np.concatenate([[False], gone, [False]])))
            out.append((len(data), int(gone.sum()), len(turns) // 2, hashlib.sha256(data[~gone]).hexdigest(), turns.tolist()))
        n, removed, spans, digest, turns = zip(*out) if out else ([],) * 5
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, pa.int64()) for x in (n, removed, spans)), pa.array(digest, pa.string()), pa.array(turns, pa.list_(pa.int64()))], names=["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "borders"])


def remove_repeats(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", most: int = MOST) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256, borders): borders are the start and end of each removed run, in bytes."""
    rows = _keyed(docs, id_column, text_column)
    gone = repeated(rows, most).groupBy("doc", F.shiftright("start", 40).alias("turn")).agg(F.collect_list(F.struct("start", "strings")).alias("units"))
    joined = rows.join(gone.hint("shuffle_hash"), ["doc", "turn"], "left").select("id", "text", "units")
    cut = joined.mapInArrow(_cut, "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, borders array<long>")
    return cut.withColumnRenamed("id", id_column)
