"""Benchmark decontamination by template windows.

A text becomes a sequence of canonical tokens: numbers, units and names give way to
typed placeholders, whose values are kept as slots, other words are lower-cased.
Windows of ``window`` tokens of the benchmark's items and of the documents are
hash-joined. Matches on one diagonal (document position less item position) that
follow each other form a run; a run counts if it spans ``least`` tokens (or the
whole item, if that is shorter) and its slots are consistent: within a type, equal
item values stand for equal document values and different for different. So a
question with new numbers or names is found, an unrelated text of like shape isn't.

Documents are read once, in Arrow batches. Texts are cut at blanks, which no token
spans, and pieces numbered by Arrow's kernels; stretches of pieces without any token that
the benchmark's windows hold (no plain word of theirs and no possible placeholder) are
left out before tokens are typed and hashed. That leaves out only windows that can't
match, so it doesn't change a result; the words to test against go to the executors
while they are at most ``most_terms``, beyond that all windows are hashed and joined.
Items and documents go through one tokenizer, ``canonical``.

A window with too many placeholders isn't hashed; a run goes on across such ones as
long as the hashed windows on both sides touch. Of a run whose slots clash the longest
consistent part counts if it spans twice ``least``.

Defined results: null or empty texts match nothing; items shorter than ``window`` are one
window of their own length; items with fewer than ``least_words`` plain words are too
general to match; equal documents and equal items are each reported; null ids are kept
apart by text; an empty table gives no rows; columns of any name are kept or ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BATCH_BYTES, spare, text_or_empty, written
from .tokens import slices

WINDOW, LEAST, LEAST_WORDS, MOST_TERMS = 8, 13, 4, 2_000_000
# fixed values: units, number words and given names with a type of their own, in the corpus's four languages
UNITS = frozenset(
    "mm cm m km inch inches foot feet yard yards mile miles mg g kg gram grams kilogram kilograms ton tons pound pounds ounce ounces "
    "ml l liter liters litre litres gallon gallons second seconds minute minutes hour hours day days week weeks month months year years "
    "dollar dollars cent cents euro euros percent degree degrees kmh mph "
    "meter kilometer gramm kilogramm sekunde sekunden minuten stunde stunden tag tage woche wochen monat monate jahr jahre prozent grad "
    "mètre mètres kilomètre kilomètres gramme grammes seconde secondes heure heures jour jours semaine semaines mois année années degré degrés "
    "metro metros kilómetro kilómetros gramo gramos segundo segundos minuto minutos hora horas día días semana semanas mes meses año años grado grados".split()
)
NUMBER_WORDS = frozenset(
    "zero one two three four five six seven eight nine ten eleven twelve twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million billion half twice "
    "zwei drei vier fünf sechs sieben acht neun zehn zwölf zwanzig dreißig hundert tausend deux trois quatre cinq sept huit neuf dix onze douze vingt trente mille "
    "dos tres cuatro cinco seis siete ocho nueve diez doce veinte treinta cien mil".split()
)
NAMES = frozenset(
    "james john robert michael william david richard joseph thomas charles peter paul mark daniel george henry jack sam tom bob bill tim ben "
    "mary anna anne linda susan sarah karen lisa nancy betty emma olivia sophia julia laura maria alice jane kate emily grace lucy helen "
    "hans karl jürgen ursula greta pierre jean luc claire camille pedro juan carlos josé lucía carmen".split()
)
TOKEN = re.compile(r"[.!?:;\n]+|\d+(?:[.,]\d+)*|[^\W\d_]+")
NUM, UNIT, NAME = "<num>", "<unit>", "<name>"


def typed(t: str, opening: bool) -> str | None:
    """The type of a word or number; opening: whether it opens a sentence."""
    low = t.lower()
    if t[0].isdigit() or low in NUMBER_WORDS:
        return NUM
    if low in UNITS:
        return UNIT
    return NAME if t[0].isupper() and (low in NAMES or not opening and not t.isupper()) else None


def canonical(text: str, opening: bool = True) -> tuple[list[str], list[tuple[str, str] | None]]:
    """(tokens with placeholders, slot of each token: (type, value) or None)."""
    tokens, slots = [], []
    for t in TOKEN.findall(text):
        if not t[0].isalnum():
            opening = True
            continue
        kind, low = typed(t, opening), t.lower()
        tokens.append(kind or low)
        slots.append(kind and (kind, low))
        opening = False
    return tokens, slots


def windows(tokens: list[str], slots: list, width: int, least_words: int):
    """(position, hash, slot values joined) of each window with enough plain words."""
    from xxhash import xxh3_64_intdigest

    for k in range(len(tokens) - width + 1):
        some = [s for s in slots[k : k + width] if s]
        if width - len(some) >= least_words:
            h = xxh3_64_intdigest("\x1f".join(tokens[k : k + width]))
            yield k, h - (1 << 63), [f"{a}\x1f{b}" for a, b in some]


_ITEM = {"item_id": pa.int64(), "item_len": pa.int32(), "width": pa.int32(), "item_pos": pa.int32(), "nth": pa.int32(), "h": pa.int64(), "item_slots": pa.list_(pa.string()), "plain": pa.list_(pa.string())}


def item_windows(items: DataFrame, id_column: str, text_column: str, width: int, least_words: int) -> DataFrame:
    """nth numbers an item's windows; a number is left out where two that follow each other don't touch. plain: the window's plain words."""

    def run(batches):
        for batch in batches:
            out = []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                tokens, slots = canonical(text)
                own, nth, last = min(width, len(tokens)), -1, 0
                if own < least_words:
                    continue
                for k, h, values in windows(tokens, slots, own, least_words):
                    nth, last = nth + 1 + (k - last > own), k
                    out.append((key, len(tokens), own, k, nth, h, values, [t for t, s in zip(tokens[k : k + own], slots[k : k + own]) if not s]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), _ITEM.values())], names=list(_ITEM))

    return items.select(F.col(id_column).cast("long"), text_or_empty(text_column)).mapInArrow(run, "item_id long, item_len int, width int, item_pos int, nth int, h long, item_slots array<string>, plain array<string>")


def _vocabulary(known: DataFrame, most_terms: int) -> set[str] | None:
    """The plain words of the items' windows, or None if there are too many to send around."""
    found = {r[0] for r in known.select(F.explode("plain").alias("w")).distinct().limit(most_terms + 1).toLocalIterator()}
    return found if len(found) <= most_terms else None


class Stretches:
    """Finds the stretches of a text that may hold a window. vocabulary: the windows' plain words, None if any word may be one."""

    _PLAIN = "^[a-z\u00df-\u00f6\u00f8-\u00ff]+$"
    _MARKS = '.,;:!?)"'

    def __init__(self, vocabulary: set[str] | None):
        self.words = None if vocabulary is None else vocabulary | UNITS | NUMBER_WORDS | NAMES
        self.seen: dict[str, tuple[int, bool, int]] = {}

    def _of(self, piece: str) -> tuple[int, bool, int]:
        """(words and numbers in it, whether any may be in a window, whether what follows opens a sentence: 0 or 1, 2 as before)."""
        found = TOKEN.findall(piece)
        if not found:
            return 0, True, 2
        own = [t for t in found if t[0].isalnum()]
        maybe = self.words is None or not own or any(t.lower() in self.words or typed(t, False) is not None for t in own)
        return len(own), maybe, int(not found[-1][0].isalnum())

    def _table(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n, maybe, after = np.ones(len(pieces), np.int32), np.zeros(len(pieces), np.bool_), np.zeros(len(pieces), np.int8)
        stems = pc.utf8_rtrim(pieces, self._MARKS)
        plain = pc.match_substring_regex(stems, self._PLAIN).to_numpy(zero_copy_only=False)
        words = self.words
        at = np.flatnonzero(plain)
        maybe[at] = True if words is None else np.fromiter(map(words.__contains__, stems.filter(pa.array(plain)).to_pylist()), np.bool_, len(at))
        after[plain] = pc.match_substring_regex(pieces, "[.!?:;]").to_numpy(zero_copy_only=False)[plain]
        if len(self.seen) > 1_000_000:
            self.seen = {}
        rest = np.flatnonzero(~plain)
        for k, piece in zip(rest.tolist(), pieces.take(pa.array(rest)).to_pylist()):
            found = self.seen.get(piece)
            if found is None:
                found = self.seen[piece] = self._of(piece)
            n[k], maybe[k], after[k] = found
        return n, maybe, after

    def of(self, texts: list[str], least: int):
        """(number of the text, words before the stretch, its text, whether it opens a sentence) of stretches of ``least`` words or more."""
        parts = pc.split_pattern(pa.array(texts, pa.large_string()), " ")
        numbered = pc.dictionary_encode(parts.flatten())
        pieces, codes = numbered.dictionary, numbered.indices.to_numpy()
        ends = parts.offsets.to_numpy()
        ends, first = ends - ends[0], np.zeros(len(codes), np.bool_)
        first[ends[:-1]] = True
        n, maybe, after = (x[codes] for x in self._table(pieces))
        edges = np.flatnonzero(first | np.append(True, maybe[1:] != maybe[:-1]))
        total = np.append(0, np.cumsum(n))
        stops = np.append(edges[1:], len(codes))
        good = maybe[edges] & (total[stops] - total[edges] >= least)
        if not good.any():
            return
        # how the piece before left it; a text opens a sentence
        told = np.where(first, np.arange(len(codes)), -1)
        told[1:][after[:-1] < 2] = np.arange(1, len(codes))[after[:-1] < 2]
        told = np.maximum.accumulate(told)
        for low, high in zip(edges[good].tolist(), stops[good].tolist()):
            text, by = int(np.searchsorted(ends, low, "right")) - 1, int(told[low])
            opening = bool(first[by]) or bool(after[by - 1])
            yield text, int(total[low] - total[ends[text]]), " ".join(pieces.take(pa.array(codes[low:high])).to_pylist()), opening


def row_key(docs: DataFrame, id_column: str, text_column: str):
    """Tells rows apart where ids are null or repeated."""
    return F.xxhash64(F.col(id_column), text_or_empty(text_column))


def doc_windows(docs: DataFrame, widths: list[int], vocabulary: set[str] | None, id_column: str, text_column: str, least_words: int) -> DataFrame:
    """(id, row, pos, width, h, slots) of the windows that the benchmark may hold."""
    narrow = min(widths, default=WINDOW)

    def run(batches):
        search = Stretches(vocabulary)
        for batch in batches:
            keys, rows = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            out = []
            for at, texts in slices(batch.column(2).to_pylist()):
                for k, before, text, opening in search.of(texts, narrow):
                    tokens, slots = canonical(text, opening)
                    for width in widths:
                        out += [(keys[at + k], rows[at + k], before + p, width, h, s) for p, h, s in windows(tokens, slots, width, least_words)]
                    if len(out) > 20_000:
                        yield to_batch(out)
                        out = []
            if out:
                yield to_batch(out)

    def to_batch(out):
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.string()))
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), kinds)], names=["doc", "row", "pos", "width", "h", "slots"])

    rows = docs.select(F.col(id_column).cast("long"), row_key(docs, id_column, text_column), text_or_empty(text_column))
    return rows.mapInArrow(run, "doc long, row long, pos int, width int, h long, slots array<string>")


def longest_run(hits: list[tuple], least: int) -> tuple[int, int, int] | None:
    """hits of one diagonal, by item position: (item position, number of the item's window, width, item length, document position, item slots, document slots).

    (span, document position, item position) of the longest run that counts: windows that follow each
    other in the item and whose slots are one to one, spanning ``least`` tokens or the whole item. A clash
    of slots speaks against a common template, so of a run with one a part must span twice as much.
    """
    best: tuple[int, int, int] | None = None
    for run in _following(hits):
        whole, parts = _consistent(run)
        if not parts:
            continue
        low, high = max(parts, key=lambda p: (run[p[1]][0] - run[p[0]][0], -p[0]))
        span = run[high][0] + run[high][2] - run[low][0]
        if span >= (min(least, run[0][3]) if whole else 2 * least) and (best is None or span > best[0]):
            best = span, run[low][4], run[low][0]
    return best


def _following(hits: list[tuple]) -> list[list[tuple]]:
    out: list[list[tuple]] = []
    for hit in hits:
        if out and hit[1] == out[-1][-1][1] + 1:
            out[-1].append(hit)
        else:
            out.append([hit])
    return out


def _consistent(run: list[tuple]) -> tuple[bool, list[tuple[int, int]]]:
    """(whether all slots of a run are one to one, its longest consistent parts as first and last index)."""
    mine: dict[str, str] = {}
    theirs: dict[str, str] = {}
    often: dict[tuple[str, str], int] = {}
    low, whole, parts = 0, True, []
    for k, hit in enumerate(run):
        pairs = set(zip(hit[5], hit[6]))
        alone = len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})
        while low < k and (not alone or any(mine.get(a, b) != b or theirs.get(b, a) != a for a, b in pairs)):
            whole = False
            for pair in set(zip(run[low][5], run[low][6])):
                often[pair] -= 1
                if not often[pair]:
                    del often[pair], mine[pair[0]], theirs[pair[1]]
            low += 1
        if not alone:
            low, whole = k + 1, False
            continue
        for a, b in pairs:
            mine[a], theirs[b] = b, a
            often[a, b] = often.get((a, b), 0) + 1
        if parts and parts[-1][0] == low:
            parts.pop()
        parts.append((low, k))
    return whole, parts


def _runs(least: int):
    names = ["doc", "row", "item_id", "span", "pos", "item_pos"]
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())

    def run(batches):
        line, held = None, []
        for batch in batches:
            out = []
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if row[:5] != line:
                    if held and (found := longest_run(held, least)):
                        out.append((*line[:3], *found))
                    line, held = row[:5], []
                if not held or held[-1][0] != row[5]:  # equal rows hit twice
                    held.append((row[5], row[6], row[3], *row[7:]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), kinds)], names=names)
        if held and (found := longest_run(held, least)):
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((*line[:3], *found), kinds)], names=names)

    return run


def matches(docs: DataFrame, items: DataFrame, window: int = WINDOW, least: int = LEAST, least_words: int = LEAST_WORDS, most_terms: int = MOST_TERMS, id_column: str = "doc_id", text_column: str = "text", item_column: str = "item_id", item_text: str = "text") -> DataFrame:
    """(doc, row, item_id, span, pos, item_pos): the runs that count."""
    known = written(item_windows(items, item_column, item_text, window, least_words), "item-windows")
    widths = sorted(r[0] for r in known.select("width").distinct().collect())  # at most `window` of them
    found = doc_windows(docs, widths or [window], _vocabulary(known, most_terms), id_column, text_column, least_words)
    hits = found.join(known.drop("plain"), ["h", "width"]).withColumn("diagonal", F.col("pos") - F.col("item_pos"))
    line = ["doc", "row", "item_id", "width", "diagonal"]
    dealt = hits.repartition("row", "item_id").sortWithinPartitions(*line, "item_pos").select(*line, "item_pos", "nth", "item_len", "pos", "item_slots", "slots")
    return dealt.mapInArrow(_runs(least), "doc long, row long, item_id long, span int, pos int, item_pos int")


def contamination(docs: DataFrame, items: DataFrame, id_column: str = "doc_id", text_column: str = "text", **options) -> DataFrame:
    """(id, row, contaminated, n_items, item_ids, longest_span) for every document."""
    hit = matches(docs, items, id_column=id_column, text_column=text_column, **options).groupBy("doc", "row").agg(F.array_sort(F.collect_set("item_id")).alias("item_ids"), F.max("span").alias("longest_span"))
    all_rows = docs.select(F.col(id_column), row_key(docs, id_column, text_column).alias("row"))
    hit = hit.withColumnRenamed("row", "hit_row")
    same = (F.col("row") == F.col("hit_row")) & F.col("doc").eqNullSafe(F.col(id_column).cast("long"))
    return all_rows.join(hit, same, "left").select(
        id_column, "row", F.col("item_ids").isNotNull().alias("contaminated"), F.coalesce(F.size("item_ids"), F.lit(0)).alias("n_items"), "item_ids", F.coalesce("longest_span", F.lit(0)).alias("longest_span"),
    )


def clean(docs: DataFrame, items: DataFrame, id_column: str = "doc_id", text_column: str = "text", **options) -> DataFrame:
    """docs without the contaminated ones, same columns."""
    key, row, doc = spare(docs, "key", "hit_row", "hit_doc")
    hit = matches(docs, items, id_column=id_column, text_column=text_column, **options).select(F.col("doc").alias(doc), F.col("row").alias(row)).distinct()
    same = (F.col(key) == F.col(row)) & F.col(doc).eqNullSafe(F.col(id_column).cast("long"))
    return docs.withColumn(key, row_key(docs, id_column, text_column)).join(written(hit, "contaminated", batch_bytes=BATCH_BYTES), same, "left_anti").drop(key)
