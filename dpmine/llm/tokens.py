"""Encoding with the `tokenizers` library, each distinct piece of text only once.

Byte-level and word-end BPE never merge across certain white space, so the ids of
a text are the ids of its pieces in order. Texts are cut and their pieces numbered by
Arrow's kernels; only distinct pieces of a batch meet Python. A worker keeps the ids of
pieces that it has met, and hands new ones to the library, many in one call, without
the punctuation and lines behind a word, which the tokenizers cut off, too. Texts for
which the cut isn't safe go to the library whole. The ids are the library's own.

Byte-level BPE over texts of ASCII, common punctuation and Latin, Greek and Cyrillic letters goes a shorter way (``Units``): the
bytes of a slice are cut into the library's own units at once, and units that are new
are handed to its model many in one call, behind each a letter that nothing merges with.
"""

from __future__ import annotations

import os
import re
from itertools import chain
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Pieces that a worker keeps at most, about: with half of them the store starts afresh, the half before is looked at
#: once more for what comes again. Results don't depend on it.
KEPT = 700_000
PER_CALL = 100
_FIRST = itemgetter(0)
#: Words that each tokenizer takes as one unit: letters of long standing, for "word" those that its normaliser leaves alone.
_ONE_UNIT = {"blank": re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]+"), "word": re.compile("[a-z\u00df-\u00f6\u00f8-\u00ff]+")}
_SELVES = [*range(33, 127), *range(161, 173), *range(174, 256)]
#: Byte-level tokenizers write a byte as a letter: itself if printable, else the next letter from 256 on.
_BYTE_LETTERS = {b: 256 + k for k, b in enumerate(b for b in range(256) if b not in _SELVES)}
_LETTERS_ALL = np.array([_BYTE_LETTERS.get(b, b) for b in range(256)], "<u4")
_LETTERS = np.where(np.arange(256) == 10, 10, _LETTERS_ALL).astype("<u4")
_SPACES = pa.array([chr(k) for k in range(0x3001) if chr(k).isspace()], pa.large_string())
_LETTER_LAST = "[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]$"
#: ASCII marks that end a run of letters for the tokenizers here; the apostrophe isn't among them, as it leads contractions.
_MARKS = '.,;:!?)"'

#: Units that a worker keeps at most, as Arrow strings with their ids; beyond it the half that came in most slices stays, but
#: none of more than LONG bytes. Results don't depend on it.
KEPT_UNITS = 600_000
KEPT_BYTES = 64 << 20
LONG = 100
#: New units that the model gets as one sequence: many save calls, but its queue of merges grows.
PER_SEQUENCE = 32
_SPACE, _LETTER, _DIGIT, _OTHER, _ODD = range(5)
#: Kinds of ASCII, of the other characters of two bytes and of U+2000 to U+203F, as far as they have long been what they are. Odd are the
#: rest, and white space that isn't ASCII; a text with one of them goes by pieces.
_KIND, _KIND_2, _KIND_20 = (np.full(n, _ODD, np.uint8) for n in (256, 2048, 64))
_KIND[33:127] = _OTHER
_KIND[[9, 10, 13, 32]] = _SPACE
_KIND[[*range(65, 91), *range(97, 123)]] = _LETTER
_KIND[48:58] = _DIGIT
_KIND_2[0xA1:0xC0] = _OTHER
_KIND_2[[0xB2, 0xB3, 0xB9, 0xBC, 0xBD, 0xBE]] = _DIGIT
_KIND_2[[0xAA, 0xB5, 0xBA, *range(0xC0, 0x200), *range(0x391, 0x3A2), *range(0x3A3, 0x3CF), *range(0x400, 0x482), *range(0x490, 0x4C0)]] = _LETTER
_KIND_2[[0xD7, 0xF7]] = _OTHER
_KIND_20[[*range(0x10, 0x28), *range(0x30, 0x3F)]] = _OTHER


def _byte_letters(words: list[str]) -> list[str]:
    """Words without white space as byte-level models see them, all turned at once."""
    return _LETTERS[np.frombuffer("\n".join(words).encode(), np.uint8)].tobytes().decode("utf-32-le").split("\n") if words else []


def _strings(column: pa.Array) -> list[str]:
    """As to_pylist, but without an Arrow scalar for each string."""
    return column.to_numpy(zero_copy_only=False).tolist()


def _bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of an array of large strings that starts at its buffers' start, and where each string begins, and the end."""
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[: len(column) + 1] if offsets else np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[: offsets[-1]] if data else np.zeros(0, np.uint8), offsets


def _ends_in_space(pieces: pa.Array) -> np.ndarray:
    return pc.is_in(pc.utf8_slice_codeunits(pieces, -1), _SPACES).to_numpy(zero_copy_only=False)


def _word_and_marks(piece: str) -> tuple[str, ...]:
    stem = piece.rstrip(_MARKS)
    if len(stem) == len(piece) or not stem or not stem[-1].isalpha() or stem[-1] > "ɏ":  # letters beyond may be unknown to the library
        return (piece,)
    return stem, piece[len(stem) :]


def cut_piece(piece: str) -> list[str]:
    """Parts of a piece without blanks that byte-level BPE never merges: lines, and the marks behind a word."""
    if "\n" not in piece:
        return [*_word_and_marks(piece)]
    out, held = [], ""
    for k, line in enumerate(piece.split("\n")):
        if k and held and not held[-1].isspace():
            out += _word_and_marks(held)
            held = ""
        held += "\n" * bool(k) + line
    return out + [*_word_and_marks(held)]


def kinds_of(data: np.ndarray) -> np.ndarray:
    """The kind of the character that each byte belongs to; data: UTF-8."""
    kind = _KIND[data]
    at = np.flatnonzero((data >= 0xC0) & (data < 0xE0))
    kind[at] = kind[at + 1] = _KIND_2[(data[at] & 0x1F).astype(np.int64) << 6 | data[at + 1] & 0x3F]
    at = np.flatnonzero(data == 0xE2)
    at = at[data[at + 1] == 0x80]
    kind[at] = kind[at + 1] = kind[at + 2] = _KIND_20[data[at + 2] & 0x3F]
    return kind


def unit_starts(data: np.ndarray, kind: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """Whether a unit of byte-level pre-tokenisation starts at each byte of texts without odd characters; begins: where the texts do.

    Units are runs of letters, of digits, of other characters, each with one blank before it; a contraction behind
    something else; white space but its last character, if something follows; that one, if it isn't a blank.
    """
    first = np.zeros(len(data) + 3, np.bool_)
    first[begins] = first[len(data) :] = True
    space = kind == _SPACE
    out = first[: len(data)].copy()
    out[1:] |= (kind[1:] != kind[:-1]) & ((data[:-1] != 32) | space[1:])
    out[:-1] |= space[:-1] & ~space[1:] & ~first[1 : len(data)]
    quotes = np.flatnonzero(data == 39)
    quotes = quotes[out[quotes] & ~first[quotes + 1]]
    follows = np.append(data, [0, 0])
    one, two = follows[quotes + 1], follows[quotes + 2]
    short = np.isin(one, [*b"stmd"])
    long = ((two == 101) & ((one == 114) | (one == 118)) | (one == 108) & (two == 108)) & ~first[quotes + 2]
    out[quotes[short | long] + 1] = False
    ends = np.concatenate([quotes[short] + 2, quotes[long] + 3])
    out[ends[ends < len(data)]] = True
    return out


class Units:
    """Encodes texts by the distinct units of a slice. What a worker has met lies in Arrow arrays and is numbered together with the slice."""

    def __init__(self, tokenizer, between: str, between_id: int):
        from tokenizers import Tokenizer

        self.bare, self.between, self.between_id = Tokenizer(tokenizer.model), ord(between), between_id
        self.specials = [t.content for t in tokenizer.get_added_tokens_decoder().values()]
        self.known = pa.array([], pa.large_string())
        self.pool, self.sizes, self.slices_in = np.zeros(0, "<u4"), np.zeros(0, np.int64), np.zeros(0, np.int64)

    @classmethod
    def of(cls, tokenizer) -> Units | None:
        """None if the tokenizer isn't plain byte-level BPE, or merges every letter that could stand between units."""
        from tokenizers import models, pre_tokenizers

        pre, model = tokenizer.pre_tokenizer, tokenizer.model
        if not isinstance(pre, pre_tokenizers.ByteLevel) or pre.add_prefix_space or not pre.use_regex or tokenizer.normalizer is not None:
            return None
        if not isinstance(model, models.BPE) or model.dropout or model.ignore_merges or model.continuing_subword_prefix or model.end_of_word_suffix:
            return None
        vocab = tokenizer.get_vocab(with_added_tokens=False)
        for letter in (chr(_LETTERS_ALL[b]) for b in np.flatnonzero(_KIND[:32] == _ODD)):
            if letter in vocab and sum(letter in x for x in vocab) == 1:
                return cls(tokenizer, letter, vocab[letter])
        return None

    def odd(self, column: pa.Array, kind: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Texts that can't be cut here: with odd characters, or with the library's own added tokens."""
        out = np.zeros(len(column), np.bool_)
        out[np.searchsorted(offsets, np.flatnonzero(kind == _ODD), "right") - 1] = True
        for special in self.specials:
            out |= pc.match_substring(column, special).to_numpy(zero_copy_only=False)
        return out

    def encode_many(self, data: np.ndarray, kind: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """data: the bytes of texts that aren't odd; kind: theirs; offsets: where the texts begin, and the end."""
        if not len(data):
            return [b""] * (len(offsets) - 1)
        starts = np.flatnonzero(unit_starts(data, kind, offsets[:-1]))
        units = pa.LargeStringArray.from_buffers(len(starts), pa.py_buffer(np.append(starts, len(data))), pa.py_buffer(data))
        numbered = pa.chunked_array([self.known, units]).dictionary_encode().chunks[-1]
        codes, n = numbered.indices.to_numpy(), len(self.known)
        self.known = numbered.dictionary
        if len(self.known) > n:
            ids, sizes = self._learn(self.known.slice(n))
            self.pool, self.sizes = np.concatenate([self.pool, ids]), np.concatenate([self.sizes, sizes])
            self.slices_in = np.append(self.slices_in, np.zeros(len(sizes), np.int64))
        self.slices_in += np.bincount(codes, minlength=len(self.known)) > 0
        ids, upto = _gather(self.pool, self.sizes, codes)
        cuts = (upto[np.searchsorted(starts, offsets)] * 4).tolist()
        if len(self.known) > KEPT_UNITS or self.known.nbytes > KEPT_BYTES:
            self._forget()
        ids = ids.tobytes()
        return [ids[a:b] for a, b in zip(cuts, cuts[1:])]

    def _learn(self, new: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of new units, one behind the other, and their number of each."""
        data = np.frombuffer(b"".join(_strings(new.cast(pa.large_binary()))), np.uint8)
        ends = np.cumsum(pc.binary_length(new).to_numpy())
        letters = np.insert(_LETTERS_ALL[data], ends, self.between).tobytes().decode("utf-32-le")
        cuts = [0, *(ends + np.arange(1, len(ends) + 1))[PER_SEQUENCE - 1 :: PER_SEQUENCE].tolist(), len(letters)]
        found = self.bare.encode_batch_fast([letters[a:b] for a, b in zip(cuts, cuts[1:]) if a < b], add_special_tokens=False)
        ids = np.fromiter(chain.from_iterable(e.ids for e in found), "<u4")
        between = ids == self.between_id
        at = np.flatnonzero(between)
        if len(at) != len(new):
            raise ValueError("the model merged what stands between units")
        return ids[~between], np.diff(at, prepend=-1) - 1

    def _forget(self) -> None:
        keep = np.flatnonzero(pc.binary_length(self.known).to_numpy() <= LONG)
        keep = np.sort(keep[np.argsort(self.slices_in[keep], kind="stable")[-(KEPT_UNITS // 2) :]])
        self.pool, _ = _gather(self.pool, self.sizes, keep)
        self.known, self.sizes, self.slices_in = self.known.take(pa.array(keep)), self.sizes[keep], self.slices_in[keep] // 2


def _gather(pool: np.ndarray, sizes: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The entries of the pool that codes name, in their order, and where each begins, and the end. sizes: of the entries, which lie one behind the other."""
    begin, lengths = np.cumsum(sizes) - sizes, sizes[codes]
    upto = np.append(0, np.cumsum(lengths))
    kind = np.int32 if upto[-1] < 1 << 31 and len(pool) < 1 << 31 else np.int64
    at = np.repeat((begin[codes] - upto[:-1]).astype(kind), lengths)
    at += np.arange(upto[-1], dtype=kind)
    return pool[at], upto


class PieceEncoder:
    """``cut``: "blank" (byte-level, a blank leads its word), "units" (byte-level, too, by units where texts allow it), "word" (white space and ASCII case are dropped by the tokenizer) or None (whole texts)."""

    def __init__(self, path: str, cut: str | None, plain_specials: bool = False):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = plain_specials
        self.cut = "blank" if cut == "units" else cut
        self.units = Units.of(self.tokenizer) if cut == "units" else None
        self.ids: dict[str, bytes] = {"": b""} if cut == "word" else {}
        self.inner: dict[str, bytes] = {}  # of parts without a blank before them
        self.ids_before: dict[str, bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _behind(self, part: str) -> bytes:
        """Ids of a part that stands behind another one, or first in a text."""
        found = self.inner.get(part)
        if found is None:
            found = self.inner[part] = self.whole(part)
        return found

    def _learn(self, new: pa.Array) -> None:
        """new: distinct pieces that aren't known."""
        lead, words = " " * (self.cut == "blank"), _strings(new)
        lines = pc.match_substring(new, "\n").to_numpy(zero_copy_only=False) & bool(lead)
        odd = _ends_in_space(new) | (pc.binary_length(new).to_numpy() == 0) if lead else np.zeros(len(words), np.bool_)
        stems = pc.utf8_rtrim(new, _MARKS)
        shorter = pc.binary_length(stems).to_numpy() < pc.binary_length(new).to_numpy()
        marked = pc.match_substring_regex(stems, _LETTER_LAST).to_numpy(zero_copy_only=False) & shorter
        heads, parts = _strings(stems), {}
        for k in np.flatnonzero(shorter & ~marked).tolist():
            heads[k] = words[k]
        for k in np.flatnonzero(odd).tolist():
            self.ids[words[k]] = self.whole(lead + words[k])
        for k in np.flatnonzero(lines & ~odd).tolist():
            parts[words[k]] = own = cut_piece(words[k])
            heads[k] = own[0]
        heads_left = [*dict.fromkeys(heads)]
        self._learn_heads([heads_left[k] for k in self._unknown(heads_left)])
        for x, own in parts.items():
            self.ids[x] = self.ids[own[0]] + b"".join(map(self._behind, own[1:]))
        for k in np.flatnonzero(marked & ~lines & ~odd).tolist():
            self.ids[words[k]] = self.ids[heads[k]] + self._behind(words[k][len(heads[k]) :])

    def _learn_heads(self, heads: list[str]) -> None:
        """Words of letters that are known to be one unit of the tokenizer go to its model directly, others through all of it."""
        plain, lead, tokenize = _ONE_UNIT[self.cut].fullmatch, "\u0120" * (self.cut == "blank"), self.tokenizer.model.tokenize
        some, rest = [], []
        for x in heads:
            (some if plain(x) else rest).append(x)
        found = [[t.id for t in tokenize(lead + x)] for x in _byte_letters(some)]
        self._keep(some, list(chain.from_iterable(found)), np.cumsum(np.fromiter(map(len, found), np.int64, len(found))))
        rest = [x for x in rest if x and not (lead and x[-1].isspace())]
        for at in range(0, len(rest), PER_CALL):
            some = rest[at : at + PER_CALL]
            lengths = np.fromiter(map(len, some), np.int64, len(some)) + 1
            e = self.tokenizer.encode(" " * bool(lead) + " ".join(some), add_special_tokens=False)
            ends = np.searchsorted(np.fromiter(map(_FIRST, e.offsets), np.int64, len(e.offsets)), np.cumsum(lengths), "left")
            ends[-1] = len(e.ids)
            self._keep(some, e.ids, ends)

    def _keep(self, pieces: list[str], ids: list[int], ends: np.ndarray) -> None:
        data, upto = np.asarray(ids, "<u4").tobytes(), (4 * ends).tolist()
        self.ids.update(zip(pieces, map(data.__getitem__, map(slice, [0, *upto], upto))))

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if self.cut is None or not texts:
            return [self.whole(t) for t in texts]
        if self.units is None:
            return self._by_pieces(texts)
        column = pa.array(texts, pa.large_string())
        data, offsets = _bytes_of(column)
        kind = kinds_of(data)
        odd = self.units.odd(column, kind, offsets)
        if not odd.any():
            return self.units.encode_many(data, kind, offsets)
        data, offsets = _bytes_of(column.filter(pa.array(~odd)))
        plain = iter(self.units.encode_many(data, kinds_of(data), offsets))
        others = iter(self._by_pieces([texts[k] for k in np.flatnonzero(odd)]))
        return [next(others if k else plain) for k in odd.tolist()]

    def _by_pieces(self, texts: list[str]) -> list[bytes]:
        if 2 * len(self.ids) > KEPT:
            self.ids, self.ids_before = {"": b""} if self.cut == "word" else {}, self.ids
        if len(self.inner) > KEPT:
            self.inner = {}
        column = pa.array(texts, pa.large_string())
        parts = pc.ascii_split_whitespace(pc.ascii_lower(column)) if self.cut == "word" else pc.split_pattern(column, " ")
        numbered = pc.dictionary_encode(parts.flatten())
        kinds, codes, ends = numbered.dictionary, numbered.indices.to_numpy(), parts.offsets.to_numpy()
        words, known, ends = _strings(kinds), self.ids, ends - ends[0]
        if new := self._unknown(words):
            self._learn(kinds.take(pa.array(new)))
        table = [*map(known.__getitem__, words)]
        odd: list[int] = []
        if self.cut == "blank":
            first, last = ends[:-1], np.zeros(len(codes), np.bool_)
            last[ends[1:] - 1] = True
            empty = pc.binary_length(kinds).to_numpy() == 0
            # a blank after other white space belongs to one run with it, which may not be cut
            run = (_ends_in_space(kinds) | empty)[codes] & ~last
            run[first] &= ~empty[codes[first]]
            odd = np.unique(np.searchsorted(ends, np.flatnonzero(run), "right") - 1).tolist()
            codes, heads, gone = codes.copy(), codes[first].tolist(), set(odd)
            codes[first] = len(words) + np.arange(len(texts), dtype=codes.dtype)
            table += [b"" if k in gone else self._first(words[c]) for k, c in enumerate(heads)]
        return self._gathered(texts, table, codes, ends, odd)

    def _unknown(self, words: list[str]) -> list[int]:
        """Places of the words that have to be learnt; what the half before knows is taken over."""
        known, before = self.ids, self.ids_before
        new = [k for k, w in enumerate(words) if w not in known]
        if not before:
            return new
        again = [words[k] for k in new if words[k] in before]
        known.update(zip(again, map(before.__getitem__, again)))
        return [k for k in new if words[k] not in known] if again else new

    def _first(self, piece: str) -> bytes:
        if not piece:
            return b""
        if piece[-1].isspace():
            return self.whole(piece)
        return b"".join(map(self._behind, cut_piece(piece)))

    def _gathered(self, texts, table, codes, ends, odd) -> list[bytes]:
        pool, sizes = np.frombuffer(b"".join(table), "<u4"), np.fromiter(map(len, table), np.int64, len(table)) >> 2
        ids, upto = _gather(pool, sizes, codes)
        ids = ids.tobytes()
        cuts = (upto[ends] * 4).tolist()
        out = [ids[a:b] for a, b in zip(cuts, cuts[1:])]
        for k in odd:
            out[k] = self.whole(texts[k])
        return out


_encoders: dict = {}


def encoder(path: str, cut: str | None, plain_specials: bool = False) -> PieceEncoder:
    """One for each worker process, kept between tasks."""
    key = (path, cut, plain_specials)
    if key not in _encoders:
        _encoders[key] = PieceEncoder(*key)
    return _encoders[key]


def slices(texts, most_chars: int = 4_000_000):
    """(start, list of texts) with a bounded number of characters, whole texts only."""
    at, held, n = 0, [], 0
    for k, t in enumerate(texts):
        held.append(t or "")
        n += len(held[-1])
        if n >= most_chars:
            yield at, held
            at, held, n = k + 1, [], 0
    if held:
        yield at, held
