"""Benchmark decontamination by template canonicalisation.

Texts become sequences of tokens in which numbers, units and names are typed placeholders. Windows of
plain lower-case tokens are hash-joined to those of the benchmark for verbatim copies, whatever they are made of. Windows of
canonical tokens are hash-joined for copies with other values; the values behind the placeholders must
then map consistently (each value of the question to one value of the document, and no two names or units to one)
before a match with other numbers or names counts as the same question. Every occurrence, verbatim or not, is judged by
itself: hits of one alignment (place in the text less place in the item) belong together, and alignments near them join in.
The benchmark is canonicalised on the cluster and dealt in slices of bounded size; each slice is broadcast and joined inside
an Arrow function, so documents are never shuffled and every text is judged whole, by itself.
"""

from __future__ import annotations

import pickle
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache, reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from votemine.llm.common import Rolling, give_back, mix64, text_batches

#: Units of measure that follow numbers.
UNITS = frozenset(
    "mm cm m km inch inches foot feet yard yards mile miles mg g kg gram grams kilogram kilograms ton tons ml l litre litres liter liters "
    "second seconds minute minutes hour hours day days week weeks month months year years percent degree degrees dollar dollars euro euros "
    "cent cents pound pounds kmh mph watt watts volt volts".split()
)
NUMBER, UNIT, NAME = (np.uint64(x) for x in (0x11, 0x12, 0x13))
#: Kinds of code points. Tokens are words (with apostrophes between letters), numbers (with points and commas between digits),
#: currency signs before a digit, percent signs after one, and the marks that end a sentence.
_OTHER, _LETTER, _DIGIT, _APOSTROPHE, _POINT, _COMMA, _CURRENCY, _PERCENT, _END = range(9)
_WORD, _NUMBER, _SIGN, _STOP = range(1, 5)


@lru_cache(maxsize=1)
def _alphabet() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Kind, lower-case form, and whether it is upper or lower case, of every assigned code point; the last entry stands for all beyond."""
    chars = [chr(c) for c in range(0x3FFFF)]
    kind = np.array([_DIGIT if c.isdecimal() else _LETTER if c.isalnum() else _OTHER for c in chars] + [_OTHER], dtype=np.uint8)
    for marks, what in (("'\u2019", _APOSTROPHE), (".", _POINT), (",", _COMMA), ("$\u20ac\u00a3", _CURRENCY), ("%", _PERCENT), ("!?\n", _END)):
        kind[[ord(c) for c in marks]] = what
    lower = np.array([ord(x) if len(x := c.lower()) == 1 else i for i, c in enumerate(chars)] + [0], dtype=np.uint64)
    return kind, lower, np.array([c.isupper() for c in chars] + [False]), np.array([c.islower() or c.istitle() and not c.isupper() for c in chars] + [False])


@dataclass
class Canonical:
    """The tokens of several texts, one after the other, without the marks that end a sentence."""

    texts: list[str]
    first: np.ndarray  # first token of each text, and the end of the last
    start: np.ndarray  # place of each token in its text
    stop: np.ndarray
    word: np.ndarray  # 64-bit codes of the tokens, lower-cased
    code: np.ndarray  # canonical 64-bit codes
    slot: np.ndarray  # kind of placeholder, 0 for words

    def tokens(self, i: int) -> list[str]:
        """Lower-cased."""
        here = slice(self.first[i], self.first[i + 1])
        return [self.texts[i][a:b].lower() for a, b in zip(self.start[here].tolist(), self.stop[here].tolist(), strict=True)]


def _tokens(points: np.ndarray, roll: Rolling) -> tuple[np.ndarray, ...]:
    """Start, stop, kind, code (of the lower-case form) and title case of every token."""
    kinds, lower, upper, small = _alphabet()
    points = np.minimum(points, np.uint32(0x3FFFF))
    kind = kinds[points]
    before, after = np.r_[np.uint8(_OTHER), kind[:-1]], np.r_[kind[1:], np.uint8(_OTHER)]
    what = np.zeros(len(kind), dtype=np.uint8)
    what[(kind == _LETTER) | ((kind == _APOSTROPHE) & (before == _LETTER) & (after == _LETTER))] = _WORD
    inside = (before == _DIGIT) & (after == _DIGIT)
    what[(kind == _DIGIT) | (((kind == _POINT) | (kind == _COMMA)) & inside)] = _NUMBER
    what[((kind == _CURRENCY) & (after == _DIGIT)) | ((kind == _PERCENT) & (before == _DIGIT))] = _SIGN
    what[(kind == _END) | ((kind == _POINT) & ~inside)] = _STOP
    fresh = np.r_[True, what[1:] != what[:-1]] | (what >= _SIGN) if len(what) else np.zeros(0, dtype=bool)
    start = np.flatnonzero(fresh)
    stop = np.r_[start[1:], len(what)]
    keep = what[start] > 0
    start, stop = start[keep], stop[keep]
    code = roll.spans(roll.sums(mix64(lower[points] + np.uint64(1))), start, stop)
    smalls = np.r_[0, np.cumsum(small[points])]
    title = (what[start] == _WORD) & upper[points[start]] & ((stop - start == 1) | (smalls[stop] > smalls[start]))
    return start, stop, what[start], code, title


def _points(texts: list[str]) -> np.ndarray:
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


@lru_cache(maxsize=1)
def _unit_codes() -> np.ndarray:
    return np.sort(_tokens(_points([" ".join(UNITS)]), Rolling())[3])


def canonical(texts: list[str], roll: Rolling) -> Canonical:
    """Numbers, units after numbers and names become placeholders; sentence marks go.

    A word is a name if it has a capital inside a sentence; at the start of one only if the same text also has it inside.
    """
    ends = np.cumsum([len(t) + 1 for t in texts], dtype=np.int64)
    start, stop, kind, code, title = _tokens(_points([t + "\0" for t in texts]), roll)
    of = np.searchsorted(ends, start, side="right")
    opens = np.r_[True, (kind[:-1] == _STOP) | (of[1:] != of[:-1])] if len(kind) else np.zeros(0, dtype=bool)
    keep = kind != _STOP
    start, stop, kind, code, title, of, opens = (x[keep] for x in (start, stop, kind, code, title, of, opens))
    inner = title & ~opens
    own = mix64(code + of.astype(np.uint64))  # a word of one text
    name = inner | (title & np.isin(own, own[inner])) if inner.any() else inner
    number, unit = kind == _NUMBER, kind == _SIGN
    if number.any():
        after = np.flatnonzero(np.r_[False, number[:-1] & (of[1:] == of[:-1])])
        unit[after[np.isin(code[after], _unit_codes())]] = True
    out, slot = code.copy(), np.zeros(len(code), dtype=np.uint8)
    for where, mark in ((name, NAME), (number, NUMBER), (unit, UNIT)):
        out[where], slot[where] = mark, int(mark)
    offset = np.r_[0, ends[:-1]][of] if len(of) else of
    return Canonical(texts, np.searchsorted(of, np.arange(len(texts) + 1)), start - offset, stop - offset, mix64(code), mix64(out), slot)


@dataclass
class Book:
    """A slice of the benchmark: sorted window hashes with their places, per window length."""

    literal: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]  # hash, item number, position
    by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]  # the same of canonical windows
    ids: list[int]
    sizes: list[int]
    tokens: list[list[str]]
    slots: list[np.ndarray]  # kind of each token's placeholder, 0 for words


def make_book(items: list[tuple[int, str]], window: int, least: int) -> Book:
    """Items under `window` tokens have one window; those under `least` tokens say too little without their own words and have no canonical one."""
    roll = Rolling()
    literal: dict[int, list[tuple[np.ndarray, int, np.ndarray]]] = {}
    slotted: dict[int, list[tuple[np.ndarray, int, np.ndarray]]] = {}
    book = Book({}, {}, [], [], [], [])
    for item, text in items:
        c = canonical([text or ""], roll)
        n = len(c.code)
        if not n:
            continue
        k, number = min(window, n), len(book.ids)
        literal.setdefault(k, []).append((roll.windows(roll.sums(c.word), k), number, np.arange(n - k + 1)))
        h = roll.windows(roll.sums(c.code), k)
        words = np.convolve(c.slot == 0, np.ones(k, dtype=int), "valid")
        places = np.flatnonzero(2 * words >= k)  # canonical windows of mostly placeholders say nothing
        if n >= least:
            slotted.setdefault(k, []).append((h[places], number, places))
        book.ids.append(item)
        book.sizes.append(n)
        book.tokens.append(c.tokens(0))
        book.slots.append(c.slot)
    for parts, table in ((literal, book.literal), (slotted, book.by_length)):
        for k, found in parts.items():
            h = np.concatenate([x[0] for x in found])
            who = np.concatenate([np.full(len(x[0]), x[1]) for x in found])
            at = np.concatenate([x[2] for x in found])
            order = np.argsort(h, kind="stable")
            table[k] = (h[order], who[order], at[order])
    return book


def _hits(by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]], codes: np.ndarray, first: np.ndarray, roll: Rolling) -> dict[tuple[int, int], list[tuple[int, int, int]]]:
    """(text, item number) -> (place in the text, place in the item, length) of the windows that agree."""
    hits: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    sums = roll.sums(codes)
    for k, (keys, who, where) in by_length.items():
        h = roll.windows(sums, k)
        if not len(keys) or not len(h):
            continue
        lo = np.searchsorted(keys, h)
        lo[lo == len(keys)] = 0
        at = np.flatnonzero(keys[lo] == h)
        of = np.searchsorted(first, at, side="right") - 1
        for p, text in zip(at.tolist(), of.tolist(), strict=True):
            if p + k > first[text + 1]:  # no window reaches into the next text
                continue
            i = int(lo[p])
            while i < len(keys) and keys[i] == h[p]:
                hits.setdefault((text, int(who[i])), []).append((p - int(first[text]), int(where[i]), k))
                i += 1
    return hits


def _agree(values: dict[tuple[int, str], str], more: dict[tuple[int, str], str]) -> bool:
    """True if both maps give every value the same replacement, and no replacement of a name or unit stands for two."""
    if any(values.get(a, b) != b for a, b in more.items()):
        return False
    whole = values | more
    single = [(kind, b) for (kind, _), b in whole.items() if kind != int(NUMBER)]
    return len(set(single)) == len(single)


def covered(found: list[tuple[int, int, int]], size: int, need: float, slots: np.ndarray, item: list[str], text: list[str]) -> int:
    """Tokens of the item that one occurrence with consistent values covers, 0 if none covers enough.

    Hits of one alignment belong together and must be consistent; alignments up to the item's length apart join them if
    their values agree, so that words put in or left out do not tear an occurrence.
    """
    aligned: dict[int, list[tuple[int, int]]] = {}
    for p, q, k in found:
        aligned.setdefault(p - q, []).append((q, k))
    parts = []
    for shift in sorted(aligned):
        mask, values, sound = np.zeros(size, dtype=bool), {}, True
        for q, k in aligned[shift]:
            mask[q : q + k] = True
        for q in np.flatnonzero(mask & (slots > 0)).tolist():
            key, value = (int(slots[q]), item[q]), text[shift + q]
            sound &= values.setdefault(key, value) == value
        if sound and _agree(values, {}):
            parts.append((shift, mask, values))
    for seed in sorted(range(len(parts)), key=lambda i: (-int(parts[i][1].sum()), i)):
        shift, mask, values = parts[seed][0], parts[seed][1].copy(), dict(parts[seed][2])
        lo, hi = bisect_left(parts, shift - size, key=lambda x: x[0]), bisect_right(parts, shift + size, key=lambda x: x[0])
        for other in sorted(range(lo, hi), key=lambda i: (abs(parts[i][0] - shift), i)):
            _, more, theirs = parts[other]
            if _agree(values, theirs):
                mask |= more
                values.update(theirs)
        if mask.sum() >= need:
            return int(mask.sum())
    return 0


def judge(texts: list[str], book: Book, roll: Rolling, share: float) -> list[list[dict]]:
    """The items of `book` that each text holds."""
    c = canonical(texts, roll)
    copied, alike = _hits(book.literal, c.word, c.first, roll), _hits(book.by_length, c.code, c.first, roll)
    out: list[list[dict]] = [[] for _ in texts]
    for text, item in sorted(copied.keys() | alike.keys(), key=lambda x: (x[0], book.ids[x[1]])):
        size, hit = book.sizes[item], (text, item)
        if n := covered(copied.get(hit, []), size, share * size, np.zeros(size, dtype=np.uint8), [], []):
            kind = "exact"
        elif n := covered(alike.get(hit, []), size, share * size, book.slots[item], book.tokens[item], c.tokens(text)):
            kind = "reparameterised"
        else:
            continue
        out[text].append({"item_id": book.ids[item], "kind": kind, "covered": n, "item_tokens": size})
    return out


_LEAK = pa.list_(pa.struct([("item_id", pa.int64()), ("kind", pa.string()), ("covered", pa.int32()), ("item_tokens", pa.int32())]))


def leaks(text: Column, book: Broadcast, share: float = 0.6, batch_chars: int = 1 << 17) -> Column:
    """Array of the benchmark items found in a text; empty for null. `book` is a broadcast Book; texts are judged some at a time."""

    @F.arrow_udf("array<struct<item_id:long,kind:string,covered:int,item_tokens:int>>")
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        roll, own = Rolling(), book.value
        for column in batches:
            done, held, size = [], [], 0
            for i in range(len(column)):
                held.append(column[i].as_py() or "")
                size += len(held[-1])
                if size >= batch_chars:
                    done += judge(held, own, roll, share)
                    held, size = [], 0
            yield pa.array(done + (judge(held, own, roll, share) if held else []), _LEAK)
        give_back()

    return run(text)


def books(benchmark: DataFrame, window: int = 8, least: int = 5, slice_bytes: int = 32 << 20) -> Iterator[Broadcast]:
    """The benchmark in slices of about `slice_bytes` of text each, one at a time: made on the cluster, broadcast as they are."""
    text_batches(benchmark.sparkSession)
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id is not null and text is not null")
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    slices = max(1, -(-total // slice_bytes))

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items = [x for batch in batches for x in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(make_book(sorted(items), window, least))], pa.binary())], names=["book"])

    for s in range(slices):
        part = rows.where(F.pmod(F.xxhash64("item_id"), F.lit(slices)) == s)
        row = part.coalesce(1).mapInArrow(made, "book binary").first()  # none for a table without partitions
        yield benchmark.sparkSession.sparkContext.broadcast(pickle.loads(row["book"]) if row else make_book([], window, least))


def find_leaks(docs: DataFrame, benchmark: DataFrame, slice_bytes: int = 32 << 20, **measure: float) -> DataFrame:
    """doc_id, item_id, kind, covered, item_tokens for every document of `docs(doc_id, text)` that holds an item of `benchmark(item_id, text)`.

    An item is held if windows that agree cover `share` of its tokens in one occurrence: kind `exact` with the item's own
    words, numbers, units and names (case and marks between them do not count), `reparameterised` with others that replace
    them consistently. A text may hold several variants of an item. Items under eight tokens must stand whole; items under
    five are looked for verbatim only, as are windows of mostly placeholders. Null texts, null items and items without
    tokens match nothing, repeated rows give rows each, and other columns are ignored. An empty benchmark or an empty table
    gives an empty result. One pass over the texts for each `slice_bytes` of benchmark.
    """
    parts = [docs.select("doc_id", F.explode(leaks(F.col("text"), book, **measure)).alias("leak")).select("doc_id", "leak.*") for book in books(benchmark, slice_bytes=slice_bytes)]
    return reduce(DataFrame.unionByName, parts)


def drop_leaks(docs: DataFrame, benchmark: DataFrame, slice_bytes: int = 32 << 20, **measure: float) -> DataFrame:
    """`docs` without the rows whose text holds a benchmark item; null texts stay."""
    for book in books(benchmark, slice_bytes=slice_bytes):
        docs = docs.where(F.size(leaks(F.col("text"), book, **measure)) == 0)
    return docs
