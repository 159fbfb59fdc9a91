"""Suffix-array dedup on sparse suffixes: minimiser positions, sorted neighbours, extended matches.

Only suffixes that start at content-selected positions are kept: of every `slack + 1` successive
grams of `length - slack` words the one with the least hash, so every passage of `length` words
holds one at the same place in all its occurrences. A suffix is a row of fixed size: the hash of its gram and, for each
of the `slack + 1` ways to extend the gram left and right to `length` words, 32 bits of the hash of all those words. The
rows are sorted over the cluster by range (equal grams that many documents share are split, none lands in one task; the
bounds come from a small sample of documents and only balance the work), runs of equal grams are compared with what
precedes and follows them in the sort, and a window of `length` words around the gram repeats if another row of the run has
the same extension. Runs cut by the border of a range are settled by a second, small exchange of their windows.

A passage of `length` words that occurs in two documents is always found. Words count in full: two windows that
differ pass for equal with a chance of 2^-32 if they share their gram, of 2^-96 else.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from votemine.llm.common import Rolling, cut, give_back, mix64, text_batches, word_hashes

#: Words by which a gram is shorter than a passage.
SLACK = 16
_WORDS_RE = r"[^\x20\x09-\x0D]+"
_CODES = [f"c{i}" for i in range((SLACK + 2) // 2)]  # two extensions a long
_SUFFIX = ["key", *_CODES, "doc_id", "pos"]
_FOUND = "doc_id long, start int, stop int, later boolean, open_window long"


def anchors(texts: list[str], roll: Rolling, length: int) -> tuple[np.ndarray, ...]:
    """Number of the text, key, codes and pos of the kept suffixes of some texts; codes of windows that leave the text are zero."""
    h, first = word_hashes(texts, roll)
    sums, gram = roll.sums(h), length - SLACK
    of = np.repeat(np.arange(len(texts)), np.diff(first))
    keys, whole = roll.windows(sums, gram), roll.windows(sums, length)
    starts = np.flatnonzero(of[: len(whole)] == of[length - 1 :][: len(whole)]) if len(whole) else np.zeros(0, dtype=np.int64)  # windows inside a text
    codes = np.zeros(len(h) + 2 * SLACK, dtype=np.uint32)
    codes[SLACK + starts] = np.maximum(whole[starts] >> np.uint64(32), np.uint64(1))
    pos = starts
    if len(starts):
        view = np.lib.stride_tricks.sliding_window_view(keys, SLACK + 1)
        pos = np.unique(np.concatenate([s + view[s].argmin(axis=1) for s in np.array_split(starts, -(-len(starts) // 4096))]))
    made = np.zeros((len(pos), 2 * len(_CODES)), dtype=np.uint32)
    made[:, : SLACK + 1] = codes[(pos + SLACK)[:, None] - np.arange(SLACK + 1)]
    inside = pos - first[of[pos]]
    made[:, : SLACK + 1][np.arange(SLACK + 1) > inside[:, None]] = 0  # windows that begin in the text before
    return (of[pos], keys[pos].view(np.int64), *np.ascontiguousarray(made.view(np.int64).T), inside.astype(np.int32))


def sparse_suffixes(docs: DataFrame, length: int, then: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]] | None = None, batch_chars: int = 1 << 17) -> DataFrame:
    """The kept suffixes of every text of `docs(doc_id, text)` with `length` words at least; `then` may add the range of each."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        roll = Rolling()
        for batch in batches:
            held, ids, size = [], [], 0
            for i in range(batch.num_rows):
                held.append(batch.column(1)[i].as_py())
                ids.append(batch.column(0)[i].as_py())
                size += len(held[-1])
                if size >= batch_chars or i == batch.num_rows - 1:
                    of, *columns = anchors(held, roll, length)
                    if len(of):
                        yield pa.RecordBatch.from_arrays([*map(pa.array, columns[:-1]), pa.array(np.array(ids, dtype=np.int64)[of]), pa.array(columns[-1])], names=_SUFFIX)
                    held, ids, size = [], [], 0
        give_back()

    text_batches(docs.sparkSession)
    usable = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    schema = f"key long, {', '.join(f'{c} long' for c in _CODES)}, doc_id long, pos int"
    return usable.mapInArrow(run, schema) if then is None else usable.mapInArrow(lambda batches: then(run(batches)), f"{schema}, part int")


def _order(key: np.ndarray, code: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Byte strings that sort by (signed) key, then extension, then a mix of doc_id."""
    three = np.stack([key.view(np.uint64) ^ np.uint64(1 << 63), code.view(np.uint64), mix64(doc.view(np.uint64))], axis=1)
    return np.ascontiguousarray(three.astype(">u8")).view("S24").ravel()


def range_bounds(docs: DataFrame, length: int, parts: int, per_part: int = 20, thin: int = 8) -> np.ndarray:
    """Borders of `parts` ranges of suffixes, from about parts x per_part documents in hash order and every `thin`-th of their suffixes.

    They balance the ranges and decide nothing else: any borders give the same result.
    """
    rows = docs.select("doc_id").where("doc_id is not null").count()
    share = min(1.0, parts * per_part / max(rows, 1))
    some = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(1 << 30)) < F.lit(int(share * (1 << 30))))
    seen = sparse_suffixes(some, length).where(F.pmod(F.xxhash64("doc_id", "pos"), F.lit(thin)) == 0).select("key", "c0", "doc_id").toArrow()
    order = np.sort(_order(*(seen[c].to_numpy() for c in ("key", "c0", "doc_id"))))
    borders = np.unique(order[(np.arange(1, parts) * len(order)) // parts]) if len(order) else order
    del seen, order
    give_back()
    return borders


def sorted_ranges(docs: DataFrame, length: int, range_bytes: int = 32 << 20) -> DataFrame:
    """The kept suffixes, dealt by range and sorted by key inside; the suffixes of texts are made once.

    There are as many ranges as shuffle partitions are set, more where a range would hold more than `range_bytes` of text's suffixes.
    """
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-size // range_bytes))
    borders = docs.sparkSession.sparkContext.broadcast(range_bounds(docs, length, parts))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.searchsorted(borders.value, _order(*(batch.column(c).to_numpy() for c in ("key", "c0", "doc_id"))), side="right")
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(at.astype(np.int32))], names=[*_SUFFIX, "part"])

    dealt = sparse_suffixes(docs, length, place).repartitionById(parts, "part").drop("part")
    return dealt.sortWithinPartitions("key", "c0", "doc_id", "pos")


def windows_of(rows: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row number, words left of the gram and hash of every window that lies inside its text."""
    codes = np.ascontiguousarray(np.stack([rows[c] for c in _CODES], axis=1)).view(np.uint32)[:, : SLACK + 1]
    number, offset = np.nonzero(codes)
    x = mix64(rows["key"].view(np.uint64)[number] + offset.astype(np.uint64))
    return number, offset, mix64(x ^ codes[number, offset].astype(np.uint64))


def settle(rows: dict[str, np.ndarray], length: int, border: bool = False) -> tuple[tuple[np.ndarray, ...], tuple[np.ndarray, ...]]:
    """Repeated stretches (doc, start, stop, later) among runs of equal grams, and the windows left open.

    Complete runs leave nothing open. Of runs at a border, windows seen in one document only stay open, and of every
    other window its first occurrence, marked as repeated: another range may hold more of them, or an earlier one.
    """
    number, offset, value = windows_of(rows)
    order = np.argsort(value, kind="stable")
    if not border:
        same = value[order][1:] == value[order][:-1]
        order = order[np.r_[same, False] | np.r_[False, same]]
    number, offset, value = number[order], offset[order], value[order]
    doc, start = rows["doc_id"][number], rows["pos"][number] - offset
    order = np.lexsort((start, doc, value))
    number, offset, value, doc, start = (x[order] for x in (number, offset, value, doc, start))
    head = np.flatnonzero(np.r_[True, value[1:] != value[:-1]]) if len(value) else np.zeros(0, dtype=np.int64)
    size = np.diff(np.r_[head, len(value)])
    cross = np.repeat(doc[head] != doc[np.r_[head[1:], len(value)] - 1] if len(head) else np.zeros(0, dtype=bool), size)
    later = (doc != np.repeat(doc[head], size)) | (start != np.repeat(start[head], size))  # rows repeated whole are one place
    left = (~cross | ~later) if border else np.zeros(len(value), dtype=bool)
    return stretches(*(x[cross] for x in (number, offset, doc, start, later)), length), (doc[left], start[left], cross[left], value[left])


def stretches(number, offset, doc, start, later, length) -> tuple[np.ndarray, ...]:
    """Windows of one row that follow each other, with the same standing, as one stretch."""
    if not len(number):
        empty = np.zeros(0, dtype=np.int64)
        return empty, empty, empty, empty.astype(bool)
    order = np.lexsort((offset, number))
    number, offset, doc, start, later = (x[order] for x in (number, offset, doc, start, later))
    head = np.flatnonzero(np.r_[True, (number[1:] != number[:-1]) | (offset[1:] != offset[:-1] + 1) | (later[1:] != later[:-1])])
    tail = np.r_[head[1:], len(number)] - 1
    return doc[head], start[tail], start[head] + length, later[head]


def compare_sorted(suffixes: DataFrame, length: int) -> DataFrame:
    """`suffixes`: dealt and sorted as by sorted_ranges. Stretches of repeated words, and the windows of runs that a range border cuts."""

    def frame(doc, start, stop, later, window) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(doc, pa.int64()), pa.array(start, pa.int32()), pa.array(stop, pa.int32()), pa.array(later, pa.bool_()), window],
            names=["doc_id", "start", "stop", "later", "open_window"],
        )

    def compared(rows: dict[str, np.ndarray], border: bool) -> Iterator[pa.RecordBatch]:
        if not border:
            same = rows["key"][1:] == rows["key"][:-1]
            keep = np.r_[same, False] | np.r_[False, same]
            if not keep.any():
                return
            rows = {k: v[keep] for k, v in rows.items()}
        made, (doc, start, cross, value) = settle(rows, length, border)
        if len(made[0]):
            yield frame(*made, pa.nulls(len(made[0]), pa.int64()))
        if len(doc):
            yield frame(doc, start, start + length, cross, pa.array(value.view(np.int64)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] | None = None
        first_key = None
        for batch in batches:
            if not batch.num_rows:
                continue
            new = {k: batch.column(i).to_numpy(zero_copy_only=False) for i, k in enumerate(_SUFFIX)}
            held = new if held is None else {k: np.concatenate([held[k], new[k]]) for k in _SUFFIX}
            key = held["key"]
            if first_key is None:
                first_key = key[0]
            lo, hi = np.searchsorted(key, first_key, side="right"), np.searchsorted(key, key[-1], side="left")
            if key[0] != first_key:
                lo = 0
            if lo and hi >= lo:  # the first run is over: another range may hold more of it
                yield from compared({k: v[:lo] for k, v in held.items()}, border=True)
            if hi > lo:
                yield from compared({k: v[lo:hi] for k, v in held.items()}, border=False)
            if hi >= lo:
                held = {k: v[max(lo, hi):] for k, v in held.items()}
        if held is not None and len(held["key"]):
            yield from compared(held, border=True)
        give_back()

    return suffixes.mapInArrow(run, _FOUND)


def repeated_spans(docs: DataFrame, length: int = 50, later_only: bool = False) -> DataFrame:
    """doc_id, start_word, stop_word, n_words: merged stretches of words of `docs(doc_id, text)` in which every window
    of `length` words also occurs in another document.

    With later_only, windows that are the first occurrence (by doc_id, then place) of their words do not count: what
    remains is what a deduplicated corpus drops. Words are separated by ASCII white space and compared exactly. Null ids,
    null texts and texts under `length` words have no stretches; rows that share a doc_id count as one document. Other
    columns are ignored.
    """
    found = cut(compare_sorted(sorted_ranges(docs, length), length))
    settled = found.where("open_window is null").select("doc_id", "start", "stop", "later")
    opened = found.where("open_window is not null").withColumnRenamed("later", "crossed").select("open_window", "doc_id", "start", "stop", "crossed")
    shared = (
        opened.groupBy("open_window").agg(F.min(F.struct("doc_id", "start")).alias("head"), F.max("doc_id").alias("most"), F.max("crossed").alias("any_crossed"), F.count("*").alias("n"))
        .where("n > 1 and (any_crossed or head.doc_id != most)")
    )
    joined = opened.join(shared, "open_window").select("doc_id", "start", "stop", (F.struct("doc_id", "start") != F.col("head")).alias("later"))
    spans = settled.unionByName(joined)
    if later_only:
        spans = spans.where("later")
    spans = spans.groupBy("doc_id", "start").agg(F.max("stop").alias("stop"))
    before = F.max("stop").over(Window.partitionBy("doc_id").orderBy("start").rowsBetween(Window.unboundedPreceding, -1))
    islands = spans.withColumn("new", F.coalesce((F.col("start") > before).cast("int"), F.lit(1)))
    islands = islands.withColumn("island", F.sum("new").over(Window.partitionBy("doc_id").orderBy("start")))
    merged = islands.groupBy("doc_id", "island").agg(F.min("start").alias("start_word"), F.max("stop").alias("stop_word"))
    return merged.select("doc_id", "start_word", "stop_word", (F.col("stop_word") - F.col("start_word")).alias("n_words"))


def without_words(text: Column, spans: Column) -> Column:
    """The text without the given stretches of words (array of start, stop); what is left keeps its own white space."""
    import re

    rule = re.compile(_WORDS_RE)

    @F.arrow_udf("string")
    def run(texts: pa.Array, cuts: pa.Array) -> pa.Array:
        out = []
        for value, spans_ in zip(texts, cuts, strict=True):
            text_, todo = value.as_py(), spans_.as_py()
            if text_ is not None and todo:
                at = [(m.start(), m.end()) for m in rule.finditer(text_)]
                kept, upto = [], 0
                for span in sorted(todo, key=lambda s: s["start_word"]):
                    kept.append(text_[upto : at[span["start_word"]][0]])
                    upto = at[span["stop_word"]][0] if span["stop_word"] < len(at) else len(text_)
                text_ = "".join([*kept, text_[upto:]])
            out.append(text_)
        return pa.array(out, pa.string())

    return run(text, spans)


#: Documents and stretches to cut that are looked up by a broadcast.
BROADCAST_CUTS = 2_000_000


def drop_repeats(docs: DataFrame, length: int = 50) -> DataFrame:
    """`docs` with every repeated stretch cut from all texts but its first occurrence's; n_chars follows the text.

    Documents that lose all their words go. Rows without repeats, null ids and null texts stay as they are.
    """
    spans = repeated_spans(docs, length, later_only=True)
    per_doc = cut(spans.groupBy(F.col("doc_id").alias("_cut_id")).agg(F.collect_list(F.struct("start_word", "stop_word")).alias("_cuts")), compact=True)
    size = per_doc.agg(F.count("*").alias("docs"), F.coalesce(F.sum(F.size("_cuts")), F.lit(0)).alias("cuts")).first()
    if size["docs"] + size["cuts"] <= BROADCAST_CUTS:  # a few tens of bytes each; beyond, texts are shuffled to them
        per_doc = F.broadcast(per_doc)
    joined = docs.join(per_doc, docs["doc_id"] == per_doc["_cut_id"], "left")
    touched = F.col("_cuts").isNotNull() & F.col("text").isNotNull()
    cut_text = F.when(touched, without_words(F.col("text"), F.col("_cuts"))).otherwise(F.col("text"))
    made = joined.withColumn("_text", cut_text).where(~touched | F.col("_text").rlike(_WORDS_RE))
    columns = [F.col("_text").alias("text") if c == "text" else F.when(touched, F.length("_text").cast("long")).otherwise(F.col("n_chars")).alias("n_chars") if c == "n_chars" else docs[c] for c in docs.columns]
    return made.select(*columns)
