"""Profiles, the d-index, dictionaries and supports of transactions (tid, items)."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from votemine.session import cut


@dataclass(frozen=True)
class Profile:
    rows: int
    d: int
    max_len: int


def size_histogram(tx: DataFrame) -> DataFrame:
    return tx.groupBy(F.size("items").alias("len")).agg(F.count("*").alias("n"))


def d_index(tx: DataFrame) -> DataFrame:
    """One row: the largest d such that d transactions at least have d items at least."""
    longer = Window.orderBy(F.desc("len")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cumulated = size_histogram(tx).withColumn("at_least", F.sum("n").over(longer))  # one row a length: tiny
    return cumulated.agg(F.coalesce(F.max(F.least(F.col("len").cast("long"), "at_least")), F.lit(0)).alias("d"))


def d_by(tx: DataFrame, *keys: str) -> DataFrame:
    """keys, d: the d-index of the transactions of each group."""
    longer = Window.partitionBy(*keys).orderBy(F.desc("len")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cumulated = tx.groupBy(*keys, F.size("items").alias("len")).agg(F.count("*").alias("n")).withColumn("at_least", F.sum("n").over(longer))  # one row a group and length
    return cumulated.groupBy(*keys).agg(F.max(F.least(F.col("len").cast("long"), "at_least")).cast("int").alias("d"))


def d_of(histogram: Iterable[tuple[int, int]]) -> int:
    """The d-index from (length, transactions) pairs."""
    d = total = 0
    for length, n in sorted(histogram, reverse=True):
        total += n
        d = max(d, min(length, total))
    return d


def profile(tx: DataFrame) -> Profile:
    """Rows, d-index and longest transaction, from one small aggregate."""
    rows = [(r["len"], r["n"]) for r in size_histogram(tx).collect()]  # one row a length
    return Profile(sum(n for _, n in rows), d_of(rows), max((length for length, _ in rows), default=0))


def _replaced(rows: DataFrame, book: DataFrame, old: str, new: str, most: int) -> DataFrame:
    """`rows` with each of their items looked up in `book(old, new)`: by a broadcast map while it has up to `most` entries, else by a join.

    Either way every row stays one row: empty and null arrays stay as they are, equal rows are joined once and given back as often
    as they came.
    """
    kind = T.ArrayType(book.schema[new].dataType)
    if book.limit(most + 1).count() <= most:
        one = book.agg(F.map_from_entries(F.collect_list(F.struct(old, new))).alias("_book"))
        looked = F.array_sort(F.array_distinct(F.transform("items", lambda c: F.element_at("_book", c))))
        return rows.join(F.broadcast(one)).withColumn("items", looked).drop("_book").select(*rows.columns)  # one row
    once = rows.groupBy(*rows.columns).agg(F.count("*").alias("_copies"))
    parts = once.withColumn("_item", F.explode_outer("items")).join(book.select(F.col(old).alias("_item"), F.col(new).alias("_new")), "_item", "left")
    back = parts.groupBy(*rows.columns, "_copies").agg(F.array_sort(F.collect_set("_new")).alias("_items"))
    whole = F.when(F.col("items").isNotNull(), F.col("_items")).cast(kind)
    return back.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies").cast("int")))).withColumn("items", whole).select(*rows.columns)


def encode(tx: DataFrame, buckets: int = 1024, most: int = 1_000_000) -> tuple[DataFrame, DataFrame]:
    """Transactions over dense integer codes and the dictionary (code, item, cnt); every row stays, empty ones and repeated ids too.

    Items are numbered inside hash buckets, frequent ones first, behind the counts of the buckets before: no alphabet is sorted in one task.
    """
    counts = tx.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt")).withColumn("bucket", F.pmod(F.xxhash64("item"), F.lit(buckets)))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.groupBy("bucket").agg(F.count("*").alias("n")).select("bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))  # at most `buckets` rows
    inside = Window.partitionBy("bucket").orderBy(F.desc("cnt"), "item")
    words = cut(counts.withColumn("place", F.row_number().over(inside)).join(F.broadcast(starts), "bucket").select((F.col("start") + F.col("place") - 1).cast("int").alias("code"), "item", "cnt"))
    return _replaced(tx.select("tid", "items"), words, "item", "code", most), words


def decode(result: DataFrame, dictionary: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Item codes back to strings, in `items` of any table; rows and their number stay."""
    return _replaced(result, dictionary, "code", "item", most)


def decode_in_arrow(coded: DataFrame, dictionary: DataFrame, most: int = 1_000_000) -> DataFrame:
    """As decode, with the dictionary as one array that an Arrow function takes from; dictionaries above `most` entries go by decode's join."""
    if dictionary.limit(most + 1).count() > most:
        return decode(coded, dictionary, most)
    book = dictionary.select("code", "item").toArrow()  # at most `most` entries
    words: list = [None] * (1 + max(book["code"].to_pylist(), default=-1))
    for code, item in zip(book["code"].to_pylist(), book["item"].to_pylist(), strict=True):
        words[code] = item
    shared = coded.sparkSession.sparkContext.broadcast(pa.array(words, to_arrow_type(dictionary.schema["item"].dataType)))
    at = coded.columns.index("items")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = batch.column(at)
            flat = shared.value.take(codes.flatten())
            ends = np.r_[0, np.cumsum(codes.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))].astype(np.int32)
            items = pa.ListArray.from_arrays(pa.array(ends), flat, mask=codes.is_null() if codes.null_count else None)
            yield pa.RecordBatch.from_arrays([items if i == at else c for i, c in enumerate(batch.columns)], names=batch.schema.names)

    types = ", ".join(f"`{f.name}` {'array<' + dictionary.schema['item'].dataType.simpleString() + '>' if f.name == 'items' else f.dataType.simpleString()}" for f in coded.schema.fields)
    return coded.mapInArrow(run, types).withColumn("items", F.array_sort("items"))


def salted_join(big: DataFrame, small: DataFrame, key: str, parts: int = 8) -> DataFrame:
    """Equi join whose hot keys are split: rows of `big` are dealt over `parts` salts, every row of `small` is there once for each."""
    salted = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(parts)))
    copies = small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))
    return salted.join(copies.hint("shuffle_hash"), [key, "_salt"]).drop("_salt")


def _walk(itemsets: list[tuple], bits: dict, whole: int) -> Iterator[int]:
    """Row bits of every itemset, in order: each shares the intersections of the items it has in common with the one before."""
    path, held = [], [whole]
    for items in itemsets:
        same = 0
        while same < min(len(path), len(items)) and path[same] == items[same]:
            same += 1
        del path[same:], held[same + 1 :]
        for x in items[same:]:
            path.append(x)
            held.append(held[-1] & bits.get(x, 0))
        yield held[-1]


def _item_bits(items: pa.ListArray, times: np.ndarray) -> dict:
    """item -> one long integer with as many bits for each row of a batch that holds it as `times` says."""
    coded = items.flatten().dictionary_encode()
    codes = coded.indices.to_numpy(zero_copy_only=False)
    row = np.repeat(np.arange(len(items)), items.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    order = np.argsort(codes, kind="stable")
    ends = np.searchsorted(codes[order], np.arange(len(coded.dictionary) + 1))
    held = np.zeros(len(items), dtype=bool)
    out = {}
    for i, x in enumerate(coded.dictionary.to_pylist()):
        rows = row[order[ends[i] : ends[i + 1]]]
        held[rows] = True
        out[x] = int.from_bytes(np.packbits(np.repeat(held, times), bitorder="little").tobytes(), "little")
        held[rows] = False
    return out


def containing(rows: DataFrame, itemsets: DataFrame, most_broadcast: int = 500_000) -> DataFrame:
    """grp, items, cnt: the sum of `mult` over the rows of `rows(grp int, items, mult)` that hold each of `itemsets(items)`; none, no row.

    Up to `most_broadcast` itemsets are broadcast and counted in the scan, on bits of the rows of a batch; more are joined item by
    item to the distinct rows. A row's repeated items count once; null arrays hold nothing.
    """
    rows, wanted = rows.select("grp", "items", F.col("mult").cast("long").alias("mult")).where("items is not null"), cut(itemsets.select("items").distinct())
    if wanted.limit(most_broadcast + 1).count() > most_broadcast:
        once = rows.groupBy("grp", "items").agg(F.sum("mult").alias("mult"))
        held = once.select("grp", "items", "mult", F.explode(F.array_distinct("items")).alias("item"))
        parts = wanted.select(F.col("items").alias("want"), F.explode("items").alias("item"))
        whole = held.join(parts, "item").groupBy("grp", "items", "mult", "want").agg(F.count("*").alias("k")).where(F.col("k") == F.size("want")).select("grp", "want", "mult")
        none = once.join(F.broadcast(wanted.where("size(items) = 0").select(F.col("items").alias("want")))).select("grp", "want", "mult")  # one row at most
        return whole.unionByName(none).groupBy("grp", F.col("want").alias("items")).agg(F.sum("mult").alias("cnt"))
    kind = wanted.schema["items"].dataType
    shared = rows.sparkSession.sparkContext.broadcast(sorted(tuple(r["items"]) for r in wanted.collect()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        itemsets, counts = shared.value, {}
        for batch in batches:
            groups, mult = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            for g in np.unique(groups).tolist():
                at = np.flatnonzero(groups == g)
                items, weights, own = batch.column(1).take(pa.array(at)), mult[at], counts.setdefault(g, np.zeros(len(itemsets), dtype=np.int64))
                # few repeats: a bit each; else the rows of one weight at a time
                few = weights.sum() <= 8 * len(at)
                bits = _item_bits(items, weights if few else np.ones(len(at), dtype=np.int64))
                for m, whole in [(1, (1 << int(weights.sum())) - 1)] if few else [(m, int.from_bytes(np.packbits(weights == m, bitorder="little").tobytes(), "little")) for m in np.unique(weights).tolist()]:
                    own += m * np.fromiter((x.bit_count() for x in _walk(itemsets, bits, whole)), dtype=np.int64, count=len(itemsets))
        for g, own in counts.items():
            got = np.flatnonzero(own)
            arrays = pa.array([list(itemsets[i]) for i in got.tolist()], to_arrow_type(kind))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), g, dtype=np.int32)), arrays, pa.array(own[got])], names=["grp", "items", "cnt"])

    made = rows.mapInArrow(run, f"grp int, items {kind.simpleString()}, cnt long")
    return made.groupBy("grp", "items").agg(F.sum("cnt").alias("cnt"))


def support(tx: DataFrame, itemsets: DataFrame, rows: int | None = None, most_broadcast: int = 500_000) -> DataFrame:
    """items, cnt, freq of given itemsets (items in order). Every row is a transaction, whatever its tid."""
    n = rows if rows is not None else tx.count()
    found = containing(tx.select(F.lit(0).alias("grp"), "items", F.lit(1).alias("mult")), itemsets, most_broadcast).drop("grp")
    return itemsets.select("items").distinct().join(found, "items", "left").select("items", F.coalesce("cnt", F.lit(0)).alias("cnt"), (F.coalesce("cnt", F.lit(0)) / F.lit(n)).alias("freq"))
