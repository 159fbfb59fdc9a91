"""Exact miners for one sample in memory, and the grouped Arrow functions that run them for every sample.

A miner takes distinct transactions with weights and a least count, and returns {itemset: count}. `vertical` intersects
long bit rows depth first, `growth` builds a prefix tree and mines conditional trees, `levelwise` counts
candidates a size at a time. `mine_levels` does the same as plain DataFrame joins for all samples at once.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.operators.sampling import place
from votemine.plans.params import at_least

Weighted = dict[tuple, int]
Found = dict[tuple, int]


class TooManyItemsets(RuntimeError):
    """The threshold is so low that the answer would not fit; raise it."""


def _guard(found: Found, most: int) -> None:
    if len(found) > most:
        raise TooManyItemsets(f"more than {most} itemsets in one sample")


def _matrix(rows: Weighted, least: int) -> tuple[list, np.ndarray, np.ndarray]:
    """Frequent items in order, a 0/1 matrix of the rows over them, and the rows' weights."""
    single: dict = defaultdict(int)
    for items, m in rows.items():
        for x in items:
            single[x] += m
    names = sorted(x for x, c in single.items() if c >= least)
    at = {x: i for i, x in enumerate(names)}
    merged: dict = defaultdict(int)
    for items, m in rows.items():
        if key := tuple(at[x] for x in items if x in at):
            merged[key] += m
    bits = np.zeros((len(merged), len(names)))
    for r, key in enumerate(merged):
        bits[r, list(key)] = 1
    return names, bits, np.fromiter(merged.values(), dtype=float, count=len(merged))


def intersect(names: list, columns: list[int], least: int, most: int) -> Found:
    """Itemsets of frequent items in order, from one long integer of transaction bits for each."""
    found: Found = {}

    def extend(prefix: tuple, level: list[tuple]) -> None:
        for i, (name, mask, count) in enumerate(level):
            items = (*prefix, name)
            found[items] = count
            below = []
            for other, other_mask, _ in level[i + 1 :]:
                both = mask & other_mask
                if (n := both.bit_count()) >= least:
                    below.append((other, both, n))
            if below:
                extend(items, below)
        _guard(found, most)

    extend((), [(n, c, c.bit_count()) for n, c in zip(names, columns, strict=True)])
    return found


def _bits(rows: np.ndarray, repeat: np.ndarray) -> int:
    """The drawn transactions of the given rows as bits; a row of weight m has m of them."""
    held = np.zeros(len(repeat), dtype=bool)
    held[rows] = True
    return int.from_bytes(np.packbits(np.repeat(held, repeat)).tobytes(), "big")


def vertical(rows: Weighted, least: int, most: int = 5_000_000) -> Found:
    names, bits, weights = _matrix(rows, least)
    repeat = weights.astype(np.int64)
    return intersect(names, [_bits(np.flatnonzero(bits[:, i]), repeat) for i in range(len(names))], least, most)


def item_columns(table: pa.Table, least: int = 0) -> dict:
    """item -> bits of the drawn transactions that hold it, for an Arrow table (items, mult), without a Python object for each item of each row."""
    items, repeat = table.column("items").combine_chunks(), table.column("mult").to_numpy().astype(np.int64)
    coded = items.flatten().dictionary_encode()
    codes, words = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()
    row = np.repeat(np.arange(len(items)), np.diff(items.offsets.to_numpy()))
    counts = np.bincount(codes, weights=repeat[row], minlength=len(words))
    order = np.argsort(codes, kind="stable")
    ends = np.cumsum(np.bincount(codes, minlength=len(words)))
    return {words[i]: _bits(row[order[ends[i - 1] if i else 0 : ends[i]]], repeat) for i in range(len(words)) if counts[i] >= least}


def vertical_table(table: pa.Table, most: int = 5_000_000) -> Callable[[int], Found]:
    """vertical for an Arrow table (items, mult)."""
    known: dict[int, dict] = {}

    def mine(least: int) -> Found:
        if not known or min(known) > least:  # columns of a lower count serve higher ones
            known.clear()
            known[least] = item_columns(table, least)
        columns = next(iter(known.values()))
        names = sorted(x for x, bits in columns.items() if bits.bit_count() >= least)
        return intersect(names, [columns[x] for x in names], least, most)

    return mine


def levelwise(rows: Weighted, least: int, most: int = 5_000_000) -> Found:
    names, bits, weights = _matrix(rows, least)
    cols = bits.astype(bool)
    level = {(i,): int(weights[cols[:, i]].sum()) for i in range(len(names))}
    found: Found = {}
    while level:
        found.update({tuple(names[i] for i in k): c for k, c in level.items()})
        _guard(found, most)
        keys, after = sorted(level), {}
        by_prefix: dict[tuple, list[int]] = defaultdict(list)
        for k in keys:
            by_prefix[k[:-1]].append(k[-1])
        for prefix, tails in by_prefix.items():
            for a, b in combinations(tails, 2):
                candidate = (*prefix, a, b)
                if all(candidate[:i] + candidate[i + 1 :] in level for i in range(len(candidate) - 2)):
                    count = int(weights[cols[:, list(candidate)].all(axis=1)].sum())
                    if count >= least:
                        after[candidate] = count
        level = after
    return found


class _Node:
    __slots__ = ("below", "count", "item", "parent")

    def __init__(self, item, parent):
        self.item, self.parent, self.count, self.below = item, parent, 0, {}


def growth(rows: Weighted, least: int, most: int = 5_000_000) -> Found:
    found: Found = {}

    def mine(paths: list[tuple[tuple, int]], suffix: tuple) -> None:
        single: dict = defaultdict(int)
        for items, m in paths:
            for x in items:
                single[x] += m
        rank = {x: i for i, x in enumerate(sorted((x for x, c in single.items() if c >= least), key=lambda x: (-single[x], x)))}
        root, nodes = _Node(None, None), defaultdict(list)
        for items, m in paths:
            at = root
            for x in sorted((x for x in items if x in rank), key=rank.__getitem__):
                step = at.below.get(x)
                if step is None:
                    step = at.below[x] = _Node(x, at)
                    nodes[x].append(step)
                step.count += m
                at = step
        for x in sorted(rank, key=rank.__getitem__, reverse=True):
            found[tuple(sorted((*suffix, x)))] = single[x]
            _guard(found, most)
            conditional = []
            for node in nodes[x]:
                path, up = [], node.parent
                while up.item is not None:
                    path.append(up.item)
                    up = up.parent
                if path:
                    conditional.append((tuple(path), node.count))
            if conditional:
                mine(conditional, (*suffix, x))

    mine(list(rows.items()), ())
    return found


MINERS: dict[str, Callable[[Weighted, int], Found]] = {"vertical": vertical, "growth": growth, "levelwise": levelwise}


def kth_of(mine: Callable[[int], Found], k: int, start: int) -> int:
    """Count of the k-th best itemset, mining at falling thresholds; the least count if there are fewer than k."""
    least = max(1, start)
    while True:
        found = mine(least)
        if len(found) >= k:
            return heapq.nlargest(k, found.values())[-1]
        if least <= 1:
            return min(found.values(), default=1)
        least //= 2


def kth_count(rows: Weighted, k: int, miner: Callable[[Weighted, int], Found]) -> int:
    return kth_of(lambda least: miner(rows, least), k, sum(rows.values()))


def rules_of(found: Found, rows: int, least_conf: float) -> Iterator[tuple[list, list, int, float]]:
    """Antecedent, consequent, count and confidence of all rules within one sample's itemsets."""
    for items, count in found.items():
        for n in range(1, len(items)):
            for a in combinations(items, n):
                conf = count / found[a]
                if conf >= least_conf - 1e-12:
                    yield list(a), [x for x in items if x not in a], count, conf


def _source(table: pa.Table, miner: str, most: int) -> tuple[int, Callable[[int], Found]]:
    """Rows drawn, and a function from a least count to the itemsets of one sample."""
    total = int(table.column("mult").to_numpy().sum())
    if miner == "vertical":
        return total, vertical_table(table, most)
    rows: Weighted = defaultdict(int)
    for items, m in zip(table.column("items").to_pylist(), table.column("mult").to_pylist(), strict=True):
        rows[tuple(items)] += m
    return total, lambda least: MINERS[miner](rows, least, most)


def _grouped(samples: DataFrame, plan, run: Callable, schema: str) -> DataFrame:
    return place(samples.select("sample_id", "mult", "items"), plan.n_samples).groupBy("sample_id").applyInArrow(run, schema)


def _item_type(samples: DataFrame) -> tuple[str, pa.DataType]:
    kind = samples.schema["items"].dataType.elementType.simpleString()
    return kind, {"string": pa.string(), "int": pa.int32(), "bigint": pa.int64()}[kind]


def mine_samples(samples: DataFrame, plan, threshold: float, miner: str = "vertical", most: int = 5_000_000) -> DataFrame:
    """sample_id, items, cnt, rows: the itemsets of every sample at or above the (lowered) threshold."""
    if miner == "dataframe":
        return mine_levels(samples, plan, threshold)
    kind, arrow = _item_type(samples)
    schema = pa.schema([("sample_id", pa.int32()), ("items", pa.list_(arrow)), ("cnt", pa.int64()), ("rows", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        total, mine = _source(table, miner, most)
        found = mine(at_least(threshold, total))
        sample = table.column("sample_id")[0].as_py()
        return pa.table([[sample] * len(found), [list(k) for k in found], list(found.values()), [total] * len(found)], schema=schema)

    return _grouped(samples, plan, run, f"sample_id int, items array<{kind}>, cnt bigint, rows bigint")


def mine_samples_topk(samples: DataFrame, plan, k: int, miner: str = "vertical", most: int = 5_000_000) -> DataFrame:
    """As mine_samples, at each sample's own k-th best frequency less eps/2."""
    kind, arrow = _item_type(samples)
    schema = pa.schema([("sample_id", pa.int32()), ("items", pa.list_(arrow)), ("cnt", pa.int64()), ("rows", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        total, mine = _source(table, miner, most)
        threshold = kth_of(mine, k, total) / total - plan.eps / 2
        if threshold <= 0:
            raise ValueError("the k-th frequency is not above eps/2: ask for fewer itemsets or a smaller eps")
        found = mine(at_least(threshold, total))
        sample = table.column("sample_id")[0].as_py()
        return pa.table([[sample] * len(found), [list(x) for x in found], list(found.values()), [total] * len(found)], schema=schema)

    return _grouped(samples, plan, run, f"sample_id int, items array<{kind}>, cnt bigint, rows bigint")


def mine_samples_rules(samples: DataFrame, plan, miner: str = "vertical", most: int = 5_000_000) -> DataFrame:
    """sample_id, antecedent, consequent, cnt, conf, rows at the lowered frequency and confidence."""
    kind, arrow = _item_type(samples)
    schema = pa.schema([("sample_id", pa.int32()), ("antecedent", pa.list_(arrow)), ("consequent", pa.list_(arrow)), ("cnt", pa.int64()), ("conf", pa.float64()), ("rows", pa.int64())])
    theta, gamma = (1 - plan.eta) * plan.theta, (1 - plan.eta) / (1 + plan.eta) * plan.gamma

    def run(table: pa.Table) -> pa.Table:
        total, mine = _source(table, miner, most)
        found = mine(at_least(theta, total))
        made = list(rules_of(found, total, gamma))
        sample = table.column("sample_id")[0].as_py()
        a, b, c, d = zip(*made, strict=True) if made else ((), (), (), ())
        return pa.table([[sample] * len(made), list(a), list(b), list(c), list(d), [total] * len(made)], schema=schema)

    return _grouped(samples, plan, run, f"sample_id int, antecedent array<{kind}>, consequent array<{kind}>, cnt bigint, conf double, rows bigint")


def mine_levels(samples: DataFrame, plan, threshold: float, longest: int = 64) -> DataFrame:
    """All samples at once, a size at a time, as joins and aggregates keyed by sample_id."""
    from votemine.session import cut

    least = at_least(threshold, plan.sample_rows)
    weighted = cut(samples.groupBy("sample_id", "items").agg(F.sum("mult").alias("mult")).withColumn("row", F.monotonically_increasing_id()))
    one = weighted.select("sample_id", "row", "mult", F.explode("items").alias("item"))
    level = one.groupBy("sample_id", "item").agg(F.sum("mult").alias("cnt")).where(F.col("cnt") >= least)
    one = cut(one.join(level.select("sample_id", "item"), ["sample_id", "item"], "left_semi"))
    held = one.select("sample_id", "row", "mult", F.array("item").alias("items"))
    out = level.select("sample_id", F.array("item").alias("items"), "cnt")
    for _ in range(2, longest + 1):
        wider = held.join(one.select("sample_id", "row", "item"), ["sample_id", "row"]).where(F.col("item") > F.element_at("items", -1))
        wider = cut(wider.select("sample_id", "row", "mult", F.array_append("items", F.col("item")).alias("items")))
        level = cut(wider.groupBy("sample_id", "items").agg(F.sum("mult").alias("cnt")).where(F.col("cnt") >= least))
        if level.isEmpty():
            break
        out = out.unionByName(level)
        held = wider.join(level.select("sample_id", "items"), ["sample_id", "items"], "left_semi")
    return out.withColumn("rows", F.lit(plan.sample_rows).cast("long")).select(F.col("sample_id").cast("int").alias("sample_id"), "items", "cnt", "rows")
