"""Exact mining: baselines the sampled method is compared with, and derived results."""

from __future__ import annotations

import heapq
from collections import defaultdict
from itertools import combinations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from votemine.functions.itemsets import subsets
from votemine.operators.miners import MINERS, _item_type, intersect, item_columns
from votemine.operators.transactions import containing
from votemine.plans.params import at_least
from votemine.session import cut, stored


class BlowUp(RuntimeError):
    """Subset counting would make more pairs than allowed."""


def _counted(counts: DataFrame, rows: int, least: int) -> DataFrame:
    return counts.where(F.col("cnt") >= least).select("items", "cnt", (F.col("cnt") / F.lit(rows)).alias("freq"))


def subset_pairs(tx: DataFrame) -> DataFrame:
    """One row: how many (itemset, 1) pairs subset counting makes."""
    return tx.agg(F.count("*").alias("n"), F.sum(F.pow(F.lit(2.0), F.size("items")) - 1).cast("long").alias("pairs"), F.max(F.size("items")).alias("max_len"))


def powerset_count(tx: DataFrame, theta: float, max_len: int | None = None, combine: bool = True, most_pairs: float = 5e8) -> DataFrame:
    """Emit every subset of every transaction once and count. Without `combine`, pairs are shuffled uncombined."""
    size = subset_pairs(tx).first()
    if max_len is None and (size["pairs"] or 0) > most_pairs:
        raise BlowUp(f"{size['pairs']} pairs from transactions of up to {size['max_len']} items")
    made = tx.select(F.explode(subsets(F.col("items"), 1, max_len)).alias("items"))
    if not combine:
        made = made.repartition("items")
    return _counted(made.groupBy("items").agg(F.count("*").alias("cnt")), size["n"], at_least(theta, size["n"]))


def growth_library(tx: DataFrame, theta: float) -> DataFrame:
    """Spark's own parallel pattern growth."""
    from pyspark.ml.fpm import FPGrowth

    rows = tx.count()
    least = at_least(theta, rows)
    if not rows:
        return tx.select("items", F.lit(0).cast("long").alias("cnt"), F.lit(0.0).alias("freq")).limit(0)
    model = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / rows).fit(tx.select("items"))
    found = model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("cnt"))
    return _counted(found, rows, least)


def item_groups(tx: DataFrame, theta: float, groups: int, balanced: bool = True) -> tuple[DataFrame, int, int]:
    """item, rank (frequent first) and group of the frequent items; rows and least count.

    Items go to the group with the least load so far, heaviest first; an item's load is its rows times the items before it. Without
    `balanced`, items are dealt in turn.
    """
    rows = tx.count()
    least = at_least(theta, rows)
    counts = tx.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= least)
    found = sorted(((-r["cnt"], r["item"]) for r in counts.collect()))  # frequent items: at most longest transaction / theta
    load, dealt = [(0, g) for g in range(groups)], {}
    for weight, rank in sorted(((-c * (i + 1), i) for i, (c, _) in enumerate(found)), reverse=True):
        total, g = heapq.heappop(load) if balanced else (0, rank % groups)
        dealt[rank] = g
        if balanced:
            heapq.heappush(load, (total + weight, g))
    kind = tx.schema["items"].dataType.elementType.simpleString()
    ranked = tx.sparkSession.createDataFrame([(item, i, dealt[i]) for i, (_, item) in enumerate(found)], f"item {kind}, rank int, grp int")
    return ranked, rows, least


def group_transactions(tx: DataFrame, ranked: DataFrame) -> DataFrame:
    """tid, grp, items: a transaction goes to every group one of its items belongs to, up to that group's last item."""
    long_ = tx.select("tid", F.explode("items").alias("item")).join(F.broadcast(ranked), "item")
    ordered = long_.groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("rank", "grp", "item"))).alias("path"))
    last = F.transform(F.array_distinct(F.col("path.grp")), lambda g: F.struct(g.alias("grp"), F.aggregate("path", F.lit(0), lambda acc, x: F.when(x["grp"] == g, F.greatest(acc, x["rank"])).otherwise(acc)).alias("last")))
    out = ordered.select("tid", "path", F.explode(last).alias("to"))
    return out.select("tid", F.col("to.grp").alias("grp"), F.transform(F.filter("path", lambda x: x["rank"] <= F.col("to.last")), lambda x: x["item"]).alias("items"))


def owned_itemsets(table: pa.Table, rank: dict, grp: int, least: int, most: int) -> dict[tuple, int]:
    """Itemsets whose last item by rank belongs to the group: each such item is mined with the items before it, among the rows that hold it."""
    columns = item_columns(table)
    names = sorted((x for x in columns if x in rank), key=lambda x: rank[x][0])
    found: dict[tuple, int] = {}
    for i, x in enumerate(names):
        if rank[x][1] != grp:
            continue
        with_x = columns[x]
        before = [(y, with_x & columns[y]) for y in names[:i]]
        before = [(y, bits) for y, bits in before if bits.bit_count() >= least]
        found[(x,)] = with_x.bit_count()
        found |= {(*items, x): c for items, c in intersect([y for y, _ in before], [bits for _, bits in before], least, most).items()}
    return {k: c for k, c in found.items() if c >= least}


def growth_sharded(tx: DataFrame, theta: float, groups: int | None = None, miner: str = "vertical", most: int = 5_000_000) -> DataFrame:
    """Parallel pattern growth by item groups, written out: replication is visible in group_transactions.

    There are twice as many groups as cores unless told, balanced by load. `vertical` mines from Arrow tables as the vote miner
    does, the other miners from prefix trees or levels of Python rows.
    """
    groups = groups or 2 * tx.sparkSession.sparkContext.defaultParallelism
    ranked, rows, least = item_groups(tx, theta, groups)
    kind, arrow = _item_type(tx)
    owner = tx.sparkSession.sparkContext.broadcast({r["item"]: (r["rank"], r["grp"]) for r in ranked.collect()})
    schema = pa.schema([("items", pa.list_(arrow)), ("cnt", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        grp, own = table.column("grp")[0].as_py(), owner.value
        if miner == "vertical":
            found = owned_itemsets(table, own, grp, least, most)
        else:
            held: dict = defaultdict(int)
            for items, m in zip(table.column("items").to_pylist(), table.column("mult").to_pylist(), strict=True):
                held[tuple(items)] += m
            found = {k: c for k, c in MINERS[miner](held, least).items() if max(own[x] for x in k)[1] == grp}
        return pa.table([[sorted(k) for k in found], list(found.values())], schema=schema)

    dealt = group_transactions(tx, ranked).groupBy("grp", "items").agg(F.count("*").alias("mult"))
    return _counted(dealt.groupBy("grp").applyInArrow(run, f"items array<{kind}>, cnt bigint"), rows, least)


def replication(tx: DataFrame, theta: float, groups: int, balanced: bool = True) -> DataFrame:
    """groups, n, sent: transactions sent to groups against transactions there are."""
    ranked, rows, _ = item_groups(tx, theta, groups, balanced)
    return group_transactions(tx, ranked).agg(F.lit(groups).alias("groups"), F.lit(rows).cast("long").alias("n"), F.count("*").alias("sent"))


def next_candidates(level: DataFrame, size: int) -> DataFrame:
    """items of `size` that two itemsets of `level` (size - 1 items in order) make which differ in the last item alone, and all of whose parts are in `level`."""
    ends = level.select(F.slice("items", 1, size - 2).alias("prefix"), F.element_at("items", -1).alias("last"), "items")
    joined = ends.select("prefix", "last", "items").join(ends.select("prefix", F.col("last").alias("more")), "prefix").where(F.col("more") > F.col("last"))
    made = joined.select(F.array_append("items", F.col("more")).alias("made"))
    if size == 2:
        return made.select(F.col("made").alias("items"))
    parts = made.select("made", F.explode(F.transform("made", lambda x: F.array_remove("made", x))).alias("items"))
    lacking = parts.join(level.select("items"), "items", "left_anti").select("made").distinct()
    return made.join(lacking, "made", "left_anti").select(F.col("made").alias("items"))


def levelwise_exact(tx: DataFrame, theta: float, max_len: int = 64, rows: int | None = None, merged: bool = False) -> DataFrame:
    """A scan for each size: candidates are joined by prefix, lose those with an infrequent part, and are counted in the scan.

    With `merged`, equal transactions are counted and stored once, and the scans read each of them as one row with its number.
    """
    held = stored(tx.groupBy("items").agg(F.count("*").alias("mult"))) if merged else tx.select("items", F.lit(1).alias("mult"))
    n = rows if rows is not None else held.agg(F.coalesce(F.sum("mult"), F.lit(0))).first()[0] if merged else tx.count()
    least = at_least(theta, n)
    one = held.select(F.explode(F.array_distinct("items")).alias("item"), "mult").groupBy("item").agg(F.sum("mult").alias("cnt")).where(F.col("cnt") >= least)
    level = stored(one.select(F.array("item").alias("items"), "cnt"))
    out, marked = level, held.select(F.lit(0).alias("grp"), "items", "mult")
    for size in range(2, max_len + 1):
        level = stored(containing(marked, next_candidates(level, size)).where(F.col("cnt") >= least).select("items", "cnt"))
        if level.isEmpty():
            break
        out = out.unionByName(level)
    return _counted(out, n, least)


def brute_force(tx: DataFrame, theta: float, max_len: int | None = None, most_items: int = 20) -> DataFrame:
    """All subsets of a small alphabet as bit masks, each tested against every distinct mask of the data."""
    spark = tx.sparkSession
    items = [r["item"] for r in tx.select(F.explode("items").alias("item")).distinct().orderBy("item").collect()]
    if len(items) > most_items:
        raise BlowUp(f"{len(items)} items are too many for brute force")
    rows = tx.count()
    alphabet = F.array(*[F.lit(x) for x in items]) if items else F.array().cast("array<string>")
    bits = F.transform("items", lambda x: F.call_function("shiftleft", F.lit(1).cast("long"), (F.array_position(alphabet, x) - 1).cast("int")))
    masks = tx.where(F.size("items") > 0).groupBy(F.aggregate(bits, F.lit(0).cast("long"), lambda a, b: a.bitwiseOR(b)).alias("mask")).agg(F.count("*").alias("m"))
    every = spark.range(1, 1 << len(items)).withColumnRenamed("id", "want")
    hit = F.col("mask").bitwiseAND(F.col("want")) == F.col("want")
    found = every.join(F.broadcast(masks), hit).groupBy("want").agg(F.sum("m").alias("cnt"))  # at most 2^most_items masks
    named = found.select(F.filter(F.transform(alphabet, lambda x, i: F.when(F.expr("1L").bitwiseAND(F.call_function("shiftright", F.col("want"), i)) == 1, x)), lambda x: x.isNotNull()).alias("items"), "cnt")
    if max_len is not None:
        named = named.where(F.size("items") <= max_len)
    return _counted(named, rows, at_least(theta, rows))


ALGORITHMS = {"library": growth_library, "sharded": growth_sharded, "levelwise": levelwise_exact, "powerset": powerset_count, "brute": brute_force}


def exact_itemsets(tx: DataFrame, theta: float, algo: str = "library", **options) -> DataFrame:
    """items, cnt, freq of all itemsets with frequency theta or more."""
    if not 0 < theta <= 1:
        raise ValueError("theta must lie in (0, 1]")
    return ALGORITHMS[algo](tx, theta, **options)


def exact_topk(tx: DataFrame, k: int, algo: str = "library", start: float = 0.5) -> DataFrame:
    """All itemsets at the k-th best frequency or above (ties make more than k)."""
    theta, rows = start, tx.count()
    while True:
        found = cut(exact_itemsets(tx, theta, algo))
        best = found.orderBy(F.desc("cnt")).limit(k).agg(F.count("*").alias("n"), F.min("cnt").alias("kth")).first()
        if best["n"] >= k or theta * rows <= 1:
            return found.where(F.col("cnt") >= (best["kth"] or 0))
        theta /= 2


def exact_rules(found: DataFrame, gamma: float) -> DataFrame:
    """antecedent, consequent, freq, conf from all frequent itemsets: every cut of every itemset, by one join."""
    parts = found.where(F.size("items") > 1).select("items", "cnt", "freq", F.explode(subsets(F.col("items"), 1)).alias("antecedent")).where(F.size("antecedent") < F.size("items"))
    known = found.select(F.col("items").alias("antecedent"), F.col("cnt").alias("a_cnt"))
    rules = parts.join(known, "antecedent").withColumn("conf", F.col("cnt") / F.col("a_cnt")).where(F.col("conf") >= gamma - 1e-12)
    return rules.select("antecedent", F.array_except("items", "antecedent").alias("consequent"), "freq", "conf")


def rules_sequential(found: DataFrame, gamma: float, most: int = 100_000) -> DataFrame:
    """The earlier practice: itemsets to one machine, rules made there. For small answers only."""
    rows = found.limit(most + 1).collect()
    if len(rows) > most:
        raise BlowUp("too many itemsets for one machine")
    known = {tuple(r["items"]): (r["cnt"], r["freq"]) for r in rows}
    made = [
        (list(a), [x for x in items if x not in a], freq, cnt / known[a][0])
        for items, (cnt, freq) in known.items() for n in range(1, len(items)) for a in combinations(items, n) if cnt / known[a][0] >= gamma - 1e-12
    ]
    return found.sparkSession.createDataFrame(made, "antecedent array<string>, consequent array<string>, freq double, conf double")


def _supersets(found: DataFrame, keep: Column) -> DataFrame:
    """Itemsets without a superset one item larger that meets `keep` (columns cnt and up_cnt)."""
    larger = found.select(F.col("items").alias("up"), F.col("cnt").alias("up_cnt"))
    smaller = larger.select("up_cnt", F.explode(F.transform("up", lambda x: F.array_remove("up", x))).alias("items"))
    joined = found.join(smaller, "items", "left").groupBy("items", "cnt", "freq").agg(F.max(F.when(keep, 1).otherwise(0)).alias("has"))
    return joined.where("has = 0").drop("has")


def maximal_itemsets(found: DataFrame) -> DataFrame:
    return _supersets(found, F.col("up_cnt").isNotNull())


def closed_itemsets(found: DataFrame) -> DataFrame:
    return _supersets(found, F.col("up_cnt") == F.col("cnt"))


def rule_metrics(rules: DataFrame, found: DataFrame) -> DataFrame:
    """Lift, leverage and conviction beside frequency and confidence."""
    f = found.select("items", "freq")
    joined = rules.join(f.select(F.col("items").alias("consequent"), F.col("freq").alias("c_freq")), "consequent").join(f.select(F.col("items").alias("antecedent"), F.col("freq").alias("a_freq")), "antecedent")
    return joined.select(
        "antecedent", "consequent", "freq", "conf", (F.col("conf") / F.col("c_freq")).alias("lift"),
        (F.col("freq") - F.col("a_freq") * F.col("c_freq")).alias("leverage"),
        F.when(F.col("conf") < 1, (1 - F.col("c_freq")) / (1 - F.col("conf"))).alias("conviction"),
    )
