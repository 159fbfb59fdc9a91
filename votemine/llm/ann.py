"""Approximate nearest neighbours by inner product: inverted file, product-quantised residuals, exact reranking.

Coarse centroids and residual codebooks are fitted on a bounded sample in hash order; beyond as many lists as the sample can
fit, every list is split by a second set of centroids of its residuals, so lists grow with the root of the rows. Every vector is
coded and listed once; every query probes the lists that a calibration on the sample asks for. Lists are packed into shards of bounded
size (a larger list is spread over several), a query is sent once to each shard that holds some of its lists, and a shard meets
its queries in blocks of bounded size. There, asymmetric distance tables, made once a query and shard, give
approximate products; a candidate is reranked with the original vectors in double precision if its approximation comes within
the quantiser's error of the query's floor: its k-th best product with those rows of a bounded part of the sample
that lie in the lists it probes. Nothing below the floor can be among its k nearest found.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from votemine.llm.common import cut


@dataclass
class Index:
    first: np.ndarray  # centroids of the first level x dim
    second: np.ndarray  # centroids of their residuals x dim, one row of zeros where one level is enough
    books: np.ndarray  # parts x codes x dim/part, zero-padded
    probes: int
    slack: float  # approximate products are this much too low at most, but for a small share
    floor_rows: np.ndarray  # vectors, ids and lists of the part of the sample that gives the floors
    floor_ids: np.ndarray
    floor_lists: np.ndarray

    def __post_init__(self) -> None:
        self.coarse = (self.first[:, None, :] + self.second[None, :, :]).reshape(-1, self.first.shape[1])  # lists x dim

    def padded(self, x: np.ndarray) -> np.ndarray:
        return np.pad(x, ((0, 0), (0, self.books.shape[0] * self.books.shape[2] - x.shape[1])))

    def nearest_list(self, x: np.ndarray) -> np.ndarray:
        one = _nearest(x, self.first)
        return one * len(self.second) + _nearest(x - self.first[one], self.second)

    def encode(self, x: np.ndarray, lists: np.ndarray) -> np.ndarray:
        parts, _, width = self.books.shape
        rest = self.padded(x - self.coarse[lists]).reshape(len(x), parts, width)
        return np.stack([_nearest(rest[:, p], self.books[p]) for p in range(parts)], axis=1).astype(np.uint8)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """queries x parts x codes products of query parts and code words."""
        parts, _, width = self.books.shape
        split = self.padded(q).reshape(len(q), parts, width).transpose(1, 0, 2)
        return np.matmul(split, self.books.transpose(0, 2, 1)).transpose(1, 0, 2)

    def approximate(self, q: np.ndarray, codes: np.ndarray, lists: np.ndarray) -> np.ndarray:
        return (q @ self.coarse.T)[:, lists] + looked_up(self.tables(q), codes)


def looked_up(tables: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """queries x coded rows: the sum of each row's table entries."""
    out = tables[:, 0].take(codes[:, 0], axis=1)
    for p in range(1, codes.shape[1]):
        out += tables[:, p].take(codes[:, p], axis=1)
    return out


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    half = (centres**2).sum(axis=1) / 2
    return np.concatenate([(x[i : i + 4096] @ centres.T - half).argmax(axis=1) for i in range(0, len(x), 4096)]) if len(x) else np.zeros(0, dtype=np.int64)


def k_means(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    centres = x[rng.choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        near = _nearest(x, centres)
        n = np.bincount(near, minlength=len(centres))
        order = np.argsort(near, kind="stable")
        full = np.flatnonzero(n)
        starts = np.r_[0, np.cumsum(n)[:-1]]
        centres[full] = np.add.reduceat(x[order], starts[full], axis=0) / n[full, None]
        empty = np.flatnonzero(n == 0)
        centres[empty] = x[rng.choice(len(x), len(empty))]
    return centres


def fit_index(ids: np.ndarray, sample: np.ndarray, rows: int, k: int, floor_rows: int = 4096, parts: int = 16, codes: int = 256, target: float = 0.97, seed: int = 42) -> Index:
    """Lists about the root of the number of rows; probes and slack calibrated on the sample's own neighbours."""
    rng = np.random.default_rng(seed)
    x = sample.astype(np.float32)
    lists = max(1, round(np.sqrt(rows)))
    first = k_means(x, min(lists, max(1, len(x) // 8)), 8, rng)
    split = -(-lists // len(first))  # above one only where the rows ask for more lists than the sample can fit
    rest = x - first[_nearest(x, first)]
    second = k_means(rest, split, 8, rng) if split > 1 else np.zeros((1, x.shape[1]), dtype=np.float32)
    index = Index(first, second, np.zeros((1, 1, x.shape[1]), dtype=np.float32), 0, 0.0, x[:0], ids[:0], ids[:0])
    coarse, near = index.coarse, index.nearest_list(x)
    parts = min(parts, x.shape[1])
    width = -(-x.shape[1] // parts)
    rest = np.pad(x - coarse[near], ((0, 0), (0, parts * width - x.shape[1]))).reshape(len(x), parts, width)[:8192]
    books = np.stack([k_means(rest[:, p], codes, 6, rng) for p in range(parts)])
    part = rng.permutation(len(x))[:floor_rows]
    index = Index(first, second, books, len(coarse), 0.0, sample[part], ids[part], near[part])
    trial = rng.choice(len(x), min(256, len(x)), replace=False)
    exact = x[trial] @ x.T
    exact[np.arange(len(trial)), trial] = -np.inf
    top = np.argsort(-exact, axis=1)[:, : min(k, len(x) - 1)]
    place = np.argsort(np.argsort(-(x[trial] @ coarse.T), axis=1), axis=1)
    needed = np.take_along_axis(place, near[top], axis=1)
    index.probes = int(np.quantile(needed, target)) + 1 if needed.size else len(coarse)
    approx = index.approximate(x[trial], index.encode(x, near), near)
    error = np.take_along_axis(exact, top, axis=1) - np.take_along_axis(approx, top, axis=1)
    index.slack = max(0.0, float(np.quantile(error, 0.995))) if error.size else 0.0
    return index


def usable(vector: Column) -> Column:
    finite = F.forall(vector, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return vector.isNotNull() & (F.size(vector) > 0) & F.coalesce(finite, F.lit(False)) & F.exists(vector, lambda v: v != 0)


def _matrix(column: pa.ChunkedArray | pa.Array, dim: int) -> np.ndarray:
    whole = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return whole.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def pack(sizes: np.ndarray, shard_rows: int) -> tuple[np.ndarray, np.ndarray, int]:
    """First shard and number of shards of every list, and how many shards there are: small lists share one, large ones are spread."""
    start, spread, at, room = np.zeros(len(sizes), dtype=np.int64), np.ones(len(sizes), dtype=np.int64), 0, shard_rows
    for i, n in enumerate(sizes.tolist()):
        if n > shard_rows:
            at += room < shard_rows
            start[i], spread[i] = at, -(-n // shard_rows)
            at, room = at + int(spread[i]), shard_rows
            continue
        if n > room:
            at, room = at + 1, shard_rows
        start[i], room = at, room - n
    return start, spread, at + 1


def best_of_shard(own: Index, x: np.ndarray, codes: np.ndarray, lists: np.ndarray, v_ids: np.ndarray, q: np.ndarray, q_ids: np.ndarray, floor: np.ndarray, probed: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """Query, vector and exact score of the k best of each query among the rows of its lists. `probed`: queries x lists of the shard, in the order of np.unique(lists)."""
    order = np.argsort(lists, kind="stable")
    x, codes, v_ids = x[order], codes[order], v_ids[order]
    names, head = np.unique(lists[order], return_index=True)
    tail = np.r_[head[1:], len(x)]
    tables, base = own.tables(q.astype(np.float32)), q.astype(np.float32) @ own.coarse[names].T
    got_q, got_v = [], []
    for j in range(len(names)):
        asks = np.flatnonzero(probed[:, j])
        if len(asks):
            approx = looked_up(tables[asks], codes[head[j] : tail[j]])
            qi, vi = np.nonzero(approx >= (floor[asks] - own.slack - 1e-6 - base[asks, j])[:, None])
            got_q.append(asks[qi])
            got_v.append(vi + head[j])
    qi, vi = (np.concatenate(c) if c else np.zeros(0, dtype=np.int64) for c in (got_q, got_v))
    score = np.concatenate([np.einsum("ij,ij->i", q[qi[i : i + 65536]].astype(np.float64), x[vi[i : i + 65536]].astype(np.float64)) for i in range(0, max(1, len(qi)), 65536)])
    keep = (q_ids[qi] != v_ids[vi]) & (score >= floor[qi] - 1e-9)
    qi, vi, score = q_ids[qi[keep]], v_ids[vi[keep]], score[keep]
    if len(np.unique(v_ids)) < len(v_ids) or len(np.unique(q_ids)) < len(q_ids):  # rows that share an id count once, with their best score
        order = np.lexsort((-score, vi, qi))
        order = order[np.r_[True, (qi[order][1:] != qi[order][:-1]) | (vi[order][1:] != vi[order][:-1])]] if len(order) else order
        qi, vi, score = qi[order], vi[order], score[order]
    order = np.lexsort((vi, -score, qi))
    qi, vi, score = qi[order], vi[order], score[order]
    heads = np.flatnonzero(np.r_[True, qi[1:] != qi[:-1]]) if len(qi) else np.zeros(0, dtype=int)
    best = np.arange(len(qi)) - np.repeat(heads, np.diff(np.r_[heads, len(qi)])) < k
    return qi[best], vi[best], score[best]


def search(vectors: DataFrame, is_query: Column, k: int = 20, sample_rows: int = 20_000, shard_rows: int = 32_768, block: int = 8192) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of every query of `vectors(vec_id, embedding)`.

    Nearness is the inner product of the original vectors in double precision; ties go to the smaller vec_id. Null,
    empty and zero vectors, vectors with null or non-finite components or of another length than most, and null ids take no part. Rows
    that share a vec_id count once, with their best score. With no more than k candidates, all are returned.
    """
    spark = vectors.sparkSession
    wide = vectors.schema["embedding"].dataType.elementType
    kind = "float" if isinstance(wide, T.FloatType) else "double"
    good = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(f"array<{kind}>").alias("embedding"), is_query.alias("asks"))
    good = good.where(F.col("vec_id").isNotNull() & usable(F.col("embedding")))
    lengths = good.groupBy(F.size("embedding").alias("dim")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "dim").limit(1).collect()
    result = "query_id long, rank int, vec_id long, score double"
    if not lengths:
        return spark.createDataFrame([], result)
    dim, rows = lengths[0]["dim"], lengths[0]["n"]
    good = good.where(F.size("embedding") == dim)
    drawn = good.select("vec_id", "embedding").orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample_rows).toArrow()
    ids, first = np.unique(drawn["vec_id"].to_numpy(), return_index=True)
    index = fit_index(ids, _matrix(drawn["embedding"], dim)[first], rows, k)
    shared = spark.sparkContext.broadcast(index)
    n_lists = len(index.coarse)
    vec = f"embedding array<{kind}>"

    def listed(batches):
        own = shared.value
        for batch in batches:
            if batch.num_rows:
                x = _matrix(batch.column("embedding"), dim).astype(np.float32)
                near = own.nearest_list(x)
                codes = own.encode(x, near)
                yield pa.RecordBatch.from_arrays([pa.array(near.astype(np.int32)), batch.column("vec_id"), pa.array([c.tobytes() for c in codes], pa.binary()), batch.column("embedding"), batch.column("asks")], names=["list", "vec_id", "code", "embedding", "asks"])

    entries = cut(good.mapInArrow(listed, f"list int, vec_id long, code binary, {vec}, asks boolean"))
    held = np.zeros(n_lists, dtype=np.int64)
    for r in entries.groupBy("list").agg(F.count("*").alias("n")).collect():  # one row a list: about the root of the rows
        held[r["list"]] = r["n"]
    room = int(np.clip(rows // (4 * spark.sparkContext.defaultParallelism), 1024, shard_rows))  # small tables still use every core
    start, spread, _ = pack(held, room)
    where = spark.sparkContext.broadcast((held, start, spread))
    offered = pa.list_(pa.struct([("vec_id", pa.int64()), ("score", pa.float64())]))
    sent = pa.list_(pa.struct([("shard", pa.int64()), ("lists", pa.list_(pa.int32()))]))

    def probed(batches):
        own, (held, start, spread) = shared.value, where.value
        for batch in batches:
            if batch.num_rows:
                q = _matrix(batch.column("embedding"), dim)
                order = np.argsort(-(q.astype(np.float32) @ own.coarse.T), axis=1, kind="stable")
                full = np.cumsum(held[order], axis=1)
                enough = (full > k).argmax(axis=1) + 1  # fewer lists hold too few candidates
                enough[full[:, -1] <= k] = n_lists
                take = np.maximum(enough, own.probes)
                q_ids = batch.column("vec_id").to_numpy()
                reach = np.zeros((len(q), n_lists), dtype=bool)
                to = []
                for i, n in enumerate(take.tolist()):
                    chosen = order[i, :n]
                    reach[i, chosen] = True
                    chosen = np.sort(chosen[held[chosen] > 0])
                    by_shard: dict[int, list[int]] = {}
                    for one, s, m in zip(chosen.tolist(), start[chosen].tolist(), spread[chosen].tolist(), strict=True):
                        for shard in range(s, s + m):
                            by_shard.setdefault(shard, []).append(one)
                    to.append([{"shard": s, "lists": x} for s, x in by_shard.items()])
                exact = q.astype(np.float64) @ own.floor_rows.astype(np.float64).T
                exact[(q_ids[:, None] == own.floor_ids) | ~reach[:, own.floor_lists]] = -np.inf
                m = min(k, exact.shape[1])
                top = np.argpartition(-exact, m - 1, axis=1)[:, :m]
                best = np.take_along_axis(exact, top, axis=1)
                floor = best.min(axis=1) if m == k else np.full(len(q), -np.inf)
                known = [[{"vec_id": v, "score": s} for v, s in zip(own.floor_ids[t].tolist(), b.tolist(), strict=True) if s > -np.inf] for t, b in zip(top, best, strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("vec_id"), batch.column("embedding"), pa.array(floor), pa.array(to, sent), pa.array(known, offered)], names=["query_id", "embedding", "floor", "sent", "known"])

    schema = f"query_id long, {vec}, floor double, sent array<struct<shard:long,lists:array<int>>>, known array<struct<vec_id:long,score:double>>"
    probes = cut(entries.where("asks").select("vec_id", "embedding").mapInArrow(probed, schema))
    asked = probes.select("query_id", "embedding", "floor", F.explode("sent").alias("to")).select("query_id", "embedding", "floor", "to.shard", "to.lists")
    blocks = cut(asked.groupBy("shard").agg(F.ceil(F.count("*") / F.lit(block)).cast("int").alias("blocks")), compact=True)  # one row a shard
    places = spark.createDataFrame(pa.table({"list": pa.array(np.arange(n_lists, dtype=np.int32)), "start": pa.array(start), "spread": pa.array(spread)}))  # one row a list
    left = (
        entries.join(F.broadcast(places), "list").withColumn("shard", F.col("start") + F.pmod(F.xxhash64("vec_id"), F.col("spread")))
        .join(F.broadcast(blocks), "shard").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("shard", "block", "list", "vec_id", "code", "embedding")
    )
    right = asked.join(F.broadcast(blocks), "shard").withColumn("block", F.pmod(F.xxhash64("query_id"), F.col("blocks")).cast("int")).drop("blocks")

    def compare(left: pa.Table, right: pa.Table) -> pa.Table:
        schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])
        if not left.num_rows or not right.num_rows:
            return schema.empty_table()
        x, q = _matrix(left["embedding"], dim), _matrix(right["embedding"], dim)
        codes = np.frombuffer(b"".join(left["code"].to_pylist()), dtype=np.uint8).reshape(len(x), -1)
        lists = left["list"].to_numpy()
        names = np.unique(lists)
        wanted = right["lists"].combine_chunks()
        flat, row = wanted.flatten().to_numpy(), np.repeat(np.arange(len(q)), np.diff(wanted.offsets.to_numpy()))
        at = np.minimum(np.searchsorted(names, flat), len(names) - 1)
        there = names[at] == flat
        ask = np.zeros((len(q), len(names)), dtype=bool)
        ask[row[there], at[there]] = True
        q_ids, v_ids, floor = right["query_id"].to_numpy(), left["vec_id"].to_numpy(), right["floor"].to_numpy()
        found = [best_of_shard(shared.value, x, codes, lists, v_ids, q[i : i + 256], q_ids[i : i + 256], floor[i : i + 256], ask[i : i + 256], k) for i in range(0, len(q), 256)]
        return pa.table([np.concatenate(c) for c in zip(*found, strict=True)], schema=schema)

    found = left.groupBy("shard", "block").cogroup(right.groupBy("shard", "block")).applyInArrow(compare, "query_id long, vec_id long, score double")
    known = probes.select("query_id", F.explode("known").alias("hit")).select("query_id", "hit.vec_id", "hit.score")
    found = found.unionByName(known).groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
