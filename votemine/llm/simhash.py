"""SimHash near-duplicates: pigeonhole blocks, a join on shared blocks, verified Hamming distance.

Fingerprints are made in Arrow functions (word shingles hashed by XXH64, bit majorities summed in
byte lanes). Equal fingerprints collapse to one row first. A fingerprint is cut into `blocks` parts:
two that differ in at most `bits` bits agree on at least blocks - bits of them, so each is listed
under every combination of that many parts, and only fingerprints of one list are compared. A list is
packed into chunks of bounded size, chunk pairs are compared by vectorised XOR and popcount, and a task returns only
the links of a spanning forest of what it saw, never all pairs. Components of the links follow.

Groups by the similarity of shingle sets (similar_groups) take their candidates from bands of minimum hashes and wide
fingerprints, and verify each link on the sets.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from votemine.llm.common import LOWER, UPPER, Rolling, cut, give_back, mix64, text_batches, word_hashes
from votemine.llm.components import components

_FOLD = str.maketrans(UPPER, LOWER)
#: The ASCII white space between words, all mapped to the blank.
_SPACE = str.maketrans({c: " " for c in "\t\n\x0b\x0c\r"})
_LANES = np.uint64(0x0101010101010101)


def majorities(h: np.ndarray) -> np.ndarray:
    """Bits set in over half of the rows of `h` (rows x numbers), as one 64-bit number a column; zeros for no rows."""
    n, width = h.shape
    counts = np.zeros((8, width, 8), dtype=np.int64)  # [bit within byte, number, byte]
    if n:
        starts = np.arange(0, n, 255)
        for bit in range(8):
            lanes = np.add.reduceat((h >> np.uint64(bit)) & _LANES, starts, axis=0)
            counts[bit] = lanes.view(np.uint8).reshape(-1, width, 8).sum(axis=0, dtype=np.int64)
    won = (counts * 2 > n).transpose(1, 2, 0)  # [number, byte, bit]
    return np.packbits(won.reshape(width, 64), axis=1, bitorder="little").view("<u8").ravel()


def fingerprint_text(text: str | None, width: int, seed: int = 42) -> int:
    import xxhash

    words = (text or "").translate(_FOLD).translate(_SPACE).encode("utf-8", "surrogatepass").split(b" ")
    words = [w for w in words if w]
    if not words:
        return 0
    if len(words) < width:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    digest = xxhash.xxh64_intdigest
    return int(majorities(np.array([digest(s, seed) for s in shingles], dtype=np.uint64)[:, None])[0])


def fingerprint(text: Column, width: int = 3) -> Column:
    """64-bit SimHash as a signed long."""

    @F.arrow_udf("long")
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for column in batches:
            made = np.fromiter((fingerprint_text(column[i].as_py(), width) for i in range(len(column))), dtype=np.uint64, count=len(column))
            yield pa.array(made.view(np.int64))

    return run(text)


def _keys(fp: Column, blocks: int, bits: int) -> list[tuple[int, Column]]:
    """Every combination of blocks that two linked fingerprints may agree on, as (number, masked value)."""
    edges = [round(i * 64 / blocks) for i in range(blocks + 1)]
    masks = [((1 << edges[i + 1]) - (1 << edges[i])) for i in range(blocks)]
    out = []
    for number, chosen in enumerate(combinations(masks, blocks - bits)):
        mask = sum(chosen)
        out.append((number, fp.bitwiseAND(F.lit(mask - (1 << 64) if mask >> 63 else mask))))
    return out


def _forest(a: np.ndarray, b: np.ndarray, same: bool, bits: int, parent: dict[int, int]) -> Iterator[tuple[int, int]]:
    """Links between two chunks that join two trees of the task's forest."""

    def top(x: int) -> int:
        while (up := parent.setdefault(x, x)) != x:
            parent[x] = x = parent.setdefault(up, up)
        return x

    for i in range(len(a)):
        rest = b[i + 1 :] if same else b
        near = rest[np.bitwise_count((rest ^ a[i]).view(np.uint64)) <= bits]  # of the bits, not of the absolute value
        for other in near.tolist():
            x, y = top(int(a[i])), top(other)
            if x != y:
                parent[max(x, y)] = min(x, y)
                yield int(a[i]), other


def near_links(prints: DataFrame, bits: int = 3, blocks: int = 5, chunk: int = 2048) -> DataFrame:
    """Links a, b (long) that connect all distinct fingerprints of `prints(fp)` at <= bits differing bits."""
    fp = F.col("fp")
    listed = prints.select("fp", F.explode(F.array(*[F.struct(F.lit(n).alias("number"), k.alias("value")) for n, k in _keys(fp, blocks, bits)])).alias("key"))
    listed = listed.select("fp", "key.number", "key.value")
    sizes = listed.groupBy("number", "value").agg(F.count("*").alias("n")).where("n > 1")
    shared = listed.join(sizes, ["number", "value"]).withColumn("chunks", F.ceil(F.col("n") / F.lit(chunk)).cast("int"))
    # one row per list and chunk it takes part in a comparison with: a chunk meets itself and every other chunk once
    own = F.pmod(F.xxhash64("fp"), F.col("chunks")).cast("int")
    dealt = shared.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    dealt = dealt.select("number", "value", F.least("own", "other").alias("left"), F.greatest("own", "other").alias("right"), "own", "fp")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, int]] = []
        current = None
        links: list[tuple[int, int]] = []

        def flush() -> None:
            if len(held) < 2:
                return
            number, value, left, right = current
            a = np.array([f for o, f in held if o == left], dtype=np.int64)
            if left == right:
                links.extend(_forest(a, a, True, bits, {}))
            else:
                links.extend(_forest(a, np.array([f for o, f in held if o == right], dtype=np.int64), False, bits, {}))

        def out() -> pa.RecordBatch:
            a, b = zip(*links, strict=True)
            links.clear()
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        for batch in batches:
            for number, value, left, right, own_, f in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if current != (number, value, left, right):
                    flush()
                    held.clear()
                    current = (number, value, left, right)
                held.append((own_, f))
            if len(links) > 10_000:
                yield out()
        flush()
        if links:
            yield out()

    group = ["number", "value", "left", "right"]
    return dealt.repartition(F.xxhash64(*group)).sortWithinPartitions(*group).mapInArrow(compare, "a long, b long")


def near_duplicates(docs: DataFrame, width: int = 3, bits: int = 3, blocks: int = 5) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for every row of `docs(doc_id, text)`.

    component_id is the smallest doc_id that can be reached over links of at most `bits` differing
    bits, itself included. Null and wordless texts have the fingerprint zero and are linked like any other. Rows
    with a null doc_id take part in links; their component_id is the smallest id reached, null if there
    is none. Repeated rows give a row each; other columns are ignored; an empty table gives an empty result.
    """
    text_batches(docs.sparkSession)
    prints = cut(docs.select("doc_id", fingerprint(F.col("text"), width).alias("fp")))
    first = prints.groupBy("fp").agg(F.min("doc_id").alias("first"))
    member = components(near_links(first.select("fp"), bits, blocks))
    rooted = first.join(member, first["fp"] == member["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    named = rooted.join(least, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Bands and minima a band: a pair at Jaccard 0.8 shares no band with a chance of (1 - 0.8 ** 3) ** 24, 3e-8.
BANDS, MINIMA = 24, 3
#: Sets under this size are too small for the distances' normal law: their pairs are verified without a look at the fingerprints.
SMALL_SET = 64
_ORDERS = mix64(np.arange(1, BANDS * MINIMA + 1, dtype=np.uint64)) | np.uint64(1)


def shingle_sets_of(texts: list[str | None], width: int, roll: Rolling) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of the word shingles of each text, A-Z folded; texts under `width` words are one shingle."""
    h, first = word_hashes([t or "" for t in texts], roll, fold=True)
    sums = roll.sums(h)
    whole, out = roll.windows(sums, width), []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        out.append(np.unique(whole[a : b - width + 1] if b - a >= width else roll.spans(sums, np.array([a]), np.array([b])) if b > a else whole[:0]))
    return out


def in_batches(texts: Iterable[str | None], width: int, roll: Rolling, batch_chars: int = 1 << 17) -> Iterator[np.ndarray]:
    """shingle_sets_of for any number of texts, some at a time."""
    held, size = [], 0
    for text in texts:
        held.append(text)
        size += len(text or "")
        if size >= batch_chars:
            yield from shingle_sets_of(held, width, roll)
            held, size = [], 0
    yield from shingle_sets_of(held, width, roll)


def wide_print(h: np.ndarray, words64: int) -> np.ndarray:
    """A SimHash of words64 x 64 bits over a set of hashes; zeros for none."""
    apart = np.arange(words64, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return majorities(mix64(h[:, None] + apart))


def band_keys(h: np.ndarray) -> np.ndarray:
    """One key a band: the smallest hashes of the set under MINIMA orders. Two sets share a band with chance J ** MINIMA."""
    if not len(h):
        return np.zeros(0, dtype=np.int64)
    least = np.full(len(_ORDERS), np.iinfo(np.uint64).max, dtype=np.uint64)
    for lo in range(0, len(h), 4096):
        np.minimum(least, (h[lo : lo + 4096, None] * _ORDERS).min(axis=0), out=least)
    key = np.arange(1, BANDS + 1, dtype=np.uint64)
    for one in least.reshape(BANDS, MINIMA).T:
        key = mix64(key + one)
    return key.view(np.int64)


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both) if len(a) + len(b) else 1.0


def _near_pairs(keys: np.ndarray, prints: np.ndarray, size: np.ndarray, most: int, similarity: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Places and differing bits of the pairs within runs of equal keys (rows in order) that may reach the similarity.

    All rows are compared with the rows 1, 2, 3, ... places after them, as long as their run goes on.
    """
    at, shift = np.arange(len(keys)), 1
    while len(at):
        at = at[at + shift < len(keys)]
        at = at[keys[at] == keys[at + shift]]
        ahead = at + shift
        least, largest = np.minimum(size[at], size[ahead]), np.maximum(size[at], size[ahead])
        apart = np.bitwise_count(prints[at] ^ prints[ahead]).sum(axis=1, dtype=np.int64)
        near = ((least < SMALL_SET) | (apart <= most)) & (least >= similarity * largest - 1e-9)
        yield at[near], ahead[near], np.minimum(apart[near], most)
        shift += 1


def _nearest_tree(prints: np.ndarray, size: np.ndarray, most: int, similarity: float) -> Iterator[tuple[int, int]]:
    """The edges of a spanning forest with the fewest differing bits over one long run: each row is met once, with all others."""
    far = most + 1
    best, best_from, waiting = np.full(len(size), far, dtype=np.int64), np.zeros(len(size), dtype=np.int64), np.ones(len(size), dtype=bool)
    for _ in range(len(size)):
        at = int(np.where(waiting, best, far + 1).argmin())
        if best[at] < far:
            yield int(best_from[at]), at
        waiting[at] = False
        apart = np.bitwise_count(prints ^ prints[at]).sum(axis=1, dtype=np.int64)
        least, largest = np.minimum(size, size[at]), np.maximum(size, size[at])
        apart[(least < SMALL_SET) & (apart > most)] = most
        apart[least < similarity * largest - 1e-9] = far
        closer = waiting & (apart < best)
        best[closer], best_from[closer] = apart[closer], at


def shared_bands(first: DataFrame, chunk: int = 2048) -> DataFrame:
    """key, left, right, id, n, print of the fingerprints `first(id, n, print, bands)` that share a band with another one.

    Lists longer than `chunk` are compared chunk by chunk, each pair of chunks by itself.
    """
    listed = first.select("id", F.explode("bands").alias("key"))
    sizes = listed.groupBy("key").agg(F.count("*").alias("listed")).where("listed > 1")
    dealt = (
        listed.join(sizes, "key").withColumn("chunks", F.ceil(F.col("listed") / F.lit(chunk)).cast("int"))
        .withColumn("own", F.pmod(F.xxhash64("id"), F.col("chunks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
        .select("key", F.least("own", "other").alias("left"), F.greatest("own", "other").alias("right"), "id")
    )
    return cut(dealt.join(first.select("id", "n", "print"), "id").select("key", "left", "right", "id", "n", "print"))


#: Runs of more rows than this are spanned row by row, shorter ones pair by pair, many at a time.
LONG_RUN = 32


def likeliest_pairs(dealt: DataFrame, words64: int, most: int, similarity: float) -> DataFrame:
    """Pairs a, b of ids: the edges, fewest differing bits first, of a spanning forest of each list's candidate graph.

    Two ids of a list are candidates if their sizes and fingerprints allow the similarity. The edges are each row's likeliest
    partners, and connect whatever candidates connect.
    """
    order = ["key", "left", "right"]

    def spanned(run, bits, size) -> list[tuple[int, int]]:
        head = np.flatnonzero(np.r_[True, run[1:] != run[:-1]])
        length = np.diff(np.r_[head, len(run)])
        long_ = length > LONG_RUN
        edges = [(lo + i, lo + j) for lo, n in zip(head[long_].tolist(), length[long_].tolist(), strict=True) for i, j in _nearest_tree(bits[lo : lo + n], size[lo : lo + n], most, similarity)]
        short = np.flatnonzero(np.repeat(~long_, length))
        found = list(_near_pairs(run[short], bits[short], size[short], most, similarity)) if len(short) else []
        if found:
            at, ahead, apart = (np.concatenate(x) for x in zip(*found, strict=True))
            nearest, parent = np.argsort(apart, kind="stable"), {}

            def top(x: int) -> int:
                while (up := parent.setdefault(x, x)) != x:
                    parent[x] = x = parent.setdefault(up, up)
                return x

            for i, j in zip(short[at[nearest]].tolist(), short[ahead[nearest]].tolist(), strict=True):
                x, y = top(i), top(j)
                if x != y:
                    parent[y] = x
                    edges.append((i, j))
        return edges

    def pairs(run, bits, ids, size) -> Iterator[pa.RecordBatch]:
        if edges := spanned(run, bits, size):
            at, ahead = np.array(edges).T
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(ids[at], ids[ahead])), pa.array(np.maximum(ids[at], ids[ahead]))], names=["a", "b"])

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            key, left, right, ids, size = (batch.column(i).to_numpy() for i in range(5))
            bits = np.frombuffer(b"".join(batch.column(5).to_pylist()), dtype="<u8").reshape(len(ids), words64)
            run = mix64(key.view(np.uint64) + mix64((left.astype(np.uint64) << np.uint64(32)) + right.astype(np.uint64)))
            held.append((run, bits, ids, size))
            if sum(len(h[0]) for h in held) < 20_000:
                continue
            merged = [np.concatenate(c) for c in zip(*held, strict=True)]
            run = merged[0]
            end = int(np.flatnonzero(run != run[-1])[-1]) + 1 if (run != run[-1]).any() else 0
            yield from pairs(*(c[:end] for c in merged))
            held[:] = [tuple(c[end:] for c in merged)]
        if held:
            yield from pairs(*(np.concatenate(c) for c in zip(*held, strict=True)))

    # dealt by an expression of its own: a repartition by the keys of a join below is optimised out, and the join may then run without it
    rows = dealt.select(*order, "id", "n", "print").repartition(F.xxhash64(*order)).sortWithinPartitions(*order)
    return cut(rows.mapInArrow(compare, "a long, b long").distinct(), compact=True)


#: Ids whose texts are looked up by a broadcast; beyond, texts are shuffled to them.
BROADCAST_IDS = 2_000_000


def shingle_sets(pairs: DataFrame, docs: DataFrame, first: DataFrame, width: int) -> DataFrame:
    """id, set (sorted 64-bit hashes, little-endian) of the ids in `pairs(a, b)`, made again from the texts."""

    @F.arrow_udf("binary")
    def shingles(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        roll = Rolling()
        for column in batches:
            texts = (column[i].as_py() for i in range(len(column)))
            yield pa.array([h.astype("<u8").tobytes() for h in in_batches(texts, width, roll)], pa.binary())
        give_back()

    asked = cut(first.select("id", "text_hash").join(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "id", "left_semi"), compact=True)
    texts = docs.select(F.xxhash64("text").alias("text_hash"), "text").join(F.broadcast(asked) if asked.count() <= BROADCAST_IDS else asked, "text_hash")
    return cut(texts.groupBy("id").agg(F.first("text").alias("text")).select("id", shingles(F.col("text")).alias("set")), compact=True)


def verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The pairs a, b whose shingle sets reach the Jaccard similarity."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [jaccard(np.frombuffer(x.as_py(), dtype="<u8"), np.frombuffer(y.as_py(), dtype="<u8")) >= similarity - 1e-12 for x, y in zip(batch.column(2), batch.column(3), strict=True)]
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))
        give_back()

    both = pairs.join(sets.select(F.col("id").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("set").alias("y")), "b")
    return cut(both.select("a", "b", "x", "y").mapInArrow(check, "a long, b long"), compact=True)


def links_between(asks: np.ndarray, ids: np.ndarray, roots: np.ndarray, sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """For each asking row, one link to every other root of the rows that holds a set at the similarity: whole intersections, row against all rows."""
    size = np.array([len(s) for s in sets], dtype=np.int64)
    words, flat = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.r_[0, np.cumsum(size)[:-1]]
    held, out = np.zeros(len(words) + 1, dtype=np.int64), []
    filled = np.flatnonzero(size)
    for i in np.flatnonzero(asks).tolist():
        own = flat[starts[i] : starts[i] + size[i]]
        held[own] = 1
        both = np.zeros(len(size), dtype=np.int64)
        if len(filled):
            both[filled] = np.add.reduceat(held[flat], starts[filled])
        held[own] = 0
        near = (both >= (similarity - 1e-12) * (size + size[i] - both)) & (roots != roots[i])
        for root in np.unique(roots[near]).tolist():
            out.append((int(ids[i]), int(ids[near & (roots == root)][0])))
    return out


def clouded_links(nodes: DataFrame, sets: DataFrame, similarity: float, chunk: int = 512, shingles: int = 150_000) -> DataFrame:
    """Links a, b between the roots of a cloud of `nodes(id, n, cloud, root)`, n the size of an id's set.

    The rows outside a cloud's largest root ask all its rows; both sides are dealt in chunks, each chunk of asking rows meets each
    chunk of rows in a group of its own. Whole sets are intersected there, so no pair is ever a row.
    """
    chunks = lambda rows, n: F.ceil(F.greatest(rows / F.lit(chunk), n / F.lit(shingles), F.lit(1))).cast("int")
    by_root = nodes.groupBy("cloud", "root").agg(F.count("*").alias("rows"), F.sum("n").alias("n"))
    clouds = (
        by_root.groupBy("cloud").agg(F.sum("rows").alias("rows"), F.sum("n").alias("n"), F.max(F.struct("rows", "root", "n")).alias("top"), F.count("*").alias("roots")).where("roots > 1")
        .select("cloud", F.col("top.root").alias("largest"), chunks(F.col("rows"), F.col("n")).alias("chunks"), chunks(F.col("rows") - F.col("top.rows"), F.col("n") - F.col("top.n")).alias("asking"))
    )
    held = nodes.join(clouds, "cloud")
    place = lambda n: F.pmod(F.xxhash64("id"), n).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    rows = held.withColumn("chunk", place(F.col("chunks"))).withColumn("q", every(F.col("asking"))).withColumn("asks", F.lit(False))
    asks = held.where("root != largest").withColumn("q", place(F.col("asking"))).withColumn("chunk", every(F.col("chunks"))).withColumn("asks", F.lit(True))
    dealt = rows.select("cloud", "q", "chunk", "asks", "id", "root").unionByName(asks.select("cloud", "q", "chunk", "asks", "id", "root")).join(sets, "id")

    def compare(table: pa.Table) -> pa.Table:
        found = links_between(table["asks"].to_numpy(), table["id"].to_numpy(), table["root"].to_numpy(), [np.frombuffer(x, dtype="<u8") for x in table["set"].to_pylist()], similarity)
        return pa.table({"a": pa.array([min(x) for x in found], pa.int64()), "b": pa.array([max(x) for x in found], pa.int64())})

    return cut(dealt.groupBy("cloud", "q", "chunk").applyInArrow(compare, "a long, b long").distinct(), compact=True)


def similar_rows(docs: DataFrame, width: int = 5, similarity: float = 0.8, words64: int = 8) -> DataFrame:
    """doc_id, text_hash, id, root, component_id for every row of `docs(doc_id, text)`.

    text_hash is xxhash64 of the text, id stands for the row's set of shingles, root for its group; component_id as in similar_groups.
    """
    text_batches(docs.sparkSession)
    share = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)
    bits = 64 * words64
    most = int(bits * share + 6 * np.sqrt(bits * share * (1 - share)))

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        roll = Rolling()
        for batch in batches:
            sets = list(in_batches((t.as_py() for t in batch.column(2)), width, roll))
            columns = [
                pa.array([xxhash.xxh64_intdigest(h.tobytes()) for h in sets], pa.uint64()).view(pa.int64()), pa.array([len(h) for h in sets], pa.int32()),
                pa.array([wide_print(h, words64).astype("<u8").tobytes() for h in sets], pa.binary()), pa.array([band_keys(h) for h in sets], pa.list_(pa.int64())),
            ]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns], names=["doc_id", "text_hash", "id", "n", "print", "bands"])
        give_back()

    prints = cut(docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), "text").mapInArrow(made, "doc_id long, text_hash long, id long, n int, print binary, bands array<long>"))
    first = cut(prints.groupBy("id").agg(F.min("doc_id").alias("first"), *[F.first(c).alias(c) for c in ("text_hash", "n", "print", "bands")]))
    dealt = shared_bands(first)
    # the likeliest pairs of every list first; then, where their links leave a cloud of candidates in several roots, whole sets
    pairs = likeliest_pairs(shared_bands(first), words64, most, similarity)
    sets = shingle_sets(pairs, docs, first, width)
    links = verified(pairs, sets, similarity)
    rooted = components(links).select(F.col("node").alias("id"), "root")
    nodes = cut(components(pairs).select(F.col("node").alias("id"), F.col("root").alias("cloud")).join(rooted, "id", "left").withColumn("root", F.coalesce("root", "id")).join(first.select("id", "n"), "id"), compact=True)
    member = components(links.unionByName(clouded_links(nodes, sets, similarity)))
    named = first.select("id", "first").join(member, F.col("id") == F.col("node"), "left").select("id", "first", F.coalesce("root", "id").alias("root"))
    least = cut(named.groupBy("root").agg(F.min("first").alias("component_id")), compact=True)  # so that a large group's rows can be split in the join
    return prints.select("doc_id", "text_hash", "id").join(named.join(least, "root").select("id", "root", "component_id"), "id").select("doc_id", "text_hash", "id", "root", "component_id")


def similar_groups(docs: DataFrame, width: int = 5, similarity: float = 0.8, words64: int = 8) -> DataFrame:
    """doc_id, component_id for every row of `docs(doc_id, text)`: groups of texts whose shingle sets have that Jaccard similarity.

    Candidates share one of 24 bands of three minima and differ in no more bits of their words64 x 64-bit SimHash than pairs at
    the similarity do, plus six standard deviations; links are verified on the sets themselves. A pair at 0.8 is missed with a
    chance of some 1e-7, one above with less; none below is linked. Null ids, repeated rows and wordless texts as in near_duplicates.
    """
    return similar_rows(docs, width, similarity, words64).select("doc_id", "component_id")
