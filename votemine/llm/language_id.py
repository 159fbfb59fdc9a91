"""Language identification by string kernels.

A text is the set of its character n-grams of several lengths (blended spectrum, presence only), hashed into
a fixed number of bins. The kernel of two texts is the number of n-grams they share over the root of the product of
their set sizes. A bounded, documented sample of labelled rows gives Nystroem landmarks and one-versus-rest
kernel ridge regressions; every text is then scored by two matrix products per batch. Presence is made on the
executors; the driver sees the sample's packed bits only.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from votemine.llm.common import give_back, text_batches

SIZES = (1, 2, 3)
BINS = 1 << 15
#: Odd multipliers, one for each place in an n-gram.
_PLACES = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F, 0x165667B1], dtype=np.uint32)


class Letters:
    """Which code points are letters; beyond the third plane none is assigned."""

    _mask: np.ndarray | None = None

    @classmethod
    def among(cls, points: np.ndarray) -> np.ndarray:
        if cls._mask is None:
            cls._mask = np.append(np.fromiter((chr(c).isalpha() for c in range(0x3FFFF)), dtype=bool, count=0x3FFFF), False)
        return cls._mask[np.minimum(points, 0x3FFFF)]


def presence(text: str | None) -> np.ndarray:
    """Bins of the text's n-grams; all false if it has no letter. Runs of other characters count as one blank."""
    out = np.zeros(BINS, dtype=bool)
    if not text:
        return out
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    letter = Letters.among(points)
    if not letter.any():
        return out
    keep = letter.copy()
    keep[1:] |= letter[:-1]  # the first of each run of other characters stays, as a blank
    points = np.where(letter, points, np.uint32(32))[keep]
    points = np.r_[np.uint32(32), points, np.uint32(32)] if letter[-1] else np.r_[np.uint32(32), points]
    shift = np.uint32(32 - (BINS.bit_length() - 1))
    for n in SIZES:
        if len(points) < n:
            break
        h = np.full(len(points) - n + 1, n, dtype=np.uint32)
        for i in range(n):
            h = (h ^ points[i : len(points) - n + 1 + i]) * _PLACES[i]
            h ^= h >> np.uint32(15)
        out[(h * _PLACES[3]) >> shift] = True
    return out


def _unpacked(packed: np.ndarray) -> np.ndarray:
    return np.unpackbits(packed, axis=1, count=BINS).astype(np.float32)


@dataclass
class Model:
    languages: list[str]
    landmarks: np.ndarray  # packed bits, one row for each landmark
    weights: np.ndarray  # landmarks x languages
    sharpness: float = 6.0

    def __post_init__(self) -> None:
        self._bits = None

    def __getstate__(self):
        return self.__dict__ | {"_bits": None}

    def forget(self) -> None:
        self._bits = None

    def scores(self, present: np.ndarray) -> np.ndarray:
        """Softmax of the regressions' values for a batch of presence rows."""
        if self._bits is None:
            bits = _unpacked(self.landmarks)
            self._bits = bits, np.sqrt(bits.sum(axis=1))
        bits, norm = self._bits
        rows = present.astype(np.float32)
        own = np.sqrt(np.maximum(rows.sum(axis=1), 1))
        value = (rows @ bits.T / own[:, None] / norm) @ self.weights
        value = np.exp(self.sharpness * (value - value.max(axis=1, keepdims=True)))
        return value / value.sum(axis=1, keepdims=True)


def train(packed: np.ndarray, languages: list[str], landmarks: int = 128, ridge: float = 1e-2) -> Model:
    """Nystroem features from every language in turn, then one ridge regression against the rest for each. `packed`: presence bits, a row a text."""
    names = sorted(set(languages))
    y = np.array([names.index(x) for x in languages])
    by_language = [np.flatnonzero(y == i) for i in range(len(names))]
    turn = [rows[k] for k in range(max(map(len, by_language))) for rows in by_language if k < len(rows)]
    chosen = np.array(turn[: max(landmarks, len(names))])
    base, size = _unpacked(packed[chosen]), np.maximum(np.bitwise_count(packed).sum(axis=1, dtype=np.int64), 1).astype(np.float64)
    shared = np.concatenate([_unpacked(packed[i : i + 256]) @ base.T for i in range(0, len(packed), 256)]).astype(np.float64)  # counts: exact
    cross = shared / np.sqrt(size[:, None] * size[chosen])
    value, vector = np.linalg.eigh(cross[chosen])
    good = value > 1e-8 * value.max()
    root = vector[:, good] / np.sqrt(value[good])
    features = cross @ root
    weight = 1.0 / np.bincount(y)[y]  # languages count alike
    target = np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0)
    gram = (features * weight[:, None]).T @ features + ridge * np.eye(features.shape[1])
    solved = np.linalg.solve(gram, (features * weight[:, None]).T @ target)
    return Model(names, packed[chosen], (root @ solved).astype(np.float32))


def held_out(doc_id: Column) -> Column:
    """True for documents that are never learnt from."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, sample_rows: int = 2000, landmarks: int = 128) -> Model | None:
    """A model from at most about `sample_rows` labelled rows outside the held-out fold, alike for each language, in hash order.

    None if no row can be learnt from.
    """

    text_batches(docs.sparkSession)

    @F.arrow_udf("binary")
    def packed(column: pa.Array) -> pa.Array:
        return pa.array([np.packbits(presence(column[i].as_py())).tobytes() for i in range(len(column))], pa.binary())

    usable = docs.where("doc_id is not null and lang is not null and text is not null").where(~held_out(F.col("doc_id"))).select("doc_id", "lang", "text")
    hashed = usable.withColumn("text_hash", F.xxhash64("text"))
    spoken_rows = {r["lang"]: r["n"] for r in hashed.groupBy("lang").agg(F.approx_count_distinct(F.xxhash64("doc_id", "text_hash")).alias("n")).collect()}  # one row a language
    if not spoken_rows:
        return None
    quota = max(1, sample_rows // len(spoken_rows))
    # rows whose hash falls in the lowest share that holds about twice the quota; the quota is cut from those
    shares = usable.sparkSession.createDataFrame([(k, min(1.0, 2.0 * quota / max(n, 1))) for k, n in spoken_rows.items()], "lang string, share double")
    mixed = F.xxhash64("doc_id", "text_hash")
    draw = F.pmod(mixed, F.lit(1 << 40)) / F.lit(float(1 << 40))
    order = Window.partitionBy("lang").orderBy(mixed, "doc_id", "text_hash")
    low = hashed.select("doc_id", "lang", "text_hash").join(F.broadcast(shares), "lang").where(draw < F.col("share")).distinct()
    picked = low.withColumn("place", F.row_number().over(order)).where(F.col("place") <= quota).select("doc_id", "lang", "text_hash")  # sample_rows at most
    rows = hashed.join(F.broadcast(picked), ["doc_id", "lang", "text_hash"], "left_semi").select("doc_id", "lang", "text_hash", packed("text").alias("bits"))
    got = sorted((r["lang"], r["doc_id"], bytes(r["bits"])) for r in rows.groupBy("doc_id", "lang", "text_hash").agg(F.max("bits").alias("bits")).collect())  # repeated rows once
    bits = np.frombuffer(b"".join(b for _, _, b in got), dtype=np.uint8).reshape(len(got), -1)
    spoken = bits.any(axis=1)
    if not spoken.any():
        return None
    model = train(bits[spoken], [g[0] for g, ok in zip(got, spoken, strict=True) if ok], landmarks)
    give_back()
    return model


def predict(text: Column, model: Model | None, batch: int = 64) -> Column:
    """Struct of lang and score; `und` and 0 if the text is null or has no letter, or nothing was learnt."""

    @F.arrow_udf("struct<lang:string,score:double>")
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for column in batches:
            names, values = [], []
            for lo in range(0, len(column), batch):
                present = np.stack([presence(column[i].as_py()) for i in range(lo, min(lo + batch, len(column)))])
                spoken = present.any(axis=1)
                if model is None or not spoken.any():
                    names += ["und"] * len(present)
                    values += [0.0] * len(present)
                    continue
                score = model.scores(present)
                best = score.argmax(axis=1)
                names += [model.languages[b] if ok else "und" for b, ok in zip(best.tolist(), spoken.tolist(), strict=True)]
                values += [float(score[i, b]) if ok else 0.0 for i, (b, ok) in enumerate(zip(best.tolist(), spoken.tolist(), strict=True))]
            yield pa.StructArray.from_arrays([pa.array(names, pa.string()), pa.array(values, pa.float64())], names=["lang", "score"])
        if model is not None:
            model.forget()
        give_back()

    return run(text)


def identify(docs: DataFrame, **bounds: int) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of `docs(doc_id, text, lang)`.

    Learns from text and lang of rows outside the held-out fold; predicts from the whole text alone.
    Null ids are predicted, never learnt from, and not held out. Repeated rows give a row each; other columns are ignored.
    """
    model = fit(docs, **bounds)
    made = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), predict(F.col("text"), model).alias("said"))
    return made.select("doc_id", "held_out", F.col("said.lang").alias("lang_pred"), F.col("said.score").alias("score"))


def keep_identified(docs: DataFrame, least: float = 1.2, **bounds: int) -> DataFrame:
    """`docs` without the rows whose language cannot be told: no letters, or a best score under `least` times an even share of the languages."""
    model = fit(docs, **bounds)
    bound = least / len(model.languages) if model and len(model.languages) > 1 else 0.0
    return docs.withColumn("_said", predict(F.col("text"), model)).where((F.col("_said.lang") != "und") & (F.col("_said.score") >= bound)).select(*[docs[c] for c in docs.columns])
