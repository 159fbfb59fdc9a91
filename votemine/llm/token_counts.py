"""Token counts: batch encoding inside Arrow functions that return lengths only.

Texts are cut where the byte-level tokenizer can never join both sides: before a blank or line feed
that follows a character other than white space (a pre-token never holds white space after a
non-space, and no special string holds white space), so the parts' counts add up to the whole's
count. Counts of short parts are remembered in a bounded table, the others are encoded in batches
of about equal bytes. Other kinds of tokenizer encode whole texts.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from votemine.llm.common import text_batches

SAFE_CUT = re.compile(r"(?<=\S)(?=[ \n])")


def _resolve(tokenizer: str) -> str:
    if os.path.exists(tokenizer):
        return tokenizer
    from votemine import _tokenizer_assets

    return _tokenizer_assets.path(tokenizer)


def _encoder(path: str) -> tuple[Callable[[list[str]], list[int]], bool]:
    """A function from texts to lengths, and whether texts may be cut at SAFE_CUT."""
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return (lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]), False
    if path.endswith(".tiktoken"):
        import base64

        from votemine import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        return (lambda texts: [len(enc.encode_ordinary(x)) for x in texts]), False
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    pre = spec.get("pre_tokenizer") or {}
    cuttable = (
        pre.get("type") == "ByteLevel"
        and pre.get("use_regex", False)
        and not pre.get("add_prefix_space", True)
        and spec.get("normalizer") is None
        and not any(re.search(r"\s", t["content"]) or t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"])
    )
    return (lambda texts: [len(x.ids) for x in tok.encode_batch_fast(texts, add_special_tokens=False)]), cuttable


def n_bytes(text: str) -> int:
    return len(text) if text.isascii() else len(text.encode("utf-8", "surrogatepass"))


#: Parts of up to so many characters are remembered; longer ones hardly come again.
SHORT = 48


def in_batches(pieces: list[str], encode: Callable[[list[str]], list[int]], batch_bytes: int) -> list[int]:
    """Counts of all pieces, encoded in batches of about batch_bytes bytes."""
    out, batch, held = [], [], 0
    for piece in pieces:
        batch.append(piece)
        held += n_bytes(piece)
        if held >= batch_bytes:
            out += encode(batch)
            batch, held = [], 0
    return out + (encode(batch) if batch else [])


def lengths(texts: list[str], encode: Callable[[list[str]], list[int]], cuttable: bool, batch_bytes: int, known: dict[str, int], keep: int) -> list[int]:
    """Tokens of each text; `known` remembers up to `keep` short parts between calls."""
    if not cuttable:
        return in_batches(texts, encode, batch_bytes)
    cut = [SAFE_CUT.split(text) for text in texts]
    new = list({piece for pieces in cut for piece in pieces if piece not in known})
    if len(known) + len(new) > keep:
        known.clear()
        new = list({piece for pieces in cut for piece in pieces})
    short = [piece for piece in new if len(piece) <= SHORT]
    known.update(zip(short, in_batches(short, encode, batch_bytes), strict=True))
    long_ = [piece for piece in new if len(piece) > SHORT]
    once = dict(zip(long_, in_batches(long_, encode, batch_bytes), strict=True))
    return [sum(known[piece] if piece in known else once[piece] for piece in pieces) for pieces in cut] if once else [sum(map(known.__getitem__, pieces)) for pieces in cut]


def token_count(text: Column, tokenizer: str = "byte_bpe_50k.json", batch_bytes: int = 1 << 18, keep: int = 500_000) -> Column:
    """Column of token counts (null text: 0). `tokenizer` is a path, or a name known to the tokenizer files."""

    @F.arrow_udf("long")
    def count(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encode, cuttable = _encoder(_resolve(tokenizer))
        known: dict[str, int] = {}
        for column in batches:
            done, texts, held = [], [], 0
            for i in range(len(column)):
                texts.append(column[i].as_py() or "")
                held += n_bytes(texts[-1])
                if held >= 4 * batch_bytes:
                    done += lengths(texts, encode, cuttable, batch_bytes, known, keep)
                    texts, held = [], 0
            done += lengths(texts, encode, cuttable, batch_bytes, known, keep)
            yield pa.array(done, pa.int64())

    return count(text)


def token_counts(docs: DataFrame, limit: int = 1024, tokenizer: str = "byte_bpe_50k.json", **packing: int) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row of `docs(doc_id, text)`.

    Null or empty text: 0 bytes, 0 tokens. Repeated rows and null ids give a row each; other
    columns are ignored, whatever their names. An empty table gives an empty result.
    """
    text_batches(docs.sparkSession)
    text = F.coalesce(F.col("text"), F.lit(""))
    counted = docs.select("doc_id", F.octet_length(text).cast("long").alias("n_bytes"), token_count(text, tokenizer, **packing).alias("n_tokens"))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > F.lit(limit)).alias("over_limit"))
