"""Best-fit packing of token pieces under several capacities at once.

A piece's size is a vector: tokens, one document, attention cost (tokens squared). A sequence has a
capacity in each. Pieces go in by falling length; each goes where it leaves the smallest weighted
residual norm, or where its weighted dot product with the residual is largest, under every
constraint. Because the vector depends on the length alone, pieces of one length are alike: the
choice is made for (length, count) against (residual, count of sequences), so the driver handles a
histogram of at most max_tokens entries, however many documents there are, and the plan it makes
is a table of rank intervals. Spark ranks the pieces of each length in salted groups and places
each by its rank.

Documents end with `end_id`. Only documents longer than max_tokens are cut; their first piece may be
shorter and every other piece is full.

Defined cases: null and empty texts are one piece, the end id alone; repeated ids pack as separate
documents; empty input packs into nothing; pieces of equal length are alike, and which of them goes
where follows from their ids; a very long text is cut into pieces by the task that holds it; other
columns are ignored, whatever their names.
"""

from __future__ import annotations

import json
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .spark_util import documents, keyed, map_batches, stage

MAX_TOKENS, END_ID = 1024, 2
#: Groups that the pieces of one length are ranked in.
SALTS = 64
WEIGHTS = (1.0, 1e-3, 1e-3)


@lru_cache(maxsize=4)
def encoder(path: str):
    """The byte-level BPE of a tokenizers JSON file, run by tiktoken: the same ids, several times faster.

    Ids are ranks of merges in such files, so its vocabulary and added tokens are all that is needed; the text of an added token becomes its id, as there.
    """
    from llm import _tokenizer_assets
    import tiktoken

    with open(path, encoding="utf-8") as f:
        described = json.load(f)
    special = {x["content"]: x["id"] for x in described.get("added_tokens", [])}
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that stand for themselves in such files
    byte_of = {chr(b): b for b in visible}
    byte_of |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(visible))}
    ranks = {bytes(byte_of[c] for c in token): i for token, i in described["model"]["vocab"].items() if token not in special}
    return tiktoken.Encoding("json-vocabulary", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)


def token_pieces(docs: DataFrame, vocabulary: str, end_id: int = END_ID, max_tokens: int = MAX_TOKENS) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece of every document."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        encode = encoder(vocabulary).encode_to_numpy
        ids = batch.column("doc_id").to_pylist()
        rows: list[tuple] = []
        for doc, text in zip(ids, batch.column("text"), strict=True):
            tokens = np.append(encode(text.as_py(), allowed_special="all").astype("<u4"), np.array([end_id], "<u4"))
            n = len(tokens)
            first = n if n <= max_tokens else n % max_tokens or max_tokens
            ends = [first, *range(first + max_tokens, n + 1, max_tokens)]
            begin = 0
            for k, end in enumerate(ends):
                rows.append((doc, k, begin, end - begin, zlib.crc32(tokens[begin:end].tobytes())))
                begin = end
        doc, piece, start, length, crc = zip(*rows, strict=True)
        return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return map_batches(docs, run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def plan(histogram: dict[int, int], max_tokens: int, max_docs: int, max_cost: int, score: str = "norm", weights: tuple = WEIGHTS) -> tuple[list[tuple[int, int, int, int, int, int]], int]:
    """Intervals (length, low rank, high rank, first sequence, pieces per sequence, offset), and the number of sequences.

    Ranks are half-open. Piece number r of a length lies in sequence first + (r - low) // per, at offset + (r - low) % per * length.
    """
    caps = np.array([max_tokens, max_docs, max_cost], float)
    w = np.array(weights)
    runs: list[list] = []  # first sequence, sequences, tokens, documents, cost used
    out: list[tuple[int, int, int, int, int, int]] = []
    sequences = 0
    for length in sorted(histogram, reverse=True):
        size = np.array([length, 1, length * length], float)
        if (size > caps).any():
            raise ValueError(f"a piece of {length} tokens exceeds a capacity")
        left, rank = histogram[length], 0
        while left:
            best = None
            if runs:
                free = caps - np.array([r[2:] for r in runs], float)
                after = (free - size) / caps
                value = (w * after * after).sum(axis=1) if score == "norm" else -(w * (free / caps) * (size / caps)).sum(axis=1)
                value[(after < 0).any(axis=1)] = np.inf
                k = int(np.argmin(value))
                best = runs.pop(k) if np.isfinite(value[k]) else None
            if best is None:
                per = int(min(caps // size))
                best = [sequences, -(-left // per), 0, 0, 0]
                sequences += best[1]
            first, count, tokens, docs, cost = best
            per = int(min((caps - np.array([tokens, docs, cost])) // size))
            full = min(count, left // per)
            parts = [(first, full, per)] if full else []
            if full < count and left - full * per:
                parts.append((first + full, 1, left - full * per))
            taken = 0
            for begin, n, each in parts:
                out.append((length, rank, rank + n * each, begin, each, tokens))
                rank += n * each
                left -= n * each
                taken += n
                used = [tokens + each * length, docs + each, cost + each * length * length]
                if used[0] < max_tokens and used[1] < max_docs and used[2] < max_cost:
                    runs.append([begin, n, *used])
            if taken < count:
                runs.append([first + taken, count - taken, tokens, docs, cost])
    return out, sequences


def pack(pieces: DataFrame, max_tokens: int = MAX_TOKENS, max_docs: int = MAX_TOKENS, max_cost: int = MAX_TOKENS**2, score: str = "norm", weights: tuple = WEIGHTS) -> DataFrame:
    """pieces (doc_id, piece, length and more) with sequence_id and offset. Full pieces are sequences of their own, with negative numbers."""
    spark = pieces.sparkSession
    full = pieces.where(F.col("length") == max_tokens).withColumn("sequence_id", -1 - F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))
    rest = pieces.where(F.col("length") < max_tokens).withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(SALTS)))
    counts = rest.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n"))
    table = [(r["length"], r["salt"], r["n"]) for r in counts.orderBy("length", "salt").collect()]  # at most max_tokens * SALTS rows
    histogram: dict[int, int] = {}
    bases = []
    for length, salt, n in table:
        bases.append((length, salt, histogram.get(length, 0)))
        histogram[length] = histogram.get(length, 0) + n
    intervals, _ = plan(histogram, max_tokens, max_docs, max_cost, score, weights)
    base = spark.createDataFrame(bases, "length long, salt long, base long")
    places = spark.createDataFrame(intervals, "length long, low long, high long, first long, per long, begin long")
    order = Window.partitionBy("length", "salt").orderBy("doc_id", "piece")
    ranked = rest.withColumn("rank", F.row_number().over(order)).join(F.broadcast(base), ["length", "salt"]).withColumn("rank", F.col("rank") - 1 + F.col("base"))
    at = places.withColumnRenamed("length", "of")
    inside = F.col("rank") - F.col("low")
    placed = ranked.join(F.broadcast(at), (F.col("length") == F.col("of")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high")))
    placed = placed.withColumn("sequence_id", F.col("first") + F.floor(inside / F.col("per")).cast("long")).withColumn("offset", F.col("begin") + inside % F.col("per") * F.col("length"))
    return placed.select(full.columns).unionByName(full)


def pack_documents(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, **capacities) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    pieces = stage(token_pieces(keyed(docs, id_col, text_col), vocabulary, end_id, capacities.get("max_tokens", MAX_TOKENS)))
    return pack(pieces, **capacities)


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from llm import _tokenizer_assets

    return pack_documents(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))
