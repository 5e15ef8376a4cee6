"""Substring dedup: Rabin-Karp hashes of every fixed-length token window, counted in Spark.

A window is `size` consecutive words of one document. Words are removed that a window covers whose
word sequence also starts in a document with a smaller id; windows are judged on the input.

To keep the shuffle small without missing any window, each window is tied to an anchor: the least
hash among the half-length runs of words inside it. Equal windows have equal anchors, so only
windows whose anchor occurs in two documents can repeat, and only those are hashed and counted in
full. Texts that repeat a smaller document's words from first to last are settled by one hash.
Overlapping removed windows merge into maximal intervals of words.

Hashes have 64 bits; among N windows with shared anchors about N^2 / 2^65 pairs collide.

Defined cases: a null, blank or short text (fewer words than a window) loses nothing; repeats
within one document alone are kept; rows that repeat an id count as that document, and one
of their kept texts stands for all; a row without
an id is counted but neither loses words nor takes any from others; empty input gives an empty
result; other columns pass through `remove_repeats` untouched.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkernel
from .spark_util import documents, keyed, map_batches, stage

_WHOLE = np.uint64(0xA0761D6478BD642F)


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each run of `width` values, by doubling."""
    reach, out = 1, x
    while reach * 2 <= width:
        out = np.minimum(out[:-reach], out[reach:])
        reach *= 2
    return np.minimum(out[: len(x) - width + 1], out[width - reach :][: len(x) - width + 1]) if width > reach else out


class _Slice:
    """Words, windows and anchors of a few documents."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, size: int):
        self.raw = raw
        self.start, self.end, self.hashes, self.first = textkernel.words(raw, offsets, False)
        self.counts = np.diff(self.first)
        doc = np.repeat(np.arange(len(self.counts)), self.counts)
        n = len(self.hashes) - size + 1
        if n > 0:
            inner = max(1, size // 2)
            self.at = np.flatnonzero(doc[:n] == doc[size - 1 : size - 1 + n])
            self.doc = doc[self.at]
            self.anchors = _sliding_least(textkernel.window_hashes(self.hashes, inner), size - inner + 1)[self.at]
        else:
            self.at = self.doc = np.zeros(0, np.int64)
            self.anchors = np.zeros(0, np.uint64)
        self.size = size

    def windows(self) -> np.ndarray:
        return textkernel.window_hashes(self.hashes, self.size)[self.at]

    def whole(self) -> np.ndarray:
        """A hash of each document's word sequence."""
        out = np.zeros(len(self.counts), np.uint64)
        long = np.flatnonzero(self.counts)
        if len(long):
            place = np.arange(len(self.hashes), dtype=np.uint64) - np.repeat(self.first[:-1], self.counts).astype(np.uint64)
            out[long] = np.add.reduceat(textkernel.mix(self.hashes + textkernel.mix(place + _WHOLE)), self.first[:-1][long])
        return textkernel.mix(out + self.counts.astype(np.uint64))


def _each_slice(batch: pa.RecordBatch, size: int):
    raw, off = textkernel.utf8_column(batch.column("text"))
    for a, b in textkernel.slices(off):
        yield a, b, _Slice(raw[off[a] : off[b]], off[a : b + 1] - off[a], size)


def _distinct(owner: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((value, owner))
    owner, value = owner[order], value[order]
    fresh = np.ones(len(owner), dtype=bool)
    fresh[1:] = (owner[1:] != owner[:-1]) | (value[1:] != value[:-1])
    return owner[fresh], value[fresh]


def _anchors(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, whole, anchor: the distinct anchors of each document, and a hash of all its words (whole) if a window fits in."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        docs, values, whole = [], [], []
        for a, b, s in _each_slice(batch, size):
            owner, anchor = _distinct(s.doc, s.anchors)
            long = np.flatnonzero(s.counts >= size)
            docs += [ids[a:b][owner], ids[a:b][long]]
            values += [anchor, s.whole()[long]]
            whole += [np.zeros(len(owner), bool), np.ones(len(long), bool)]
        if not docs:
            return None
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(docs), pa.int64()), pa.array(np.concatenate(whole)), pa.array(np.concatenate(values).view(np.int64))], names=["doc_id", "whole", "anchor"])

    return map_batches(docs, run, "doc_id long, whole boolean, anchor long")


def _windows(marked: DataFrame, size: int) -> DataFrame:
    """window, doc_id: the distinct window hashes tied to one of the document's shared anchors."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        lists = batch.column("anchors")
        docs, values = [], []
        for a, b, s in _each_slice(batch, size):
            own = lists.slice(a, b - a)
            shared = own.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            owner = np.repeat(np.arange(b - a), own.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            known = np.sort(textkernel.mix(shared + textkernel.mix(owner.astype(np.uint64))))
            asked = textkernel.mix(s.anchors + textkernel.mix(s.doc.astype(np.uint64)))
            place = np.searchsorted(known, asked)
            place[place == len(known)] = 0
            hit = known[place] == asked if len(known) else np.zeros(len(asked), bool)
            owner, window = _distinct(s.doc[hit], s.windows()[hit])
            docs.append(ids[a:b][owner])
            values.append(window)
        if not docs:
            return None
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(values).view(np.int64)), pa.array(np.concatenate(docs), pa.int64())], names=["window", "doc_id"])

    return map_batches(marked, run, "window long, doc_id long")


def _cut(judged: DataFrame, size: int, with_text: bool) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, intervals (half-open, of words), and kept (the words left, joined by spaces) if asked for."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        lists, whole = batch.column("windows"), batch.column("copied").to_pylist()
        n_words, n_removed, digest, spans, texts = [], [], [], [], []
        for a, b, s in _each_slice(batch, size):
            data = s.raw.tobytes()
            hashes = s.windows()
            begin = np.searchsorted(s.doc, np.arange(b - a + 1))
            for i in range(b - a):
                first, n = s.first[i], int(s.counts[i])
                gone = np.zeros(n, bool)
                if whole[a + i]:
                    gone[:] = True
                elif lists[a + i].is_valid:
                    wanted = np.sort(lists[a + i].values.to_numpy().view(np.uint64))
                    mine = hashes[begin[i] : begin[i + 1]]
                    place = np.searchsorted(wanted, mine)
                    place[place == len(wanted)] = 0
                    starts = s.at[begin[i] : begin[i + 1]][wanted[place] == mine] - first
                    change = np.zeros(n + 1, np.int64)
                    np.add.at(change, starts, 1)
                    np.add.at(change, starts + size, -1)
                    gone = np.cumsum(change[:-1]) > 0
                left = first + np.flatnonzero(~gone)
                kept = b" ".join([data[x:y] for x, y in zip(s.start[left].tolist(), s.end[left].tolist(), strict=True)])
                edges = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]])))
                n_words.append(n)
                n_removed.append(n - len(left))
                digest.append(hashlib.sha256(kept).hexdigest())
                spans.append([{"start": int(x), "end": int(y)} for x, y in edges.reshape(-1, 2)])
                texts.append(kept if with_text else None)
        kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        columns = [batch.column("doc_id"), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digest, pa.string()), pa.array(spans, kind), pa.array(texts, pa.binary()).cast(pa.string())]
        return pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_words", "n_removed", "kept_sha256", "intervals", "kept"])

    return map_batches(judged, run, "doc_id long, n_words long, n_removed long, kept_sha256 string, intervals array<struct<start:long,end:long>>, kept string")


def repeated_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 50, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, intervals, kept (null unless with_text)."""
    texts = keyed(docs, id_col, text_col)
    anchors = _anchors(texts.where("doc_id is not null"), size)
    shared = anchors.groupBy("whole", "anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high")
    marks = (
        anchors.join(shared, ["whole", "anchor"])
        .groupBy("doc_id")
        .agg(F.collect_set(F.when(~F.col("whole"), F.col("anchor"))).alias("anchors"), F.max(F.col("whole") & (F.col("low") < F.col("doc_id"))).alias("copied"))
    )
    marks = stage(marks)
    marked = texts.join(marks, "doc_id", "left")
    windows = _windows(marked.where("anchors is not null and not copied"), size)
    repeated = windows.groupBy("window").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high")
    removed = windows.join(repeated, "window").where("doc_id > low").groupBy("doc_id").agg(F.collect_set("window").alias("windows"))
    judged = marked.join(removed, "doc_id", "left").select("doc_id", "text", F.coalesce("copied", F.lit(False)).alias("copied"), "windows")
    return _cut(judged, size, with_text)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 50) -> DataFrame:
    """docs, all columns, the text of documents that lose words replaced by the words left, joined by single spaces."""
    cut = repeated_windows(docs, id_col, text_col, size, True).where("n_removed > 0").select(F.col("doc_id").alias("__repeats_id"), F.col("kept").alias("__repeats_kept")).dropDuplicates(["__repeats_id"])
    return docs.join(cut, F.col(id_col).cast("long") == F.col("__repeats_id"), "left").withColumn(text_col, F.coalesce("__repeats_kept", F.col(text_col))).drop("__repeats_id", "__repeats_kept")


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_windows(documents(spark, sf_dir)).drop("intervals", "kept")


OP9_SQL = r"""
WITH split AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
starts AS (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM split WHERE len(w) >= 50),
windows AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 49], ' ')) AS h FROM starts),
low AS (SELECT h, min(doc_id) AS low FROM windows GROUP BY h),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS k FROM windows JOIN low USING (h) WHERE doc_id > low),
lists AS (SELECT doc_id, list(k) AS ks FROM gone GROUP BY doc_id),
kept AS (
  SELECT doc_id, len(w) AS n, CASE WHEN ks IS NULL THEN w ELSE list_transform(list_filter(range(1, len(w) + 1), lambda k: NOT list_contains(ks, k)), lambda k: w[k]) END AS left_words
  FROM split LEFT JOIN lists USING (doc_id))
SELECT doc_id, n::BIGINT AS n_words, (n - len(left_words))::BIGINT AS n_removed, sha256(coalesce(array_to_string(left_words, ' '), '')) AS kept_sha256 FROM kept
"""
