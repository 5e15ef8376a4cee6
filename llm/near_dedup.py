"""MinHash near-dedup: SuperMinHash signatures, banding, exact verification, union-find groups.

Steps: (1) one columnar pass gives each document its distinct word shingles' count, a 128-bit
fingerprint of the whole set and its band keys; (2) documents of equal sets form one class, whose
least id stands for it; (3) class representatives that share a band key meet in a bucket, and each
is compared with the bucket's least id, on full sets; (4) buckets that still hold several
components are compared in full, in blocks of bounded size, so a link that misses the bucket's
least id is found too; (5) union-find turns links into groups.

Defined cases: a null or blank text has an empty set and is linked with nothing; texts of fewer
words than a shingle have one shingle, the whole sequence; repeated ids with equal text are one
class; of repeated ids with unlike texts one text stands for the id; a row without an id is linked with nothing and stays; empty input gives an empty result; other columns are ignored by the search and untouched by
`deduplicate`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import superminhash, textkernel
from .components import components
from .spark_util import documents, keyed, map_batches, map_groups, stage

#: 160 slots in 32 bands of 5: a pair of similarity 0.8 is missed with probability 3e-6.
SLOTS, ROWS = 160, 5
#: Shingles and rows of one block of a bucket that is compared in full, and of the members compared with one representative.
BLOCK_SHINGLES, BLOCK_ROWS = 200_000, 1_000


def _sets(batch: pa.RecordBatch, size: int):
    """For each slice of the batch: its first row, sorted distinct shingles, offsets."""
    raw, off = textkernel.utf8_column(batch.column("text"))
    for a, b in textkernel.slices(off):
        _, _, hashes, first = textkernel.words(raw[off[a] : off[b]], off[a : b + 1] - off[a], True)
        yield a, *superminhash.distinct_shingles(hashes, first, size)


def profiles(docs: DataFrame, shingle_words: int, slots: int = SLOTS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, fp1, fp2 (fingerprint of the set), bands (band keys; empty for an empty set)."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        counts, prints, bands = [], [], []
        for _, shingles, at in _sets(batch, shingle_words):
            size = np.diff(at)
            owner = np.repeat(np.arange(len(size)), size)
            ranks = superminhash.signatures(shingles, owner, len(size), slots)
            keys = superminhash.band_keys(ranks, rows).view(np.int64)
            two = np.zeros((2, len(size)), np.uint64)
            for k, salt in enumerate((0x5851F42D4C957F2D, 0x14057B7EF767814F)):
                np.add.at(two[k], owner, textkernel.mix(shingles ^ np.uint64(salt)))
            counts.append(size)
            prints.append(two.view(np.int64))
            bands.append(keys)
        if not counts:
            return None
        size, two, keys = np.concatenate(counts), np.concatenate(prints, axis=1), np.concatenate(bands)
        full = np.flatnonzero(size)
        width = keys.shape[1]
        offsets = np.zeros(len(size) + 1, np.int32)
        offsets[1:] = np.cumsum(np.where(size > 0, width, 0))
        lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys[full].reshape(-1)))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(size.astype(np.int64)), pa.array(two[0]), pa.array(two[1]), lists], names=["doc_id", "n_shingles", "fp1", "fp2", "bands"])

    return map_batches(docs, run, "doc_id long, n_shingles long, fp1 long, fp2 long, bands array<long>")


def _shingle_sets(docs: DataFrame, shingle_words: int) -> DataFrame:
    """doc_id, shingles: the sorted distinct shingle hashes as 8-byte integers."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = [shingles[at[i] : at[i + 1]].tobytes() for _, shingles, at in _sets(batch, shingle_words) for i in range(len(at) - 1)]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.binary())], names=["doc_id", "shingles"])

    return map_batches(docs, run, "doc_id long, shingles binary")


def _links_among(table: pa.Table, percent: int, hub: bool) -> pa.Table | None:
    """Verified links of a block. hub: only with the row marked as such; else between rows of unlike components of unlike or one block."""
    docs = table.column("doc_id").to_numpy()
    sets = [np.frombuffer(x.as_py(), np.uint64) for x in table.column("shingles")]
    side = table.column("side").to_numpy()
    label = table.column("label").to_numpy().copy()
    size = np.array([len(x) for x in sets])
    owner = np.repeat(np.arange(len(sets)), size)
    joined = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    found: list[tuple[int, int]] = []
    pairing = len(np.unique(side)) > 1
    for i in range(len(sets)):
        if hub and not side[i] or not hub and pairing and side[i] != side.min():
            continue
        others = np.flatnonzero(label != label[i]) if not hub else np.flatnonzero(side == 0)
        if not hub:
            others = others[side[others] != side[i]] if pairing else others[others > i]
        low, high = np.minimum(size[others], size[i]), np.maximum(size[others], size[i])
        others = others[100 * low >= percent * high]
        if not len(others) or not size[i]:
            continue
        if len(others) > 8:
            at = np.searchsorted(sets[i], joined)
            at[at == size[i]] = 0
            common = np.bincount(owner[sets[i][at] == joined], minlength=len(sets))[others]
        else:
            common = np.array([len(np.intersect1d(sets[i], sets[o], assume_unique=True)) for o in others])
        for o in others[100 * common >= percent * (size[i] + size[others] - common)]:
            if hub or label[o] != label[i]:
                found.append((docs[i], docs[o]))
                if not hub:
                    label[label == label[o]] = label[i]
    if not found:
        return None
    a, b = np.array(found, np.int64).T
    return pa.table({"a": a, "b": b})


def _n_blocks():
    """Blocks of a group, so that each has about BLOCK_SHINGLES and BLOCK_ROWS at most."""
    return F.greatest(F.ceil(F.sum("bytes") / F.lit(8 * BLOCK_SHINGLES)), F.ceil(F.count(F.lit(1)) / F.lit(BLOCK_ROWS))).cast("int").alias("blocks")


def _compare_with_hub(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) of the candidate pairs (doc_id, hub), where one hub may have any number of documents."""
    sized = pairs.join(sets.select("doc_id", F.length("shingles").alias("bytes")), "doc_id")
    blocks = sized.groupBy("hub").agg(_n_blocks())
    members = pairs.join(blocks, "hub").select("hub", F.pmod(F.xxhash64("doc_id"), "blocks").alias("block"), "doc_id", F.lit(0).alias("side"))
    hubs = blocks.select("hub", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks").cast("long") - 1)).alias("block"), F.col("hub").alias("doc_id"), F.lit(1).alias("side"))
    rows = members.unionByName(hubs).join(sets, "doc_id").withColumn("label", F.col("doc_id"))
    return map_groups(rows, ["hub", "block"], lambda t: _links_among(t, percent, True), "a long, b long")


def _compare_buckets(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between documents of one bucket (band, key) with different labels, all of them compared, in pairs of blocks."""
    sized = members.join(sets.select("doc_id", F.length("shingles").alias("bytes")), "doc_id")
    blocks = sized.groupBy("band", "key").agg(_n_blocks())
    own = F.pmod(F.xxhash64("doc_id"), "blocks").cast("int")
    spread = members.join(blocks, ["band", "key"]).withColumn("side", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = spread.select("band", "key", F.least("side", "other").alias("low"), F.greatest("side", "other").alias("high"), "side", "doc_id", "label").join(sets, "doc_id")
    return map_groups(rows, ["band", "key", "low", "high"], lambda t: _links_among(t, percent, False), "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 5, percent: int = 80, slots: int = SLOTS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, component_id: documents linked when 100 * common >= percent * united shingles; component_id is the least id reachable."""
    texts = keyed(docs, id_col, text_col)
    profile = stage(profiles(texts, shingle_words, slots, rows))
    full = profile.where("n_shingles > 0 and doc_id is not null")
    classes = full.groupBy("fp1", "fp2", "n_shingles").agg(F.min("doc_id").alias("rep"))
    first = stage(full.join(classes, ["fp1", "fp2", "n_shingles"]).select("doc_id", "rep", F.when(F.col("doc_id") == F.col("rep"), F.col("bands")).alias("bands")))
    banded = first.where("doc_id = rep").dropDuplicates(["doc_id"]).select("doc_id", F.posexplode("bands").alias("band", "key"))
    shared = banded.groupBy("band", "key").agg(F.min("doc_id").alias("hub"), F.max("doc_id").alias("last")).where("hub < last").drop("last")
    members = stage(banded.join(shared, ["band", "key"]))
    needed = members.select("doc_id").distinct()
    sets = stage(_shingle_sets(texts.join(needed, "doc_id", "left_semi").dropDuplicates(["doc_id"]), shingle_words))
    links = stage(_compare_with_hub(members.where("doc_id <> hub").select("doc_id", "hub").distinct(), sets, percent))
    label = components(links)
    labelled = members.join(label.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("band", "key", "doc_id", F.coalesce("root", "doc_id").alias("label"))
    mixed = labelled.groupBy("band", "key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("band", "key")
    rest = stage(labelled.join(mixed, ["band", "key"]))
    more = _compare_buckets(rest, sets, percent)
    label = components(links.unionByName(more))
    groups = first.select("doc_id", "rep").join(label.withColumnRenamed("node", "rep"), "rep", "left").select("doc_id", F.coalesce("root", "rep").alias("component_id")).dropDuplicates(["doc_id"])
    return profile.select("doc_id", "n_shingles").join(groups, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 5, percent: int = 80) -> DataFrame:
    """docs, all columns, without those that are near-duplicates of a kept one: each group keeps its least id."""
    gone = near_duplicates(docs, id_col, text_col, shingle_words, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("__gone"))
    return docs.join(gone, docs[id_col] == gone["__gone"], "left_anti")


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(documents(spark, sf_dir), shingle_words=2)
    return out.withColumn("kept", F.col("doc_id") == F.col("component_id"))


OP4_SQL = r"""
WITH RECURSIVE split AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
sets AS (
  SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 2 THEN [w[1]]
    ELSE list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) END) AS s FROM split),
sized AS (SELECT doc_id, s, len(s)::BIGINT AS n FROM sets),
items AS (SELECT doc_id, n, unnest(s) AS x FROM sized),
common AS (
  SELECT a.doc_id AS p, b.doc_id AS q, count(*) AS c, any_value(a.n) AS np, any_value(b.n) AS nq
  FROM items a JOIN items b ON a.x = b.x AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
  GROUP BY ALL),
links AS (SELECT p, q FROM common WHERE 100 * c >= 80 * (np + nq - c) UNION ALL SELECT q, p FROM common WHERE 100 * c >= 80 * (np + nq - c)),
reach(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, l.q FROM reach r JOIN links l ON r.b = l.p)
SELECT d.doc_id, d.n AS n_shingles, m.low AS component_id, m.low = d.doc_id AS kept
FROM sized d JOIN (SELECT a, min(b) AS low FROM reach GROUP BY a) m ON m.a = d.doc_id
"""
