"""Quality classifier: a factorisation machine over hashed words, structure statistics and metadata.

The score is the logistic of w0 + sum w_i x_i + sum over pairs <v_i, v_j> x_i x_j. The pair sum takes
linear time: half of the squared sum of v_i x_i minus the sum of its squares, in each of the k
dimensions. Words are hashed into buckets with their share of the document as value; statistics
of the text's structure and its length follow, then metadata: for each numeric column of METADATA,
its size on a log scale and whether it is missing. Training runs on the driver over a bounded sample of
labelled rows (at most SAMPLE_ROWS, those with the least hashes of their ids, whatever the corpus),
whose features are computed on executors; scoring runs over every document.

Defined cases: null and empty texts have no words and zero statistics and get the score those give;
rows without a label are never trained on; repeated labels of an id count once; without labels every
score is the neutral prior 0.5; of sample rows with equal hashes of their ids either may be taken;
rows that repeat an id with unlike texts are each scored by their own text; a very long text has at
most BUCKETS features; a metadata column that is null, negative, no number or absent counts as missing;
other columns are never read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkernel
from .spark_util import documents, map_batches

#: Metadata columns; labels, language, source and ids must not be among them. Each gives two features.
METADATA = ("n_chars",)
BUCKETS, FACTORS, STATISTICS = 1 << 13, 8, 14 + 2 * len(METADATA)
SAMPLE_ROWS = 6_000
EPOCHS, BATCH, RATE, DECAY, SEED = 12, 128, 0.02, 1e-5, 11


def with_metadata(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text, metadata (an array of METADATA's values, null where missing) of each row of docs."""
    present = {c.lower(): c for c in docs.columns}
    values = [F.expr(f"try_cast(`{present[m]}` AS double)") if m in present else F.lit(None).cast("double") for m in METADATA]
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), F.array(*values).alias("metadata"))


def _metadata(batch: pa.RecordBatch) -> np.ndarray:
    """Two features (rows, 2 * len(METADATA)) for each metadata column: log size and whether it is missing."""
    at = batch.schema.get_field_index("metadata")
    if at < 0:
        return np.tile([0.0, 1.0], (batch.num_rows, len(METADATA)))
    value = batch.column(at).flatten().to_numpy(zero_copy_only=False).astype(float).reshape(batch.num_rows, len(METADATA))
    known = np.isfinite(value) & (value >= 0)
    sized = np.log1p(np.where(known, value, 0.0)) / 12
    return np.stack([sized, (~known).astype(float)], axis=2).reshape(batch.num_rows, 2 * len(METADATA))


def _statistics(raw: np.ndarray, offsets: np.ndarray, start: np.ndarray, end: np.ndarray, hashes: np.ndarray, first: np.ndarray, kinds: np.ndarray) -> np.ndarray:
    """Structure statistics scaled to about 0 to 1; the last ones are of the length alone."""
    size = np.diff(offsets).astype(float)
    words = np.diff(first).astype(float)
    total = np.zeros(len(raw) + 1, np.int64)

    def share(mask: np.ndarray) -> np.ndarray:
        np.cumsum(mask, out=total[1:])
        return (total[offsets[1:]] - total[offsets[:-1]]) / np.maximum(size, 1)

    def word_mean(values: np.ndarray) -> np.ndarray:
        run = np.concatenate([[0.0], np.cumsum(values)])
        return (run[first[1:]] - run[first[:-1]]) / np.maximum(words, 1)

    doc = np.repeat(np.arange(len(words)), np.diff(first))
    same = np.zeros(len(hashes))
    same[1:] = (hashes[1:] == hashes[:-1]) & (doc[1:] == doc[:-1])
    length = (end - start).astype(float)
    classes = byte_classes()[raw] if len(raw) else np.zeros(0, np.uint8)
    columns = [share(classes == k) for k in range(6)]
    columns += [word_mean(same), kinds / np.maximum(words, 1), word_mean(np.minimum(length, 40)) / 10, word_mean(length == 1), word_mean(length > 20)]
    columns += [np.log1p(words) / 10, np.log1p(size) / 12, (words < 50).astype(float)]
    return np.stack(columns, axis=1)


def byte_classes() -> np.ndarray:
    """Class of each byte: 0 lower case, 1 upper case, 2 digit, 3 punctuation, 4 other ASCII sign, 5 beyond ASCII, 6 the rest."""
    table = np.full(256, 6, np.uint8)
    table[97:123], table[65:91], table[48:58], table[128:] = 0, 1, 2, 5
    for c in range(33, 127):
        if table[c] == 6:
            table[c] = 3 if chr(c) in ".,;:!?'\"()-" else 4
    return table


def _features(batch: pa.RecordBatch):
    """For each slice: first row, sparse word values (offsets, bucket, value), dense statistics."""
    raw, off = textkernel.utf8_column(batch.column("text"))
    given = _metadata(batch)
    for a, b in textkernel.slices(off):
        part, o = raw[off[a] : off[b]], off[a : b + 1] - off[a]
        start, end, hashes, first = textkernel.words(part, o, True)
        n = np.diff(first)
        doc = np.repeat(np.arange(b - a), n)
        key = doc * BUCKETS + (hashes % np.uint64(BUCKETS)).astype(np.int64)
        kept, counts = np.unique(key, return_counts=True)
        owner = kept // BUCKETS
        value = np.sqrt(counts / n[owner])
        kinds = np.bincount(owner, minlength=b - a)
        yield a, np.searchsorted(owner, np.arange(b - a + 1)), (kept % BUCKETS).astype(np.int64), value, np.hstack([_statistics(part, o, start, end, hashes, first, kinds), given[a:b]])


def sparse_features(docs: DataFrame) -> DataFrame:
    """Of keyed documents and a label: label, bucket list, value list, statistics list."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        buckets, values, dense = [], [], []
        for _, at, bucket, value, stats in _features(batch):
            for i in range(len(at) - 1):
                buckets.append(bucket[at[i] : at[i + 1]].astype(np.int32))
                values.append(value[at[i] : at[i + 1]].astype(np.float32))
            dense += list(stats.astype(np.float32))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("label"), pa.array(buckets, pa.list_(pa.int32())), pa.array(values, pa.list_(pa.float32())), pa.array(dense, pa.list_(pa.float32()))], names=["doc_id", "label", "bucket", "value", "stats"])

    return map_batches(docs, run, "doc_id long, label int, bucket array<int>, value array<float>, stats array<float>")


class FactorisationMachine:
    """Parameters: bias, linear weights and factors of BUCKETS words followed by STATISTICS columns."""

    def __init__(self, factors: int = FACTORS, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.bias = np.zeros(1)
        self.linear = np.zeros(BUCKETS + STATISTICS)
        self.factor = rng.normal(0, 0.05, (BUCKETS + STATISTICS, factors))

    def logits(self, at: np.ndarray, column: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Logits of sparse rows (each with one entry at least), and their sums of factors."""
        scaled = self.factor[column] * value[:, None]
        summed = np.add.reduceat(scaled, at[:-1])
        squares = np.add.reduceat((scaled * scaled).sum(axis=1), at[:-1])
        return self.bias[0] + np.add.reduceat(self.linear[column] * value, at[:-1]) + 0.5 * ((summed * summed).sum(axis=1) - squares), summed

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, epochs: int = EPOCHS) -> FactorisationMachine:
        """Adam on the logistic loss, classes weighted alike, factors decayed."""
        rng = np.random.default_rng(SEED)
        weight = np.where(labels == 1, 0.5 / max(labels.mean(), 1e-9), 0.5 / max(1 - labels.mean(), 1e-9))
        params = [self.bias, self.linear, self.factor]
        first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
        for _ in range(epochs):
            order = rng.permutation(len(rows))
            for begin in range(0, len(order), BATCH):
                chosen = order[begin : begin + BATCH]
                at = np.cumsum([0, *[len(rows[i][0]) for i in chosen]])
                column = np.concatenate([rows[i][0] for i in chosen])
                value = np.concatenate([rows[i][1] for i in chosen])
                logit, summed = self.logits(at, column, value)
                slope = (1 / (1 + np.exp(-logit)) - labels[chosen]) * weight[chosen] / len(chosen)
                each = np.repeat(slope, np.diff(at)) * value
                grads = [np.array([slope.sum()]), np.bincount(column, each, minlength=len(self.linear)), np.zeros_like(self.factor)]
                change = each[:, None] * (np.repeat(summed, np.diff(at), axis=0) - self.factor[column] * value[:, None])
                for k in range(self.factor.shape[1]):
                    grads[2][:, k] = np.bincount(column, change[:, k], minlength=len(self.linear))
                step += 1
                for p, g, m, v in zip(params, grads, first, second, strict=True):
                    g += DECAY * p
                    m *= 0.9
                    m += 0.1 * g
                    v *= 0.999
                    v += 0.001 * g * g
                    p -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        return self


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", sample_rows: int = SAMPLE_ROWS) -> FactorisationMachine | None:
    """Fitted to the labelled rows of docs (keyed) among the sample_rows labels of least hash; None without labels."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("label")).where("label is not null").groupBy("doc_id").agg(F.max("label").alias("label"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    found = sparse_features(docs.join(F.broadcast(chosen), "doc_id")).dropDuplicates(["doc_id"]).drop("doc_id").collect()
    if not found:
        return None
    rows = [(np.concatenate([np.array(r["bucket"], np.int64), BUCKETS + np.arange(STATISTICS)]), np.concatenate([np.array(r["value"], float), np.array(r["stats"], float)])) for r in found]
    order = sorted(range(len(rows)), key=lambda i: (len(rows[i][0]), rows[i][1].tobytes(), rows[i][0].tobytes()))
    return FactorisationMachine().fit([rows[i] for i in order], np.array([found[i]["label"] for i in order], float))


def score(docs: DataFrame, model: FactorisationMachine | None) -> DataFrame:
    """doc_id, score of keyed documents."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = np.full(batch.num_rows, 0.5)
        if model is not None:
            for a, at, bucket, value, stats in _features(batch):
                n, per = len(stats), np.diff(at) + STATISTICS
                begin = np.concatenate([[0], np.cumsum(per)])
                column, x = np.zeros(begin[-1], np.int64), np.zeros(begin[-1])
                place = np.arange(len(bucket)) + np.repeat(np.arange(n), np.diff(at)) * STATISTICS
                column[place], x[place] = bucket, value
                tail = (begin[1:, None] - STATISTICS + np.arange(STATISTICS)).reshape(-1)
                column[tail], x[tail] = np.tile(BUCKETS + np.arange(STATISTICS), n), stats.reshape(-1)
                logit, _ = model.logits(begin, column, x)
                out[a : a + n] = 1 / (1 + np.exp(-np.clip(logit, -30, 30)))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out)], names=["doc_id", "score"])

    return map_batches(docs, run, "doc_id long, score double")


def held_out(doc_id):
    """Whether a row is kept from training: the CRC of its id as text is a multiple of 5."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = with_metadata(documents(spark, sf_dir))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(~held_out(F.col("doc_id")))
    scored = score(docs, train(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
