"""Quality classifier (operator 2): supervised subword embeddings, averaged per document, with a softmax output.

Features of a text: every word, every run of 3 to 5 characters of a word with its edges, every pair of neighbouring
words, and a mark for a word that repeats the one before. Each is hashed to one of 2**16 rows of an embedding
table; a document is the mean of its rows; a linear layer and softmax give the two class probabilities. Rows and
layer are trained by stochastic gradient descent (Adagrad steps, small batches) in numpy.

Training reads a bounded sample of the labelled rows outside the held-out fold (`sample_rows`, those of least
hash; SAMPLE_CHARS bounds their characters), whole texts. Because the output layer is linear in the mean, the table collapses to one number per row after
training: 256 kB that goes to the executors, and scoring is one gather per feature.

Edge cases: a null or empty text, or one without words, has no features and gets the score of the bias alone; very
long texts are read in slices, each feature counted once; repeated rows score alike; without labels of both classes
every score is the share of label 1 (0.5 if there are none); further columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import MIX, CodePoints, give_back, held_out, per_text, row, runs, table

ROWS = 1 << 16
DIM, EPOCHS, BATCH, RATE = 8, 5, 32, 0.5
SAMPLE_ROWS, SAMPLE_CHARS = 2000, 16_000_000
KEEP_AT = 0.3
REPEAT = np.uint64(0x5851F42D4C957F2D)


def features(texts: list[str]):
    """Yields (first text, last text, row ids, text of each id) for slices of the list."""
    for a, b in runs(texts):
        cp = CodePoints(texts[a:b])
        start, end = cp.start, cp.end
        if not len(start):
            continue
        ids, at = [], []

        def put(h, position):
            ids.append((h >> np.uint64(64 - 16)).astype(np.int32))
            at.append(position.astype(np.int32))

        word = cp.slices(start, end)
        put(word, start)
        owner = np.searchsorted(cp.text_end, start, "right")
        after = owner[1:] == owner[:-1]
        again = word[1:] == word[:-1]
        pair = word[:-1] * np.uint64(3) + word[1:] * MIX
        pair[again] = REPEAT
        put(pair[after], start[1:][after])
        # runs of characters: one edge on either side counts as a character of its word
        low, high = np.maximum(start - 1, 0), np.minimum(end + 1, len(cp.code))
        size = high - low
        inner = np.repeat(low, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        until = np.repeat(high, size)
        for k in (3, 4, 5):
            s = inner[inner + k <= until]
            put(cp.slices(s, s + k, k), s)
        at = np.concatenate(at)
        yield a, b, np.concatenate(ids), np.searchsorted(cp.text_end, at, "right")


def normal(text: str | None) -> str:
    """Every kind of white space becomes one blank, so that word edges look alike."""
    return " ".join((text or "").split())


class Model:
    def __init__(self, weight: np.ndarray, bias: float):
        self.weight, self.bias = weight, bias

    def score(self, texts: list[str | None]) -> np.ndarray:
        texts = [normal(t) for t in texts]
        total, n = np.zeros(len(texts)), np.zeros(len(texts))
        for a, b, ids, at in features(texts):
            total[a:b] += np.bincount(at, self.weight[ids], b - a)
            n[a:b] += np.bincount(at, minlength=b - a)
        return 1 / (1 + np.exp(-(total / np.maximum(n, 1) + self.bias)))


def train(texts: list[str | None], labels: list[int], seed: int = 7) -> Model:
    y = np.array(labels, np.int64)
    share = y.mean() if len(y) else 0.5
    if not len(y) or share in (0, 1):
        share = min(max(share, 1e-3), 1 - 1e-3)
        return Model(np.zeros(ROWS, np.float32), float(np.log(share / (1 - share))))
    texts = [normal(t) for t in texts]
    docs: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.float32))] * len(texts)
    for a, b, ids, at in features(texts):
        key, n = np.unique(at.astype(np.int64) * ROWS + ids, return_counts=True)
        owner = key // ROWS
        cuts = np.searchsorted(owner, np.arange(b - a + 1))
        for i in range(b - a):
            s = slice(cuts[i], cuts[i + 1])
            docs[a + i] = ((key[s] % ROWS).astype(np.int32), n[s].astype(np.float32) / max(1, n[s].sum()))
    rng = np.random.default_rng(seed)
    table_, layer, bias = rng.normal(0, 0.1, (ROWS, DIM)).astype(np.float32), rng.normal(0, 0.3, (DIM, 2)).astype(np.float32), np.zeros(2, np.float32)
    bias[1] = np.log(share / (1 - share))
    seen, seen_layer, seen_bias = np.full(ROWS, 1e-6, np.float32), np.full_like(layer, 1e-6), np.full_like(bias, 1e-6)
    for _ in range(EPOCHS):
        order = rng.permutation(len(docs))
        for at in range(0, len(order), BATCH):
            some = order[at : at + BATCH]
            ids = np.concatenate([docs[i][0] for i in some])
            w = np.concatenate([docs[i][1] for i in some])
            of = np.repeat(np.arange(len(some)), [len(docs[i][0]) for i in some])
            mean = np.stack([np.bincount(of, table_[ids, d] * w, len(some)) for d in range(DIM)], 1)
            logits = mean @ layer + bias
            p = np.exp(logits - logits.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            p[np.arange(len(some)), y[some]] -= 1
            p /= len(some)
            back = p @ layer.T
            rows = np.flatnonzero(np.bincount(ids, minlength=ROWS))
            g = np.stack([np.bincount(ids, back[of, d] * w, ROWS)[rows] for d in range(DIM)], 1).astype(np.float32)
            seen[rows] += (g * g).mean(1)
            table_[rows] -= RATE * g / np.sqrt(seen[rows])[:, None]
            for value, grad, square in ((layer, mean.T @ p, seen_layer), (bias, p.sum(0), seen_bias)):
                square += grad * grad
                value -= (0.1 * grad / np.sqrt(square)).astype(np.float32)
    return Model((table_ @ (layer[:, 1] - layer[:, 0])).astype(np.float32), float(bias[1] - bias[0]))


def labelled(docs: DataFrame, labels: DataFrame, label: str, rows: int, chars: int = SAMPLE_CHARS) -> DataFrame:
    """(doc_id, text, y): at most `rows` labelled documents outside the held-out fold, those of least id hash, and of them
    as many as have `chars` characters in all (the first one whatever its length). One row per id: of rows that share an
    id, the text of least hash; of labels that differ, the larger."""
    marks = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    few = marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    text = F.coalesce(F.col("text"), F.lit(""))
    found = docs.select("doc_id", text.alias("text")).join(F.broadcast(few), "doc_id")
    one = found.groupBy("doc_id", "y").agg(F.min_by("text", F.xxhash64("text")).alias("text"))
    before = Window.orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, -1)  # at most `rows` rows
    return one.withColumn("_c", F.coalesce(F.sum(F.length("text")).over(before), F.lit(0))).where((F.col("_c") + F.length("text") <= chars) | (F.col("_c") == 0)).select("doc_id", "text", "y")


def fit(spark: SparkSession, sf_dir: str, sample_rows: int = SAMPLE_ROWS) -> Model:
    some = labelled(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), "quality", sample_rows).collect()
    some = sorted(some, key=lambda r: r[0])
    model = train([r[1] for r in some], [r[2] for r in some])
    del some
    give_back()
    return model


def scored(docs: DataFrame, model) -> DataFrame:
    """`row STRUCT` (all columns of docs, whatever their names) and `score DOUBLE`, by the column text; the model
    travels as one broadcast of fixed size."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    return per_text(docs.select(row(docs).alias("row"), F.col("text").alias("t")), lambda texts: [sent.value.score(texts)], "score double", "t")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    sent = spark.sparkContext.broadcast(fit(spark, sf_dir))
    out = per_text(docs, lambda texts: [sent.value.score(texts)], "score double")
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= KEEP_AT).cast("int").alias("predicted"))


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents whose score reaches the threshold, columns unchanged; further columns may have any name, nulls
    and empty texts score as the bias alone, repeated rows stay or go together, an empty table stays empty."""
    return scored(docs, fit(spark, sf_dir)).where(F.col("score") >= KEEP_AT).select("row.*")
