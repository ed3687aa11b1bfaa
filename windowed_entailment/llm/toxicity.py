"""Toxicity (operator 8): a convolutional text classifier trained in numpy, thresholds calibrated by language.

A word's vector is the sum of hashed embeddings: the word and its first 3 to 6 characters, letters in lower case.
Filters one, two and three words wide slide over the text; each keeps its largest response (rectified), and a
logistic layer reads the maxima. Training drops whole-word embeddings half of the time, so that beginnings
of words carry what unseen forms need.

After training, one threshold per language is chosen on labelled rows that the network did not see (part of the
training fold), and the score is the logit's distance from it, so 0.5 is the threshold in every language. The
language is guessed from function words of the text; the columns lang and source are never read.

Training reads at most `sample_rows` labelled rows of either class outside the held-out fold, whole texts.

Edge cases: null, empty or wordless texts have no maxima and get the bias alone (not toxic in practice); texts of any
length are scored whole; without labels of both classes every score is the share of label 1 (0 without
labels); repeated rows score alike; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import CodePoints, give_back, held_out, per_text, runs, table
from .quality import labelled, normal, scored

ROWS = 1 << 15
DIM, FILTERS, WIDTHS = 12, 12, (1, 2, 3)
EPOCHS, BATCH, RATE = 8, 32, 0.01
SAMPLE_ROWS = 2000
FLAG_AT = 0.5
PREFIXES = (3, 4, 5, 6)

# Common function words by language.
FUNCTION_WORDS = {
    "en": "the of and to in is that it was for with are this".split(),
    "de": "der die und das den von mit ist des im dem nicht auf ein".split(),
    "fr": "le la les des et une est dans que pour un sur avec".split(),
    "es": "el los las que una por con del se para su al".split(),
}
LANGUAGES = ("", *FUNCTION_WORDS)
_words: dict[str, np.ndarray] = {}


def _function_hashes() -> dict[str, np.ndarray]:
    if not _words:
        for lang, words in FUNCTION_WORDS.items():
            cp = CodePoints(words)
            _words[lang] = np.sort(cp.slices(cp.start, cp.end))
    return _words


def encode(texts: list[str]):
    """(row ids: words x (1 + prefixes), first word of each text, language of each text) of texts in lower case."""
    cp = CodePoints(texts)
    word = cp.slices(cp.start, cp.end)
    letters = cp.end - cp.start
    core = cp.slices(cp.start, _trimmed(cp))
    ids = [core] + [cp.slices(cp.start, cp.start + np.minimum(letters, k), k) for k in PREFIXES]
    lang, best = np.zeros(len(texts), np.int64), np.zeros(len(texts))
    owner = np.searchsorted(cp.text_end, cp.start, "right")
    for i, hashes in enumerate(_function_hashes().values(), 1):
        where = np.minimum(np.searchsorted(hashes, word), len(hashes) - 1)
        n = np.bincount(owner, hashes[where] == word, len(texts))
        lang, best = np.where(n > best, i, lang), np.maximum(n, best)
    return np.stack([(h >> np.uint64(64 - 15)).astype(np.int32) for h in ids], 1), np.append(cp.first_word, len(word)), lang


def _trimmed(cp: CodePoints) -> np.ndarray:
    """Ends of words without a last stop or comma."""
    last = cp.code[cp.end - 1] if len(cp.end) else np.zeros(0, np.uint32)
    stop = np.isin(last, [ord(c) for c in ".,;:!?"]) & (cp.end - cp.start > 1)
    return cp.end - stop


class Network:
    def __init__(self, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.table = rng.normal(0, 0.1, (ROWS, DIM)).astype(np.float32)
        self.filters = [rng.normal(0, 0.3, (w * DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
        self.offsets = [np.zeros(FILTERS, np.float32) for _ in WIDTHS]
        self.out = rng.normal(0, 0.3, FILTERS * len(WIDTHS)).astype(np.float32)
        self.bias = np.zeros(1, np.float32)
        self.shift = np.zeros(len(LANGUAGES))
        self.constant: float | None = None

    def forward(self, ids, first, keep=None):
        x = self.table[ids[:, 1]].copy()
        for j in range(2, ids.shape[1]):
            x += self.table[ids[:, j]]
        x += self.table[ids[:, 0]] if keep is None else self.table[ids[:, 0]] * keep
        n = len(first) - 1
        maxima, best, views = [], [], []
        for f, off, w in zip(self.filters, self.offsets, WIDTHS):
            wide = np.concatenate([x, np.zeros((w - 1, DIM), np.float32)]) if w > 1 else x
            view = np.concatenate([wide[j : j + len(x)] for j in range(w)], 1)
            for j in range(1, w):  # a filter does not look into the next text
                ends = first[1:]
                hit = np.concatenate([ends - d for d in range(1, j + 1)])
                view[hit[(hit >= 0) & (hit < len(x))], j * DIM :] = 0
            r = view @ f + off
            m = np.zeros((n, FILTERS), np.float32)
            some = np.flatnonzero(first[1:] > first[:-1])
            if len(some):
                m[some] = np.maximum(np.maximum.reduceat(r, first[:-1][some]), 0)
            maxima.append(m)
            best.append(r)
            views.append(view)
        h = np.concatenate(maxima, 1)
        return h @ self.out + self.bias[0], h, best, views

    def logits(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        got = [np.zeros(0)], [np.zeros(0, np.int64)]
        for a, b in runs(texts):
            ids, first, lang = encode(texts[a:b])
            got[0].append(self.forward(ids, first)[0])
            got[1].append(lang)
        return np.concatenate(got[0]), np.concatenate(got[1])

    def score(self, texts: list[str | None]) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(texts), self.constant)
        z, lang = self.logits([normal(t).lower() for t in texts])
        return 1 / (1 + np.exp(-np.clip(z - self.shift[lang], -50, 50)))


def train(texts: list[str | None], labels: list[int], seed: int = 5) -> Network:
    y = np.array(labels, np.float32)
    net = Network(seed)
    if not len(y) or y.mean() in (0, 1):
        net.constant = float(y.mean()) if len(y) else 0.0
        return net
    texts = [normal(t).lower() for t in texts]
    rng = np.random.default_rng(seed)
    aside = np.arange(len(y)) % 5 == 0
    learn, check = np.flatnonzero(~aside), np.flatnonzero(aside)
    coded = [encode([texts[i]])[:2] for i in learn]
    params = [net.table, *net.filters, *net.offsets, net.out, net.bias]
    first_moment, second_moment, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    for _ in range(EPOCHS):
        order = rng.permutation(len(learn))
        order = order[np.argsort([len(coded[i][0]) // 400 for i in order], kind="stable")]  # texts of like length together
        batches = [order[k : k + BATCH] for k in range(0, len(order), BATCH)]
        for k in rng.permutation(len(batches)):
            some = batches[k]
            ids = np.concatenate([coded[i][0] for i in some])
            first = np.concatenate([[0], np.cumsum([len(coded[i][0]) for i in some])])
            keep = (rng.random((len(ids), 1)) < 0.5).astype(np.float32)
            z, h, responses, views = net.forward(ids, first, keep)
            dz = ((1 / (1 + np.exp(-z)) - y[learn[some]]) / len(some)).astype(np.float32)
            grads = [h.T @ dz, np.array([dz.sum()], np.float32)]
            dh = dz[:, None] * net.out
            dfs, dos, touched, dx = [], [], [], []
            for j, (f, r, view, w) in enumerate(zip(net.filters, responses, views, WIDTHS)):
                part = dh[:, j * FILTERS : (j + 1) * FILTERS] * (h[:, j * FILTERS : (j + 1) * FILTERS] > 0)
                where = np.zeros((len(some), FILTERS), np.int64)
                for i in range(len(some)):
                    if first[i + 1] > first[i]:
                        where[i] = first[i] + r[first[i] : first[i + 1]].argmax(0)
                df, do = np.zeros_like(f), part.sum(0)
                for c in range(FILTERS):
                    df[:, c] = view[where[:, c]].T @ part[:, c]
                    back = part[:, c, None] * f[None, :, c]
                    for q in range(w):
                        pos = where[:, c] + q
                        ok = pos < first[1:]
                        touched.append(pos[ok])
                        dx.append(back[ok, q * DIM : (q + 1) * DIM])
                dfs.append(df)
                dos.append(do)
            pos, g = np.concatenate(touched), np.concatenate(dx)
            rows = np.concatenate([ids[pos, j] for j in range(ids.shape[1])])
            each = np.concatenate([g * keep[pos], *[g] * (ids.shape[1] - 1)])
            uniq, inverse = np.unique(rows, return_inverse=True)
            dt = np.stack([np.bincount(inverse, each[:, d], len(uniq)) for d in range(DIM)], 1).astype(np.float32)
            step += 1
            for k_, (p, gr) in enumerate(zip(params, [dt, *dfs, *dos, *grads])):
                at = uniq if k_ == 0 else slice(None)
                m, v = first_moment[k_], second_moment[k_]
                m[at] = 0.9 * m[at] + 0.1 * gr
                v[at] = 0.999 * v[at] + 0.001 * gr * gr
                p[at] -= RATE * (m[at] / (1 - 0.9**step)) / (np.sqrt(v[at] / (1 - 0.999**step)) + 1e-8)
    z, lang = net.logits([texts[i] for i in check])
    net.shift[:] = _threshold(z, y[check])
    for i in range(1, len(LANGUAGES)):
        own = lang == i
        if y[check][own].sum() >= 10 and (1 - y[check][own]).sum() >= 10:
            net.shift[i] = _threshold(z[own], y[check][own])
    return net


def _threshold(z: np.ndarray, y: np.ndarray) -> float:
    """The cut with the fewest errors, in the middle of the widest gap that has so few."""
    if not len(z) or y.sum() in (0, len(y)):
        return 0.0
    order = np.argsort(z)
    z, y = z[order], y[order]
    errors = np.concatenate([[0], np.cumsum(y)]) + np.concatenate([np.cumsum((1 - y)[::-1])[::-1], [0]])
    edge = np.concatenate([[z[0] - 1], z, [z[-1] + 1]])
    gaps = np.where(errors == errors.min(), edge[1:] - edge[:-1], -1)
    k = int(gaps.argmax())
    return float((edge[k] + edge[k + 1]) / 2)


def fit(spark: SparkSession, sf_dir: str, sample_rows: int = SAMPLE_ROWS) -> Network:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    some = [r for v in (0, 1) for r in labelled(docs, labels.where(F.col("toxic") == v), "toxic", sample_rows).collect()]
    some = sorted(some, key=lambda r: r[0])
    model = train([r[1] for r in some], [r[2] for r in some])
    del some
    give_back()
    return model


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    sent = spark.sparkContext.broadcast(fit(spark, sf_dir))
    out = per_text(table(spark, sf_dir, "documents").select("doc_id", "text"), lambda texts: [sent.value.score(texts)], "score double")
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= FLAG_AT).cast("int").alias("predicted"))


def keep_harmless(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents below the threshold, columns unchanged; further columns may have any name, nulls and empty texts
    score as the bias alone, repeated rows stay or go together, an empty table stays empty."""
    return scored(docs, fit(spark, sf_dir)).where(F.col("score") < FLAG_AT).select("row.*")
