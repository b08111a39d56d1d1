"""Quality classifier: random-indexing word vectors, pooled per document, under a two-layer network.

Training uses a bounded sample of labelled documents: those with the least hash of their id, as many as ``SAMPLE_ROWS``
and, in whole texts, ``SAMPLE_BYTES`` allow.
Every word of the sample, and every word shape (letters, capitals, digits, other bytes; runs folded), gets a
sparse random index vector; its word vector adds up the index vectors of the words around it, over all whole texts
of the sample. A document is the mean of its words' vectors, the mean of its shapes' vectors and a few lengths.
A two-layer network is trained on those with numpy; the temperature of its logits is set on rows that training
did not see, so that scores are probabilities. Scoring is one pass over all whole texts, without a shuffle.

Null and empty texts are scored too, as documents without words. Labels other than 0 and 1 and null labels are not
learnt from; with no labels, or of one kind only, the score is the base rate (0.5 without any). Repeated rows are scored alike.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_map, give_back, load, utf8_rows

#: Labelled rows and bytes that training looks at, words of theirs that get vectors (the commonest), dimensions, and the least score of a 1.
SAMPLE_ROWS, SAMPLE_BYTES, VOCABULARY, DIMENSIONS, THRESHOLD = 6000, 48 << 20, 40_000, 48, 0.3
NONZERO, WINDOW, HIDDEN, EPOCHS, SEED = 8, 2, 32, 60, 7
_SHAPE = bytes(65 if 65 <= c <= 90 else 97 if 97 <= c <= 122 or c >= 128 else 48 if 48 <= c <= 57 else c for c in range(256))


def fold_shape(raw: bytes) -> bytes:
    """A shape with every run of one class folded."""
    return bytes(c for i, c in enumerate(raw) if not i or c != raw[i - 1])


class Vocabulary:
    """Rows of words and shapes; row 0 is for unknown ones."""

    def __init__(self, texts: list[bytes]):
        words: dict[bytes, int] = {}
        shapes: dict[bytes, int] = {}
        for t in texts:
            for w in t.split():
                words[w] = words.get(w, 0) + 1
            for s in map(fold_shape, t.translate(_SHAPE).split()):
                shapes[s] = shapes.get(s, 0) + 1
        top = lambda d, n: {w: i + 1 for i, (w, _) in enumerate(sorted(d.items(), key=lambda x: (-x[1], x[0]))[:n])}
        self.words, self.shapes = top(words, VOCABULARY), top(shapes, 2000)
        self.raw: dict[bytes, int] = {}

    def rows(self, text: bytes) -> tuple[np.ndarray, np.ndarray]:
        words, raw = text.split(), text.translate(_SHAPE).split()
        known, get = self.words.get, self.raw
        out = []
        for s in raw:
            i = get.get(s)
            if i is None:
                if len(get) > 200_000:
                    get.clear()
                i = get[s] = self.shapes.get(fold_shape(s), 0)
            out.append(i)
        return np.fromiter((known(w, 0) for w in words), np.int64, len(words)), np.array(out, np.int64)


def index_vectors(names: list[bytes], salt: int) -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of each name's sparse random vector."""
    h = np.array([[xxhash.xxh64_intdigest(n, salt * 1000 + k) for k in range(NONZERO)] for n in names], np.uint64).reshape(-1, NONZERO)
    return (h % np.uint64(DIMENSIONS)).astype(np.int64), np.where(h >> np.uint64(63), 1.0, -1.0)


def word_vectors(sequences: list[np.ndarray], names: dict[bytes, int], salt: int) -> np.ndarray:
    """Context sums of index vectors, of length one each; row 0 is zero."""
    n = len(names) + 1
    place, sign = index_vectors([b"", *names], salt)
    sums = np.zeros(n * DIMENSIONS)
    for at in range(0, len(sequences), 400):
        codes = []
        for s in sequences[at : at + 400]:
            s = s.astype(np.int64)
            for d in range(1, WINDOW + 1):
                if len(s) > d:
                    codes += [s[:-d] * n + s[d:], s[d:] * n + s[:-d]]
            codes.append(s * n + s)
        code, count = np.unique(np.concatenate(codes), return_counts=True)
        centre, other = code // n, code % n
        ok = (centre > 0) & (other > 0)
        centre, other, count = centre[ok], other[ok], count[ok]
        for k in range(NONZERO):
            sums += np.bincount(centre * DIMENSIONS + place[other, k], weights=sign[other, k] * count, minlength=len(sums))
    out = sums.reshape(n, DIMENSIONS)
    return (out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)).astype(np.float32)


class Model:
    """Vectors, network and temperature; ``base`` is the score where nothing could be learnt."""

    def __init__(self, vocabulary: Vocabulary, base: float):
        self.vocabulary, self.base, self.net = vocabulary, base, None

    def features(self, text: bytes) -> np.ndarray:
        w, s = self.vocabulary.rows(text)
        n = max(1, len(w))
        pooled = [self.word[w].mean(0), self.shape[s].mean(0)] if len(w) else [np.zeros(DIMENSIONS), np.zeros(DIMENSIONS)]
        extra = [math.log1p(len(w)), math.log1p(len(text)), np.count_nonzero(w == 0) / n, len(np.unique(w)) / n, len(text) / n / 10]
        return np.concatenate([*pooled, extra])

    def scores(self, texts: list[bytes]) -> np.ndarray:
        if self.net is None:
            return np.full(len(texts), self.base)
        x = (np.stack([self.features(t) for t in texts]) - self.mean) / self.deviation
        return 1 / (1 + np.exp(-np.clip(self._logits(x) / self.temperature, -40, 40)))

    def _logits(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.net
        return np.tanh(x @ w1 + b1) @ w2 + b2[0]


def train(rows: list[tuple[bytes, int]]) -> Model:
    """Fits word vectors, network and temperature; the last fifth of the rows sets the temperature."""
    vocabulary = Vocabulary([t for t, _ in rows])
    y = np.array([q for _, q in rows], float)
    model = Model(vocabulary, float(y.mean()) if len(y) else 0.5)
    if len(y) < 20 or y.min() == y.max():
        return model
    # All the sample's rows of words are held at once, on the driver: in as few bytes as they fit.
    small = np.min_scalar_type(max(len(vocabulary.words), len(vocabulary.shapes)))
    pairs = [[r.astype(small) for r in vocabulary.rows(t)] for t, _ in rows]
    model.word, model.shape = word_vectors([p[0] for p in pairs], vocabulary.words, 1), word_vectors([p[1] for p in pairs], vocabulary.shapes, 2)
    pairs = None
    x = np.stack([model.features(t) for t, _ in rows])
    model.mean, model.deviation = x.mean(0), x.std(0) + 1e-6
    x = (x - model.mean) / model.deviation
    cut = len(y) - len(y) // 5
    rng = np.random.default_rng(SEED)
    net = [rng.normal(0, 1 / math.sqrt(x.shape[1]), (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, 1 / math.sqrt(HIDDEN), HIDDEN), np.zeros(1)]
    m, v, step = [np.zeros_like(p) for p in net], [np.zeros_like(p) for p in net], 0
    for _ in range(EPOCHS):
        order = rng.permutation(cut)
        for at in range(0, cut, 128):
            b = order[at : at + 128]
            h = np.tanh(x[b] @ net[0] + net[1])
            d = (1 / (1 + np.exp(-np.clip(h @ net[2] + net[3][0], -40, 40))) - y[b]) / len(b)
            dh = np.outer(d, net[2]) * (1 - h * h)
            step += 1
            for i, g in enumerate((x[b].T @ dh + 1e-4 * net[0], dh.sum(0), h.T @ d + 1e-4 * net[2], d.sum(keepdims=True))):
                m[i] = 0.9 * m[i] + 0.1 * g
                v[i] = 0.999 * v[i] + 0.001 * g * g
                net[i] = net[i] - 0.003 * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    model.net = net
    held, truth = model._logits(x[cut:]), y[cut:]
    loss = lambda t: np.logaddexp(0, np.where(truth == 1, -held, held) / t).mean()
    model.temperature = min(np.geomspace(0.25, 8, 60).tolist(), key=loss)
    return model


def is_held_out(key: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(key).cast("string")) % 5 == 0, F.lit(False))


def fit(documents: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", sample: int = SAMPLE_ROWS) -> Model:
    """Trains on labelled documents outside the held-out fold; sample: the bound on rows."""
    usable = labels.filter(F.col(key).isNotNull() & F.col(label).isin(0, 1) & ~is_held_out(key)).groupBy(key).agg(F.max(label).alias("_y"))
    chosen = usable.orderBy(F.xxhash64(key), key).limit(sample)
    body = F.coalesce(F.col(text), F.lit(""))
    sizes = documents.select(key, F.octet_length(body).alias("n")).join(F.broadcast(chosen), key).groupBy(key).agg(F.sum("n").alias("n")).select(key, F.xxhash64(key).alias("o"), "n").orderBy("o", key).collect()
    wanted, held = [], 0
    for r in sizes:
        held += r.n
        if wanted and held > SAMPLE_BYTES:
            break
        wanted.append((r[key],))
    chosen = chosen.join(F.broadcast(documents.sparkSession.createDataFrame(wanted, documents.select(key).schema)), key, "left_semi")
    rows = documents.select(key, text).join(F.broadcast(chosen), key).select(F.xxhash64(key).alias("o"), body.alias("t"), "_y")
    got = sorted(((r.o, r.t.encode(), r._y) for r in rows.toLocalIterator(prefetchPartitions=True)), key=lambda r: r[:2])[:sample]
    model = train([(t, y) for _, t, y in got])
    got = None
    give_back()
    return model


def score(documents: DataFrame, model: Model, text: str = "text", out: str = "score") -> DataFrame:
    """Adds each document's score; a column of that name is replaced."""
    shared = documents.sparkSession.sparkContext.broadcast(model)
    kept = [c for c in documents.columns if c != out]

    def run(batch):
        texts = utf8_rows(batch.column(text))
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(shared.value.scores(texts), pa.float64())], names=[*kept, out])

    return arrow_map(documents.select(*kept), run, documents.select(*kept).schema.add(out, "double"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents scored by a model that has not seen the held-out fold."""
    documents = load(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score(documents, fit(documents, load(spark, sf_dir, "labels")))
    return scored.select("doc_id", is_held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
