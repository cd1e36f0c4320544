"""Vectors from raw data: layers of a classifier, adversarial and auto-encoding nets, word vectors.

Nets are trained on bounded samples; applying them is one pass over all rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.ml import Pipeline
from pyspark.ml.classification import MultilayerPerceptronClassifier
from pyspark.ml.feature import PCA, HashingTF, Word2Vec
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.operators.search import matrix

TRAIN_ROWS = 20_000


def hashed_text(df: DataFrame, id_col: str, text_col: str, dim: int = 64) -> DataFrame:
    """obj_id, vec: unit vectors of hashed word counts."""
    words = F.filter(F.split(F.lower(F.coalesce(text_col, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    counted = HashingTF(inputCol="words", outputCol="tf", numFeatures=dim).transform(df.select(F.col(id_col).alias("obj_id"), words.alias("words")))
    v = vector_to_array("tf")
    norm = F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x))
    return counted.select("obj_id", F.transform(v, lambda x: x / F.greatest(norm, F.lit(1e-12))).alias("vec"))


def layer_features(rows: DataFrame, labelled: DataFrame, hidden: tuple[int, ...] = (16, 8), layers: tuple[int, ...] = (1, 2), seed: int = 1) -> DataFrame:
    """obj_id, vec: the states of several layers of a trained classifier, joined into one vector.

    ``labelled``: obj_id, vec, label (double, classes from 0). ``layers=(-1,)`` is the one-layer baseline.
    """
    from pyspark.ml.functions import array_to_vector

    train = labelled.orderBy(F.xxhash64("obj_id"), "obj_id").limit(TRAIN_ROWS).select(array_to_vector(F.col("vec").cast("array<double>")).alias("features"), "label")
    dim, top = labelled.agg(F.max(F.size("vec")), F.max("label")).first()
    sizes = [dim, *hidden, max(2, int(top) + 1)]
    model = MultilayerPerceptronClassifier(layers=sizes, maxIter=40, seed=seed).fit(train)
    flat, at, weights = np.array(model.weights.toArray()), 0, []
    for a, b in zip(sizes, sizes[1:]):
        weights.append((flat[at : at + a * b].reshape(b, a, order="F"), flat[at + a * b : at + a * b + b]))
        at += a * b + b
    shared = rows.sparkSession.sparkContext.broadcast(weights)
    wanted = [x % len(hidden) if x < 0 else x - 1 for x in layers]

    def states(x):
        out = []
        for w, b in shared.value[:-1]:
            x = 1 / (1 + np.exp(-(x @ w.T + b)))
            out.append(x)
        return np.concatenate([out[i] for i in wanted], axis=1)

    return _apply(rows, states)


def _apply(rows: DataFrame, f) -> DataFrame:
    def run(batches):
        for batch in batches:
            y = f(matrix(batch.column(1))) if batch.num_rows else np.empty((0, 1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(y.tolist(), pa.list_(pa.float64()))], ["obj_id", "vec"])

    return rows.select("obj_id", F.col("vec").cast("array<double>")).mapInArrow(run, "obj_id long, vec array<double>")


def _sample(rows: DataFrame, *cols: str) -> list:
    return rows.orderBy(F.xxhash64("obj_id"), "obj_id").limit(TRAIN_ROWS).select(*cols).collect()


def adversarial_features(rows: DataFrame, labelled: DataFrame | None, dim: int, epochs: int = 60, seed: int = 2) -> DataFrame:
    """obj_id, vec: the hidden state of a discriminator that tells made-up rows from real ones and, where labels are given, classes apart."""
    rng = np.random.default_rng(seed)
    real = np.array([r[0] for r in _sample(rows, "vec")], float)
    if labelled is not None:
        got = _sample(labelled, "vec", "label")
        x_lab, y_lab = np.array([r[0] for r in got], float), np.array([int(r[1]) for r in got])
    else:
        x_lab, y_lab = np.empty((0, real.shape[1])), np.empty(0, int)
    classes = max(1, int(y_lab.max()) + 1 if len(y_lab) else 1)
    d, noise = real.shape[1], 8
    g, w1, w2 = rng.normal(0, 0.3, (noise, d)), rng.normal(0, 0.3, (d, dim)), rng.normal(0, 0.3, (dim, classes + 1))

    def soft(z):
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)

    for _ in range(epochs):
        z = rng.normal(size=(len(real), noise))
        fake = np.tanh(z @ g)
        x = np.concatenate([real, fake, x_lab])
        h = np.tanh(x @ w1)
        p = soft(h @ w2)
        t = np.zeros_like(p)
        n, m = len(real), len(fake)
        known = p[:n, :classes] / p[:n, :classes].sum(1, keepdims=True)
        t[:n, :classes] = known  # real, class unknown
        t[n : n + m, classes] = 1
        t[np.arange(n + m, len(x)), y_lab] = 1
        e = (p - t) / len(x)
        back = (e @ w2.T) * (1 - h * h)
        w2 -= 2.0 * h.T @ e
        w1 -= 2.0 * x.T @ back
        h = np.tanh(fake @ w1)
        p = soft(h @ w2)
        t = np.zeros_like(p)
        t[:, :classes] = p[:, :classes] / p[:, :classes].sum(1, keepdims=True)
        back = (((p - t) / m @ w2.T) * (1 - h * h)) @ w1.T * (1 - fake * fake)
        g -= 2.0 * z.T @ back
    shared = rows.sparkSession.sparkContext.broadcast(w1)
    return _apply(rows, lambda x: np.tanh(x @ shared.value))


def train_autoencoder(rows: DataFrame, dim: int, hidden: int = 32, epochs: int = 400, rate: float = 0.01, seed: int = 3) -> tuple[list[np.ndarray], list[float]]:
    """(weights, mean squared error after each epoch) of an auto-encoder with a tanh layer on either side of the code.

    Full-batch Adam on a bounded sample (``TRAIN_ROWS`` rows by a hash of the id).
    """
    x = np.array([r[0] for r in _sample(rows.where("vec is not null"), "vec")], float)
    rng, d = np.random.default_rng(seed), x.shape[1]
    shapes = [(d, hidden), (1, hidden), (hidden, dim), (1, dim), (dim, hidden), (1, hidden), (hidden, d), (1, d)]
    w = [rng.normal(0, 1 / np.sqrt(a), (a, b)) if a > 1 else np.zeros((a, b)) for a, b in shapes]
    m, v, losses = [np.zeros_like(p) for p in w], [np.zeros_like(p) for p in w], []
    for t in range(1, epochs + 1):
        h1 = np.tanh(x @ w[0] + w[1])
        code = h1 @ w[2] + w[3]
        h2 = np.tanh(code @ w[4] + w[5])
        e = h2 @ w[6] + w[7] - x
        losses.append(float((e * e).mean()))
        g = 2 * e / e.size
        g2 = (g @ w[6].T) * (1 - h2 * h2)
        gc = g2 @ w[4].T
        g1 = (gc @ w[2].T) * (1 - h1 * h1)
        grads = [x.T @ g1, g1.sum(0)[None], h1.T @ gc, gc.sum(0)[None], code.T @ g2, g2.sum(0)[None], h2.T @ g, g.sum(0)[None]]
        for i, q in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * q
            v[i] = 0.999 * v[i] + 0.001 * q * q
            w[i] = w[i] - rate * (m[i] / (1 - 0.9**t)) / (np.sqrt(v[i] / (1 - 0.999**t)) + 1e-8)
    return w, losses


def autoencoder_features(rows: DataFrame, dim: int, **how) -> DataFrame:
    """obj_id, vec: the code of a trained auto-encoder."""
    return encoder(train_autoencoder(rows, dim, **how)[0])(rows)


def encoder(weights: list[np.ndarray]):
    """A trained extractor as a function on tables; collections and queries go through the same one."""

    def extract(rows: DataFrame) -> DataFrame:
        shared = rows.sparkSession.sparkContext.broadcast(weights[:4])
        return _apply(rows, lambda x: np.tanh(x @ shared.value[0] + shared.value[1]) @ shared.value[2] + shared.value[3])

    return extract


def principal_features(rows: DataFrame, dim: int) -> DataFrame:
    """obj_id, vec: the linear auto-encoder's code, that is the leading principal components."""
    from pyspark.ml.functions import array_to_vector

    f = rows.select("obj_id", array_to_vector(F.col("vec").cast("array<double>")).alias("features"))
    return PCA(k=dim, inputCol="features", outputCol="code").fit(f).transform(f).select("obj_id", vector_to_array("code").alias("vec"))


def tune(rows: DataFrame, dim: int, widths: tuple[int, ...] = (16, 32), rates: tuple[float, ...] = (0.003, 0.01), epochs: int = 150) -> dict:
    """The auto-encoder of the dimension that the user gives, with the width and rate of the smallest error; all tries are reported."""
    tries = []
    for hidden in widths:
        for rate in rates:
            weights, losses = train_autoencoder(rows, dim, hidden, epochs, rate)
            tries.append({"hidden": hidden, "rate": rate, "error": losses[-1], "weights": weights})
    best = min(tries, key=lambda t: t["error"])
    return {**best, "tries": [{k: t[k] for k in ("hidden", "rate", "error")} for t in tries]}


def word_vectors(df: DataFrame, id_col: str, text_col: str, dim: int = 32, seed: int = 4) -> DataFrame:
    """obj_id, vec: mean of the document's word vectors, learned on a bounded sample of documents."""
    words = df.select(F.col(id_col).alias("obj_id"), F.split(F.lower(F.coalesce(text_col, F.lit(""))), r"[^\p{L}\p{N}]+").alias("words"))
    train = words.orderBy(F.xxhash64("obj_id"), "obj_id").limit(TRAIN_ROWS)
    model = Pipeline(stages=[Word2Vec(vectorSize=dim, minCount=3, maxIter=1, seed=seed, inputCol="words", outputCol="v")]).fit(train)
    return model.transform(words).select("obj_id", vector_to_array("v").alias("vec"))
