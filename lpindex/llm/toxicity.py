"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are the distinct hashes of its words, its word pairs and its pairs with one word
between, in ``2**bits`` slots.  FTRL-proximal keeps a learning rate for each coordinate; its L1 term
leaves most weights at exactly zero, so the model is a short list of (slot, weight) of at most
``2**bits`` entries, whatever the corpus, and is broadcast.

``fit`` learns from at most ``max_rows`` labelled rows, the first by a hash of their id; this is
the documented bound on the sample.  Their features are made on the executors; one task then
runs the sequential updates over the bounded sample.  ``score`` reads every whole text, in one map
without a shuffle.

Defined results: null and empty texts have no features and get the score of the bias; null
labels and ids teach nothing; an id with several labels counts as toxic if one of them is; equal
rows get equal results; without labelled rows the model is a bias of -1, so nothing is toxic.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm import bytehash as H
from lpindex.llm.common import map_texts, packed

RESULTS = ("score", "predicted")


def held_out(doc_id: Column) -> Column:
    """True for the fifth of the ids that no label is learnt from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def slots(data: np.ndarray, offsets: np.ndarray, bits: int, skips: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Text numbers and feature slots of every word, pair and skip pair."""
    s, e, owner = H.words(data, offsets)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    h, shift = H.word_hashes(data, s, e), np.uint64(64 - bits)
    own, out = [owner], [H.mix(h) >> shift]
    for gap in range(1, skips + 2):
        if len(h) > gap:
            same = owner[:-gap] == owner[gap:]
            own.append(owner[:-gap][same])
            out.append((H.mix(h[:-gap] * np.uint64(2 * gap + 1) + (h[gap:] ^ np.uint64(gap)))[same]) >> shift)
    return np.concatenate(own), np.concatenate(out).astype(np.int64)


def ftrl(examples: list[np.ndarray], labels: np.ndarray, size: int, epochs: int, alpha: float, beta: float, l1: float, l2: float) -> tuple[np.ndarray, float]:
    """Weights and bias after ``epochs`` passes of FTRL-proximal updates."""
    z, n = np.zeros(size), np.zeros(size)
    bz = bn = 0.0
    weight = lambda z, n: np.where(np.abs(z) <= l1, 0.0, (np.sign(z) * l1 - z) / ((beta + np.sqrt(n)) / alpha + l2))
    for _ in range(epochs):
        for x, y in zip(examples, labels, strict=True):
            zx, nx = z[x], n[x]
            w = weight(zx, nx)
            b = -bz / ((beta + np.sqrt(bn)) / alpha)
            g = 1.0 / (1.0 + np.exp(-np.clip(w.sum() + b, -35, 35))) - y
            step = (np.sqrt(nx + g * g) - np.sqrt(nx)) / alpha
            z[x] = zx + g - step * w
            n[x] = nx + g * g
            bz += g - (np.sqrt(bn + g * g) - np.sqrt(bn)) / alpha * b
            bn += g * g
    return weight(z, n), float(-bz / ((beta + np.sqrt(bn)) / alpha)) if len(labels) else -1.0


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", text: str = "text", key: str = "doc_id", max_rows: int = 12_000, bits: int = 20, epochs: int = 8, alpha: float = 1.0, beta: float = 1.0, l1: float = 4.0, l2: float = 1.0, train_only: Column | None = None) -> pd.DataFrame:
    """The non-zero weights as a frame of (slot, weight); slot -1 is the bias."""
    taught = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull() & (train_only if train_only is not None else ~held_out(F.col(key))))
    taught = taught.groupBy(F.col(key).alias("__k")).agg(F.max(F.col(label).cast("int")).alias("__y"))
    sample = taught.orderBy(F.xxhash64("__k"), "__k").limit(max_rows)  # at most max_rows rows of two numbers: broadcast
    chosen = docs.select(F.col(key).alias("__k"), F.col(text).alias("__x")).join(F.broadcast(sample), "__k")

    def work(data, offsets):
        own, slot = slots(data, offsets, bits)
        pairs = np.unique(own << bits | slot)
        cut = np.searchsorted(pairs >> bits, np.arange(len(offsets)))
        return {"x": pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array((pairs & ((1 << bits) - 1)).astype(np.int32)))}

    # Repeated rows of one id teach once.
    features = map_texts(chosen, "__x", [T.StructField("x", T.ArrayType(T.IntegerType()))], work, ["__k", "__y"]).dropDuplicates(["__k"])

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(k, y, x) for b in batches for k, y, x in zip(b["__k"].to_pylist(), b["__y"].to_pylist(), (v.values.to_numpy() for v in b["x"]), strict=True)]
        held.sort(key=lambda r: int(H.mix(np.array([r[0] & (1 << 63) - 1], np.uint64))[0]) if isinstance(r[0], int) else str(r[0]))
        w, b = ftrl([x for _, _, x in held], np.array([y for _, y, _ in held], float), 1 << bits, epochs, alpha, beta, l1, l2)
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1), pa.int32()), pa.array(np.append(w[at], b))], names=["slot", "weight"])

    return features.repartition(1).mapInArrow(train, "slot int, weight double").toPandas()


def score(docs: DataFrame, model: pd.DataFrame, text: str = "text", bits: int = 20, keep: list[str] | None = None) -> DataFrame:
    """``docs`` with score (0 to 1) and predicted (1 from 0.5 on)."""
    slot, weight = model["slot"].to_numpy(), model["weight"].to_numpy()
    bias = float(weight[slot < 0][0]) if (slot < 0).any() else -1.0
    shipped = docs.sparkSession.sparkContext.broadcast((slot[slot >= 0], weight[slot >= 0]))
    dense: dict[int, np.ndarray] = {}

    def work(data, offsets):
        if 0 not in dense:
            dense[0] = np.zeros(1 << bits)
            dense[0][shipped.value[0]] = shipped.value[1]
        own, at = slots(data, offsets, bits)
        some = np.flatnonzero(dense[0][at])
        pairs = np.unique(own[some] << bits | at[some])
        total = np.bincount(pairs >> bits, dense[0][pairs & ((1 << bits) - 1)], minlength=len(offsets) - 1) if len(pairs) else np.zeros(len(offsets) - 1)
        p = 1.0 / (1.0 + np.exp(-np.clip(total + bias, -35, 35)))
        return {"score": p, "predicted": (p >= 0.5).astype(np.int32)}

    columns = [c for c in (docs.columns if keep is None else keep) if c.lower() not in RESULTS]
    return map_texts(docs, text, [T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())], work, columns)


def drop_documents(docs: DataFrame, model: pd.DataFrame, text: str = "text", **options) -> DataFrame:
    """The documents that aren't called toxic, with all their own columns, whatever these are called."""
    return score(packed(docs, text), model, text="__text", keep=["__row"], **options).where("predicted = 0").select("__row.*")
