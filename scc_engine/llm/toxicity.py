"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features are present or not; per-coordinate rates and an L1 penalty leave few weights that aren't zero, which are
broadcast. Training reads a sample of labelled rows of bounded size, in the order of a hash of doc_id."""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.llm.common import kept, stage

TOKEN = re.compile(r"[^\W_]+")
BITS = 20
#: Labelled rows that training reads at most.
SAMPLE = 8000
#: Bytes of their features that go to the driver at most, 4 for each different one of a text.
FEATURE_BYTES = 128 << 20
THRESHOLD = 0.7


@dataclass(frozen=True)
class Rates:
    """The optimiser's parameters: rate and its offset, penalties, and how often the sample is gone through."""

    alpha: float = 1.5
    beta: float = 1.0
    l1: float = 5.0
    l2: float = 0.0
    epochs: int = 10


def features(text: str, bits: int = BITS) -> np.ndarray:
    """Hashes of the words, of pairs of neighbours and of pairs with one word between, repeats included."""
    words = TOKEN.findall(text.lower())
    known: dict[str, int] = kept("toxicity", dict)
    got = list(map(known.get, words))
    if None in got:
        for i, h in enumerate(got):
            if h is None:
                w = words[i]
                got[i] = h = zlib.crc32(w.encode("utf-8", "surrogatepass")) * 0x9E3779B1 & 0xFFFFFFFF
                if len(known) < 300_000 and len(w) < 40:
                    known[w] = h
    one = np.array(got, dtype=np.uint64)
    mixed = one * np.uint64(0x9E3779B97F4A7C15)
    two = (mixed[:-1] ^ (mixed[:-1] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + mixed[1:]
    skip = (mixed[:-2] ^ (mixed[:-2] >> np.uint64(31))) * np.uint64(0x94D049BB133111EB) + mixed[2:]
    return (np.concatenate([mixed, two, skip]) >> np.uint64(64 - bits)).astype(np.uint32)


def ftrl(examples: list[np.ndarray], labels: np.ndarray, rates: Rates = Rates(), bits: int = BITS) -> tuple[np.ndarray, np.ndarray, float]:
    """Feature indices with a weight, those weights, and the bias, learnt one example at a time."""
    z, n = np.zeros(2**bits + 1), np.zeros(2**bits + 1)
    bias = 2**bits

    def weights(at: np.ndarray) -> np.ndarray:
        zs = z[at]
        out = -(zs - np.sign(zs) * rates.l1) / ((rates.beta + np.sqrt(n[at])) / rates.alpha + rates.l2)
        out[np.abs(zs) <= rates.l1] = 0.0
        return out

    for _ in range(rates.epochs):
        for at, label in zip(examples, labels, strict=True):
            at = np.append(at, bias)
            w = weights(at)
            g = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - label
            step = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / rates.alpha
            z[at] += g - step * w
            n[at] += g * g
    w = weights(np.arange(2**bits + 1))
    at = np.flatnonzero(w[:-1])
    return at.astype(np.uint32), w[at].astype(np.float32), float(w[-1])


def cutoff(totals: np.ndarray, labels: np.ndarray) -> float:
    """The sum of weights that divides the labels with fewest errors; the middle of the widest gap among equals."""
    order = np.argsort(totals, kind="stable")
    t, y = totals[order], labels[order]
    errors = np.concatenate([[0], np.cumsum(y)]) + np.concatenate([[0], np.cumsum(1 - y)])[-1] - np.concatenate([[0], np.cumsum(1 - y)])
    edges = np.concatenate([[t[0] - 1], t, [t[-1] + 1]])
    gaps = np.where(errors == errors.min(), np.diff(edges), -1.0)
    at = int(np.argmax(gaps))
    return float((edges[at] + edges[at + 1]) / 2)


def fit(examples: list[np.ndarray], labels: np.ndarray, rates: Rates = Rates(), bits: int = BITS, threshold: float = THRESHOLD) -> ToxicityModel:
    """Learns from four fifths of the examples; on the rest the bias is set so that the threshold divides best."""
    parts = np.arange(len(labels)) % 5 != 4
    index, weight, bias = ftrl([e for e, p in zip(examples, parts, strict=True) if p], labels[parts], rates, bits)
    if 0 < labels[~parts].sum() < (~parts).sum():
        dense = np.zeros(2**bits)
        dense[index] = weight
        totals = np.array([dense[e].sum() for e, p in zip(examples, parts, strict=True) if not p])
        bias = float(np.log(threshold / (1 - threshold))) - cutoff(totals, labels[~parts])
    return ToxicityModel(index, weight, bias, bits)


@dataclass
class ToxicityModel:
    index: np.ndarray
    weight: np.ndarray
    bias: float
    bits: int = BITS

    def score(self, docs: DataFrame) -> DataFrame:
        """doc_id and score (0 to 1) of each row, from its whole text alone."""
        sent = docs.sparkSession.sparkContext.broadcast((self.index, self.weight))  # no more than 2**bits weights; L1 leaves a few thousand
        bias, bits = self.bias, self.bits

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            weights = np.zeros(2**bits, dtype=np.float32)
            weights[sent.value[0]] = sent.value[1]
            for batch in batches:
                scores = []
                for text in batch.column(1).to_pylist():
                    at = features(text or "", bits)
                    at = at[weights[at] != 0]
                    total = bias + float(weights[np.unique(at)].sum(dtype=np.float64))
                    scores.append(1 / (1 + np.exp(-np.clip(total, -35, 35))))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], ["doc_id", "score"])

        return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")

    def keep(self, docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
        """The rows of docs that score below the threshold, with all their columns."""
        sent = docs.sparkSession.sparkContext.broadcast((self.index, self.weight))
        bias, bits = self.bias, self.bits

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            weights = np.zeros(2**bits, dtype=np.float32)
            weights[sent.value[0]] = sent.value[1]
            for batch in batches:
                keep = []
                for text in batch.column("text").to_pylist():
                    at = features(text or "", bits)
                    total = bias + float(weights[np.unique(at[weights[at] != 0])].sum(dtype=np.float64))
                    keep.append(bool(1 / (1 + np.exp(-np.clip(total, -35, 35))) < threshold))
                yield batch.filter(pa.array(keep, pa.bool_()))

        return docs.mapInArrow(run, docs.schema)


def held_out(doc_id: Column) -> Column:
    """The rows whose labels are never learnt from: crc32 of doc_id as text leaves 1 by 3. A null doc_id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, rates: Rates = Rates(), bits: int = BITS) -> ToxicityModel:
    """A model of labels.toxic from at most about `sample` documents that are labelled and not held out, and FEATURE_BYTES of features.

    A doc_id with several labels counts as toxic if any says so; of several rows of one doc_id one is learnt from; labels without a document and documents without a label
    are passed over, as are null labels. Without any labelled row every score is 0.5."""
    marks = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    marks = marks.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).withColumn("order", F.xxhash64("doc_id"))
    many = marks.count()
    if many > sample:  # the hash is uniform, so this share of its range holds about so many rows
        marks = marks.where(F.col("order") < F.lit(int(-(2**63) + 2**64 * (sample / many))))
    # a small multiple of the sample's rows; the documents' side is not shuffled
    rows = docs.select("doc_id", "text").join(F.broadcast(marks.select("doc_id", "toxic")), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [np.unique(features(x or "", bits)).tobytes() for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.binary()), batch.column(2)], ["doc_id", "features", "toxic"])

    taken = rows.select("doc_id", "text", F.col("toxic").cast("int").alias("toxic")).mapInArrow(run, "doc_id bigint, features binary, toxic int")
    # one row of each doc_id, and no more bytes than FEATURE_BYTES, by the order of learning
    taken = taken.groupBy("doc_id").agg(F.max("features").alias("features"), F.first("toxic").alias("toxic"))
    taken = stage(taken.withColumn("order", F.crc32(F.col("doc_id").cast("string"))), "labelled")
    so_far = F.sum(F.octet_length("features")).over(Window.orderBy("order", "doc_id"))  # a small multiple of `sample` rows
    held = taken.select("doc_id", "order", F.octet_length("features").alias("features")).withColumn("so_far", so_far.cast("long"))
    frame: pd.DataFrame = taken.join(held.where(F.col("so_far") <= FEATURE_BYTES).select("doc_id"), "doc_id").toPandas()
    frame["order"] = [zlib.crc32(b"%d" % x) for x in frame["doc_id"]]
    frame = frame.sort_values(["order", "doc_id"])
    examples = [np.frombuffer(x, dtype=np.uint32) for x in frame["features"]]
    return fit(examples, frame["toxic"].to_numpy(dtype=float), rates, bits)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, **how) -> DataFrame:
    """doc_id, held_out, score and predicted of each document.

    Edge cases: a null or empty text has the score of the bias alone; repeated rows score alike; an empty table
    gives no rows; other columns are ignored.
    """
    scored = train(docs, labels, **how).score(docs)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
