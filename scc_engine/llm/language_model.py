"""Scoring texts by a log-bilinear language model, trained in numpy by noise-contrastive estimation.

The model predicts a word from the one before it. Its vocabulary is the most frequent words and, for all other words,
classes by ending; within a class words go by their discounted counts. All counts are of all training documents, and
the network is fitted to the counts of all pairs of neighbours, so what training reads does not grow with them
beyond vocabulary squared. Normalised log-probabilities of all pairs come from one batched matrix product a worker.

Words whose counts aren't sent to every worker, as they are rare or long, find theirs by a join."""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.llm.common import kept, stage

#: Words of the network's own vocabulary, the end of a text among them, and classes of other words.
WORDS, CLASSES = 1984, 64
#: Words whose counts go to every worker, and how long these may be in bytes.
SENT, SENT_BYTES = 400_000, 40
#: The end of a text as a word: no word is empty.
END = b""


def held_out(doc_id: Column) -> Column:
    """The rows that are never learnt from: crc32 of doc_id as text leaves 2 by 7. A null doc_id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 7 == 2, F.lit(False))


def words(text: bytes | None) -> list[bytes]:
    """bytes.lower() and bytes.split() know ASCII alone: A-Z, and the six characters of white space."""
    return [*(text or b"").lower().split(), END]


def word_class(word: bytes) -> int:
    return zlib.crc32(word[-2:]) % CLASSES


def word_counts(docs: DataFrame, most: int = 300_000) -> DataFrame:
    """word (binary) and c, its count, the end of each text counted as a word; summed up within tasks first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Counter = Counter()
        names = ["word", "c"]

        def rows() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.binary()), pa.array(found.values(), pa.int64())], names)
            found.clear()
            return out

        for batch in batches:
            for text in batch.column(0).cast(pa.binary()).to_pylist():
                found.update(words(text))
                if len(found) > most:
                    yield rows()
        yield rows()

    return docs.select("text").mapInArrow(run, "word binary, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


@dataclass
class Sent:
    """What each worker gets: words with their counts, the network's words first, and the network."""

    words: list[bytes]
    counts: np.ndarray
    own: int
    class_tokens: np.ndarray
    class_words: np.ndarray
    discount: float
    flat: float
    table: np.ndarray | None = None

    def lookup(self) -> tuple[dict[bytes, int], np.ndarray]:
        """Word to place, and place to the network's id: its own for its words, its class's for others."""
        ids = np.array([i if i < self.own else self.own + word_class(w) for i, w in enumerate(self.words)] + [-1], dtype=np.int32)
        return {w: i for i, w in enumerate(self.words)}, ids

    def within(self) -> np.ndarray:
        """log10 of each word's share of its class; 0 for the network's own words."""
        out = np.zeros(len(self.words) + 1)
        cls = np.array([word_class(w) for w in self.words[self.own :]], dtype=np.int64)
        if len(cls):
            out[self.own : -1] = np.log10(share(self.counts[self.own :], self.class_tokens[cls], self.class_words[cls], self.discount, self.flat))
        return out


def share(c, tokens, types, discount: float, flat: float, unseen: float = 1 / CLASSES):
    """The share of a word with count c, 0 of unseen ones together, among so many tokens and types: discounted counts and, by the
    weight `flat`, as much for each word, unseen ones together having `unseen` of that. Columns or arrays."""
    both = lambda kept, even: kept * (1 - flat) + even * flat
    seen, other = both((c - discount) / tokens, 1 / (types + unseen)), both(types * discount / tokens, unseen / (types + unseen))
    return F.when(c > 0, seen).otherwise(other) if isinstance(c, Column) else np.where(c > 0, seen, other)


def flatness(groups: list[tuple[int, int]], discount: float) -> float:
    """The weight of even shares that makes each token likeliest from all others; groups: (tokens, words) of like count."""
    tokens, words = np.array([g for g in groups if g[0] > 0 and g[1] > 0], dtype=float).reshape(-1, 2).T
    n, v, weight = tokens.sum(), words.sum(), 0.5
    if n < 2:
        return weight
    left = tokens / words - 1
    kept, even = (share(left, n - 1, v, discount, f, 1.0) for f in (0.0, 1.0))
    for _ in range(200):
        weight = float((tokens * (weight * even / (weight * even + (1 - weight) * kept))).sum() / n)
    return weight


def _prepared(key: str, sent: Sent) -> tuple:
    """Made once a worker; only the latest is kept."""
    return kept(f"language_model {key}", lambda: (*sent.lookup(), sent.within(), np.append(np.log10(sent.counts + 1.0), 0.0)))


def _ids(found: list[bytes], places: dict[bytes, int], ids: np.ndarray, own: int) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """Places of words (-1: not sent), the network's ids, and the words that weren't sent."""
    at = np.fromiter(map(places.get, found, repeat(-1)), dtype=np.int32, count=len(found))
    net = ids[at]
    rare = np.flatnonzero(at < 0)
    missing = [found[i] for i in rare]
    if missing:
        net[rare] = [own + word_class(w) for w in missing]
    return at, net, missing


def pair_counts(docs: DataFrame, key: str, sent) -> DataFrame:
    """pair (id before * vocabulary + id) and n over all texts; an end stands before the first word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = sent.value.own
        places, ids, *_ = _prepared(key, sent.value)
        size = own + CLASSES
        total = np.zeros(size * size, dtype=np.int64)
        codes, held = [], 0
        for batch in batches:
            for text in batch.column(0).cast(pa.binary()).to_pylist():
                _, net, _ = _ids(words(text), places, ids, own)
                codes.append(np.concatenate([[places[END]], net[:-1]]) * size + net)
                held += len(net)
                if held > 2_000_000:
                    total += np.bincount(np.concatenate(codes), minlength=size * size)
                    codes, held = [], 0
        if codes:
            total += np.bincount(np.concatenate(codes), minlength=size * size)
        at = np.flatnonzero(total)
        for i in range(0, len(at), 100_000):
            part = at[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(total[part])], ["pair", "n"])

    return docs.select("text").mapInArrow(run, "pair int, n bigint").groupBy("pair").agg(F.sum("n").alias("n"))


def train_network(pairs: np.ndarray, width: int = 48, noise: float = 50.0, epochs: int = 40, batch: int = 256, rate: float = 0.02, decay: float = 30.0, seed: int = 0) -> np.ndarray:
    """log10 p(word | word before) for all pairs, from counts of pairs (a square matrix).

    The score of w after c is (r_c C) . r_w + b_w. Half of `decay` times the square of what differs from plain shares is added to the loss
    of all pairs: it keeps chance pairs from counting where pairs are few, and fades as they get many. Each step takes the contexts of a batch and, for each, all words
    as its noise at their expected number (noise times the context's count, by the unigram shares)."""
    size = len(pairs)
    rng = np.random.default_rng(seed)
    seen = pairs.sum(axis=1)
    share = (pairs.sum(axis=0) + 0.5) / (pairs.sum() + 0.5 * size)
    log_noise = np.log(noise * share).astype(np.float32)
    params = [rng.normal(0, 0.1, (size, width)).astype(np.float32), np.eye(width, dtype=np.float32), np.log(share).astype(np.float32)]
    plain, pull = [np.float32(0), np.eye(width, dtype=np.float32), params[2].copy()], np.float32(decay / max(1.0, pairs.sum()))
    first, second = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    step, steps = 0, epochs * -(-size // batch)
    for _ in range(epochs):
        order = rng.permutation(size)
        for at in range(0, size, batch):
            rows = order[at : at + batch]
            r, c, b = params
            ctx = r[rows]
            q = ctx @ c
            p = 1 / (1 + np.exp(-np.clip(q @ r.T + b - log_noise, -30, 30)))
            scale = np.float32(1 / max(1.0, seen[rows].sum()))
            g = scale * (p * (pairs[rows] + noise * seen[rows][:, None] * share).astype(np.float32) - pairs[rows].astype(np.float32))
            gq = g @ r
            grads = [g.T @ q, ctx.T @ gq, g.sum(axis=0)]
            np.add.at(grads[0], rows, gq @ c.T)
            step += 1
            now = rate * (1 - 0.95 * step / steps) * math.sqrt(1 - 0.999**step) / (1 - 0.9**step)
            for x, d, m, v, at_rest in zip(params, grads, first, second, plain, strict=True):
                d = d + pull * (x - at_rest)
                m += 0.1 * (d - m)
                v += 0.001 * (d * d - v)
                x -= np.float32(now) * m / (np.sqrt(v) + 1e-10)
    return normalised(*params)


def fit(pairs: np.ndarray, held: float = 0.05, seed: int = 1) -> np.ndarray:
    """train_network's log10 p, mixed with the shares of single words by the weight that makes a random part `held` of the
    pairs, which the network doesn't see, likeliest. Where pairs are few, that keeps chance pairs from counting."""
    part = np.random.default_rng(seed).binomial(pairs.astype(np.int64), held)
    rest = pairs - part
    share = (rest.sum(axis=0) + 0.5) / (rest.sum() + 0.5 * len(pairs))
    table = train_network(rest)
    at = np.nonzero(part)
    times, after, alone = part[at], 10.0 ** table[at].astype(np.float64), share[at[1]]
    weight = 0.5
    for _ in range(100 if len(times) else 0):
        weight = float((times * (weight * after / (weight * after + (1 - weight) * alone))).sum() / times.sum())
    share = (pairs.sum(axis=0) + 0.5) / (pairs.sum() + 0.5 * len(pairs))
    return np.log10(weight * 10.0 ** table.astype(np.float64) + (1 - weight) * share).astype(np.float32)


def normalised(r: np.ndarray, c: np.ndarray, b: np.ndarray) -> np.ndarray:
    """log10 of the softmax over the vocabulary after each word, by one matrix product."""
    s = ((r @ c) @ r.T + b).astype(np.float64)
    s -= s.max(axis=1, keepdims=True)
    s -= np.log(np.exp(s).sum(axis=1, keepdims=True))
    return (s / math.log(10)).astype(np.float32)


@dataclass
class LanguageModel:
    counts: DataFrame
    tokens: int
    types: int
    sent: Sent

    def score(self, docs: DataFrame) -> DataFrame:
        """doc_id, n_tokens, n_known, base_score and score of each row, over its whole text.

        base_score is of add-one smoothed word counts; score is the model's. A word that training has not is one of
        its class's unseen words."""
        spark = docs.sparkSession
        shared, key, base = spark.sparkContext.broadcast(self.sent), f"score-{id(self.sent)}-{self.tokens}", math.log10(self.tokens + self.types + 1)
        names = ["doc_id", "n_tokens", "n_known", "base", "score", "rare", "times"]
        doc_id = dict(docs.dtypes)["doc_id"]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sent = shared.value
            places, ids, within, log_counts = _prepared(key, sent)
            table, start = sent.table, places[END]
            for batch in batches:
                rows = []
                for text in batch.column(1).cast(pa.binary()).to_pylist():
                    found = words(text)
                    at, net, missing = _ids(found, places, ids, sent.own)
                    likely = table[np.concatenate([[start], net[:-1]]), net].sum(dtype=np.float64) + within[at].sum()
                    known = int((sent.counts[at[at >= 0]] > 0).sum())
                    rare = Counter(missing)
                    rows.append((len(found), known, log_counts[at].sum() - base * len(found), likely, list(rare), list(rare.values())))
                types = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.binary()), pa.list_(pa.int32())]
                yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array([r[i] for r in rows], t) for i, t in enumerate(types)]], names)

        rows = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {doc_id}, n_tokens bigint, n_known bigint, base double, score double, rare array<binary>, times array<int>")
        rows = stage(rows.withColumn("row", F.monotonically_increasing_id()), "scored")
        classes = spark.createDataFrame([(i, float(t), float(n)) for i, (t, n) in enumerate(zip(self.sent.class_tokens, self.sent.class_words, strict=True))], "class bigint, class_tokens double, class_words double")
        rare = rows.select("row", F.explode(F.arrays_zip("rare", "times")).alias("w")).select("row", F.col("w.rare").alias("word"), F.col("w.times").alias("times"))
        rare = rare.join(self.counts, "word", "left").withColumn("c", F.coalesce("c", F.lit(0)))
        rare = rare.withColumn("class", F.crc32(F.substring("word", -2, 2)) % CLASSES).join(F.broadcast(classes), "class")  # CLASSES rows
        own = F.when(F.col("class_words") > 0, share(F.col("c"), F.col("class_tokens"), F.col("class_words"), self.sent.discount, self.sent.flat)).otherwise(1.0)
        more = rare.groupBy("row").agg(
            F.sum(F.when(F.col("c") > 0, F.col("times")).otherwise(0)).alias("more_known"),
            F.sum(F.col("times") * F.log10(F.col("c") + 1)).alias("more_base"),
            F.sum(F.col("times") * F.log10(own)).alias("more_score"),
        )
        rows = rows.drop("rare", "times").join(more, "row", "left")
        with_more = lambda c: F.col(c[0]) + F.coalesce(F.col(c[1]), F.lit(0))
        return rows.select("doc_id", "n_tokens", with_more(("n_known", "more_known")).alias("n_known"), with_more(("base", "more_base")).alias("base_score"), with_more(("score", "more_score")).alias("score"))


def train(docs: DataFrame, own_words: int = WORDS, sent_words: int = SENT) -> LanguageModel:
    """A model of the texts of docs: counts of all words, and a network fitted to all pairs of neighbours."""
    spark: SparkSession = docs.sparkSession
    counts = stage(word_counts(docs), "counts")
    whole = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v"), F.count_if(F.col("c") == 1).alias("once")).first()
    discount = min(0.9, (whole["once"] + 0.5) / (whole["v"] + 1))  # so that unseen words get the share of words seen once
    short = counts.where(F.octet_length("word").between(1, SENT_BYTES))
    top = short.orderBy(F.desc("c"), "word").limit(own_words - 1).collect()
    top = [(END, whole_end(counts)), *[(bytes(r["word"]), r["c"]) for r in top]]
    own = {w for w, _ in top}
    level = F.floor(F.log2("c") * 8).cast("int")
    levels = sorted(short.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("n")).collect(), key=lambda r: -r["level"])  # 8 for each doubling of the largest count
    least, many = 10**9, 0
    for r in levels:
        if (many := many + r["n"]) > sent_words:
            break
        least = r["level"]
    table = short.where(level >= least).toArrow()  # sent_words rows of SENT_BYTES at most
    rest = [(w, c) for w, c in zip(table["word"].to_pylist(), table["c"].to_pylist(), strict=True) if w not in own]
    all_sent = [*top, *sorted(rest, key=lambda x: (-x[1], x[0]))]
    by_class = counts.groupBy((F.crc32(F.substring("word", -2, 2)) % CLASSES).alias("class")).agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("v")).collect()
    class_tokens, class_words = np.zeros(CLASSES), np.zeros(CLASSES)
    for r in by_class:
        class_tokens[r["class"]], class_words[r["class"]] = r["n"], r["v"]
    for w, c in top:  # they are no members of a class
        if c:
            class_tokens[word_class(w)] -= c
            class_words[word_class(w)] -= 1
    like = F.when(F.col("c") < 64, F.col("c")).otherwise(F.floor(F.log2("c") * 8) + 64)  # some 500 groups at most
    groups = {r["like"]: [r["t"], r["v"]] for r in counts.groupBy(like.alias("like")).agg(F.sum("c").alias("t"), F.count(F.lit(1)).alias("v")).collect()}
    for _, c in top:
        group = groups.get(c if c < 64 else math.floor(math.log2(c) * 8) + 64, [0, 0])
        group[0], group[1] = group[0] - c, group[1] - 1
    flat = flatness(list(groups.values()), discount)
    sent = Sent([w for w, _ in all_sent], np.array([c for _, c in all_sent], dtype=np.int64), len(top), class_tokens, class_words, discount, flat)
    size = sent.own + CLASSES
    found = pair_counts(docs, f"pairs-{id(sent)}-{whole['n']}", spark.sparkContext.broadcast(sent)).toArrow()  # size * size rows at most
    pairs = np.zeros(size * size)
    pairs[found["pair"].to_numpy()] = found["n"].to_numpy()
    sent.table = fit(pairs.reshape(size, size))
    return LanguageModel(counts, whole["n"], whole["v"], sent)


def whole_end(counts: DataFrame) -> int:
    """The count of ends, which is that of texts."""
    row = counts.where(F.octet_length("word") == 0).first()
    return row["c"] if row else 0


def language_scores(docs: DataFrame, **how) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of each document.

    Edge cases: a null text is empty, and an empty one has one token, its end; repeated rows are learnt from and scored
    each for itself; without training rows no word is known and base_score is 0; an empty table gives no
    rows; other columns are ignored.
    """
    model = train(docs.where(~held_out(F.col("doc_id"))), **how)
    rows = model.score(docs)
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score")
