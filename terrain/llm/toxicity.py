"""Toxicity: words as bags of character n-grams, their vectors averaged over passages into a linear softmax.

A word's vector is the mean of the vectors of its character n-grams (hashed into buckets) and of the word itself; a
passage of `PASSAGE` words is the mean of its words; a linear softmax scores it; a text scores as its worst passage, since
a few words make a long text toxic. Vectors and softmax are trained jointly in numpy (Adagrad on the passages that decide
each labelled text), on labelled rows of a bounded number (`sample`, those with the lowest hashes of their ids). A misspelling that training never saw
shares most n-grams with the word it comes from.

Scoring is linear in the end, so a word's share of the score is a number: each worker keeps the numbers of the words
that it met (a bounded memo), and a text costs a look-up a word.

Labels are read for training only; language, source and id are no inputs. Defined results: a null or empty text scores
what the bias gives (predicted by the same rule); ids may be null or repeated, a row stands for itself; other columns are ignored; without
labels of both kinds every score is the share of toxic labels, 0 without any; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of

BUCKETS, DIM, PASSAGE, STEP = 1 << 15, 8, 8, 4
#: Labelled rows that training uses at most.
SAMPLE = 8_000
_WORD = re.compile(r"[^\W_]+")
MEMO = 400_000


def held_out(doc_id: Column) -> Column:
    """Rows that no label is learned from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0


def buckets(word: str) -> list[int]:
    """Buckets of a word's n-grams of 3 to 5 characters, ends marked, and of the word."""
    chars = f"<{word}>".encode("utf-32-le", "surrogatepass")
    n = len(chars)
    crc = zlib.crc32
    out = [crc(chars) % BUCKETS]
    for size in (12, 16, 20):  # 4 bytes a character
        out += [crc(chars[i : i + size]) % BUCKETS for i in range(0, n - size + 1, 4)]
    return out


def tokens(text: str) -> list[str]:
    return _WORD.findall(text.lower())


@dataclass
class Model:
    """Odds of a passage: bias + mean over its words of the mean over their buckets of `share`."""

    share: list[float]
    bias: float

    def word(self, w: str) -> float:
        own, share = buckets(w), self.share
        return sum([share[b] for b in own]) / len(own)

    def score(self, words: np.ndarray) -> float:
        """Probability from the words' numbers."""
        worst = float(passage_means(words).max()) if len(words) else 0.0
        return 1 / (1 + np.exp(-np.clip(self.bias + worst, -30, 30)))


def passage_means(values: np.ndarray) -> np.ndarray:
    """Means over passages of PASSAGE words that start every STEP words; a shorter text counts as one filled up with zeros."""
    if len(values) <= PASSAGE:
        return np.array([values.sum() / PASSAGE])
    total = np.concatenate([[0.0], np.cumsum(values)])
    starts = np.append(np.arange(0, len(values) - PASSAGE, STEP), len(values) - PASSAGE)
    return (total[starts + PASSAGE] - total[starts]) / PASSAGE


def train(texts: list[str], labels: np.ndarray, steps: int = 300, seed: int = 7, rate: float = 0.5) -> Model:
    """Jointly trained bucket vectors and softmax; both classes weigh the same.

    Each text is represented by one passage. In the first quarter of the rounds that is the one with the words that the labels
    set apart most (smoothed log-odds of a word's texts), then the one that the model so far finds worst. Few texts get
    more rounds: about `steps` batches in all, 8 rounds at least.
    """
    rng = np.random.default_rng(seed)
    vocabulary: dict[str, int] = {}
    coded = [np.fromiter((vocabulary.setdefault(w, len(vocabulary)) for w in tokens(t)), np.int32) for t in texts]
    held, each_word = array("i"), array("i")
    for w in vocabulary:
        own = buckets(w)
        held.extend(own)
        each_word.append(len(own))
    flat, counts = np.frombuffer(held, np.int32) if held else np.zeros(0, np.int32), np.array(each_word, np.int64)
    first = np.concatenate([[0], np.cumsum(counts)])
    in_toxic, in_all = np.zeros(len(vocabulary)), np.zeros(len(vocabulary))
    for c, y in zip(coded, labels, strict=True):
        u = np.unique(c)
        in_all[u] += 1
        in_toxic[u] += y
    n1, n0 = labels.sum(), len(labels) - labels.sum()
    # support beyond one text: a word seen once says little
    odds = np.log((in_toxic + 0.5) / (n1 + 1)) - np.log((in_all - in_toxic + 0.5) / (n0 + 1))
    odds *= in_all / (in_all + 3)
    vectors = rng.normal(0, 0.1, (BUCKETS, DIM))
    softmax = rng.normal(0, 0.1, (DIM, 2))
    bias = np.zeros(2)
    seen_v, seen_s, seen_b = np.full((BUCKETS, 1), 1e-3), np.full((DIM, 2), 1e-3), np.full(2, 1e-3)
    weight = np.where(labels == 1, 0.5 / max(n1, 1), 0.5 / max(n0, 1)) * len(labels)

    def passages(value: np.ndarray) -> list[np.ndarray]:
        out = []
        for c in coded:
            if len(c) <= PASSAGE:
                out.append(c)
            else:
                m = passage_means(value[c])
                i = int(m.argmax())
                start = min(i * STEP, len(c) - PASSAGE)
                out.append(c[start : start + PASSAGE])
        return out

    value = odds
    batches = max(1, len(coded) // 32)
    rounds = max(8, -(-steps // batches))
    for turn in range(rounds):
        chosen = passages(value)
        for batch in np.array_split(rng.permutation(len(coded)), batches):
            words = np.concatenate([chosen[i] for i in batch]) if len(batch) else np.zeros(0, np.int64)
            owner = np.repeat(np.arange(len(batch)), [len(chosen[i]) for i in batch])
            each = counts[words]
            place = np.repeat(first[words], each) + np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each)
            ids, doc = flat[place], np.repeat(owner, each)
            part = np.repeat(1 / (each * PASSAGE), each)
            hidden = np.zeros((len(batch), DIM))
            np.add.at(hidden, doc, vectors[ids] * part[:, None])
            logits = hidden @ softmax + bias
            p = np.exp(logits - logits.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            wrong = (p - np.eye(2)[labels[batch].astype(int)]) * weight[batch][:, None] / len(batch)
            d_hidden, d_softmax, d_bias = wrong @ softmax.T, hidden.T @ wrong, wrong.sum(0)
            u, back = np.unique(ids, return_inverse=True)
            d_vectors = np.zeros((len(u), DIM))
            np.add.at(d_vectors, back, d_hidden[doc] * part[:, None])
            seen_v[u] += (d_vectors**2).mean(1, keepdims=True)
            vectors[u] -= rate * d_vectors / np.sqrt(seen_v[u])
            seen_s += d_softmax**2
            softmax -= rate * d_softmax / np.sqrt(seen_s)
            seen_b += d_bias**2
            bias -= rate * d_bias / np.sqrt(seen_b)
        share = vectors @ (softmax[:, 1] - softmax[:, 0])
        if 4 * (turn + 1) >= rounds:
            value = np.add.reduceat(share[flat], first[:-1]) / counts if len(counts) else np.zeros(0)
    model = Model(share.tolist(), float(bias[1] - bias[0]))
    # the cut with the fewest weighted errors on the training rows; nearer to the clean ones, as unseen toxic texts score lower than those trained on
    worst = np.array([passage_means(value[c]).max() if len(c) else 0.0 for c in coded])
    order = np.argsort(worst)
    y, w = labels[order], weight[order]
    errors = np.concatenate([[((y == 0) * w).sum()], ((y == 0) * w).sum() + np.cumsum(np.where(y == 1, w, -w))])
    best = np.flatnonzero(errors <= errors.min() + 1e-9)
    cut = best[len(best) // 2]
    s = worst[order]
    middle = 0.6 * s[cut - 1] + 0.4 * s[cut] if 0 < cut < len(s) else (s[0] - 1 if cut == 0 else s[-1] + 1)
    model.bias = -float(middle)
    return model


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> Model:
    """A model from at most `sample` labelled rows that aren't held out."""
    known = labels.select(labels[id_col].alias("doc_id"), labels["toxic"].cast("int").alias("_y")).where(F.col("doc_id").isNotNull() & F.col("_y").isin(0, 1) & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.max("_y").alias("_y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(docs[id_col].alias("doc_id"), text_of(docs, text_col).alias("_t")).join(F.broadcast(known), "doc_id")
    rows = rows.orderBy(F.xxhash64("doc_id"), "doc_id", "_t").limit(sample).select("_t", "_y").collect()
    y = np.array([r["_y"] for r in rows], float)
    if not len(y) or y.min() == y.max():
        rate = min(max(float(y.mean()) if len(y) else 0.0, 1e-6), 1 - 1e-6)
        return Model([0.0] * BUCKETS, float(np.log(rate / (1 - rate))))
    return train([r["_t"] for r in rows], y)


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> DataFrame:
    """A row per document: doc_id, held_out, score and predicted."""
    model = docs.sparkSession.sparkContext.broadcast(learn(docs, labels, id_col, text_col, sample))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        memo: dict[str, float] = {}
        for batch in batches:
            scores = []
            for text in batch.column(1).to_pylist():
                words = tokens(text)
                new = set(words).difference(memo)
                if len(memo) + len(new) > MEMO:
                    memo, new = {}, set(words)
                for w in new:
                    memo[w] = m.word(w)
                scores.append(m.score(np.fromiter(map(memo.__getitem__, words), float, len(words))))
            yield pa.record_batch([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    scored = docs.select(docs[id_col].alias("doc_id"), text_of(docs, text_col).alias("_t")).mapInArrow(run, f"doc_id {kind}, score double")
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
