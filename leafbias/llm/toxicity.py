"""Toxicity (operator 6): multiple-instance learning with noisy-or over sentences.

A document is a bag of sentences. Each sentence has a logistic score over the words in it;
a document is toxic unless all its sentences are clean, so its score is one minus the
product of their complements. Only labels of documents train the sentence weights (the
gradient flows through the product), and the weights then locate the sentences.

So that length alone makes no text toxic, a sentence under ``QUIET`` is no evidence, and a
text's evidence counts as far as it exceeds what as many sentences of clean training
documents hold on average (``rate``).

Training takes at most ``per_class`` labelled documents of each class, chosen by a hash of
``doc_id``: a documented bound on the fit only. Scoring reads every whole text. Words alone
enter a score. Null and empty texts have no sentence and score zero; a table without
labelled rows gives the model of the prior, which scores everything near zero. Rows that
repeat are scored alike. Other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, doc_table, remainder

SENTENCE = re.compile(r"[.!?\n|]+")
TOKEN = re.compile(r"\w+")
#: Bounds of the fit: documents of each class, words with weights, and epochs.
PER_CLASS, MAX_WORDS, EPOCHS = 2000, 1 << 16, 120
#: Words whose cues a worker remembers.
REMEMBERED = 150_000
#: Score of a sentence below which it is no evidence.
QUIET = 0.05
#: Distinct toxic sentences that a word needs, its Poisson score, and a sentence's bias before the fit.
LEAST, SCORE, PRIOR = 3, 4.0, -9.0
#: Lengths of the prefixes that are cues besides whole words.
PREFIXES = (3, 4, 5, 6, 7)


def cues(words: set[str]) -> set[str]:
    """The words of a sentence and their prefixes of three to seven letters (marked by a star)."""
    return words.union(w[:n] + "*" for w in words for n in PREFIXES if len(w) > n)


@dataclass
class NoisyOr:
    """Weights of cues (words and prefixes), the bias of a sentence, and the evidence of an average clean one."""

    weights: dict[str, float]
    bias: float
    rate: float = 0.0

    def __post_init__(self):
        self.known: dict[str, tuple] = {}
        self.stems = {c[: PREFIXES[0]] for c in self.weights}

    def _of(self, word: str) -> tuple:
        """The cues of a word that have weights; remembered for a bounded number of words."""
        if len(self.known) > REMEMBERED:
            self.known.clear()
        held = self.weights
        found = [word] if word in held else []
        if word[: PREFIXES[0]] in self.stems:
            found += [c for n in PREFIXES if len(word) > n and (c := word[:n] + "*") in held]
        self.known[word] = found = tuple(found)
        return found

    def logit(self, sentence: str) -> float | None:
        """Of a lower-case sentence; the bias where no cue occurs, none where there is no word."""
        words = TOKEN.findall(sentence)
        if not words:
            return None
        known, hit = self.known, None
        for w in words:
            found = known.get(w)
            if found is None:
                found = self._of(w)
            if found:
                hit = hit.union(found) if hit else set(found)
        return self.bias + sum(self.weights[c] for c in sorted(hit)) if hit else self.bias

    def sentence_scores(self, text: str) -> list[tuple[str, float]]:
        """The sentences of a text that hold words, each with its own score."""
        found = ((s, self.logit(s.lower())) for s in SENTENCE.split(text))
        return [(s, float(1 / (1 + np.exp(-z)))) for s, z in found if z is not None]

    def score(self, text: str) -> float:
        """Probability that the text is toxic, from the log complements of its sentences that are evidence."""
        total = 0.0
        for s in SENTENCE.split(text.lower()):
            z = self.logit(s)
            if z is not None:
                total -= self.rate
                if z != self.bias:
                    total += evidence(z)
        return -math.expm1(-max(total, 0.0))


def evidence(z: float) -> float:
    """Minus log of the chance that a sentence of this logit is clean; nothing under ``QUIET``."""
    return max(z, 0.0) + math.log1p(math.exp(-abs(z))) if z >= math.log(QUIET / (1 - QUIET)) else 0.0


def bag_of(text: str) -> list[list[str]]:
    """The distinct words of each sentence of a text."""
    return [b for b in (sorted(set(TOKEN.findall(s))) for s in SENTENCE.split(text.lower())) if b]


def _counted(texts: list[str], only: set[str] | None) -> tuple[Counter, int]:
    """Cues by distinct sentences, and how many of these there are; ``only`` bounds the cues counted."""
    held: Counter = Counter()
    known: set[int] = set()
    for t in texts:
        for sentence in bag_of(t):
            if (key := hash(tuple(sentence))) not in known:
                known.add(key)
                found = cues(set(sentence))
                held.update(found if only is None else found & only)
    return held, len(known)


def telling_words(toxic: list[str], clean: list[str]) -> dict[str, int]:
    """Cues that toxic documents hold in more distinct sentences than chance allows.

    A cue is counted once for each distinct sentence, so that copies and near-copies of a
    document lend its words no weight. It is kept where it stands in at least ``LEAST``
    distinct sentences of toxic documents and a one-sided Poisson score against the clean
    rate is at least ``SCORE``.
    """
    held, n = _counted(toxic, None)
    held = {w: k for w, k in held.items() if k >= LEAST}
    other, m = _counted(clean, set(held))
    ratio = n / max(1, m)
    score = {w: (k - ratio * other[w]) / np.sqrt(ratio * other[w] + ratio * (1 + ratio)) for w, k in held.items()}
    order = sorted((w for w, z in score.items() if z >= SCORE), key=lambda w: (-score[w], w))[:MAX_WORDS]
    return {w: i for i, w in enumerate(order)}


def fit(texts: list[str], labels: list[int], epochs: int = EPOCHS, rate: float = 0.3, ridge: float = 2e-2) -> NoisyOr:
    """Fits sentence weights to document labels by AdaGrad on the noisy-or likelihood."""
    pairs = dict(zip(texts, labels))
    texts, labels = list(pairs), list(pairs.values())
    words = telling_words([t for t, y in pairs.items() if y], [t for t, y in pairs.items() if not y])
    if not words:
        return NoisyOr({}, PRIOR)
    word, sent, doc, s = [], [], [], 0
    stems = {w[: PREFIXES[0]] for w in words}
    for d, t in enumerate(texts):
        for sentence in bag_of(t):
            hit = [words[c] for c in sorted(cues({w for w in sentence if w[: PREFIXES[0]] in stems})) if c in words]
            word += hit
            sent += [s] * len(hit)
            doc.append(d)
            s += 1
    word, sent, doc = np.array(word, np.int64), np.array(sent, np.int64), np.array(doc, np.int64)
    y = np.array(labels, float)
    weight, pace = np.zeros(len(words)), np.full(len(words), 1e-6)
    share = np.where(y > 0, 0.5 / max(1, y.sum()), 0.5 / max(1, (1 - y).sum())) * len(y)
    bias, held = PRIOR, 1e-6
    for _ in range(epochs):
        z = bias + np.bincount(sent, weight[word], len(doc))
        soft = np.logaddexp(0, z)
        total = np.maximum(np.bincount(doc, soft, len(y)), 1e-9)
        # d(-log p)/d(total): -1/(e^total - 1) where toxic, 1 where clean
        pull = np.where(y > 0, -1 / np.expm1(np.minimum(total, 50)), 1.0) * share / len(y)
        pull = np.clip(pull, -1e3, 1e3)
        g = pull[doc] / (1 + np.exp(-z))
        grad = np.bincount(word, g[sent], len(words)) + ridge * weight / len(words)
        pace += grad**2
        weight -= rate * grad / np.sqrt(pace)
        slope = g.sum()
        held += slope**2
        bias = min(bias - rate * slope / np.sqrt(held), PRIOR)
    clean = bias + np.bincount(sent, weight[word], len(doc))[y[doc] == 0]
    rate = float(np.mean([evidence(z) for z in clean])) if len(clean) else 0.0
    return NoisyOr({w: float(weight[i]) for w, i in words.items() if abs(weight[i]) > 1e-3}, float(bias), rate)


def training_rows(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, fold: int = 5) -> DataFrame:
    """At most ``per_class`` labelled documents of each class outside the held-out fold."""
    marked = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where("toxic in (0, 1)").where(remainder(F.col("doc_id"), fold) != 0)
    marked = marked.join(docs.select("doc_id"), "doc_id", "left_semi")
    order = F.xxhash64("doc_id")
    ids = marked.where("toxic = 1").orderBy(order, "doc_id").limit(per_class).union(marked.where("toxic = 0").orderBy(order, "doc_id").limit(per_class))
    return doc_table(docs).join(F.broadcast(ids), "doc_id").select("doc_id", "text", "toxic")


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> NoisyOr:
    rows = training_rows(docs, labels, per_class).toPandas().sort_values("doc_id")
    return fit(rows["text"].tolist(), rows["toxic"].tolist())


def toxicity(docs: DataFrame, model: NoisyOr) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of ``docs``."""
    weights = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias, model.rate))  # at most MAX_WORDS words

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        own = NoisyOr(*weights.value)
        for batch in batches:
            yield {"doc_id": batch.column("doc_id"), "score": np.array([own.score(t) for t in batch.column("text").to_pylist()], float)}

    scored = arrow_map(doc_table(docs), work, "doc_id long, score double")
    return scored.select("doc_id", (remainder(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def offending(docs: DataFrame, model: NoisyOr, threshold: float = 0.5) -> DataFrame:
    """(doc_id, sentence, score): the sentences at or over the threshold."""
    weights = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias, model.rate))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        own = NoisyOr(*weights.value)
        for batch in batches:
            ids, parts, scores = [], [], []
            for d, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                for s, p in own.sentence_scores(t):
                    if p >= threshold:
                        ids.append(d)
                        parts.append(s)
                        scores.append(p)
            yield {"doc_id": ids, "sentence": parts, "score": scores}

    return arrow_map(doc_table(docs), work, "doc_id long, sentence string, score double")


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the model doesn't call toxic, with all their columns."""
    toxic = toxicity(docs, train(docs, labels)).where("predicted = 1").select(F.col("doc_id").alias("_toxic_id")).distinct()
    return docs.join(toxic, docs["doc_id"].eqNullSafe(toxic["_toxic_id"]), "left_anti")
