"""Toxicity by weak supervision.

Voters.  Terms are whole words and proper prefixes of longer words.  On a
bounded sample of labelled documents, terms that stand out in toxic ones become
lexicon voters: the strongest alone, all others in bands of equal precision,
so no term is left out.  Fixed pattern voters look at shouting, pressed-out
letters, masked words and address in the second person.  The sample's texts stay
on the executors, which count its terms; the driver sees counts of terms that
several toxic documents have, and each sampled document as the numbers of its
chosen terms.

Label model.  A generative model with a hidden label estimates, by expectation
maximisation over the votes alone, how often each voter speaks for toxic and
for other documents.  Voters whose votes agree beyond what the hidden label
explains are correlated; each one's evidence is divided by the root of its total
correlation, so echoes do not count twice.

Classifier.  A linear model over term indicators is fitted to the posterior
labels and scores every whole text.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import slices
from graphsketch.llm.quality_model import held_out, sample_ids
from graphsketch.plans.durable import materialize

#: Most labelled documents that a fit uses, those of the least seeded hash.
SAMPLE_DOCS = 10_000
HOLD_EVERY, HOLD_REST = 5, 0
THRESHOLD = 0.5
PREFIXES = range(4, 8)
#: Lexicon voters that stand alone; further terms vote in bands.
SINGLE_VOTERS = 96
LEAST_SUPPORT = 4
#: Likelihood ratio statistics from which a term votes, and from which it is a column of the linear model.
STRONG_EVIDENCE, WEAK_EVIDENCE = 30.0, 15.0
#: Least share of toxic documents among those of a voter's term.
LEAST_PRECISION = 0.8
MEMO_WORDS = 300_000

_WORD = re.compile(r"[^\W\d_]+")
PATTERNS = {
    "shouting": re.compile(r"!{2,}"),
    "capitals": re.compile(r"\b[A-Z]{6,}\b"),
    "pressed": re.compile(r"([A-Za-z])\1{5,}"),
    "masked": re.compile(r"\b[A-Za-z]+[*@$#]+[A-Za-z]+\b"),
    "address": re.compile(r"\byou(?:'re| are)\b", re.IGNORECASE),
}


def word_terms(word: str) -> list[str]:
    """The word itself, and ``prefix+`` for each prefix that it goes on from."""
    return [word, *(f"{word[:k]}+" for k in PREFIXES if k < len(word))]


def words_of(text: str | None) -> set[str]:
    return set() if text is None else set(_WORD.findall(text.lower()))


@dataclass
class LabelModel:
    """Rates at which voters speak for label 1 and 0, their shares of evidence, and the share of ones."""

    speaks: np.ndarray
    weight: np.ndarray
    prior: float

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """P(label 1) for rows of 0/1 votes; a voter's 0 is an abstention and no evidence."""
        logit = np.log(self.prior / (1 - self.prior)) + votes @ (np.log(self.speaks[1] / self.speaks[0]) * self.weight)
        return 1 / (1 + np.exp(-np.clip(logit, -500, 500)))


def fit_label_model(votes: np.ndarray, first_guess: np.ndarray, echoes: np.ndarray, rounds: int = 25) -> LabelModel:
    """Expectation maximisation over the votes from a first guess of the labels, then again with the correlations found.

    Only voters in ``echoes`` lose weight to correlation.
    """
    n, m = votes.shape
    weight, p = np.ones(m), first_guess.astype(float)
    model = LabelModel(np.full((2, m), 0.5), weight, 0.5)
    for turn in range(rounds):
        one, zero = p.sum(), n - p.sum()
        speaks = np.stack([((1 - p) @ votes + 0.5) / (zero + 5.0), (p @ votes + 0.5) / (one + 1.0)])
        speaks = np.clip(speaks, 1e-4, 1 - 1e-4)
        model = LabelModel(speaks, weight, float(np.clip(one / max(n, 1), 0.005, 0.5)))
        if turn == rounds // 2:
            weight = 1 / np.sqrt(correlations(votes, p, speaks).sum(axis=1))
            weight[~echoes] = 1
            model = LabelModel(speaks, weight, model.prior)
        p = model.posterior(votes)
    return model


def correlations(votes: np.ndarray, p: np.ndarray, speaks: np.ndarray, least: float = 0.2) -> np.ndarray:
    """Positive correlation of each pair of voters given the hidden label; weak ones count as zero, a voter's own is 1."""
    n = len(votes)
    mean = p[:, None] * speaks[1] + (1 - p[:, None]) * speaks[0]
    rest = votes - mean
    cov = rest.T @ rest / max(n, 1)
    spread = np.sqrt(np.maximum(np.diag(cov), 1e-12))
    out = cov / np.outer(spread, spread)
    out[out < least] = 0
    np.fill_diagonal(out, 1)
    return out


def fit_linear(rows: list[np.ndarray], target: np.ndarray, terms: int, rounds: int = 300, rate: float = 0.5, ridge: float = 2e-4) -> tuple[np.ndarray, float]:
    """Weights and bias of a logistic model over term indicators, by adaptive full gradients."""
    n = len(rows)
    at, col = np.repeat(np.arange(n), [len(r) for r in rows]), np.concatenate(rows) if n else np.empty(0, int)
    w, b = np.zeros(terms), 0.0
    sw, sb = np.full(terms, 1e-8), 1e-8
    for _ in range(rounds):
        z = np.bincount(at, w[col], n) + b
        gap = 1 / (1 + np.exp(-np.clip(z, -500, 500))) - target
        gw, gb = np.bincount(col, gap[at], terms) / max(n, 1) + ridge * w, gap.mean() if n else 0.0
        sw, sb = sw + gw**2, sb + gb**2
        w, b = w - rate * gw / np.sqrt(sw), b - rate * gb / np.sqrt(sb)
    return w, b


@dataclass
class Scorer:
    """Terms with their column, weights and bias of the linear model."""

    column: dict[str, int]
    weights: np.ndarray
    bias: float
    patterns: tuple[str, ...] = tuple(PATTERNS)

    def columns_of(self, text: str | None, memo: dict[str, tuple[int, ...]]) -> set[int]:
        if len(memo) > MEMO_WORDS:
            memo.clear()
        found: set[int] = set()
        for word in words_of(text):
            hit = memo.get(word)
            if hit is None:
                hit = memo[word] = tuple(self.column[t] for t in word_terms(word) if t in self.column)
            found.update(hit)
        if text is not None:
            found.update(self.column[f"\0{name}"] for name in self.patterns if PATTERNS[name].search(text))
        return found

    def score(self, texts: list[str | None], memo: dict[str, tuple[int, ...]]) -> np.ndarray:
        z = np.array([self.weights[list(c)].sum() if (c := self.columns_of(t, memo)) else 0.0 for t in texts]) + self.bias
        return 1 / (1 + np.exp(-np.clip(z, -500, 500)))


@dataclass
class Vocabulary:
    """Terms chosen from counts in toxic and other documents: ``place`` is a term's voter, ``columns`` are the terms of the linear model."""

    place: dict[str, int]
    columns: list[str]


def choose_terms(ones: dict[str, int], zeros: dict[str, int], n1: int, n0: int) -> Vocabulary:
    """Voters and columns from the numbers of toxic (``ones`` of ``n1``) and other documents with each term."""

    def lift(t: str) -> float:
        return float(np.log((ones[t] + 0.1) / (n1 + 1)) - np.log((zeros.get(t, 0) + 0.5) / (n0 + 1)))

    def evidence(t: str) -> float:
        """Likelihood ratio statistic of the term against no connection with the label."""
        k0 = zeros.get(t, 0)
        seen = np.array([[ones[t], n1 - ones[t]], [k0, n0 - k0]], float)
        expected = seen.sum(axis=1, keepdims=True) * seen.sum(axis=0) / seen.sum()
        return float(2 * (seen * np.log(np.maximum(seen, 1e-9) / np.maximum(expected, 1e-9))).sum())

    # a prefix that one whole word explains says no more than that word, and less exactly
    explained = {t for w, k in ones.items() if not w.endswith("+") for t in word_terms(w)[1:] if k >= 0.8 * ones.get(t, k)}
    frequent = {t: evidence(t) for t, k in ones.items() if t not in explained and k >= LEAST_SUPPORT and k > 2 * zeros.get(t, 0) * n1 / n0}
    strong = sorted((t for t, g in frequent.items() if g >= STRONG_EVIDENCE and ones[t] >= LEAST_PRECISION * (ones[t] + zeros.get(t, 0))), key=lambda t: (-frequent[t], t))
    # a prefix and its longer prefixes speak in the same documents: one of them votes
    seen: dict[tuple[int, int, str], str] = {}
    voters = [t for t in strong if seen.setdefault((ones[t], zeros.get(t, 0), t[:3]), t) == t]
    single, banded = voters[:SINGLE_VOTERS], voters[SINGLE_VOTERS:]
    place = {t: i for i, t in enumerate(single)} | {t: SINGLE_VOTERS + int(np.clip(lift(t), 0, 7)) for t in banded}
    rest = {t: g for t, g in frequent.items() if g >= WEAK_EVIDENCE and ones[t] >= 0.6 * (ones[t] + zeros.get(t, 0)) and t not in place}
    return Vocabulary(place, list(dict.fromkeys([*strong, *sorted(rest, key=lambda t: (-rest[t], t))])))


def fit_scorer(vocabulary: Vocabulary, documents: list[np.ndarray]) -> Scorer:
    """Label model and linear model; a document is the sorted columns of its terms and, behind them, of its patterns."""
    names, terms = tuple(PATTERNS), len(vocabulary.columns)
    column = {t: i for i, t in enumerate(vocabulary.columns)} | {f"\0{name}": terms + k for k, name in enumerate(names)}
    voter = np.full(len(column), -1)
    for t, i in vocabulary.place.items():
        voter[column[t]] = i
    voter[terms:] = SINGLE_VOTERS + 8 + np.arange(len(names))
    # the last voter speaks where the whole lexicon is silent
    votes = np.zeros((len(documents), SINGLE_VOTERS + 8 + len(names) + 1))
    for i, found in enumerate(documents):
        votes[i, voter[found][voter[found] >= 0]] = 1
    lexicon = votes[:, : SINGLE_VOTERS + 8].sum(axis=1)
    votes[:, -1] = lexicon == 0
    model = fit_label_model(votes, np.where(lexicon > 0, 0.9, 0.02), np.arange(votes.shape[1]) < votes.shape[1] - 1)
    scorer = Scorer(column, np.zeros(len(column)), 0.0)
    scorer.weights, scorer.bias = fit_linear(documents, model.posterior(votes), len(column))
    return scorer


def fit(sample: DataFrame) -> Scorer:
    """Voters, label model and linear model from ``sample (doc_id, text, label)``, one row per id, whose texts stay where they are."""
    context = sample.sparkSession.sparkContext

    def counted(label: int, known: dict[str, int] | None) -> dict[str, int]:
        sent = context.broadcast(known)

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            count: Counter[str] = Counter()
            memo: dict[str, list[str]] = {}
            for batch in slices(batches, 64):
                for text in batch.column(0).to_pylist():
                    if len(memo) > MEMO_WORDS:
                        memo.clear()
                    found: set[str] = set()
                    for word in words_of(text):
                        hit = memo.get(word)
                        if hit is None:
                            hit = memo[word] = [t for t in word_terms(word) if sent.value is None or t in sent.value]
                        found.update(hit)
                    count.update(found)
            names = list(count)
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([count[t] for t in names], pa.int64())], ["term", "n"])

        parts = sample.where(F.col("label") == label).select("text").mapInArrow(kernel, "term string, n long")
        total = parts.groupBy("term").agg(F.sum("n").alias("n"))
        got = (total.where(F.col("n") >= LEAST_SUPPORT) if known is None else total).toPandas()
        return dict(zip(got["term"], got["n"].astype(int), strict=True))

    sizes = {r["label"]: r["n"] for r in sample.groupBy("label").agg(F.count("*").alias("n")).collect()}
    # only terms of several toxic documents can become voters or columns: of the others' terms no count is needed
    ones = counted(1, None) if sizes.get(1) else {}
    zeros = counted(0, ones) if sizes.get(0) and ones else {}
    vocabulary = choose_terms(ones, zeros, max(1, sizes.get(1, 0)), max(1, sizes.get(0, 0)))
    columns = {t: i for i, t in enumerate(vocabulary.columns)} | {f"\0{name}": len(vocabulary.columns) + k for k, name in enumerate(PATTERNS)}
    reader = context.broadcast(Scorer(columns, np.zeros(len(columns)), 0.0))

    def numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo: dict[str, tuple[int, ...]] = {}
        for batch in slices(batches, 64):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([sorted(reader.value.columns_of(t, memo)) for t in batch.column(1).to_pylist()], pa.list_(pa.int32()))], ["doc_id", "found"])

    got = sample.select("doc_id", "text").mapInArrow(numbered, "doc_id long, found array<int>").toPandas().sort_values("doc_id")
    return fit_scorer(vocabulary, [np.asarray(x, int) for x in got["found"]])


def sampled_texts(plain: DataFrame, labels: DataFrame, label_col: str, sample_docs: int, seed: int) -> DataFrame:
    """``(doc_id, text, label)``: at most ``sample_docs`` rows; of several texts under one id that of the least hash."""
    wanted = F.broadcast(sample_ids(labels, label_col, HOLD_EVERY, HOLD_REST, sample_docs, seed))
    found = plain.where("text IS NOT NULL").join(wanted, "doc_id")
    return materialize(found.groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.max("label").alias("label")), "toxicity-sample")


def classify(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", sample_docs: int = SAMPLE_DOCS, threshold: float = THRESHOLD, seed: int = 0) -> DataFrame:
    """``(doc_id, held_out, score, predicted)``, one row per row of ``docs``.

    Null and empty texts get the score of a text without terms; rows that repeat
    get equal scores; a row without doc_id is scored and counts as not held out.
    Without labelled documents all scores are 0.5.  An empty table gives no
    rows; further columns are ignored.
    """
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    scorer = fit(sampled_texts(plain, labels, label_col, sample_docs, seed))
    sent = docs.sparkSession.sparkContext.broadcast(scorer)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo: dict[str, tuple[int, ...]] = {}
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sent.value.score(batch.column(1).to_pylist(), memo))], ["doc_id", "score"])

    scored = plain.mapInArrow(kernel, "doc_id long, score double")
    return scored.select("doc_id", held_out(HOLD_EVERY, HOLD_REST).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
