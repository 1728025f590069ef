"""Toxic spans and document scores from a linear-chain conditional random field.

The chain runs over the tokens of a sentence with two states, clean and toxic. Labels are given for documents,
so the tokens to learn from are labelled first: a token of a toxic document is toxic if its word, or one of its
beginnings, is much more frequent in toxic documents than in clean ones. The field is then fitted to those tokens
by gradient ascent on the penalised conditional likelihood; its gradient is observed minus expected counts, the
latter from forward-backward marginals. At scoring, the same recursions yield each token's probability of being
toxic; runs of likely tokens are the offending spans, and a logistic model over sums of marginals, fitted on the
training documents, turns them into a document's score.

With two states one number carries a message (the log ratio of the states), so all sentences of a batch advance
together, one token a step, in vectorised code. Fitting takes at most ``per_class`` labelled documents of each
label, whole; scoring is a narrow map over whole texts, without a shuffle. The model (a bounded table of weights)
travels with the task.

Edge cases: null and empty texts have no token and get the score of a text without toxic tokens; labels that
are null, repeated or of unknown documents are ignored or count once; without labels of both kinds the score is
the share of label 1 among labels, or 0; repeated rows are scored alike; other columns are not read.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.llm.support import held_out

STRIP = ".,;:!?\"'()[]{}<>*#$%&|…„“”«»-_/\\"
SENTENCE_ENDS = (".", "!", "?")
BEGINNINGS = range(3, 8)


def features(word: str) -> list[str]:
    """A word's own name and its beginnings."""
    return [word, *(word[:n] + "~" for n in BEGINNINGS if len(word) > n)]


def bounded_sample(documents: DataFrame, labels: DataFrame, label: str, per_class: int, zeros: int | None = None) -> list[tuple[str, int]]:
    """Whole texts and labels of at most ``per_class`` training documents of each label (``zeros`` of label 0), chosen by a hash of
    their id; never more than that reaches the driver: of rows that share an id, the text that sorts first."""
    train = labels.where(F.col("doc_id").isNotNull() & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("y")).where(~held_out()).groupBy("doc_id").agg(F.max("y").alias("y"))
    picked = [train.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for y, n in ((0, zeros or per_class), (1, per_class))]
    chosen = F.broadcast(picked[0].unionByName(picked[1]))
    rows = documents.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(chosen, "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y")).collect()
    return sorted({(r.text, r.y) for r in rows})


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, steps: int = 30) -> np.ndarray:
    """Weights of a balanced, ridge-penalised logistic model by Newton's method; the last one is the intercept."""
    x = np.hstack([x, np.ones((len(x), 1))])
    share = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum())) * len(y)
    w = np.zeros(x.shape[1])
    penalty = ridge * np.eye(len(w))
    penalty[-1, -1] = 1e-9
    for _ in range(steps):
        p = sigmoid(x @ w)
        gradient = x.T @ (share * (y - p)) - penalty @ w
        curve = (x * (share * p * (1 - p) + 1e-9)[:, None]).T @ x + penalty
        step = np.linalg.solve(curve, gradient)
        w += step * min(1, 5 / max(1e-12, np.abs(step).max()))
    return w


def messages(emission: np.ndarray, lengths: np.ndarray, moves: np.ndarray, start: float) -> tuple[np.ndarray, np.ndarray]:
    """Forward and backward log ratios of the toxic state by token; the forward one holds the token's own emission.
    ``emission``: log ratio of the states by token, sentences one after the other; ``moves[i, j]``: score of going
    from state i to j; ``start``: log ratio at a sentence's head."""
    order = np.argsort(-lengths, kind="stable")
    sizes = lengths[order]
    heads = (np.cumsum(lengths) - lengths)[order]
    steps = int(sizes[0]) if len(sizes) else 0
    alive = np.searchsorted(-sizes, -np.arange(steps), side="left")  # sentences longer than each step
    ahead, back = np.empty(len(emission)), np.zeros(len(emission))
    message = None
    for t in range(steps):
        at = heads[: alive[t]] + t
        if t == 0:
            message = emission[at] + start
        else:
            m = message[: alive[t]]
            message = emission[at] + np.logaddexp(moves[0, 1], m + moves[1, 1]) - np.logaddexp(moves[0, 0], m + moves[1, 0])
        ahead[at] = message
    for t in range(steps - 2, -1, -1):
        at = heads[: alive[t + 1]] + t
        m = back[at + 1] + emission[at + 1]
        back[at] = np.logaddexp(moves[1, 0], m + moves[1, 1]) - np.logaddexp(moves[0, 0], m + moves[0, 1])
    return ahead, back


def marginals(emission: np.ndarray, lengths: np.ndarray, moves: np.ndarray, start: float) -> np.ndarray:
    """Each token's probability of the toxic state; arguments as for ``messages``."""
    return sigmoid(np.add(*messages(emission, lengths, moves, start)))


def expected_moves(emission: np.ndarray, ahead: np.ndarray, back: np.ndarray, moves: np.ndarray, later: np.ndarray) -> np.ndarray:
    """Expected number of moves from state i to j, (2, 2), summed over the tokens ``later`` that follow another one
    of their sentence: each one's pairwise marginals come from the forward ratio before it and the backward one after."""
    came, goes = ahead[later - 1], emission[later] + back[later]
    score = np.stack([np.full(len(later), moves[0, 0]), moves[0, 1] + goes, moves[1, 0] + came, moves[1, 1] + came + goes])
    share = np.exp(score - score.max(0, initial=-np.inf))
    return (share / share.sum(0)).sum(1).reshape(2, 2)


@dataclass
class ToxicField:
    """A fitted field: weights of features, transitions, and the document model over marginals."""

    weights: dict[str, float] = field(default_factory=dict)
    bias: float = -6.0
    moves: np.ndarray = field(default_factory=lambda: np.zeros((2, 2)))
    start: float = 0.0
    document: np.ndarray | None = None
    prior: float = 0.0

    def emission_of(self, word: str) -> float:
        get = self.weights.get
        total = self.bias + get(word, 0.0)
        for n in range(3, min(8, len(word))):
            total += get(word[:n] + "~", 0.0)
        return total

    def fit(self, sample: list[tuple[str, int]], rounds: int = 40, rate: float = 0.5, ridge: float = 1e-3, least: float = 0.02) -> ToxicField:
        y = np.array([label for _, label in sample], float)
        self.prior = float(y.mean()) if len(y) else 0.0
        if not 0 < y.sum() < len(y):
            return self
        texts = [[t.strip(STRIP) for t in text.lower().split()] for text, _ in sample]
        seen = {0: Counter(), 1: Counter()}
        for words, label in zip(texts, y, strict=True):
            seen[int(label)].update({f for word in set(words) for f in features(word)})
        kept, zeros = [], 0
        for i, label in enumerate(y):  # frequencies come from all, the field from as many clean texts as toxic ones, 500 at least
            zeros += label == 0
            if label == 1 or zeros <= max(500, y.sum()):
                kept.append(i)
        sample, texts, n1, n0, y = [sample[i] for i in kept], [texts[i] for i in kept], y.sum(), len(y) - y.sum(), y[kept]
        few = max(5, round(least * n1))
        odds = {f: (c + 0.1) / (n1 + 0.2) / ((seen[0][f] + 0.1) / (n0 + 0.2)) for f, c in seen[1].items() if c >= few}
        toxic = {f for f, o in odds.items() if o > 12}
        names = {f: i for i, f in enumerate(sorted(f for f in odds if odds[f] > 3 or seen[1][f] + seen[0][f] >= 4 * few))}
        rows, columns, golds, lengths, known = [], [], [], [], {}
        for (text, label), words in zip(sample, texts, strict=True):
            run = 0
            for raw, word in zip(text.split(), words, strict=True):
                if word not in known:
                    fs = features(word)
                    known[word] = ([names[f] for f in fs if f in names], bool(word) and any(f in toxic for f in fs))
                ids, bad = known[word]
                rows += [len(golds)] * len(ids)
                columns += ids
                golds.append(bad and label == 1)
                run += 1
                if raw.endswith(SENTENCE_ENDS):
                    lengths.append(run)
                    run = 0
            if run:
                lengths.append(run)
        rows, columns, gold, lengths = np.array(rows, np.int64), np.array(columns, np.int64), np.array(golds, float), np.array(lengths, np.int64)
        w, bias, start, moves = np.zeros(len(names)), -4.0, 0.0, np.zeros((2, 2))
        heads = np.cumsum(lengths) - lengths
        inner = np.ones(len(gold), bool)
        inner[heads] = False
        later = np.flatnonzero(inner)
        taken = np.bincount((2 * gold[later - 1] + gold[later]).astype(np.int64), minlength=4).reshape(2, 2)
        speed = np.zeros(len(names))
        weight = np.where(gold == 1, max(1.0, min(50.0, (gold == 0).sum() / max(1.0, gold.sum()) / 50)), 1.0)
        for _ in range(rounds):
            emission = bias + np.bincount(rows, w[columns], len(gold))
            ahead, back = messages(emission, lengths, moves, start)
            hoped = expected_moves(emission, ahead, back, moves, later)
            gap = weight * (gold - sigmoid(ahead + back))
            gradient = np.bincount(columns, gap[rows], len(w)) - ridge * len(gold) * w * 0.01
            speed += gradient**2
            w += rate * gradient / np.sqrt(speed + 1e-6)
            bias = max(-8.0, bias + rate * gap.sum() / (np.abs(gap).sum() + 1e-6) * 0.3)
            start += 0.1 * gap[heads].sum() / (np.abs(gap[heads]).sum() + 1e-6)
            moves = np.clip(moves + 0.05 * (taken - hoped) / (taken + hoped + 1), -4, 4)
        self.weights = {f: float(w[i]) for f, i in names.items() if abs(w[i]) > 1e-4}
        self.bias, self.start, self.moves = float(bias), float(start), moves
        scorer = FieldScorer(self)
        self.document = fit_logistic(np.array([scorer.summary(p) for p in scorer.probabilities([t for t, _ in sample])]), y)
        return self


class FieldScorer:
    """Scores texts with a field; remembers at most ``remember`` distinct raw tokens."""

    def __init__(self, model: ToxicField, remember: int = 1 << 19):
        self.model, self.remember = model, remember
        self.number: dict[str, int] = {}
        self.emission: list[float] = []
        self.ends: list[bool] = []

    def numbers(self, tokens: list[str]) -> list[int]:
        got = list(map(self.number.get, tokens))
        if None in got:
            for i, n in enumerate(got):
                if n is None:
                    token = tokens[i]
                    n = self.number.get(token)
                    if n is None:
                        n = self.number[token] = len(self.emission)
                        word = token.lower().strip(STRIP)
                        self.emission.append(self.model.emission_of(word) if word else self.model.bias)
                        self.ends.append(token.endswith(SENTENCE_ENDS))
                    got[i] = n
        return got

    def probabilities(self, texts: list[str]) -> list[np.ndarray]:
        """Marginals of the tokens of each text (split at white space)."""
        if len(self.number) > self.remember:
            self.number, self.emission, self.ends = {}, [], []
        numbers = [self.numbers((t or "").split()) for t in texts]
        sizes = np.array([len(n) for n in numbers], np.int64)
        if not sizes.sum():
            return [np.zeros(0) for _ in texts]
        flat = np.fromiter((i for n in numbers for i in n), np.int64, int(sizes.sum()))
        emission = np.array(self.emission)[flat]
        closes = np.array(self.ends)[flat]
        closes[np.cumsum(sizes)[sizes > 0] - 1] = True
        ends = np.flatnonzero(closes) + 1
        p = marginals(emission, np.diff(np.concatenate([[0], ends])), self.model.moves, self.model.start)
        return np.split(p, np.cumsum(sizes)[:-1])

    def summary(self, p: np.ndarray) -> list[float]:
        """What the document model sees: the peak of the marginals, and the total of those that stand out."""
        peak = float(p.max()) if len(p) else 0.0
        return [peak, float(np.log1p(p[p >= 0.25].sum())) if peak >= 0.25 else 0.0]

    def score(self, p: np.ndarray) -> float:
        if self.model.document is None:
            return self.model.prior
        return float(sigmoid(np.dot([*self.summary(p), 1.0], self.model.document)))

    def spans(self, text: str, p: np.ndarray) -> list[dict]:
        """Code-point spans of the runs of tokens that are more likely toxic than not."""
        found: list[dict] = []
        if not len(p) or p.max() < 0.5:
            return found
        at, last = 0, -2
        for i, token in enumerate(text.split()):
            begin = text.index(token, at)
            at = begin + len(token)
            if p[i] >= 0.5:
                if last == i - 1:
                    found[-1]["end"] = at
                    found[-1]["probability"] = max(found[-1]["probability"], float(p[i]))
                else:
                    found.append({"start": begin, "end": at, "probability": float(p[i])})
                last = i
        return found


def fit_field(documents: DataFrame, labels: DataFrame, per_class: int = 1000) -> ToxicField:
    """Fit on at most ``per_class`` toxic and three times as many clean training documents; held-out labels are
    never read."""
    return ToxicField().fit(bounded_sample(documents, labels, "toxic", per_class, 3 * per_class))


def score_documents(documents: DataFrame, model: ToxicField, rows_at_once: int = 256) -> DataFrame:
    """``doc_id, score, spans`` (start, end, probability) for every row."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = FieldScorer(model)
        span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("probability", pa.float64())]))
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                part = batch.slice(at, rows_at_once)
                texts = [t or "" for t in part.column(1).to_pylist()]
                found = scorer.probabilities(texts)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([scorer.score(p) for p in found], pa.float64()), pa.array([scorer.spans(t, p) for t, p in zip(texts, found, strict=True)], span)], ["doc_id", "score", "spans"])

    shape = f"doc_id {documents.schema['doc_id'].dataType.simpleString()}, score double, spans array<struct<start:bigint,end:bigint,probability:double>>"
    return documents.selectExpr("doc_id", "cast(text as string) as text").mapInArrow(work, shape)
