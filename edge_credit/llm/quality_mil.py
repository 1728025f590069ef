"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages of ``PASSAGE`` words. A passage is encoded from its words: shares of word shapes
(symbols, capitals, digits, lengths, sentence ends), how much it repeats itself, and a hashed sketch of the letters
that its words begin and end with. A gated attention layer weighs the passages, a tanh layer and a logistic
unit score their weighted sum; all weights are learned together from document labels alone.

Fitting takes at most ``per_class`` labelled training documents of each label, whole; scoring is a narrow map
over whole texts, without a shuffle; the model is a few thousand numbers and travels with the task.

Edge cases: a null or empty text is one empty passage; null, repeated or foreign labels are ignored or count
once; without labels of both kinds the score is the share of label 1 among the labels, or 0; a long text is a
bag of many passages and none is left out; repeated rows are scored alike; other columns are not read.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from edge_credit.llm.toxicity import bounded_sample, sigmoid

PASSAGE = 96
SHAPES = 14
HASHED = 10
WIDTH = SHAPES + HASHED + 4
DROP_SYMBOLS = str.maketrans("", "", "#*$%&|<>^~=_+\\@{}[]")
DIGIT = re.compile(r"\d").search
ENDS = (".", "!", "?")
EMPTY = [0.0] * HASHED


def word_vector(word: str) -> list[float]:
    """Shape flags of one raw token and a hashed sketch of the letters it begins and ends with."""
    n = len(word)
    letters = word.isalpha()
    bad = 0 if letters else n - len(word.translate(DROP_SYMBOLS))
    last = word[-1]
    v = [bad > 0, bad >= 3, word == "|", n > 1 and word.isupper(), word[0].isupper(), not letters and DIGIT(word) is not None, n <= 3, n > 8, n > 16, min(n, 40) / 10,
         last in ENDS, last == ",", word.endswith(("!!", "??")), not letters and word.upper() == word.lower(), *EMPTY]
    for part in (word[:2], word[-2:]):
        h = zlib.crc32(part.encode())
        v[SHAPES + h % HASHED] += 1.0 if h >> 16 & 1 else -1.0
    return v


class PassageEncoder:
    """Texts to passage vectors; remembers the vectors of at most ``remember`` raw tokens."""

    def __init__(self, remember: int = 1 << 18):
        self.remember, self.number = remember, {}
        self.vectors = np.zeros((1024, SHAPES + HASHED), np.float32)

    def numbers(self, words: list[str]) -> list[int]:
        got = list(map(self.number.get, words))
        if None in got:
            for i, n in enumerate(got):
                if n is None:
                    word = words[i]
                    n = self.number.get(word)
                    if n is None:
                        n = self.number[word] = len(self.number)
                        if n >= len(self.vectors):
                            self.vectors = np.concatenate([self.vectors, np.zeros_like(self.vectors)])
                        self.vectors[n] = word_vector(word)
                    got[i] = n
        return got

    def bags(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Passage vectors of all texts, one after the other, and the number of passages of each text."""
        if len(self.number) > self.remember:
            self.number = {}
        rows, counts = [], []
        for text in texts:
            numbers = np.array(self.numbers((text or "").split()), np.int64)
            n = len(numbers)
            if not n:
                rows.append(np.zeros((1, WIDTH), np.float32))
                counts.append(1)
                continue
            starts = np.arange(0, n, PASSAGE)
            sizes = np.diff(np.append(starts, n))
            mean = np.add.reduceat(self.vectors[numbers], starts, axis=0) / sizes[:, None]
            passage = np.repeat(np.arange(len(starts)), sizes)
            distinct = np.bincount(np.unique(passage << 32 | numbers) >> 32, minlength=len(starts)) / sizes
            again = np.bincount(passage[1:], numbers[1:] == numbers[:-1], len(starts)) / sizes
            rows.append(np.hstack([mean, distinct[:, None], again[:, None], np.log1p(sizes)[:, None] / 5, np.full((len(starts), 1), np.log1p(n) / 8)]).astype(np.float32))
            counts.append(len(starts))
        return np.concatenate(rows) if rows else np.zeros((0, WIDTH), np.float32), np.array(counts, np.int64)


class AttentionModel:
    """Encoder layer, gated attention and logistic output; plain arrays, fitted by Adam with hand-written gradients."""

    def __init__(self, hidden: int = 24, gate: int = 12, seed: int = 7):
        r = np.random.default_rng(seed)
        self.p = {"E": r.normal(0, 0.2, (WIDTH, hidden)), "e": np.zeros(hidden), "V": r.normal(0, 0.2, (hidden, gate)), "U": r.normal(0, 0.2, (hidden, gate)), "w": r.normal(0, 0.2, gate), "o": r.normal(0, 0.2, hidden), "b": np.zeros(1)}
        self.mean, self.scale = np.zeros(WIDTH), np.ones(WIDTH)
        self.prior: float | None = 0.0

    def forward(self, x: np.ndarray, counts: np.ndarray) -> dict:
        p = self.p
        h = np.tanh((x - self.mean) / self.scale @ p["E"] + p["e"])
        t, s = np.tanh(h @ p["V"]), sigmoid(h @ p["U"])
        raw = (t * s) @ p["w"]
        heads = np.cumsum(counts) - counts
        bag = np.repeat(np.arange(len(counts)), counts)
        a = np.exp(raw - np.maximum.reduceat(raw, heads)[bag])
        a /= np.add.reduceat(a, heads)[bag]
        z = np.add.reduceat(a[:, None] * h, heads, axis=0)
        return {"h": h, "t": t, "s": s, "a": a, "z": z, "bag": bag, "heads": heads, "logit": z @ p["o"] + p["b"][0]}

    def gradients(self, x: np.ndarray, f: dict, gap: np.ndarray) -> dict:
        """``gap``: derivative of the loss by each document's logit."""
        p, h, t, s, a, bag = self.p, f["h"], f["t"], f["s"], f["a"], f["bag"]
        dz = gap[:, None] * p["o"]
        da = (dz[bag] * h).sum(1)
        draw = a * (da - np.add.reduceat(a * da, f["heads"])[bag])
        dts = draw[:, None] * p["w"]
        dt, ds = dts * s * (1 - t**2), dts * t * s * (1 - s)
        dh = (a[:, None] * dz[bag] + dt @ p["V"].T + ds @ p["U"].T) * (1 - h**2)
        return {"E": ((x - self.mean) / self.scale).T @ dh, "e": dh.sum(0), "V": h.T @ dt, "U": h.T @ ds, "w": (t * s).T @ draw, "o": f["z"].T @ gap, "b": np.array([gap.sum()])}

    def fit(self, sample: list[tuple[str, int]], rounds: int = 250, rate: float = 0.02, decay: float = 1e-4) -> AttentionModel:
        y = np.array([label for _, label in sample], float)
        self.prior = float(y.mean()) if len(y) else 0.0
        if not 0 < y.sum() < len(y):
            return self
        x, counts = PassageEncoder().bags([t for t, _ in sample])
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-3
        share = np.where(y == 1, 0.5 / y.sum(), 0.5 / (len(y) - y.sum()))
        m, v = ({k: np.zeros_like(a) for k, a in self.p.items()} for _ in range(2))
        for step in range(1, rounds + 1):
            f = self.forward(x, counts)
            grads = self.gradients(x, f, share * (sigmoid(f["logit"]) - y))
            for k, g in grads.items():
                g = g + decay * self.p[k] * (k != "b")
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                self.p[k] = self.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        self.prior = None
        return self

    def score(self, x: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, dict | None]:
        if self.prior is not None:
            return np.full(len(counts), self.prior), None
        f = self.forward(x, counts)
        return sigmoid(f["logit"]), f


def fit_quality(documents: DataFrame, labels: DataFrame, per_class: int = 2000) -> AttentionModel:
    """Fit on at most ``per_class`` training documents of each label; held-out labels are never read."""
    return AttentionModel().fit(bounded_sample(documents, labels, "quality", per_class))


def score_quality(documents: DataFrame, model: AttentionModel, rows_at_once: int = 256) -> DataFrame:
    """``doc_id, score, passages, attention`` (the weight of each passage, in order) for every row."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = PassageEncoder()
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                part = batch.slice(at, rows_at_once)
                x, counts = encoder.bags(part.column(1).to_pylist())
                scores, f = model.score(x, counts)
                weights = f["a"] if f else np.repeat(1 / counts, counts)
                attention = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(weights, pa.float64()))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(scores, pa.float64()), pa.array(counts, pa.int64()), attention], ["doc_id", "score", "passages", "attention"])

    shape = f"doc_id {documents.schema['doc_id'].dataType.simpleString()}, score double, passages bigint, attention array<double>"
    return documents.selectExpr("doc_id", "cast(text as string) as text").mapInArrow(work, shape)
