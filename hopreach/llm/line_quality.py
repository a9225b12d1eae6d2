"""Quality classifier: a linear-chain conditional random field over lines.

Every line of a text is labelled good or bad from its own make-up (shares of capitals,
digits, symbols, stops, repeated words and so on) and that of its neighbours, and neighbouring labels
prefer to agree. Forward-backward gives each line's probability of being good; their mean,
weighted by line length, becomes the score of the document through a logistic curve
fitted on the same training documents (rising, so it keeps their order).

The model is fitted on the driver on at most ``TRAIN_ROWS`` labelled documents (chosen by
a hash of doc_id; every line of each), all of whose lines carry the document's label.
Scoring reads whole texts.

Two labels only, so a chain's messages are log odds: one number for each line.

Defined cases: a null or empty text is one empty line and is scored; with fewer than two
labels to learn from, every score is the share of label 1 (0.5 without labels);
repeated labels of a document count as the largest; repeated rows are scored each; extra
columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import ASCII_SPACE, Words, in_arrow, map_arrow, passes, utf8

TRAIN_ROWS = 4000
KEEP_AT = 0.3
STEPS, RATE, PENALTY = 250, 0.1, 1e-3

_CLASSES = ("other", "lower", "upper", "digit", "space", "symbol", "stop", "bang", "comma", "more", "lead")
_CLASS = np.zeros(256, np.int64)
_CLASS[0x61:0x7B], _CLASS[0x41:0x5B], _CLASS[0x30:0x3A] = 1, 2, 3
_CLASS[np.flatnonzero(ASCII_SPACE)] = 4
_CLASS[np.frombuffer(b"#*$%&|<>{}[]\\/~^_=+@", np.uint8)] = 5
_CLASS[np.frombuffer(b".?", np.uint8)], _CLASS[0x21] = 6, 7
_CLASS[np.frombuffer(b",;:", np.uint8)] = 8
_CLASS[0x80:0xC0], _CLASS[0xC0:] = 9, 10

OWN = ("one", "length", "upper", "digit", "symbol", "stops", "bangs", "commas", "foreign", "word_length", "symbol_words", "repeats", "empty")


class Lines:
    """Lines of a run of texts: bounds, lengths and features."""

    def __init__(self, column: pa.Array):
        data, offsets = utf8(column)
        breaks = np.flatnonzero(data == 0x0A)
        doc = np.concatenate([np.arange(len(offsets) - 1), np.searchsorted(offsets, breaks, side="right") - 1])
        starts = np.concatenate([offsets[:-1], breaks + 1])
        order = np.lexsort((starts, doc))
        starts, doc = starts[order], doc[order]
        n = len(starts)
        self.first = np.searchsorted(doc, np.arange(len(offsets)))
        self.size = np.diff(np.append(starts, len(data)))  # with its line break
        line = np.repeat(np.arange(n), self.size)
        k = len(_CLASSES)
        seen = np.bincount(line * k + _CLASS[data], minlength=n * k).reshape(n, k).astype(np.float64)
        c = {name: seen[:, i] for i, name in enumerate(_CLASSES)}
        words = Words(data, offsets, ~ASCII_SPACE)
        n_words = np.bincount(line[words.starts], minlength=n) if len(words) else np.zeros(n)
        odd = _CLASS[data[words.ends - 1]] == 5 if len(words) else np.zeros(0, bool)
        odd_words = np.bincount(line[words.starts[odd]], minlength=n) if odd.any() else np.zeros(n)
        codes, _ = words.encoded()
        home = line[words.starts] if len(words) else np.zeros(0, np.int64)
        again = (codes[1:] == codes[:-1]) & (home[1:] == home[:-1])
        repeats = np.bincount(home[1:][again], minlength=n) if again.any() else np.zeros(n)
        letters = c["lower"] + c["upper"] + c["lead"]
        solid, some = np.maximum(letters + c["digit"] + c["symbol"] + c["other"] + c["stop"] + c["bang"] + c["comma"], 1), np.maximum(n_words, 1)
        own = [np.ones(n), np.log1p(n_words) / 5, c["upper"] / np.maximum(letters, 1), c["digit"] / solid, c["symbol"] / solid, c["stop"] / some, c["bang"] / some, c["comma"] / some, c["lead"] / np.maximum(letters, 1), np.minimum(solid / some / 10, 3), odd_words / some, repeats / some, (n_words == 0).astype(float)]
        own = np.sqrt(np.maximum(np.stack(own, axis=1), 0))  # small shares count, large ones saturate
        same_before, same_after = np.zeros(n, bool), np.zeros(n, bool)
        same_before[1:] = doc[1:] == doc[:-1]
        same_after[:-1] = same_before[1:]
        before, after = np.zeros_like(own), np.zeros_like(own)
        before[1:], after[:-1] = own[:-1], own[1:]
        self.features = np.concatenate([own, before * same_before[:, None], after * same_after[:, None]], axis=1).astype(np.float32)
        self.weight = np.maximum(self.size, 1).astype(np.float64)


def chain(odds: np.ndarray, first: np.ndarray, agree: float) -> tuple[np.ndarray, np.ndarray]:
    """Forward and backward log odds of "good" for chains end to end; ``agree`` is the
    score of two neighbours with equal labels. Forward includes the line's own odds."""
    sizes = np.diff(first)
    order = np.argsort(-sizes, kind="stable")
    begin, sizes = first[:-1][order], sizes[order]
    ahead, back = odds.copy(), np.zeros_like(odds)
    longest = int(sizes.max(initial=0))
    active = np.searchsorted(-sizes, -np.arange(1, longest + 1), side="right")  # chains with more than t lines

    def passed(x: np.ndarray) -> np.ndarray:
        return np.logaddexp(x + agree, np.zeros_like(x)) - np.logaddexp(x, np.full_like(x, agree))

    for t in range(1, longest):
        at = begin[: active[t]] + t
        ahead[at] += passed(ahead[at - 1])
    for t in range(longest - 1, 0, -1):
        at = begin[: active[t]] + t
        back[at - 1] = passed(odds[at] + back[at])
    return ahead, back


def _probability(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -500, 500)))


def _log_odds(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-6, 1 - 1e-6)
    return np.log(p) - np.log1p(-p)


class LineField:
    """The fitted field: weights of the features, score of agreement."""

    def __init__(self, weights: np.ndarray, agree: float, constant: float | None = None):
        self.weights, self.agree, self.constant = weights, agree, constant
        self.slope, self.offset = 1.0, 0.0

    def calibrate(self, means: np.ndarray, labels: np.ndarray) -> LineField:
        """Fit the curve from mean line probability to score (a few Newton steps, slope kept positive)."""
        x, y = _log_odds(means), labels.astype(np.float64)
        for _ in range(50):
            p = _probability(self.slope * x + self.offset)
            w = p * (1 - p)
            slope = np.array([((p - y) * x).sum() + 0.1 * (self.slope - 1), (p - y).sum() + 0.1 * self.offset])
            bend = np.array([[(w * x * x).sum() + 0.1, (w * x).sum()], [(w * x).sum(), w.sum() + 0.1]])
            step = np.clip(np.linalg.solve(bend, slope), -1, 1)
            self.slope, self.offset = max(0.1, self.slope - step[0]), self.offset - step[1]
        return self

    @classmethod
    def fit(cls, features: np.ndarray, first: np.ndarray, labels: np.ndarray) -> LineField:
        """``labels``: one for each chain. Every chain counts as one, however long."""
        share = float(labels.mean()) if len(labels) else 0.5
        if len(set(labels.tolist())) < 2:
            return cls(np.zeros(features.shape[1] if features.ndim > 1 else 0), 0.0, share)
        x = features.astype(np.float64)
        sizes = np.diff(first)
        y = np.repeat(labels, sizes).astype(np.float64)
        part = np.repeat(1 / sizes, sizes) / len(labels)
        linked = np.ones(len(x), bool)
        linked[first[:-1]] = False  # lines with a line before them
        at = np.flatnonzero(linked)
        theta = np.zeros(x.shape[1] + 1)
        mean, square = np.zeros_like(theta), np.zeros_like(theta)
        for step in range(1, STEPS + 1):
            odds, agree = x @ theta[:-1], theta[-1]
            ahead, back = chain(odds, first, agree)
            good = _probability(ahead + back)
            a, c = ahead[at - 1], odds[at] + back[at]
            same = _probability(agree + np.logaddexp(0, a + c) - np.logaddexp(a, c))
            slope = np.append(x.T @ (part * (good - y)), (part[at] * (same - 1)).sum()) + PENALTY * theta
            slope[-1] += 0.05 * theta[-1]  # chains of one label alone would let it grow without end
            mean = 0.9 * mean + 0.1 * slope
            square = 0.999 * square + 0.001 * slope**2
            theta -= RATE * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.999**step)) + 1e-8)
        return cls(theta[:-1], float(theta[-1]))

    def means(self, features: np.ndarray, first: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Length-weighted mean probability of "good" for each chain."""
        ahead, back = chain(features @ self.weights, first, self.agree)
        chains = np.repeat(np.arange(len(first) - 1), np.diff(first))
        n = len(first) - 1
        return np.clip(np.bincount(chains, _probability(ahead + back) * weight, n) / np.bincount(chains, weight, n), 0, 1)

    def scores(self, lines: Lines) -> np.ndarray:
        """The score of each text."""
        if self.constant is not None:
            return np.full(len(lines.first) - 1, self.constant)
        return _probability(self.slope * _log_odds(self.means(lines.features, lines.first, lines.weight)) + self.offset)


def train(docs: DataFrame, labels: DataFrame, teach: Column, rows: int = TRAIN_ROWS) -> LineField:
    """Fit on at most ``rows`` documents with a quality label that ``teach`` (on doc_id) holds for."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where("doc_id is not null and quality is not null").where(teach)
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    sample = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    chosen = texts.join(F.broadcast(sample), "doc_id").select("doc_id", "quality", "text")

    def work(batches):
        for batch in batches:
            for run in passes(batch):
                lines = Lines(run.column("text"))
                table = np.concatenate([lines.features, lines.weight[:, None].astype(np.float32)], axis=1)
                blobs = [table[a:b].tobytes() for a, b in zip(lines.first[:-1], lines.first[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([run.column("doc_id"), run.column("quality"), pa.array(blobs, pa.binary())], ["doc_id", "quality", "lines"])

    got = sorted((r.doc_id, r.quality, bytes(r.lines)) for r in in_arrow(chosen, work, "doc_id long, quality int, lines binary").collect())[:rows]
    width = 3 * len(OWN) + 1
    chains = [np.frombuffer(b, np.float32).reshape(-1, width) for _, _, b in got]
    first = np.concatenate([[0], np.cumsum([len(c) for c in chains])]).astype(np.int64)
    table, quality = np.concatenate(chains) if chains else np.zeros((0, width)), np.array([q for _, q, _ in got], np.int64)
    model = LineField.fit(table[:, :-1], first, quality)
    return model if model.constant is not None else model.calibrate(model.means(table[:, :-1], first, table[:, -1].astype(np.float64)), quality)


def score(docs: DataFrame, model: LineField) -> DataFrame:
    """(doc_id, score), a row for each document row."""

    def step(run):
        return pa.RecordBatch.from_arrays([run.column("doc_id"), pa.array(model.scores(Lines(run.column("text"))), pa.float64())], ["doc_id", "score"])

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), lambda: step, "doc_id long, score double")


def keep_good(docs: DataFrame, model: LineField, keep_at: float = KEEP_AT) -> DataFrame:
    """The rows of ``docs`` whose text scores ``keep_at`` or more, with all their columns."""
    text = docs.columns.index("text")

    def work(batches):
        for batch in batches:
            for run in passes(batch):
                good = model.scores(Lines(run.column(text).cast(pa.string()))) >= keep_at
                yield run.filter(pa.array(good))

    return in_arrow(docs, work, docs.schema)
