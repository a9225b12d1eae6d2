"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1 (drawn from its code point, so no table is
sent). The vector of a three-letter sequence binds, by elementwise product, the first
letter's vector rotated twice, the second's rotated once and the third's. A text's
vector bundles (sums) those of all its sequences, a language's prototype those of all its
training texts, and a text goes to the prototype with the largest cosine.

Bundling is linear: a text's vector is its sequence counts times the table of sequence
vectors, one matrix product for a run of texts. Prototypes are summed on the executors;
the driver receives one vector for each language.

Letters are what ``str.isalpha`` holds for, in lower case; a run of other characters, and
either end of a text, is one space, which is a symbol like a letter.

Defined cases: a null text and one without letters are ``und`` with score 0 and teach
nothing; rows with a null language teach nothing; with no training rows every text is
``und``; equal cosines go to the language first in order; repeated rows count each time;
extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import in_arrow, map_arrow, passes

DIMENSIONS = 1024
UNKNOWN = "und"
SEED = 20_240_607

#: Cells of one dense block of counts (texts times sequences).
BLOCK = 4_000_000

_SPACE = 0x20
_letters: np.ndarray | None = None


def _is_letter() -> np.ndarray:
    """For each code point: is it a letter?"""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)
    return _letters


def letter_vectors(points: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """The +1/-1 vector of each code point, the same in every process."""
    out = np.empty((len(points), dimensions), np.float32)
    for i, p in enumerate(points.tolist()):
        out[i] = np.random.default_rng((SEED, p)).integers(0, 2, dimensions) * 2 - 1
    return out


def sequence_vectors(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.roll(a, 2, axis=1) * np.roll(b, 1, axis=1) * c


class _Runs:
    """Letter sequences of a run of texts: symbols end to end, runs of other characters as one space."""

    def __init__(self, texts: list[str | None]):
        lower = [f" {(t or '').lower()} " for t in texts]
        sizes = np.fromiter(map(len, lower), np.int64, len(lower))
        points = np.frombuffer("".join(lower).encode("utf-32-le", "surrogatepass"), np.uint32)
        doc = np.repeat(np.arange(len(lower), dtype=np.int32), sizes)
        letter = _is_letter()[points]
        self.has = np.bincount(doc[letter], minlength=len(lower)) > 0
        symbol = np.where(letter, points, _SPACE).astype(np.uint32)
        keep = letter.copy()
        keep[:1] = True
        keep[1:] |= letter[:-1] | (doc[1:] != doc[:-1])  # the first of each run of others
        symbol, doc = symbol[keep], doc[keep]
        there = np.zeros(0x110000, bool)
        there[symbol] = True
        self.alphabet = np.flatnonzero(there)
        compact = (np.cumsum(there) - 1)[symbol]
        same = doc[2:] == doc[:-2]
        at = np.flatnonzero(same)
        n = len(self.alphabet)
        key = (compact[at] * n + compact[at + 1]) * n + compact[at + 2]
        if n**3 <= 1 << 24:
            seen = np.zeros(n**3, bool)
            seen[key] = True
            self.sequences = np.flatnonzero(seen)
            number = np.cumsum(seen) - 1
            self.code = number[key]
        else:
            self.sequences, self.code = np.unique(key, return_inverse=True)
        self.doc, self.n_docs = doc[at], len(lower)

    def blocks(self, table: np.ndarray):
        """(first text, sequence counts) of runs of texts, dense."""
        width = max(1, len(table))
        rows = max(1, BLOCK // width)
        for first in range(0, self.n_docs, rows):
            last = min(self.n_docs, first + rows)
            a, b = np.searchsorted(self.doc, [first, last])
            flat = (self.doc[a:b].astype(np.int64) - first) * width + self.code[a:b]
            yield first, np.bincount(flat, minlength=(last - first) * width)[: (last - first) * width].reshape(last - first, width)

    def vectors(self, bank: _Bank) -> np.ndarray:
        """The bundled vector of each text."""
        n = len(self.alphabet)
        letters = bank.of(self.alphabet)
        out = np.zeros((self.n_docs, letters.shape[1]), np.float64)
        for lo in range(0, len(self.sequences), 20_000):
            part = self.sequences[lo : lo + 20_000]
            table = sequence_vectors(letters[part // (n * n)], letters[part // n % n], letters[part % n])
            chosen = (self.code >= lo) & (self.code < lo + len(part))
            own = self if chosen.all() else _Part(self, chosen, lo)
            for first, counts in own.blocks(table):
                kind = np.float32 if counts.sum(axis=1).max(initial=0) < 1 << 24 else np.float64
                out[first : first + len(counts)] += counts.astype(kind) @ table.astype(kind)
        return out


class _Part(_Runs):
    def __init__(self, whole: _Runs, chosen: np.ndarray, lo: int):
        self.doc, self.code, self.n_docs = whole.doc[chosen], whole.code[chosen] - lo, whole.n_docs


class _Bank:
    """Letter vectors already drawn in this task."""

    def __init__(self, dimensions: int):
        self.dimensions, self.place, self.rows = dimensions, {}, np.empty((0, dimensions), np.float32)

    def of(self, points: np.ndarray) -> np.ndarray:
        new = [p for p in points.tolist() if p not in self.place]
        if new:
            self.place |= {p: len(self.place) + i for i, p in enumerate(new)}
            self.rows = np.concatenate([self.rows, letter_vectors(np.array(new), self.dimensions)])
        return self.rows[[self.place[p] for p in points.tolist()]]


def _texts(docs: DataFrame, *more: Column) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)


def prototypes(docs: DataFrame, teach: Column, dimensions: int = DIMENSIONS) -> tuple[list[str], np.ndarray]:
    """Languages in order, and the bundled vector of each over all rows that ``teach`` holds for."""
    rows = docs.where(teach).select(F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).where("lang is not null and text is not null")

    def work(batches):
        bank, sums = _Bank(dimensions), {}
        for batch in batches:
            for run in passes(batch):
                langs = run.column("lang").to_pylist()
                vectors = _Runs(run.column("text").to_pylist()).vectors(bank)
                names, code = np.unique(langs, return_inverse=True)
                for i, name in enumerate(names.tolist()):
                    sums[name] = sums.get(name, 0) + vectors[code == i].sum(axis=0)
        for name, vector in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([name] * dimensions), pa.array(np.arange(dimensions), pa.int32()), pa.array(vector, pa.float64())], ["lang", "at", "value"])

    parts = in_arrow(rows, work, "lang string, at int, value double")
    summed = parts.groupBy("lang", "at").agg(F.sum("value").alias("value")).collect()  # ``dimensions`` for each language
    names = sorted({r.lang for r in summed})
    out = np.zeros((len(names), dimensions))
    place = {n: i for i, n in enumerate(names)}
    for r in summed:
        out[place[r.lang], r["at"]] = r.value
    return names, out


def identify(docs: DataFrame, teach: Column, dimensions: int = DIMENSIONS) -> DataFrame:
    """(doc_id, lang_pred, score): the language of every row, learnt from the rows that
    ``teach`` holds for. The score is the cosine with the chosen prototype, at least 0."""
    names, vectors = prototypes(docs, teach, dimensions)
    norms = np.linalg.norm(vectors, axis=1)
    known = norms > 0
    names, unit = [n for n, k in zip(names, known, strict=True) if k], (vectors[known].T / norms[known]).T

    def make():
        bank = _Bank(dimensions)

        def step(run):
            runs = _Runs(run.column("text").to_pylist())
            bundled = runs.vectors(bank) if names else np.zeros((run.num_rows, dimensions))
            length = np.linalg.norm(bundled, axis=1)
            cosine = bundled @ unit.T / np.maximum(length, 1e-9)[:, None] if names else np.zeros((run.num_rows, 1))
            best = cosine.argmax(axis=1)
            score = np.clip(cosine[np.arange(len(best)), best], 0, 1)
            pred = [names[b] if names and has else UNKNOWN for b, has in zip(best.tolist(), runs.has.tolist(), strict=True)]
            score = np.where(runs.has, score, 0.0)
            return pa.RecordBatch.from_arrays([run.column("doc_id"), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

        return step

    return map_arrow(_texts(docs), make, "doc_id long, lang_pred string, score double")
