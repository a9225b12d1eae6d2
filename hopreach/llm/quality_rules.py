"""Quality rules as weak supervision.

Each rule votes good (1), bad (0) or abstains (-1) on a document. Over the documents that
pass the base rule (enough words, few repeated), expectation-maximisation estimates how often each rule is right on good and on bad documents from the counts of
vote patterns over the whole corpus (at most 3^rules patterns, however large the corpus),
and the posterior probability of "good" given a document's votes replaces a filter that
every rule must pass.

Counts are taken on bytes: words are runs of bytes other than ASCII white space.
Repeated five-word windows are found by hash and confirmed word by word.

Defined cases: null and empty texts have all counts 0 and fail the base rule; if no
document passes the base rule, none is kept; repeated rows are counted and returned each; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import ASCII_SPACE, Words, map_arrow, materialize, per_text, utf8

WINDOW = 5
KEEP_AT = 0.5
ROUNDS = 100

_SYMBOL = np.zeros(256, bool)
_SYMBOL[np.frombuffer(b"#*$%&|<>", np.uint8)] = True
_UPPER = np.zeros(256, bool)
_UPPER[0x41:0x5B] = True
_STOP = np.zeros(256, bool)
_STOP[np.frombuffer(b".!?", np.uint8)] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[0x30:0x3A] = True

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_digits", "n_stops", "n_distinct_words", "n_symbol_ends", "n_capital_words", "n_bangs")


def repeated_words(codes: np.ndarray, first: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Per text: words inside ``window``-word runs that the text has twice or more."""
    n, docs = len(codes), len(first) - 1
    if n < window:
        return np.zeros(docs, np.int64)
    doc = np.repeat(np.arange(docs), np.diff(first))
    inside = np.flatnonzero(doc[: n - window + 1] == doc[window - 1 :])
    if not len(inside):
        return np.zeros(docs, np.int64)
    mixed = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019)
    mixed ^= mixed >> np.uint64(29)
    key = doc[inside].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    for k in range(window):
        key = (key + mixed[inside + k]) * np.uint64(0xBF58476D1CE4E5B9)
        key ^= key >> np.uint64(32)
    order = np.argsort(key, kind="stable")
    at, key = inside[order], key[order]
    equal = key[1:] == key[:-1]
    pair = np.flatnonzero(equal)
    true = doc[at[pair]] == doc[at[pair + 1]]
    for k in range(window):
        true &= codes[at[pair] + k] == codes[at[pair + 1] + k]
    if not true.all():  # different windows under one hash: number the windows exactly
        _, key = np.unique(np.stack([doc[inside], *(codes[inside + k] for k in range(window))]), axis=1, return_inverse=True)
        order = np.argsort(key.ravel(), kind="stable")
        at, key = inside[order], key.ravel()[order]
        pair = np.flatnonzero(key[1:] == key[:-1])
    edge = np.zeros(n + 1, np.int64)
    twice = np.unique(np.concatenate([at[pair], at[pair + 1]]))
    edge[twice] += 1
    edge[twice + window] -= 1
    return per_text(np.cumsum(edge)[:n] > 0, first)


def _duplicate_lines(data: np.ndarray, offsets: np.ndarray, words: Words) -> np.ndarray:
    """Per text: lines with a word that equal an earlier line of the text."""
    breaks = np.flatnonzero(data == 0x0A)
    starts = np.concatenate([offsets[:-1], breaks + 1])
    doc = np.concatenate([np.arange(len(offsets) - 1), np.searchsorted(offsets, breaks, side="right") - 1])
    order = np.lexsort((starts, doc))
    starts, doc = starts[order], doc[order]
    nexts = np.append(breaks, len(data))
    stops = np.minimum(nexts[np.searchsorted(breaks, starts)], offsets[doc + 1])
    has = np.searchsorted(words.starts, stops) > np.searchsorted(words.starts, starts)
    starts, stops, doc = starts[has], stops[has], doc[has]
    raw = data.tobytes()
    found: dict[tuple[int, bytes], int] = {}
    out = np.zeros(len(offsets) - 1, np.int64)
    for d, a, b in zip(doc.tolist(), starts.tolist(), stops.tolist(), strict=True):
        line = (d, raw[a:b])
        if line in found:
            out[d] += 1
        else:
            found[line] = 1
    return out


def _count(run: pa.RecordBatch) -> pa.RecordBatch:
    data, offsets = utf8(run.column("text"))
    words = Words(data, offsets, ~ASCII_SPACE)
    codes, _ = words.encoded()
    point = (data & 0xC0) != 0x80
    kinds = np.zeros(len(codes), np.int64)
    if len(codes):
        doc = np.repeat(np.arange(run.num_rows), np.diff(words.first))
        _, at = np.unique(doc * (int(codes.max()) + 1) + codes, return_index=True)
        kinds[at] = 1
    symbol_end = _SYMBOL[data[words.ends - 1]] if len(words) else np.zeros(0, bool)
    running = np.concatenate([[0], np.cumsum(_UPPER[data])])
    capitals = running[words.ends] - running[words.starts]
    running = np.concatenate([[0], np.cumsum((data >= 0x61) & (data < 0x7B))])
    shouted = (capitals >= 2) & (running[words.ends] == running[words.starts])
    out = {
        "n_words": np.diff(words.first), "word_chars": per_text(point & ~ASCII_SPACE[data], offsets), "n_symbols": per_text(_SYMBOL[data], offsets),
        "n_dup_lines": _duplicate_lines(data, offsets, words), "n_repeat_words": repeated_words(codes, words.first), "n_upper": per_text(_UPPER[data], offsets),
        "n_digits": per_text(_DIGIT[data], offsets), "n_stops": per_text(_STOP[data], offsets), "n_distinct_words": per_text(kinds, words.first),
        "n_symbol_ends": per_text(symbol_end, words.first), "n_capital_words": per_text(shouted, words.first), "n_bangs": per_text(data == 0x21, offsets),
    }
    return pa.RecordBatch.from_arrays([run.column("doc_id"), *(pa.array(out[c], pa.int64()) for c in COUNTS)], ["doc_id", *COUNTS])


def counts(docs: DataFrame) -> DataFrame:
    """(doc_id, ``COUNTS``), a row for each document row."""
    schema = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS)
    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), lambda: _count, schema)


def _between(value: Column, bad_low: float, good_low: float, good_high: float, bad_high: float) -> Column:
    """Good inside the inner range, bad outside the outer one, no vote between them."""
    return F.when((value < bad_low) | (value > bad_high), 0).when((value >= good_low) & (value <= good_high), 1).otherwise(-1)


def rules() -> dict[str, Column]:
    """The votes, as expressions over ``COUNTS``. Limits follow published web-text filters."""
    words, chars = F.greatest("n_words", F.lit(1)), F.greatest("word_chars", F.lit(1))
    return {
        "symbols": _between(F.col("n_symbols") / words, 0, 0, 0.02, 0.1),
        "mean_word": _between(F.col("word_chars") / words, 3, 3.5, 8, 12),
        "capitals": _between(F.col("n_upper") / chars, 0, 0, 0.1, 0.3),
        "symbol_ends": _between(F.col("n_symbol_ends") / words, 0, 0, 0.02, 0.1),
        "shouting": _between(F.col("n_capital_words") / words, 0, 0, 0.05, 0.2),
        "bangs": _between(F.col("n_bangs") / words, 0, 0, 0.02, 0.1),
        "digits": _between(F.col("n_digits") / chars, 0, 0, 0.05, 0.2),
        "repeats": _between(F.col("n_repeat_words") / words, 0, 0, 0.05, 0.2),
        "lines": _between(F.col("n_dup_lines") / words, 0, 0, 0.002, 0.02),
        "stops": F.when(F.col("n_words") < 30, -1).otherwise(_between(F.col("n_stops") / words, 0.005, 0.02, 0.25, 0.5)),
        "variety": F.when(F.col("n_words") < 50, -1).otherwise(_between(F.col("n_distinct_words") / F.pow(words, F.lit(0.75)), 0.4, 0.8, 10, 10)),
    }


#: Belief before any document is seen: (bad, good, abstain) of a rule on bad and on good
#: documents. A bad document fails some rules and passes most others.
_BELIEF = np.array([[0.35, 0.45, 0.2], [0.03, 0.77, 0.2]])


class LabelModel:
    """Class balance and, per rule, the chance of each vote (bad, good, abstain) given the class."""

    def __init__(self, n_rules: int):
        self.balance = 0.8
        self.chance = np.tile(_BELIEF, (n_rules, 1, 1))

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        place = np.where(votes < 0, 2, votes)
        ratio = np.full(len(votes), np.log(self.balance) - np.log1p(-self.balance))
        for r in range(votes.shape[1]):
            ratio += np.log(self.chance[r, 1, place[:, r]]) - np.log(self.chance[r, 0, place[:, r]])
        return 1 / (1 + np.exp(-np.clip(ratio, -700, 700)))

    def fit(self, votes: np.ndarray, weight: np.ndarray, rounds: int = ROUNDS) -> LabelModel:
        place = np.where(votes < 0, 2, votes)
        for _ in range(rounds):
            good = self.posterior(votes)
            mass = np.stack([weight * (1 - good), weight * good])
            self.balance = float(np.clip(mass[1].sum() / weight.sum(), 0.01, 0.99))
            for r in range(votes.shape[1]):
                for c in (0, 1):
                    # One document's worth of belief keeps every chance above 0.
                    seen = np.bincount(place[:, r], mass[c], minlength=3) + _BELIEF[c]
                    self.chance[r, c] = seen / seen.sum()
        return self

    def accuracies(self) -> np.ndarray:
        """Per rule: the chance that a vote is right, given that it votes."""
        b = self.balance
        right = (1 - b) * self.chance[:, 0, 0] + b * self.chance[:, 1, 1]
        return right / ((1 - b) * self.chance[:, 0, :2].sum(1) + b * self.chance[:, 1, :2].sum(1))


def judge(docs: DataFrame, keep_at: float = KEEP_AT) -> DataFrame:
    """(doc_id, ``COUNTS``, a column for each vote, quality double, base_failed, kept)."""
    votes = rules()
    seen = materialize(counts(docs).select("*", *(v.cast("int").alias(f"vote_{k}") for k, v in votes.items())))
    names = [f"vote_{k}" for k in votes]
    base_failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    patterns = seen.groupBy(*names).agg(F.sum((~base_failed).cast("long")).alias("n")).collect()  # 3^rules rows at most
    if not sum(r.n for r in patterns):
        return seen.select("*", F.lit(0.0).alias("quality"), base_failed.alias("base_failed"), F.lit(False).alias("kept"))
    matrix = np.array([[r[c] for c in names] for r in patterns])
    model = LabelModel(len(names)).fit(matrix, np.array([r.n for r in patterns], float))
    quality = model.posterior(matrix)
    # A pattern as one number in base 3; its posterior is looked up in a table of 3^rules entries.
    table = np.zeros(3 ** len(names))
    for row, q in zip(matrix, quality, strict=True):
        table[sum(int(v + 1) * 3**i for i, v in enumerate(row))] = q
    number = sum(((F.col(c) + 1) * 3**i for i, c in enumerate(names)), F.lit(0))
    spark = docs.sparkSession
    posterior = spark.createDataFrame([(i, float(q)) for i, q in enumerate(table) if q], "__pattern int, quality double")
    return seen.withColumn("__pattern", number.cast("int")).join(F.broadcast(posterior), "__pattern", "left").drop("__pattern").select(*seen.columns, F.coalesce("quality", F.lit(0.0)).alias("quality")).select("*", base_failed.alias("base_failed")).select("*", (~F.col("base_failed") & (F.col("quality") >= keep_at)).alias("kept"))


def vote_patterns(n_rules: int) -> np.ndarray:
    """All vote patterns, for reports and tests."""
    return np.array(list(product((-1, 0, 1), repeat=n_rules)))
