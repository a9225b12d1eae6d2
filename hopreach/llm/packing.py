"""Best-fit packing by minimum bin slack.

Documents become token ids closed by an end id; only those longer than a sequence are cut.
What remains to be packed is a multiset of lengths from 1 to ``capacity``, so the plan is
made on the histogram of lengths, whose size no corpus can change: each bin takes the
longest length left and then the fullest combination of the lengths left, found by a
subset-sum over bit sets (one bit for each reachable sum), and the same combination is
repeated for as many bins as the counts allow. A plan has at most a few thousand
combinations. Every piece gets its rank among the pieces of its length (rank inside its
task plus an offset for the task) and reads its place off the plan.

Defined cases: a null or empty text is one piece of the end id alone; repeated rows are
packed each for itself; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import os
from array import array
from collections.abc import Callable
from functools import lru_cache
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopreach.llm.common import in_arrow, materialize, passes

CAPACITY = 2048
END_ID = 0

#: Distinct words whose ids a worker keeps (about 150 bytes each), and the longest word kept.
CACHE_WORDS, CACHE_LENGTH = 600_000, 48

#: Distinct pieces of words kept beside them.
CACHE_PIECES = 100_000

#: Fixed values of the vocabulary file: how its pre-tokenizer splits lower-case text.
#: Words are split many at a time, with a line break between two of them.
_SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+|\n")

#: Words of these characters alone are their own normal form after lower(); others go
#: through the tokenizer whole (as do those that may hold a special token).
_PLAIN = "^[!-;=-~\u00a1-\u00ac\u00ae-\u012f\u0131-\u017f]+$"


def vocabulary_file(name: str = "word_bpe_49k.json") -> str:
    from hopreach import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> dict[int, str]:
    """The printable stand-in of each byte: itself where printable, else the next code point from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    odd = (x for x in range(256) if x not in plain)
    return {x: chr(256 + i) for i, x in enumerate(odd)}


@lru_cache(maxsize=2)
def word_encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


class WordEncoder:
    """Token ids of texts for a tokenizer that drops white space: a text's ids are those
    of its words, so each distinct word is encoded once and kept (a cache, not a limit)."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model, self.letters, self.pieces = self.tokenizer.model, _byte_letters(), {}
        self._forget()

    def _forget(self) -> None:
        """Words by number, and their ids end to end in buffers that grow by doubling."""
        self.words, self.flat, self.bounds = {}, np.zeros(1 << 16, np.uint32), np.zeros(1 << 14, np.int64)

    def _add(self, ids: np.ndarray, sizes: np.ndarray) -> None:
        """The ids of more words, end to end, behind those of the words that are kept."""
        n, ends = len(self.words), self.bounds[len(self.words)] + np.cumsum(sizes)
        while len(self.bounds) <= n + len(sizes):
            self.bounds = np.concatenate([self.bounds, np.zeros_like(self.bounds)])
        self.bounds[n + 1 : n + 1 + len(sizes)] = ends
        first, last = int(self.bounds[n]), int(self.bounds[n + len(sizes)])
        while len(self.flat) < last:
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[first:last] = ids

    def _piece(self, piece: str) -> bytes:
        shown = piece if piece.isascii() else piece.encode("utf-8").decode("latin-1").translate(self.letters)
        return array("I", [x.id for x in self.model.tokenize(shown)]).tobytes()

    def _plain(self, words: list[str]) -> list[bytes]:
        """The ids, as bytes, of words that are their own normal form: all are split at once,
        and each distinct piece is encoded once."""
        if not words:
            return []
        pieces, known = _SPLIT.findall("\n".join(words).lower()), self.pieces
        more = {p: self._piece(p) for p in set(pieces).difference(known, "\n")}
        known.update(more)
        out, own = [], []
        for piece in pieces:
            if piece == "\n":
                out.append(own[0] if len(own) == 1 else b"".join(own))
                own = []
            else:
                own.append(known[piece])
        out.append(b"".join(own))
        for piece in more:
            if len(piece) > CACHE_LENGTH:
                del known[piece]
        if len(known) > CACHE_PIECES:
            self.pieces = {}
        return out

    def _encoded(self, words: pa.Array, of: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of words, end to end, and how many each word has; ``of`` are the same words."""
        plain = np.asarray(pc.match_substring_regex(words, _PLAIN))
        out = [b""] * len(of)
        simple = np.flatnonzero(plain).tolist()
        for i, ids in zip(simple, self._plain([of[i] for i in simple]), strict=True):
            out[i] = ids
        for i in np.flatnonzero(~plain).tolist():
            out[i] = np.array(self.tokenizer.encode(of[i], add_special_tokens=False).ids, np.uint32).tobytes()
        return np.frombuffer(b"".join(out), np.uint32), np.fromiter(map(len, out), np.int64, len(out)) // 4

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids end to end, and where each text's ids begin (n + 1)."""
        split = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
        if isinstance(split, pa.ChunkedArray):
            split = split.combine_chunks()
        bounds = split.offsets.to_numpy().astype(np.int64)
        coded = split.values.slice(bounds[0], bounds[-1] - bounds[0]).dictionary_encode()
        # Not ``to_pylist``, which makes an Arrow scalar of each word first.
        words, kept = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), len(self.words)
        known = np.fromiter(map(self.words.get, words, repeat(-1)), np.int64, len(words))
        # Words too long to keep are numbered last: the next pass overwrites them.
        long = np.asarray(pc.binary_length(coded.dictionary)) > CACHE_LENGTH
        new = np.flatnonzero(known < 0)
        new = new[np.argsort(long[new], kind="stable")]
        self._add(*self._encoded(coded.dictionary.take(pa.array(new)), [words[i] for i in new.tolist()]))
        known[new] = kept + np.arange(len(new))
        codes = known[coded.indices.to_numpy(zero_copy_only=False)] if len(coded) else np.zeros(0, np.int64)
        per_word = self.bounds[codes + 1] - self.bounds[codes]
        stops = np.concatenate([[0], np.cumsum(per_word)])
        ids = self.flat[np.arange(stops[-1]) + np.repeat(self.bounds[codes] - stops[:-1], per_word)]
        short = new[: len(new) - int(long[new].sum())]
        self.words.update(zip(map(words.__getitem__, short.tolist()), range(kept, kept + len(short)), strict=True))
        if len(self.words) > CACHE_WORDS:
            self._forget()
        return ids, stops[bounds - bounds[0]]


def pieces(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, digests: dict[str, Callable[[np.ndarray], int]] | None = None, keep_ids: bool = True) -> DataFrame:
    """Pieces of at most ``capacity`` ids: doc_id, piece, start, length, the token ids if
    kept, a long for each of ``digests`` (a function of the piece's ids), and the place
    among equal lengths inside the task (task, nth)."""
    path, digests = vocabulary or vocabulary_file(), digests or {}
    fields = [("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("task", pa.int32()), ("nth", pa.int64()), *((k, pa.int64()) for k in digests), *([("ids", pa.list_(pa.int32()))] if keep_ids else [])]

    def work(batches):
        encoder, task, seen = word_encoder(path), TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
        for batch in batches:
            for run in passes(batch):
                ids, bounds = encoder.ids(run.column("text"))
                out: list[list] = [[] for _ in fields]
                for d, key in enumerate(run.column("doc_id").to_pylist()):
                    own = np.append(ids[bounds[d] : bounds[d + 1]], np.uint32(END_ID))
                    for k, start in enumerate(range(0, len(own), capacity)):
                        part = own[start : start + capacity]
                        n = len(part)
                        row = [key, k, start, n, task, int(seen[n]), *(f(part) for f in digests.values())]
                        seen[n] += 1
                        for column, value in zip(out, row + [part.astype(np.int32)] * keep_ids, strict=True):
                            column.append(value)
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(out, fields, strict=True)], [n for n, _ in fields])

    names = {pa.int64(): "long", pa.int32(): "int"}
    schema = ", ".join(f"{n} {names.get(t, 'array<int>')}" for n, t in fields)
    return in_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), work, schema)


def fullest(lengths: list[int], counts: np.ndarray, room: int) -> list[tuple[int, int]]:
    """The combination of available lengths with the largest sum within ``room``, long
    lengths first: [(length, how many)]."""
    states, reach, mask = [], 1, (1 << (room + 1)) - 1
    for length in lengths:  # descending
        if length > room:
            continue
        states.append((length, reach))
        left, step = min(int(counts[length]), room // length), 1
        while left > 0:
            take = min(step, left)
            reach |= (reach << (length * take)) & mask
            left -= take
            step *= 2
        if reach >> room & 1:
            break
    at, chosen = reach.bit_length() - 1, []
    for length, before in reversed(states):
        k = 0
        while not before >> (at - k * length) & 1:
            k += 1
        if k:
            chosen.append((length, k))
            at -= k * length
    return chosen


def slack_plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, list[tuple[int, int]]]]:
    """Bins as (how many alike, [(length, how many in a bin)])."""
    counts = np.zeros(capacity + 1, np.int64)
    for length, n in histogram.items():
        counts[length] = n
    lengths, plan = sorted(histogram, reverse=True), []
    while lengths:
        longest = lengths[0]
        counts[longest] -= 1
        chosen = dict(fullest([x for x in lengths if counts[x]], counts, capacity - longest))
        counts[longest] += 1
        chosen[longest] = chosen.get(longest, 0) + 1
        bins = min(int(counts[x]) // k for x, k in chosen.items())
        for x, k in chosen.items():
            counts[x] -= bins * k
        plan.append((bins, sorted(chosen.items(), reverse=True)))
        lengths = [x for x in lengths if counts[x]]
    return plan


def _places(plan: list[tuple[int, list[tuple[int, int]]]]) -> dict[str, np.ndarray]:
    """The plan as ranges of ranks: from rank ``rank`` on, pieces of ``length`` fill bins
    from ``first`` on, ``each`` to a bin, behind ``offset`` ids."""
    rows, bins, used = [], 0, {}
    for n, chosen in plan:
        offset = 0
        for length, k in chosen:
            rows.append((length, used.get(length, 0), bins, k, offset))
            used[length] = used.get(length, 0) + n * k
            offset += length * k
        bins += n
    table = np.array(sorted(rows), np.int64).reshape(-1, 5)
    return {"key": (table[:, 0] << 48) | table[:, 1]} | {n: table[:, i] for i, n in enumerate(("length", "rank", "first", "each", "offset"))}


def pack(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, digests: dict[str, Callable[[np.ndarray], int]] | None = None, keep_ids: bool = True) -> DataFrame:
    """The columns of :func:`pieces` but task and nth, with sequence_id and offset."""
    cut = materialize(pieces(docs, capacity, vocabulary, digests, keep_ids))
    counts = cut.groupBy("length", "task").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    offsets = materialize(counts.withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0))))
    histogram = {r.length: r.n for r in offsets.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # ``capacity`` rows at most
    shared = docs.sparkSession.sparkContext.broadcast(_places(slack_plan(histogram, capacity)))

    @F.pandas_udf("sequence_id long, offset long")
    def place(length: pd.Series, rank: pd.Series) -> pd.DataFrame:
        p = shared.value
        length, rank = length.to_numpy(), rank.to_numpy()
        at = np.searchsorted(p["key"], (length << 48) | rank, side="right") - 1
        nth = rank - p["rank"][at]
        return pd.DataFrame({"sequence_id": p["first"][at] + nth // p["each"][at], "offset": p["offset"][at] + nth % p["each"][at] * length})

    ranked = cut.join(offsets.drop("n"), ["length", "task"]).withColumn("__at", place("length", F.col("base") + F.col("nth")))
    return ranked.select(*(c for c in cut.columns if c not in ("task", "nth")), "__at.sequence_id", "__at.offset")
