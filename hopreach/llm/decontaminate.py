"""Benchmark decontamination by a prefix-filtered set join with exact verification.

An item's windows are its runs of ``window`` consecutive words (a shorter item is one
window). A window occurs in a document only if all its shingles do, so the containment
threshold is 1 and the necessary prefix of a window, its shingles ordered by rarity over
the whole corpus, is its rarest shingle. Documents are probed with those rarest shingles
only; a candidate must fit between the ends of the document (length and positional
bounds) and is then compared word by word.

The same steps run in two physical forms that give the same rows: the index of windows
goes to every task while the benchmark is at most ``broadcast_bytes`` long, else rarest
shingles of windows and shingles of documents are joined in a shuffle.

Defined cases: null or wordless texts have no words and no hits; a null item_id marks
words but is not listed; equal items are listed under each of their ids; repeated
document rows give repeated result rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import Words, column, in_arrow, map_arrow, materialize, passes, per_text, utf8

WINDOW = 10

#: Benchmark text bytes up to which the window index is sent to every task.
BROADCAST_BYTES = 32 << 20

#: Log of the bits in the filter of benchmark shingles that goes to every task (4 MB).
FILTER_BITS = 25
_SHIFTS = (0, 19, 38)
_MIX = np.uint64(0x9E3779B97F4A7C15)

#: Digits, letters and every byte of a non-ASCII character make words.
_WORD = np.zeros(256, bool)
_WORD[0x30:0x3A] = _WORD[0x61:0x7B] = _WORD[0x41:0x5B] = True
_WORD[0x80:] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 32

RESULT = "doc_id long, n_words long, n_hit long, items array<long>, hit_runs array<struct<first:long,last:long>>"


def _words(column: pa.Array) -> Words:
    data, offsets = utf8(column)
    return Words(_LOWER[data], offsets, _WORD)


class WindowIndex:
    """Distinct windows of a benchmark over a vocabulary numbered from 0."""

    def __init__(self, item_ids: list, texts: pa.Array, window: int = WINDOW):
        words = _words(texts)
        codes, vocabulary = words.encoded()
        self.vocabulary, self.pad = vocabulary, len(vocabulary)
        owners: dict[tuple[int, ...], set] = {}
        for i, item in enumerate(item_ids):
            own = codes[words.first[i] : words.first[i + 1]].tolist()
            for at in range(max(1, len(own) - window + 1) if own else 0):
                owners.setdefault(tuple(own[at : at + window]), set()).add(item)
        self.windows = list(owners)
        self.owners = [sorted(x for x in owners[w] if x is not None) for w in self.windows]
        self.lengths = np.array([len(w) for w in self.windows], np.int64)
        self.table = np.full((len(self.windows), window), -9, np.int64)
        for i, w in enumerate(self.windows):
            self.table[i, : len(w)] = w
        self.shingles = np.unique(np.concatenate([np.array(self._shingles(w), np.int64) for w in self.windows])) if self.windows else np.zeros(0, np.int64)

    def _shingles(self, w: tuple[int, ...]) -> list[int]:
        """Neighbouring words as one number; a window of one word has the word and a pad."""
        base = self.pad + 1
        return [a * base + b for a, b in zip(w, w[1:], strict=False)] or [w[0] * base + self.pad]

    def probe_by(self, counts: np.ndarray) -> None:
        """Choose each window's rarest shingle, given the corpus count of ``self.shingles``."""
        keys, offs = [], []
        for w in self.windows:
            own = np.array(self._shingles(w), np.int64)
            at = int(np.argmin(counts[np.searchsorted(self.shingles, own)]))
            keys.append(own[at])
            offs.append(at)
        order = np.argsort(np.array(keys, np.int64), kind="stable")
        sorted_keys = np.array(keys, np.int64)[order]
        self.anchors, self.begin = np.unique(sorted_keys, return_index=True)
        self.begin = np.append(self.begin, len(order))
        self.by_anchor, self.anchor_at = order, np.array(offs, np.int64)[order]

    def numbers(self, words: Words) -> np.ndarray:
        """The vocabulary number of each word, -1 for words no item has."""
        codes, distinct = words.encoded()
        known = pc.fill_null(pc.index_in(distinct, value_set=self.vocabulary), -1)
        return np.asarray(known, np.int64)[codes] if len(codes) else codes

    def found(self, numbers: np.ndarray, first: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Word positions whose shingle is among the sorted ``keys``, and its place there."""
        if not len(keys) or not len(numbers):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        base = self.pad + 1
        pair = (numbers[:-1] >= 0) & (numbers[1:] >= 0)
        ends = first[1:-1] - 1
        pair[ends[(ends >= 0) & (ends < len(pair))]] = False
        at = np.flatnonzero(pair)
        shingle = numbers[at] * base + numbers[at + 1]
        if (self.lengths == 1).any():
            single = np.flatnonzero(numbers >= 0)
            at, shingle = np.concatenate([at, single]), np.concatenate([shingle, numbers[single] * base + self.pad])
        place = np.minimum(np.searchsorted(keys, shingle), len(keys) - 1)
        hit = keys[place] == shingle
        return at[hit], place[hit]

    def occurrences(self, numbers: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All (window, first word position) that occur, verified."""
        at, place = self.found(numbers, first, self.anchors)
        out: list[tuple[np.ndarray, np.ndarray]] = []
        many = (self.begin[1:] - self.begin[:-1])[place]
        for cut in np.array_split(np.arange(len(at)), int(many.sum()) // 1_000_000 + 1):
            reps = many[cut]
            total = int(reps.sum())
            if not total:
                continue
            inner = np.arange(total) - np.repeat(np.cumsum(reps) - reps, reps)
            slot = np.repeat(self.begin[:-1][place[cut]], reps) + inner
            window, start = self.by_anchor[slot], np.repeat(at[cut], reps) - self.anchor_at[slot]
            length = self.lengths[window]
            doc = np.searchsorted(first, np.repeat(at[cut], reps), side="right") - 1
            ok = (start >= first[doc]) & (start + length <= first[doc + 1])
            window, start, length = window[ok], start[ok], length[ok]
            same = np.ones(len(window), bool)
            for j in range(self.table.shape[1]):
                inside = np.flatnonzero(same & (j < length))
                same[inside] = numbers[start[inside] + j] == self.table[window[inside], j]
            out.append((window[same], start[same]))
        if not out:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate([x[0] for x in out]), np.concatenate([x[1] for x in out])


def _result(ids: pa.Array, n_words: np.ndarray, n_hit: np.ndarray, items: list, runs: list) -> pa.RecordBatch:
    run = pa.struct([("first", pa.int64()), ("last", pa.int64())])
    return pa.RecordBatch.from_arrays([ids.cast(pa.int64()), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(items, pa.list_(pa.int64())), pa.array(runs, pa.list_(run))], ["doc_id", "n_words", "n_hit", "items", "hit_runs"])


def _covered(starts: np.ndarray, lengths: np.ndarray, n: int) -> np.ndarray:
    edge = np.bincount(starts, minlength=n + 1)[: n + 1] - np.bincount(starts + lengths, minlength=n + 1)[: n + 1]
    return np.cumsum(edge)[:n] > 0


def _runs(covered: np.ndarray) -> list[dict]:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], covered.view(np.int8), [0]])))
    return [{"first": int(a), "last": int(b) - 1} for a, b in zip(edge[::2], edge[1::2], strict=True)]


def shingle_counts(docs: DataFrame, index: WindowIndex) -> np.ndarray:
    """Occurrences in the whole corpus of each shingle of the benchmark."""

    def work(batches):
        total = np.zeros(len(index.shingles), np.int64)
        for batch in batches:
            for run in passes(batch):
                words = _words(run.column("text"))
                _, place = index.found(index.numbers(words), words.first, index.shingles)
                total += np.bincount(place, minlength=len(total))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(total[some], pa.int64())], ["shingle", "n"])

    rows = in_arrow(docs.select(F.col("text").cast("string").alias("text")), work, "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    counts = np.zeros(len(index.shingles), np.int64)
    for shingle, n in rows.collect():  # at most one row for each benchmark shingle
        counts[shingle] = n
    return counts


def _items(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null")


def _index(docs: DataFrame, benchmark: DataFrame, window: int, broadcast_bytes: int) -> WindowIndex | None:
    """The index of the benchmark's windows with rarity taken from ``docs``; None if the
    benchmark is too long to send to every task."""
    items = _items(benchmark)
    if items.agg(F.coalesce(F.sum(F.octet_length("text") + 16), F.lit(0))).first()[0] > broadcast_bytes:
        return None
    rows = items.collect()  # of checked size
    index = WindowIndex([r.item_id for r in rows], pa.array([r.text for r in rows], pa.string()), window)
    if index.windows:
        index.probe_by(shingle_counts(docs, index))
    return index


def find_hits(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """One row per document: words, words inside benchmark windows, the items found, and
    the hit runs as word positions. Rows: ``RESULT``."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    index = _index(docs, benchmark, window, broadcast_bytes)
    if index is None:
        return _shuffled(docs, _items(benchmark), window)
    if not index.windows:
        return map_arrow(docs, lambda: lambda run: _result(run.column("doc_id"), np.diff(_words(run.column("text")).first), np.zeros(run.num_rows), [[]] * run.num_rows, [[]] * run.num_rows), RESULT)
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def make():
        index = shared.value

        def step(run):
            words = _words(run.column("text"))
            first = words.first
            found, start = index.occurrences(index.numbers(words), first)
            covered = _covered(start, index.lengths[found], len(words))
            items: list[list] = [[] for _ in range(run.num_rows)]
            runs: list[list] = [[] for _ in range(run.num_rows)]
            doc = np.searchsorted(first, start, side="right") - 1
            for d, w in np.unique(np.stack([doc, found]), axis=1).T.tolist():
                items[d].extend(index.owners[w])
            for d in np.unique(doc).tolist():
                items[d] = sorted(set(items[d]))
                runs[d] = _runs(covered[first[d] : first[d + 1]])
            return _result(run.column("doc_id"), np.diff(first), per_text(covered, first), items, runs)

        return step

    return map_arrow(docs, make, RESULT)


def _keys(words: Words, single: bool) -> tuple[np.ndarray, np.ndarray]:
    """(word position, key) of every shingle of two neighbouring words of one text, and with
    ``single`` of every word alone. Keys are hashes: what they bring together is verified."""
    codes, distinct = words.encoded()
    own = np.array([xxhash.xxh64_intdigest(w) for w in distinct.to_pylist()], np.uint64)[codes]
    at = np.arange(max(len(own) - 1, 0))
    ends = words.first[1:-1] - 1
    inside = np.ones(len(at), bool)
    inside[ends[(ends >= 0) & (ends < len(at))]] = False
    at = at[inside]
    keys = (own[at] * _MIX) ^ own[at + 1] if len(at) else np.zeros(0, np.uint64)
    if single:
        at, keys = np.concatenate([at, np.arange(len(own))]), np.concatenate([keys, own * _MIX])
    return at, keys.view(np.int64)


def _probes(key):
    """The bits of a key in a filter; ``key`` is a numpy array or a column."""
    if isinstance(key, np.ndarray):
        return [((key.view(np.uint64) >> np.uint64(shift)) & np.uint64((1 << FILTER_BITS) - 1)).astype(np.int64) for shift in _SHIFTS]
    return [F.shiftrightunsigned(key, shift).bitwiseAND(F.lit((1 << FILTER_BITS) - 1)) for shift in _SHIFTS]


def _filter(keys: DataFrame) -> np.ndarray:
    """A bit filter of the column ``key``: ``2 ** FILTER_BITS`` bits whatever the number of keys."""
    bits = keys.select(F.explode(F.array(*_probes(F.col("key")))).alias("bit"))
    rows = bits.groupBy(F.shiftright("bit", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(bit & 63 as int))")).alias("bits")).toArrow()  # 2 ** (FILTER_BITS - 6) rows at most
    out = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    out[rows.column("word").to_numpy()] = rows.column("bits").to_numpy()
    return out


def _passes_filter(keys: np.ndarray, bits: np.ndarray) -> np.ndarray:
    ok = np.ones(len(keys), bool)
    for bit in _probes(keys):
        ok &= (bits[bit >> 6] >> (bit & 63)) & 1 == 1
    return ok


def _windows_of(items: DataFrame, window: int) -> DataFrame:
    """(content, n, keys, owners): each distinct window, the keys of its shingles in order,
    and the items that hold it."""

    def work(batches):
        for batch in batches:
            for run in passes(batch, limit=1 << 20):
                words = _words(run.column("text"))
                own, first = [w.decode("utf-8") for w in words.array().to_pylist()], words.first
                at, keys = _keys(words, False)
                alone = _keys(words, True)[1][len(at) :]
                pair = np.zeros(len(own), np.int64)
                pair[at] = keys
                rows: list[tuple] = []
                for d, item in enumerate(run.column("item_id").to_pylist()):
                    a, b = int(first[d]), int(first[d + 1])
                    n = min(window, b - a)
                    for i in range(a, b - n + 1) if n else ():
                        rows.append((item, " ".join(own[i : i + n]), n, pair[i : i + n - 1].tolist() if n > 1 else [int(alone[i])]))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.string(), pa.int32(), pa.list_(pa.int64())))], ["item_id", "content", "n", "keys"])

    rows = in_arrow(items.select("item_id", "text"), work, "item_id long, content string, n int, keys array<long>")
    return materialize(rows.groupBy("content").agg(F.first("n").alias("n"), F.first("keys").alias("keys"), F.collect_set("item_id").alias("owners")))


def _corpus_counts(docs: DataFrame, bits: np.ndarray, single: bool) -> DataFrame:
    """(key, count) over all documents of the shingles that pass the filter."""
    shared = docs.sparkSession.sparkContext.broadcast(bits)

    def work(batches):
        for batch in batches:
            for run in passes(batch):
                _, keys = _keys(_words(run.column("text")), single)
                some, n = np.unique(keys[_passes_filter(keys, shared.value)], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(n, pa.int64())], ["key", "count"])

    return in_arrow(docs.select("text"), work, "key long, count long").groupBy("key").agg(F.sum("count").alias("count"))


def _spots(docs: DataFrame, bits: np.ndarray, single: bool, window: int) -> DataFrame:
    """(k1, k2, at, key, near, before): shingles of documents that pass the filter of the
    prefixes, with all words a window around them can hold, ``before`` of them in front."""
    shared = docs.sparkSession.sparkContext.broadcast(bits)
    names = ["k1", "k2", "at", "key", "near", "before"]
    types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.string()), pa.int32())

    def work(batches):
        for batch in batches:
            for run in passes(batch, limit=1 << 20):
                words = _words(run.column("text"))
                at, keys = _keys(words, single)
                hit = _passes_filter(keys, shared.value)
                at, keys, first = at[hit], keys[hit], words.first
                doc = np.searchsorted(first, at, side="right") - 1
                low, high = np.maximum(first[doc], at - window + 2), np.minimum(first[doc + 1], at + window)
                k1, k2 = (run.column(k).to_numpy(zero_copy_only=False)[doc] for k in ("k1", "k2"))
                data = words.data.tobytes()
                for cut in range(0, len(at), 20_000):
                    part = slice(cut, cut + 20_000)
                    near = [[data[words.starts[i] : words.ends[i]].decode("utf-8") for i in range(a, b)] for a, b in zip(low[part].tolist(), high[part].tolist(), strict=True)]
                    values = k1[part], k2[part], (at - first[doc])[part], keys[part], near, (at - low)[part]
                    yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(values, types, strict=True)], names)

    return in_arrow(docs.select("k1", "k2", "text"), work, "k1 long, k2 int, at long, key long, near array<string>, before int")


def _shuffled(docs: DataFrame, items: DataFrame, window: int) -> DataFrame:
    """The same method and rows for a benchmark of any size: keys meet in shuffles. A bit filter
    of fixed size keeps shingles the benchmark lacks out of them; what passes it by chance finds
    no partner. Rows equal in doc_id and text are one text and get equal results."""
    docs = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("k1"), F.hash("text").alias("k2"))
    windows = _windows_of(items, window)
    single = not windows.where("n = 1").isEmpty()
    shingles = windows.select("content", F.posexplode("keys").alias("offset", "key"))
    counts = _corpus_counts(docs, _filter(shingles.select("key").distinct()), single)
    # By rarity over all documents; the necessary prefix at containment 1 is the rarest shingle.
    rarest = shingles.join(counts, "key", "left").groupBy("content").agg(F.min(F.struct(F.coalesce("count", F.lit(0)).alias("count"), "offset", "key")).alias("a"))
    prefixes = materialize(windows.join(rarest, "content").where("a.count > 0").select(F.col("a.key").alias("key"), F.col("a.offset").alias("offset"), "n", "content", "owners"))
    spots = _spots(docs, _filter(prefixes.select("key").distinct()), single, window)
    fits = (F.col("before") >= F.col("offset")) & (F.size("near") >= F.col("before") - F.col("offset") + F.col("n"))
    found = spots.join(prefixes, "key").where(fits)
    found = found.where(F.array_join(F.expr("slice(near, greatest(before - offset, 0) + 1, n)"), " ") == F.col("content"))
    hits = found.groupBy("k1", "k2").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("owners")))).alias("items"), F.collect_set(F.struct((F.col("at") - F.col("offset")).alias("at"), F.col("n").cast("long").alias("n"))).alias("spots"))

    def mark(batches):
        for batch in batches:
            spots = batch.column("spots").to_pylist()
            runs, n_hit = [], []
            for s in spots:
                start, length = np.array([x["at"] for x in s]), np.array([x["n"] for x in s])
                covered = _covered(start, length, int((start + length).max()))
                runs.append(_runs(covered))
                n_hit.append(int(covered.sum()))
            yield pa.RecordBatch.from_arrays([batch.column("k1"), batch.column("k2"), pa.array(n_hit, pa.int64()), batch.column("items"), pa.array(runs, pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())])))], ["k1", "k2", "n_hit", "items", "hit_runs"])

    marked = in_arrow(hits, mark, "k1 long, k2 int, n_hit long, items array<long>, hit_runs array<struct<first:long,last:long>>")
    counted = map_arrow(docs, lambda: _counted, "k1 long, k2 int, doc_id long, n_words long")
    return counted.join(marked, ["k1", "k2"], "left").select("doc_id", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<long>")).alias("items"), F.coalesce("hit_runs", F.array().cast("array<struct<first:long,last:long>>")).alias("hit_runs"))


def _counted(run: pa.RecordBatch) -> pa.RecordBatch:
    n = np.diff(_words(run.column("text")).first)
    return pa.RecordBatch.from_arrays([run.column("k1"), run.column("k2"), run.column("doc_id"), pa.array(n, pa.int64())], ["k1", "k2", "doc_id", "n_words"])


def clean_documents(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """The rows of ``docs`` no benchmark window occurs in, with all their columns."""
    index = _index(docs, benchmark, window, broadcast_bytes)
    if index is None:
        keyed = docs.select(F.struct(*(column(docs, c) for c in docs.columns)).alias("row"), F.xxhash64("text").alias("key"))
        flagged = find_hits(docs.select(F.xxhash64("text").alias("doc_id"), "text"), benchmark, window, broadcast_bytes).where("n_hit > 0").select(F.col("doc_id").alias("key")).distinct()
        return keyed.join(flagged, "key", "left_anti").select("row.*")
    if not index.windows:
        return docs
    shared = docs.sparkSession.sparkContext.broadcast(index)
    # Plain names on the way: mapInArrow looks its columns up by name, dots and all.
    plain = docs.toDF(*(f"c{i}" for i in range(len(docs.columns))))
    text = f"c{docs.columns.index('text')}"

    def work(batches):
        index = shared.value
        for batch in batches:
            for run in passes(batch, text):
                words = _words(run.column(text))
                _, start = index.occurrences(index.numbers(words), words.first)
                clean = np.ones(run.num_rows, bool)
                clean[np.searchsorted(words.first, start, side="right") - 1] = False
                yield run.filter(pa.array(clean))

    return in_arrow(plain, work, plain.schema).toDF(*docs.columns)
