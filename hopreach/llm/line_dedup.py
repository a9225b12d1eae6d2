"""Line deduplication by winnowing over line hashes, in DataFrame operations alone.

**Lines.** A text is cut after . ! ? and after line breaks and other control blanks, but
not between two of them. What is longer than ``MOST`` characters is cut before its words
of 14 letters or more, parts that are still longer before their words of 11, then 8, and
what is even then longer every 12 words. So equal stretches are cut alike wherever they
stand, as soon as one such place has passed. Lines are equal if equal without the blanks
around them.

**Fingerprints.** Of every ``WINDOW`` neighbouring lines the smallest key is selected
(longest line first, then line hash; the first of equals). Only selected lines are
written down, each with a hash of the run it begins: the fewest lines, two or more, that
have ``MIN_CHARS`` characters.

**Runs.** Selected places with equal runs are joined with the first of them, by doc_id
(null last), hash of the text, and position, which stays; the others are *later* runs.
Later runs that overlap or touch are one stretch, deleted whole and extended both ways
word by word, as far as the text around agrees with the text around the first place (up
to ``BEYOND`` words: lines in front of the first selected one, lines behind that are too
few for a run, parts of lines). Where a later run overlaps its own first place (a text
that repeats itself without a pause), only what lies behind the first place goes.

Two equal passages of 51 words and 330 characters have 170 characters in whole equal
lines, wherever they begin and whatever surrounds them: three lines or more. One of the
first two is selected and begins a run inside the passage, so the passage is found.

Places meet by an aggregate and by an equi-join with the first one: no pairs of places are
listed, so a passage of a third of all documents costs one row a selected line, in joins
whose large partitions Spark can split.

Defined cases: null text stays null; a text with nothing to delete stays as it was; a
text may become empty; rows equal in doc_id and text are
one place and get equal results; an empty table gives no rows; extra columns, whatever
their names, are kept, but for those named as the two measures, which are replaced.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hopreach.llm.common import column, materialize, release

MOST = 80
WINDOW = 2
MIN_CHARS = 80
#: Letters of the words that long stretches are cut before; then words in a line.
LETTERS, WORDS = (14, 11, 8), 12
#: Words looked at on either side of a stretch.
BEYOND = 40
#: Characters that mostly hold them.
NEAR = 400
#: Lines that mostly make a run.
FEW = 6
#: Lines of a run at most: MIN_CHARS characters in lines shorter than two are no run.
MOST_LINES = 40

#: White space, as the expression \\s has it.
BLANKS = " \t\n\x0b\f\r"
_SENTENCES = r"[^.!?\n\t\r\f\x0b]+[.!?\n\t\r\f\x0b]*|[.!?\n\t\r\f\x0b]+"
_WORD_ENDS = r"(?<=\s)(?=\S)"
_MOST_CHARS = 2_147_483_647
_LAST = 9_223_372_036_854_775_807


def _bound(value: Column, f) -> Column:
    """``f`` of ``value`` as a lambda variable: computed once."""
    return F.get(F.transform(F.array(value), f), F.lit(0))


def _bare(x: Column) -> Column:
    return F.btrim(x, F.lit(BLANKS))


def _here(x: Column) -> Column:
    """``x``, as a value that no later filter is moved ahead of."""
    return F.when(F.spark_partition_id() >= 0, x)


def lines(text: Column) -> Column:
    """The lines of a text, none if it is empty; joined they are the text."""

    def dealt(x: Column) -> Column:
        words = F.split(x, _WORD_ENDS, -1)
        return _bound(words, lambda w: F.transform(F.sequence(F.lit(1), F.size(w), F.lit(WORDS)), lambda i: F.array_join(F.slice(w, i, WORDS), "")))

    def smaller(x: Column, letters: tuple[int, ...]) -> Column:
        # Bytes are known without a look at the text.
        short = (F.octet_length(x) <= MOST) | (F.length(x) <= MOST)
        if not letters:
            return F.when(short, F.array(x)).otherwise(dealt(x))
        # Pieces are matched, not split: a class runs over its letters in one loop, where a cut between
        # two letters is tried at each of them. Of a piece only the first word may be long.
        word = rf" +[^ ]{{0,{letters[0] - 1}}}+(?![^ ])"
        cut = F.regexp_extract_all(x, F.lit(rf"[^ ]+(?:{word})*+ *|(?:{word})++ *| +"), F.lit(0))
        return F.when(short, F.array(x)).otherwise(F.flatten(F.transform(cut, lambda y: smaller(y, letters[1:]))))

    return F.flatten(F.transform(F.regexp_extract_all(text, F.lit(_SENTENCES), F.lit(0)), lambda x: smaller(x, LETTERS)))


def _key(line: Column) -> Column:
    """255 less the characters of a line, above 55 bits of its hash: small for long lines."""
    return F.shiftleft(F.greatest(255 - F.length(line), F.lit(0)).cast("long"), 55).bitwiseOR(F.shiftrightunsigned(F.xxhash64(line), 9))


def _runs_and_sizes(own: DataFrame) -> DataFrame:
    """(ord, text_key, s, m, h1, h2, sizes): the runs of selected lines, m lines from line s
    on, and two hashes of them. The row of line 0, which may be no run (m, h1 and h2 are null
    then), has the characters of each line.

    A row for each line, in generated code: it refers to the keys of its text and does not
    hold them. Lambda functions would write such rows out, so they come before and after.
    The code stays below the 8,000 bytes that the JVM compiles (a test holds it there).
    """

    cut = own.select("ord", "text_key", lines(F.col("text")).alias("x"), F.col("text").rlike(r"[\t\n\x0b\f\r]").alias("other"))
    # Spaces go faster than other blanks. Outside of the lambda function, which would search the text for each line.
    bare = F.when(F.col("other"), F.transform("x", _bare)).otherwise(F.transform("x", lambda x: F.trim(x)))
    rows = cut.select("ord", "text_key", F.transform("x", lambda x: F.length(x)).alias("sizes"), bare.alias("bare"))
    rows = rows.select("ord", "text_key", "sizes", F.transform("bare", _key).alias("keys"))
    # Not ``explode``: the optimizer would compute its argument three times, twice to filter.
    rows = rows.select("ord", "text_key", "keys", "sizes", F.posexplode_outer("keys").alias("s", "k0"))
    head = F.col("s") == 0
    k = [F.col(f"k{j}") for j in range(FEW)]
    selected = (k[0] <= F.get("keys", F.col("s") + 1)) | ((F.col("s") + 1 < F.size("keys")) & (k[0] < F.get("keys", F.col("s") - 1)))
    rows = rows.where(selected | head)
    # Behind the end of the text a key is null, a sum too, and no comparison holds.
    rows = rows.select("ord", "text_key", "keys", "sizes", _here(F.col("s")).alias("s"), "k0", *(F.get("keys", F.col("s") + j).alias(f"k{j}") for j in range(1, FEW)), F.coalesce(selected, F.lit(False)).alias("chosen"))
    for j in range(2, FEW + 1):
        sized = [255 - F.shiftrightunsigned(y, 55).cast("int") for y in k]
        rows = rows.select("*", (F.col(f"n{j - 1}") + sized[j - 1] if j > 2 else sized[0] + sized[1]).alias(f"n{j}"))
    sums = [(j, F.col(f"n{j}")) for j in range(2, FEW + 1)]
    m = reduce(lambda out, y: out.when(y[1] >= MIN_CHARS, y[0]), sums, F).when(sums[-1][1].isNotNull(), 0)
    rows = rows.select("ord", "text_key", "keys", "sizes", _here(F.col("s")).alias("s"), *k, F.when(F.col("chosen"), m).alias("m")).where(head | F.col("m").isNotNull())
    # A null leaves a hash as it is; hashes of keys and of an array of them are the same.
    y = [*k[:2], *(F.when(F.col("m") > j, k[j]) for j in range(2, FEW))]
    many = F.when(F.col("m") == 0, F.slice("keys", F.col("s") + 1, MOST_LINES))
    rows = rows.select("ord", "text_key", _here(F.col("s")).alias("s"), "m", F.xxhash64(*y).alias("h1"), F.hash(*y).alias("h2"), F.when(head, F.col("sizes")).alias("sizes"), many.alias("many"))

    # The others have short lines; they are added up in a loop, over keys of their own.
    enough = MIN_CHARS * 64

    def looped(keys: Column) -> Column:
        size = F.aggregate(keys, F.lit(0), lambda a, z: F.when(a >= enough, a).otherwise(a + (255 - F.shiftrightunsigned(z, 55)).cast("int") * 64 + 1))
        return _bound(size, lambda a: F.when(a >= enough, _bound(F.slice(keys, 1, a % 64), lambda z: F.struct((a % 64).alias("m"), F.xxhash64(z).alias("h1"), F.hash(z).alias("h2")))))

    rows = rows.select("ord", "text_key", "s", "m", "h1", "h2", "sizes", F.when(F.col("many").isNotNull(), looped(F.col("many"))).alias("long"))
    rows = rows.select("ord", "text_key", _here(F.col("s")).alias("s"), *(F.when(F.col("m") > 0, F.col(c)).otherwise(F.col("long")[c]).alias(c) for c in ("m", "h1", "h2")), "sizes")
    return rows.where("h1 is not null or s = 0")


def _runs(own: DataFrame) -> DataFrame:
    """(ord, text_key, s, m, h1, h2) of ``_runs_and_sizes``, runs alone."""
    return _runs_and_sizes(own).where("h1 is not null").drop("sizes")


def _repeated(runs: DataFrame) -> DataFrame:
    """The runs whose hash stands at two places or more."""
    twice = materialize(runs.groupBy("h1").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h1"))
    out = materialize(runs.join(twice, "h1", "left_semi"))
    release(twice)
    return out


def _stretches(runs: DataFrame) -> DataFrame:
    """(ord, text_key, start, end, left, right): what later runs cover, and where their first
    places begin and end (ord, text_key, at: the lines before)."""
    place = F.struct("ord", "text_key", "s")
    # A table of its own: both sides of the join are then plain exchanges that Spark can split.
    firsts = materialize(runs.groupBy("h1", "h2").agg(F.min(place).alias("x"), F.max(place).alias("y")).where("x != y").select("h1", "h2", "x"))
    later = runs.join(firsts, ["h1", "h2"]).where(place != F.col("x")).select("ord", "text_key", "s", "m", "x").distinct()
    behind = F.col("x.s") + F.col("m")
    folded = (F.col("x.ord") == F.col("ord")) & (F.col("x.text_key") == F.col("text_key")) & (behind > F.col("s"))
    rows = later.select("ord", "text_key", F.when(folded, behind).otherwise(F.col("s")).alias("a"), (F.col("s") + F.col("m") - 1).alias("e"), F.struct("x.ord", "x.text_key", F.when(folded, 0).otherwise(F.col("x.s")).alias("at")).alias("l"), F.struct("x.ord", "x.text_key", behind.alias("at")).alias("r"))
    by_start = Window.partitionBy("ord", "text_key").orderBy("a", "e")
    before = F.max("e").over(by_start.rowsBetween(Window.unboundedPreceding, -1))
    opened = rows.withColumn("new", F.when(F.col("a") <= before + 1, 0).otherwise(1))
    numbered = opened.withColumn("nth", F.sum("new").over(by_start.rowsBetween(Window.unboundedPreceding, 0)))
    out = numbered.groupBy("ord", "text_key", "nth").agg(F.min("a").alias("start"), F.max("e").alias("end"), F.min(F.struct("a", "l")).alias("l"), F.min(F.struct(-F.col("e"), "r")).alias("r"))
    out = materialize(out.select("ord", "text_key", "start", "end", F.col("l.l").alias("left"), F.col("r.r").alias("right")))
    release(firsts)
    return out


def _around(docs: DataFrame, sizes: DataFrame, asked: DataFrame) -> DataFrame:
    """(ord, text_key, at, ahead, chars, words): up to ``BEYOND`` words from line ``at`` on, or
    back from it, joined by spaces, and the characters before that line, for the asked
    (ord, text_key, at, ahead)."""
    key = ["ord", "text_key", "at", "ahead"]
    before = F.aggregate(F.slice("sizes", 1, F.col("at")), F.lit(0), lambda a, x: a + x)
    places = asked.join(sizes, ["ord", "text_key"]).select(*key, before.alias("chars")).dropDuplicates(key)
    text, chars = F.col("text"), F.col("chars")

    def words(part: Column) -> Column:
        return F.array_remove(F.split(part, r"\s+", -1), "")

    # A part of the text is enough, as a rule: it has a word more than is asked for, so the others are whole.
    part = F.when(F.col("ahead"), F.substr(text, chars + 1, F.lit(NEAR))).otherwise(F.substr(text, F.greatest(chars - NEAR, F.lit(0)) + 1, F.least(chars, F.lit(NEAR))))
    rest = F.when(F.col("ahead"), F.substr(text, chars + 1)).otherwise(F.substr(text, F.lit(1), chars))
    near = docs.join(places, ["ord", "text_key"]).select(*key, "chars", "text", words(part).alias("w"))
    near = near.select(*key, "chars", F.when(F.size("w") > BEYOND, F.col("w")).otherwise(words(rest)).alias("w"))
    first = F.when(F.col("ahead"), F.slice("w", 1, BEYOND)).otherwise(F.slice(F.reverse("w"), 1, BEYOND))
    return near.select(*key, "chars", F.array_join(first, " ").alias("words")).dropDuplicates(key)


def _extended(docs: DataFrame, sizes: DataFrame, stretches: DataFrame) -> DataFrame:
    """(ord, text_key, cuts): for each text its stretches (start, end: lines; from, to:
    characters before the first and behind the last) in order, with the words that go before
    them (before) and behind them (behind)."""
    sides = ((F.col("start"), False, "left"), (F.col("end") + 1, True, "right"))
    one, two = (stretches.select("ord", "text_key", "start", own.alias("own"), F.lit(ahead).alias("ahead"), F.col(x).alias("x")) for own, ahead, x in sides)
    asks = materialize(one.union(two))
    own = F.col("ord"), F.col("text_key"), F.col("own").alias("at"), F.col("ahead")
    asked = asks.select(*own).union(asks.select("x.ord", "x.text_key", "x.at", "ahead")).distinct()
    told = materialize(_around(docs, sizes, asked))
    ours = told.select("ord", "text_key", F.col("at").alias("own"), "ahead", "chars", F.col("words").alias("ours"))
    theirs = told.select(F.col("ord").alias("xo"), F.col("text_key").alias("xk"), F.col("at").alias("xat"), "ahead", F.col("words").alias("theirs"))
    flat = asks.select("ord", "text_key", "start", "own", "ahead", F.col("x.ord").alias("xo"), F.col("x.text_key").alias("xk"), F.col("x.at").alias("xat"))
    met = flat.join(ours, ["ord", "text_key", "own", "ahead"]).join(theirs, ["xo", "xk", "xat", "ahead"])
    mine, other = F.split("ours", " ", -1), F.split("theirs", " ", -1)
    unlike = F.array_position(F.zip_with(mine, other, lambda a, b: ~a.eqNullSafe(b)), True).cast("int")
    same = F.when(F.col("ours") == "", 0).when(F.col("ours") == F.col("theirs"), F.size(mine)).otherwise(_bound(unlike, lambda n: F.when(n > 0, n - 1).otherwise(F.size(mine))))
    counted = met.withColumn("same", same).groupBy("ord", "text_key", "start").agg(F.max(F.when(~F.col("ahead"), F.col("same"))).alias("before"), F.max(F.when(F.col("ahead"), F.col("same"))).alias("behind"), F.max(F.when(~F.col("ahead"), F.col("chars"))).alias("from"), F.max(F.when(F.col("ahead"), F.col("chars"))).alias("to"))
    cuts = stretches.select("ord", "text_key", "start", "end").join(counted, ["ord", "text_key", "start"])
    out = materialize(cuts.groupBy("ord", "text_key").agg(F.sort_array(F.collect_list(F.struct("start", "end", "before", "behind", "from", "to"))).alias("cuts")))
    for done in (asks, told):
        release(done)
    return out


def _cut(text: Column, cuts: Column) -> Column:
    """``text`` without the stretches ``cuts``."""

    def trimmed(gap: Column, first: Column, last: Column) -> Column:
        """``gap`` without its first and last words."""

        def rest(words: Column) -> Column:
            # White space in front of the first word is a piece of its own.
            skip = F.when(first > 0, first + F.when(_bare(F.get(words, F.lit(0))) == "", 1).otherwise(0)).otherwise(0)
            return F.when(skip + last >= F.size(words), "").otherwise(F.array_join(F.slice(words, skip + 1, F.greatest(F.size(words) - skip - last, F.lit(0))), ""))

        return F.when((first == 0) & (last == 0), gap).otherwise(_bound(F.split(gap, _WORD_ENDS, -1), rest))

    def kept(j: Column) -> Column:
        """What lies between stretch j - 1 and stretch j."""
        start = F.coalesce(F.get(cuts, j - 1)["to"], F.lit(0))
        size = F.coalesce(F.get(cuts, j)["from"], F.lit(_MOST_CHARS)) - start
        gap = F.substr(text, start + 1, F.greatest(size, F.lit(0)))
        return trimmed(gap, F.coalesce(F.get(cuts, j - 1)["behind"], F.lit(0)), F.coalesce(F.get(cuts, j)["before"], F.lit(0)))

    return F.array_join(F.transform(F.sequence(F.lit(0), F.size(cuts)), kept), "")


def deduplicate(docs: DataFrame, removed: str = "__n_removed", extended: str = "__n_extended") -> DataFrame:
    """``docs`` with ``text`` cleaned; beside it the number of whole lines deleted
    (``removed``) and of words deleted before and behind them (``extended``)."""
    text = column(docs, "text").cast("string")
    rows = docs.select(F.struct(*(column(docs, c) for c in docs.columns)).alias("row"), F.coalesce(column(docs, "doc_id").cast("long"), F.lit(_LAST)).alias("ord"), F.hash(text).alias("text_key"), text.alias("text"))
    own = rows.where("text is not null").select("ord", "text_key", F.make_valid_utf8("text").alias("text"))
    runs = materialize(_runs_and_sizes(own))
    near = _repeated(runs.where("h1 is not null").drop("sizes"))
    stretches = _stretches(near)
    release(near)
    cuts = _extended(own, runs.where("sizes is not null").select("ord", "text_key", "sizes"), stretches)
    release(stretches)
    release(runs)
    done = rows.join(cuts, ["ord", "text_key"], "left")
    changed = F.col("cuts").isNotNull() & F.col("text").isNotNull()
    cleaned = F.when(changed, _cut(F.make_valid_utf8("text"), F.col("cuts"))).otherwise(F.col("text"))
    measures = {removed.lower(), extended.lower()}
    out = [(cleaned if c == "text" else F.col("row").getField(c)).alias(c) for c in docs.columns if c.lower() not in measures]
    whole = F.when(changed, F.aggregate("cuts", F.lit(0), lambda a, x: a + x["end"] - x["start"] + 1)).otherwise(0)
    words = F.when(changed, F.aggregate("cuts", F.lit(0), lambda a, x: a + x["before"] + x["behind"])).otherwise(0)
    return done.select(*out, whole.cast("long").alias(removed), words.cast("long").alias(extended))
