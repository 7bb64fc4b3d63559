"""Line dedup by an exact set-similarity join of the lines' words, in DataFrame expressions only.

A line's set is its distinct words, each a 63-bit number: a 7-bit rarity level above 56 bits of the word's hash. So the numeric
order of a sorted set is a global order of words, rare ones first, and the first n - ceil(4n/5) + 1 of a set's n words share one
with every set at Jaccard similarity 4/5 or more (the prefix filter). These steps find the lines to remove:

1. Sets that are equal are one set. Of each set's prefix, a row per word is joined with the others that have this word; length, the
   word's position and a parity signature (sets differ in at least as many words as signatures in bits) leave few sets. It
   is a semi join, so a set needs one partner and no pairs are made.
2. The whole sets of those are read. Each is first compared with one earlier set: of the first sets at the words where it met a
   partner, the one with the nearest signature. In a large group of near copies that settles nearly all.
3. The others are joined at their words with all earlier sets that pass the filters, and then with their whole sets; both are semi joins.

Removed is every line whose set occurred before (in the order of doc_id and line), or that such a similar set precedes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, if_small, written

#: Similarity as a fraction.
OVER, UNDER = 4, 5
#: Buckets in which the words of all lines are counted, for their rarity.
BUCKETS = 1 << 18
#: Sets of more words carry a second signature.
LONG_SET = 48
#: Words at which a set is compared with the first one that met a partner there, before all others.
STAR_WORDS = 4

# Most texts have no white space but single blanks and line feeds, which byte searches tell without decoding the text.
_BLANKED = "if(" + " OR ".join(f"contains(t, '{c}')" for c in "\t\v\f\r") + r", regexp_replace(t, '[\x09\x0B-\x0D]', ' '), t)"
# The delimiter is a line feed itself, not an escape: one literal character is split at without a regular expression.
_LINES = f"split({_BLANKED}, '\n')"
# Words one blank apart, so that a split leaves no empty ones to remove.
_SINGLE = "trim(if(contains({line}, '  '), regexp_replace({line}, ' +', ' '), {line}))"


def rarity(texts: DataFrame) -> DataFrame:
    """One row, levels: BUCKETS levels, shifted left by 56, each about four times the binary logarithm of the count of the words with that hash remainder."""
    words = texts.select(F.explode(F.expr(f"split(replace({_BLANKED}, '\n', ' '), ' ')")).alias("w")).where("w <> ''")
    counts = words.groupBy(F.expr(f"cast(xxhash64(w) & {BUCKETS - 1} as int)").alias("bucket")).agg(F.count("*").alias("n"))
    every = texts.sparkSession.range(0, BUCKETS, numPartitions=1).join(counts, F.expr("id = bucket"), "left")
    level = F.expr("shiftleft(cast(least(127, floor(4 * log2(1 + coalesce(n, 0)))) as bigint), 56)")
    in_order = F.expr("transform(sort_array(collect_list(struct(id, level))), x -> x.level)")  # of BUCKETS rows
    return written(every.select("id", level.alias("level")).agg(in_order.alias("levels")))


def _sets_of(lines: DataFrame, levels: DataFrame, *keep: str) -> DataFrame:
    """The columns to keep of the lines, and s: each line's distinct words as sorted numbers."""
    hashes = F.expr(f"array_distinct(transform(split(line, ' '), w -> xxhash64(w) & {(1 << 56) - 1}))")
    # Without nulls, a sorted array is one of primitive longs.
    number = lambda of, h: F.coalesce(F.get(of, h.bitwiseAND(BUCKETS - 1).cast("int")), F.lit(0).cast("long")).bitwiseOR(h)
    numbers = F.transform(F.array("levels"), lambda of: F.transform(hashes, lambda h: number(of, h)))
    # As a scalar subquery the levels are in no plan's text; the two projections become one, so that no row carries them.
    made = lines.select(*keep, "line", levels.scalar().alias("levels")).select(*keep, F.sort_array(F.get(numbers, F.lit(0))).alias("s"))
    # A set is bound to the row of an array of one, so that it is made once.
    return made.select(*keep, F.explode(F.array("s")).alias("s"))


def _prefix(words: str, n: str) -> str:
    """Empty for sets too small to be similar to any but an equal one: two different sets at 4/5 share four words or more."""
    return f"slice({words}, 1, if({UNDER - OVER} * {n} < {OVER}, 0, {n} - ({OVER} * {n} + {UNDER - 1}) div {UNDER} + 1))"


#: Filters on (n, i) of a and b, i counted from 0: similar lengths; enough words left behind the shared one.
_NEED = f"({OVER} * (a.n + b.n) + {OVER + UNDER - 1}) div {OVER + UNDER}"
_OTHER = "(a.k <> b.k OR a.k2 <> b.k2)"
_EARLIER = "(b.doc_id < a.doc_id OR b.doc_id = a.doc_id AND b.at < a.at)"
_LENGTH = f"{UNDER} * least(a.n, b.n) >= {OVER} * greatest(a.n, b.n)"
_POSITION = f"1 + least(a.n - a.i - 1, b.n - b.i - 1) + least(a.i, b.i) >= {_NEED}"
# sig is the parity of all words, and for long sets sig2 that of half of them; sig and sig2 differ in the other half's.
_SIGNATURE = f"{OVER + UNDER} * bit_count(a.sig ^ b.sig) <= a.n + b.n"
_HALVES = f"(a.sig2 is null OR b.sig2 is null OR {OVER + UNDER} * (bit_count(a.sig2 ^ b.sig2) + bit_count(a.sig ^ a.sig2 ^ b.sig ^ b.sig2)) <= a.n + b.n)"
_ENOUGH = f"size(array_intersect(a.s, b.s)) >= {_NEED}"


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    rows = docs.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull())
    return rows.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("t"))


def lines_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, at, line) of every line that isn't blank of the rows that have an id and a text, its words one blank apart."""
    lines = _texts(docs, id_col, text_col).select("doc_id", F.posexplode(F.expr(_LINES)).alias("at", "line"))
    return lines.where("trim(line) <> ''").select("doc_id", "at", F.expr(_SINGLE.format(line="line")).alias("line"))


def removed_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = 1) -> DataFrame:
    """(doc_id, gone): the numbers, from 0, of the lines to remove from each document that loses any; lines of fewer than min_words distinct words stay."""
    lines = lines_of(docs, id_col, text_col)
    levels = rarity(_texts(docs, id_col, text_col))
    sets = _sets_of(lines, levels, "doc_id", "at").where(f"size(s) >= {min_words}")
    small = written(sets.select(
        "doc_id", "at", F.size("s").alias("n"), F.xxhash64("s").alias("k"), F.hash("s").alias("k2"),
        F.expr("aggregate(s, 0L, (total, x) -> total ^ shiftleft(1L, cast(x & 63 as int)))").alias("sig"),
        F.expr(f"if(size(s) > {LONG_SET}, aggregate(filter(s, x -> (x & 64) = 0), 0L, (total, x) -> total ^ shiftleft(1L, cast(x & 63 as int))), null)").alias("sig2"),
        F.expr(f"transform({_prefix('s', 'size(s)')}, x -> cast(x & 2147483647 as int))").alias("prefix"),
    ))
    places = small.select("doc_id", "at", "k", "k2")
    repeated = places.groupBy("k", "k2").agg(F.min(F.struct("doc_id", "at")).alias("first"), F.count("*").alias("times")).where("times > 1")
    repeated = written(repeated.select("k", "k2", F.col("first.doc_id").alias("first_doc"), F.col("first.at").alias("first_at")))
    later = "first_doc is not null and (doc_id <> first_doc or at <> first_at)"
    distinct = small.join(if_small(repeated), ["k", "k2"], "left").where(f"not ({later})").drop("first_doc", "first_at")
    if docs.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col)).count().where("count > 1").limit(1).count():
        # Rows that repeat an id may hold a set's first place several times.
        distinct = written(distinct.dropDuplicates(["k", "k2"]))
    near = _near(_whole(docs, _candidates(distinct), levels, id_col, text_col))
    marked = places.join(if_small(repeated), ["k", "k2"], "left").join(if_small(near.withColumn("near", F.lit(True))), ["k", "k2"], "left")
    return marked.where(f"near or {later}").groupBy("doc_id").agg(F.collect_set("at").alias("gone"))


def _candidates(distinct: DataFrame) -> DataFrame:
    """The sets that have a partner by the filters, with the words of their prefixes at which they met one."""
    near = f"a.word = b.word AND {_SIGNATURE} AND {_LENGTH} AND {_POSITION} AND {_HALVES} AND (a.k <> b.k OR a.sig <> b.sig)"
    # A row per word of each prefix is the most that is shuffled: no more than the filters need.
    rows = distinct.select("k", "n", "sig", "sig2", F.posexplode("prefix").alias("i", "word"))
    met = rows.alias("a").join(rows.alias("b"), F.expr(near), "left_semi").groupBy("k", "sig").agg(F.collect_set("word").alias("met"))
    return written(distinct.join(if_small(written(met)), ["k", "sig"]).select("doc_id", "at", "k", "k2", "n", "sig", "sig2", "met"))


def _whole(docs: DataFrame, candidates: DataFrame, levels: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The candidates with their whole sets s, from their lines."""
    wanted = written(candidates.groupBy(F.col("doc_id").alias("of_doc")).agg(F.collect_list(F.struct("at", "k", "k2")).alias("wanted")))
    rows = _texts(docs, id_col, text_col).join(if_small(wanted), F.expr("doc_id = of_doc"))
    pick = f"transform(array({_LINES}), ls -> transform(wanted, x -> named_struct('k', x.k, 'k2', x.k2, 'line', get(ls, x.at))))[0]"
    lines = rows.select(F.explode(F.expr(pick)).alias("x")).select("x.k", "x.k2", F.expr(_SINGLE.format(line="x.line")).alias("line"))
    sets = _sets_of(lines, levels, "k", "k2")
    # Rows that repeat an id give other lines of that number too, or the same again.
    sets = sets.where("k = xxhash64(s) and k2 = hash(s)").dropDuplicates(["k", "k2"])
    return written(candidates.join(sets, ["k", "k2"]))


def _near(whole: DataFrame) -> DataFrame:
    """(k, k2) of the candidates with an earlier one at the similarity or above, by comparing whole sets."""
    facts = ["doc_id", "at", "k", "k2", "n", "sig", "sig2"]
    filters = f"a.word = b.word AND {_EARLIER} AND {_SIGNATURE} AND {_LENGTH} AND {_HALVES} AND {_OTHER}"
    rows = written(whole.select(*facts, F.explode("met").alias("word")))
    few = whole.select(*facts, F.explode(F.slice(F.sort_array("met"), 1, STAR_WORDS)).alias("word"))
    stars = few.groupBy("word").agg(F.min(F.struct(*facts)).alias("first")).select("word", "first.*")
    pairs = few.alias("a").join(stars.alias("b"), F.expr(filters)).groupBy("a.k", "a.k2").agg(F.min(F.expr("struct(bit_count(a.sig ^ b.sig) as bits, b.k, b.k2)")).alias("b"))
    sets = whole.select("k", "k2", "n", "s")
    sides = pairs.select("k", "k2", F.col("b.k").alias("bk"), F.col("b.k2").alias("bk2")).join(sets, ["k", "k2"])
    other = sets.withColumnsRenamed({"k": "bk", "k2": "bk2"})
    settled = written(sides.alias("a").join(other.alias("b"), F.expr(f"a.bk = b.bk AND a.bk2 = b.bk2 AND {_ENOUGH}")).select("a.k", "a.k2"))
    left = rows.join(if_small(settled), ["k", "k2"], "left_anti")
    open_ = written(left.alias("a").join(rows.alias("b"), F.expr(filters), "left_semi"))
    # Whole sets are read only for the rows on either side of such a pair.
    against = written(rows.alias("b").join(open_.alias("a"), F.expr(filters), "left_semi"))
    a, b = (x.join(sets.drop("n"), ["k", "k2"]) for x in (open_, against))
    more = a.alias("a").join(b.alias("b"), F.expr(f"{filters} AND {_ENOUGH}"), "left_semi").select("k", "k2").distinct()
    return written(settled.unionByName(more))


def remove_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", report: bool = False, min_words: int = 1) -> DataFrame:
    """docs with the repeated and near-repeated lines removed from the text; with report, also n_lines and n_removed.

    Words are what ASCII white space separates, compared as they are. Null and empty texts stay as they are, and so do rows without an
    id. Rows that repeat an id are one document: they lose the same lines, and not for each other. A text that loses all its lines is empty.
    Blank lines stay. So do, if min_words is over 1, lines of fewer distinct words (repeats of a word don't count), copies too, and they
    count for no other line. An empty table stays empty. Columns may have any names.
    """
    ident, lost = fresh(docs, "__doc", "__gone")
    gone = written(removed_lines(docs, id_col, text_col, min_words).select(F.col("doc_id").alias(ident), F.col("gone").alias(lost)))
    joined = docs.join(if_small(gone), F.col(id_col).cast("long") == F.col(ident), "left")
    text = f"cast(`{text_col}` as string)"
    lines = f"split({text}, '\\n')"
    kept = F.expr(f"if({lost} is null, {text}, transform(array({lines}), ls -> array_join(transform(array_except(sequence(0, size(ls) - 1), {lost}), i -> get(ls, i)), '\\n'))[0])")
    columns = [kept.alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns]
    more = [F.coalesce(F.size(F.expr(lines)), F.lit(0)).cast("long").alias("n_lines"), F.expr(f"cast(coalesce(size({lost}), 0) as bigint)").alias("n_removed")]
    return joined.select(*columns, *more * report)
