"""Quality rules with risk-controlled thresholds, in DataFrame expressions only.

Each rule's signal has a ladder of cutoffs from loose to strict; a document's level is the first rung at which any rule rejects
it. In every stratum the rungs are tested in order on the labelled good documents: a rung is accepted while the exact binomial
probability of seeing so few false rejections, if their rate were over `risk`, is at most `delta` divided by the number of
strata. Testing in a fixed order needs no correction along the ladder, dividing delta corrects for the strata: with probability
1 - delta no stratum's accepted rungs reject more than `risk` of its good documents. Among the accepted rungs the one that best
separates the labelled bad from the good is used, the loosest of equals.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, if_small, written

RISK, DELTA = 0.05, 0.05
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
#: Signal by rule, and the cutoffs that it may not exceed, loose to strict.
RULES: dict[str, tuple[str, tuple[float, ...]]] = {
    "symbols": ("n_symbols / n_words", (4.0, 2.0, 1.5, 1.0, 0.8, 0.6, 0.5, 0.4, 0.3, 0.25, 0.2, 0.15)),
    "capitals": ("n_capitals / word_chars", (0.95, 0.9, 0.85, 0.8, 0.75, 0.7, 0.65, 0.6, 0.55, 0.5, 0.45, 0.4)),
    "exclamations": ("n_exclamations / n_words", (3.0, 2.0, 1.5, 1.2, 1.0, 0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3)),
    "repeated words": ("n_repeat_words / n_words", (0.49, 0.47, 0.45, 0.42, 0.4, 0.38, 0.36, 0.34, 0.32, 0.3, 0.28, 0.26)),
    "repeated lines": ("n_dup_lines / n_words", (0.5, 0.4, 0.3, 0.25, 0.2, 0.18, 0.16, 0.14, 0.12, 0.1, 0.09, 0.08)),
    "long words": ("word_chars / n_words", (60.0, 40.0, 30.0, 25.0, 22.0, 20.0, 18.0, 17.0, 16.0, 15.0, 14.0, 13.0)),
}
RUNGS = 12

_SPACE = r"[\\x20\\x09-\\x0D]"
_INSIDE = r"[^\\x20\\x09-\\x0D]"


def features(text: Column | str) -> Column:
    """A struct of n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_capitals, n_exclamations of the whole text; zeros for null.

    Every array is bound to a variable of an enclosing transform, so that it is made once. Equal 3-word windows are told by
    64-bit hashes; texts in which all windows differ skip the sort that finds the words inside repeated ones.
    """
    text = f"coalesce(cast({text} as string), '')" if isinstance(text, str) else text
    windows = "if(size(ws) < 3, cast(array() as array<bigint>), slice(transform(ws, (w, i) -> xxhash64(w, get(ws, i + 1), get(ws, i + 2))), 1, size(ws) - 2))"
    at = "sort_array(transform(filter(s, (x, i) -> x.h = get(s, i - 1).h or x.h = get(s, i + 1).h), x -> x.i))"
    covered = "aggregate(transform(p, (x, i) -> least(3, coalesce(get(p, i + 1) - x, 3))), 0L, (total, x) -> total + x)"
    sort = "sort_array(transform(g, (h, i) -> named_struct('h', h, 'i', i)))"
    repeated = f"transform(array({sort}), s -> transform(array({at}), p -> {covered})[0])[0]"
    return F.expr(f"""
        transform(array({text}), t -> transform(array(array_remove(split(t, '{_SPACE}+'), '')), ws ->
            transform(array(filter(split(t, '\\n'), l -> l rlike '{_INSIDE}')), ls -> named_struct(
                'n_words', cast(size(ws) as bigint),
                'word_chars', cast(length(array_join(ws, '')) as bigint),
                'n_symbols', cast(regexp_count(t, '[#*$%&|<>]') as bigint),
                'n_dup_lines', cast(size(ls) - size(array_distinct(ls)) as bigint),
                'n_repeat_words', transform(array({windows}), g -> if(size(array_distinct(g)) = size(g), 0L, {repeated}))[0],
                'n_capitals', cast(regexp_count(t, '[A-Z]') as bigint),
                'n_exclamations', cast(regexp_count(t, '!') as bigint)))[0])[0])[0]
    """)


BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_capitals", "n_exclamations")


def base_failed(of: str = "") -> Column:
    """of: a prefix of the counts' names."""
    return F.expr(f"{of}n_words < {MIN_WORDS} or 100 * {of}n_repeat_words > {MAX_REPEAT_PERCENT} * {of}n_words")


def level(of: str = "") -> Column:
    """The first rung (from 1) whose cutoff a signal exceeds, RUNGS + 1 if none does."""
    rungs = []
    for signal, cutoffs in RULES.values():
        ladder = f"array({', '.join(f'{c}D' for c in cutoffs)})"
        over, under = signal.split(" / ")
        rungs.append(f"size(filter({ladder}, c -> c >= coalesce(try_divide({of}{over}, {of}{under}), 0D))) + 1")
    return F.expr(f"least({', '.join(rungs)})")


def binomial_tail(k: str, n: str, p: str) -> Column:
    """P(X <= k) for X binomial(n, p), and 1 where k is not below the mean.

    The terms are summed downward from k, where they only shrink; after ten standard deviations and 60 terms the rest is below
    rounding. The first term takes factorials by Stirling's series above 20.
    """
    ln_f = lambda x: f"if({x} <= 20, ln(factorial(cast(least({x}, 20) as int))), {x} * ln({x}) - {x} + 0.5D * ln(2 * pi() * {x}) + 1 / (12D * {x}) - 1 / (360D * pow({x}, 3)) + 1 / (1260D * pow({x}, 5)))"
    safe = lambda x: f"greatest({x}, 1)"
    ln = lambda x: f"if({x} = 0, 0D, {ln_f(safe(x))})"
    first = f"exp({ln(n)} - {ln(k)} - {ln(f'({n} - {k})')} + {k} * ln({p}) + ({n} - {k}) * ln(1 - {p}))"
    last = f"least({k}, cast(10 * sqrt({n} * {p}) + 60 as bigint))"
    total = f"""aggregate(sequence(0L, {last}), named_struct('s', 0D, 't', {first}),
        (a, j) -> named_struct('s', a.s + a.t, 't', a.t * ({k} - j) * (1 - {p}) / (({n} - {k} + j + 1) * {p})), a -> a.s)"""
    return F.expr(f"if({k} >= {n} * {p}, 1D, {total})")


def thresholds(marked: DataFrame, labels: DataFrame, risk: float = RISK, delta: float = DELTA, label_id: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """A row per stratum that has labelled good documents: stratum, n_good, rung (0: none accepted), false_rejections, p_value.

    marked: doc_id, stratum, base_failed, level. A document labelled more than once counts as good only if all its labels say so;
    null labels and documents that the base rules reject don't count.
    """
    truth = labels.where(F.col(label_col).isNotNull()).groupBy(F.col(label_id).cast("long").alias("label_id")).agg(F.min(F.col(label_col)).alias("good"))
    held = marked.where(~F.col("base_failed")).join(written(truth), F.expr("doc_id = label_id"))
    counts = held.groupBy("stratum", "level").agg(F.sum(F.expr("cast(good = 1 as bigint)")).alias("good"), F.sum(F.expr("cast(good <> 1 as bigint)")).alias("bad"))
    rungs = counts.groupBy("stratum").agg(F.sum("good").alias("n_good"), F.sum("bad").alias("n_bad"), F.collect_list(F.struct("level", "good", "bad")).alias("by_level"))
    rungs = rungs.where("n_good > 0").select("*", F.count("*").over(Window.partitionBy(F.lit(1))).alias("n_strata"))  # a row per stratum
    up_to = lambda what: f"aggregate(filter(by_level, x -> x.level <= r), 0L, (total, x) -> total + x.{what})"
    rungs = rungs.select("stratum", "n_good", "n_bad", "n_strata", F.explode(F.expr(f"transform(sequence(1, {RUNGS}), r -> named_struct('rung', r, 'good', {up_to('good')}, 'bad', {up_to('bad')}))")).alias("x"))
    rungs = rungs.select("stratum", "n_good", "n_bad", "n_strata", "x.*").withColumn("risk", F.lit(risk))
    rungs = rungs.withColumn("p_value", binomial_tail("good", "n_good", "risk")).withColumn("failed", F.expr(f"p_value > {delta} / n_strata"))
    in_order = Window.partitionBy("stratum").orderBy("rung")
    rungs = rungs.withColumn("accepted", ~F.max("failed").over(in_order)).withColumn("gain", F.expr("coalesce(try_divide(bad, n_bad), 0D) - good / n_good"))
    best = F.expr("max_by(named_struct('rung', rung, 'good', good, 'p', p_value), struct(gain, -rung)) filter (where accepted)")
    found = rungs.groupBy("stratum").agg(F.max("n_good").alias("n_good"), best.alias("best"))
    return found.select("stratum", "n_good", F.expr("coalesce(best.rung, 0)").alias("rung"), F.expr("coalesce(best.good, 0L)").alias("false_rejections"), F.expr("best.p").alias("p_value"))


def verdicts(marked: DataFrame, cutoffs: DataFrame) -> DataFrame:
    """marked with kept: not rejected by the base rules, nor at the stratum's rung. A stratum without labels rejects nothing more."""
    cutoffs = cutoffs.select(F.col("stratum").alias("of_stratum"), "rung")
    joined = marked.join(cutoffs, F.expr("stratum = of_stratum"), "left")
    return joined.withColumn("kept", F.expr("not base_failed and level > coalesce(rung, 0)")).drop("of_stratum", "rung")


def mark(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang", hashed: bool = False) -> DataFrame:
    """doc_id, stratum, the counts, base_failed and level of every document, and hashes of text and stratum if wanted; a null stratum is the stratum ''."""
    more = [x.alias(name) for x, name in zip(_hashes(text_col, stratum_col), ("h", "h2"))] * hashed
    rows = docs.select(*more, F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(stratum_col).cast("string"), F.lit("")).alias("stratum"), features(f"`{text_col}`").alias("x"))
    return rows.select(*["h", "h2"] * hashed, "doc_id", "stratum", "x.*").withColumn("base_failed", base_failed()).withColumn("level", level())


def quality_rules(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang", risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """A row per document: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, stratum, level.

    A null or empty text has no words and fails the base rules. Rows that repeat each get their row. Without labels only the base
    rules reject. An empty table gives no rows. Columns other than those named are not read. The promise on false rejections is of good
    documents that the base rules keep. Equal windows of three words are told by 64-bit hashes.
    """
    marked = written(mark(docs, id_col, text_col, stratum_col))
    kept = verdicts(marked, written(thresholds(marked, labels, risk, delta)))
    return kept.select("doc_id", *BASE[:5], "base_failed", "kept", "stratum", "level")


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """The documents that the rules keep, with their columns as they were.

    A verdict depends on text and stratum alone, so the rejected ones are told by two hashes of these (96 bits): their rows are narrow,
    and the texts are counted once. Columns may have any names. The promise is of good documents that the base rules keep: those that
    they reject, which is no matter of cutoffs, come on top.
    """
    marked = written(mark(docs, id_col, text_col, stratum_col, hashed=True))
    rejected = verdicts(marked, written(thresholds(marked, labels))).where("not kept").select("h", "h2").distinct()
    first, second = fresh(docs, "__h", "__h2")
    rejected = if_small(written(rejected.select(F.col("h").alias(first), F.col("h2").alias(second))))
    one, two = _hashes(text_col, stratum_col)
    return docs.join(rejected, (one == F.col(first)) & (two == F.col(second)), "left_anti")


def _hashes(text_col: str, stratum_col: str) -> tuple[Column, Column]:
    both = (F.coalesce(F.col(text_col).cast("string"), F.lit("")), F.coalesce(F.col(stratum_col).cast("string"), F.lit("")))
    return F.xxhash64(*both), F.hash(*both)
