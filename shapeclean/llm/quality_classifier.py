"""Hierarchical empirical Bayes quality: a document classifier's evidence on top of its site's posterior.

Site rates come from grouped counts of the labels: a host's rate is shrunk toward the global one, a path's toward its host's, by
beta-binomial strengths fitted by moments over all hosts and all paths. The classifier's log-likelihood ratio for a document is
added to the log odds of its path's posterior, so a sparse site falls back to its host and then to the global prior. Where a
document's own label is among the counts, it is taken out of them first.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import hash_cut, written

#: Labelled documents on which the classifier is fitted: a bounded sample by the hash of their id.
SAMPLE_DOCS = 6_000
MAX_MARKERS, MARKER_Z, MARKER_DOCS = 512, 5.0, 3
RIDGE, ROUNDS = 1.0, 50
#: Of each so many labelled documents, by the CRC-32 of the id, one is held out: neither classifier nor site rates see its label.
HOLD_OUT = 3
MAX_STRENGTH = 1e6
_LETTERS = re.compile(r"[^\W\d_]+")
_CAPITALS, _SYMBOLS = bytes(range(65, 91)), b"#*$%&|<>"


def signals(text: str | None, markers: frozenset[str]) -> list[float]:
    """Of the whole text: a constant, style ratios, and the marker words it holds."""
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    words = text.lower().split()
    n, kinds = max(len(words), 1), set(words)
    share = lambda drop, of: (len(raw) - len(raw.translate(None, drop))) / of
    hits = len(markers.intersection(_LETTERS.findall(" ".join(kinds)))) if markers else 0
    symbols, capitals, marks = share(_SYMBOLS, n), share(_CAPITALS, max(len(raw), 1)), share(b"!", n)
    return [1.0, min(symbols, 3.0), float(symbols > 0.3), min(capitals, 1.0), float(capitals > 0.4), min(marks, 3.0), float(marks > 0.3),
            len(kinds) / n, float(len(kinds) < 0.3 * n), np.log1p(n), float(n < 50), min(len(raw) / n, 40.0) / 10, min(float(hits), 3.0), float(hits > 0)]


def marker_words(texts: list[str | None], flags: list[int]) -> frozenset[str]:
    """Words whose documents are flagged far more often than all documents are."""
    base = sum(flags) / max(len(flags), 1)
    seen, flagged = Counter(), Counter()
    for text, flag in zip(texts, flags):
        kinds = set(_LETTERS.findall((text or "").lower()))
        seen.update(kinds)
        if flag:
            flagged.update(kinds)
    if not 0 < base < 1:
        return frozenset()
    z = {w: (k - seen[w] * base) / (seen[w] * base * (1 - base)) ** 0.5 for w, k in flagged.items() if k >= MARKER_DOCS}
    return frozenset(sorted((w for w in z if z[w] > MARKER_Z), key=lambda w: (-z[w], w))[:MAX_MARKERS])


def fit(rows: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Ridge logistic regression by Newton steps, halved until they lower the loss; a single class gives zero weights but the constant's."""
    weights = np.zeros(rows.shape[1])
    rate = (target.sum() + 0.5) / (len(target) + 1)
    weights[0] = np.log(rate / (1 - rate))
    if len(set(target.tolist())) < 2:
        return weights
    penalty, sign = np.array([1e-6] + [RIDGE] * (rows.shape[1] - 1)), 2 * target - 1
    loss = lambda w: np.logaddexp(0, -sign * (rows @ w)).sum() + 0.5 * (penalty * w * w).sum()
    now = loss(weights)
    for _ in range(ROUNDS):
        p = 1 / (1 + np.exp(-np.clip(rows @ weights, -30, 30)))
        step = np.linalg.solve((rows * (p * (1 - p))[:, None]).T @ rows + np.diag(penalty), rows.T @ (p - target) + penalty * weights)
        while (after := loss(weights - step)) > now and np.abs(step).max() > 1e-9:
            step = step / 2
        if now - after < 1e-7 * abs(now):
            break
        weights, now = weights - step, after
    return weights


def labelled(labels: DataFrame, label_id: str = "doc_id", quality_col: str = "quality", toxic_col: str = "toxic") -> DataFrame:
    """(label_id, good, toxic): of several labels of a document the worst counts; a null label isn't bad."""
    worst = labels.where(F.col(label_id).isNotNull()).groupBy(F.col(label_id).cast("long").alias("label_id")).agg(F.min(quality_col).alias("q"), F.max(toxic_col).alias("t"))
    toxic = F.coalesce(F.col("t") == 1, F.lit(False))
    return worst.where("q is not null").select("label_id", ((F.col("q") == 1) & ~toxic).cast("int").alias("good"), toxic.cast("int").alias("toxic"))


def strength(groups: DataFrame) -> float:
    """Beta-binomial strength of (n, good) groups around their parents' rates (column `mean`), by moments over all groups."""
    x = groups.where("n > 0").agg(
        F.count("*").alias("k"), F.sum("n").alias("m"), F.sum(F.expr("cast(n as double) * n")).alias("m2"),
        F.sum(F.expr("n * pow(good / n - mean, 2)")).alias("s"), F.sum(F.expr("n * mean * (1 - mean)")).alias("v"),
    ).first()
    if not x["k"] or x["k"] < 2 or not x["v"]:
        return MAX_STRENGTH
    each, spread = x["v"] / x["m"], x["m"] - x["m2"] / x["m"] - (x["k"] - 1)
    rho = (x["s"] - each * (x["k"] - 1)) / (each * spread) if spread > 0 else 0.0
    return float(min(MAX_STRENGTH, max(1.0, 1 / rho - 1))) if rho > 0 else MAX_STRENGTH


def site_posteriors(labelled_docs: DataFrame) -> tuple[float, DataFrame, DataFrame]:
    """The global rate, counts by host and by (host, path) of labelled_docs (host, path, good), each with the strength of its level and its posterior mean."""
    paths = written(labelled_docs.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("good").alias("good")))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("good").alias("good"))
    total = paths.agg(F.coalesce(F.sum("good"), F.lit(0)), F.coalesce(F.sum("n"), F.lit(0))).first()
    rate = (total[0] + 0.5) / (total[1] + 1)
    hosts = hosts.withColumn("mean", F.lit(rate))
    k = F.lit(strength(hosts))
    hosts = written(hosts.select("host", F.col("n").alias("host_n"), F.col("good").alias("host_good"), k.alias("host_k"), shrunk(F.col("good"), F.col("n"), k, F.col("mean")).alias("host_rate")))
    paths = written(paths.join(hosts.select("host", F.col("host_rate").alias("mean")), "host"))
    k = F.lit(strength(paths))
    paths = paths.select("host", "path", F.col("n").alias("path_n"), F.col("good").alias("path_good"), k.alias("path_k"), shrunk(F.col("good"), F.col("n"), k, F.col("mean")).alias("path_rate"))
    return rate, hosts, written(paths)


def shrunk(good: Column, n: Column, k: Column, mean: Column) -> Column:
    """The beta-binomial posterior mean of `good` of n, with k pseudo-counts at the parent's mean."""
    return (good + k * mean) / (n + k)


def is_held_out(ident: Column) -> Column:
    return F.coalesce(F.crc32(ident.cast("string")) % HOLD_OUT == 1, F.lit(False))


def classify(docs: DataFrame, labels: DataFrame, host: Column | str = "source", path: Column | str = "lang", id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE_DOCS) -> DataFrame:
    """A row per document: doc_id, held_out, evidence, host_rate, path_rate, score (probability of being good), toxicity, kept.

    host and path: columns that name a document's site and the place in it; with a URL column, url_lists.host_of(url) and
    a prefix of url_lists.path_of(url). kept: score at least one half and toxicity under one half. Labels of held-out documents are
    not read, so that they can measure the result. Null host or path count as ''. A null text has the evidence of an
    empty one. Sites without labels get their host's rate or the global one. Without labels nothing is learned: every score is the
    prior of one half. Rows that repeat a doc_id get a row each. An empty table gives no rows. Columns other than those named are not read.
    """
    site = lambda c: F.coalesce((F.col(c) if isinstance(c, str) else c).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), site(host).alias("host"), site(path).alias("path"), F.col(text_col).cast("string").alias("text"))
    truth = written(labelled(labels).where(~is_held_out(F.col("label_id"))))
    n = truth.count()
    near = F.xxhash64("label_id") <= hash_cut(sample / max(n, 1))
    picked = rows.select("doc_id", "text").join(F.broadcast(truth.where(near).orderBy(F.xxhash64("label_id")).limit(2 * sample)), F.expr("doc_id = label_id"))
    picked = picked.dropDuplicates(["doc_id", "text"]).orderBy(F.xxhash64("doc_id"), "doc_id", "text").limit(2 * sample).select("doc_id", "text", "good", "toxic")
    picked = sorted(picked.collect(), key=lambda r: (r["doc_id"], r["text"] or ""))
    texts, good, toxic = ([r[c] for r in picked] for c in ("text", "good", "toxic"))
    markers = marker_words(texts, toxic)
    seen = np.array([signals(t, markers) for t in texts]) if picked else np.zeros((0, len(signals("", markers))))
    center = seen[:, 1:].mean(axis=0) if len(seen) else np.zeros(seen.shape[1] - 1)
    scale = np.maximum(seen[:, 1:].std(axis=0), 1e-3) if len(seen) else np.ones(seen.shape[1] - 1)
    norm = lambda x: np.concatenate([x[:, :1], (x[:, 1:] - center) / scale], axis=1)
    heads = [fit(norm(seen), np.array(y, dtype=float)) if len(seen) else np.zeros(seen.shape[1]) for y in (good, toxic)]
    base = (sum(good) + 0.5) / (len(good) + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = norm(np.array([signals(t.as_py(), markers) for t in batch.column("text")]).reshape(-1, len(center) + 1))
            evidence = np.clip(x @ heads[0], -30, 30) - np.log(base / (1 - base))
            toxicity = 1 / (1 + np.exp(-np.clip(x @ heads[1], -30, 30)))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "host", "path")), pa.array(evidence), pa.array(toxicity)], ["doc_id", "host", "path", "evidence", "toxicity"])

    marked = written(rows.mapInArrow(run, "doc_id long, host string, path string, evidence double, toxicity double"))
    marked = marked.join(truth.select("label_id", "good"), F.expr("doc_id = label_id"), "left")
    rate, hosts, paths = site_posteriors(marked.where("label_id is not null").select("host", "path", "good"))
    joined = marked.join(hosts, "host", "left").join(paths, ["host", "path"], "left")
    # Less the document's own label, where it has one.
    own = F.col("label_id").isNotNull().cast("int")
    mine = F.coalesce("good", F.lit(0))
    host_rate = F.coalesce(shrunk(F.col("host_good") - mine, F.col("host_n") - own, F.col("host_k"), F.lit(rate)), F.lit(rate))
    joined = joined.withColumn("host_rate", host_rate)
    path_rate = F.coalesce(shrunk(F.col("path_good") - mine, F.col("path_n") - own, F.col("path_k"), F.col("host_rate")), F.col("host_rate"))
    joined = joined.withColumn("path_rate", path_rate).withColumn("score", F.expr("1 / (1 + exp(-(evidence + ln(path_rate / (1 - path_rate)))))"))
    kept = F.expr("score >= 0.5 and toxicity < 0.5").alias("kept")
    return joined.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "evidence", "host_rate", "path_rate", "score", "toxicity", kept)
