"""SimHash near-duplicates by fuzzy hashing with the binary Golay code.

A 64-bit fingerprint is cut into segments of 22, 21 and 21 bits, each padded with zeros to the 23 bits of the perfect Golay
code, which has one codeword within 3 bits of every word. A segment's near keys are the indices of its nearest codeword and,
if that is 3 bits away, of the five codewords 4 bits away. Of two segments at most one bit apart, each has the other's nearest
codeword among its near keys.

Four differing bits leave either two segments with at most one error each, or (2, 2, 0) a segment without error. So two
fingerprints within 4 bits share a key of one of six tables: the exact value of a segment, or, for two segments, the nearest
index of one and a near index of the other. The candidates of each key are joined and their distance is verified.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, fresh, if_small, written

GENERATOR, CHECK_BITS, WORD_BITS = 0b101011100011, 11, 23  # fixed values of the binary Golay code
SEGMENTS = ((0, 22), (22, 21), (43, 21))  # (first bit, bits)
SHINGLE_WORDS, MAX_BITS, SEED = 4, 4, 42
#: Rows from which a key that holds a single group is left out of the join.
SETTLED_ROWS = 64


def fingerprint(text: str | None, words_in_shingle: int = SHINGLE_WORDS) -> int:
    """Of the whole text: ASCII lower case, words between ASCII white space, a bit is set if it is in over half the shingles' hashes."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined, at, starts, ends = b" ".join(words), 0, [], []
    for n in map(len, words):
        starts.append(at)
        ends.append(at + n)
        at += n + 1
    last = max(len(words) - words_in_shingle, 0)
    cuts = zip(starts[: last + 1], ends[min(words_in_shingle, len(words)) - 1 :])
    total, set_bits, digest = 0, np.zeros(64, np.int64), xxhash.xxh64_intdigest
    hashes = [digest(joined[a:b], SEED) for a, b in cuts]
    for k in range(0, len(hashes), 65536):
        part = np.array(hashes[k : k + 65536], dtype="<u8")
        total += len(part)
        set_bits += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(set_bits * 2 > total, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and fp, the fingerprint as a signed long. A null or wordless text has fingerprint zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint(x.as_py()) for x in batch.column(1)], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(found)], ["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(run, "doc_id long, fp long")


@lru_cache(maxsize=1)
def golay_tables() -> tuple[np.ndarray, ...]:
    """Remainders of the high 12 and low 11 bits; by remainder: the nearest codeword's error, its weight, and the five errors of weight 4 (zero if the nearest is nearer than 3)."""

    def rest(word: int) -> int:
        for bit in range(WORD_BITS - 1, CHECK_BITS - 1, -1):
            if word >> bit & 1:
                word ^= GENERATOR << (bit - CHECK_BITS)
        return word

    of_bit = [rest(1 << k) for k in range(WORD_BITS)]
    high = np.array([rest(k << CHECK_BITS) for k in range(1 << 12)], dtype=np.int64)
    leader, weight, fours = np.zeros(1 << CHECK_BITS, np.int64), np.zeros(1 << CHECK_BITS, np.int64), [[] for _ in range(1 << CHECK_BITS)]
    for n in range(1, 5):
        for bits in combinations(range(WORD_BITS), n):
            r = 0
            for k in bits:
                r ^= of_bit[k]
            if n < 4:
                leader[r], weight[r] = sum(1 << k for k in bits), n
            else:
                fours[r].append(sum(1 << k for k in bits))
    return high, leader, weight, np.array([x or [0] * 5 for x in fours], dtype=np.int64)


def near_keys(words: np.ndarray) -> np.ndarray:
    """(n, 6) indices of codewords: the nearest first, then those 4 bits away, or -1 if the nearest is nearer than 3."""
    high, leader, weight, fours = golay_tables()
    rest = high[words >> CHECK_BITS] ^ (words & ((1 << CHECK_BITS) - 1))
    nearest = (words ^ leader[rest]) >> CHECK_BITS
    others = np.where((weight[rest] == 3)[:, None], (words[:, None] ^ fours[rest]) >> CHECK_BITS, -1)
    return np.concatenate([nearest[:, None], others], axis=1)


def keys_of(fps: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Position in fps, key and side of every key: side 0 asks, side 1 answers, side 2 does both."""
    parts = [((fps.view(np.uint64) >> np.uint64(at)).astype(np.int64)) & ((1 << n) - 1) for at, n in SEGMENTS]
    near, here, out = [near_keys(p) for p in parts], np.arange(len(fps)), []
    for t, part in enumerate(parts):
        out.append((here, t << 24 | part, np.full(len(fps), 2, np.int32)))
    for t, (i, j) in enumerate(combinations(range(3), 2), 3):
        for side, fixed, free, swap in ((0, i, j, False), (1, j, i, True)):
            a, b = near[fixed][:, :1], near[free]
            key = (t << 24) | ((b << 12 | a) if swap else (a << 12 | b))
            row, col = np.nonzero(b >= 0)
            out.append((row, key[row, col], np.full(len(row), side, np.int32)))
    return tuple(np.concatenate(x) for x in zip(*out))


def keyed(fps: DataFrame) -> DataFrame:
    """(key, side, fp, label) of every key of every fingerprint of (fp, label)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp, label = (batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
            for k in range(0, len(fp), 4096):
                at, key, side = keys_of(fp[k : k + 4096])
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (key, side, fp[k : k + 4096][at], label[k : k + 4096][at])], ["key", "side", "fp", "label"])

    return fps.select("fp", "label").mapInArrow(run, "key long, side int, fp long, label long")


def link_groups(distinct: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(fp, label) for the distinct fingerprints (fp): the same label exactly if a chain of links of at most max_bits joins two.

    First each key's fingerprints are linked to the key's smallest one, where they are near enough. Then the keys are joined, less
    the large ones that hold a single group by now, and only pairs of different groups are compared: within a large group of near
    copies no pairs are made.
    """
    if max_bits > 4:
        raise ValueError("the six key tables find distances of at most 4 bits")
    near = lambda a, b: F.bit_count(F.col(a).bitwiseXOR(F.col(b))) <= max_bits
    distinct = written(distinct.select("fp"))
    keys = written(keyed(distinct.withColumn("label", F.col("fp"))).select("key", "side", "fp"))
    first = written(keys.groupBy("key").agg(F.min("fp").alias("u"), F.max("fp").alias("last")).where("u <> last").select("key", "u"))
    stars = keys.join(first, "key").where(near("fp", "u") & F.expr("fp <> u")).select("u", F.col("fp").alias("v")).distinct()
    labels = written(_labelled(distinct, components(stars)))
    keys = written(keyed(labels))
    settled = keys.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.count("*").alias("n"))
    keys = keys.join(written(settled.where(f"low = high and n >= {SETTLED_ROWS}").select("key")), "key", "left_anti")
    ask = keys.where("side <> 1").select("key", F.col("fp").alias("a"), F.col("label").alias("u"))
    answer = keys.where("side <> 0").select("key", F.col("fp").alias("b"), F.col("label").alias("v"))
    more = ask.join(answer, "key").where(F.expr("u <> v") & near("a", "b")).select("u", "v").distinct()
    merged = components(more).withColumnRenamed("node", "old").withColumnRenamed("label", "new")
    return labels.join(merged, labels["label"] == merged["old"], "left").select("fp", F.coalesce("new", "label").alias("label"))


def _labelled(distinct: DataFrame, found: DataFrame) -> DataFrame:
    return distinct.join(found, distinct["fp"] == found["node"], "left").select("fp", F.coalesce("label", "fp").alias("label"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = MAX_BITS) -> DataFrame:
    """A row per document: doc_id, fingerprint (16 hex digits), component_id (the smallest doc_id reachable over links).

    Null and wordless texts have fingerprint zero and link like others. Rows that repeat a doc_id each get their row. An empty
    table gives an empty result. Columns other than the two named are not read.
    """
    marked = written(fingerprints(docs, id_col, text_col))
    groups = written(link_groups(marked.select("fp").distinct(), max_bits))
    smallest = marked.groupBy("fp").agg(F.min("doc_id").alias("doc_id")).join(groups, "fp")
    smallest = written(smallest.groupBy("label").agg(F.min("doc_id").alias("component_id")))
    # A large group's fingerprints share a label: the labels are broadcast while they are small, and else the adaptive join splits its rows.
    of_fp = written(groups.join(if_small(smallest), "label").select("fp", "component_id"))
    return marked.join(of_fp, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group, with all its columns: one with the group's smallest id, and of several such rows one with the smallest hash of its text.

    Rows without an id stay. Columns may have any names.
    """
    none, twice, times, text_hash, of_id, of_text = fresh(docs, "__gone", "__again", "__times", "__text", "__id", "__hash")
    marked = written(near_duplicates(docs.where(F.col(id_col).isNotNull()), id_col, text_col))
    gone = written(marked.where("doc_id <> component_id").select(F.col("doc_id").alias(none)).distinct())
    repeated = written(marked.where("doc_id = component_id").groupBy(F.col("doc_id").alias(twice)).agg(F.count("*").alias(times)).where(F.col(times) > 1))
    ident = F.col(id_col).cast("long")
    kept = docs.join(if_small(gone), ident == F.col(none), "left_anti")
    if not repeated.limit(1).count():
        return kept
    once = kept.join(if_small(repeated), ident == F.col(twice), "left_anti")
    # Rows that share an id: of those in one group, which has that id's name, one stays.
    again = written(kept.join(if_small(repeated), ident == F.col(twice), "left_semi"))
    texts = again.select(ident.alias("doc_id"), F.col(text_col).cast("string").alias("text")).distinct().withColumn("h", F.xxhash64("text"))
    fps = written(fingerprints(texts, "h", "text").withColumnRenamed("doc_id", "h").distinct())
    first = texts.join(fps, "h").join(written(link_groups(fps.select("fp").distinct())), "fp").groupBy("doc_id", "label").agg(F.min("h").alias("h"))
    first = first.select(F.col("doc_id").alias(of_id), F.col("h").alias(of_text)).distinct()
    hashed = again.withColumn(text_hash, F.xxhash64(F.col(text_col).cast("string")))
    chosen = hashed.join(first, (ident == F.col(of_id)) & (F.col(text_hash) == F.col(of_text)), "left_semi")
    return once.unionByName(chosen.dropDuplicates([id_col, text_hash]).drop(text_hash))
