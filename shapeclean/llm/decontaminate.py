"""Benchmark decontamination: one Aho-Corasick automaton over the words of all test items, scanning each text once.

The automaton's alphabet is the benchmark's vocabulary; any other word is letter zero, which no pattern holds. So a text is one
pass over its words, and a match's word positions map to character offsets of the original text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, written

WINDOW_WORDS = 10
#: Bytes of benchmark text in one automaton, which takes some fifty times that in memory; a larger benchmark is scanned for in as many passes.
MAX_AUTOMATON_BYTES = 8 << 20
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_SPACED = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))

SPANS = "n_words long, words array<array<long>>, spans array<array<long>>, items array<string>"
_ARROW = [pa.field("n_words", pa.int64()), pa.field("words", pa.list_(pa.list_(pa.int64()))), pa.field("spans", pa.list_(pa.list_(pa.int64()))), pa.field("items", pa.list_(pa.string()))]


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(_SPACED).split()


class Automaton:
    """Over the windows of (item id, text) pairs."""

    def __init__(self, items: list[tuple[str, str]], window: int = WINDOW_WORDS):
        self.letters: dict[bytes, int] = {}
        windows: dict[tuple[int, ...], set[str]] = {}
        for item, text in items:
            word = tuple(self.letters.setdefault(w, len(self.letters) + 1) for w in words_of(text))
            for k in range(max(len(word) - window, 0) + 1 if word else 0):
                windows.setdefault(word[k : k + window], set()).add(item)
        self.patterns = [(len(w), sorted(found)) for w, found in windows.items()]
        self.machine = ahocorasick.Automaton(ahocorasick.STORE_INTS, ahocorasick.KEY_SEQUENCE)
        for k, w in enumerate(windows):
            self.machine.add_word(w, k)
        if windows:
            self.machine.make_automaton()

    def scan(self, words: list[bytes]) -> tuple[list[list[int]], set[str]]:
        """Merged ranges [first word, end) of the hit words, and the items found."""
        if not self.patterns or not words:
            return [], set()
        letter, ranges, seen = self.letters.get, [], set()
        for end, k in self.machine.iter(tuple([letter(w, 0) for w in words])):
            seen.add(k)
            ranges.append([end + 1 - self.patterns[k][0], end + 1])
        return merged(ranges), {x for k in seen for x in self.patterns[k][1]}


def merged(ranges: list[list[int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def scan(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW_WORDS, max_bytes: int = MAX_AUTOMATON_BYTES) -> DataFrame:
    """A row per document: doc_id, n_words, words (ranges of hit words), spans (the same as character offsets of the text), items.

    Null texts and texts without words have no hits; items without id or words have no windows. The benchmark is read to the
    driver in parts of about max_bytes, each its own automaton; with more than one, the rows are numbered and stored first, and
    the parts' hits are merged by that number, so that repeated and null ids stay rows of their own.
    """
    items = benchmark.where(F.col(item_col).isNotNull() & F.col(item_text_col).isNotNull()).select(F.col(item_col).cast("string").alias("item"), F.col(item_text_col).cast("string").alias("text"))
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = total // max_bytes + 1
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    if n == 1:
        return _scan_one(rows, [tuple(r) for r in items.collect()], window)
    rows = written(rows.select(F.monotonically_increasing_id().alias("row"), "doc_id", "text"))
    union = None
    for k in range(n):
        part = _scan_one(rows, [tuple(r) for r in items.where(F.pmod(F.xxhash64("item"), F.lit(n)) == k).collect()], window)
        union = part if union is None else union.unionByName(part)
    return _merge(union)


def _scan_one(rows: DataFrame, items: list[tuple[str, str]], window: int) -> DataFrame:
    """The text, the last column, becomes what is found in it; the others, of type long, stay."""
    keys = rows.columns[:-1]
    schema = pa.schema([*(pa.field(c, pa.int64()) for c in keys), *_ARROW])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = Automaton(items, window)
        for batch in batches:
            found_in = []
            for text in batch.column(len(keys)):
                text = text.as_py()
                words = words_of(text)
                ranges, found = automaton.scan(words)
                spans = []
                if ranges:
                    at = [m.span() for m in WORD.finditer(re.sub("[A-Z]+", lambda m: m[0].lower(), text))]
                    spans = [[at[a][0], at[b - 1][1]] for a, b in ranges]
                found_in.append((len(words), ranges, spans, sorted(found)))
            cols = [list(x) for x in zip(*found_in)] or [[], [], [], []]
            yield pa.RecordBatch.from_arrays([*(batch.column(k).cast(pa.int64()) for k in range(len(keys))), *(pa.array(x, f.type) for x, f in zip(cols, _ARROW))], schema=schema)

    return rows.mapInArrow(run, ", ".join(f"{c} long" for c in keys) + ", " + SPANS)


def _merge(parts: DataFrame) -> DataFrame:
    """A row per row number. Ranges of words that touch become one, and so do their spans, as in a scan for everything at once."""

    def one(found):
        words, spans = [], []
        for w, s in sorted((list(w), list(s)) for f in found for w, s in zip(f["words"], f["spans"])):
            if words and w[0] <= words[-1][1]:
                words[-1][1], spans[-1][1] = max(words[-1][1], w[1]), max(spans[-1][1], s[1])
            else:
                words.append(w)
                spans.append(s)
        return words, spans

    both = F.udf(one, "words array<array<long>>, spans array<array<long>>")
    gathered = parts.groupBy("row").agg(
        F.max("doc_id").alias("doc_id"), F.max("n_words").alias("n_words"), F.collect_list(F.struct("words", "spans")).alias("found"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"),
    )
    return gathered.withColumn("both", both("found")).select("doc_id", "n_words", "both.words", "both.spans", "items")


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256 (of the sorted item ids, comma-joined), contaminated."""
    n_hit = F.aggregate("words", F.lit(0).cast("long"), lambda total, r: total + r[1] - r[0])
    return found.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW_WORDS) -> DataFrame:
    """The documents without any window of the benchmark; rows without an id or a text stay. Columns may have any names."""
    (name,) = fresh(docs, "__hit")
    hit = scan(docs.where(F.col(id_col).isNotNull()), benchmark, id_col, text_col, window=window).where(F.size("words") > 0)
    return docs.join(hit.select(F.col("doc_id").alias(name)).distinct(), F.col(id_col).cast("long") == F.col(name), "left_anti")
