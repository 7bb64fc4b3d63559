"""Best-fit packing of token sequences by bin completion with branch and bound.

Documents become pieces of at most `capacity` tokens. The packing problem is solved on the histogram of piece lengths, which has
at most `capacity` entries however many documents there are: the driver finds fillings and how often each repeats, and the
pieces are then assigned by their rank among the pieces of their length.
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import if_small, written

CAPACITY, END_ID = 2048, 0
#: Chunks and words whose ids a Python worker keeps.
CACHE_CHUNKS, CACHE_WORDS = 600_000, 600_000
_LETTERS, _MARKS = re.compile("[a-zß-öø-ÿ]+"), ".,;:!?|#$%&*"
#: Nodes of each search, and the fillings that the first one tries at a node.
MAX_NODES, MAX_FILLINGS, MAX_STEPS = 20_000, 6, 400
#: Sets of pieces that the second search looks at, for each of its nodes.
STEPS = 50

Filling = tuple[tuple[int, int], ...]  # (length, how many of it)


# --- tokens ---------------------------------------------------------------------------------------------------------------


class WordIds:
    """Token ids of a text as little-endian bytes, by way of its white-space separated chunks.

    The tokenizer drops white space and never joins characters across it, so a text's ids are its chunks' ids in a row. A chunk of Latin
    letters and then punctuation is two of the tokenizer's own words; the letters' ids are kept in lower case, and new ones are
    learned from the tokenizer's model without its normaliser. Other chunks, and texts with a special token's opening or
    with separator characters on which Python and the tokenizer differ, go through the tokenizer as they are.
    """

    def __init__(self, path: str):
        import numpy as np
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.tokenizer, self.letters = Tokenizer.from_file(path), Tokenizer.from_file(path)
        self.letters.normalizer = normalizers.Sequence([])
        self.letters.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.chunks: dict[str, bytes] = {}
        self.words: dict[str, bytes] = {}
        self.is_end = np.zeros(self.tokenizer.get_vocab_size(), bool)
        self.is_end[[k for t, k in self.tokenizer.get_vocab().items() if t.endswith("</w>")]] = True

    def __call__(self, text: str) -> bytes:
        if "<|" in text or "\x1c" in text or "\x1d" in text or "\x1e" in text or "\x1f" in text:
            return self._bytes(text)
        chunks = text.split()
        missing = set(chunks).difference(self.chunks)
        if missing:
            if len(self.chunks) + len(missing) > CACHE_CHUNKS:
                self.chunks.clear()
                missing = set(chunks)
            self._learn(missing)
        return b"".join(map(self.chunks.__getitem__, chunks))

    def _learn(self, chunks: set[str]) -> None:
        if len(self.words) + len(chunks) > CACHE_WORDS:
            self.words.clear()
        words, parts, others = self.words, [], []
        for c in chunks:
            low = c.lower()
            word = low.rstrip(_MARKS)
            if word.isascii() and word.isalpha() or _LETTERS.fullmatch(word):
                parts.append((c, word, low[len(word) :]))
            else:
                others.append(c)
        new = list({word for _, word, _ in parts if word not in words})
        for k in range(0, len(new), 1000):
            self._learn_letters(new[k : k + 1000])
        for marks in {m for _, _, m in parts if m not in words}:
            words[marks] = self._bytes(marks)
        self.chunks.update([(c, words[word] + words[marks]) for c, word, marks in parts])
        self.chunks.update([(c, self._bytes(c)) for c in others])

    def _learn_letters(self, words: list[str]) -> None:
        import numpy as np

        ids = np.array(self.letters.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, dtype="<u4")
        raw, cuts = ids.tobytes(), (4 * (np.flatnonzero(self.is_end[ids]) + 1)).tolist()
        self.words.update(zip(words, (raw[a:b] for a, b in zip([0, *cuts], cuts)), strict=True))

    def _bytes(self, text: str) -> bytes:
        return b"".join(x.to_bytes(4, "little") for x in self.tokenizer.encode(text, add_special_tokens=False).ids)


_WORD_IDS: dict[str, WordIds] = {}


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, task, nth (of the task's pieces of that length), and ids if they are kept."""
    fields = [("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("task", pa.int32()), ("nth", pa.int64())]
    schema = pa.schema(fields + [("ids", pa.binary())] * keep_ids)
    ddl = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long" + ", ids binary" * keep_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = _WORD_IDS.setdefault(tokenizer_path, None) or WordIds(tokenizer_path)
        _WORD_IDS[tokenizer_path] = ids_of
        task, seen = TaskContext.get().partitionId(), Counter()
        for batch in batches:
            cols: list[list] = [[] for _ in schema]
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                raw = ids_of(text.as_py() or "") + END_ID.to_bytes(4, "little")
                for n, at in enumerate(range(0, len(raw), 4 * capacity)):
                    part = raw[at : at + 4 * capacity]
                    row = [doc, n, at // 4, len(part) // 4, zlib.crc32(part), task, seen[len(part)], part]
                    seen[len(part)] += 1
                    for col, x in zip(cols, row):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema)], schema=schema)

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(run, ddl)


# --- the packing problem on a histogram -----------------------------------------------------------------------------------


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """The larger of the total divided by the capacity and, for each k, the pieces too long to share with one of length k plus what the others need besides."""
    lengths = sorted(counts)
    best = -(-sum(n * c for n, c in counts.items()) // capacity)
    for k in [0, *(n for n in lengths if 2 * n <= capacity)]:
        alone = sum(counts[n] for n in lengths if n > capacity - k)
        large = [n for n in lengths if capacity - k >= n > capacity / 2]
        pairs = sum(counts[n] for n in large)
        room = pairs * capacity - sum(n * counts[n] for n in large)
        rest = sum(n * counts[n] for n in lengths if k <= n and 2 * n <= capacity)
        best = max(best, alone + pairs + max(0, -(-(rest - room) // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[int, Filling]]:
    """Best-fit decreasing, for all pieces of a length at once: (repeats, filling)."""
    open_: dict[int, Counter] = {}  # free room -> filling (lengths in a row) -> bins
    rooms: list[int] = []

    def put(room: int, filling: tuple[int, ...], n: int) -> None:
        if room not in open_:
            open_[room] = Counter()
            rooms.insert(bisect_left(rooms, room), room)
        open_[room][filling] += n

    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left:
            k = bisect_left(rooms, length)
            if k == len(rooms):
                each = capacity // length
                full, rest = divmod(left, each)
                if full:
                    put(capacity - each * length, (length,) * each, full)
                if rest:
                    put(capacity - rest * length, (length,) * rest, 1)
                break
            room = rooms[k]
            filling, bins = open_[room].popitem()
            each = room // length
            full, rest = divmod(min(left, bins * each), each)
            if bins > full + bool(rest):
                open_[room][filling] = bins - full - bool(rest)
            elif not open_[room]:
                del open_[room], rooms[k]
            if full:
                put(room - each * length, filling + (length,) * each, full)
            if rest:
                put(room - rest * length, filling + (length,) * rest, 1)
            left -= full * each + rest
    return [(n, tuple(sorted(Counter(f).items(), reverse=True))) for group in open_.values() for f, n in group.items()]


def fillings(counts: dict[int, int], lengths: list[int], room: int) -> list[tuple[int, ...]]:
    """A few of the best undominated sets of pieces for the room beside the largest piece, least waste first. lengths: those that are left, in order.

    A set is dominated if a piece outside it could take the place of some of its pieces, wasting no more. These are sets of up to four
    pieces, and then what still fits; all_fillings has the rest.
    """
    found: list[tuple[int, tuple[int, ...]]] = []
    steps = 0

    def free(n: int, chosen: tuple[int, ...]) -> bool:
        return counts[n] > chosen.count(n)

    def dominated(chosen: tuple[int, ...], waste: int) -> bool:
        for mask in range(1, 1 << min(len(chosen), 4)):
            inside = [x for k, x in enumerate(chosen[:4]) if mask >> k & 1]
            least = sum(inside) + (len(inside) == 1)
            k = bisect_left(lengths, least)
            if any(free(n, chosen) for n in lengths[k : bisect_right(lengths, sum(inside) + waste)][:3]):
                return True
        return False

    def extend(chosen: tuple[int, ...], room: int, most: int, items: int) -> bool:
        """Adds the sets of so many more pieces, none over `most`; true ends the search."""
        nonlocal steps
        top = bisect_right(lengths, min(room, most)) - 1
        if items == 1:
            while top >= 0 and not free(lengths[top], chosen):
                top -= 1
            if top >= 0:
                found.append((room - lengths[top], (*chosen, lengths[top])))
                return room == lengths[top]
            return False
        for k in range(top, -1, -1):
            steps += 1
            if steps > MAX_STEPS * items or lengths[k] * items < room - (found and min(found)[0] or room):
                break
            if free(lengths[k], chosen) and extend((*chosen, lengths[k]), room - lengths[k], lengths[k], items - 1):
                return True
        return False

    for items in (1, 2, 3, 4):
        steps = 0
        if extend((), room, room, items):
            break
    if not found:
        return [()]
    best = sorted(set(found), key=lambda x: (x[0], len(x[1])))
    if best[0][0] == 0:
        return [best[0][1]]
    out = [(w, s) for w, s in best[: 8 * MAX_FILLINGS] if not dominated(s, w)] or best[:1]
    return [_topped(counts, lengths, s, w) for w, s in out[:MAX_FILLINGS]]


def _topped(counts: dict[int, int], lengths: list[int], chosen: tuple[int, ...], waste: int) -> tuple[int, ...]:
    """With the largest pieces that still fit."""
    k = bisect_right(lengths, waste) - 1
    while k >= 0 and waste >= lengths[0]:
        if lengths[k] <= waste and counts[lengths[k]] > chosen.count(lengths[k]):
            chosen, waste = (*chosen, lengths[k]), waste - lengths[k]
        else:
            k -= 1
    return chosen


class OutOfSteps(Exception):
    pass


def all_fillings(counts: dict[int, int], lengths: list[int], room: int, steps: list[int]) -> Iterator[tuple[int, ...]]:
    """Every undominated set of pieces for the room, larger pieces first. Dominated is a set beside which another piece fits, or of which one piece could be swapped for a larger one.

    steps: one number, which every set looked at lowers by one; OutOfSteps is raised at zero.
    """

    def extend(chosen: tuple[int, ...], top: int, room: int) -> Iterator[tuple[int, ...]]:
        steps[0] -= 1
        if steps[0] < 0:
            raise OutOfSteps
        for k in range(bisect_right(lengths, room, 0, top + 1) - 1, -1, -1):
            n = lengths[k]
            if counts[n] > chosen.count(n):
                yield from extend((*chosen, n), k, room - n)
        spare = [n for n in lengths if counts[n] > chosen.count(n)]
        if (not spare or spare[0] > room) and not any(x < n <= x + room for x in set(chosen) for n in spare):
            yield chosen

    return extend((), len(lengths) - 1, room)


def bin_completion(counts: dict[int, int], capacity: int = CAPACITY, max_nodes: int = MAX_NODES) -> list[tuple[int, Filling]]:
    """(repeats, filling) in as few bins as the searches find; see solve."""
    return solve(counts, capacity, max_nodes)[0]


def solve(counts: dict[int, int], capacity: int = CAPACITY, max_nodes: int = MAX_NODES) -> tuple[list[tuple[int, Filling]], bool]:
    """(repeats, filling) of each kind of bin, and whether their number is proven to be the least.

    Best-fit decreasing is the first incumbent. If it is over the lower bound, a search of a few good fillings at a node, each repeated as
    often as it can be, looks for a better one; and if there are no more pieces than max_nodes, a search of all undominated fillings, a
    bin at a time. The result is proven if it meets the lower bound or the second search ends within max_nodes nodes and STEPS times as many sets.
    """
    best, least = _few(counts, capacity, max_nodes)
    if sum(n for n, _ in best) == least:
        return best, True
    return _all(counts, capacity, best, least, max_nodes) if sum(counts.values()) <= max_nodes else (best, False)


def _all(counts: dict[int, int], capacity: int, best: list[tuple[int, Filling]], least: int, max_nodes: int) -> tuple[list[tuple[int, Filling]], bool]:
    left = {n: c for n, c in counts.items() if c}
    total, n_best = sum(n * c for n, c in left.items()), sum(n for n, _ in best)
    path: list[tuple[int, ...]] = []
    seen: dict[tuple, int] = {}  # what was left, and the fewest bins that led there
    waste, nodes, steps = 0, 0, [STEPS * max_nodes]

    def branches() -> Iterator[tuple[int, ...]]:
        lengths = sorted(n for n, c in left.items() if c)
        top = lengths[-1]
        left[top] -= 1
        try:
            options = list(all_fillings(left, lengths if left[top] else lengths[:-1], capacity - top, steps))
        except OutOfSteps:
            options = []
        left[top] += 1
        return iter(sorted(((top, *x) for x in options), key=sum, reverse=True))

    stack = [branches()]
    while stack and nodes < max_nodes and steps[0] >= 0 and n_best > least:
        nodes += 1
        chosen = next(stack[-1], None)
        if chosen is None:
            stack.pop()
            if path:
                undone = path.pop()
                waste -= capacity - sum(undone)
                for n in undone:
                    left[n] += 1
            continue
        if waste + capacity - sum(chosen) > (n_best - 1) * capacity - total:
            continue
        for n in chosen:
            left[n] -= 1
        state = tuple(sorted((n, c) for n, c in left.items() if c))
        if state and seen.get(state, n_best) <= len(path) + 1 and state in seen:
            for n in chosen:
                left[n] += 1
            continue
        path.append(chosen)
        waste += capacity - sum(chosen)
        if state:
            seen[state] = len(path)
            stack.append(branches())
        else:
            if len(path) < n_best:
                n_best, best = len(path), [(1, tuple(sorted(Counter(x).items(), reverse=True))) for x in path]
            stack.append(iter(()))
    return best, n_best == least or not stack and steps[0] >= 0


def _few(counts: dict[int, int], capacity: int, max_nodes: int) -> tuple[list[tuple[int, Filling]], int]:
    """The best found by a few good fillings a node, and the lower bound.

    Depth first: a node takes the largest piece left, tries its fillings, and repeats each as often as the counts allow. A branch ends
    once its waste leaves no room to use fewer bins than the incumbent.
    """
    counts = {n: c for n, c in counts.items() if c}
    best = best_fit(counts, capacity)
    n_best, least, total = sum(n for n, _ in best), lower_bound(counts, capacity), sum(n * c for n, c in counts.items())
    left, path, nodes = dict(counts), [], 0
    stack: list[Iterator[tuple[int, Filling]]] = []
    waste, n_bins = 0, 0

    def branches() -> Iterator[tuple[int, Filling]]:
        lengths = sorted(n for n, c in left.items() if c)
        top = lengths[-1]
        left[top] -= 1
        options = fillings(left, lengths if left[top] else lengths[:-1], capacity - top)
        left[top] += 1
        for chosen in options:
            filling = tuple(sorted(Counter((top, *chosen)).items(), reverse=True))
            yield min(left[n] // k for n, k in filling), filling

    if n_best > least:
        stack.append(branches())
    while stack and nodes < max_nodes and n_best > least:
        nodes += 1
        option = next(stack[-1], None)
        if option is None:
            stack.pop()
            if path:
                repeats, filling = path.pop()
                n_bins, waste = n_bins - repeats, waste - repeats * (capacity - sum(n * k for n, k in filling))
                for n, k in filling:
                    left[n] += repeats * k
            continue
        repeats, filling = option
        more = repeats * (capacity - sum(n * k for n, k in filling))
        if waste + more > (n_best - 1) * capacity - total:
            continue
        path.append(option)
        n_bins, waste = n_bins + repeats, waste + more
        for n, k in filling:
            left[n] -= repeats * k
        if any(left.values()):
            stack.append(branches())
        else:
            if n_bins < n_best:
                best, n_best = list(path), n_bins
            stack.append(iter(()))
    return best, least


# --- the assignment -------------------------------------------------------------------------------------------------------


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """A row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (and ids if kept).

    Null texts are empty: one piece, the end id. Rows that repeat are packed once each. An empty table gives no rows. Columns other
    than the two named are not read. The number of sequences is the least possible where solve proves it, and else best-fit's or fewer.
    """
    spark = docs.sparkSession
    cut = written(pieces(docs, tokenizer_path, capacity, id_col, text_col, keep_ids))
    per_task = written(cut.groupBy("length", "task").agg(F.count("*").alias("n")))
    counts = {r["length"]: r["n"] for r in per_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    runs, base, taken = [], 0, Counter()
    whole = [(counts.pop(capacity), ((capacity, 1),))] if capacity in counts else []
    for repeats, filling in whole + bin_completion(counts, capacity):
        at = 0
        for length, k in filling:
            runs.append((length, taken[length], taken[length] + repeats * k, k, base, at))
            taken[length] += repeats * k
            at += length * k
        base += repeats
    schema = T.StructType([T.StructField(x, T.LongType()) for x in ("run_length", "low", "high", "each", "base", "at")])
    runs = spark.createDataFrame(runs, schema)
    before = F.sum("n").over(_by_length())
    starts = per_task.select(F.col("length").alias("of_length"), F.col("task").alias("of_task"), F.coalesce(before, F.lit(0)).alias("before"))
    ranked = cut.join(written(starts), F.expr("length = of_length AND task = of_task")).withColumn("rank", F.expr("before + nth"))
    placed = ranked.join(if_small(runs), F.expr("length = run_length AND rank >= low AND rank < high"))
    return placed.select(
        "doc_id", "piece", "start", "length", "ids_crc32", F.expr("base + (rank - low) div each").alias("sequence_id"),
        F.expr("at + (rank - low) % each * length").alias("offset"), *["ids"] * keep_ids,
    )


def _by_length():
    from pyspark.sql import Window

    return Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
