"""Language identification by unigram models of pieces, marginalised over segmentations.

The vocabulary of pieces is a public tokenizer's and stays fixed. A language's model is a probability for each piece; a word's
probability is the sum, over all ways to cut it into pieces, of the product of their probabilities, by a forward pass. A text's
words are independent, so each distinct word is scored once per worker.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import hash_cut

UNKNOWN = "und"
#: Training documents per language: a bounded sample, whole texts, by the hash of their id.
SAMPLE_DOCS = 150
EM_ROUNDS, FLOOR_SHARE, UNKNOWN_CHARACTER = 2, 0.02, 1e-8
#: Words whose scores a Python worker keeps, and the languages at most.
CACHE_WORDS, MAX_LANGUAGES = 500_000, 200
DOCS_AT_ONCE, MAX_AT_ONCE = 256, 24

_LETTERS = re.compile(r"[^\W\d_]+")
Table = dict[str, tuple[float, ...]]


def vocabulary(path: str) -> list[str]:
    """The tokenizer's pieces of lower-case letters, with or without the mark of a word's start."""
    from sentencepiece import SentencePieceProcessor

    model = SentencePieceProcessor(model_file=path)
    pieces = (model.id_to_piece(k) for k in range(model.get_piece_size()) if not (model.is_byte(k) or model.is_control(k) or model.is_unknown(k)))
    return [p for p in pieces if (body := p.removeprefix("▁")) == body.lower() and (body.isalpha() or p == "▁")]


def words_of(text: str) -> list[str]:
    """Runs of letters, in lower case, each behind the mark of a word's start."""
    return ["▁" + w for w in _LETTERS.findall(text.lower())]


def forward(word: str, table: Table, longest: int, n: int) -> list[float]:
    """Natural logarithms of the word's probability in each of the n languages."""
    unknown, scale = (UNKNOWN_CHARACTER,) * n, 0.0
    before: list[list[float] | tuple[float, ...]] = [(1.0,) * n]  # of the last `longest` places
    get, langs = table.get, range(n)
    for end in range(1, len(word) + 1):
        total = [0.0] * n
        first = end - len(before)
        for k, alpha in enumerate(before):
            piece = get(word[first + k : end])
            if piece is not None:
                for x in langs:
                    total[x] += alpha[x] * piece[x]
        if not any(total):
            total = [a * u for a, u in zip(before[-1], unknown)]
        if max(total) < 1e-120:
            before = [[a * 1e120 for a in alpha] for alpha in before]
            total, scale = [a * 1e120 for a in total], scale - 120 * math.log(10)
        before = [*before[-(longest - 1) :], total]
    return [math.log(max(a, 1e-300)) + scale for a in before[-1]]


def forward_many(words: list[str], index: dict[str, int], p: np.ndarray, longest: int) -> np.ndarray:
    """(words, languages) of the same logarithms: words of one length at a time, a column of the forward table at a time.

    p has a row per piece and a last row of zeros, for spans that are no piece. Words over MAX_AT_ONCE characters, which could underflow, go one by one.
    """
    out, by_length = np.zeros((len(words), p.shape[1])), {}
    for k, w in enumerate(words):
        by_length.setdefault(len(w), []).append(k)
    get, none = index.get, len(p) - 1
    for n, places in by_length.items():
        if n > MAX_AT_ONCE:
            out[places] = [forward(words[k], _View(index, p), longest, p.shape[1]) for k in places]
            continue
        spans = [(i, j) for j in range(1, n + 1) for i in range(max(0, j - longest), j)]
        for part in range(0, len(places), 4096):
            chosen = places[part : part + 4096]
            ids = np.array([get(w[i:j], none) for w in map(words.__getitem__, chosen) for i, j in spans], dtype=np.int32).reshape(len(chosen), len(spans))
            alpha = [np.ones((len(chosen), p.shape[1]))]
            at = 0
            for j in range(1, n + 1):
                total = np.zeros_like(alpha[0])
                for i in range(max(0, j - longest), j):
                    total += alpha[i] * p[ids[:, at]]
                    at += 1
                missing = total[:, 0] == 0
                if missing.any():
                    total[missing] = alpha[j - 1][missing] * UNKNOWN_CHARACTER
                alpha.append(total)
            out[chosen] = np.log(alpha[n])
    return out


class _View(dict):
    """A piece's probabilities by name, for the one-by-one pass."""

    def __init__(self, index: dict[str, int], p: np.ndarray):
        super().__init__()
        self.index, self.p = index, p

    def get(self, piece: str, default=None):
        k = self.index.get(piece)
        return default if k is None else tuple(self.p[k])


def expected(word: str, spans: list[tuple[int, int]], p: dict[str, float]) -> Counter:
    """How often each piece occurs in a random segmentation of the word; nothing if there is none.

    Forward and backward sums are kept in logarithms of base two besides a scale for each place, so that a word of any length counts.
    """
    n = len(word)
    ahead, back, up, down = [0.0] * (n + 1), [0.0] * (n + 1), [0] * (n + 1), [0] * (n + 1)

    def add(sums: list[float], scales: list[int], at: int, x: float, scale: int) -> None:
        if not sums[at]:
            fraction, shift = math.frexp(x)
            sums[at], scales[at] = fraction, scale + shift
        else:
            sums[at] += math.ldexp(x, max(min(scale - scales[at], 900), -1000))

    ahead[0] = back[n] = 1.0
    for i, j in spans:
        if ahead[i] and (x := p.get(word[i:j], 0.0)):
            add(ahead, up, j, ahead[i] * x, up[i])
    out: Counter = Counter()
    if not ahead[n]:
        return out
    for i, j in reversed(spans):
        if back[j] and (x := p.get(word[i:j], 0.0)):
            add(back, down, i, back[j] * x, down[j])
    for i, j in spans:
        if ahead[i] and back[j] and (x := p.get(word[i:j], 0.0)):
            out[word[i:j]] += math.ldexp(ahead[i] * x * back[j] / ahead[n], max(min(up[i] + down[j] - up[n], 900), -1000))
    return out


def fit_language(counts: Counter, pieces: set[str], longest: int) -> dict[str, float]:
    """Expectation maximisation of the pieces' probabilities on word counts, from their counts as substrings."""
    spans = {w: [(i, j) for j in range(1, len(w) + 1) for i in range(max(0, j - longest), j) if w[i:j] in pieces] for w in counts}
    weights: Counter = Counter()
    for w, n in counts.items():
        for i, j in spans[w]:
            weights[w[i:j]] += n
    for _ in range(EM_ROUNDS):
        total = sum(weights.values()) or 1
        p = {k: x / total for k, x in weights.items()}
        weights = Counter()
        for w, n in counts.items():
            for piece, share in expected(w, spans[w], p).items():
                weights[piece] += n * share
    total = sum(weights.values()) or 1
    return {k: x / total for k, x in weights.items()}


def fit(samples: dict[str, list[str]], pieces: list[str]) -> tuple[list[str], Table]:
    """Languages in order, and each piece's probabilities; a share of each language's mass goes to all pieces alike."""
    langs, known, longest = sorted(samples), set(pieces), max(map(len, pieces))
    models = [fit_language(Counter(w for text in samples[x] for w in words_of(text)), known, longest) for x in langs]
    floor = FLOOR_SHARE / len(pieces)
    return langs, {p: tuple((1 - FLOOR_SHARE) * m.get(p, 0.0) + floor for m in models) for p in pieces}


def training_sample(docs: DataFrame, id_col: str, text_col: str, lang_col: str, size: int = SAMPLE_DOCS) -> dict[str, list[str]]:
    """At most `size` texts of each language, those with the smallest hashes of their id."""
    rows = docs.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull() & (F.crc32(F.col(id_col).cast("string")) % 3 != 1))
    rows = rows.select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text"), F.xxhash64(F.col(id_col).cast("string")).alias("h"))
    counts = rows.where(F.col("lang") != UNKNOWN).groupBy("lang").count().orderBy("lang").limit(MAX_LANGUAGES + 1).collect()
    if len(counts) > MAX_LANGUAGES:
        raise ValueError(f"over {MAX_LANGUAGES} languages")
    if not counts:
        return {}
    cuts = {r["lang"]: hash_cut((2 * size + 20) / r["count"]) for r in counts}
    near = F.coalesce(*(F.when(F.col("lang") == x, F.col("h") <= c) for x, c in cuts.items()), F.lit(False))
    found: dict[str, list] = {}
    for r in rows.where(near).collect():  # about 2 * size + 20 a language
        found.setdefault(r["lang"], []).append((r["h"], r["text"]))
    return {x: [text for _, text in sorted(v)[:size]] for x, v in found.items()}


def identify(docs: DataFrame, vocabulary_path: str, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", size: int = SAMPLE_DOCS) -> DataFrame:
    """A row per document: doc_id, held_out, lang_pred, score (the language's posterior under equal priors).

    Learns from text and language of rows that aren't held out; predicts from the text alone. A null text, or one without letters,
    is `und` with score 0, and so is every text if nothing can be learned. Rows that repeat get the same prediction. Columns other than
    those named are not read.
    """
    samples = training_sample(docs, id_col, text_col, lang_col, size)
    langs, table = fit(samples, vocabulary(vocabulary_path)) if samples else ([], {})
    model = docs.sparkSession.sparkContext.broadcast((langs, table))  # languages and vocabulary are bounded

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, table = model.value
        longest, index = max(map(len, table), default=1), {x: k for k, x in enumerate(table)}
        p = np.array([*table.values(), [0.0] * len(names)])
        place, scores = {}, np.zeros((0, len(names)))
        for batch in batches:
            pred, score = [], []
            for start in range(0, batch.num_rows, DOCS_AT_ONCE):
                texts = [words_of(x.as_py() or "") for x in batch.column(1)[start : start + DOCS_AT_ONCE]]
                if len(place) > CACHE_WORDS:
                    place, scores = {}, scores[:0]
                new = list({w for words in texts for w in words if w not in place}) if names else []
                if new:
                    place.update(zip(new, range(len(place), len(place) + len(new))))
                    scores = np.concatenate([scores, forward_many(new, index, p, longest)])
                for words in texts:
                    if not names or not any(c.isalpha() for w in words for c in w[1:]):
                        pred.append(UNKNOWN)
                        score.append(0.0)
                        continue
                    total = scores[list(map(place.__getitem__, words))].sum(axis=0)
                    odds = np.exp(total - total.max())
                    best = int(odds.argmax())
                    pred.append(names[best])
                    score.append(float(odds[best] / odds.sum()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    held_out = F.coalesce(F.crc32(F.col(id_col).cast("string")) % 3 == 1, F.lit(False))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), held_out.alias("held_out")).mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")
