"""The pipeline's stages against plain Python, each on what the stage before it kept."""

from collections import Counter, defaultdict

import numpy as np

import corpus_pipeline
from shapeclean.llm import decontaminate, quality_rules, simhash_golay
from shapeclean.llm.common import written


def test_stages_by_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels, bench = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("labels", "benchmark"))
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert len(text) == docs.count()
    stages = dict(corpus_pipeline.STAGES)

    def after(name, docs):
        out = written(stages[name](spark, docs, sf))
        return out, {r["doc_id"]: r["text"] for r in out.collect()}

    verdicts = {r["doc_id"]: r["kept"] for r in quality_rules.quality_rules(docs, labels).collect()}
    docs, now = after("quality_rules", docs)
    assert now == {i: t for i, t in text.items() if verdicts[i]}

    holders, seen, want = defaultdict(list), [], {}
    for i, t in sorted(now.items()):
        kept = []
        for line in t.split("\n"):
            words = set(line.split())
            shared = Counter(k for w in words for k in holders[w])
            if not any(9 * c >= 4 * (len(words) + len(seen[k])) for k, c in shared.items()):
                kept.append(line)
            for w in words:
                holders[w].append(len(seen))
            seen.append(words)
        want[i] = "\n".join(kept)
    docs, now = after("line_dedup", docs)
    assert now == want

    ids = sorted(now)
    fps = np.array([simhash_golay.fingerprint(now[i]) for i in ids], dtype=np.uint64)
    group = {k: k for k in range(len(ids))}

    def root(k):
        while group[k] != k:
            k = group[k]
        return k

    for k in range(len(ids)):
        for j in np.flatnonzero(np.bitwise_count(fps[:k] ^ fps[k]) <= 4):
            low, high = sorted((root(k), root(int(j))))
            group[high] = low
    want = {i: now[i] for k, i in enumerate(ids) if root(k) == k}
    docs, now = after("simhash_near_dedup", docs)
    assert now == want

    windows = set()
    for r in bench.collect():
        w = decontaminate.words_of(r["text"])
        windows |= {tuple(w[k : k + 10]) for k in range(max(len(w) - 10, 0) + 1) if w}
    sizes = {len(w) for w in windows}
    hit = lambda w: any(tuple(w[k : k + n]) in windows for n in sizes for k in range(len(w) - n + 1))
    want = {i: t for i, t in now.items() if not hit(decontaminate.words_of(t))}
    docs, now = after("decontamination", docs)
    assert now == want

    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf).collect()
    assert {r["doc_id"] for r in pieces} == set(now)
    room = Counter()
    for r in pieces:
        room[r["sequence_id"]] += r["length"]
    assert max(room.values()) <= 2048 and len(room) >= -(-sum(room.values()) // 2048)
