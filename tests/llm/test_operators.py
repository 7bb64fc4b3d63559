"""Each operator against a brute-force version, and on nulls, empty and long texts, repeated rows, empty tables and clashing columns."""

import json
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from shapeclean.llm import decontaminate, language_id, line_dedup, packing, quality_classifier, quality_rules, sharding, simhash_golay, tool_calls, url_lists

P = pytest.importorskip("shapeclean._tokenizer_assets")
LONG = " ".join(f"w{k % 977}" for k in range(60_000))
ODD = [(1, "the cat sat on the mat and it was good"), (1, "the cat sat on the mat and it was good"), (2, None), (3, ""), (4, " \t\n"), (5, LONG), (None, "no id here but words"), (6, "ÀÉ İ ß ﬁ 数据 ٣ é\x1c|x <|endoftext|> don't")]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", "src0", len(t or ""), "clash", 7) for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, fp string, shard int")


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


# --- 1 ---


def test_calls_order_like_brute_force(spark):
    rng = random.Random(2)
    rows = []
    for conv in range(30):
        n = rng.randint(1, 8)
        for k in range(n):
            rows.append((conv, f"k{k}", [f"k{rng.randint(0, n)}" for _ in range(rng.randint(0, 2))]))
    df = spark.createDataFrame(rows, "conv_id long, call_id string, depends_on array<string>")
    whole = {(r[0], r[1]): (r[2], r[3]) for r in tool_calls.levels(df).collect()}
    layers = {(r[0], r[1]): (r[2], r[3]) for r in tool_calls.levels(df, max_group=0).collect()}
    assert whole == layers

    def depth(conv, call, seen=()):
        deps = {(c, k): d for c, k, d in rows}[conv, call]
        inside = {d for d in deps if (conv, d) in whole}
        if call in seen:
            return None
        below = [depth(conv, d, (*seen, call)) for d in inside]
        return None if None in below else 1 + max(below, default=-1)

    assert all(v[0] == depth(*k) for k, v in whole.items())


def test_calls_and_schemas(spark):
    calls = spark.createDataFrame([(1, 1, "a", "search", '{"limit": 2, "query": "x"}', None), (1, 3, "b", "search", '{"query": 1}', ["a"]), (1, 5, "c", "nope", "{}", ["zz"]), (1, 7, None, "search", "{", None)], "conv_id long, turn long, call_id string, tool string, arguments string, depends_on array<string>")
    results = spark.createDataFrame([(1, 2, "a", "ok"), (1, 4, "a", "again"), (1, 2, "b", "early"), (1, 9, "q", "orphan")], "conv_id long, turn long, call_id string, content string")
    rows = {r["call_id"]: r for r in tool_calls.link(calls, results, tool_calls.SCHEMAS).collect()}
    assert rows["a"]["status"] == "linked" and rows["a"]["n_results"] == 2 and rows["a"]["valid"]
    assert rows["a"]["record"] == '{"arguments":{"limit":2,"query":"x"},"id":"a","result":"ok","tool":"search"}'
    assert rows["b"]["status"] == "early result" and rows["b"]["errors"] == ["$.limit: missing", "$.query: not of type string"]
    assert rows["c"]["status"] == "unresolved" and rows["c"]["errors"] == ["unknown tool"]
    assert rows[None]["arguments"] is None and rows[None]["errors"] == ["$: no JSON"]
    assert [r["call_id"] for r in tool_calls.orphans(calls, results).collect()] == ["q"]
    assert rows["q"]["status"] == "no call" and rows["q"]["valid"] is None and rows["q"]["record"] == '{"arguments":null,"id":"q","result":"orphan","tool":null}'
    alone = tool_calls.link(calls.limit(0), results, tool_calls.SCHEMAS).collect()
    assert len(alone) == 4 and {r["status"] for r in alone} == {"no call"}
    assert {r["status"] for r in tool_calls.link(calls, results.limit(0), tool_calls.SCHEMAS).collect()} == {"no result", "unresolved"}
    assert tool_calls.link(calls.limit(0), results.limit(0), tool_calls.SCHEMAS).count() == 0
    assert json.loads(tool_calls.canonical({"b": [1, None], "a": "é"})) == {"a": "é", "b": [1, None]}


def test_calls_with_odd_arguments_and_clashing_columns(spark):
    texts = {"a": r'{"query": "\ud800", "limit": 1}', "b": '{"query": "x", "limit": 1.0}', "c": '{"query": "x", "limit": true}', "d": "1e999", "e": '{"to": "de", "text": "x"}', "f": None, "g": "[" * 100_000, "h": '{"query":"x","limit":1}', "i": "9" * 5000}
    rows = [(1, k, c, "translate" if c == "e" else "search", t, None) for k, (c, t) in enumerate(texts.items())]
    calls = spark.createDataFrame(rows, "conv_id long, turn long, call_id string, tool string, arguments string, depends_on array<string>")
    results = spark.createDataFrame([(1, 99, "a", "ok")], "conv_id long, turn long, call_id string, content string")
    clash = {c: F.lit("x") for c in ("level", "missing", "first", "n_results", "rc", "rk", "oc", "ok", "status", "content", "kc", "kk", "large", "size")}
    got = {r["call_id"]: r for r in tool_calls.link(calls.withColumns(clash), results.withColumns({c: x for c, x in clash.items() if c != "content"}), tool_calls.SCHEMAS).collect()}
    assert len(got) == len(texts) and got["a"]["status"] == "linked"
    assert all(got[c]["arguments"] is None and got[c]["errors"] == ["$: no JSON"] for c in "adfgi")
    assert got["b"]["valid"] and got["b"]["arguments"] == got["h"]["arguments"] == '{"limit":1,"query":"x"}'
    assert got["c"]["errors"] == ["$.limit: not of type integer"] and got["e"]["valid"]
    assert tool_calls.violations(True, {"enum": [1]}) and tool_calls.violations([1], {"enum": [[True]]}) and not tool_calls.violations({"a": 1.0}, {"enum": [{"a": 1}]})


# --- 2 ---


def test_sharding_moves_only_into_the_new_shard(docs, odd, none):
    rows = sharding.shard(docs, sharding.grid(24)).collect()
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
        assert r["grown_shard"] in (r["shard"], 24)
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert all(r["size"] == len(text[r["doc_id"]].encode()) + 8 and r["text_crc32"] == zlib.crc32(text[r["doc_id"]].encode()) for r in rows)
    got = sharding.shard(odd, sharding.grid(24)).collect()
    assert len(got) == len(ODD) and {r["size"] for r in got if r["doc_id"] in (2, 3)} == {8}
    assert sharding.shard(none, sharding.grid(24)).count() == 0


def test_placement_recomputed(docs, odd):
    """The draws of every child, by the XXH64 library, without Spark."""
    import xxhash

    def signed_bytes(text, seed):
        return xxhash.xxh64_intdigest(text.encode(), seed)

    def descend(key, children):
        def draw(name, weight):
            h = signed_bytes(name, signed_bytes(key, 42))
            return -math.log(((h >> 11) + 1.0) / (1 << 53)) / weight

        return min((draw(name, weight), name, below) for name, weight, below in children)[2]

    def placed(key, tree):
        at = None
        for level in ("region", "rack", "shard"):
            inside = [x for x in tree if at is None or getattr(x, at[0]) == at[1]]
            names = sorted({getattr(x, level) for x in inside})
            at = (level, descend(key, [(f"{level} {k}", sum(x.weight for x in inside if getattr(x, level) == k), k) for k in names]))
        return at[1]

    tree = sharding.grid(24)
    for table in (docs, odd):
        for r in sharding.shard(table, tree).collect():
            key = "" if r["doc_id"] is None else str(r["doc_id"])
            assert (r["shard"], r["grown_shard"]) == (placed(key, tree), placed(key, sharding.grown(tree)))


def test_weights_confine_movement(spark):
    ids = spark.range(4000).withColumnRenamed("id", "k")
    tree = sharding.grid(12, 2, 2)
    heavier = [sharding.Leaf(x.region, x.rack, x.shard, 3.0 if x.shard == 5 else 1.0) for x in tree]
    moved = ids.select(sharding.place(F.col("k"), tree).alias("a"), sharding.place(F.col("k"), heavier).alias("b")).where("a <> b").collect()
    region = {x.shard: x.region for x in tree}
    assert moved and all(region[r["b"]] == region[5] for r in moved)


# --- 3 ---


def test_url_lists_against_sql(spark, sf):
    import duckdb

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = url_lists.judge(*url_lists.fixture(pages))
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{sf}/pages.parquet'")
    want = con.execute(f"select {', '.join(got.columns)} from ({url_lists.ORACLE})").fetchall()
    assert sorted(map(repr, map(tuple, got.collect()))) == sorted(map(repr, want))


def test_url_intervals_and_odd_urls(spark):
    entries = spark.createDataFrame([("l", "a.com", "add", 1), ("l", "a.com", "add", 1), ("l", "a.com", "remove", 5), ("l", "a.com", "add", 9), ("l", "b.com", "add", 3), ("l", "b.com", "remove", 3), (None, "c.com", "add", 1), ("m", "a.com/x", "add", 2)], "list_id string, pattern string, action string, at int")
    assert sorted(map(tuple, url_lists.intervals(entries).select("pattern", "valid_from", "valid_to").collect()), key=str) == [("a.com", 1, 5), ("a.com", 9, None), ("a.com/x", 2, None)]
    caps = spark.createDataFrame([(1, "http://u@WWW.a.com:80/x/y?q#f", 4), (2, "https://a.com/x/", 6), (3, None, 4), (4, "a.com", 4), (5, "http://a.com", None), (6, "http://xa.com/", 4)], "page_id long, url string, fetched int")
    rows = {r["page_id"]: r for r in url_lists.judge(caps, entries).collect()}
    assert rows[1]["lists"] == "l" and rows[2]["lists"] == "m" and not any(rows[k]["blocked"] for k in (3, 4, 5, 6)) and len(rows) == 6


def test_url_captures_that_repeat_and_empty_tables(spark):
    entries = spark.createDataFrame([("l", "a.com/x", "add", 1)], "list_id string, pattern string, action string, at int")
    caps = spark.createDataFrame([(1, "http://a.com/x/1", 4, "p"), (1, "http://a.com/y", 4, "p"), (1, "http://a.com/y", 4, "p"), (None, None, 4, "p")], "page_id long, url string, fetched int, pattern string")
    clash = caps.withColumns({c: F.lit("x") for c in ("listed", "host", "path", "of", "at", "lists", "valid_from", "id")})
    rows = sorted((r["page_id"] or 0, r["blocked"], r["n_active"]) for r in url_lists.judge(clash, entries.withColumn("listed", F.lit(1))).collect())
    assert rows == [(0, False, 0), (1, False, 0), (1, False, 0), (1, True, 1)]
    assert url_lists.judge(caps.limit(0), entries).count() == 0 and url_lists.judge(caps, entries.limit(0)).where("blocked").count() == 0


def test_url_patterns_of_long_hosts_deep_paths_and_cases(spark):
    deep = "/".join(f"s{k}" for k in range(9))
    listed = ["evil.org", f"b.com/{deep}", "Example.ORG/Shop", "example.org/low"]
    entries = spark.createDataFrame([("l", p, "add", 1) for p in listed], "list_id string, pattern string, action string, at int")
    urls = ["http://a.b.c.d.e.f.g.h.i.evil.org/", f"http://b.com/{deep}/x", "http://EXAMPLE.org/Shop/1", "http://example.org/shop/1", "http://example.org/Low", "http://a.b.c.d.e.f.g.h.i.notevil.org/"]
    caps = spark.createDataFrame([(k, u, 2) for k, u in enumerate(urls)], "page_id long, url string, fetched int")
    rows = {r["page_id"]: r["pattern"] for r in url_lists.judge(caps, entries).collect()}
    assert rows == {0: "evil.org", 1: f"b.com/{deep}", 2: "example.org/Shop", 3: None, 4: None, 5: None}


# --- 4 ---


def test_quality_counts_by_brute_force(docs, labels, odd, none):
    import re

    def want(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        windows = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        inside = {k + d for k in range(len(w) - 2) if windows[tuple(w[k : k + 3])] > 1 for d in range(3)}
        lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(inside)

    for table in (docs, odd):
        text = defaultdict(set)
        for r in table.collect():
            text[r["doc_id"]].add(r["text"])
        for r in quality_rules.quality_rules(table, labels).collect():
            got = tuple(r[c] for c in quality_rules.BASE[:5])
            assert got in {want(t) for t in text[r["doc_id"]]}
            assert r["base_failed"] == (got[0] < 50 or 100 * got[4] > 50 * got[0]) and (not r["base_failed"] or not r["kept"])
    assert quality_rules.quality_rules(none, labels).count() == 0
    assert quality_rules.keep_good(odd, labels).columns == odd.columns


def test_binomial_tail(spark):
    def exact(k, n, p):
        return sum(math.exp(math.log(math.comb(n, i)) + i * math.log(p) + (n - i) * math.log(1 - p)) for i in range(k + 1))

    cases = [(0, 50, 0.05), (1, 100, 0.05), (3, 200, 0.05), (30, 1000, 0.05), (7, 10, 0.9), (250, 6000, 0.05)]
    df = spark.createDataFrame(cases, "k long, n long, p double").withColumn("t", quality_rules.binomial_tail("k", "n", "p"))
    for r in df.collect():
        assert r["t"] == pytest.approx(exact(r["k"], r["n"], r["p"]) if r["k"] < r["n"] * r["p"] else 1.0, rel=1e-9)


def test_thresholds_keep_the_promise(spark):
    rows = [(k, "en", False, 13 if k % 100 else 3) for k in range(2000)] + [(k, "en", False, 2) for k in range(2000, 2200)] + [(k, "xx", False, 1) for k in range(3000, 3010)]
    marked = spark.createDataFrame(rows, "doc_id long, stratum string, base_failed boolean, level int")
    labels = marked.select("doc_id", (F.col("doc_id") < 2000).cast("int").alias("quality")).unionAll(marked.where("doc_id = 5").selectExpr("doc_id", "cast(null as int)"))
    found = {r["stratum"]: r for r in quality_rules.thresholds(marked, labels).collect()}
    assert found["en"]["rung"] == 2 and found["en"]["false_rejections"] == 0 and "xx" not in found
    few = quality_rules.thresholds(marked.where("doc_id < 20"), labels).first()
    assert few["rung"] == 0


# --- 5 ---


def test_classifier_on_held_out_documents(spark, odd, none):
    """Each third of the labels that the classifier and the site rates never saw; at sf0.1, where every marker has some examples."""
    sf1 = "/root/testdata/sf0.1"
    d, lab = spark.read.parquet(f"{sf1}/documents.parquet"), spark.read.parquet(f"{sf1}/labels.parquet")
    got = quality_classifier.classify(d, lab)
    rows = got.where("held_out").join(lab, "doc_id").select("doc_id", "kept", "toxicity", "quality", "toxic").collect()
    toxic, good = [r for r in rows if r["toxic"] == 1], [r for r in rows if r["quality"] == 1 and r["toxic"] == 0]
    assert len(toxic) > 100 and sum(not r["kept"] for r in toxic) / len(toxic) >= 0.9
    assert sum(r["kept"] for r in good) / len(good) >= 0.97
    assert all(r["doc_id"] % 1 == 0 and zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1 for r in rows)
    assert quality_classifier.classify(odd, lab).count() == len(ODD) and quality_classifier.classify(none, lab).count() == 0
    assert quality_classifier.classify(odd, lab.limit(0)).where("abs(score - 0.5) > 0.01").count() == 0


def test_classifier_by_brute_force(spark, docs, labels):
    """Posteriors and score of every document from the labels' counts, less its own."""
    rows = {r["doc_id"]: r for r in quality_classifier.classify(docs, labels).collect()}
    truth = {r["doc_id"]: int(r["quality"] == 1 and r["toxic"] == 0) for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1}
    site = {r["doc_id"]: (r["source"], r["lang"]) for r in docs.collect()}
    truth = {i: g for i, g in truth.items() if i in site}
    rate, hosts, paths = quality_classifier.site_posteriors(spark.createDataFrame([(*site[i], g) for i, g in truth.items()], "host string, path string, good int"))
    hk, pk = (hosts.first() or {"host_k": 0})["host_k"], (paths.first() or {"path_k": 0})["path_k"]
    for i, (host, path) in site.items():
        others = [j for j in truth if j != i]
        in_host = [truth[j] for j in others if site[j][0] == host]
        in_path = [truth[j] for j in others if site[j] == (host, path)]
        host_rate = (sum(in_host) + hk * rate) / (len(in_host) + hk)
        path_rate = (sum(in_path) + pk * host_rate) / (len(in_path) + pk)
        r = rows[i]
        assert r["host_rate"] == pytest.approx(host_rate) and r["path_rate"] == pytest.approx(path_rate)
        score = 1 / (1 + math.exp(-(r["evidence"] + math.log(path_rate / (1 - path_rate)))))
        assert r["score"] == pytest.approx(score) and r["kept"] == (score >= 0.5 and r["toxicity"] < 0.5)


def test_sparse_sites_fall_back(spark):
    rows = [("a", "p", 1)] * 90 + [("a", "p", 0)] * 10 + [("b", "p", 0)] * 80 + [("b", "p", 1)] * 20 + [("c", "q", 0)]
    rate, hosts, paths = quality_classifier.site_posteriors(spark.createDataFrame(rows, "host string, path string, good int"))
    h = {r["host"]: r["host_rate"] for r in hosts.collect()}
    assert h["a"] > 0.8 and h["b"] < 0.3 and abs(h["c"] - rate) < 0.3 and h["c"] > 0.0


# --- 6 ---


def test_golay_covers_and_links_match_brute_force(spark):
    rng = np.random.default_rng(5)
    words = rng.integers(0, 1 << 23, 4000)
    keys = simhash_golay.near_keys(words)
    for bit in range(23):
        other = simhash_golay.near_keys(words ^ (1 << bit))
        assert (other == keys[:, :1]).any(1).all() and (keys == other[:, :1]).any(1).all()
    fps = []
    for _ in range(40):
        base = int(rng.integers(0, 2**63))
        for _ in range(12):
            for b in rng.choice(64, int(rng.integers(0, 5)), replace=False):
                base ^= 1 << int(b)
            fps.append(base - (1 << 64) if base >> 63 else base)
    fps = sorted(set(fps))
    got = {r["fp"]: r["label"] for r in simhash_golay.link_groups(spark.createDataFrame([(f,) for f in fps], "fp long")).collect()}
    group = {f: f for f in fps}

    def root(x):
        while group[x] != x:
            x = group[x]
        return x

    for i, a in enumerate(fps):
        for b in fps[:i]:
            if ((a ^ b) & (2**64 - 1)).bit_count() <= 4:
                group[root(a)] = root(b)
    pairs = defaultdict(set)
    for f in fps:
        pairs[root(f)].add(got[f])
    assert all(len(v) == 1 for v in pairs.values()) and len({next(iter(v)) for v in pairs.values()}) == len(pairs)


def test_simhash_fingerprints(spark, docs, odd, none):
    import xxhash

    def want(t):
        w = (t or "").encode().lower().split()
        if not w:
            return 0
        shingles = [b" ".join(w[k : k + 4]) for k in range(max(len(w) - 3, 1))]
        hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    for t in [None, "", "a", "a b c d e", LONG[:3000], "ÀB Àb"]:
        assert simhash_golay.fingerprint(t) == want(t)
    rows = {r["doc_id"]: r for r in simhash_golay.near_duplicates(odd.where("doc_id is not null")).collect()}
    assert {rows[k]["component_id"] for k in (2, 3, 4)} == {2} and rows[2]["fingerprint"] == "0" * 16
    assert simhash_golay.near_duplicates(none).count() == 0
    assert simhash_golay.keep_one(odd).columns == odd.columns and simhash_golay.keep_one(odd).where("doc_id in (3, 4)").count() == 0


def test_simhash_of_a_real_table_against_all_pairs(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = simhash_golay.near_duplicates(docs).collect()
    smallest = {}
    for r in rows:
        smallest[r["fingerprint"]] = min(r["doc_id"], smallest.get(r["fingerprint"], r["doc_id"]))
    names = sorted(smallest)
    fps = np.array([int(x, 16) for x in names], dtype=np.uint64)
    group = list(range(len(fps)))

    def root(k):
        while group[k] != k:
            k = group[k]
        return k

    for k in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(fps[k + 1 :] ^ fps[k]) <= 4):
            group[root(k)] = root(k + 1 + int(j))
    least = {}
    for k, x in enumerate(names):
        least[root(k)] = min(smallest[x], least.get(root(k), smallest[x]))
    want = {x: least[root(k)] for k, x in enumerate(names)}
    assert all(r["component_id"] == want[r["fingerprint"]] for r in rows) and len(set(want.values())) < len(names)


def test_keep_one_where_ids_repeat(spark):
    text, other = "the cat sat on the mat and it was good", "a wholly different text of some other words that share nothing here"
    rows = [(1, text, "a"), (1, text, "b"), (1, other, "c"), (2, text, "d"), (3, "more of another kind again with no link to it", "e"), (None, text, "f"), (None, text, "g")]
    df = spark.createDataFrame(rows, "doc_id long, text string, __gone string").withColumns({c: F.lit(1) for c in ("__again", "__times", "__text", "__id", "h", "fp", "label")})
    got = simhash_golay.keep_one(df)
    assert got.columns == df.columns
    assert sorted((r["doc_id"] or 0, r["text"]) for r in got.collect()) == sorted([(1, text), (1, other), (3, rows[4][1]), (0, text), (0, text)])


# --- 7 ---


def test_bin_completion_is_optimal_on_small_cases():
    rng = random.Random(3)

    def brute(items, room):
        best = len(items)

        def go(k, bins):
            nonlocal best
            if len(bins) >= best:
                return
            if k == len(items):
                best = len(bins)
                return
            for i in range(len(bins)):
                if bins[i] + items[k] <= room:
                    bins[i] += items[k]
                    go(k + 1, bins)
                    bins[i] -= items[k]
            go(k + 1, [*bins, items[k]])

        go(0, [])
        return best

    for _ in range(150):
        items = sorted((rng.randint(1, 20) for _ in range(rng.randint(1, 8))), reverse=True)
        found = packing.bin_completion(Counter(items), 20)
        got = Counter()
        for n, filling in found:
            assert sum(a * k for a, k in filling) <= 20
            for a, k in filling:
                got[a] += n * k
        assert got == Counter(items) and sum(n for n, _ in found) == brute(items, 20)


def test_solve_says_what_is_proven():
    pieces = [51, 51, 41, 40, 39, 39, 38, 36, 35, 34, 30, 30, 27, 27, 22, 22, 19, 19]
    found, proven = packing.solve(Counter(pieces), 100)
    assert sum(n for n, _ in found) == 6 < sum(n for n, _ in packing.best_fit(Counter(pieces), 100)) and proven
    rng = random.Random(8)
    hard = Counter(rng.randint(200, 700) for _ in range(400))
    found, proven = packing.solve(hard, 1000, max_nodes=50)
    got = Counter()
    for n, filling in found:
        for a, k in filling:
            got[a] += n * k
    assert got == hard and (proven or sum(n for n, _ in found) > packing.lower_bound(hard, 1000))


def test_packing_round_trip(docs, odd, none):
    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    full = Tokenizer.from_file(path)
    for table in (docs, odd.where("doc_id <> 1 or doc_id is null")):
        text = {r["doc_id"]: r["text"] for r in table.collect()}
        rows = packing.pack(table, path, keep_ids=True).collect()
        made, places = defaultdict(dict), defaultdict(list)
        for r in rows:
            made[r["doc_id"]][r["piece"]] = bytes(r["ids"])
            places[r["sequence_id"]].append((r["offset"], r["length"]))
            assert zlib.crc32(bytes(r["ids"])) == r["ids_crc32"] and r["length"] * 4 == len(r["ids"]) <= 8192
        for i, t in text.items():
            ids = np.frombuffer(b"".join(made[i][k] for k in range(len(made[i]))), "<u4").tolist()
            assert ids == full.encode(t or "", add_special_tokens=False).ids + [0]
        for v in places.values():
            at = 0
            for offset, n in sorted(v):
                assert offset == at
                at += n
            assert at <= 2048
    assert packing.pack(none, path).count() == 0


# --- 8 ---


def test_decontamination_against_brute_force(spark, docs, sf, odd, none):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    items = [(str(r["item_id"]), decontaminate.words_of(r["text"])) for r in bench.collect()]
    windows = {(tuple(w[k : k + 10]), i) for i, w in items for k in range(max(len(w) - 10, 0) + 1) if w}
    by_first = defaultdict(set)
    for w, i in windows:
        by_first[w[0]].add((w, i))
    got = {r["doc_id"]: r for r in decontaminate.digest(decontaminate.scan(docs, bench)).collect()}
    n_hit = 0
    for r in docs.collect():
        words, hit, found = decontaminate.words_of(r["text"]), set(), set()
        for k, w in enumerate(words):
            for window, i in by_first.get(w, ()):
                if tuple(words[k : k + len(window)]) == window:
                    hit |= set(range(k, k + len(window)))
                    found.add(i)
        g = got[r["doc_id"]]
        assert (g["n_words"], g["n_hit"], g["n_items"], g["contaminated"]) == (len(words), len(hit), len(found), bool(hit))
        n_hit += bool(hit)
    assert n_hit
    parts = {r["doc_id"]: r for r in decontaminate.digest(decontaminate.scan(docs, bench, max_bytes=2000)).collect()}
    assert all(tuple(parts[i]) == tuple(got[i]) for i in got)
    short = spark.createDataFrame([(1, "CAT, sat"), (2, None), (3, "!"), (None, "mat")], "item_id long, text string")
    found = {r["doc_id"]: r for r in decontaminate.scan(odd.where("doc_id <> 1").unionAll(odd.where("doc_id = 1").limit(1)), short).collect()}
    assert found[1]["spans"] == [[4, 11]] and found[1]["items"] == ["1"] and not found[2]["words"]
    assert decontaminate.scan(none, bench).count() == 0 and decontaminate.drop_contaminated(odd, bench).columns == odd.columns
    assert decontaminate.scan(docs, bench.limit(0)).where("size(words) > 0").count() == 0


def test_decontamination_in_parts_keeps_every_row(spark):
    passages = [" ".join(f"p{i}w{k}" for k in range(10)) for i in range(8)]
    bench = spark.createDataFrame([(str(i), p) for i, p in enumerate(passages)], "item_id string, text string")
    texts = [(1, passages[0]), (1, "x " + passages[1]), (1, passages[0]), (None, passages[2]), (None, "nothing"), (None, None), (2, f"{passages[3]}, {passages[4]} y {passages[5]}"), (3, " ".join(passages))]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    whole = sorted(map(repr, decontaminate.scan(docs, bench).collect()))
    parts = decontaminate.scan(docs, bench, max_bytes=40)
    assert len(whole) == len(texts) and sorted(map(repr, parts.collect())) == whole
    assert decontaminate.scan(docs.limit(0), bench, max_bytes=40).count() == 0


# --- 9 ---


def _line_dedup_all(rows, least=5):
    """Like the operator: a line goes if any earlier line is similar, kept or not."""
    seen, out = [], {}
    for i, t in sorted(rows):
        kept = []
        for line in t.split("\n"):
            words = set(line.split())
            similar = len(words) >= least and any(9 * len(words & s) >= 4 * (len(words) + len(s)) for s in seen)
            if len(words) >= least:
                seen.append(words)
            if not similar:
                kept.append(line)
        out[i] = "\n".join(kept)
    return out


def test_line_dedup_against_brute_force(spark, odd, none):
    rng = random.Random(4)
    vocab = [f"v{k}" for k in range(60)]
    lines = [" ".join(rng.choices(vocab, k=rng.randint(3, 30))) for _ in range(60)]
    lines += [" ".join(rng.choices(vocab, k=190)) for _ in range(3)]
    rows = []
    for i in range(50):
        mine = [rng.choice(lines) for _ in range(rng.randint(1, 6))]
        for k, x in enumerate(mine):
            words = x.split()
            for _ in range(rng.choice((0, 0, 1, 2))):
                words[rng.randrange(len(words))] = rng.choice(vocab)
            mine[k] = " ".join(words)
        rows.append((i, "\n".join(mine)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"]: r["text"] for r in line_dedup.remove_lines(df, min_words=5).collect()} == _line_dedup_all(rows)
    assert {r["doc_id"]: r["text"] for r in line_dedup.remove_lines(df).collect()} == _line_dedup_all(rows, 1)
    got = line_dedup.remove_lines(odd)
    assert got.columns == odd.columns and got.count() == len(ODD)
    assert sorted(map(repr, got.select("doc_id", "text").collect())) == sorted(map(repr, odd.select("doc_id", "text").collect()))
    assert line_dedup.remove_lines(none).count() == 0


def test_line_dedup_of_short_lines(spark, odd, monkeypatch):
    import corpus_pipeline
    from shapeclean.llm import queries

    rng = random.Random(6)
    vocab = [f"v{k}" for k in range(9)]
    texts = ["\n".join(" ".join(rng.choices(vocab, k=rng.randint(0, 7))) for _ in range(rng.randint(1, 4))) for _ in range(60)]
    rows = list(enumerate([*texts, "Les.\nw w w w w w", "Les.\n\nw", "a b c d", "e d c b a", "a b c", "a b c d e f"]))
    seen, want = [], {}
    for i, t in rows:
        kept = []
        for line in t.split("\n"):
            words = set(line.split())
            if not words or not any(9 * len(words & s) >= 4 * (len(words) + len(s)) for s in seen):
                kept.append(line)
            seen.append(words)
        want[i] = "\n".join(kept)
    assert want[61] == "" and want[60] == "Les.\nw w w w w w" and want[63] == ""
    df = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(queries, "table", lambda *_: df)
    assert {r["doc_id"]: r["text"] for r in queries.op9_line_dedup(spark, "").collect()} == want
    assert {r["doc_id"]: r["text"] for r in corpus_pipeline.lines(spark, df, "").collect()} == want
    got = line_dedup.remove_lines(odd, min_words=1)
    assert sorted(map(repr, got.select("doc_id", "text").collect())) == sorted(map(repr, odd.select("doc_id", "text").collect()))


def test_line_dedup_of_a_real_table(docs):
    """All lines of the table, against an inverted index over all words."""
    rows = sorted((r["doc_id"], r["text"]) for r in docs.collect())
    holders, seen, want = defaultdict(list), [], {}
    for i, t in rows:
        kept = []
        for line in t.split("\n"):
            words = set(line.split())
            shared = Counter(k for w in words for k in holders[w])
            if not words or not any(9 * c >= 4 * (len(words) + len(seen[k])) for k, c in shared.items()):
                kept.append(line)
            for w in words:
                holders[w].append(len(seen))
            seen.append(words)
        want[i] = "\n".join(kept)
    assert {r["doc_id"]: r["text"] for r in line_dedup.remove_lines(docs).collect()} == want


def test_line_dedup_keeps_levels_out_of_plans(spark, docs):
    """The driver keeps the text of many plans: an array of every bucket's level in each takes its memory."""
    texts = line_dedup._texts(docs, "doc_id", "text")
    sets = line_dedup._sets_of(line_dedup.lines_of(docs, "doc_id", "text"), line_dedup.rarity(texts), "doc_id", "at")
    plan = sets._jdf.queryExecution().optimizedPlan().toString()
    assert len(plan) < 20_000
    # One projection makes the sets: none hands the levels on with each line.
    assert not [x for x in plan.splitlines() if "Project" in x and " AS levels#" in x and "FileScan" not in x]
    assert sets.where("s = array_sort(array_distinct(s)) and size(s) > 0").count() == sets.count() > 0


def test_line_dedup_has_no_python(spark, docs):
    plan = line_dedup.remove_lines(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_stages_with_clashing_names(spark, docs, labels, sf):
    """The stages' own names as columns: kept as they were."""
    names = ("__gone", "__doc", "__h", "__h2", "__hit", "__again", "gone", "at", "k", "stratum", "level", "h", "rung", "component_id", "words", "items")
    more = docs.withColumns({c: F.concat(F.lit(c), F.col("doc_id").cast("string")) for c in names})
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    for stage in (lambda d: quality_rules.keep_good(d, labels), line_dedup.remove_lines, simhash_golay.keep_one, lambda d: decontaminate.drop_contaminated(d, bench)):
        got = stage(more)
        assert got.columns == more.columns
        assert got.where(" or ".join(f"{c} <> concat('{c}', doc_id)" for c in names)).count() == 0
        assert sorted(r["doc_id"] for r in got.select("doc_id").collect()) == sorted(r["doc_id"] for r in stage(docs).select("doc_id").collect())


# --- 10 ---


def test_forward_sums_all_segmentations():
    table = {"▁": (0.1,), "▁a": (0.2,), "a": (0.3,), "b": (0.1,), "ab": (0.05,)}

    def brute(w):
        return 1.0 if not w else sum(table[w[:k]][0] * brute(w[k:]) for k in range(1, len(w) + 1) if w[:k] in table)

    index, p = {x: k for k, x in enumerate(table)}, np.array([*table.values(), (0.0,)])
    words = ["▁ab", "▁aab", "▁", "▁b"]
    for w in words:
        assert language_id.forward(w, table, 3, 1)[0] == pytest.approx(math.log(brute(w)))
    assert language_id.forward_many(words, index, p, 3)[:, 0] == pytest.approx([math.log(brute(w)) for w in words])
    long = ["▁" + "ab" * 900, "▁axb"]
    assert language_id.forward_many(long, index, p, 3)[:, 0] == pytest.approx([language_id.forward(w, table, 3, 1)[0] for w in long])


def test_long_words_count_in_training():
    pieces = ["▁", "a", "b", "ab", "▁a"]
    p = {"▁": 0.1, "a": 0.3, "b": 0.2, "ab": 0.15, "▁a": 0.25}

    def brute(word):
        ways = [[]] if not word else [[word[:k], *rest] for k in range(1, len(word) + 1) if word[:k] in p for rest in brute(word[k:])]
        return ways

    word = "▁abab"
    ways = brute(word)
    weight = [math.prod(p[x] for x in w) for w in ways]
    spans = lambda w: [(i, j) for j in range(1, len(w) + 1) for i in range(max(0, j - 2), j) if w[i:j] in p]
    got = language_id.expected(word, spans(word), p)
    for piece in pieces:
        assert got[piece] == pytest.approx(sum(x * w.count(piece) for x, w in zip(weight, ways)) / sum(weight))
    long = "▁" + "ab" * 5000
    got = language_id.expected(long, spans(long), p)
    assert sum(n * len(x) for x, n in got.items()) == pytest.approx(len(long), rel=1e-6)
    model = language_id.fit_language(Counter({long: 1}), set(pieces), 2)
    assert model["ab"] > model["b"] > 0 and "x" not in model


def test_predictions_by_brute_force(spark, docs):
    """Every text's words by the one-by-one forward pass, in the fitted languages."""
    path = P.path("piece_bpe_32k.model")
    samples = language_id.training_sample(docs, "doc_id", "text", "lang")
    langs, table = language_id.fit(samples, language_id.vocabulary(path))
    longest, scores = max(map(len, table)), {}
    got = {r["doc_id"]: r for r in language_id.identify(docs, path).collect()}
    for r in docs.collect():
        total = np.zeros(len(langs))
        for w in language_id.words_of(r["text"] or ""):
            if w not in scores:
                scores[w] = np.array(language_id.forward(w, table, longest, len(langs)))
            total += scores[w]
        odds = np.exp(total - total.max())
        assert got[r["doc_id"]]["lang_pred"] == langs[int(odds.argmax())]
        assert got[r["doc_id"]]["score"] == pytest.approx(odds.max() / odds.sum())


def test_language_accuracy_and_odd_texts(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language_id.identify(docs, P.path("piece_bpe_32k.model")).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in got) / len(got) > 0.98
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got)
    rows = {r["doc_id"]: r for r in language_id.identify(odd, P.path("piece_bpe_32k.model")).collect()}
    assert {rows[k]["lang_pred"] for k in (2, 3, 4)} == {"und"} and rows[5]["lang_pred"] == "en"
    assert language_id.identify(none, P.path("piece_bpe_32k.model")).count() == 0
