"""Operators against brute force, on hard little tables and on sf0.001."""

import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemark.llm import mixing, ngram_join, packing, quality, queries, sharding, suffix_index, toxicity, url_filter

SF = "/root/testdata/sf0.001"


def hard_texts(seed=1):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6)))
    passage = " ".join(word() for _ in range(140))
    base = [word() for _ in range(220)]
    texts = [None, "", " \n\t ", "one", "two words", "x" * 5000, "ab" * 900, "x" * 399, "x" * 400]
    texts += [" ".join(base)] * 5
    for _ in range(25):  # near copies
        w = list(base)
        for _ in range(rng.randint(1, 9)):
            w[rng.randrange(len(w))] = word()
        texts.append(" ".join(w))
    for _ in range(25):  # a common passage in different surroundings
        texts.append(" ".join(word() for _ in range(rng.randint(0, 60))) + " " + passage[rng.randint(0, 300) :] + " " + " ".join(word() for _ in range(rng.randint(0, 60))))
    texts += [" ".join(word() for _ in range(rng.randint(1, 300))) for _ in range(25)]
    for _ in range(20):
        w = base[:12]
        w[rng.randrange(12)] = word()
        texts.append(" ".join(w))
    return texts


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, ["en", "de", None][i % 3], ["src0", "src1", "src10", None][i % 4], len(t or ""), "extra") for i, t in enumerate(hard_texts())]
    rows.append(rows[9])  # a repeated row
    rows.append((None, "a row without an id", "en", "src0", 19, "extra"))
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, th string")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def brute_repeats(texts, k):
    data = [(t or "").encode() for t in texts]
    seen = Counter(d[i : i + k] for d in data for i in range(len(d) - k + 1))
    out = []
    for d in data:
        hit = bytearray(len(d))
        for i in range(len(d) - k + 1):
            if seen[d[i : i + k]] > 1:
                hit[i : i + k] = b"\1" * k
        runs = sum(1 for i, h in enumerate(hit) if h and (i == 0 or not hit[i - 1]))
        kept = bytes(b for b, h in zip(d, hit) if not h)
        out.append((len(d), sum(hit), runs, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("batches", [1, 3, 5])
def test_suffix_family_is_exact(spark, docs, batches):
    rows = docs.collect()
    want = Counter((r["doc_id"], *b) for r, b in zip(rows, brute_repeats([r["text"] for r in rows], 400)))
    got = suffix_index.repeats_report(docs, 400, batches).collect()
    assert Counter(tuple(r) for r in got) == want


def test_suffix_pieces_of_very_long_texts(spark, monkeypatch):
    rng = random.Random(3)
    long = "".join(rng.choice("abcdefgh ") for _ in range(7000))
    texts = [long[:4000] + "Q" + long[4000:], "zz" + long, long[2000:5000], "y" * 3000]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    want = {(i, *b) for i, b in enumerate(brute_repeats(texts, 400))}
    monkeypatch.setattr(suffix_index, "CHUNK", 1024)
    index = []  # pieces are made in the scan; run it here, in this process
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array(range(4), pa.int64()), pa.array(range(4), pa.int64()), pa.array(texts)], ["doc_id", "th", "text"])
    for b in suffix_index._suffix_batches(400)([batch]):
        index += b.to_pylist()
    windows = Counter((r["doc_id"], p) for r in index for p in range(r["lo"], r["hi"] + 1))
    assert windows == Counter((i, p) for i, t in enumerate(texts) for p in range(len(t) - 399))
    assert {tuple(r) for r in suffix_index.repeats_report(df, 400).collect()} == want


def brute_shared(texts):
    """Bytes under removed strings or under strings at anchors that start twice; anchors are those of each text alone."""
    data = [(t or "").encode() for t in texts]
    size = suffix_index.SHARED
    seen = Counter()
    places = [suffix_index.shared_anchors(d, [(0, len(d))])[0].tolist() for d in data]
    for d, at in zip(data, places):
        seen.update(d[i : i + size] for i in at)
    long = Counter(d[i : i + 400] for d in data for i in range(len(d) - 399))
    out = []
    for d, at in zip(data, places):
        hit = bytearray(len(d))
        for k, starts, count in ((size, at, seen), (400, range(len(d) - 399), long)):
            for i in starts:
                if count[d[i : i + k]] > 1:
                    hit[i : i + k] = b"\1" * k
        out.append(sum(hit))
    return out


def test_shared_passages_shorter_than_removed_ones(spark, docs, empty):
    """op4's own column shows repeats that are too short for n_removed, every one of SURE bytes."""
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghé") for _ in range(rng.randint(2, 8)))
    passage = "".join(word() + " " for _ in range(90)).encode()[: suffix_index.SURE + 2].decode("utf-8", "ignore")
    planted = [" ".join(word() for _ in range(rng.randint(5, 90))) + " " + passage + " " + " ".join(word() for _ in range(rng.randint(5, 90))) for _ in range(6)]
    planted += [" ".join(word() for _ in range(200)) for _ in range(6)]  # with nothing in common
    texts = [r["text"] for r in docs.collect()] + planted
    df = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(1000 + i, t) for i, t in enumerate(planted)], "doc_id long, text string"))
    ids = [r["doc_id"] for r in df.collect()]
    want = Counter((i, *b, n) for i, b, n in zip(ids, brute_repeats(texts, 400), brute_shared(texts)))
    got = suffix_index.shared_report(df, 400).collect()
    assert Counter(tuple(r) for r in got) == want
    by = {r["doc_id"]: r for r in got}
    assert all(by[1000 + i]["n_removed"] == 0 and by[1000 + i]["n_shared"] >= suffix_index.SHARED for i in range(6))
    assert all(by[1006 + i]["n_shared"] == 0 for i in range(6))
    sure, most = ([b[1] for b in brute_repeats(texts, k)] for k in (suffix_index.SURE, suffix_index.SHARED))
    shared = brute_shared(texts)
    assert all(s > 0 for s, w in zip(shared, sure) if w) and all(s <= m for s, m in zip(shared, most))
    assert suffix_index.shared_report(empty, 400).collect() == []


def test_shared_anchors_of_very_long_texts(monkeypatch):
    rng = random.Random(4)
    texts = ["".join(rng.choice("abcdefgh ") for _ in range(n)).encode() for n in (7000, 100, 1280, 1281, 3000)]
    rows = [(i, t, [(200, 900), (1000, 2500)] if i == 0 else []) for i, t in enumerate(texts)]
    records = lambda: sorted((int(r["row"]), int(r["pos"]), int(r["h"]), int(r["g"]), int(r["open"])) for r in suffix_index._records(rows))
    whole = records()
    assert {p for i, p, *_, o in whole if i == 0 and not o} == {p for i, p, *_ in whole if i == 0 and (200 <= p <= 900 - 192 or 1000 <= p <= 2500 - 192)}
    monkeypatch.setattr(suffix_index, "CHUNK", 512)
    assert records() == whole and len({x[:2] for x in whole}) == len(whole)


def test_remove_repeats_and_empty(spark, docs, empty):
    out = suffix_index.remove_repeats(docs, 400)
    assert out.columns == docs.columns
    assert all(r["n_chars"] == len(r["text"]) for r in out.collect() if r["text"] is not None)
    assert suffix_index.repeats_report(empty, 400).count() == 0


def test_suffix_family_persists(spark, docs):
    """Batches added in two sessions of the family: levels merge geometrically, arrays stand in byte order, and
    the spans are those of one call."""
    part = lambda i: docs.where(F.pmod(F.xxhash64("text"), F.lit(5)) == i)
    family = suffix_index.SuffixFamily(spark, 400)
    ranks = []
    for i in range(5):
        if i == 3:
            family = suffix_index.SuffixFamily.open(spark, family.folder)
        family.add(part(i))
        ranks.append([r for r, _ in family.levels])
    assert ranks == [[0], [1], [1, 0], [2], [2, 0]]
    for _, path in family.levels:
        heads = [bytes(r["head"]) for r in spark.read.parquet(path).withColumn("p", F.input_file_name()).orderBy("p", F.monotonically_increasing_id()).select("head").collect()]
        assert heads == sorted(heads) and len(heads) == spark.read.parquet(path).count()
    spans = suffix_index.settle(docs, family).groupBy("doc_id", "th").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    merged = lambda df: {(r["doc_id"], r["th"], tuple(suffix_index.merge_spans((x["lo"], x["hi"]) for x in r["spans"]))) for r in df.collect()}
    assert merged(spans) == merged(suffix_index.repeat_spans(docs, 400, 2))


def test_removed_texts_equal_brute_force(spark, docs):
    """The texts that ``remove_repeats`` leaves, with a caller's columns of clashing names."""
    rows = [(r["doc_id"], (r["text"] or "").encode()) for r in docs.collect()]
    seen = Counter(data[i : i + 400] for _, data in rows for i in range(len(data) - 399))
    want = Counter()
    for i, data in rows:
        gone = np.zeros(len(data) + 1, np.int64)
        for k in range(len(data) - 399):
            if seen[data[k : k + 400]] > 1:
                gone[k] += 1
                gone[k + 400] -= 1
        kept = np.frombuffer(data, np.uint8)[np.cumsum(gone)[:-1] == 0].tobytes().decode("utf-8", "ignore")
        if kept:
            want[i, kept] += 1
    clash = docs.select("doc_id", "text").withColumns({c: F.lit("mine") for c in ("_th", "_spans", "_d", "_t", "th", "lo", "head")})
    got = suffix_index.remove_repeats(clash, 400)
    assert got.columns == clash.columns
    found = got.collect()
    assert Counter((r["doc_id"], r["text"]) for r in found if r["text"]) == want and all(r["_spans"] == r["head"] == "mine" for r in found)


def brute_links(rows, n, percent):
    sets = []
    for r in rows:
        data = (r["text"] or "").encode().lower().split()
        sets.append({tuple(data[i : i + n]) for i in range(len(data) - n + 1)} if len(data) >= n else {tuple(data)} if data else set())
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * len(sets[i] | sets[j]):
                parent[root(i)] = root(j)
    least = defaultdict(list)
    for i, r in enumerate(rows):
        if r["doc_id"] is not None:
            least[root(i)].append(r["doc_id"])
    return Counter((r["doc_id"], len(sets[i]), min(least[root(i)], default=None)) for i, r in enumerate(rows))


@pytest.mark.parametrize("n,percent", [(4, 85), (5, 80), (1, 60), (2, 50)])
def test_ngram_join_is_exact(docs, n, percent):
    got = Counter((r["doc_id"], r["n_shingles"], r["component_id"]) for r in ngram_join.link_documents(docs, n, percent).collect())
    assert got == brute_links(docs.collect(), n, percent)


@pytest.mark.parametrize("n,percent", [(4, 85), (2, 50)])
def test_ngram_links_inside_components(docs, monkeypatch, n, percent):
    """Every linked pair of rows, also those that components do not need."""
    monkeypatch.setattr(ngram_join, "BLOCK", 16)
    rows = [r for r in docs.collect() if r["doc_id"] is not None]
    words = [(r["text"] or "").encode().lower().split() for r in rows]
    sets = [frozenset(tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))) if w else frozenset() for w in words]
    reach = lambda a, b: bool(a) and bool(b) and 100 * len(a & b) >= percent * len(a | b)
    want = Counter((r["doc_id"], sum(reach(sets[i], t) for j, t in enumerate(sets) if j != i)) for i, r in enumerate(rows))
    own = docs.where("doc_id is not null")
    assert Counter((r["doc_id"], r["n_links"]) for r in ngram_join.link_counts(own, n, percent).collect()) == want
    least = {}
    for r, x in zip(rows, sets):
        least[x] = min(r["doc_id"], least.get(x, r["doc_id"]))
    pairs = {frozenset((least[a], least[b])) for a in least for b in least if a != b and reach(a, b)}
    got = [frozenset((r["doc_a"], r["doc_b"])) for r in ngram_join.link_pairs(own, n, percent).collect()]
    assert len(got) == len(set(got)) and set(got) == pairs


def test_ngram_join_blocks(docs, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK", 4)
    got = Counter((r["doc_id"], r["n_shingles"], r["component_id"]) for r in ngram_join.link_documents(docs, 2, 50).collect())
    assert got == brute_links(docs.collect(), 2, 50)


def test_signatures_lose_no_pair():
    rng = np.random.default_rng(5)
    for _ in range(1500):
        percent = int(rng.choice([50, 60, 80, 85, 95]))
        a = np.unique(ngram_join._mix(rng.integers(0, 1 << 60, int(rng.integers(1, 160))).astype(np.uint64)))
        drop = int(rng.integers(0, max(1, len(a) // 3) + 1))
        extra = ngram_join._mix(rng.integers(0, 1 << 60, int(rng.integers(0, max(1, len(a) // 3) + 1))).astype(np.uint64))
        b = np.unique(np.concatenate([a[rng.permutation(len(a))[drop:]], extra]))
        both = len(np.intersect1d(a, b))
        if len(b) and 100 * both >= percent * (len(a) + len(b) - both) and not np.array_equal(a, b):
            assert len(np.intersect1d(ngram_join.signatures(a, percent), ngram_join.signatures(b, percent)))


@pytest.mark.parametrize("levels", [1, 2, 16])
def test_signatures_lose_no_pair_on_empty_segments(monkeypatch, levels):
    """Linking sets as far apart as they may be, of sizes that leave many segments empty."""
    monkeypatch.setattr(ngram_join, "LEVELS", levels)
    rng = np.random.default_rng(levels)
    later = tried = 0
    for _ in range(1500):
        percent, n = int(rng.choice([50, 80, 85])), int(rng.choice([3, 4, 5, 7, 8, 12, 20, 33, 52, 54, 85, 140]))
        own = n * (100 - percent) // (100 + percent)
        a, more = (np.unique(ngram_join._mix(rng.integers(0, 1 << 60, k).astype(np.uint64))) for k in (n, own))
        b = np.unique(np.concatenate([a[rng.permutation(n)[own:]], more]))
        if own:
            assert 100 * (n - own) >= percent * (n + own)
            assert len(np.intersect1d(ngram_join.signatures(a, percent), ngram_join.signatures(b, percent)))
            band, ones, twos, slack = ngram_join.schemes_of(n, percent)[-1]
            thin = [ngram_join._on_level(s, ngram_join._mix(s), 0, band, ones, twos, slack)[1] >= slack for s in (a, b)]
            later, tried = later + all(thin), tried + 1
    assert tried > 1000 and later > 20


def test_unrelated_sets_do_not_meet():
    rng = np.random.default_rng(2)
    sets = [np.unique(ngram_join._mix(rng.integers(0, 1 << 60, int(n)).astype(np.uint64))) for n in np.geomspace(4, 4000, 600)]
    held = Counter(int(x) for s in sets for x in ngram_join.signatures(s, 80))
    assert max(held.values()) == 1


def test_one_of_each(docs, empty):
    kept = [r["doc_id"] for r in ngram_join.one_of_each(docs, 5, 80).collect()]
    rows = docs.collect()
    want = {c for _, _, c in brute_links(rows, 5, 80) if c is not None}
    assert sorted(x for x in kept if x is not None) == sorted(want) and kept.count(None) == 1
    assert ngram_join.link_documents(empty).count() == 0


def test_sharding_law(spark, docs, empty):
    placed = sharding.shard_documents(docs, 5)
    rows = placed.collect()
    texts = docs.collect()
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == Counter((r["doc_id"], len((r["text"] or "").encode()) + 8, None if r["text"] is None else zlib.crc32(r["text"].encode())) for r in texts)
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
    assert len(slots) == 5 and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    assert sharding.shard_documents(empty, 5).count() == 0
    cut = sharding.cut_links(placed).first()
    assert cut["links"] >= 5 and cut["cut"] < cut["links"]


def test_propagation_gathers_links(spark):
    rows = spark.range(4000).selectExpr("id doc_id", "concat('text ', id % 1000) text")
    cut = sharding.cut_links(sharding.shard_documents(rows, 8)).first()
    none = sharding.cut_links(sharding.shard_documents(rows, 8, rounds=0)).first()
    assert cut["links"] == 4000 and cut["cut"] < 0.25 * none["cut"]


def brute_measures(text):
    words = (text or "").encode().split()
    lines = [x for x in (text or "").split("\n") if x.encode().split()]
    grams = defaultdict(list)
    for i in range(len(words) - 2):
        grams[tuple(words[i : i + 3])].append(i)
    covered = {i + d for at in grams.values() if len(at) > 1 for i in at for d in range(3)}
    return len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(spark, docs, empty):
    extra = ["a b c a b c a b", "a\n\na\nb\na", "\u00a0é# é# é#\t|<>", "x y x y x y x y x"]
    for t in [*extra, *hard_texts()]:
        assert quality.measure_text((t or "").encode()) == brute_measures(t)
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)] + [(None, None)], "doc_id long, quality int")
    got = {r["doc_id"]: r for r in quality.quality_rules(docs, labels).collect()}
    for r in docs.collect():
        m = brute_measures(r["text"])
        assert got[r["doc_id"]]["base_failed"] == (m[0] < 50 or 100 * m[4] > 50 * m[0])
    assert quality.quality_rules(empty, labels).count() == 0
    kept = quality.filter_documents(docs, labels)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if r["kept"]}


def test_binomial_bound():
    assert abs(quality.binomial_upper(0, 100, 0.05) - (1 - 0.05**0.01)) < 1e-6
    p = quality.binomial_upper(7, 200, 0.01)
    from math import comb

    assert abs(sum(comb(200, i) * p**i * (1 - p) ** (200 - i) for i in range(8)) - 0.01) < 1e-6


def test_certified_rules_on_tables(spark):
    """With enough labels cutoffs are certified on Spark and applied as a plain count says; strata with too
    few labels, without bad labels, or null keep the base rule alone."""
    rng, rows, labels = random.Random(4), [], []
    for i in range(900):
        s = ["en", "de", None, "xx"][0 if i < 500 else 1 if i < 540 else 2 if i < 800 else 3]
        toxic = i % 5 == 0 and s != "xx"
        words = [rng.choice("abcdefghij") * rng.randint(2, 7) + str(rng.randrange(400)) for _ in range(60)]
        text = " ".join(w + ("#$" if toxic and k % 3 == 0 else "") for k, w in enumerate(words)) + (" & |" if i % 100 == 1 else "")
        rows.append((i, text, s, "clash"))
        labels += [(i, 0 if toxic else 1)] * (1 + i % 2)
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, kept string")
    table = spark.createDataFrame(labels, "doc_id long, quality int")
    measures = quality.text_measures(docs, ("doc_id", "lang"))
    cutoffs = quality.thresholds(measures, table)
    assert {s for s, _ in cutoffs} == {"en", None}
    got = {r["doc_id"]: r for r in quality.quality_rules(docs.drop("kept"), table).collect()}
    for i, text, s, _ in rows:
        m = dict(zip(quality.MEASURES, brute_measures(text)))
        score = {"symbols": m["n_symbols"] / m["n_words"], "repeats": m["n_repeat_words"] / m["n_words"], "duplicate_lines": 50 * m["n_dup_lines"] / m["n_words"], "long_words": m["word_chars"] / m["n_words"], "short_words": -m["word_chars"] / m["n_words"]}
        hit = any(score[r] >= c for (t, r), c in cutoffs.items() if t == s)
        assert got[i]["kept"] == (not got[i]["base_failed"] and not hit)
        assert not (s in ("en", None) and i % 5 == 0 and got[i]["kept"])
    lost = [i for i, _, s, _ in rows if i % 5 and s == "en" and not got[i]["kept"]]
    assert len(lost) <= 0.02 * 400
    assert set(quality.filter_documents(docs, table).columns) == set(docs.columns)


def test_certified_cutoffs_hold():
    """Simulated: scores of good documents; the true rejected share exceeds alpha in at most delta of runs."""
    rng = np.random.default_rng(0)
    rule = quality.Rule("x", "x", tuple(1 - i / 50 for i in range(50)))
    bad = 0
    for _ in range(200):
        x = rng.random(600)
        counts = Counter((("s", int(sum(1 for c in rule.grid if v < c))) for v in x))
        chosen = quality.certify(counts, {"s": 600}, {"s": [(0, i) for i in range(50)]}, 0.1, 0.1, (rule,))
        bad += 1 - chosen.get(("s", "x"), 1.0) > 0.1
    assert bad <= 30


def test_mixing_targets_and_words(docs, empty):
    rows = mixing.mix(docs, fan_in=16).collect()
    assert len(rows) == docs.count()
    by = defaultdict(lambda: [0, 0.0, 0, 0])
    for r in rows:
        assert 0 <= r["copies"] <= 2 and r["taken"] == r["copies"] * r["size"]
        by[r["source"]][0] += r["taken"]
        by[r["source"]][1] = r["target"]
        by[r["source"]][2] = max(by[r["source"]][2], r["size"])
        by[r["source"]][3] += r["size"]
    for taken, target, largest, size in by.values():
        assert abs(taken - target) <= largest and target <= 2 * size + 1e-6
    again = mixing.mix(docs.repartition(3), fan_in=16).collect()
    key = lambda rs: Counter((r["doc_id"], r["taken"]) for r in rs)
    assert key(rows) == key(again)
    assert mixing.mix(empty).count() == 0
    mixed = mixing.mix_documents(docs)
    assert mixed.columns == docs.columns
    words = sum(len((r["text"] or "").encode().split()) for r in mixed.collect())
    assert abs(words - sum(t for _, t, _, _ in by.values())) <= sum(x for _, _, x, _ in by.values())


def test_targets_by_hand():
    got = mixing.targets([("a", 100), ("b", 100), ("c", 1000), (None, 100)])
    # budget 1950, weights a 5, b 2, c 1, null 5: a, null and b stop at 200; c takes the rest
    assert got == {"a": 200.0, "b": 200.0, None: 200.0, "c": 1350.0}


def test_pivot_keeps_words_and_expectation():
    rng = np.random.default_rng(2)
    size, p = rng.integers(1, 50, 40).astype(float), rng.random(40)
    mean = np.zeros(40)
    for _ in range(3000):
        q, held = mixing.pivot(size, p, rng.random(40))
        assert abs((size * q).sum() - (size * p).sum()) < 1e-6
        assert all(x in (0.0, 1.0) for i, x in enumerate(q) if i != held)
        mean += q
    assert np.abs(mean / 3000 - p).max() < 0.05


def test_packing_round_trip(spark, docs, empty):
    from tokenizers import Tokenizer

    text = queries.tokenizer_json()
    tk = Tokenizer.from_str(text)
    special = [(900, "say <|endoftext|> and <|startoftext|>x", 0), (901, "\u00a0a\u2003b İ ǅ e\u0301 don't we'll 123", 0), (902, "word " * 9000, 0)]
    rows = docs.select("doc_id", "text", F.lit(0).alias("z")).where("doc_id is not null").dropDuplicates(["doc_id"])
    rows = rows.unionByName(spark.createDataFrame(special, "doc_id long, text string, z int"))
    pieces = defaultdict(list)
    bins = defaultdict(list)
    for r in packing.pack(rows, text).collect():
        pieces[r["doc_id"]].append(r)
        bins[r["sequence_id"]].append(r)
    for r in rows.collect():
        ids = np.array(tk.encode(r["text"] or "", add_special_tokens=False).ids + [2], "<u4")
        own = sorted(pieces[r["doc_id"]], key=lambda x: x["start"])
        at = 0
        for x in own:
            assert x["start"] == at and x["doc_tokens"] == len(ids) and x["ids_crc32"] == zlib.crc32(ids[at : at + x["length"]].tobytes())
            at += x["length"]
        assert at == len(ids)
    padding = total = 0
    for b in bins.values():
        b.sort(key=lambda x: x["offset"])
        n = 0
        for x in b:
            assert x["offset"] == n
            n += x["length"]
        assert n <= 4096 and len(b) <= 512
        total += n
        padding += 0 if n & (n - 1) == 0 else 4096 - n
    assert padding <= 0.01 * total
    assert packing.pack(empty, text).count() == 0


def test_packing_limits():
    p = packing.Packer(packing.Limits(100, 3, 80), 16, 0)
    rng = np.random.default_rng(1)
    for i in range(400):
        p.add(i, np.arange(rng.integers(1, 200), dtype=np.uint32))
    p.pack(last=True)
    by = defaultdict(list)
    for r in p.rows:
        by[r[5]].append(r[2])
    assert all(len(x) <= 3 and sum(x) <= 80 for x in by.values())


def test_packing_keeps_loss_apart_from_tokens():
    """Masked prompts: sequences are filled by tokens up to their limit while loss stays under its own."""
    rng = np.random.default_rng(6)
    p = packing.Packer(packing.Limits(100, 30, 40), 4, 0)
    masks = {}
    for i in range(600):
        n = int(rng.integers(1, 260))
        masks[i] = None if i % 50 == 0 else np.arange(n) >= n * rng.uniform(0.6, 1.0)
        p.add(i, np.arange(n, dtype=np.uint32), masks[i])
        if len(p.items) >= 300:
            p.pack()
    p.pack(last=True)
    bins, whole = defaultdict(list), defaultdict(list)
    for doc, start, length, _, n, sequence, _, loss in p.rows:
        assert loss == (length if masks[doc] is None else int(masks[doc][start : start + length].sum()))
        bins[sequence].append((length, loss))
        whole[doc].append((start, length, n))
    for doc, parts in whole.items():
        at = 0
        for start, length, n in sorted(parts):
            assert start == at and length
            at += length
        assert at == n
    assert len(whole) == 600 and all(len(b) <= 30 and sum(x for x, _ in b) <= 100 and sum(y for _, y in b) <= 40 for b in bins.values())
    filled = sorted(sum(x for x, _ in b) for b in bins.values())
    assert filled[len(filled) // 2] > 90  # no sequence could pass 40 when loss was taken for tokens


def test_packing_mask_column(spark):
    text = queries.tokenizer_json()
    rows = [(1, "word " * 50, [0] * 40 + [1] * 10), (2, "word " * 30, [0] * 31), (3, "word " * 20, None)]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string, m array<int>").coalesce(1), text, limits=packing.Limits(64, 8, 32), mask_col="m").collect()
    by = defaultdict(int)
    for r in got:
        by[r["doc_id"]] += r["loss_tokens"]
    assert by == {1: 11, 2: 0, 3: 21}


def test_toxicity(spark, docs, empty):
    rows = spark.read.parquet(f"{SF.removesuffix('0.001')}0.1/documents.parquet")
    labels = spark.read.parquet(f"{SF.removesuffix('0.001')}0.1/labels.parquet")
    model = toxicity.train(rows, labels)
    got = toxicity.score_documents(rows, model).join(labels, "doc_id").where("held_out and toxic is not null").select("score", "predicted", "toxic").toPandas()
    y, s = got["toxic"].to_numpy(), got["score"].to_numpy()
    auc = (s[y == 1][:, None] > s[y == 0][None, :]).mean() + 0.5 * (s[y == 1][:, None] == s[y == 0][None, :]).mean()
    assert auc > 0.97 and ((got["predicted"] == y).mean()) > 0.97
    table = toxicity.Features()
    base = b"the meeting was attended by"
    plain = model.score(toxicity.presence(base, table))
    for terms in toxicity.IDENTITY.values():
        for t in terms:
            assert abs(model.score(toxicity.presence(base + b" " + t.encode(), table)) - plain) < 0.02
    assert toxicity.score_documents(docs, model).count() == docs.count()
    assert toxicity.score_documents(empty, toxicity.train(empty, labels.limit(0))).count() == 0


def test_counterfactual_penalty_lowers_identity_bias():
    table = toxicity.Features()
    rng = random.Random(4)
    rows, y, swaps = [], [], []
    for i in range(600):  # a biased sample: a group is mentioned mostly in toxic sentences
        toxic = i % 3 == 0
        words = [rng.choice("alpha beta gamma delta epsilon".split()) for _ in range(8)]
        if toxic and rng.random() < 0.8:
            words.append("awful")
        if rng.random() < (0.7 if toxic else 0.1):
            words.append("muslims")
        rows.append(toxicity.presence(" ".join(words).encode(), table))
        swaps += [(i, toxicity.presence(x, table)) for x in toxicity.counterfactuals(" ".join(words).encode(), i)]
        y.append(int(toxic))
    free, tied = (toxicity.fit(rows, np.array(y), swaps, penalty=p) for p in (0.0, 20.0))
    mention = toxicity.presence(b"alpha muslims", table), toxicity.presence(b"alpha", table)
    gap = lambda m: abs(m.score(mention[0]) - m.score(mention[1]))
    assert gap(tied) < 0.5 * gap(free)


def test_counterfactual_texts():
    """Terms are swapped in place; what other words share with a term stays among the features."""
    assert toxicity.counterfactuals(b"The Women, and men met deaf girls.", 0) == [b"The Women, and men met blind girls.".replace(b"blind", b"elderly"), b"The men, and woman met deaf boys."]
    (other,) = toxicity.counterfactuals(b"nothing here", 3)
    assert other.endswith(b" nothing here") and other.split()[0].decode() in {t for ts in toxicity.IDENTITY.values() for t in ts}
    assert toxicity.counterfactuals(b"", 0) and toxicity.counterfactuals("é women".encode(), 0) == ["é men".encode()]
    table = toxicity.Features()
    text = b"mentor and women and men"
    (swapped,) = toxicity.counterfactuals(text, 0)
    kept = set(toxicity.presence(b"mentor and", table).tolist())
    assert kept <= set(toxicity.presence(swapped, table).tolist())


def test_url_filter(spark):
    urls = ["http://A.Example.org/es/x?q", "https://example.org/en/123#a", "http://org", "http://org/", "x://sub.com/fr/1", "com/fr/", None, "", "http://ads-track.example.com/zz", "http://m.casino-win.example.net?x=/fr/", "http://notexample.org.net/es/", "http://é.com/de/é", "a://b://c/d", "http://com/de", "http://h\n.com/fr/\n"]
    df = spark.createDataFrame([(i, u, "x") for i, u in enumerate([*urls, urls[0]])], "page_id long, url string, host string")

    def want(u):
        if u is None or "://" not in u:
            host = path = ""
        else:
            rest = u.split("://", 1)[1]
            k = min([rest.index(c) for c in "/?#" if c in rest], default=len(rest))
            host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:k])
            path = rest[k:]
            path = path[: min([path.index(c) for c in "?#" if c in path], default=len(path))]
        fits = [(r, v) for v, r in queries.URL_RULES if (host == r[: r.index("/")] or host.endswith("." + r[: r.index("/")])) and path.startswith(r[r.index("/") :])]
        listed = any(host == h or host.endswith("." + h) for h in queries.LISTED_HOSTS)
        if fits:
            rule, verdict = max(fits, key=lambda x: len(x[0]))
        else:
            rule, verdict = None, "block" if listed else "allow"
        return host, path, rule, verdict, listed

    got = url_filter.judge_urls(df, queries.URL_RULES, queries.LISTED_HOSTS).collect()
    assert len(got) == len(urls) + 1
    for r in got:
        assert (r["host"], r["path"], r["rule"], r["verdict"], r["listed"]) == want(([*urls, urls[0]])[r["page_id"]])
    assert url_filter.judge_urls(df.limit(0), queries.URL_RULES, queries.LISTED_HOSTS).count() == 0


def test_cascade_is_exact(spark):
    universe = spark.range(20000).selectExpr("concat('k', id) key")
    listed = spark.range(0, 26000, 13).selectExpr("concat('k', id) key")
    cascade = url_filter.build_cascade(universe, listed, bits_per_key=4, hashes=2)
    assert len(cascade.levels) > 3
    got = {r["key"] for r in universe.where(cascade.contains(F.col("key"))).collect()}
    assert got == {f"k{i}" for i in range(0, 20000, 13)}


def test_cascades_of_long_lists(spark, monkeypatch):
    monkeypatch.setattr(url_filter, "MAX_BITS", 1 << 13)
    universe = spark.range(20000).selectExpr("concat('k', id) key")
    listed = spark.range(0, 26000, 13).selectExpr("concat('k', id) key")
    with pytest.raises(ValueError):
        url_filter.build_cascade(universe, listed)
    cascades = url_filter.build_cascades(universe, listed)
    assert len(cascades.parts) > 1
    got = {r["key"] for r in universe.where(cascades.contains(F.col("key"))).collect()}
    assert got == {f"k{i}" for i in range(0, 20000, 13)}


def test_short_list_in_a_large_universe(spark, monkeypatch):
    monkeypatch.setattr(url_filter, "MAX_BITS", 1 << 14)
    universe = spark.range(400000).selectExpr("concat('k', id) key")
    listed = spark.createDataFrame([(f"k{i * 999}",) for i in range(6)], "key string")
    cascade = url_filter.build_cascade(universe, listed)
    assert cascade.levels[1].keys < 2048
    assert {r["key"] for r in universe.where(cascade.contains(F.col("key"))).collect()} == {f"k{i * 999}" for i in range(6)}


def test_written_tables_leave_no_shuffle_files(spark):
    """The shuffle of a table's query goes with the query, not when the driver happens to collect garbage."""
    import time

    from tidemark.llm.common import materialise

    manager = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    held = lambda: {f for f in manager.getAllFiles().mkString("\n").split("\n") if "/shuffle_" in f}
    before = held()
    table = materialise(spark.range(100_000).repartition(8, "id").groupBy((F.col("id") % 1000).alias("k")).count(), "tidy")
    for _ in range(50):
        if not (left := held() - before):
            break
        time.sleep(0.1)
    assert not left and table.count() == 1000


def test_verification_goes_in_rounds(docs, monkeypatch):
    """A set that many blocks need is not sent to all of them at once."""
    names = []
    write = ngram_join.materialise
    monkeypatch.setattr(ngram_join, "BLOCK", 64)
    monkeypatch.setattr(ngram_join, "ROUND_ELEMENTS", 1)
    monkeypatch.setattr(ngram_join, "materialise", lambda df, name: (names.append(name), write(df, name))[1])
    got = Counter((r["doc_id"], r["n_shingles"], r["component_id"]) for r in ngram_join.link_documents(docs, 4, 85).collect())
    assert got == brute_links(docs.collect(), 4, 85) and names.count("ngram-links") > 3


def test_sets_go_only_where_finer_sketches_allow(spark, monkeypatch):
    """Documents a little too far apart to link pass coarse sketches in their blocks; few of their sets are sent."""
    rng, rows, marked = random.Random(3), [], []
    for family in range(8):
        base = [f"w{family}x{rng.randrange(10**9)}" for _ in range(1200)]
        for v in range(8):
            rows.append((len(rows), " ".join([*base[: 75 * v], *(f"v{v}y{rng.randrange(10**9)}" for _ in range(75)), *base[75 * (v + 1) :]])))
    rows.append((len(rows), rows[0][1] + " one more"))
    write = ngram_join.materialise

    def counted(df, name):
        table = write(df, name)
        if name == "ngram-marked":
            marked.append(table.count())
        return table

    monkeypatch.setattr(ngram_join, "materialise", counted)
    got = {r["doc_id"]: r["n_links"] for r in ngram_join.link_counts(spark.createDataFrame(rows, "doc_id long, text string"), 5, 80).collect()}
    assert got == {i: int(i in (0, len(rows) - 1)) for i in range(len(rows))}
    assert len(marked) == 2 and 2 * marked[1] < marked[0]
