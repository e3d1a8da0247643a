"""The corpus pipeline, stage by stage against plain Python, on all documents of sf0.001 with planted rows."""

import random
from collections import Counter, defaultdict

import pytest

import corpus_pipeline
from tidemark.llm import mixing, quality
from tidemark.llm.common import DOCUMENT_COLUMNS

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("pipeline"))
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 8)))
    prose = lambda n: " ".join(word() for _ in range(n))
    shared, near = prose(60), prose(120).split()
    planted = [(10**6 + i, f"{prose(70)} {shared} {prose(50)}") for i in range(4)]
    planted += [(10**6 + 10 + i, " ".join(near[:k] + [word()] + near[k + 1 :])) for i, k in enumerate((5, 60, 110))]
    planted += [(10**6 + 20, None), (10**6 + 21, ""), (10**6 + 22, "few words"), (10**6 + 23, prose(40_000))]
    rows = spark.createDataFrame([(i, t, "en", "src0", len(t or "")) for i, t in planted], "doc_id long, text string, lang string, source string, n_chars long")
    docs.select(*DOCUMENT_COLUMNS).unionByName(rows.select(*(rows[c].cast(docs.schema[c].dataType).alias(c) for c in DOCUMENT_COLUMNS))).write.parquet(f"{path}/documents.parquet")
    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{path}/labels.parquet")
    return path


def shingles(text, n=5):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if len(words) >= n else {tuple(words)} if words else set()


def test_stages(spark, folder):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_copies", "long_repeats", "mix_sources", "pack_tokens"]
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    held = [docs]
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, held[-1], folder)
        out.write.parquet(f"{folder}/out-{k}")
        held.append(spark.read.parquet(f"{folder}/out-{k}"))
        if k < 4:
            assert held[-1].columns == list(DOCUMENT_COLUMNS), name
    rows = [[tuple(r) for r in df.collect()] for df in held]
    source, judged, single, cut, mixed = ({r[0]: r for r in x} for x in rows[:5])

    # quality rules: with 87 labels no stratum is certified, so the base rule alone rejects
    def base_failed(text):
        m = dict(zip(quality.MEASURES, quality.measure_text((text or "").encode())))
        return m["n_words"] < 50 or 100 * m["n_repeat_words"] > 50 * m["n_words"]

    assert set(judged) == {i for i, r in source.items() if not base_failed(r[1])}

    # near copies: the least document of each component stays
    ids, parent = sorted(judged), {}
    root = lambda i: i if parent.get(i, i) == i else root(parent[i])
    sets = {i: shingles(judged[i][1]) for i in ids}
    for a in ids:
        for b in ids:
            if a < b and sets[a] and min(len(sets[a]), len(sets[b])) * 100 >= 80 * max(len(sets[a]), len(sets[b])):
                both = len(sets[a] & sets[b])
                if 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                    parent[max(root(a), root(b))] = min(root(a), root(b))
    assert set(single) == {root(i) for i in ids} and all(single[i] == judged[i] for i in single)
    assert len([i for i in single if 10**6 + 10 <= i <= 10**6 + 12]) == 1

    # long repeats: each byte under a string that starts twice goes
    n = corpus_pipeline.REPEAT_BYTES
    data = {i: r[1].encode() for i, r in single.items()}
    seen = Counter(d[k : k + n] for d in data.values() for k in range(len(d) - n + 1))
    for i, d in data.items():
        gone = bytearray(len(d))
        for k in range(len(d) - n + 1):
            if seen[d[k : k + n]] > 1:
                gone[k : k + n] = b"\1" * n
        left = bytes(b for b, g in zip(d, gone) if not g).decode("utf-8", "ignore")
        assert (cut[i][1] if i in cut else "") == left
    assert all(len(cut[10**6 + i][1]) < len(single[10**6 + i][1]) - 300 for i in range(4))

    # mixing: at most two of a document, each source near its target
    copies = Counter(r[0] for r in rows[4])
    assert max(copies.values()) <= 2 and all(mixed[i] == cut[i] for i in mixed)
    words = {i: len((r[1] or "").split()) for i, r in cut.items()}
    size, taken = defaultdict(int), defaultdict(int)
    for i, r in cut.items():
        size[r[3]] += words[i]
        taken[r[3]] += copies.get(i, 0) * words[i]
    for s, t in mixing.targets(list(size.items())).items():
        assert abs(taken[s] - t) <= max(words[i] for i, r in cut.items() if r[3] == s)

    # packing: pieces lie gapless in their sequences, and every token of every copy lies in one piece
    by_sequence, tokens = defaultdict(list), Counter()
    for r in held[5].collect():
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
        tokens[r["doc_id"]] += r["length"]
        assert r["start"] + r["length"] <= r["doc_tokens"]
    for pieces in by_sequence.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 4096
    whole = {r["doc_id"]: r["doc_tokens"] for r in held[5].collect()}
    assert {i: n for i, n in tokens.items()} == {i: whole[i] * copies[i] for i in copies}
    assert corpus_pipeline.run(spark, folder).count() == held[5].count()


def test_empty_tables(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{SF}/labels.parquet").limit(0).write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
