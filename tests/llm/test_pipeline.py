"""Each stage of the pipeline against brute force on its own input."""

import re

import numpy as np
import pytest

import corpus_pipeline
from mentionweave.llm import neardup


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, seen[-1], sf)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
        rows = out.collect()
        seen.append(spark.createDataFrame(rows, out.schema))
    return [[r.asDict() for r in s.collect()] for s in seen]


def test_stages_only_remove(stages):
    for before, after in zip(stages[:-2], stages[1:-1], strict=True):
        assert {(r["doc_id"], r["text"]) for r in after} <= {(r["doc_id"], r["text"]) for r in before}
        assert after


def test_toxic_go_and_clean_stay(spark, sf, stages):
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r["doc_id"] for r in stages[1]}
    good = [d in kept for d, r in labels.items() if r["quality"] == 1 and not r["toxic"]]
    toxic = [d in kept for d, r in labels.items() if r["toxic"]]
    assert sum(good) / len(good) > 0.95 and sum(toxic) <= 0.2 * len(toxic)


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({i: i + 32 for i in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set()


def firsts(rows):
    """Smallest number of each group linked at a likeness of 0.8, by all pairs."""
    sets, up = [shingles(t) for t in rows], list(range(len(rows)))
    for b, y in enumerate(sets):
        for a, x in enumerate(sets[:b]):
            if x == y or len(x & y) >= 0.8 * len(x | y):
                up = [min(up[a], up[b]) if u in (up[a], up[b]) else u for u in up]
    return up


def test_one_of_each_group(stages):
    before = sorted(stages[2], key=lambda r: r["doc_id"])
    up = firsts([r["text"] for r in before])
    assert {r["doc_id"] for r in stages[3]} == {before[i]["doc_id"] for i in set(up)}


def test_no_benchmark_window_left(spark, sf, stages):
    def words(t):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.translate({i: i + 32 for i in range(65, 91)}))

    items = [words(r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    wins = {tuple(w[i : i + 10]) for w in items for i in range(len(w) - 9)}
    hit = lambda r: any(tuple(w[i : i + 10]) in wins for w in [words(r["text"])] for i in range(len(w) - 9))
    assert {r["doc_id"] for r in stages[4]} == {r["doc_id"] for r in stages[3] if not hit(r)}


def test_tokens(stages):
    import hashlib

    want = {r["doc_id"]: hashlib.sha256(r["text"].encode()).hexdigest() for r in stages[4]}
    assert {r["doc_id"]: r["decoded_sha256"] for r in stages[5]} == want


def test_edited_copies_go(spark, monkeypatch):
    """Near copies over many bits of SimHash: of each group linked at a 5-word likeness of 0.8 the first stays."""
    import random

    draw = random.Random(5)
    texts = []
    for _ in range(40):
        base = [f"w{draw.randrange(5000)}" for _ in range(draw.randrange(3, 200))]
        texts.append(base)
        for _ in range(draw.randrange(4)):
            copy = list(draw.choice(texts[-2:]))
            for _ in range(draw.randrange(1, 4)):
                copy[draw.randrange(len(copy))] = f"w{draw.randrange(5000)}"
            texts.append(copy)
    texts += [["Same", "words"], ["same", "WORDS"], [], []]
    up = firsts([" ".join(t) for t in texts])
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id bigint, text string")
    for few, cell in ((neardup.FEW, neardup.CELL), (1, 3)):
        monkeypatch.setattr(neardup, "FEW", few)
        monkeypatch.setattr(neardup, "CELL", cell)
        kept = {r["doc_id"] for r in corpus_pipeline.near_duplicate_stage(spark, docs, "").collect()}
        assert kept == set(up) and len(kept) < len(texts) - 10


def test_large_group_of_near_copies(spark, monkeypatch):
    """Copies with a few words changed, hundreds of them in a shingle: cells give the closest first, then all pairs that are left."""
    import random

    draw = random.Random(9)
    base = [f"w{i}" for i in range(90)]
    texts = []
    for _ in range(150):
        copy = list(base)
        for _ in range(draw.randrange(1, 6)):
            copy[draw.randrange(len(copy))] = f"v{draw.randrange(10**6)}"
        texts.append(" ".join(copy))
    up = firsts(texts)
    whole = []
    real = neardup._cells
    monkeypatch.setattr(neardup, "_cells", lambda rest, bits, all_: whole.append(all_) or real(rest, bits, all_))
    monkeypatch.setattr(neardup, "CELL", 40)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    assert {r["doc_id"] for r in neardup.keep_one(docs).collect()} == set(up)
    assert whole == [False, True] and 1 < len(set(up)) < 140


def test_unlike_pairs_never_reach_their_sets(spark, monkeypatch):
    """Texts that share a quarter of their shingles meet, and their sketches keep them from being compared as sets; copies are, rows repeated with their doc_id too."""
    import random

    draw = random.Random(4)
    some = lambda n: [f"w{draw.randrange(10**6)}" for _ in range(n)]
    part = some(200)
    texts = [part + some(600) for _ in range(2)]
    texts.append([*texts[0][:-1], "changed"])
    docs = spark.createDataFrame([*((i, " ".join(t)) for i, t in enumerate(texts)), (2, " ".join(texts[2]))], "doc_id bigint, text string")
    compared = []
    real = neardup._alike
    monkeypatch.setattr(neardup, "_alike", lambda pairs, *more: compared.append(pairs.select("a", "b").distinct().count()) or real(pairs, *more))
    assert sorted(r["doc_id"] for r in neardup.keep_one(docs).collect()) == [0, 1]
    assert compared[0] == 1 and not any(compared[1:])


def test_sketch_never_exceeds_difference():
    draw = np.random.default_rng(3)
    for n, m, shared in ((3, 900, 2), (200, 210, 190), (40, 1, 0), (0, 5, 0)):
        pool = draw.integers(0, 1 << 63, n + m, dtype=np.uint64)
        a, b = np.unique(pool[:n]), np.unique(pool[n - shared : n + m - shared])
        x, y = neardup.sketch_bits(a), neardup.sketch_bits(b)
        while len(x) != len(y):
            x, y = (x, y) if len(x) > len(y) else (y, x)
            half = len(x) // 2
            x = bytes(p ^ q for p, q in zip(x[:half], x[half:], strict=True))
        differ = (int.from_bytes(x, "little") ^ int.from_bytes(y, "little")).bit_count()
        assert differ <= len(np.setxor1d(a, b))


def odd_documents(spark):
    """Nulls in every column, empty and long texts, repeated rows, a clashing column."""
    long = " ".join(f"w{i % 977}x{i % 13}" for i in range(30_000))
    rows = [(1, None), (2, ""), (3, " \n"), (4, "One"), (5, long), (6, "same text here"), (7, "same text here"), (7, "same text here"), (None, "a text without an id"), (None, None), (8, "Ünïcode ẞ \U0001f600 und")]
    made = [(i, t, "en" if t else None, None if i == 4 else "s", None if t is None else len(t), "x", 1) for i, t in rows]
    return spark.createDataFrame(made, "doc_id bigint, text string, lang string, source string, n_chars bigint, fp string, ids int")


def test_stages_on_odd_documents(spark, sf):
    odd = odd_documents(spark)
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        for docs in (odd, odd.limit(0)):
            out = stage(spark, docs, sf)
            rows = out.collect()
            assert len(rows) <= docs.count(), name
            if k < len(corpus_pipeline.STAGES) - 1:
                assert out.columns == docs.columns, name
    near = sorted(str(r["doc_id"]) for r in corpus_pipeline.near_duplicate_stage(spark, odd, sf).collect())
    assert near == ["1", "4", "5", "6", "8", "None"]
    assert corpus_pipeline.decontamination_stage(spark, odd, sf).count() == odd.count()
    assert corpus_pipeline.token_stage(spark, odd, sf).count() == odd.count()
    assert {r["doc_id"] for r in corpus_pipeline.language_stage(spark, odd, sf).collect()} & {1, 2, 3} == set()
