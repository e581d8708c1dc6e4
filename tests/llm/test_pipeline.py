"""The pipeline's stages, each judged on its own input."""

import random
import re
from collections import Counter

import corpus_pipeline
import numpy as np
import pytest
from pyspark.sql import functions as F

from terratrace.llm import decontam, neardup, repeats, rulefit

SF = "/root/testdata/sf0.001"


def without_repeated_words(texts, length):
    """Every text without the runs of ``length`` words that start at another place too."""
    raw = {i: (t or "").encode() for i, t in texts.items()}
    words = {i: [(m.start(), m.end()) for m in re.finditer(rb"[^\x20\x09-\x0D]+", t)] for i, t in raw.items()}
    runs = {i: [tuple(raw[i][a:b] for a, b in w[p : p + length]) for p in range(len(w) - length + 1)] for i, w in words.items()}
    seen = Counter(x for r in runs.values() for x in r)
    out = {}
    for i, w in words.items():
        gone = np.zeros(len(w), bool)
        for p, x in enumerate(runs[i]):
            gone[p : p + length] |= seen[x] > 1
        left, at = b"", 0
        for a, b in repeats._runs(gone):
            left, at = left + raw[i][at : w[a][0]], w[b][1]
        out[i] = (left + raw[i][at:]).decode()
    return out


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for k, (name, step) in enumerate(corpus_pipeline.STAGES):
        step(spark, docs, SF).write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        before, after = {r.doc_id: r for r in docs.collect()}, {r.doc_id: r for r in out.collect()}
        assert set(after) <= set(before) and len(after) == out.count()
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
        if name == "quality":
            scored = {r.doc_id: r.predicted for r in rulefit.score_quality(docs, spark.read.parquet(f"{SF}/labels.parquet")).collect()}
            assert set(after) == {i for i, p in scored.items() if p}
        elif name == "near_duplicates":
            assert set(after) == {r.doc_id for r in neardup.near_duplicates(docs, percent=corpus_pipeline.NEAR_PERCENT).where("kept").collect()}
            assert all(after[i] == before[i] for i in after)
        elif name == "repeated_passages":
            want = without_repeated_words({i: r.text for i, r in before.items()}, corpus_pipeline.PASSAGE_WORDS)
            assert {i: r.text for i, r in after.items()} == want
        elif name == "decontamination":
            assert decontam.find_contamination(out, spark.read.parquet(f"{SF}/benchmark.parquet")).where("n_hit > 0").count() <= 1
        else:
            assert set(after) == set(before) and all(after[i].text == before[i].text for i in after)
        docs = out
    assert corpus_pipeline.run(spark, SF).select(F.count("*")).first()[0] == docs.count()


def test_empty_and_odd_documents(spark):
    schema = spark.read.parquet(f"{SF}/documents.parquet").schema
    docs = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "s", 0), (3, "x", None, "s", 1), (None, "y z", "en", None, 3), (3, "x", None, "s", 1)], schema)
    for frame in (docs, docs.limit(0)):
        for name, step in corpus_pipeline.STAGES:
            got = step(spark, frame, SF).count()
            assert got <= frame.count(), name


def test_passages_of_51_words_go_however_short(spark):
    rng = random.Random(5)
    short, fifty = (" ".join(rng.choice("abcdefgh") for _ in range(n)) for n in (51, 50))
    wide = " ".join(f"{rng.randrange(10**9):09d}" for _ in range(50))
    halves = [" ".join(f"{c}{rng.randrange(10**6)}" for _ in range(30)) for c in "pq"]

    def own(i, n=60):
        return " ".join(f"u{i}v{rng.randrange(10**6)}" for _ in range(n))

    ends = [(own(i), own(i)) for i in range(3)]
    texts = [f"{a} {short} {b}" for a, b in ends] + [f"{own(i)} {fifty} {own(i)} {wide} {own(i)}" for i in (3, 4)]
    # Two repeats of 30 words each, side by side in one document only, are no passage of more than 50 words.
    texts += [f"{own(5)} {halves[0]} {halves[1]} {own(5)}", f"{own(6)} {halves[0]} {own(6)}", f"{own(7)} {halves[1]} {own(7)}"]
    texts += ["The " + short.replace(" ", "\n") + "\t.", "", None]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], spark.read.parquet(f"{SF}/documents.parquet").schema)
    got = {r.doc_id: r.text for r in corpus_pipeline.repeated_passages(spark, docs, SF).collect()}
    assert [got[i] for i in range(3)] == [f"{a}  {b}" for a, b in ends]
    assert [got[i] for i in range(3, 8)] == texts[3:8] and got[8] == "The \t." and got[9] == ""


@pytest.mark.parametrize("length,reach", [(51, 25), (9, 4)])
def test_repeated_words_equal_brute_force(spark, length, reach):
    rng = random.Random(length)
    words = [rng.choice("ab cd éf g".split()) + str(rng.randrange(30)) for _ in range(160)]
    texts = []
    for i in range(14):
        lo, hi = rng.randrange(60), 160 - rng.randrange(60)
        texts.append(" ".join([f"x{i}y{k}" for k in range(20)] + words[lo:hi] + [f"z{i}y{k}" for k in range(9)]))
    texts += [texts[0], "the " * 200, " \n" + "\n ".join(words[:70]), "é" * 500, "", None]
    rows = [[(m.start(), m.end()) for m in re.finditer(rb"[^\x20\x09-\x0D]+", (t or "").encode())] for t in texts]
    raw = [(t or "").encode() for t in texts]
    seen = Counter(tuple(raw[d][a:b] for a, b in r[p : p + length]) for d, r in enumerate(rows) for p in range(len(r) - length + 1))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    out = {r.doc_id: r for r in repeats.remove_repeats(docs, length=length, reach=reach, words=True).collect()}
    for d, r in enumerate(rows):
        gone = np.zeros(len(r) + 1, bool)
        for p in range(len(r) - length + 1):
            if seen[tuple(raw[d][a:b] for a, b in r[p : p + length])] > 1:
                gone[p : p + length] = True
        want = [(r[a][0], r[b][1]) for a, b in repeats._runs(gone[:-1])]
        assert [(s.begin, s.end) for s in out[d].spans] == want and out[d].n_removed == sum(b - a for a, b in want), d


def test_near_copies_from_80_percent_on_go(spark):
    rng = random.Random(8)
    texts = []
    for changed in (20, 25):  # of 204 words, at the end: similarity 180/220 = 0.818 and 175/225 = 0.778
        words = [f"w{rng.randrange(10**9)}" for _ in range(204)]
        texts += [" ".join(words), " ".join(words[:-changed] + [f"v{rng.randrange(10**9)}" for _ in range(changed)])]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(texts)], spark.read.parquet(f"{SF}/documents.parquet").schema)
    assert {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, SF).collect()} == {0, 2, 3}
