"""Statistics, grams, kernels, notices and verdicts against plain versions; repeated and clashing inputs."""

import math
import random
import re

import duckdb
import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from terratrace.llm import catalog, decontam, hostrules, langid, learning, neardup, notices, rulefit, subword, textscan, toxicity

from .test_operators import AWKWARD, frame, prose

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain_statistics(text):
    t = text or ""
    words = WORD.findall(t)
    chars = max(sum(map(len, words)), 1)
    n = max(len(words), 1)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    triples = [tuple(words[k : k + 3]) for k in range(len(words) - 2)]
    sizes = [len(w.encode()) for w in words]
    return {
        "log_words": math.log1p(len(words)),
        "word_len": chars / n,
        "upper": sum("A" <= c <= "Z" for c in t) / chars,
        "digit": sum("0" <= c <= "9" for c in t) / chars,
        "symbol": sum(c in "#*$%&|<>" for c in t) / chars,
        "bang": t.count("!") / chars,
        "bar": t.count("|") / n,
        "punct": sum(c.isascii() and c.isprintable() and not c.isalnum() and c != " " for c in t) / chars,
        "wide": sum(ord(c) >= 0x80 for c in t) / chars,
        "stops": sum(c in ".!?" for c in t) / n,
        "line_words": len(words) / max(len(lines), 1),
        "dup_lines": sum(lines.count(x) > 1 for x in lines) / max(len(lines), 1),
        "distinct_words": len(set(words)) / n,
        "top_word": max((words.count(w) for w in set(words)), default=0) / n,
        "repeat_triples": sum(triples.count(x) > 1 for x in triples) / n,
        "short_words": sum(s <= 2 for s in sizes) / n,
        "long_words": sum(s > 12 for s in sizes) / n,
        "ends_symbol": sum(w[-1] in "#*$%&|<>!" for w in words) / n,
        "lower": sum("a" <= c <= "z" for c in t) / chars,
    }


def test_statistics_equal_plain_ones(spark):
    rng = random.Random(0)
    texts = AWKWARD + ["A B! c|d\nx y z x y z\nA B! c|d\n\n#tag 3.5 £9 ééééééé?", *(" ".join(rng.choice(["ab", "C!", "dé$", "x\ny", "Long-enough-word", "7"]) for _ in range(rng.randrange(60))) for _ in range(20))]
    out = {r.doc_id: r for r in rulefit.document_statistics(frame(spark, texts), ["doc_id"]).collect()}
    for i, t in enumerate(texts):
        for k, v in plain_statistics(t).items():
            assert abs(out[i][k] - v) < 1e-9, (i, k)


def plain_grams(text):
    raw = b" " + textscan.LOWER[np.frombuffer((text or "").encode(), dtype=np.uint8)].tobytes() + b" "
    return {raw[k : k + n] for n in (1, 2, 3) for k in range(len(raw) - n + 1)}


def test_string_kernel_and_scores_equal_plain_ones():
    rng = random.Random(1)
    texts = [("der die das und " if i % 2 else "the and of a ") + "".join(rng.choice("abcdeé ") for _ in range(rng.randrange(80))) for i in range(60)] + [t for t in AWKWARD if t]
    for t, g in zip(texts, langid.grams_of(texts)):
        assert {int(x & 0xFFFFFF).to_bytes(int(x) >> 24, "big") for x in g} == plain_grams(t)
    langs = ["de" if i % 2 else "en" for i in range(len(texts))]
    known, weights, bias, names = langid.fit(texts, langs, landmarks=9)
    marks = [i for k in names for i in [j for j, x in enumerate(langs) if x == k][:9]]

    def kernel(a, b):
        a, b = plain_grams(a), plain_grams(b)
        return len(a & b) / math.sqrt(len(a) * len(b))

    # The same regression from kernels alone: margins are linear in the kernels with the landmarks.
    k_nm = np.array([[kernel(t, texts[m]) for m in marks] for t in texts])
    values, vectors = np.linalg.eigh(np.array([[kernel(texts[a], texts[b]) for b in marks] for a in marks]))
    solid = values > 1e-6 * values.max()
    phi = k_nm @ (vectors[:, solid] / np.sqrt(values[solid]))
    y = np.array([names.index(x) for x in langs])
    share = np.array([0.5 / (y == k).sum() for k in y])
    target = np.where(y[:, None] == np.arange(2), 1.0, -1.0)
    mean, base = share @ phi, share @ target
    gram = (phi - mean).T @ ((phi - mean) * share[:, None])
    coef = np.linalg.solve(gram + langid.RIDGE * np.trace(gram) / len(gram) * np.eye(len(gram)), ((phi - mean) * share[:, None]).T @ (target - base))
    want = (phi - mean) @ coef + base
    got = np.concatenate([langid.margins(b, known, weights, bias) for b in textscan.blocks(pa.array(texts))])
    assert np.abs(got - want).max() < 1e-2 * max(1, np.abs(want).max())


def test_toxicity_counts_and_ratios_equal_plain_ones():
    rng = random.Random(2)
    texts = ["".join(rng.choice("abc d") for _ in range(40)) + (" vile" if i % 3 == 0 else "") for i in range(45)]
    y = np.array([int(i % 3 == 0) for i in range(45)])
    bits, sizes = 18, range(3, 7)
    pos, neg = toxicity.gram_counts(texts, y, bits, sizes)
    seen = {}
    for i, t in enumerate(texts):
        for block in textscan.blocks(pa.array([t])):
            for k in learning.gram_keys(block, textscan.LOWER[block.data], sizes, bits):
                seen.setdefault(int(k), set()).add(i)
    for k, rows in seen.items():
        a, b = sum(y[i] for i in rows), sum(1 - y[i] for i in rows)
        assert (pos[k], neg[k]) == (a, b)
        assert abs(toxicity.log_ratios(pos[k], neg[k], 15, 30) - math.log((a + 1) / 17 / ((b + 1) / 32))) < 1e-12
    weights, bias = toxicity.fit(texts, y)
    # A score is the sum of the weights of the distinct grams a text holds.
    for t in texts[:5]:
        (block,) = textscan.blocks(pa.array([t]))
        keys = learning.gram_keys(block, textscan.LOWER[block.data], sizes, bits)
        z = sum(float(weights[k]) for k in keys) + bias
        assert abs(toxicity.score_block(block, weights, bias, bits, sizes)[0] - 1 / (1 + math.exp(-z))) < 1e-6
    assert all((toxicity.score_block(b, weights, bias, bits, sizes) >= 0.5).tolist() == y.astype(bool).tolist() for b in textscan.blocks(pa.array(texts)))


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (x != y)))
        row = new
    return row[-1]


def close_stretches(text, said, k):
    """All (begin, end) whose stretch is within k edits, by dynamic programming from each begin."""
    for b in range(len(text)):
        row = list(range(len(said) + 1))
        for e in range(b, min(len(text), b + len(said) + k)):
            new = [row[0] + 1]
            for j, c in enumerate(said):
                new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (text[e] != c)))
            row = new
            if row[-1] <= k:
                yield b, e + 1


def test_notices_lose_no_place():
    rng = random.Random(4)
    listed = [("a", "all rights reserved", 2), ("b", "mit license text", 1)]
    for k in range(2):
        finder = notices.NoticeFinder([listed[k]])
        label, said, edits = listed[k]
        for _ in range(40):
            parts = []
            for _ in range(rng.randrange(1, 5)):
                s = list(said)
                for _ in range(rng.randrange(4)):
                    p, how = rng.randrange(len(s)), rng.randrange(3)
                    s[p : p + (how != 2)] = [] if how == 1 else [rng.choice("xyz e")]
                parts.append("".join(s))
            text = rng.choice([" ", "", " q "]).join(parts)
            got = finder.search(text)
            assert all(edit_distance(text[b:e], said) <= n <= edits for _, b, e, n in got)
            for b, e in close_stretches(text, said, edits):
                assert any(x < e and b < y for _, x, y, _ in got), (text, b, e, got)


def test_notices_by_place_label_and_spacing(spark):
    texts = [
        "released undxr the mit license released under the mit license",
        "Licensed under CC BY-SA 4.0",
        "é\n # Permission is hereby\n #   granted free of charge\n # to any person\tobtaining a copy",
        "// all rights\n// reserved\n\n - x",
        "*",
        "",
        None,
    ]
    df = frame(spark, texts).selectExpr("doc_id", "text", "'k' AS spans", "1 AS Labels")
    out = {r.doc_id: r for r in notices.scan_licences(df, ["doc_id", "spans", "Labels"]).collect()}
    assert [(s.label, s.begin, s.end, s.edits) for s in out[0].spans] == [("mit", 0, 30, 1), ("mit", 31, 61, 0)]
    assert out[1].labels == ["cc-by-sa"] and out[2].labels == ["mit"] and out[3].labels == ["proprietary"]
    assert [(s.begin, s.end) for s in out[2].spans] == [(5, len(texts[2]))] and out[2].spans[0].edits == 0
    assert [(s.begin, s.end) for s in out[3].spans] == [(3, texts[3].index("reserved") + 8)]
    assert all(out[i].labels == [] and out[i].score == 0 for i in (4, 5, 6)) and out[0].in_spans == "k" and out[0].in_Labels == 1
    assert notices.scan_licences(df.limit(0), ["doc_id"]).count() == 0


def test_base_phrases_equal_plain_search(spark):
    rng = random.Random(6)
    texts = [" ".join(rng.choice(["MIT", "mit", "license", "License,", "apache", "general", "public", "é"]) for _ in range(40)) for _ in range(30)] + AWKWARD
    for r in notices.scan_licences(frame(spark, texts), ["doc_id"]).collect():
        t = texts[r.doc_id] or ""
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t))
        at = [(k, label) for said, label in notices.BASE.items() for k in range(len(words)) if words[k : k + len(said.split())] == said.split()]
        assert (r.n_words, r.n_base, r.base_labels) == (len(words), len(at), sorted({label for _, label in at}))
        assert (r.first_word, r.last_word) == ((min(k for k, _ in at), max(k for k, _ in at)) if at else (None, None))


def test_sets_of_rows_that_share_an_id(spark):
    rng = random.Random(7)
    a, b, c = (" ".join(f"{x}{rng.randrange(10**6)}" for _ in range(200)) for x in "abc")
    df = spark.createDataFrame([(5, a), (5, b), (7, b + " tail"), (3, a + " z"), (9, a), (9, c), (12, c + " q"), (20, None), (None, a)], "doc_id long, text string")
    for k in (1, 4):
        out = neardup.near_duplicates(df.repartition(k)).collect()
        assert {(r.doc_id, r.component_id) for r in out} == {(i, 3) for i in (3, 5, 7, 9, 12)} | {(20, 20), (None, None)} and len(out) == 9
    word = "".join("ab"[bin(i).count("1") & 1] for i in range(1024))
    other = word.translate(str.maketrans("ab", "ba"))
    apart = spark.createDataFrame([(1, f"{word} " * 3), (2, f"{other} " * 3)], df.schema)
    assert neardup.near_duplicates(apart).where("kept").count() == 2


def test_templated_leftovers_of_many_sizes(spark):
    """Mutually unlinked documents of one template share buckets; links across size classes are still found."""
    rng = random.Random(8)
    template = [f"t{k}" for k in range(300)]
    texts = []
    for i in range(120):
        texts.append(" ".join(template[: rng.randrange(150, 300)] + [f"u{i}v{rng.randrange(10**6)}" for _ in range(rng.randrange(40, 90))]))
    for i in range(0, 120, 10):
        w = texts[i].split()
        texts.append(" ".join(w[: -len(w) // 14]))
    sets = [{tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for t in texts]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, x in enumerate(sets):
        for j in range(i):
            if 100 * len(x & sets[j]) >= 85 * len(x | sets[j]):
                p, q = sorted((find(i), find(j)))
                root[q] = p
    got = {r.doc_id: r.component_id for r in neardup.near_duplicates(frame(spark, texts)).collect()}
    assert got == {i: find(i) for i in range(len(texts))}


def test_decontamination_both_ways_alike(spark):
    rng = random.Random(9)
    said = [prose(rng, 30) for _ in range(4)]
    items = [("i1", said[0]), ("i1", said[1]), (None, said[2]), ("i3", "Two words"), ("i4", None), ("i5", "..."), ("i3", "two WORDS"), ("i6", said[3])]
    bench = spark.createDataFrame(items, "item_id string, text string")
    texts = [prose(rng, 20) + " " + x + " " + prose(rng, 9) for x in said] + ["x two, words y", said[0][:60], said[0], said[0]] + AWKWARD
    docs = frame(spark, texts).withColumns({"n_hit": F.lit("mine"), "Spans": F.lit(2)})
    a, b = ({r.doc_id: r for r in decontam.find_contamination(docs, bench, keep=["n_hit", "Spans"], max_broadcast=m).collect()} for m in (1 << 20, 0))
    assert a == b and a[0].items == ["i1"] and a[0].n_items == 1 and a[2].n_hit == 30 and a[2].items == [] and a[4].items == ["i3"]
    assert a[0].in_n_hit == "mine" and a[0].in_Spans == 2
    for m in (1 << 20, 0):
        assert decontam.find_contamination(docs, bench.limit(0), max_broadcast=m - 1 if m == 0 else m).where("n_hit > 0").count() == 0


def test_rejected_hosts_equal_sql(spark):
    rng = random.Random(10)
    rows = []
    for i in range(900):
        host = ["bad", "loud", "good", None, "small"][min(i // 200, 4)] if i < 890 else "tiny"
        text = prose(rng, 70)
        if host == "bad" and i % 5 or host == "tiny":
            text = "spam"
        elif host == "loud" and i % 10:
            text += " #$%&" * 60
        rows.append((i, text, host))
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = hostrules.filter_by_host(df).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept").toPandas().sort_values("doc_id")
    con = duckdb.connect()
    con.register("documents", df.toPandas())
    want = con.execute(catalog.OP8_SQL).df().sort_values("doc_id")
    assert (got.to_numpy() == want[list(got.columns)].to_numpy()).all()
    rejected = {r.source for r in df.join(spark.createDataFrame(got[~got.base_failed & ~got.kept][["doc_id"]]), "doc_id").select("source").distinct().collect()}
    assert rejected == {"bad", "loud"}


def test_kept_columns_that_clash(spark):
    from terratrace import _tokenizer_assets

    df = frame(spark, ["a b", None]).selectExpr("doc_id", "text", "'m' AS n_tokens", "'d' AS decoded")
    out = subword.encode_documents(df, _tokenizer_assets.path("piece_bpe_32k.model"), ["doc_id", "n_tokens", "decoded"]).collect()
    assert [(r.in_n_tokens, r.in_decoded) for r in out] == [("m", "d")] * 2 and sorted(r.decoded for r in out) == ["", "a b"]
    assert textscan.kept_columns(["a", "x", "in_x"], ["X"])[1] == ["a", "in_x", "in_in_x"]


def test_repeated_rows_and_other_columns_do_not_matter(spark):
    rng = random.Random(11)
    rows = [(i, prose(rng, 60) if i % 2 else "!!! $$$ " * 30, "en" if i % 3 else "de", "s", 0) for i in range(60)]
    docs = spark.createDataFrame(rows + rows[:20], "doc_id long, text string, lang string, score string, held_out long")
    labels = spark.createDataFrame([(i, i % 2, 1 - i % 2) for i in range(60)], "doc_id long, quality int, toxic int")
    for out in (rulefit.score_quality(docs, labels), toxicity.score_toxicity(docs, labels), langid.identify(docs)):
        assert out.count() == 80 and out.groupBy("doc_id").agg(F.countDistinct("score").alias("k")).where("k > 1").count() == 0
    assert rulefit.score_quality(docs, labels, keep=["score"]).columns == ["doc_id", "in_score", "held_out", "score", "predicted"]


def test_labelled_sample_takes_the_ids_of_smallest_hash(spark):
    from pyspark.sql import functions as F

    rows = [(i, "a" if i % 50 else "b") for i in range(3000)] + [(7, "b"), (None, "a"), (8, None), (3001, "c"), (3001, "c")]
    table = spark.createDataFrame(rows, "doc_id bigint, kind string")
    hashes = {r[0]: (r[1], r[2]) for r in table.where("doc_id is not null").select("doc_id", F.xxhash64("doc_id"), learning.held_out(F.col("doc_id"), 4, 2)).collect()}
    label = {}
    for i, kind in rows:
        if i is not None and kind is not None and not hashes[i][1]:
            label[i] = min(kind, label.get(i, kind))
    for bound in (1, 40, 100_000):
        expected = {(i, k) for kind in "abc" for i, k in sorted(((i, k) for i, k in label.items() if k == kind), key=lambda r: (hashes[r[0]][0], r[0]))[:bound]}
        got = [tuple(r) for r in learning.labelled_sample(table, "kind", 4, 2, bound).collect()]
        assert len(got) == len(expected) and set(got) == expected
    assert learning.labelled_sample(table.limit(0), "kind", 4, 2, 5).count() == 0


def test_the_toxicity_fit_holds_products_of_one_part(monkeypatch):
    import tracemalloc

    rng = np.random.default_rng(3)
    n, m, each = 400, 900, 50_000
    parts = [(np.sort(rng.integers(0, n, each)).astype(np.int32), rng.integers(0, m, each).astype(np.int32)) for _ in range(40)]
    y, scale, weight = (np.arange(n) % 2).astype(float), rng.normal(size=m), np.full(n, 1 / n)
    tracemalloc.start()
    w, b = toxicity.scaled_logistic(parts, scale, y, weight, 1e-3, 5)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40 * each * 8 / 4  # products of all pairs are 16 MB
    w1, b1 = toxicity.scaled_logistic([tuple(np.concatenate(x) for x in zip(*parts))], scale, y, weight, 1e-3, 5)
    assert np.allclose(w, w1, rtol=1e-9, atol=1e-12) and abs(b - b1) < 1e-12
    texts, labels = [f"{'bad' if i % 2 else 'good'} text {i} {i * 7}" for i in range(60)], np.arange(60) % 2
    whole = toxicity.fit(texts, labels)
    monkeypatch.setattr(toxicity, "FIT_PAIRS", 10)
    monkeypatch.setattr(toxicity, "FIT_BLOCK_BYTES", 50)
    assert all(np.allclose(a, b, atol=1e-6) for a, b in zip(whole, toxicity.fit(texts, labels)))
