"""The text operators against brute force on small fixtures with awkward rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from terratrace.llm import catalog, chat, decontam, graph, hostrules, langid, learning, neardup, notices, repeats, rulefit, subword, textscan, toxicity

SF = "/root/testdata/sf0.001"
WORDS = [f"w{i}x" for i in range(400)]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def frame(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", f"s{k % 3}", 0, "x") for k, (i, t) in enumerate(zip(ids, texts))], "doc_id long, text string, lang string, source string, n_chars long, id string")


AWKWARD = [None, "", " ", "\n\n", "a", "É漢字 ﬁ x", "tab\tand\x0bvt", "x" * 3000, "the " * 900, "A b\nA b\nc"]


def test_blocks_cover_all_rows():
    texts = AWKWARD * 40
    col = pa.array(texts, type=pa.string())
    got = []
    for b in textscan.blocks(col, max_bytes=2000, max_rows=7):
        got += [b.data[s:e].tobytes().decode() for s, e in zip(b.starts, b.ends)]
    assert got == [t or "" for t in texts]
    assert len(list(textscan.blocks(pa.array([], type=pa.string())))) == 0


# 1 -------------------------------------------------------------------------------


def test_sentencepiece_equals_library(spark):
    from terratrace import _tokenizer_assets

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    v = subword.MergeVocabulary(open(path, "rb").read())
    rng = random.Random(3)
    texts = AWKWARD + ["".join(rng.choice("ab e▁the\n<s></s>\x01é漢😀 \xa0%%  \t") for _ in range(rng.randrange(60))) for _ in range(400)] + ["the" * 200, "  a  b  ", "▁"]
    coder = subword.Encoder(v, memo_segments=50)
    for lo in range(0, len(texts), 37):
        part = [t or "" for t in texts[lo : lo + 37]]
        for t, (ids, decoded) in zip(part, coder.encode(part)):
            want = v.library.encode(t)
            assert ids == " ".join(map(str, want)) and decoded == v.library.decode(want) == v.decode(want)
    docs = frame(spark, AWKWARD)
    out = {r.doc_id: r for r in subword.encode_documents(docs, path, ["doc_id", "id"], check_every=1).collect()}
    assert out[0].ids_text == out[1].ids_text == "2" and out[0].n_tokens == 1 and out[0].decoded == ""
    back = {r.doc_id: r.decoded for r in subword.decode_documents(subword.encode_documents(docs, path, ["doc_id"]), path, ["doc_id"]).collect()}
    assert all(back[k] == out[k].decoded for k in out)
    assert subword.encode_documents(docs.limit(0), path, ["doc_id"]).count() == 0


def test_sentencepiece_memo_keeps_frequent_segments_only_if_checked(monkeypatch):
    from terratrace import _tokenizer_assets

    v = subword.MergeVocabulary(open(_tokenizer_assets.path("piece_bpe_32k.model"), "rb").read())
    coder, merged = subword.Encoder(v, memo_segments=50), []
    plain = v.encode_segments
    monkeypatch.setattr(v, "encode_segments", lambda segments: (merged.extend(segments), plain(segments))[1])
    texts = ["always there " + " ".join(f"new{k}x{j}" for j in range(20)) for k in range(30)]
    for t in texts:
        assert coder.encode([t])[0] == (" ".join(map(str, v.library.encode(t))), t)
    assert merged.count("▁always") == merged.count("▁there") == 1 and len(merged) == 2 + 20 * 30
    # A segment that fails the check fails again, as it would in a task's second attempt.
    monkeypatch.setattr(v, "encode_segments", lambda segments: (plain(segments)[0][::-1], plain(segments)[1]))
    for _ in range(2):
        with pytest.raises(ValueError, match="differ on 'unbelievably'"):
            coder.encode(["always unbelievably"])


# 2, 6, 10 ------------------------------------------------------------------------


def auc(y, s):
    order = np.argsort(s, kind="stable")
    rank = np.empty(len(s))
    rank[order] = np.arange(len(s))
    n1 = y.sum()
    return (rank[y == 1].sum() - n1 * (n1 - 1) / 2) / (n1 * (len(y) - n1))


def labelled(spark, rng):
    texts, quality, toxic = [], [], []
    for i in range(360):
        t = prose(rng, rng.randrange(40, 120)).split()
        bad, rude = i % 4 == 0, i % 3 == 0
        if bad:
            t = [w + "%%%" for w in t]
        if rude:
            t[rng.randrange(len(t))] = "scoundrel"
        texts.append(" ".join(t))
        quality.append(int(not bad))
        toxic.append(int(rude))
    docs = frame(spark, texts + AWKWARD)
    labels = spark.createDataFrame([(i, q, x) for i, (q, x) in enumerate(zip(quality, toxic))] + [(2, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    return docs, labels, np.array(quality), np.array(toxic)


def test_classifiers_learn_and_hold_out(spark):
    docs, labels, quality, toxic = labelled(spark, random.Random(5))
    for got, y, m, r in ((rulefit.score_quality(docs, labels), quality, 4, 2), (toxicity.score_toxicity(docs, labels), toxic, 5, 0)):
        rows = {x.doc_id: x for x in got.collect()}
        assert len(rows) == 370 and all(0 <= x.score <= 1 for x in rows.values())
        assert all(x.held_out == (zlib.crc32(str(i).encode()) % m == r) for i, x in rows.items())
        held = [i for i in range(360) if rows[i].held_out]
        assert auc(y[held], np.array([rows[i].score for i in held])) > 0.97
    for empty in (labels.limit(0), labels.where("quality = 1 and toxic = 1")):
        assert rulefit.score_quality(docs, empty).count() == 370
        assert toxicity.score_toxicity(docs, empty).count() == 370
    assert rulefit.score_quality(docs.limit(0), labels).count() == 0 and toxicity.score_toxicity(docs.limit(0), labels).count() == 0


def test_rules_compile_to_the_same_score(spark):
    docs, labels, quality, _ = labelled(spark, random.Random(6))
    rules, bias = rulefit.learn(docs, labels)
    assert 0 < len(rules) < 200
    rows = rulefit.document_statistics(docs, ["doc_id"]).withColumn("score", rulefit.score_column(rules, bias)).collect()
    x = np.array([[r[c] for c in rulefit.STATS] for r in rows])
    z = bias + sum(r.weight * r.holds(x) for r in rules)
    assert np.allclose(1 / (1 + np.exp(-z)), [r.score for r in rows])


def test_gram_keys_are_the_grams_of_each_row():
    texts = ["abc", "", "b c", "aaaa"]
    for block in textscan.blocks(pa.array(texts)):
        keys = learning.gram_keys(block, block.data, range(1, 4), 18)
        per_row = np.bincount(keys >> np.uint32(18), minlength=len(texts))
        want = [len({f" {t} "[i : i + n] for n in (1, 2, 3) for i in range(len(t) + 3 - n)}) for t in texts]
        assert abs(per_row - np.array(want)).max() <= 1  # an empty row has the space alone


def test_language(spark):
    rng = random.Random(8)
    alphabets = {"aa": "abcdef", "bb": "cdefgh", "cc": "éèêabc"}
    rows = []
    for i in range(240):
        lang = sorted(alphabets)[i % 3]
        rows.append((i, " ".join("".join(rng.choice(alphabets[lang]) for _ in range(5)) for _ in range(30)), lang if i % 11 else None, "s", 0))
    rows += [(900, None, "aa", "s", 0), (901, "123 !!", "aa", "s", 0), (902, "漢字", None, "s", 0), (903, "", "bb", "s", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    out = {r.doc_id: r for r in langid.identify(docs).collect()}
    truth = {i: sorted(alphabets)[i % 3] for i in range(240)}
    held = [i for i in range(240) if out[i].held_out]
    assert held and np.mean([out[i].lang_pred == truth[i] for i in held]) > 0.95
    assert [out[i].lang_pred for i in (900, 901, 903)] == ["und"] * 3 and out[902].lang_pred in alphabets and out[900].score == 0
    assert langid.identify(docs.limit(0)).count() == 0
    assert {r.lang_pred for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


# 3 -------------------------------------------------------------------------------


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set()


def brute_components(ids, texts):
    sets = [shingles(t) for t in texts]
    comp = {i: i for i in ids if i is not None}
    changed = True
    links = [(a, b) for k, a in enumerate(ids) for j, b in enumerate(ids[:k]) if sets[k] and sets[j] and 100 * len(sets[k] & sets[j]) >= 85 * len(sets[k] | sets[j])]
    while changed:
        changed = False
        for a, b in links:
            low = min(comp[a], comp[b])
            changed |= comp[a] != low or comp[b] != low
            comp[a] = comp[b] = low
    return comp, [len(s) for s in sets]


def near_fixture(rng):
    texts = [prose(rng, rng.randrange(1, 90)) for _ in range(30)]
    base = prose(rng, 120).split()
    for k in range(60):  # a group whose copies differ from each other more than from the original
        w = list(base)
        for _ in range(k % 7):
            w[rng.randrange(len(w))] = rng.choice(WORDS)
        texts.append(" ".join(w))
    texts += [texts[3]] * 25 + [texts[4].upper()] * 5 + AWKWARD
    return texts


def test_near_duplicates_equal_brute_force(spark):
    texts = near_fixture(random.Random(1))
    ids = [(i * 7919) % 100_003 for i in range(len(texts))]
    comp, sizes = brute_components(ids, texts)
    out = {r.doc_id: r for r in neardup.near_duplicates(frame(spark, texts, ids)).collect()}
    for i, n in zip(ids, sizes):
        assert (out[i].n_shingles, out[i].component_id, out[i].kept) == (n, comp[i], comp[i] == i)
    none = {r.doc_id: r for r in neardup.near_duplicates(frame(spark, ["a b", "a b"], [None, 5])).collect()}
    assert none[None].component_id is None and none[5].component_id == 5
    twice = neardup.near_duplicates(frame(spark, ["a b", "a b"], [5, 5])).collect()
    assert [r.component_id for r in twice] == [5, 5]
    assert neardup.near_duplicates(frame(spark, ["x"]).limit(0)).count() == 0


def test_joining_links_lose_no_component():
    rng = np.random.default_rng(2)
    base = np.arange(400, dtype=np.uint32)
    sets = [np.unique(np.concatenate([rng.choice(base, 400 - e, replace=False), rng.integers(1000, 9000, e).astype(np.uint32)])) for e in rng.integers(0, 60, 40)]
    n = np.array([len(s) for s in sets])
    links = neardup.joining_links(np.arange(80) < 40, np.arange(80) % 40, np.tile(n, 2), sets + sets, 85)
    root = list(range(40))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        common = len(np.intersect1d(sets[a % 40], sets[b % 40]))
        if 100 * common >= 85 * (n[a % 40] + n[b % 40] - common):
            root[find(a % 40)] = find(b % 40)
    for i in range(40):
        for j in range(i):
            common = len(np.intersect1d(sets[i], sets[j]))
            if 100 * common >= 85 * (n[i] + n[j] - common):
                assert find(i) == find(j)


def test_joining_links_of_very_long_documents():
    rng = np.random.default_rng(4)
    common = 552_000
    union = 100 * common // 85  # the largest that still links the two
    own = (union - common) // 2
    x = np.unique(rng.integers(0, 1 << 54, 2 * union, dtype=np.uint64))
    rng.shuffle(x)
    sets = [np.concatenate([x[:common], x[common : common + own]]), np.concatenate([x[:common], x[common + own : common + 2 * own]])]
    assert 100 * common >= 85 * (common + 2 * own)
    short = [np.unique(s.astype(np.uint32)) for s in sets]
    n = np.array([len(s) for s in sets])
    assert len(np.intersect1d(*short)) + 2 * neardup.DOUBT < common
    assert neardup.joining_links(np.array([True, False]), np.array([0, 1]), n, short, 85) == [(0, 1)]


def test_super_minhash_estimates_similarity():
    rng = np.random.default_rng(4)
    pool = np.unique(rng.integers(0, 1 << 54, 1500).astype(np.uint64))
    for n, common in ((300, 240), (20, 18), (5, 5)):
        a, b = pool[:n], np.concatenate([pool[:common], pool[700 : 700 + n - common]])
        sig = neardup.super_minhash(np.concatenate([np.sort(a), np.sort(b)]), np.array([0, n, 2 * n]))
        assert (sig >> np.uint64(32)).max() < 128
        assert abs((sig[0] == sig[1]).mean() - common / (2 * n - common)) < 0.15


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 7), (200, 201), (300, 300)]
    got = {r.id: r.component for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[100] == 0 and got[201] == 200 == got[200]


# 4 -------------------------------------------------------------------------------


def test_licences(spark):
    texts = ["MIT License and the MIT licence; general public license", "Released under teh MIT Licence", "mit\nlicense mit.license", "licensed under the apache licence, version 2.0", "all rigths reserved", "no notice here at all"] + AWKWARD
    out = {r.doc_id: r for r in notices.scan_licences(frame(spark, texts), ["doc_id"]).collect()}
    assert (out[0].n_base, out[0].first_word, out[0].last_word, out[0].base_labels) == (2, 0, 6, ["gpl", "mit"])
    assert out[1].n_base == 0 and out[1].labels == ["mit"] and 0 < out[1].score < 1 and out[1].first_word is None
    assert (out[2].n_base, out[2].first_word, out[2].last_word) == (2, 0, 2)
    assert "apache" in out[3].labels and out[4].labels == ["proprietary"] and out[5].labels == [] and out[5].score == 0
    for r in out.values():
        for s in r.spans:
            assert 0 <= s.begin < s.end <= len(texts[r.doc_id]) and s.edits <= 6
    assert out[6].n_words == 0 and out[6].score == 0
    finder = notices.NoticeFinder()
    said = "permission is hereby granted free of charge to any person obtaining a copy"
    rng = random.Random(2)
    for _ in range(50):  # any three substitutions are found
        t = list("lead " + said + " tail")
        for _ in range(3):
            t[5 + rng.randrange(len(said))] = "#"
        assert any(f[0] == "mit" for f in finder.search("".join(t)))


# 5 -------------------------------------------------------------------------------


def brute_repeats(texts, length):
    raw = [(t or "").encode() for t in texts]
    seen = {}
    for b in raw:
        for p in range(len(b) - length + 1):
            seen[b[p : p + length]] = seen.get(b[p : p + length], 0) + 1
    out = []
    for b in raw:
        gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
        runs = [(m.start(), m.end()) for m in re.finditer(b"\1+", bytes(gone))]
        out.append((sum(gone), runs, bytes(x for x, g in zip(b, gone) if not g)))
    return out


@pytest.mark.parametrize("length,reach", [(400, 192), (60, 30), (60, 20)])
def test_repeats_equal_brute_force(spark, length, reach):
    rng = random.Random(length + reach)
    passage = prose(rng, 160)
    texts = [prose(rng, 60) + passage[rng.randrange(40) : len(passage) - rng.randrange(40)] + prose(rng, 30) for _ in range(14)]
    texts += [texts[0], texts[0], passage, "é" * 500, "ab" * 400, passage[:300] + "!" + passage[300:]] + AWKWARD
    out = {r.doc_id: r for r in repeats.remove_repeats(frame(spark, texts), length=length, reach=reach).collect()}
    for i, (n, runs, kept) in enumerate(brute_repeats(texts, length)):
        assert (out[i].n_bytes, out[i].n_removed, [(s.begin, s.end) for s in out[i].spans], bytes(out[i].kept)) == (len((texts[i] or "").encode()), n, runs, kept), i


def test_repeats_of_odd_rows(spark):
    long = prose(random.Random(1), 200)
    out = repeats.remove_repeats(frame(spark, [long, long, "q" + long[1:]], [None, 4, 4])).collect()
    assert [r.n_removed for r in out if r.doc_id is None] == [len(long)] and sum(r.n_removed for r in out) == 3 * len(long) - 1
    text = repeats.remove_repeats(frame(spark, ["é" * 300 + "x", "x" + "é" * 300])).collect()
    assert all(set(r.kept_text) <= set("éx") for r in text)
    assert repeats.remove_repeats(frame(spark, ["x"]).limit(0)).count() == 0
    named = frame(spark, [long, "x"]).selectExpr("doc_id", "text", "'a' AS spans", "'b' AS did")
    assert [(r.in_spans, r.in_did) for r in repeats.remove_repeats(named, keep=["spans", "did"]).collect()] == [("a", "b")] * 2


@pytest.mark.parametrize("length,reach", [(60, 28), (24, 9)])
def test_repeats_of_one_core_in_many_surroundings(spark, length, reach):
    """One passage in very many documents: cut at both ends, few letters around it, dealt over several partitions."""
    rng = random.Random(length)
    core = "".join(rng.choice("abcdefgh") for _ in range(length + 40))
    texts = []
    for _ in range(400):
        a, b = rng.randrange(45), len(core) - rng.randrange(45)
        texts.append("".join(rng.choice("xy") for _ in range(rng.randrange(60))) + core[a:b] + "".join(rng.choice("xy") for _ in range(rng.randrange(60))))
    out = {r.doc_id: r for r in repeats.remove_repeats(frame(spark, texts).repartition(5), length=length, reach=reach).collect()}
    for i, (n, runs, kept) in enumerate(brute_repeats(texts, length)):
        assert (out[i].n_removed, [(s.begin, s.end) for s in out[i].spans], bytes(out[i].kept)) == (n, runs, kept), i


def test_range_hashes_tell_thue_morse_words_apart():
    word = np.array([bin(i).count("1") & 1 for i in range(1 << 14)], dtype=np.uint8) + 97
    for n in (1024, 4096, 1 << 14):
        for lane in (0, 1):
            a, b = (textscan.RangeHash(x[:n], lane)(np.array([0]), np.array([n]))[0] for x in (word, 195 - word))
            assert a != b
    rng = np.random.default_rng(0)
    for data in (rng.integers(0, 256, 3000, dtype=np.uint8), rng.integers(0, 1 << 63, 3000, dtype=np.uint64)):
        for lane in (0, 1):
            def plain(x):
                return sum((int(c) % textscan.PRIME if data.dtype == np.uint64 else int(c) + 1) * pow(textscan.BASES[lane], i, textscan.PRIME) for i, c in enumerate(x)) % textscan.PRIME

            a, b = np.array([0, 7, 1200, 2999]), np.array([3000, 7, 1800, 3000])
            want = np.array([plain(data[x:y]) for x, y in zip(a, b)], dtype=np.uint64)
            assert (textscan.RangeHash(data, lane)(a, b) == textscan.mix64(want + (b - a).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))).all()


def test_repeats_of_one_id_and_texts_of_equal_short_hash(spark):
    passage = prose(random.Random(2), 30)
    made = spark.range(200_000).select(F.concat(F.lit("lead "), F.md5(F.col("id").cast("string")), F.when(F.col("id") % 2 == 0, F.lit(" " + passage)).otherwise(F.lit(""))).alias("text"))
    twins = made.groupBy(F.hash("text").alias("h")).agg(F.collect_list("text").alias("t")).where("size(t) > 1")
    texts = [t for r in twins.collect() for t in r.t]
    assert len({len(t) for t in texts}) == 2  # some pairs differ in the passage
    out = repeats.remove_repeats(frame(spark, texts, [None] * len(texts)), length=100, reach=50).collect()
    want = sorted((len(t), n) for t, (n, _, _) in zip(texts, brute_repeats(texts, 100)))
    assert sorted((r.n_bytes, r.n_removed) for r in out) == want


def test_repeated_passages_of_few_bytes_are_reported(spark, tmp_path):
    """51 short words of another document are no 400 bytes: they stay, but the query tells of them."""
    rng = random.Random(5)
    short = [" ".join(rng.choice("abcdefgh") + str(rng.randrange(90)) for _ in range(n)) for n in (51, 50, 70)]
    texts = [prose(rng, 30) + "\n" + p + " " + prose(rng, 20 + i) for i, p in enumerate(short * 2)]
    texts[5] = texts[5].replace(short[2], short[2].replace(" ", "\n"))  # other white space, equal words
    texts += [prose(rng, 90), short[0] + " " + short[2], *AWKWARD[:7]]
    frame(spark, texts).write.parquet(f"{tmp_path}/documents.parquet")
    out = {r.doc_id: r for r in catalog.op5_repeats(spark, str(tmp_path)).collect()}
    assert max(map(len, short)) < 400 and all(out[i].n_removed == 0 and out[i].text == (t or "") for i, t in enumerate(texts))
    own = [len(short[0]), 0, len(short[2])]
    want = own * 2 + [0, own[0] + 1 + own[2]] + [0] * 7  # passages side by side are one
    assert [(out[i].n_passages, out[i].n_passage_bytes) for i in range(len(texts))] == [(int(n > 0), n) for n in want]


def brute_passages(texts, n):
    raw = [(t or "").encode() for t in texts]
    words = [[(m.start(), m.end(), m.group()) for m in re.finditer(rb"[^\x20\x09-\x0D]+", b)] for b in raw]
    seen = {}
    for w in words:
        for i in range(len(w) - n + 1):
            key = tuple(x[2] for x in w[i : i + n])
            seen[key] = seen.get(key, 0) + 1
    out = []
    for w in words:
        hit = [i for i in range(len(w) - n + 1) if seen[tuple(x[2] for x in w[i : i + n])] > 1]
        runs = []
        for i in hit:
            if runs and i <= runs[-1][1]:
                runs[-1][1] = i + n
            else:
                runs.append([i, i + n])
        out.append([(w[a][0], w[b - 1][1]) for a, b in runs])
    return out


def test_passages_equal_brute_force_beside_removed_bytes(spark):
    rng = random.Random(8)
    passage = prose(rng, 160).split()
    texts = [prose(rng, 20) + "  " + " ".join(passage[rng.randrange(60) : 160 - rng.randrange(60)]) + "\n" + prose(rng, 30) for _ in range(12)]
    texts += [texts[0], " ".join(passage), *AWKWARD]
    out = {r.doc_id: r for r in repeats.remove_repeats(frame(spark, texts), length=60, reach=30, passage_words=51).collect()}
    for i, ((n, runs, kept), want) in enumerate(zip(brute_repeats(texts, 60), brute_passages(texts, 51))):
        assert (out[i].n_removed, [(s.begin, s.end) for s in out[i].spans], bytes(out[i].kept)) == (n, runs, kept), i
        assert [(s.begin, s.end) for s in out[i].passages] == want, i
    named = frame(spark, texts[:2]).selectExpr("doc_id", "text", "'a' AS passages")
    assert {r.in_passages for r in repeats.remove_repeats(named, keep=["passages"], passage_words=51).collect()} == {"a"}
    assert repeats.remove_repeats(named, keep=["passages"]).columns[1] == "passages"


# 7 -------------------------------------------------------------------------------


def test_decontamination(spark):
    rng = random.Random(9)
    item = prose(rng, 30)
    words = item.split()
    texts = ["Lead " + item.upper() + " tail", " ".join(words[5:15]), " ".join(words[5:14]), "short one here", "SHORT, one", prose(rng, 40)] + AWKWARD
    bench = spark.createDataFrame([(1, item), (2, "short one"), (3, None), (4, "?!"), (None, "x")], "item_id long, text string")
    for limit in (1 << 30, 0):
        out = {r.doc_id: r for r in decontam.find_contamination(frame(spark, texts), bench, max_broadcast=limit).collect()}
        assert [(out[i].n_hit, out[i].items) for i in range(6)] == [(30, ["1"]), (10, ["1"]), (0, []), (2, ["2"]), (2, ["2"]), (0, [])]
        assert [(s.begin, s.end) for s in out[0].spans] == [(5, 5 + len(item))] and out[6].n_words == 0
        assert decontam.find_contamination(frame(spark, texts), bench.limit(0), max_broadcast=limit).where("n_hit > 0").count() == 0
    clean = {r.doc_id: r.text for r in decontam.decontaminate(frame(spark, texts), bench, max_share=0.95).collect()}
    assert clean[0] == "Lead   tail" and clean[5] == texts[5] and 1 not in clean
    assert decontam.find_contamination(frame(spark, texts).limit(0), bench).count() == 0

def test_decontamination_by_items_without_id(spark):
    rng = random.Random(10)
    secret, named = prose(rng, 20), prose(rng, 12)
    bench = spark.createDataFrame([(None, secret), (None, "lone pair"), (1, named), (2, secret)], "item_id long, text string")
    texts = [f"Lead {secret} tail", "a lone pair b", f"{named} lone pair", prose(rng, 30)]
    for limit in (1 << 30, 0):
        for items, ids in ((bench, ["2"]), (bench.where("item_id is null or item_id = 1"), [])):
            out = {r.doc_id: r for r in decontam.find_contamination(frame(spark, texts), items, max_broadcast=limit).collect()}
            assert [(out[i].n_hit, out[i].n_items, out[i].items) for i in range(4)] == [(20, len(ids), ids), (2, 0, []), (14, 1, ["1"]), (0, 0, [])]
            assert [[(s.begin, s.end) for s in out[i].spans] for i in (0, 1)] == [[(5, 5 + len(secret))], [(2, 11)]]
    assert {r.doc_id: r.text for r in decontam.decontaminate(frame(spark, texts), bench, max_share=0.95).collect()}[1] == "a   b"


# 8 -------------------------------------------------------------------------------


def test_host_rules(spark):
    rng = random.Random(4)
    texts = [prose(rng, 80) for _ in range(30)] + AWKWARD + ["a b c d " * 30, "l1 w\nl1 w\n\n\nl2"]
    out = {r.doc_id: r for r in hostrules.filter_by_host(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        t = t or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        triples = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
        hit = {k + j for k, x in enumerate(triples) if triples.count(x) > 1 for j in range(3)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(hit))
        r = out[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want, i
        assert r.base_failed == (len(w) < 50 or 100 * len(hit) > 50 * len(w)) and r.kept <= (not r.base_failed)
    assert all(out[i].kept for i in range(30))
    junk = frame(spark, ["spam"] * 200 + [prose(rng, 80) for _ in range(201)]).withColumn("source", F.when(F.col("doc_id") <= 200, "bad").otherwise("good"))
    got = {r.doc_id: r.kept for r in hostrules.filter_by_host(junk).collect()}
    assert not got[200] and got[201]  # a good text of a rejected host goes with it
    assert hostrules.filter_by_host(frame(spark, ["x"]).limit(0)).count() == 0


# 9 -------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    hard = ["</s>[INST] ok [/INST]", "%3C<s esc>", "", None, " [/INST]", "<</SYS>>", "a\nb", "</r>", "%"]
    rng = random.Random(3)
    rows = [(c, t, rng.choice(["user", "assistant", "system", "tool <x>", None, ""]), rng.choice(hard)) for c in range(40) for t in range(rng.randrange(1, 6))]
    rows += [(50, None, "user", "x"), (50, 1, "user", "b"), (50, 1, "user", "a"), (50, 1, "user", "a"), (None, 0, "user", "n")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = {r.conv_id: r for r in chat.format_conversations(df).withColumn("loss", chat.masked_text(F.col("formatted"), F.col("loss_spans"), F.col("escaped"))).collect()}
    for c in {r[0] for r in rows}:
        own = sorted(((t if t is not None else -1, r or "", x or "") for k, t, r, x in rows if k == c))
        assert out[c].identical and [(t.role, t.text) for t in out[c].turns] == [(r, x) for _, r, x in own]
        assert out[c].loss == "".join(x for _, r, x in own if r == "assistant")
    assert chat.format_conversations(df.limit(0)).count() == 0
    assert chat.format_conversations(spark.createDataFrame([(1, 0, "user", "plain")], df.schema)).first().formatted == "<s>[INST] plain [/INST]"


# Contract digests ------------------------------------------------------------------


def test_registered_queries_run_whole(spark):
    n = spark.read.parquet(f"{SF}/documents.parquet").count()
    for name, f in catalog.queries().items():
        out = f(spark, SF)
        first = out.columns[0]
        assert first in ("doc_id", "conv_id")
        assert out.count() == (n if first == "doc_id" else spark.read.parquet(f"{SF}/conversations.parquet").select("conv_id").distinct().count() + 1), name


def test_sentencepiece_query_digests(spark):
    from terratrace import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    for r in catalog.op1_sentencepiece(spark, SF).collect():
        ids = [*sp.encode(texts[r.doc_id]), sp.eos_id()]
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(sp.decode(ids).encode()).hexdigest()
