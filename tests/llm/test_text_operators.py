"""Operators on single texts, against brute force."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import tiktoken
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

import corpus_pipeline
from nnfactor.llm import bpe, language, licenses, quality
from nnfactor.llm.text_arrays import SPACE, text_buffer, word_hashes, word_spans


def low(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


@given(st.lists(st.one_of(st.none(), st.text(alphabet="ab \t\nÉ日\x0b", max_size=30)), max_size=6))
@settings(max_examples=80, deadline=None)
def test_word_spans(texts):
    buf, offsets = text_buffer(pa.array(texts, pa.string()))
    starts, ends, before = word_spans(buf, offsets, SPACE)
    data = buf.tobytes()
    words = [data[a:b].decode() for a, b in zip(starts, ends, strict=True)]
    want = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    assert [words[a:b] for a, b in zip(before[:-1], before[1:], strict=True)] == want
    hashes = word_hashes(buf, starts, ends)
    assert len(set(hashes.tolist())) == len(set(words))


def counts(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    times = Counter(windows)
    twice = {j for i, w in enumerate(windows) if times[w] > 1 for j in range(i, i + 8)}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(twice)


def test_quality_counts(texts, odd):
    sample = [*odd[:8], *odd[9:], *list(texts.values())[:60], "a b c d e f g h " * 3, "x\nx\n x\n\ny"]
    got = quality.measure_arrays(pa.array(sample, pa.string()))
    for i, text in enumerate(sample):
        assert tuple(int(got[c][i]) for c in quality.COUNTS) == counts(text), text


def test_binomial_tail_and_cutoff():
    assert quality.binomial_tail(0, 10, 0.1) == pytest.approx(0.9**10)
    assert quality.binomial_tail(10, 10, 0.1) == 1
    good, bad = np.zeros(201, int), np.zeros(201, int)
    good[0], bad[150] = 1000, 50
    assert quality.cutoff(good, bad, 0.005, 20) == (150, 50)
    good[150] = 30  # too many good ones at that score
    assert quality.cutoff(good, bad, 0.005, 20) is None
    assert quality.certified([0, 0, 9], 400, 0.02, 0.01) == 2
    assert quality.certified([0], 100, 0.02, 0.01) == 0  # too few labels


def test_false_rejections_are_limited():
    """Over many draws, the chance that rules whose joint rate is above the limit are used stays within the error."""
    rng, broken = np.random.default_rng(5), 0
    rate = np.array([0.004, 0.01, 0.018, 0.022, 0.03])  # true joint false-rejection rate of the first 1, 2, .. rules
    for _ in range(2000):
        first = np.searchsorted(rate, rng.random(800))
        joint = np.cumsum(np.bincount(first, minlength=6)[:5]).tolist()
        used = quality.certified(joint, 800, 0.02, 0.05)
        broken += used > 0 and rate[used - 1] > 0.02
    assert broken <= 2000 * 0.05


def test_quality_verdicts_equal_brute_force(spark, make_docs):
    """Rules, their order and the holdout's verdict against plain code, for two strata; copies of a text count once."""
    rng, texts, labels = random.Random(8), [], []
    for i in range(1600):
        w = [f"t{i}x{j}" for j in range(40)]
        bad = i % 4 == 0
        for _ in range(rng.randrange(4, 30) if bad else rng.randrange(0, 3)):
            w[rng.randrange(40)] = rng.choice(["##", "LOUD", "Mixed", "%"]) if bad or rng.random() < 0.05 else "ok"
        texts.append(" ".join(w))
        labels.append((i, int(not bad), 0))
    texts += [texts[4]] * 50
    labels += [(1600 + i, 1, 0) for i in range(50)]
    langs = ["en" if i % 3 else None for i in range(1600)] + [None if 4 % 3 == 0 else "en"] * 50
    docs = make_docs(texts, langs=langs)
    got = {(r.stratum, r.rule): r.cutoff for r in quality.thresholds(quality.measure(docs), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")).collect()}
    score, want = quality.measure_arrays(pa.array(texts, pa.string())), {}
    held = {i: x % 2 == 0 for i, x in enumerate(r.h for r in spark.createDataFrame(list(enumerate(texts)), "i long, t string").selectExpr("i", "xxhash64(t) h").orderBy("i").collect())}
    chosen = {}
    for lang in ("en", None):
        rows = [i for i in range(1600) if langs[i] == lang]
        for rule in quality.RULES:
            best = None
            good = [score[f"s_{rule}"][i] for i in rows if not held[i] and labels[i][1]]
            bad = [score[f"s_{rule}"][i] for i in rows if not held[i] and not labels[i][1]]
            gain = 0
            for at in range(200, 0, -1):
                x, y = (sum(min(200, int(v * 200)) >= at for v in side) for side in (good, bad))
                if x > 0.005 * len(good):
                    break
                value = y - 20 * x
                if value > gain and value >= gain + (0 if best is None else (best - at) / 20):
                    best, gain = at, value
            if gain >= 3:
                chosen.setdefault(lang, []).append((gain, rule, best / 200))
    for lang, found in chosen.items():
        found.sort(key=lambda r: -r[0])
        good = [i for i in range(1600) if langs[i] == lang and held[i] and labels[i][1]]
        for n, (_, rule, at) in enumerate(found):
            x = sum(any(score[f"s_{r}"][i] >= c for _, r, c in found[: n + 1]) for i in good)
            if quality.binomial_tail(x, len(good), 0.02) > 0.1 / len(chosen):
                break
            want[lang, rule] = at
    assert got == want and len(want) >= 2


def test_quality_judges(spark, make_docs, odd):
    clean = [f"w{i} " + " ".join(f"t{i}x{j}" for j in range(40)) for i in range(600)]  # some 300 of them in the holdout
    junk = [" ".join(f"J{i}%%% q{j}$$$" for j in range(30)) for i in range(60)]
    docs = make_docs([*clean, *junk, *odd, "%%% " * 2 + "$$$ a%% b" * 30], langs=["en"] * 660 + [None] * (len(odd) + 1))
    labels = spark.createDataFrame([(i, int(i < 600), 0) for i in range(660)] + [(None, 1, 0), (0, 1, 1)], "doc_id bigint, quality int, toxic int")
    got = {r.doc_id: r for r in quality.judge(docs, labels).collect()}
    assert len(got) == docs.count() and all(got[i].kept for i in range(600)) and not any(got[i].kept for i in range(600, 660))
    assert got[600].failed_rules and got[660].base_failed and not got[660].kept
    kept = {r.doc_id for r in quality.keep(docs, labels).collect()}
    assert kept == {i for i, r in got.items() if r.kept}
    none = quality.judge(docs, labels.limit(0))
    assert none.where("not base_failed and not kept").count() == 0
    assert quality.judge(docs.limit(0), labels).count() == 0


def test_licenses(make_docs, texts, odd):
    text = "x y Released under the MIT License. All rights reserved, GNU General Public License; cc BY and cc-by."
    docs = make_docs([*odd, text, "this program is free software: you can redistribute it and/or modify", "the mit license released under"])
    got = {r.doc_id: r for r in licenses.scan_licenses(docs).collect()}
    n = len(odd)
    for i, t in enumerate([*odd, text]):
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
        places = sorted(j for p in licenses.BASE for j in range(len(words)) if words[j : j + len(p.split())] == p.split())
        assert (got[i].n_words, got[i].n_base, got[i].first_word, got[i].last_word) == (len(words), len(places), min(places, default=None), max(places, default=None))
        assert 0 <= got[i].score <= 1
    assert got[n].base_labels == "cc-by,gpl,reserved" and got[n].labels == "cc-by,gpl,mit,reserved"
    assert {s.label: (s.first, s.last) for s in got[n].spans}["mit"] == (2, 6)
    assert got[n + 1].labels == "" and got[n + 2].labels == ""
    assert licenses.scan_licenses(docs.limit(0)).count() == 0


@given(st.lists(st.lists(st.integers(0, 3), min_size=1, max_size=8), min_size=1, max_size=4), st.lists(st.integers(0, 4), max_size=14))
@settings(max_examples=150, deadline=None)
def test_matching_statistics(sequences, stream):
    automaton = licenses.SuffixAutomaton(sequences)
    for i, (state, n) in enumerate(automaton.statistics(stream)):
        inside = lambda part: [k for k, s in enumerate(sequences) if any(s[a : a + len(part)] == part for a in range(len(s)))]
        assert inside(stream[i + 1 - n : i + 1]) and (n == i + 1 or not inside(stream[i - n : i + 1]))
        if n:
            part = stream[i + 1 - n : i + 1]
            assert set(automaton.where[state]) == set(inside(part))
            assert all(sequences[k][end - n + 1 : end + 1] == part for k, ends in automaton.where[state].items() for end in ends)
            assert all(end in automaton.where[state][k] for k, s in enumerate(sequences) for end in range(n - 1, len(s)) if s[end - n + 1 : end + 1] == part)


def test_chains_cross_small_gaps():
    scanner = licenses.Scanner({"l": ["a b c d e f g h i j"]}, 3, 0.8, 8)
    text = pa.array(["a b c d zz zz e f g h i j", "a b c d", "e f g h i j a b c d"])
    spans = scanner.scan(text)[-1].to_pylist()
    assert [(s["first"], s["last"]) for s in spans[0]] == [(0, 11)] and spans[1] == [] and spans[2] == []


def test_repeated_phrases_and_altered_words():
    """A phrase that a template has twice does not hide the rest of the file."""
    words = "use of the software and sale of the software by users of the software is fine"
    scanner = licenses.Scanner({"l": [words]}, 3, 0.8, 8)
    changed = words.replace("sale", "xx").replace("fine", "bad")
    [spans] = scanner.scan(pa.array([changed]))[-1].to_pylist()
    assert [s["label"] for s in spans] == ["l"] and spans[0]["cover"] >= 0.8
    full = licenses.Scanner(licenses.TEMPLATES, licenses.MIN_MATCH, licenses.MIN_COVER, licenses.MAX_GAP)
    for label, texts in licenses.TEMPLATES.items():
        for text in texts:
            w = text.split()
            for i in range(7, len(w), 15):
                w[i] = "qqq"
            if len(w) < 12:
                continue
            assert label in full.scan(pa.array([" ".join(w)]))[5].to_pylist()[0].split(",")


@given(st.lists(st.integers(0, 2), min_size=4, max_size=8), st.lists(st.integers(0, 3), max_size=12), st.integers(0, 3))
@settings(max_examples=120, deadline=None)
def test_chains_equal_all_chains(template, stream, gap):
    """The best chain that ends with a match is that of trying every chain."""
    name = lambda x: "abcz"[x]
    scanner = licenses.Scanner({"l": [" ".join(map(name, template))]}, 3, 0.8, gap)
    numbers = scanner.numbers(np.array([licenses.hash_of(name(x).encode()) for x in stream], np.uint64))
    found = scanner.matches(numbers).get(0, [])

    def best(i):
        start, at, n = found[i]
        out = [(n, -start)]
        for j, (s, a, m) in enumerate(found):
            if s < start and a < at and s + m < start + n and a + m < at + n and start - s - m <= gap and at - a - m <= gap:
                both = max(0, s + m - start, a + m - at)
                if both < n:
                    c = best(j)
                    out.append((c[0] + n - both, c[1]))
        return max(out)

    assert [(c, -s) for c, s, _ in scanner.chains(found)] == [best(i) for i in range(len(found))]
    places = {(i, j, n) for i in range(len(stream)) for j in range(len(template)) for n in range(3, 9) if len(stream) >= i + n and len(template) >= j + n and stream[i : i + n] == template[j : j + n]}
    ends = {}
    for i, j, n in places:
        ends[i + n] = max(n, ends.get(i + n, 0))
    longest = {(i, j, n) for i, j, n in places if ends[i + n] == n and ends.get(i + n + 1) != n + 1}
    assert set(found) == longest


def test_bpe(make_docs, texts, odd):
    library = tiktoken.Encoding("own", pat_str=bpe.pattern(), mergeable_ranks=bpe.read_ranks(bpe.rank_file()), special_tokens={})
    long = "\t ".join(list(texts.values())[:80]) + "a" * 40000 + " \x1c  b" + "  c " * 9000
    sample = [*odd, long, *list(texts.values())[:40]]
    got = {r.doc_id: r for r in bpe.encode_decode(make_docs(sample)).collect()}
    assert len(bpe.pieces(long)) > 3
    for i, t in enumerate(sample):
        ids = np.array(library.encode_ordinary(t or ""), "<u4").tobytes()
        assert (got[i].n_tokens, bytes(got[i].ids)) == (len(ids) // 4, ids)
        assert got[i].ids_sha256 == hashlib.sha256(ids).hexdigest() and got[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()


def grams(text):
    words, word = [], ""
    for c in (text or "") + " ":
        if c.isalpha():
            word += c.lower() if len(c.lower()) == 1 else c
        elif word:
            words.append(f" {word} ")
            word = ""
    return Counter(w[i : i + n] for w in words for n in (1, 2, 3) for i in range(len(w) - n + 1) if w[i : i + n] != " ")


def code(gram):
    return sum((1 if c == " " else 2 + ord(c)) << (21 * (len(gram) - 1 - i)) for i, c in enumerate(gram))


def ranked(counter, size):
    return [g for g, _ in sorted(((code(g), n) for g, n in counter.items()), key=lambda x: (-x[1], x[0]))[:size]]


def test_language_equals_brute_force(documents, texts, make_docs, odd):
    profiles = language.learn(documents.where(~language.held_out(documents)))
    rows = documents.where(~language.held_out(documents)).collect()
    langs = {}
    for r in rows:
        langs.setdefault(r.lang, Counter()).update(grams(r.text))
    want = {lang: {g: i for i, g in enumerate(ranked(c, 300))} for lang, c in langs.items()}
    got = {}
    for r in profiles.collect():
        got.setdefault(r.lang, {})[r.code] = r["rank"]
    assert got == want
    sample = [*odd, *list(texts.values())[:40]]
    answers = {r.doc_id: r for r in language.predict(make_docs(sample), profiles).collect()}
    for i, t in enumerate(sample):
        own = ranked(grams(t), 300)
        if not own:
            assert (answers[i].lang_pred, answers[i].score) == ("und", 0)
            continue
        distance = {lang: sum(abs(p[g] - n) if g in p else 300 for n, g in enumerate(own)) for lang, p in want.items()}
        best = min(sorted(distance), key=distance.get)
        assert answers[i].lang_pred == best and answers[i].score == pytest.approx(1 - distance[best] / (300 * len(own)))


def test_many_languages_in_blocks_and_ties(documents, monkeypatch):
    profiles = language.learn(documents.where(~language.held_out(documents)))
    twin = profiles.unionByName(profiles.selectExpr("concat('a', lang) lang", "code", "rank"))  # each language twice: ties go by name
    one = {r.doc_id: (r.lang_pred, r.score) for r in language.predict(documents.limit(60), twin).collect()}
    monkeypatch.setattr(language, "BLOCK_LANGUAGES", 2)
    two = {r.doc_id: (r.lang_pred, r.score) for r in language.predict(documents.limit(60), twin).collect()}
    assert one == two and all(x[0] == "und" or x[0][0] == "a" for x in one.values())


def test_language_stage_rejects_noise_and_other_languages(spark, documents, sf):
    rng = random.Random(1)
    noise = [" ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(2, 10))) for _ in range(n)) for n in (10, 30, 300, 3000)]
    other = ["wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw są oni obdarzeni rozumem i sumieniem", "kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan heille on annettu järki ja omatunto"]
    more = spark.createDataFrame([(-1 - i, t, None, None, None) for i, t in enumerate(noise + other)], documents.schema)
    kept = {r.doc_id for r in corpus_pipeline.identify_language(spark, documents.unionByName(more), sf).select("doc_id").collect()}
    assert kept == {r.doc_id for r in documents.where(F.col("text").rlike(r"\p{L}")).select("doc_id").collect()}


def test_language_accuracy_and_empty(documents, make_docs):
    profiles = language.learn(documents.where(~language.held_out(documents)))
    held = language.annotate(documents.where(language.held_out(documents)), profiles)
    assert held.where("lang = lang_pred").count() >= 0.95 * held.count()
    assert held.columns == [*documents.columns, "lang_pred", "score"]
    clash = make_docs(["der die das und ist", None, "123"])
    assert corpus_pipeline.identify_language(clash.sparkSession, clash, "").select("doc_id", "score").collect() == [(0, 7)]
    none = language.predict(make_docs(["some words"]), language.learn(documents.limit(0)))
    assert none.first().lang_pred == "und"
