"""Operators that compare or count over rows, against brute force."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from nnfactor.llm import hmm, mixing, near_dedup, neighbours, quotes, urls


def low(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", low(text))


def shingles(text, k):
    w = words(text)
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} or ({tuple(w)} if w else set())


def brute_components(texts, k, percent):
    sets = {i: shingles(t, k) for i, t in texts.items()}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    by = {}
    for i, s in sets.items():
        for g in s:
            by.setdefault(g, []).append(i)
    pairs = Counter((a, b) for g in by.values() for n, a in enumerate(g) for b in g[n + 1 :])
    for (a, b), n in pairs.items():
        if 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize(("k", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates_equal_brute_force(make_docs, texts, odd, k, percent):
    rng = random.Random(3)
    base = [f"b{n}" for n in range(200)]
    copies = []
    for _ in range(60):  # a crowded region: near copies of one text, some a chain away from each other
        t = list(base)
        for _ in range(rng.randrange(0, 6)):
            t[rng.randrange(200)] = f"z{rng.randrange(10**6)}"
        copies.append(" ".join(t))
    shared = " ".join(f"p{n}" for n in range(60))
    boiler = [shared + " " + " ".join(f"u{i}x{n}" for n in range(60)) for i in range(40)]
    sample = dict(enumerate([*odd, *copies, *copies[:9], *boiler, *list(texts.values())[:80]]))
    got = {r.doc_id: r for r in near_dedup.near_duplicates(make_docs(list(sample.values())), k, percent).collect()}
    want = brute_components(sample, k, percent)
    assert {i: (r.n_shingles, r.component_id) for i, r in got.items()} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got.values())


def around(hub, n, seed, run=14):
    """n near copies of a text, most of them not near one another, and the text itself in their middle."""
    rng, out = random.Random(seed), []
    for v in range(n):
        at = rng.randrange(0, len(hub) - run)
        out.append(" ".join(hub[:at] + [f"v{v}x{i}" for i in range(run)] + hub[at + run :]))
    out.insert(n // 2, " ".join(hub))
    return out


def test_near_duplicates_around_a_hub(make_docs):
    sample = around([f"b{i}" for i in range(200)], 300, 300)
    got = near_dedup.near_duplicates(make_docs(sample), 3, 85).collect()
    assert len(got) == 301 and {r.component_id for r in got} == {0}


def test_left_links_join_all_similar_pairs(spark):
    hub = [f"b{i}" for i in range(200)]
    texts = [*around(hub, 40, 1, 4), *around(hub[:150] + [f"c{i}" for i in range(50)], 40, 2, 9), " ".join(hub[:60])]
    table = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    sets = near_dedup.measure(table, 3).selectExpr("doc_id node", "n_shingles size", "sig").cache()
    rows = sets.selectExpr("0 tree", "cast('p' as binary) prefix", "node", "if(node < 41, node % 2, if(node < 60, 2, node)) comp")
    own, comp = [shingles(t, 3) for t in texts], {r.node: r.comp for r in rows.collect()}
    near = {(a, b) for b in range(len(texts)) for a in range(b) if comp[a] != comp[b] and 100 * len(own[a] & own[b]) >= 85 * len(own[a] | own[b])}
    members = table.selectExpr("doc_id node", "text")
    members = spark.createDataFrame([(r.node, s.tobytes()) for r, s in zip(members.collect(), near_dedup.shingle_sets(pa.array(texts), 3), strict=True)], "node long, members binary")

    def parts(links):
        root = dict(enumerate(comp[i] for i in range(len(texts))))
        while True:
            now = {i: min([root[j] for j in root if root[j] == root[i] or comp[j] == comp[i]] + [min(root[a], root[b]) for a, b in links if root[i] in (root[a], root[b])]) for i in root}
            if now == root:
                return root
            root = now

    for size in (5, 512):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(near_dedup, "BLOCK_SETS", size)
            got = [(r.a, r.b) for r in near_dedup.left_links(rows, sets, members, 85).collect()]
        assert near and set(got) <= near and parts(got) == parts(near)


def test_near_duplicates_odd_rows(spark, make_docs):
    assert near_dedup.near_duplicates(make_docs(["a b c"]).limit(0)).count() == 0
    docs = make_docs(["a b c d", "a b c d", "a b c d", "q r s t u"], ids=[5, 5, None, 9])
    got = sorted((r.doc_id is None, r.doc_id or 0, r.component_id, r.kept) for r in near_dedup.near_duplicates(docs).collect())
    assert got == [(False, 5, 5, True), (False, 5, 5, True), (False, 9, 9, True), (True, 0, 5, False)]
    kept = near_dedup.keep_one(docs)
    assert sorted(r.doc_id for r in kept.where("doc_id is not null").collect()) == [5, 9] and kept.columns == docs.columns


def test_one_id_on_several_texts(make_docs):
    """Texts under one id are nodes of their own, and each row is judged by its text."""
    a, b = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    docs = make_docs([a, a, b, b, "q r s t u v"], ids=[3, 5, 5, 9, None])
    got = sorted(((r.doc_id or 0, r.component_id) for r in near_dedup.near_duplicates(docs).collect()), key=str)
    assert got == [(0, None), (3, 3), (5, 3), (5, 5), (9, 5)]
    kept = sorted((r.doc_id or 0, r.text[0]) for r in near_dedup.keep_one(docs).collect())
    assert kept == [(0, "q"), (3, "a"), (5, "b")]


def test_neighbours_in_order(spark, monkeypatch):
    """Rows that follow one another in a tree and share the prefix meet, over the bounds of tasks too."""
    rows = [(t, bytes([t, i // 7, 0, 0, 0, 0, 0, 0, 0, 0, i % 251, 0]), 100 * t + i, 10) for t in (1, 2) for i in range(200)]
    df = spark.createDataFrame(rows, "tree int, key binary, node long, size long").repartition(5)
    got = {(r.x.node, r.y.node) for r in near_dedup.beside(df, 5).collect()}
    order = sorted(rows)
    assert got == {(x[2], y[2]) for x, y in zip(order, order[1:], strict=False) if x[0] == y[0] and x[1][:10] == y[1][:10]}


def test_crowd_of_thousands(make_docs):
    """3,000 near copies of two texts and 400 variants that are near only some of them: components as by brute force."""
    rng, texts = random.Random(11), []
    for base in ("m", "n"):
        words_ = [f"{base}{i}" for i in range(60)]
        for _ in range(1500):
            w = list(words_)
            for _ in range(rng.choice([0, 1, 1, 2])):
                w[rng.randrange(60)] = f"z{rng.randrange(10**7)}"
            texts.append(" ".join(w))
    for i in range(400):
        at = rng.randrange(50)
        texts.append(" ".join([f"m{j}" for j in range(at)] + [f"y{i}x{j}" for j in range(rng.randrange(2, 9))] + [f"m{j}" for j in range(at + 8, 60)]))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(make_docs(texts), 3, 85).collect()}
    sets = [shingles(t, 3) for t in texts]
    often = {g: n for n, g in enumerate(sorted(g for g, c in Counter(g for s in sets for g in s).items() if c > 1))}
    has = np.zeros((len(sets), len(often)), np.float32)
    for i, s in enumerate(sets):
        has[i, [often[g] for g in s if g in often]] = 1
    both, size = has @ has.T, np.array([len(s) for s in sets])
    near, comp = 100 * both >= 85 * (size[:, None] + size - both), np.arange(len(sets))
    np.fill_diagonal(near, True)  # `has` lacks shingles of one set only, so not every set comes near itself
    while True:
        low = np.where(near, comp, len(sets)).min(axis=1)
        if (low == comp).all():
            break
        comp = low
    assert got == {i: (len(s), c) for i, (s, c) in enumerate(zip(sets, comp.tolist(), strict=True))}


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (9, 8), (8, 7), (20, 21), (21, 20)], "a long, b long")
    got = {r.node: r.comp for r in near_dedup.components(links).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 1, 7: 7, 8: 7, 9: 7, 20: 20, 21: 20}
    chain = spark.range(60).selectExpr("id a", "id + 1 b")
    assert {r.comp for r in near_dedup.components(chain).collect()} == {0}
    assert near_dedup.components(links.limit(0)).count() == 0


def test_language_model(documents, texts):
    got = {r.doc_id: r for r in hmm.language_model(documents, F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 != 2).collect()}
    counts = Counter()
    for i, t in texts.items():
        if zlib.crc32(str(i).encode()) % 7 != 2:
            counts.update([*words(t), ""])
    total, distinct = sum(counts.values()), len(counts)
    for i, t in texts.items():
        w = [*words(t), ""]
        base = sum(math.log10((counts[x] + 1) / (total + distinct + 1)) for x in w)
        assert got[i].base_score == pytest.approx(base) and got[i].train_tokens == total
        assert (got[i].n_tokens, got[i].n_known) == (len(w), sum(counts[x] > 0 for x in w))
        assert got[i].held_out == (zlib.crc32(str(i).encode()) % 7 == 2)
    held = [r for r in got.values() if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_language_model_far_words_and_odd_rows(make_docs, odd, monkeypatch):
    docs = make_docs([*odd, "b c a a", "never seen"])
    one = {r.doc_id: r for r in hmm.language_model(docs, F.col("doc_id") < len(odd) + 1).collect()}
    monkeypatch.setattr(hmm, "lexicon", lambda counts, f=hmm.lexicon: f(counts, 2, 4))
    two = {r.doc_id: r for r in hmm.language_model(docs, F.col("doc_id") < len(odd) + 1).collect()}
    for i in one:
        assert two[i].base_score == pytest.approx(one[i].base_score) and two[i].n_known == one[i].n_known
        assert math.isfinite(two[i].score) and two[i].score < 0
    none = hmm.language_model(docs, F.lit(False)).first()
    assert none.base_score == 0 and none.n_known == 0 and none.train_tokens == 0
    assert hmm.language_model(docs.limit(0), F.lit(True)).count() == 0


def test_forward_recursion_is_exact():
    rng = np.random.default_rng(1)
    norm = lambda x, axis: x / x.sum(axis=axis, keepdims=True)
    model = hmm.Model(norm(rng.random(3), 0), norm(rng.random((3, 3)), 1), norm(rng.random((5, 3)), 0))
    seqs = [[0], [1, 2, 3, 4], [4, 4]]
    bounds = np.cumsum([0, *map(len, seqs)])
    got = hmm.likelihood(model, np.concatenate(seqs), bounds)
    for s, g in zip(seqs, got, strict=True):
        total = 0.0
        for path in np.ndindex(*[3] * len(s)):
            p = model.start[path[0]] * model.emit[s[0], path[0]]
            for a, b, x in zip(path, path[1:], s[1:], strict=False):
                p *= model.step[a, b] * model.emit[x, b]
            total += p
        assert g == pytest.approx(math.log10(total))


def test_segments_carry_the_state(monkeypatch):
    """Counts of a long text in segments are those of the text as a whole, and so is its likelihood."""
    rng = np.random.default_rng(4)
    norm = lambda x, axis: x / x.sum(axis=axis, keepdims=True)
    model = hmm.Model(norm(rng.random(3), 0), norm(rng.random((3, 3)) + np.eye(3), 1), norm(rng.random((6, 3)) ** 2, 0))
    symbols, bounds = rng.integers(0, 6, 700), np.array([0, 500, 503, 700])
    found = []
    for size in (1000, 64):
        monkeypatch.setattr(hmm, "SEGMENT", size)
        into = hmm.Counts.zero(6, 3)
        hmm.expect(model, symbols, hmm.segments(bounds), into)
        found.append(into)
        assert into.emit.sum() == pytest.approx(700, rel=1e-5) and into.step.sum() == pytest.approx(697, rel=1e-5)
        assert into.logs == pytest.approx(hmm.likelihood(model, symbols, bounds).sum() * math.log(10), rel=1e-5)
    assert np.allclose(found[0].emit, found[1].emit, atol=1e-2) and np.allclose(found[0].step, found[1].step, atol=1e-2)


def test_training_raises_likelihood():
    rng = np.random.default_rng(2)
    symbols = np.concatenate([rng.integers(0, 5, 400), rng.integers(5, 10, 400)] * 3)
    bounds = np.arange(0, len(symbols) + 1, 100)
    unigram = np.full(10, 0.1)
    model, before = hmm.first_model(unigram, 3), -1e9
    for _ in range(8):
        into = hmm.Counts.zero(10, 3)
        hmm.expect(model, symbols, hmm.segments(bounds), into)
        assert into.emit.sum() == pytest.approx(len(symbols), rel=1e-4)
        now = hmm.likelihood(model, symbols, bounds).sum()
        assert now > before - 0.5
        model, before = hmm.maximise(into, unigram), now
    assert before > -0.75 * len(symbols)  # the two halves of the symbols were told apart


@pytest.mark.parametrize("table", ["embeddings"])
def test_neighbours_recall(spark, sf, table):
    rows = spark.read.parquet(f"{sf}/{table}.parquet")
    got = {}
    for r in neighbours.nearest(rows, F.col("vec_id") % 50 == 0).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    data = {r.vec_id: np.array(r.embedding, float) for r in rows.collect()}
    hits = 0
    for q, found in got.items():
        found.sort()
        exact = sorted(((-float(v @ data[q] / np.linalg.norm(v) / np.linalg.norm(data[q])), i) for i, v in data.items() if i != q))[:5]
        hits += len({i for _, i in exact} & {i for _, i, _ in found})
        assert [r for r, *_ in found] == [1, 2, 3, 4, 5]
        assert all(s == pytest.approx(float(data[i] @ data[q] / np.linalg.norm(data[i]) / np.linalg.norm(data[q])), abs=1e-12) for _, i, s in found)
    assert len(got) == sum(i % 50 == 0 for i in data) and hits >= 0.9 * 5 * len(got)


def test_neighbours_of_clustered_vectors(spark, monkeypatch):
    """Clusters, and one vector that a third of the rows share: near-exact results, and most rows never met."""
    rng = np.random.default_rng(3)
    middles = rng.standard_normal((60, 24))
    data = np.concatenate([(middles[:, None, :] + 0.15 * rng.standard_normal((60, 20, 24))).reshape(-1, 24), np.repeat(rng.standard_normal((1, 24)), 600, 0)])
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(data)], "vec_id long, embedding array<double>").repartition(4)
    monkeypatch.setattr(neighbours, "GROUP_ROWS", 64)
    got = {}
    for r in neighbours.nearest(df, F.col("vec_id") % 20 == 0).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id))
    unit = data / np.linalg.norm(data, axis=1, keepdims=True)
    hits = 0
    for q, found in got.items():
        scores = np.round(unit @ unit[q], 12)
        scores[q] = -2
        exact = np.lexsort((np.arange(len(data)), -scores))[:5].tolist()
        hits += len(set(exact) & {i for _, i in found})
        assert q < 1200 or [i for _, i in sorted(found)] == exact
    assert len(got) == 90 and hits >= 0.95 * 450
    packed, kind = neighbours.usable(df)
    classes = packed.groupBy("v").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).cache()
    index = neighbours.fit(classes, kind, 5)
    costs = index.costs(unit[:1200:20], 0)
    cells = index.cells(unit[:1200], 0)
    total = sum(costs[:, j, cells[:, j]] for j in range(neighbours.PROJECTIONS))
    assert (total <= index.limits(costs)[:, None]).mean() < 0.2


def test_neighbours_odd_rows(spark, monkeypatch):
    monkeypatch.setattr(neighbours, "GROUP_ROWS", 4)
    monkeypatch.setattr(neighbours, "QUERY_ROWS", 1)
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [0.0, 0.0]), (4, None), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [1.0]), (None, [1.0, 1.0]), (8, [float("inf"), 1.0])]
    rows += [(100 + i, [math.cos(i), math.sin(i)]) for i in range(40)] + [(0, [1.0, 0.0])]
    df = spark.createDataFrame([(*r, 1) for r in rows], "vec_id long, embedding array<double>, score int")
    got = neighbours.nearest(df, F.col("vec_id") == 0, 3).orderBy("rank").collect()
    assert [(r["rank"], r.vec_id, r.score) for r in got[:3]] == [(1, 1, 1.0), (2, 2, 1.0), (3, 100, 1.0)] and len(got) == 3
    few = neighbours.nearest(df.where("vec_id < 3"), F.lit(True), 5).collect()
    assert Counter(r.query_id for r in few) == {0: 2, 1: 2, 2: 2}
    assert neighbours.nearest(df.limit(0), F.lit(True)).count() == 0


def test_mix(make_docs, odd):
    rng = random.Random(1)
    texts = [" ".join("w" for _ in range(rng.choice([3, 20, 90, 700]))) for _ in range(400)]
    sources = [rng.choice(["a", "b", "c", "d", None]) if i % 3 else "a" for i in range(400)]
    odd = [t for t in odd if len(t or "") < 10_000]
    docs = make_docs([*texts, *odd], sources=[*sources, *["z"] * len(odd)])
    got = mixing.mix(docs).collect()
    size = Counter()
    for r in got:
        size[r.source] += r.size
    order = sorted((s for s in size if s is not None)) + [None]
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    target, free, left = {}, set(order), sum(size.values())
    while True:
        level = left / sum(weight[s] for s in free)
        over = {s for s in free if level * weight[s] > 3 * size[s]}
        if not over:
            target |= {s: level * weight[s] for s in free}
            break
        target |= {s: 3.0 * size[s] for s in over}
        left, free = left - sum(target[s] for s in over), free - over
    taken = Counter()
    for r in got:
        assert r.target == pytest.approx(target[r.source]) and r.source_size == size[r.source] and 0 <= r.copies <= 3
        taken[r.source] += r.copies * r.size
    assert all(abs(taken[s] - target[s]) <= 350 for s in order), (taken, target)  # half the largest size
    again = {(r.doc_id, r.copies) for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {(r.doc_id, r.copies) for r in got}
    rows = Counter(r.doc_id for r in mixing.resample(docs).collect())
    assert rows == Counter({r.doc_id: r.copies for r in got if r.copies})
    assert mixing.resample(docs).columns == docs.columns
    assert mixing.mix(docs.limit(0)).count() == 0 and {r.target for r in mixing.mix(make_docs(["", None])).collect()} == {0}


def test_longer_documents_are_more_likely(make_docs):
    docs = make_docs(["w " * (10 if i % 2 else 600) for i in range(2000)], sources=["a"] * 1000 + ["b"] * 1000)
    got = mixing.mix(docs).where("source = 'a'").groupBy("size").agg(F.avg("copies").alias("c")).collect()
    rate = {r.size: r.c for r in got}
    assert rate[10] == pytest.approx(rate[600] / 2, abs=0.12)


def test_quotes(spark):
    rows = [
        (1, 1, "u", "The cat sat on the mat.\nIt was warm there.\n\nDogs are loud in the yard."),
        (1, 2, "a", "> the cat SAT on\n> the mat.  It was warm there.\nNo, it was cold."),
        (1, 3, "u", "> > The cat sat on the mat.\n> > It was warm there.\n> No, it was cold.\nI agree with that."),
        (1, 4, "a", "> Dogs are loud in the yard.\nYes they are, indeed."),
        (1, 5, "u", "> Nobody ever said this line.\nFresh topic starts here."),
        (2, 1, "u", "> No, it was cold.\nelsewhere"),
        (1, 6, None, None), (None, 3, "u", "> No, it was cold."), (3, None, "u", "x"), (1, 2, "a", "> the cat SAT on\n> the mat.  It was warm there.\nNo, it was cold."),
    ]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, depth int")
    got = {(r.conv_id, r.turn): r for r in quotes.link_quotes(df).collect()}
    # the mark of a quotation is no part of a passage, so wrapped lines still match
    assert got[1, 2].reply_to == 1 and got[1, 2].body == "No, it was cold." and got[1, 2].depth == 1
    assert (got[1, 3].reply_to, got[1, 3].thread, got[1, 3].depth) == (2, 1, 2)
    assert (got[1, 4].reply_to, got[1, 4].thread) == (1, 1)
    assert (got[1, 5].reply_to, got[1, 5].thread, got[1, 5].n_quotes) == (None, 5, 1)
    assert [got[1, i].position for i in (1, 2, 3, 4)] == [0, 1, 2, 3]
    assert got[2, 1].reply_to is None and got[1, 6].body is None and got[None, 3].reply_to is None
    assert quotes.link_quotes(df).count() == len(rows) and quotes.link_quotes(df.limit(0)).count() == 0


def test_parts_of_paragraphs_and_short_words_link(spark):
    rows = [
        (1, 1, "First line of it\nsecond line here. A third one closes it.\n\nYes, please"),
        (1, 2, "> second line here.\nwhy?"),
        (1, 3, "> First line of it\nhm\n> second line here. A third one closes it.\nok then"),
        (1, 4, "> yes, please\ndone"),
        (1, 5, "ok then"), (1, 6, "> ok then\nwho?"),
        (1, 7, "> why?\nbecause"),
    ]
    df = spark.createDataFrame([(c, t, "u", x) for c, t, x in rows], "conv_id long, turn long, role string, text string")
    got = {r.turn: r for r in quotes.link_quotes(df).collect()}
    assert [got[i].reply_to for i in range(1, 8)] == [None, 1, 1, 1, None, None, 2]  # two messages say the short "ok then"
    assert (got[3].n_quotes, got[3].n_linked, got[6].n_quotes, got[6].n_linked) == (2, 2, 1, 0)
    assert [got[i].position for i in (1, 2, 7, 3, 4)] == [0, 1, 2, 3, 4]  # 7 follows 2, whose reply it is


def test_long_threads(spark, monkeypatch):
    """A chain of replies and a message with many, over several blocks of turns; very long messages."""
    monkeypatch.setattr(quotes, "BLOCK", 4)
    chain = [(1, t, f"> message number {t - 1} of them\nmessage number {t} of them" if t else "message number 0 of them") for t in range(40)]
    star = [(2, t, f"> what all of us quote\nreply {t} to that one" if t else "what all of us quote") for t in range(30)]
    long = [(3, 0, "a very long line of words " * 20000), (3, 1, "> " + "a very long line of words " * 20000)]
    df = spark.createDataFrame([(c, t, "u", x) for c, t, x in chain + star + long], "conv_id long, turn long, role string, text string")
    got = {(r.conv_id, r.turn): (r.thread, r.depth, r.position) for r in quotes.link_quotes(df).collect()}
    assert all(got[1, t] == (0, t, t) for t in range(40)) and all(got[2, t] == (0, min(t, 1), t) for t in range(30))
    assert got[3, 1] == (0, 1, 1)


def test_quotes_equal_sql(spark):
    import duckdb

    rng, rows = random.Random(4), []
    for conv in range(12):
        said = []
        for turn in range(1, 15):
            lines = [f"own words {conv} {turn} number {rng.randrange(3)}"]
            for t in rng.sample(said, min(len(said), rng.randrange(3))):
                lines = ["> " * rng.choice([1, 1, 2]) + t, *rng.choice([[""], []]), *lines]
            said.append(lines[-1])
            rows.append((conv, turn, "u", "\n".join(lines)))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    names = ["conv_id", "turn", "role", "thread", "depth", "position", "reply_to", "n_quotes", "n_linked", "body"]
    conversations = df.toPandas()  # noqa: F841 - read by name
    want = duckdb.sql(f"select {', '.join(names)} from ({quotes.OP1_SQL})").fetchall()
    got = [tuple(r[n] for n in names) for r in quotes.link_quotes(df).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and any(r[4] > 2 for r in got)


def test_urls(spark):
    rows = [(i, f"https://www.casino-{i % 3}.example.net/en/{i}.html") for i in range(40)] + [(100 + i, f"http://ok{i % 7}.example.net/en/{i}?page=2#top") for i in range(200)]
    rows += [(500, None), (501, "no url"), (502, "HTTP://A.Example.ORG/es/x?q"), (503, "x://example.org/en/12"), (504, "x://b.com/fr/1"), (505, "x://com/de/"), (506, "x://xcom/de/"), (507, "x://"), (508, "x://h?p=/de/"), (502, "HTTP://A.Example.ORG/es/x?q")]
    df = spark.createDataFrame([(*r, "h") for r in rows], "page_id long, url string, host string")
    got = {r.page_id: r for r in urls.judge(df).collect()}
    assert all(got[i].verdict == "block" and got[i].rule is None for i in range(40)) and all(got[100 + i].verdict == "allow" for i in range(200))
    assert (got[500].host, got[500].path, got[500].rule, got[500].verdict) == ("", "", None, "allow") == (got[501].host, got[501].path, got[501].rule, got[501].verdict)
    assert (got[502].host, got[502].path, got[502].rule, got[502].verdict) == ("a.example.org", "/es/x", "example.org/es/", "block")
    assert [got[i].rule for i in (503, 504, 505, 506, 507, 508)] == ["example.org/en/1", "com/fr/", "com/de/", None, None, None]
    assert got[508].host == "h" and got[508].path == "" and urls.judge(df).count() == len(rows)
    assert urls.judge(df.limit(0)).count() == 0


def test_words_beside_seeds_are_learned(spark):
    """A word that stands beside seeds blocks alone; words that clean pages have too do not; numbers in long paths add nothing."""
    rows = [(i, f"https://casino-win{'' if i % 2 else '-shop'}.example.net/en/{i}.html") for i in range(60)] + [(100 + i, f"http://shop.ok{i % 7}.example.net/en/{i}?page=2") for i in range(200)]
    long = "/".join(f"s{j}" for j in range(40))
    rows += [(400 + i, f"http://{'casino' if i < 30 else 'calm'}.example.net/{long}") for i in range(60)]
    rows += [(900, "http://win.example.net/en/5"), (901, "http://shop.example.net/en/5")]
    got = {r.page_id: (r.verdict, r.by) for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got[900] == ("block", "mined") and got[901] == ("allow", "default")
    assert all(got[i] == ("block", "seed") for i in range(60)) and all(got[100 + i][0] == "allow" for i in range(200))
    assert all(got[430 + i] == ("allow", "default") for i in range(30))


def test_rules_of_three_tokens_are_kept(spark):
    labelled = [(list(t), len(t) == 3, i % 3 == 0) for t in ("abc", "ab", "ac", "bc") for i in range(30)]
    rules = urls.mine(spark.createDataFrame(labelled, "tokens array<string>, blocked boolean, held boolean")).collect()
    assert [r.antecedent for r in rules] == [["a", "b", "c"]]
