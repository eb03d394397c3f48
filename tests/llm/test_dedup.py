import random
from collections import Counter
from hashlib import sha256

import numpy as np
import pytest
from xxhash import xxh64_intdigest

from quarrel.llm import recompression, simhash
from quarrel.llm.common import components

DOCS = "doc_id long, text string, fp string, bucket int"


def _docs(spark, rows):
    return spark.createDataFrame([(i, t, "x", 1) for i, t in rows], DOCS)


def _fingerprint(text):
    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + 4]) for i in range(len(words) - 3)] if len(words) > 3 else [b" ".join(words)] * bool(words)
    h = [xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@pytest.mark.parametrize("text", [None, "", "  ", "One", "a b c d", "A b\tc d e F\x0bg", "é É x y z w", "w " * 9000])
def test_fingerprints_are_majorities_of_all_shingles(text):
    assert simhash.fingerprint_of(text, 4, 42) == _fingerprint(text)


def _brute(ids, fps, radius):
    label = {i: i for i in ids}
    changed = True
    while changed:
        changed = False
        for a, x in zip(ids, fps, strict=True):
            for b, y in zip(ids, fps, strict=True):
                if (x ^ y).bit_count() <= radius and label[b] < label[a]:
                    label[a], changed = label[b], True
    return label


@pytest.mark.parametrize("slice_", [4096, 16])
def test_links_reach_what_all_pairs_reach(spark, monkeypatch, slice_):
    monkeypatch.setattr(simhash, "SLICE", slice_)
    rng = random.Random(1)
    fps = {rng.getrandbits(64) for _ in range(40)}
    for base in list(fps)[:6]:  # chains, and a crowd around one point
        x = base
        for _ in range(12):
            for _ in range(rng.randint(1, 5)):
                x ^= 1 << rng.randrange(64)
            fps.add(x)
    fps |= {list(fps)[0] ^ (1 << b) for b in range(64)}
    rows = list(enumerate(sorted(fps)))
    signed = [(f - (1 << 64) if f >> 63 else f, i) for i, f in rows]
    nodes = spark.createDataFrame(signed, "fp long, rep long")
    found = {r.v: r.component for r in components(simhash.links(nodes)).collect()}
    want = _brute([i for i, _ in rows], [f for _, f in rows], 4)
    assert {i: found.get(i, i) for i, _ in rows} == want


@pytest.mark.parametrize("n", [2, 10**5, 10**8, 10**11])
def test_schemes_lose_no_link(n):
    blocks, agree = simhash.scheme(n, 4)
    assert blocks - agree == 4


def test_forest_search_equals_scan():
    rng = np.random.default_rng(0)
    fp = np.unique(rng.integers(0, 1 << 12, 300).astype(np.uint64))
    tree = np.sort(rng.integers(0, 3, len(fp)))
    a, b = simhash.look_up(fp, np.arange(len(fp)), *simhash.forest(fp, tree), 2)
    got = set(zip(a.tolist(), b.tolist(), strict=True))
    want = {(i, j) for i in range(len(fp)) for j in range(len(fp)) if i != j and tree[i] == tree[j] and int(fp[i] ^ fp[j]).bit_count() <= 2}
    assert got == want


def test_near_duplicates_edges(spark):
    base = " ".join(f"w{i}" for i in range(400))
    rows = [(5, base), (3, base), (9, base.replace("w200 ", "z ")), (1, None), (2, ""), (7, "short one"), (7, "short one")]
    out = {(r.doc_id, r.component_id) for r in simhash.near_duplicates(_docs(spark, rows)).collect()}
    assert out == {(5, 3), (3, 3), (9, 3), (1, 1), (2, 1), (7, 7)}
    assert simhash.near_duplicates(_docs(spark, rows).limit(0)).count() == 0


def _jaccard(a, b):
    a, b = ({tuple(t.encode().lower().split()[i : i + 5]) for i in range(max(1, len(t.split()) - 4))} for t in (a, b))
    return len(a & b) / len(a | b)


def _edited(rng, words, edits):
    out = list(words)
    for at in rng.sample(range(len(words)), edits):
        out[at] = f"e{rng.getrandbits(40)}"
    return " ".join(out)


def test_copies_from_a_jaccard_of_0_8_are_found_and_no_others(spark):
    rng = random.Random(11)
    rows, pairs = [], []
    for k in range(600):
        n = (12, 40, 100, 400, 1000)[k % 5]
        words = [f"w{rng.getrandbits(40)}" for _ in range(n)]
        if n == 12:  # five words fewer or more at the end
            copy = " ".join(words[: rng.choice((10, 11))] if rng.random() < 0.5 else [*words, "x", "y"][: 12 + rng.choice((1, 2))])
        else:
            copy = _edited(rng, words, max(1, round(n * rng.choice((0.005, 0.01, 0.02, 0.022, 0.03)))))
        pairs.append((2 * k, 2 * k + 1, _jaccard(" ".join(words), copy)))
        rows += [(2 * k, " ".join(words)), (2 * k + 1, copy)]
    docs = spark.createDataFrame(rows, "key long, text string")
    got = {r.key: r.component for r in simhash.similar_groups(docs).collect()}
    assert len(got) == len(rows)
    wrong = [(a, j) for a, b, j in pairs if (got[a] == got[b]) != (j >= 0.8)]
    assert sum(0.8 <= j < 0.95 for *_, j in pairs) > 200 and sum(j < 0.8 for *_, j in pairs) > 50
    assert not wrong, wrong


def test_groups_of_chains_and_of_unlike_texts_in_one_shard_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(simhash, "ASKED", 8)
    rng = random.Random(3)
    texts = []
    for _ in range(3):
        words = [f"w{rng.getrandbits(40)}" for _ in range(80)]
        for _ in range(15):  # a chain: neighbours are alike, ends are not; and variants below the bound
            at = rng.randrange(80)
            words = [*words[:at], f"e{rng.getrandbits(40)}", *words[at + 1 :]]
            texts += [" ".join(words), _edited(rng, words, rng.choice((1, 2, 4)))]
    texts += [texts[4], texts[4].upper(), "short one", "short one", "short two", "", None]
    order = list(range(len(texts)))
    rng.shuffle(order)
    texts = [texts[i] for i in order]
    label = list(range(len(texts)))
    grams = [simhash.shingles(t, 5) for t in texts]
    edges = [(i, j) for i in range(len(texts)) for j in range(i) if grams[i] == grams[j] or 5 * len(grams[i] & grams[j]) >= 4 * len(grams[i] | grams[j])]
    for _ in texts:
        for i, j in edges:
            label[i] = label[j] = min(label[i], label[j])
    docs = spark.createDataFrame(list(enumerate(texts)), "key long, text string")
    assert {r.key: r.component for r in simhash.similar_groups(docs).collect()} == dict(enumerate(label))
    assert simhash.similar_groups(docs.limit(0)).count() == 0


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(10, 40)] + [(100, 100 + i) for i in range(1, 30)] + [(7, 7), (1000, 100)]
    out = {r.v: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert out == {i: 10 for i in range(10, 41)} | {i: 100 for i in [*range(100, 130), 1000]}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def _repeats(rows, window):
    words = [(i, (t or "").encode().split()) for i, t in rows]
    seen = Counter(tuple(w[k : k + window]) for _, w in words for k in range(len(w) - window + 1))
    out = []
    for i, w in words:
        gone = set()
        for k in range(len(w) - window + 1):
            if seen[tuple(w[k : k + window])] > 1:
                gone |= set(range(k, k + window))
        out.append((i, len(w), len(gone), sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("seed", range(4))
def test_repeats_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range((3, 12, 60, 400)[seed])]
    text = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    passages = [text(n) for n in (34, 35, 36, 50, 90)]
    rows = []
    for i in range(60):
        parts = text(rng.randint(0, 60))
        for _ in range(rng.randint(0, 2)):
            parts += rng.choice(passages) + text(rng.randint(0, 20))
        rows.append((i, " ".join(parts)))
    rows += [(100, "a " * 200), (101, "a " * 90 + "b"), (102, "b " + "a a b " * 40), (103, None), (104, ""), (105, rows[3][1]), (106, rows[3][1])]
    got = sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in recompression.remove_repeats(_docs(spark, rows)).collect())
    assert got == _repeats(rows, 35)


def test_repeats_give_texts_and_other_columns(spark):
    passage = " ".join(f"p{i}" for i in range(40))
    rows = [(1, f"head {passage} tail"), (2, passage), (3, "  alone  here ")]
    out = {r.doc_id: r for r in recompression.remove_repeats(_docs(spark, rows)).collect()}
    assert (out[1].kept_text, out[2].kept_text, out[3].kept_text, out[3].text, out[1].bucket) == ("head tail", "", None, "  alone  here ", 1)
    assert recompression.remove_repeats(_docs(spark, rows).limit(0)).count() == 0
    with pytest.raises(ValueError, match="words at least"):
        recompression.remove_repeats(_docs(spark, rows), window=20)


def test_equal_passages_parse_alike_inside():
    rng = np.random.default_rng(2)
    for _ in range(200):
        core = rng.integers(0, 6, 35).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        symbols = []
        for _ in range(2):
            around = [rng.integers(0, 6, 20).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) for _ in range(2)]
            p = recompression.Parsed(np.concatenate([around[0], core, around[1]]), np.zeros(75, int))
            inside = (p.start + p.size > 20 + recompression.EDGE) & (p.start < 55 - recompression.EDGE)
            symbols.append(list(zip(p.start[inside].tolist(), p.name[inside].tolist(), strict=True)))
        assert symbols[0] == symbols[1] and len(symbols[0]) >= 5


def test_each_row_is_judged_by_its_own_text(spark):
    text = lambda c: " ".join(f"{c}{i}" for i in range(40))
    rows = [(1, text("w")), (2, text("w")), (1, text("u")), (None, text("v")), (3, text("v")), (None, text("x")), (7, text("y")), (7, text("y")), (8, "a " + text("z")), (9, text("z") + " b"), (8, text("q"))]
    got = Counter((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in recompression.remove_repeats(_docs(spark, rows)).collect())
    want, seen = Counter(), Counter(tuple(t.split()[k : k + 35]) for _, t in rows for k in range(len(t.split()) - 34))
    for i, t in rows:
        w = t.split()
        gone = {p for k in range(len(w) - 34) if seen[tuple(w[k : k + 35])] > 1 for p in range(k, k + 35)}
        want[(i, len(w), len(gone), sha256(" ".join(x for p, x in enumerate(w) if p not in gone).encode()).hexdigest())] += 1
    assert got == want


def test_hot_texts_lose_all_words_and_others_none(spark, monkeypatch):
    monkeypatch.setattr(recompression, "HOT", 10**6)
    hot = " ".join(f"h{i}" for i in range(50))
    rows = [(i, hot) for i in range(200)] + [(None, hot)] * 3 + [(500 + i, " ".join(f"o{i}_{j}" for j in range(40))) for i in range(20)] + [(900, "x " + hot[:-4])] + [(i, "short text") for i in range(1000, 1100)]
    got = {(r.doc_id, r.n_removed) for r in recompression.remove_repeats(_docs(spark, rows)).collect()}
    assert got == {(i, 50) for i in [*range(200), None]} | {(500 + i, 0) for i in range(20)} | {(900, 49)} | {(i, 0) for i in range(1000, 1100)}


def test_repeats_leave_clashing_columns_alone(spark):
    rows = [(1, "a b", 5, "x", "y", 3, "z"), (2, "c", 6, "x", "y", 4, "z")]
    names = "doc_id long, text string, _copies int, _flags string, _doc string, n_removed int, _key string"
    out = sorted(recompression.remove_repeats(spark.createDataFrame(rows, names)).collect())
    assert [(r._copies, r._flags, r._doc, r.n_removed, r._key) for r in out] == [(5, "x", "y", 0, "z"), (6, "x", "y", 0, "z")]
