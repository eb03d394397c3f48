import numpy as np
import pytest
from pyspark.sql import functions as F

from quarrel.llm import language_id, packing

DOCS = "doc_id long, text string, lang string, score double, shard int"


def _docs(spark, rows):
    return spark.createDataFrame([(i, t, la, 0.5, 1) for i, (t, la) in enumerate(rows)], DOCS)


TRAIN = [("the cat sat on the mat and the dog ran with the ball", "en"), ("this is the thing that they were thinking of", "en"), ("der hund und die katze sind nicht im haus gewesen", "de"), ("ich habe das nicht gesehen und er auch nicht", "de")]


def test_code_lengths_are_those_of_a_plain_coder():
    """Byte by byte, with dictionaries: longest context first, escapes by method C, exclusion."""
    texts = {"a": [b"abracadabra", b"abab"], "b": [b"xyzzy", b"abz"]}
    order, counts = 2, {}
    for lang, own in texts.items():
        for t in own:
            s = [-1] * order + list(t)
            for i in range(order, len(s)):
                counts[(lang, *s[i - order : i + 1])] = counts.get((lang, *s[i - order : i + 1]), 0) + 1
    keys = sorted(counts, key=str)
    trees = language_id.Trees(["a", "b"], order, np.array([0 if k[0] == "a" else 1 for k in keys]), np.array([k[1:] for k in keys]), np.array([counts[k] for k in keys]))

    def cost(lang, context, byte):
        seen, spent = set(), 0.0
        # contexts are known if any language has them
        for k in range(order, -1, -1):
            c = {}
            for key, n in counts.items():
                if key[0] == lang and key[1 + order - k : 1 + order] == tuple(context[order - k :]) and key[-1] not in seen:
                    c[key[-1]] = c.get(key[-1], 0) + n
            total = sum(c.values()) + len(c)
            if byte in c:
                return spent - np.log(c[byte] / total)
            if c:
                spent -= np.log(len(c) / total)
            seen |= set(c)
        return spent + np.log(256 - len(seen))

    for text in (b"abracxyz", b"", b"\xffab", b"zzzz"):
        got = trees.lengths(np.frombuffer(text, np.uint8), np.array([0, len(text)]))[0]
        for j, lang in enumerate("ab"):
            s = [-1] * order + list(text)
            assert got[j] == pytest.approx(sum(cost(lang, s[i - order : i], s[i]) for i in range(order, len(s))), abs=1e-4)


def test_long_text_in_parts_costs_the_same(monkeypatch):
    text = np.frombuffer(b"der hund und the cat " * 50, np.uint8)
    trees = language_id.Trees(["a"], 1, np.zeros(3, int), np.array([[-1, 100], [100, 101], [101, 32]]), np.array([1, 2, 3]))
    whole = trees.lengths(text, np.array([0, len(text)]))
    monkeypatch.setattr(language_id, "BLOCK", 64)
    assert trees.lengths(text, np.array([0, len(text)])) == pytest.approx(whole, rel=1e-5)


def test_language_edges(spark):
    docs = _docs(spark, [*TRAIN, (None, "en"), ("", None), ("12 34 !", "de"), ("the the thing", None), ("die katze und", None)])
    trees = language_id.fit(docs)
    out = {r.doc_id: r._language for r in language_id.predict(docs, trees).collect()}
    assert [out[i].lang_pred for i in (4, 5, 6, 7, 8)] == ["und", "und", "und", "en", "de"]
    assert all(0 <= v.score <= 1 for v in out.values()) and out[4].score == 0
    assert set(language_id.predict(docs, trees).columns) == {*docs.columns, "_language"}


def test_language_without_anything(spark):
    empty = _docs(spark, []).limit(0)
    assert language_id.fit(empty) is None
    assert language_id.predict(empty, None).count() == 0


def test_ids_are_those_of_the_tokenizers_library():
    from tokenizers import Tokenizer

    own, known = packing.encoder(packing.default_vocabulary()), Tokenizer.from_file(packing.default_vocabulary())
    for text in ("Hello world's  end\n\n x", "", " a", "día größer 123 ☃  x\t", "x" * 3000, "they'll 42nd\r\n"):
        assert own(text).tolist() == known.encode(text, add_special_tokens=False).ids


def test_cut_lengths():
    assert packing.cut_lengths(1024, 1024) == [1024]
    assert packing.cut_lengths(1025, 1024) == [1, 1024]
    assert packing.cut_lengths(3, 1024) == [3]


def _check(rows, capacity):
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= capacity
    return len(by)


def test_packing_is_gapless_and_tight(spark):
    import random

    rng = random.Random(3)
    sizes = [rng.randint(1, 100) for _ in range(900)]
    pieces = spark.createDataFrame([(i, 0, 0, n, 7) for i, n in enumerate(sizes)], "doc_id long, piece int, start long, length long, ids_crc32 long")
    rows = packing.pack(pieces, capacity=100, shard_size=300).collect()
    assert sorted(r.doc_id for r in rows) == list(range(900))
    assert _check(rows, 100) <= 1.03 * packing.least_bins(sizes, 100) + 1


def test_evolution_keeps_every_item_once_and_never_gets_worse():
    import random

    rng = random.Random(5)
    sizes = [rng.randint(20, 70) for _ in range(120)]
    greedy = packing.evolve(sizes, 100, 1, [], 1, 0)
    best = packing.evolve(sizes, 100, 1, [greedy], 6, 20)
    assert sorted(i for b in best for i in b) == list(range(120))
    assert all(sum(sizes[i] for i in b) <= 100 for b in best)
    assert packing.fitness(best, sizes, 100) >= packing.fitness(greedy, sizes, 100)


def test_packing_edges(spark):
    docs = _docs(spark, [(None, "x"), ("", "x"), ("a b c", "x"), ("word " * 3000, "x"), ("a b c", "x")])
    docs = docs.unionByName(docs.where("doc_id = 2"))
    rows = packing.pack(packing.tokenize(docs)).collect()
    assert _check(rows, 1024) >= 3
    assert sum(r.doc_id == 2 for r in rows) == 2
    assert [r.length for r in rows if r.doc_id < 2] == [1, 1]
    long = sorted((r.piece, r.start, r.length) for r in rows if r.doc_id == 3)
    assert all(n == 1024 for _, _, n in long[1:]) and long[0][0] == 0
    assert packing.pack(packing.tokenize(docs.limit(0))).count() == 0


def _best_fit_decreasing(sizes, capacity):
    import bisect

    free, n = [], 0
    for s in sorted(sizes, reverse=True):
        at = bisect.bisect_left(free, s)
        n += at == len(free)
        bisect.insort(free, (free.pop(at) if at < len(free) else capacity) - s)
    return n


def _optimum(sizes, capacity):
    best = len(sizes)

    def place(i, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if i == len(order):
            best = len(bins)
            return
        for b in range(len(bins)):
            if bins[b] + order[i] <= capacity and bins[b] not in bins[:b]:
                bins[b] += order[i]
                place(i + 1, bins)
                bins[b] -= order[i]
        place(i + 1, [*bins, order[i]])

    order = sorted(sizes, reverse=True)
    place(0, [])
    return best


@pytest.mark.parametrize("seed", range(12))
def test_packing_is_no_worse_than_plain_best_fit_and_finds_small_optima(seed):
    import random

    rng = random.Random(seed)
    capacity = rng.choice((10, 30, 100, 1024))
    sizes = [rng.randint(1, capacity) for _ in range(rng.randint(1, 500))]
    best = packing.evolve(sizes, capacity, seed, [], 4, 6)
    assert sorted(i for b in best for i in b) == list(range(len(sizes)))
    assert all(sum(sizes[i] for i in b) <= capacity for b in best)
    assert packing.least_bins(sizes, capacity) <= len(best) <= _best_fit_decreasing(sizes, capacity)
    few = [rng.randint(1, 30) for _ in range(10)]
    assert len(packing.evolve(few, 30, seed, [], 8, 40)) == _optimum(few, 30)


def test_counts_pack_as_single_pieces_do():
    import random

    rng = random.Random(2)
    for capacity in (7, 64, 1024):
        sizes = [rng.randint(1, rng.randint(1, capacity)) for _ in range(700)]
        counts = {s: sizes.count(s) for s in set(sizes)}
        assert sum(packing.rebuilt({}, counts, capacity, rng, 0.0).values()) == _best_fit_decreasing(sizes, capacity)


def test_pieces_keep_their_columns(spark):
    rows = [(None, 0, 5, "a", 1), (1, 0, 10, "b", 2), (1, 0, 10, "b", 2), (2, 0, 5, "c", 3)]
    pieces = spark.createDataFrame(rows, "doc_id long, piece int, length long, _item string, offset int")
    out = packing.pack(pieces, capacity=10).collect()
    assert _check(out, 10) == 3
    assert sorted((r.doc_id or 0, r._item) for r in out) == [(0, "a"), (1, "b"), (1, "b"), (2, "c")]
    with pytest.raises(ValueError, match="lengths"):
        packing.pack(pieces, capacity=9)


def test_a_language_of_few_texts_and_many_rows_is_learned(spark):
    rows = [("the cat and the dog with a house", "en"), ("there is water in the house", "en")] * 3000 + [("der hund und die katze im haus", "de")] * 2 + [(f"das ist satz {i} mit worten", "de") for i in range(30)]
    trees = language_id.fit(_docs(spark, rows), sample_texts=40)
    out = [r._language.lang_pred for r in language_id.predict(_docs(spark, [("the house and water", None), ("die katze und worte", None)]), trees).orderBy("doc_id").collect()]
    assert out == ["en", "de"]
