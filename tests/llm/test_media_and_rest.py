import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from quarrel.llm import anisotropic, flac, perspectives, rollups, segmentation, sharding

DOCS = "doc_id long, text string, lang string, source string, shard int, size int"


def _docs(spark, texts):
    return spark.createDataFrame([(i, t, None if i % 5 == 0 else "en", f"s{i % 2}", 1, 2) for i, t in enumerate(texts)], DOCS)


def _payloads():
    rng = np.random.default_rng(0)
    texts = [b"", b"x", b"plain words of a text " * 40, bytes(range(256)) * 3, rng.integers(0, 256, 5000).astype(np.uint8).tobytes(), b"\x00\xff" * 300, "größer ☃".encode() * 99]
    return [flac.payload_of(t) for t in texts]


def test_flac_round_trip_and_seek():
    payloads = _payloads()
    streams = flac.encode_many(payloads)
    assert flac.decode_many(streams) == payloads
    assert all(flac.decode_many([s]) == [p] for s, p in zip(streams, payloads, strict=True))
    long = flac.payload_of(b"some words and others " * 2000)
    stream = flac.encode_many([long])[0]
    for at, n in ((0, 1), (6143, 3), (len(long) - 5, 5), (12345, 7000), (9, 0)):
        assert flac.read_samples(stream, at, n) == long[at : at + n]
    with pytest.raises(flac.FlacError):
        flac.read_samples(stream, len(long), 1)


def test_flac_frames_that_hold_what_looks_like_a_header():
    rng = np.random.default_rng(8)
    payloads = []
    for number, inside in ((2, 0), (1, 0), (2, 1), (0, 2), (0, 0)):
        noise = rng.integers(0, 256, 3 * flac.FRAME, np.uint8)
        head = np.array([*flac.SYNC, flac.SHAPE, flac.LAYOUT, number], np.uint8)
        head = np.r_[head, flac.checksums(head, np.zeros(1, np.int64), np.array([5]), 8).astype(np.uint8)]
        at = inside * flac.FRAME + 50
        noise[at : at + 6] = head ^ 0x80
        payloads += [noise.tobytes(), flac.payload_of(b"plain words")]
    streams = flac.encode_many(payloads)
    assert sum(s.count(bytes([*flac.SYNC, flac.SHAPE, flac.LAYOUT])) for s in streams) == sum(len(p) for p in payloads) // flac.FRAME + 5
    assert flac.decode_many(streams) == payloads
    assert flac.read_samples(streams[0], 30, 500) == payloads[0][30:530]
    for at in range(flac.header(streams[0])[3], len(streams[0])):
        broken = bytearray(streams[0])
        broken[at] ^= 0x11
        with pytest.raises(flac.FlacError):
            flac.decode_many([bytes(broken)])


def test_flac_damage_is_found():
    payload = flac.payload_of(b"words of many kinds, and more of them " * 30)
    stream = flac.encode_many([payload])[0]
    for at in range(4, len(stream), 41):
        broken = bytearray(stream)
        broken[at] ^= 0x10
        try:
            assert flac.decode_many([bytes(broken)]) == [payload]  # fields that no sample hangs on
            assert at < flac.header(stream)[3]
        except flac.FlacError:
            pass


def test_damaged_streams_spoil_their_own_rows_only(spark):
    texts = [f"words of row {i} " * (i + 1) for i in range(7)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    good = {r.doc_id: r for r in flac.summarise(flac.encode(docs)).collect()}
    rows = [(r.doc_id, r.n_bytes, r.media) for r in flac.encode(docs).collect()]
    broken = {1: rows[1][2][:-9], 4: b"fLaC", 5: None, 6: b""}
    media = spark.createDataFrame([(i, n, broken.get(i, bytes(m)) if i in broken else bytes(m)) for i, n, m in rows], "doc_id long, n_bytes long, media binary").coalesce(1)
    for r in flac.summarise(media).collect():
        assert r.n_bytes == good[r.doc_id].n_bytes
        assert (r.payload_sha256, r.tail_crc32, r.feature) == ((None,) * 3 if r.doc_id in broken else (good[r.doc_id].payload_sha256, good[r.doc_id].tail_crc32, good[r.doc_id].feature))
    assert {r.doc_id for r in flac.pcm_blocks(media).collect()} == {0, 2, 3}


def test_checksums_are_the_known_ones():
    data = np.frombuffer(b"123456789", np.uint8)
    assert flac.checksums(data, np.zeros(1, np.int64), np.array([9]), 8)[0] == 0xF4
    assert flac.checksums(data, np.zeros(1, np.int64), np.array([9]), 16)[0] == 0xFEE8


def test_flac_query_edges(spark):
    from hashlib import sha256
    from zlib import crc32

    texts = [None, "", "é" * 100, "same", "same", "long " * 50_000]
    out = {r.doc_id: r for r in flac.summarise(flac.encode(_docs(spark, texts))).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        want = flac.payload_of(raw)
        assert (out[i].n_bytes, out[i].payload_bytes, out[i].payload_sha256, out[i].tail_crc32) == (len(raw), len(want), sha256(want).hexdigest(), crc32(want[-16:]))
    assert out[3][1:] == out[4][1:] and out[0][1:] == out[1][1:]
    blocks = flac.pcm_blocks(flac.encode(_docs(spark, texts).where("doc_id = 5"))).orderBy("block").collect()
    assert b"".join(bytes(b.pcm) for b in blocks) == flac.payload_of(texts[5].encode())
    assert [b.sample_offset for b in blocks[:2]] == [0, flac.FRAME * flac.SEEK_EVERY]
    assert flac.encode(_docs(spark, texts).limit(0)).count() == 0


def test_rollups_survive_replays_and_compaction(spark, tmp_path):
    docs = _docs(spark, ["a b c", None, "", "x, y", "a b c"])
    store = rollups.Store(spark, f"file://{tmp_path}/store")
    words = rollups.counted(rollups.WORDS)
    assert store.totals().count() == 0
    assert store.commit("1", rollups.inserted(docs, "w", words))
    assert not store.commit("1", rollups.inserted(docs, "w", words))
    top = lambda: {r.version: (r.docs, r.tokens) for r in store.totals().where("level = 'version'").collect()}
    assert top() == {"w": (5, 8)}
    store.commit("2", rollups.revised(docs.where("doc_id = 3"), "w", words, words + 5))
    store.compact()
    store.commit("3", rollups.deleted(docs.where("doc_id = 4"), "w", words))
    assert not store.commit("2", rollups.inserted(docs, "w", words))
    assert top() == {"w": (4, 10)} and store.committed() == {"1", "2", "3"}


def test_rollups_of_two_writers_count_once(spark, tmp_path):
    docs, words = _docs(spark, ["a b c", None, "", "x, y", "a b c"]), rollups.counted(rollups.WORDS)
    store = rollups.Store(spark, f"file://{tmp_path}/store")
    late = rollups.Store(spark, store.path)
    late.committed = lambda folders=None: set()  # looked before the other one was done
    assert store.commit("1", rollups.inserted(docs, "w", words)) and not late.commit("1", rollups.inserted(docs, "w", words + 7))
    top = lambda: {r.version: (r.docs, r.tokens) for r in store.totals().where("level = 'version'").collect()}
    assert top() == {"w": (5, 8)}
    old = rollups.Store(spark, store.path)
    listed = store._folders()
    old._folders = lambda: listed
    store.commit("2", rollups.inserted(docs, "w", words))  # lands while the other one compacts
    old.compact()
    assert top() == {"w": (10, 16)}
    store.compact()
    store.compact()
    assert top() == {"w": (10, 16)} and store.committed() == {"1", "2"}
    assert not any(p.name.startswith("_aside") for p in (tmp_path / "store").iterdir())


def test_perspectives(spark):
    turns = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi"), (1, 2, "bob", None), (1, 200, "ann", "bye"), (2, 0, "system", "alone"), (None, 0, None, "x"), (1, 200, "ann", "bye")]
    out = perspectives.rotate(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")).collect()
    assert Counter((r.conv_id, r.perspective) for r in out) == {(1, "ann"): 5, (1, "bob"): 5, (None, "unknown"): 1}
    ann = sorted((r for r in out if (r.conv_id, r.perspective) == (1, "ann")), key=lambda r: r.position)
    whole = "".join(r.rendered for r in ann)
    assert whole.startswith("<|system|>\nbe kind<|end|>\n<|assistant|>\nhi<|end|>\n<|user:bob|>\n<|end|>\n")
    assert [r.position for r in ann] == list(range(5)) and all(whole[r.start : r.start + len(r.rendered)] == r.rendered for r in ann)
    assert [whole[r.learn_from : r.learn_to] for r in ann] == ["", "hi<|end|>\n", "", "bye<|end|>\n", "bye<|end|>\n"]


def test_shards_are_even_and_groups_stay_together(spark):
    texts = [f"t{i}" for i in range(200)] + [f"g{i % 20}" for i in range(100)] + ["hot"] * 150 + [None, None, ""]
    docs = _docs(spark, texts)
    out = sharding.place(docs, 6).collect()
    sizes = Counter(r.shard for r in out)
    assert len(out) == len(texts) and max(sizes.values()) - min(sizes.values()) <= 1
    for s in sizes:
        assert sorted(r.slot for r in out if r.shard == s) == list(range(sizes[s]))
    where = {}
    for r in out:
        where.setdefault(texts[r.doc_id], set()).add(r.shard)
    assert sum(len(where[f"g{i}"]) == 1 for i in range(20)) >= 18 and len(where["hot"]) <= 4
    assert sharding.place(docs.limit(0), 6).count() == 0
    assert sorted(r.size for r in sharding.place(docs.where("doc_id >= 450"), 6).collect()) == [8, 8, 8]


def _exact(rows, k, asks):
    good = [(i, np.array(v, float)) for i, v in rows if v is not None and len(v) == 8 and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    out = {}
    for i, v in good:
        if asks(i):
            out[i] = sorted((-(v * w).sum(), j) for j, w in good if j != i)[:k]
    return out


def test_search_recall_and_edges(spark):
    rng = np.random.default_rng(3)
    rows = [(i, rng.normal(size=8).tolist()) for i in range(600)] + [(700 + i, [1.0] * 8) for i in range(60)]
    rows += [(900, None), (920, [0.0] * 8), (940, [1.0, None] + [0.0] * 6), (960, [float("nan")] + [1.0] * 7), (980, [1.0] * 7)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for r in anisotropic.search(df, F.col("vec_id") % 20 == 0, k=10, shard_size=200, rerank=60).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    want = _exact(rows, 10, lambda i: i % 20 == 0)
    assert set(got) == set(want)
    hits = sum(len({j for _, j in want[q]} & {j for _, j, _ in got[q]}) for q in want)
    assert hits >= 0.95 * sum(map(len, want.values()))
    for q, found in got.items():
        assert [r for r, _, _ in sorted(found)] == list(range(1, 11)) and q not in [j for _, j, _ in found]
    same = sorted(got[700])  # sixty equal vectors: among ties the smaller ids
    ones = [j for _, j, s in same if s == pytest.approx(8.0)]
    assert ones == sorted(ones) and (not ones or ones[0] == 701)
    few = anisotropic.search(df.where("vec_id < 5"), F.col("vec_id") == 0, k=10).collect()
    assert sorted(r.vec_id for r in few) == [1, 2, 3, 4]
    assert anisotropic.search(df.where("vec_id >= 900 and vec_id < 970"), F.lit(True)).count() == 0


def test_slices_of_queries_find_the_same(spark, monkeypatch):
    rng = np.random.default_rng(4)
    df = spark.createDataFrame([(i, rng.normal(size=8).tolist()) for i in range(300)], "vec_id long, embedding array<double>")
    ask = lambda: sorted(map(tuple, anisotropic.search(df, F.col("vec_id") % 2 == 0, k=5, shard_size=120, rerank=200).collect()))
    want = ask()
    monkeypatch.setattr(anisotropic, "QUERY_BLOCK", 20)
    monkeypatch.setattr(anisotropic, "SLICE", 2)
    assert ask() == want and len(want) == 150 * 5


def test_anisotropic_codes_lower_their_loss():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 8)).astype(np.float32)
    books = anisotropic.train(x)

    def loss(codes):
        left = x - books.books[np.arange(4), codes].reshape(len(x), 8)
        unit = x / np.linalg.norm(x, axis=1, keepdims=True)
        return ((left**2).sum(1) + (books.eta - 1) * (left * unit).sum(1) ** 2).sum()

    assert loss(books.codes(x, 3)) < loss(books.codes(x, 0))
    q = rng.normal(size=(5, 8)).astype(np.float32)
    codes = books.codes(x)
    near = anisotropic.scan(books.packed(codes), books.tables(q))
    assert np.allclose(near, books.books[np.arange(4), codes].reshape(len(x), 8) @ q.T, atol=1e-4)


def _segmentations(word, vocabulary):
    lattice = segmentation.Lattice([word], vocabulary)
    out = {}

    def go(node, path, p):
        if node == lattice.last[0]:
            out[tuple(path)] = p
            return
        for e in range(lattice.begin[node], lattice.end[node]):
            go(lattice.target[e], [*path, int(lattice.id[e])], p + lattice.log_p[e])

    go(lattice.first[0], [], 0.0)
    return out


def test_samples_follow_the_law():
    """First samples follow the probabilities of all segmentations; the second ones those without the first."""
    model = segmentation.default_model()
    _, vocabulary = segmentation.load(model)
    law = {k: np.exp(v) for k, v in _segmentations("▁cat", vocabulary).items()}
    assert sum(law.values()) == pytest.approx(1)
    keys = np.arange(3000).astype(np.uint64)
    first, pairs = Counter(), Counter()
    for text, samples in segmentation.sample_texts(["cat"] * len(keys), keys, model, 3, 1):
        ids = [tuple(s[0].tolist()) for s in samples]
        assert text == "▁cat" and len(set(ids)) == len(ids) == min(3, len(law))
        values = [s[2] for s in samples]
        assert values == sorted(values, reverse=True)
        first[ids[0]] += 1
        pairs[(ids[0], ids[1])] += 1
    for a, p in law.items():
        assert first[a] / 3000 == pytest.approx(p, abs=0.03)
        for b, q in law.items():
            if a != b:
                assert pairs[(a, b)] / 3000 == pytest.approx(p * q / (1 - p), abs=0.03)


def test_samples_do_not_hang_on_neighbours():
    model = segmentation.default_model()
    texts = ["the cats of the town", "día größer ☃ \n\n x", "", "a  b ", "x" * 200]
    keys = np.arange(5).astype(np.uint64) + np.uint64(7)
    together = list(segmentation.sample_texts(texts, keys, model, 3, 1))
    for i, t in enumerate(texts):
        alone = next(iter(segmentation.sample_texts([t], keys[i : i + 1], model, 3, 1)))
        assert [s[0].tolist() for s in alone[1]] == [s[0].tolist() for s in together[i][1]]
        assert all(segmentation.decode(s[0]) == t for s in alone[1])
    assert [len(s[0]) for s in together[2][1]] == [0]
    assert segmentation.decode(segmentation.encode("hello there")) == "hello there"


def test_segmentation_rows(spark):
    docs = _docs(spark, [None, "", "two words", "two words"])
    out = segmentation.sample_segmentations(docs, k=2).collect()
    assert Counter(r.doc_id for r in out) == {0: 1, 1: 1, 2: 2, 3: 2}
    assert segmentation.sample_segmentations(docs.limit(0)).count() == 0


def test_pipeline(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(1)
    words = lambda n: " ".join("".join(rng.choice("abcdefghijklm") for _ in range(6)) for _ in range(n))
    base, passage = words(120), words(60)
    texts = [base, base, base + " end", f"{words(50)} {passage}", f"{words(60)} {passage}", "12 34", None, words(30)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    kept = docs
    seen = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, kept, "")
        assert kept.columns == docs.columns, name
        seen.append(sorted(r.doc_id for r in kept.collect()))
    assert seen == [[0, 1, 2, 3, 4, 7], [0, 3, 4, 7], [0, 3, 4, 7]]
    final = {r.doc_id: r for r in kept.collect()}
    assert final[7].text == texts[7] and passage not in final[3].text and final[3].n_chars == len(final[3].text)
    pieces = corpus_pipeline.STAGES[-1][1](spark, kept, "").collect()
    assert {r.doc_id for r in pieces} == {0, 3, 4, 7}


def test_pipeline_keeps_one_of_repeated_rows_and_null_ids(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(2)
    words = lambda n: " ".join("".join(rng.choice("abcdefghijklm") for _ in range(6)) for _ in range(n))
    twice, null_alone, null_twice, with_id, other = words(80), words(70), words(60), words(50), words(90)
    rows = [(4, twice), (4, twice), (None, null_alone), (None, null_twice), (None, null_twice), (None, with_id), (9, with_id), (4, other)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    want = Counter([(4, twice), (None, null_alone), (None, null_twice), (9, with_id), (4, other)])
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, kept, "")
        if name != "language_id":
            assert Counter((r.doc_id, r.text) for r in kept.collect()) == want, name
    pieces = corpus_pipeline.STAGES[-1][1](spark, kept, "").collect()
    assert Counter(r.doc_id for r in pieces if r.start == 0) == Counter(i for i, _ in want.elements())
