import random
from collections import Counter

import corpus_pipeline

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, _row int, _language string, n_removed int, _first int"
WORDS = {"en": "the house and when with there people water", "de": "das haus und wenn mit dort leute wasser"}


def _docs(spark, rows):
    return spark.createDataFrame([(i, t, la, "s", len(t or ""), 4, "x", 5, 6) for i, t, la in rows], COLUMNS)


def _rows(df):
    return Counter((r.doc_id, r.text, r._row, r._language, r.n_removed, r._first) for r in df.collect())


def _text(rng, lang, n, mark):
    return " ".join(f"{rng.choice(WORDS[lang].split())}{mark}{rng.choice('abcdef')}" for _ in range(n))


def test_stages_keep_columns_of_any_name_and_rows_of_any_id(spark):
    rng = random.Random(1)
    rows = [(i, _text(rng, lang, 60, "x"), lang) for i, lang in enumerate(["en", "de"] * 8)]
    rows += [(None, _text(rng, "en", 50, "y"), None), (None, _text(rng, "de", 50, "y"), "de"), (3, rows[3][1], "de"), (50, rows[4][1], None), (None, rows[5][1], "de"), (60, None, "en"), (61, "", "en"), (62, "12 .", "de"), (1, _text(rng, "en", 45, "z"), "en")]
    docs = _docs(spark, rows)
    lettered = [r for r in rows if r[1] and any(c.isalpha() for c in r[1])]
    kept = corpus_pipeline.by_language(spark, docs, "")
    assert kept.columns == docs.columns
    assert _rows(kept) == Counter((i, t, 4, "x", 5, 6) for i, t, _ in lettered)
    one = corpus_pipeline.one_of_each(spark, docs, "")
    assert one.columns == docs.columns
    first = {}
    for i, t, _ in rows:  # exact copies are the only near ones here; texts without words are one group
        key = t if t and t.split() else ""
        first[key] = min([x for x in (first.get(key, None), i) if x is not None], default=None) if key in first else i
    got = one.collect()
    assert sorted((r.text or "", -1 if r.doc_id is None else r.doc_id) for r in got) == sorted((k if k else (next(r.text for r in got if not (r.text or "").split()) or ""), -1 if v is None else v) for k, v in first.items())
    assert len(got) == len(first)
    left = corpus_pipeline.without_repeats(spark, docs, "")
    assert left.columns == docs.columns
    copies = Counter(t for _, t, _ in rows)
    assert _rows(left) == Counter((i, t, 4, "x", 5, 6) for i, t, _ in rows if copies[t] == 1 or not t)


def test_stages_of_no_documents(spark):
    empty = _docs(spark, []).limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, "").count() == 0


def test_all_stages_against_brute_force(spark, tmp_path):
    from quarrel.llm import packing, simhash

    rng = random.Random(4)
    passage = _text(rng, "en", 60, "p")
    rows = []
    for i in range(24):
        lang = ("en", "de")[i % 2]
        rows.append((i, _text(rng, lang, 70, f"k{i}") + (" " + passage + " " + _text(rng, "en", 3, f"k{i}") if i in (4, 10, 18) else ""), lang))
    words = rows[7][1].split()
    rows += [(30, " ".join([*words[:40], "other", *words[41:]]), "de"), (31, rows[2][1], "en"), (2, rows[2][1], "en"), (32, "77 !", "en"), (33, None, "de"), (None, _text(rng, "en", 40, "n"), "en")]
    spark.createDataFrame([(i, t, la, "s", len(t or "")) for i, t, la in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    kept = [(i, t) for i, t, _ in rows if t and any(c.isalpha() for c in t)]
    grams = [simhash.shingles(t, 5) for _, t in kept]
    label = list(range(len(kept)))
    for _ in kept:
        for a in range(len(kept)):
            for b in range(a):
                if 5 * len(grams[a] & grams[b]) >= 4 * len(grams[a] | grams[b]):
                    label[a] = label[b] = min(label[a], label[b])
    groups = {}
    for k, (i, t) in enumerate(kept):
        groups.setdefault(label[k], []).append((i is None, i, k))
    chosen = sorted(min(g) for g in groups.values())
    kept = [kept[k] for *_, k in chosen]
    seen = Counter(tuple(t.split()[k : k + 35]) for _, t in kept for k in range(len(t.split()) - 34))
    out = []
    for i, t in kept:
        w = t.split()
        gone = {p for k in range(len(w) - 34) if seen[tuple(w[k : k + 35])] > 1 for p in range(k, k + 35)}
        if len(gone) < len(w):
            out.append((i, " ".join(x for p, x in enumerate(w) if p not in gone) if gone else t))
    encode = packing.encoder(packing.default_vocabulary())
    want = Counter()
    for i, t in out:
        at = 0
        for piece, n in enumerate(packing.cut_lengths(len(encode(t)) + 1, 1024)):
            want[(i, piece, at, n)] += 1
            at += n
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert Counter((r.doc_id, r.piece, r.start, r.length) for r in got) == want
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all(sum(n for _, n in p) <= 1024 and [o for o, _ in sorted(p)] == [sum(n for _, n in sorted(p)[:k]) for k in range(len(p))] for p in by.values())


def test_rows_of_files_have_numbers_that_do_not_move(spark, tmp_path):
    at = str(tmp_path / "docs")
    spark.range(2000).selectExpr("id % 7 AS doc_id", "cast(id AS string) AS text", "id AS _path").repartition(5).write.parquet(at)
    one = {r._path: r._row for r in corpus_pipeline.numbered(spark.read.parquet(at), "_row").collect()}
    assert len(one) == len(set(one.values())) == 2000
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "2000")
    try:
        again = corpus_pipeline.numbered(spark.read.parquet(at), "_row")
        assert again.rdd.getNumPartitions() > 5 and {r._path: r._row for r in again.collect()} == one
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)
    assert corpus_pipeline.numbered(spark.range(30).selectExpr("id AS doc_id", "'x' AS text"), "_row").select("_row").distinct().count() == 30
