"""Repeated word sequences across a corpus, found by recompression.

Words are names; rounds replace short runs and adjacent pairs by new names. Whether two neighbours merge depends on the
two alone (a bit of each name puts it in a left or a right class), and the name of a pair is a hash of its parts, so all
tasks name alike without asking each other, and equal passages are parsed alike but for a few words at either end. With
symbols of 4 words at most after the rounds (limits 2, 2, 3 and 4), equal windows of 35 words share, in the same places,
all symbols that touch their words 8 to 26, five at least.

First exchange: of each three consecutive triples of symbols the smallest is kept (a choice that equal passages share); tasks
that own a range of names tell which occur in two places. A place is a hash of the whole text and a word of it, so copies of
a text are one place. Windows without a shared triple in every five of these symbols cannot repeat. Then texts that are equal
as a whole, by the first 128 bits of their SHA-256, are folded: one of them is looked at, and the verdict on it holds for
all. Second exchange: what is left is verified window by window, by a name of 128 bits that is made of all 35 words. Each task sends a name once however often it holds it, so a passage that a third of all documents
share is as many rows as there are blocks of text.

Defined results: null and empty texts have no words; documents of fewer words than a window lose nothing; overlapping
repeats inside one document count; every row counts, so that repeated rows of a doc_id, other texts under the same doc_id
and rows without one are judged each by its own text; no documents give no rows; columns named like the results are
replaced, other names can't clash.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from hashlib import sha256
from math import ceil

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, fresh, partitions, table

WINDOW = 35
#: Most words of a symbol after the run round and after each pair round.
LIMITS = (2, 2, 3, 4)
#: Words at either end of a window that its surroundings may parse differently: 2 for the run round, limit - 1 for a pair round.
EDGE = 2 + sum(m - 1 for m in LIMITS[1:])
KGRAM, SPAN = 3, 3
BLOCK = 4 << 20
HELD = 2_000_000
BUCKET_BYTES = 64 << 20
#: A text is hot if it has more than 1 / HOT of the rows of a bucket, or of all rows over MOST_HOT: so many are told to all tasks.
HOT, MOST_HOT = 4, 1 << 17

U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


class Parsed:
    """Symbols of all texts of a block: name, first word, number of words, text."""

    def __init__(self, words: np.ndarray, doc: np.ndarray):
        self.name, self.doc = words, doc
        self.start, self.size = np.arange(len(words)), np.ones(len(words), np.int64)
        self._runs(LIMITS[0])
        for k, limit in enumerate(LIMITS[1:]):
            self._pairs(k, limit)
        n = len(self.name)
        grams = max(n - KGRAM + 1, 0)
        key = np.zeros(grams, U)
        for i in range(KGRAM):
            key = mix(key * U(0x9E3779B97F4A7C15) + self.name[i : i + grams])
        self.key = key
        spans = max(grams - SPAN + 1, 0)
        #: place of the smallest triple of each SPAN consecutive ones; -1 where these are of two texts
        self.least = np.argmin(np.lib.stride_tricks.sliding_window_view(key, SPAN), 1) + np.arange(spans) if spans else np.zeros(0, np.int64)
        width = KGRAM + SPAN - 2
        self.least[self.doc[:spans] != self.doc[width : width + spans]] = -1
        self.kept = np.unique(self.least[self.least >= 0])

    def _merge(self, first: np.ndarray) -> None:
        """Join each symbol marked in `first` with the next one."""
        at = np.flatnonzero(first)
        self.name[at] = mix(mix(self.name[at]) * U(0x9E3779B97F4A7C15) + self.name[at + 1])
        self.size[at] += self.size[at + 1]
        keep = np.ones(len(self.name), bool)
        keep[at + 1] = False
        self.name, self.doc, self.start, self.size = self.name[keep], self.doc[keep], self.start[keep], self.size[keep]

    def _runs(self, limit: int) -> None:
        """Whole runs of two equal words; longer ones stay, as windows may begin anywhere inside them."""
        assert limit == 2
        same = np.zeros(len(self.name) + 1, bool)
        if len(self.name) > 1:
            same[1:-1] = (self.name[1:] == self.name[:-1]) & (self.doc[1:] == self.doc[:-1])
        alone = same[1:-1] & ~same[:-2] & ~same[2:] if len(self.name) > 1 else np.zeros(0, bool)
        self.name = self.name.copy()
        self._merge(np.r_[alone, False] if len(self.name) else alone)

    def _pairs(self, round_: int, limit: int) -> None:
        right = mix(self.name + U(round_ + 1)) >> U(63) == 1
        if len(self.name) < 2:
            return
        first = ~right[:-1] & right[1:] & (self.doc[1:] == self.doc[:-1]) & (self.size[:-1] + self.size[1:] <= limit)
        self._merge(np.r_[first, False])


def blocks(batches: Iterator, columns: list[str]) -> Iterator[tuple[list, list[list[bytes]], dict]]:
    """Ids, words of each text and the other columns, of about BLOCK bytes at a time."""
    for b in batches:
        ids, texts = b.column("id").to_pylist(), b.column("text")
        rest = {c: b.column(c) for c in columns}
        at, size, words = 0, 0, []
        for i in range(len(ids)):
            text = (texts[i].as_py() or "").encode()
            words.append(text.split())
            size += len(text)
            if size >= BLOCK or i + 1 == len(ids):
                yield ids[at : i + 1], words, {c: v[at : i + 1] for c, v in rest.items()}
                at, size, words = i + 1, 0, []


def hashed(words: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and the row of each."""
    from itertools import chain

    from xxhash import xxh64_intdigest

    sizes = np.array([len(w) for w in words], np.int64)
    return np.fromiter(map(xxh64_intdigest, chain.from_iterable(words)), U, int(sizes.sum())), np.repeat(np.arange(len(words)), sizes)


def _follows(name: np.ndarray) -> np.ndarray:
    """Whether a name equals the one before it."""
    return np.r_[False, (name[1:] == name[:-1]).all(1)][: len(name)]


class Outbox:
    """Occurrences (name, text, place) on their way to the tasks that own the names. Names are rows of an array."""

    def __init__(self, buckets: int):
        self.buckets, self.held, self.n = buckets, [], 0

    def add(self, bucket: np.ndarray, name: np.ndarray, doc: np.ndarray, place: np.ndarray):
        self.held.append((bucket, name, doc, place))
        self.n += len(name)
        if self.n >= HELD:
            yield from self.flush()

    def flush(self):
        import pyarrow as pa

        if not self.n:
            return
        bucket, name, doc, place = (np.concatenate(x) for x in zip(*self.held, strict=True))
        self.held, self.n = [], 0
        order = np.lexsort((place, doc, *name.T[::-1], bucket))
        bucket, name, doc, place = bucket[order], name[order], doc[order], place[order]
        again = _follows(name) & np.r_[False, bucket[1:] == bucket[:-1]]
        new = ~(again & np.r_[False, (doc[1:] == doc[:-1]) & (place[1:] == place[:-1])])
        bucket, name, doc, place = bucket[new], name[new], doc[new], place[new]
        again = _follows(name) & np.r_[False, bucket[1:] == bucket[:-1]]
        twice = again | np.r_[again[1:], False]
        rows = []
        for own, known in ((~again, False), (twice, True)):
            at = np.flatnonzero(own)
            if len(at):
                order = np.lexsort((place[at], doc[at], bucket[at]))
                at = at[order]
                ends = np.r_[np.flatnonzero(np.diff(bucket[at])) + 1, len(at)]
                for lo, hi in zip(np.r_[0, ends[:-1]], ends, strict=True):
                    x = at[lo:hi]
                    rows.append((int(bucket[x[0]]), known, b"" if known else name[x].tobytes(), doc[x].tobytes(), place[x].astype(np.uint32).tobytes()))
        cols = list(zip(*rows, strict=True))
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.bool_(), pa.binary(), pa.binary(), pa.binary()), strict=True)], ["bucket", "known", "name", "doc", "place"])


SENT = "bucket int, known boolean, name binary, doc binary, place binary"


def _triples(buckets: int, window: int):
    def run(batches):
        out = Outbox(buckets)
        for ids, words, _ in blocks(batches, []):
            last = {x: i for i, x in enumerate(ids)}  # of copies, one is enough
            keep = [i for i, w in enumerate(words) if len(w) >= window and last[ids[i]] == i]
            h, row = hashed([words[i] for i in keep])
            parsed = Parsed(h, row)
            own = np.array([ids[i] for i in keep], np.int64)
            first = np.r_[0, np.cumsum([len(words[i]) for i in keep])]
            k, name = parsed.kept, parsed.key[parsed.kept]
            doc = parsed.doc[k]
            yield from out.add((name >> U(32)) % U(buckets), name.astype(np.uint32)[:, None], own[doc], parsed.start[k] - first[doc])
        yield from out.flush()

    return run


def _owned(kind: type, width: int, parts: int):
    """Which occurrences are of names that occur twice: a row for each part of the texts."""
    import pyarrow as pa

    def run(t: pa.Table) -> pa.Table:
        known = t.column("known").to_numpy(zero_copy_only=False)
        read = lambda c, as_, own: np.frombuffer(b"".join(x.as_py() for x, k in zip(t.column(c), known, strict=True) if k == own), as_)
        name = read("name", kind, False).reshape(-1, width)
        doc, place = read("doc", np.int64, False), read("place", np.uint32, False)
        order = np.lexsort((place, doc, *name.T[::-1]))
        name, doc, place = name[order], doc[order], place[order]
        new = ~(_follows(name) & np.r_[False, (doc[1:] == doc[:-1]) & (place[1:] == place[:-1])][: len(name)])
        name, doc, place = name[new], doc[new], place[new]
        again = _follows(name)
        twice = again | np.r_[again[1:], False][: len(name)]
        doc = np.concatenate([doc[twice], read("doc", np.int64, True)])
        place = np.concatenate([place[twice], read("place", np.uint32, True)])
        part = (mix(doc.view(U)) % U(parts)).astype(np.int64)
        order = np.lexsort((doc, part))
        doc, place, part = doc[order], place[order], part[order]
        first = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.zeros(0, np.int64)
        return pa.table({"part": pa.array(part[first], pa.int32()), "doc": blobs(doc, first), "place": blobs(place, first)})

    return run


def blobs(values: np.ndarray, first: np.ndarray):
    """Runs of an array, each from one of `first` to the next, as binary values."""
    import pyarrow as pa

    ends = (np.append(first, len(values)) * values.itemsize).astype(np.int64)
    large = pa.Array.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(values.tobytes())])
    return large.cast(pa.binary())


def _gathered(t):
    """Rows (id, places) of a part of the texts."""
    import pyarrow as pa

    doc = np.frombuffer(b"".join(x.as_py() for x in t.column("doc")), np.int64)
    place = np.frombuffer(b"".join(x.as_py() for x in t.column("place")), np.uint32)
    order = np.lexsort((place, doc))
    doc, place = doc[order], place[order]
    first = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]]) if len(doc) else np.zeros(0, np.int64)
    return pa.table({"id": pa.array(doc[first]), "flags": blobs(place, first)})


def places_of(flags: bytes | None) -> np.ndarray:
    return np.unique(np.frombuffer(flags or b"", np.uint32)).astype(np.int64)


def candidates(parsed: Parsed, words: int, shared: np.ndarray, window: int) -> np.ndarray:
    """Starts of the windows of one text that may repeat: all that surely lies inside is made of shared triples."""
    n = len(parsed.name)
    spans = len(parsed.least)
    if words < window or not spans:
        return np.zeros(0, np.int64)
    good = np.zeros(n, bool)
    at = np.minimum(np.searchsorted(parsed.start, shared), n - 1)
    good[at[parsed.start[at] == shared]] = True  # places of another text of the same hash are none of this one
    bad = np.r_[0, np.cumsum(~good[parsed.least])]
    p = np.arange(words - window + 1)
    symbol = np.repeat(np.arange(n), parsed.size)
    lo, hi = symbol[p + EDGE], symbol[p + window - EDGE - 1] - (KGRAM + SPAN - 2)
    return p[bad[np.minimum(hi + 1, spans)] == bad[np.minimum(lo, spans)]]


def window_hashes(h: np.ndarray, at: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes of the windows that start at `at`."""
    out = []
    for base, salt in ((0x9E3779B97F4A7C15, 1), (0xD6E8FEB86659FD93, 2)):
        x, y = mix(h + U(salt)), np.zeros(len(at), U)
        for j in range(window):
            y = y * U(base) + x[at + j]
        out.append(mix(y))
    return out[0], out[1]


def _windows(buckets: int, window: int):
    def run(batches):
        out = Outbox(buckets)
        for ids, words, rest in blocks(batches, ["flags"]):
            for doc, w, flags in zip(ids, words, rest["flags"].to_pylist(), strict=True):
                h, row = hashed([w])
                at = candidates(Parsed(h, row), len(w), places_of(flags), window)
                if len(at):
                    one, two = window_hashes(h, at, window)
                    yield from out.add(two % U(buckets), np.stack([one, two], 1), np.full(len(at), doc, np.int64), at)
        yield from out.flush()

    return run


def covered(words: int, starts: np.ndarray, window: int) -> np.ndarray:
    edge = np.zeros(words + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, np.minimum(starts + window, words), -1)
    return np.cumsum(edge)[:words] > 0


def _cleaned(window: int, columns: list[str], told: tuple[str, str], results: tuple[str, ...], texts: bool):
    import pyarrow as pa

    def run(batches):
        for b in batches:
            out = []
            for text, copies, flags in zip(b.column("text"), b.column(told[0]).to_pylist(), b.column(told[1]).to_pylist(), strict=True):
                words = (text.as_py() or "").encode().split()
                if copies > 1 and len(words) >= window:
                    gone, kept = len(words), []
                elif flags:
                    mask = covered(len(words), places_of(flags), window)
                    gone, kept = int(mask.sum()), [w for w, m in zip(words, mask, strict=True) if not m]
                else:
                    gone, kept = 0, words
                line = b" ".join(kept)
                out.append((len(words), gone, sha256(line).hexdigest(), line.decode() if texts and gone else None))
            cols = list(zip(*out, strict=True)) or [()] * 4
            own = [pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in columns], *own], [*columns, *results])

    return run


RESULTS = ("n_words", "n_removed", "kept_sha256", "kept_text")


def remove_repeats(docs: DataFrame, window: int = WINDOW, texts: bool = True, results: tuple[str, ...] = RESULTS) -> DataFrame:
    """The rows of `docs` (doc_id, text, any other columns) with n_words, n_removed, kept_sha256 and, where words were
    removed, kept_text (or the four names in `results`)."""
    if window < 2 * EDGE + 4 * (KGRAM + SPAN - 2) + 1:
        raise ValueError(f"windows of {2 * EDGE + 4 * (KGRAM + SPAN - 2) + 1} words at least")
    spark = docs.sparkSession
    docs = docs.drop(*results)
    same = F.unhex(F.substring(F.sha2(F.coalesce("text", F.lit("")), 256), 1, 32))
    thin = docs.select(F.col("doc_id").alias("doc"), "text", same.alias("same"))
    place = F.xxhash64(F.coalesce("text", F.lit("")))
    keyed = cut(thin.select("doc", "same", place.alias("place"), F.octet_length("text").alias("bytes")))
    # a text is read where its smallest doc_id is; one row for each text, with an id that is stable from here on
    texts_of = keyed.groupBy("same").agg(F.min("doc").alias("doc"), F.min("place").alias("place"), F.count(F.lit(1)).alias("copies")).withColumn("id", F.monotonically_increasing_id())
    groups = cut(texts_of)
    sums = keyed.agg(F.sum("bytes").alias("bytes"), F.count(F.lit(1)).alias("rows")).first()
    buckets = max(partitions(spark), ceil((sums.bytes or 0) / BUCKET_BYTES))

    def asked(sent: DataFrame, kind: type, width: int) -> DataFrame:
        owners = sent.groupBy("bucket").applyInArrow(_owned(kind, width, buckets), "part int, doc binary, place binary")
        return owners.groupBy("part").applyInArrow(_gathered, "id long, flags binary")

    def read(chosen: DataFrame, *more: str) -> DataFrame:
        own = chosen.select("id", F.col("same").alias("_same"), F.col("doc").alias("_doc"), *more)
        return thin.join(own.hint("shuffle_hash"), (F.col("same") == F.col("_same")) & F.col("doc").eqNullSafe(F.col("_doc"))).select("id", "text", *more)

    places = docs.select(place.alias("id"), "text")
    shared = asked(places.mapInArrow(_triples(buckets, window), SENT), np.uint32, 1).withColumnRenamed("id", "place")
    found = asked(read(groups.join(shared, "place"), "flags").mapInArrow(_windows(buckets, window), SENT), U, 2)

    copies, flags, key, also = (fresh(docs.columns, c) for c in ("_copies", "_flags", "_key", "_also"))
    most = max(sums.rows // min(HOT * buckets, MOST_HOT), 64)
    verdict = groups.join(found, "id", "left").select(F.col("same").alias(key), F.col("copies").alias(copies), F.col("flags").alias(flags))
    hot = groups.where(F.col("copies") > most).select(F.col("same").alias(also), F.col("copies").alias(fresh(docs.columns, "_many")))
    many = hot.columns[1]
    own = fresh(docs.columns, "_own")
    rows = docs.withColumn(own, same).join(F.broadcast(hot), F.col(own) == F.col(also), "left")
    # their rows meet no verdict and are dealt out by doc_id
    rows = rows.withColumn(own, F.when(F.col(many).isNull(), F.col(own)).otherwise(F.unhex(F.hex(F.xxhash64("doc_id")))))
    joined = rows.join(verdict.hint("shuffle_hash"), (F.col(own) == F.col(key)) & F.col(many).isNull(), "left")
    told = joined.select(*docs.columns, F.coalesce(many, copies, F.lit(1)).alias(copies), flags)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    run = _cleaned(window, docs.columns, (copies, flags), results, texts)
    return told.mapInArrow(run, f"{schema}, " + ", ".join(f"`{c}` {t}" for c, t in zip(results, ("long", "long", "string", "string"), strict=True)))


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), texts=False)
    return out.select("doc_id", "n_words", "n_removed", "kept_sha256")
