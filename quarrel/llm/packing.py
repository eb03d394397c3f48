"""Best-fit packing of token sequences by a grouping genetic algorithm on islands.

Texts become token ids with a closing id; longer ones are cut into full pieces, the shorter piece first. A full piece is
a sequence of its own. How the others are packed hangs on their lengths alone, and there are fewer lengths than a sequence
has places, so the algorithm works on counts: a packing is a list of patterns (how many pieces of each length a bin holds)
and how often each is used. Its size is bounded by the capacity, not by the rows, so every island sees the whole corpus.

The first individual is plain best fit decreasing, so no packing has more sequences than that. A crossover injects whole
well-filled bins of one parent into the other, drops the bins that now use up pieces twice and best-fits the displaced
pieces; mutation dissolves the worst bins. Islands are tasks; between epochs their elites go round a ring. The best packing
is laid out by ranks inside each length, counted in salted buckets: the pieces move once.

Defined results: a null or empty text is its closing id alone; repeated rows are packed as often as they occur; null ids
are packed like others; ties between packings go to the smaller island number; no documents give no rows; columns named
`sequence_id` or `offset` are replaced, other names can't clash.
"""

from __future__ import annotations

import json
import random
from collections import Counter
from collections.abc import Iterator
from math import ceil
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, fresh, ranked, table

CAPACITY, END = 1024, 2
#: Pieces of one length that a task ranks.
SHARD = 1 << 18
ISLANDS, EPOCHS, POPULATION, GENERATIONS = 6, 3, 6, 8

#: (length, how many) of a bin, the longest first; a packing counts its patterns.
Pattern = tuple[tuple[int, int], ...]
Packing = dict[Pattern, int]


def default_vocabulary() -> str:
    from quarrel import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def encoder(vocabulary: str):
    """Text to ids of a byte-level BPE given as a tokenizers file. The compiled encoder of its merge ranks gives the
    ids of the tokenizers library, several times as fast (tests compare them)."""
    import tiktoken

    with open(vocabulary, encoding="utf-8") as f:
        spec = json.load(f)
    if spec["model"]["type"] != "BPE" or spec.get("normalizer"):
        raise ValueError("a byte-level BPE without normalizer is expected")
    # the printable stand-ins of bytes in such files: printable Latin-1 stands for itself, the rest follows from 256
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte = {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in own)}
    special = {t["content"] for t in spec.get("added_tokens", [])}
    ranks = {bytes(byte[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
    pattern = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
    return tiktoken.Encoding("byte_bpe", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_to_numpy


def cut_lengths(total: int, capacity: int) -> list[int]:
    """Lengths of the pieces of a document of `total` ids: the shorter one comes first."""
    rest = total % capacity
    return [*([rest] if rest else []), *[capacity] * (total // capacity)]


def _pieces(vocabulary: str, capacity: int, end: int):
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]):
        encode = encoder(vocabulary)
        for b in batches:
            out = []
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text"), strict=True):
                ids = np.append(encode(text.as_py() or "").astype("<u4"), np.uint32(end))
                at = 0
                for piece, n in enumerate(cut_lengths(len(ids), capacity)):
                    out.append((doc, piece, at, n, crc32(ids[at : at + n].tobytes())))
                    at += n
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


def tokenize(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end: int = END) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of every document."""
    run = _pieces(vocabulary or default_vocabulary(), capacity, end)
    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


class Bins:
    """A packing under construction: bins by what they have free, the fullest that still fits found in constant time."""

    def __init__(self, capacity: int):
        self.capacity, self.by_free = capacity, [{} for _ in range(capacity + 1)]
        self.some = 0  # bit f is set if a bin has f free

    def put(self, pattern: Pattern, n: int, free: int | None = None) -> None:
        f = self.capacity - filled(pattern) if free is None else free
        self.by_free[f][pattern] = self.by_free[f].get(pattern, 0) + n
        self.some |= 1 << f

    def _add(self, pattern: Pattern, free: int, bins: int, size: int, each: int) -> None:
        """Put `each` pieces of a length into some bins of a pattern."""
        group = self.by_free[free]
        if group[pattern] > bins:
            group[pattern] -= bins
        else:
            del group[pattern]
            if not group:
                self.some &= ~(1 << free)
        self.put(with_pieces(pattern, size, each), bins, free - size * each)

    def best_fit(self, size: int, n: int) -> None:
        """The same bins as one piece after the other: a bin that takes one and has room for another is the next best."""
        while n:
            room = self.some >> size
            if not room:
                bins, last = divmod(n, self.capacity // size)
                if bins:
                    self.put(((size, self.capacity // size),), bins)
                if last:
                    self.put(((size, last),), 1)
                return
            free = size + (room & -room).bit_length() - 1
            pattern, there = next(iter(self.by_free[free].items()))
            each = free // size
            if bins := min(there, n // each):
                self._add(pattern, free, bins, size, each)
                n -= bins * each
            else:
                self._add(pattern, free, 1, size, n)
                n = 0

    def packing(self) -> Packing:
        return {p: n for group in self.by_free for p, n in group.items()}


def filled(pattern: Pattern) -> int:
    return sum(s * k for s, k in pattern)


def with_pieces(pattern: Pattern, size: int, n: int) -> Pattern:
    have = dict(pattern)
    have[size] = have.get(size, 0) + n
    return tuple(sorted(have.items(), reverse=True))


def rebuilt(kept: Packing, loose: dict[int, int], capacity: int, rng: random.Random, noise: float) -> Packing:
    """Best fit of loose pieces into kept bins and new ones, the longest first; `noise` shakes that order."""
    bins = Bins(capacity)
    for pattern, n in kept.items():
        bins.put(pattern, n)
    parts = []
    for size, n in loose.items():
        some = rng.randint(0, n) if noise and n > 1 else 0
        parts += [(size, k) for k in (some, n - some) if k]
    for size, n in sorted(parts, key=lambda x: (-x[0] * (1 + noise * rng.random()), -x[0])):
        bins.best_fit(size, n)
    return bins.packing()


def rank_of(packing: Packing, capacity: int) -> tuple[int, float]:
    """Fewer bins first, then more uneven fill: full bins besides nearly empty ones can be improved further."""
    return -sum(packing.values()), sum(n * (filled(p) / capacity) ** 2 for p, n in packing.items())


def crossover(one: Packing, two: Packing, counts: dict[int, int], capacity: int, rng: random.Random) -> Packing:
    """`one` with some well-filled bins of `two` put in whole, less its own bins whose pieces are gone then."""
    full = [p for p in two if filled(p) >= 0.98 * capacity] or list(two)
    rng.shuffle(full)
    kept, left = {}, dict(counts)

    def take(pattern: Pattern, n: int) -> None:
        n = min([n, *[left[s] // k for s, k in pattern]])
        if n > 0:
            kept[pattern] = kept.get(pattern, 0) + n
            for s, k in pattern:
                left[s] -= n * k

    for p in full[: max(1, len(full) // 3)]:
        take(p, two[p])
    for p in sorted(one, key=lambda p: (-filled(p), p)):
        take(p, one[p])
    return mutated(kept, left, capacity, rng)


def mutated(packing: Packing, loose: dict[int, int], capacity: int, rng: random.Random) -> Packing:
    """Dissolve the twentieth of the bins that are filled least, and as many of the others at random, and pack anew."""
    total = sum(packing.values())
    kept, loose = dict(packing), dict(loose)

    def dissolve(pattern: Pattern, n: int) -> None:
        kept[pattern] -= n
        if not kept[pattern]:
            del kept[pattern]
        for s, k in pattern:
            loose[s] = loose.get(s, 0) + n * k

    some = max(2, total // 20)
    for order in (sorted(packing, key=lambda p: (filled(p), p)), rng.sample(sorted(packing), len(packing))):
        left = some
        for p in order:
            if left and p in kept:
                n = min(left, kept[p])
                dissolve(p, n)
                left -= n
    return rebuilt(kept, loose, capacity, rng, 0.02)


def least_bins(sizes: list[int], capacity: int) -> int:
    return least_of(Counter(sizes), capacity)


def least_of(counts: dict[int, int], capacity: int) -> int:
    return max(ceil(sum(s * n for s, n in counts.items()) / capacity), sum(n for s, n in counts.items() if 2 * s > capacity))


def grown(counts: dict[int, int], capacity: int, seed: int, elites: list[Packing], population: int, generations: int) -> Packing:
    """The best packing of one island after some generations; never worse than its elites or plain best fit."""
    rng, bound = random.Random(seed), least_of(counts, capacity)
    bins = lambda p: sum(p.values())
    rank = lambda p: rank_of(p, capacity)
    pool = [*elites, rebuilt({}, counts, capacity, rng, 0.0)]
    while len(pool) < population and min(map(bins, pool)) > bound:
        pool.append(rebuilt({}, counts, capacity, rng, 0.1))
    pool.sort(key=rank, reverse=True)
    for _ in range(generations):
        if bins(pool[0]) <= bound:
            break
        one, two = rng.sample(pool, 2) if len(pool) > 1 else (pool[0], pool[0])
        born = [crossover(one, two, counts, capacity, rng), crossover(pool[0], one, counts, capacity, rng), mutated(pool[0], {}, capacity, rng)]
        pool = sorted([*pool, *born], key=rank, reverse=True)[: max(population, 1)]
    return pool[0]


def evolve(sizes: list[int], capacity: int, seed: int, elites: list[list[list[int]]], population: int, generations: int) -> list[list[int]]:
    """The same for pieces in memory: bins as lists of places in `sizes`."""
    def counted(bins: list[list[int]]) -> Packing:
        return dict(Counter(tuple(sorted(Counter(sizes[i] for i in b).items(), reverse=True)) for b in bins))

    best = grown(dict(Counter(sizes)), capacity, seed, [counted(e) for e in elites], population, generations)
    stock: dict[int, list[int]] = {}
    for i, s in enumerate(sizes):
        stock.setdefault(s, []).append(i)
    return [[stock[s].pop() for s, k in p for _ in range(k)] for p, n in best.items() for _ in range(n)]


def fitness(genome: list[list[int]], sizes: list[int], capacity: int) -> tuple[int, float]:
    return -len(genome), sum((sum(sizes[i] for i in b) / capacity) ** 2 for b in genome)


def _coded(packing: Packing) -> bytes:
    return json.dumps(sorted(packing.items())).encode()


def _decoded(code: bytes) -> Packing:
    return {tuple((s, k) for s, k in p): n for p, n in json.loads(code)}


def evolved(spark: SparkSession, counts: dict[int, int], capacity: int, islands: int, epochs: int, population: int, generations: int) -> Packing:
    """Islands as tasks; after each epoch every island has its own elite and that of its neighbour in the ring."""
    import pyarrow as pa

    schema = "island int, bins long, code binary"

    def run(epoch: int):
        def live(t: pa.Table) -> pa.Table:
            island = t.column("island")[0].as_py()
            elites = [_decoded(c) for c in sorted(x for x in t.column("code").to_pylist() if x is not None)]
            best = grown(counts, capacity, island * 1000 + epoch, elites, population, generations)
            return pa.table({"island": pa.array([island], pa.int32()), "bins": pa.array([sum(best.values())], pa.int64()), "code": pa.array([_coded(best)], pa.binary())})

        return live

    alive = spark.createDataFrame([(i, None) for i in range(islands)], "island int, code binary")
    for epoch in range(epochs):
        born = cut(alive.groupBy("island").applyInArrow(run(epoch), schema))
        best = born.orderBy("bins", "island").first()
        if best.bins <= least_of(counts, capacity):
            break
        ring = F.array_distinct(F.array(F.col("island"), F.pmod(F.col("island") + 1, F.lit(islands))))
        alive = born.select(F.explode(ring).alias("island"), "code")
    return _decoded(best.code)


def slots(packing: Packing) -> tuple[np.ndarray, ...]:
    """Where the pieces of each length go, by rank: sorted keys (length, first rank), and for each of these the first bin,
    the pieces of that length in a bin, and the place of the first of them."""
    used, rows, first = Counter(), [], 0
    for pattern, n in packing.items():
        at = 0
        for s, k in pattern:
            rows.append((s << 40 | used[s], first, k, at))
            used[s] += n * k
            at += s * k
        first += n
    return tuple(np.array(c, np.int64) for c in zip(*sorted(rows), strict=True)) if rows else (np.zeros(0, np.int64),) * 4


def pack(pieces: DataFrame, capacity: int = CAPACITY, shard_size: int = SHARD, islands: int = ISLANDS, population: int = POPULATION, generations: int = GENERATIONS, epochs: int = EPOCHS) -> DataFrame:
    """Add sequence_id and offset to rows with a length of 1 to `capacity`."""
    import pyarrow as pa

    spark = pieces.sparkSession
    pieces = pieces.drop("sequence_id", "offset")
    columns, item, place = pieces.columns, fresh(pieces.columns, "_item"), fresh(pieces.columns, "_place")
    named = cut(pieces.withColumn(item, F.monotonically_increasing_id()))
    # at most as many rows as a sequence has places
    counts = {int(r.length): r.n for r in named.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    if any(not 0 < s <= capacity for s in counts):
        raise ValueError(f"lengths of 1 to {capacity} expected")
    counts.pop(capacity, None)
    packing = evolved(spark, counts, capacity, islands, epochs, population, generations) if counts else {}
    key, first, each, start = slots(packing)
    bins = sum(packing.values())

    def lay_out(batches):
        for b in batches:
            length, rank = (b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", place))
            own = np.searchsorted(key, length << 40 | rank, "right") - 1
            nth = rank - (key[own] & ((1 << 40) - 1))
            made = [pa.array(first[own] + nth // each[own]), pa.array(start[own] + nth % each[own] * length)]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in columns], *made], [*columns, "sequence_id", "offset"])

    whole = named.where(F.col("length") == capacity).select(*columns, (F.col(item) + bins).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    salts = max(1, ceil(max(counts.values(), default=0) / shard_size))
    lined = ranked(named.where(F.col("length") < capacity), ["length"], [item], place, [item], salts).drop(item)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    return lined.mapInArrow(lay_out, f"{fields}, sequence_id long, offset long").unionByName(whole)


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(tokenize(table(spark, sf_dir, "documents")))
