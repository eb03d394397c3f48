"""SimHash near-duplicates with BK-trees.

Fingerprints are 64 majority bits over hashed word shingles. Equal fingerprints are folded first; the distinct ones are
sharded so that any two within the radius meet in a shard (they must agree on `blocks - radius` of `blocks` bit blocks),
a BK-tree is built in every shard (children keyed by Hamming distance to their parent) and each member is looked up in
it, following only edges within the radius of its own distance. Shards that are too large for one task are looked up by
several, each with the tree and its own slice of the queries. Tasks return a spanning forest, never all pairs; components
are then found by contraction.

Defined results: null and empty texts have fingerprint 0 and link like any other; a text shorter than a shingle is one
shingle; repeated rows of one doc_id are one document; no documents give no rows.
"""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction
from itertools import combinations
from math import ceil, comb, log2

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, cut, kept_only, local_components, long_of, stored, table

#: Members of a shard's tree that one task looks up.
SLICE = 4096
#: Pairs of query and node that are looked at together.
FRONTIER = 1 << 20
#: Bands of so many least hashes each: two sets of Jaccard 0.8 share one with 1 - (1 - 0.8 ** 4) ** 16 = 0.9998.
BANDS, ROWS = 16, 4
SALTS = np.random.default_rng(5).integers(0, 1 << 64, BANDS * ROWS, np.uint64)
#: Bits in which majorities over two sets of Jaccard 0.8 differ at most: 9.7 on average, 12 for sets of 4 and 5 shingles.
FAR = 24
#: Members of a shard of unlike texts, and their shingles, in a slice: a task holds two slices. So many are looked up at a time.
ASKED, HELD_SHINGLES, AT_ONCE = 1024, 1 << 21, 128
#: Least hashes, of BANDS * ROWS, in which sets of Jaccard 0.8 agree at least: 51 on average, fewer than 36 once in 100 000 pairs.
AGREE = 36


def _bits(hashes: np.ndarray) -> int:
    n = len(hashes)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 4096):
        ones += np.unpackbits(hashes[at : at + 4096].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.uint64)[0])


def fingerprint_of(text: str | None, words: int, seed: int) -> int:
    from xxhash import xxh64_intdigest as h

    parts = (text or "").encode().lower().split()
    if not parts:
        return 0
    if len(parts) <= words:
        return h(b" ".join(parts), seed)
    line = b" ".join(parts)
    ends = np.cumsum([len(p) + 1 for p in parts]) - 1
    stops = ends[words - 1 :].tolist()
    starts = [0, *(ends[: len(ends) - words] + 1).tolist()]
    return _bits(np.fromiter((h(line[a:b], seed) for a, b in zip(starts, stops, strict=True)), np.uint64, len(stops)))


def fingerprint(text: Column, words: int = 4, seed: int = 42) -> Column:
    """64-bit SimHash, as a signed long, of A-Z-folded words split at ASCII white space."""

    @F.arrow_udf("long")
    def run(column):
        import pyarrow as pa

        return pa.array(long_of(np.array([fingerprint_of(x.as_py(), words, seed) for x in column], np.uint64)), pa.int64())

    return run(text)


def scheme(n: int, radius: int, most: int = 128) -> tuple[int, int]:
    """Blocks and how many of them must agree: fewest shards a member, with about `most` unrelated members a shard."""
    for blocks in range(radius + 1, 17):
        agree = blocks - radius
        if n / 2 ** (64 * agree / blocks) <= most or comb(blocks + 1, radius) > 200:
            return blocks, agree
    return 16, 16 - radius


def shards(nodes: DataFrame, blocks: int, agree: int) -> DataFrame:
    """One row for each member and shard: (shard long, fp long, rep long)."""
    edges = [64 * i // blocks for i in range(blocks + 1)]
    keys = []
    for k, chosen in enumerate(combinations(range(blocks), agree)):
        mask = sum(((1 << edges[i + 1]) - (1 << edges[i])) for i in chosen)
        keys.append(F.xxhash64(F.lit(k), F.col("fp").bitwiseAND(F.lit(mask - (1 << 64) if mask >> 63 else mask))))
    return nodes.select("fp", "rep", F.explode(F.array(*keys)).alias("shard"))


def forest(fp: np.ndarray, tree: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """BK-trees of all shards at once. Returns the root of each member's tree and, sorted by parent * 65 + distance,
    these keys and the children. A level at a time: the first member of each group is the node, the rest go by distance."""
    root, keys, kids = np.zeros(len(fp), np.int64), [], []
    left, group, above, level = np.arange(len(fp)), tree, None, 0
    while len(left):
        order = np.argsort(group, kind="stable")
        left, group = left[order], group[order]
        above = above[order] if above is not None else None
        first = np.r_[True, group[1:] != group[:-1]]
        node = left[np.flatnonzero(first)][np.cumsum(first) - 1]
        if above is None:
            root[left] = node
        else:
            keys.append(above[first])
            kids.append(left[first])
        rest = ~first
        dist = np.bitwise_count(fp[left[rest]] ^ fp[node[rest]]).astype(np.int64)
        left, above = left[rest], node[rest] * 65 + dist
        group = above
        level += 1
    key = np.concatenate(keys) if keys else np.zeros(0, np.int64)
    kid = np.concatenate(kids) if kids else np.zeros(0, np.int64)
    order = np.argsort(key, kind="stable")
    return root, key[order], kid[order]


def look_up(fp: np.ndarray, queries: np.ndarray, root: np.ndarray, key: np.ndarray, kid: np.ndarray, radius: int, wanted: Callable | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (query, member) within the radius, each query in its own tree; only those that `wanted` lets pass."""
    found_a, found_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    stack = [(queries[i : i + FRONTIER // 8], root[queries[i : i + FRONTIER // 8]]) for i in range(0, len(queries), FRONTIER // 8)]
    while stack:
        q, node = stack.pop()
        if len(q) > FRONTIER:
            stack += [(q[i : i + FRONTIER // 4], node[i : i + FRONTIER // 4]) for i in range(0, len(q), FRONTIER // 4)]
            continue
        d = np.bitwise_count(fp[q] ^ fp[node]).astype(np.int64)
        hit = (d <= radius) & (q != node)
        if wanted is not None:
            hit &= wanted(q, node)
        if hit.any():
            found_a.append(q[hit])
            found_b.append(node[hit])
        lo = np.searchsorted(key, node * 65 + np.maximum(d - radius, 0), "left")
        hi = np.searchsorted(key, node * 65 + np.minimum(d + radius, 64), "right")
        n = hi - lo
        if total := int(n.sum()):
            at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(total)
            stack.append((np.repeat(q, n), kid[at]))
            if len(found_a) > 64:
                pair = np.unique(np.stack([np.concatenate(found_a), np.concatenate(found_b)]), axis=1)
                found_a, found_b = [pair[0]], [pair[1]]
    return np.concatenate(found_a), np.concatenate(found_b)


def _by_shard(flush: Callable, columns: tuple[str, ...], most: Callable = lambda held: sum(len(h["fp"]) for h in held) >= 20_000):
    """Rows that come sorted by shard and salt, to `flush` (an iterator of batches) by whole slices."""

    def run(batches):
        held: list[dict[str, np.ndarray]] = []
        for batch in batches:
            if not len(batch):
                continue
            held.append({c: batch.column(c).to_numpy(zero_copy_only=False) for c in columns})
            if most(held):
                part = {c: np.concatenate([h[c] for h in held]) for c in held[0]}
                last = (part["shard"] == part["shard"][-1]) & (part["salt"] == part["salt"][-1])
                done = int(np.flatnonzero(~last)[-1]) + 1 if (~last).any() else 0
                if done:
                    yield from flush({c: v[:done] for c, v in part.items()})
                held = [{c: v[done:] for c, v in part.items()}]
        if held:
            yield from flush({c: np.concatenate([h[c] for h in held]) for c in held[0]})

    return run


def _search(radius: int):
    import pyarrow as pa

    def flush(part: dict[str, np.ndarray]):
        fp, tree = part["fp"].view(np.uint64), part["shard"]
        group = np.cumsum(np.r_[True, (tree[1:] != tree[:-1]) | (part["salt"][1:] != part["salt"][:-1])]) - 1
        a, b = look_up(fp, np.flatnonzero(part["asks"]), *forest(fp, group), radius)
        label = local_components(a, b, len(fp))
        own = np.flatnonzero(label != np.arange(len(fp)))
        rep = part["rep"]
        yield pa.RecordBatch.from_arrays([pa.array(rep[own]), pa.array(rep[label[own]])], ["a", "b"])

    return _by_shard(flush, ("shard", "salt", "fp", "rep", "asks"))


def links(nodes: DataFrame, radius: int = 4, n: int | None = None) -> DataFrame:
    """A spanning forest (a long, b long) of the graph in which nodes (fp long, rep long) within the radius are linked."""
    n = nodes.count() if n is None else n
    members = shards(nodes, *scheme(max(n, 2), radius))
    sizes = members.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).where("n > 1").withColumn("slices", F.ceil(F.col("n") / SLICE).cast("int"))
    members = members.join(sizes, "shard").withColumn("own", F.pmod(F.xxhash64("fp"), F.col("slices").cast("long")).cast("int"))
    dealt = members.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("slices") - 1))).withColumn("asks", F.col("salt") == F.col("own"))
    dealt = dealt.select("shard", "salt", "fp", "rep", "asks").repartition("shard", "salt").sortWithinPartitions("shard", "salt", "fp")
    return dealt.mapInArrow(_search(radius), "a long, b long")


def near_duplicates(docs: DataFrame, radius: int = 4, words: int = 4, seed: int = 42) -> DataFrame:
    """(doc_id, fp long, component_id): smallest doc_id that links of at most `radius` bits reach."""
    ids = cut(docs.select("doc_id", fingerprint(F.col("text"), words, seed).alias("fp")))
    nodes = cut(ids.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    found = components(links(nodes, radius))
    named = nodes.join(found, nodes.rep == found.v, "left").select(F.col("fp").alias("_fp"), F.coalesce("component", "rep").alias("component_id"))
    return ids.join(named, F.col("fp") == F.col("_fp"), "left").select("doc_id", "fp", "component_id")


def sketch_of(text: str | None, words: int, seed: int) -> tuple[int, int, int, list[int], bytes]:
    """Hash of the set of shingles, its size, majority bits of the set, the hash of each band of least hashes, and the
    last byte of each least hash."""
    from xxhash import xxh64_intdigest as h

    h_set = np.unique(np.fromiter((h(g, seed) for g in shingles(text, words)), np.uint64))
    if not len(h_set):
        return 0, 0, 0, [0] * BANDS, bytes(BANDS * ROWS)
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(h_set), 1024):
        x = (h_set[at : at + 1024, None] ^ SALTS[None]) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xD6E8FEB86659FD93)
        np.minimum(least, x.min(0), out=least)
    bands = [h(b.tobytes(), k) for k, b in enumerate(least.reshape(BANDS, ROWS))]
    return h(h_set.tobytes(), seed), len(h_set), _bits(h_set), bands, least.astype(np.uint8).tobytes()


def shingles(text: str | None, words: int) -> set[bytes]:
    """Distinct word shingles; a shorter text is one, a text without words has none."""
    parts = (text or "").encode().lower().split()
    if len(parts) <= words:
        return {b" ".join(parts)} if parts else set()
    return {b" ".join(parts[i : i + words]) for i in range(len(parts) - words + 1)}


def sketch(text: Column, words: int, seed: int) -> Column:
    """Struct (own long, size long, fp long, bands array<long>, least binary) of `sketch_of`."""

    @F.arrow_udf("struct<own:long,size:long,fp:long,bands:array<long>,least:binary>")
    def run(column):
        import pyarrow as pa

        own, size, fp, bands, least = zip(*[sketch_of(x.as_py(), words, seed) for x in column], strict=True) if len(column) else ([],) * 5
        signed = lambda v: pa.array(long_of(np.array(v, np.uint64)), pa.int64())
        flat = signed([x for b in bands for x in b])
        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(bands) + 1) * BANDS, pa.int32()), flat)
        made = [signed(own), pa.array(size, pa.int64()), signed(fp), lists, pa.array(least, pa.binary())]
        return pa.StructArray.from_arrays(made, ["own", "size", "fp", "bands", "least"])

    return run(text)


def alike(a: Column, b: Column, words: int, least: float) -> Column:
    """Whether the shingle sets of two texts have a Jaccard similarity of `least` or more, by the shingles themselves."""
    num, den = Fraction(str(least)).as_integer_ratio()

    @F.arrow_udf("boolean")
    def run(left, right):
        import pyarrow as pa

        held, out = (None, set()), []
        for x, y in zip(left, right, strict=True):
            x, y = x.as_py(), y.as_py()
            if held[0] != y:
                held = (y, shingles(y, words))
            one, two = shingles(x, words), held[1]
            both = len(one & two)
            out.append(both * den >= num * (len(one) + len(two) - both))
        return pa.array(out, pa.bool_())

    return run(a, b)


def shingle_set(text: Column, words: int, seed: int) -> Column:
    """64-bit hashes of a text's distinct shingles."""

    @F.arrow_udf("binary")
    def run(column):
        import pyarrow as pa
        from xxhash import xxh64_intdigest as h

        return pa.array([np.unique(np.fromiter((h(g, seed) for g in shingles(x.as_py(), words)), np.uint64)).tobytes() for x in column], pa.binary())

    return run(text)


def _joins(radius: int, least: float):
    """Links that join different groups of two slices of a shard, one for each two groups at most.

    A BK-tree gives the texts within the radius; those whose sizes and least hashes allow `least` are compared by their
    shingle sets. Groups grow while the slices are looked up, and what is one group already isn't compared."""
    import pyarrow as pa

    num, den = Fraction(str(least)).as_integer_ratio()

    def tile(part: dict[str, np.ndarray]):
        fp, own, size, rep = part["fp"].view(np.uint64), part["own"], part["size"], part["rep"]
        label = np.unique(part["label"], return_inverse=True)[1]
        marks = np.frombuffer(b"".join(part["least"].tolist()), np.uint8).reshape(-1, BANDS * ROWS)
        stops = np.cumsum([len(x) // 8 for x in part["set"]])
        starts = np.r_[0, stops[:-1]]
        # every text here has a shingle, so that no sum below is over an empty range
        known, place = np.unique(np.frombuffer(b"".join(part["set"].tolist()), np.uint64), return_inverse=True)
        inside = np.zeros(len(known), bool)
        one, low = part["lo"][0] == part["hi"][0], part["lo"][0]

        def wanted(q, node):
            ok = label[q] != label[node]
            if not one:
                ok &= own[q] != own[node]
            ok &= np.minimum(size[q], size[node]) >= least * np.maximum(size[q], size[node]) - 1e-6
            at = np.flatnonzero(ok)
            for i in range(0, len(at), FRONTIER // 16):
                x = at[i : i + FRONTIER // 16]
                ok[x] = (marks[q[x]] == marks[node[x]]).sum(1) >= AGREE
            return ok

        asks, trees = np.flatnonzero(own == low), forest(fp, np.zeros(len(fp), np.int64))
        for i in range(0, len(asks), AT_ONCE):
            a, b = look_up(fp, asks[i : i + AT_ONCE], *trees, radius, wanted)
            if not len(a):
                continue
            order = np.argsort(a, kind="stable")
            a, b = a[order], b[order]
            first = np.flatnonzero(np.r_[True, a[1:] != a[:-1]])
            for at, end in zip(first, np.r_[first[1:], len(a)], strict=True):
                q, c = a[at], b[at:end]
                c = np.unique(c[label[c] != label[q]])
                if not len(c):
                    continue
                inside[place[starts[q] : stops[q]]] = True
                lengths = stops[c] - starts[c]
                first_of = np.r_[0, np.cumsum(lengths)[:-1]]
                which = np.arange(int(lengths.sum())) + np.repeat(starts[c] - first_of, lengths)
                both = np.add.reduceat(inside[place[which]].astype(np.int64), first_of)
                inside[place[starts[q] : stops[q]]] = False
                c = c[both * den >= num * (size[q] + size[c] - both)]
                groups, of = np.unique(label[c], return_index=True)
                if len(groups):
                    yield np.full(len(of), rep[q]), rep[c[of]]
                    label[np.isin(label, groups)] = label[q]

    def flush(part: dict[str, np.ndarray]):
        key = ("shard", "lo", "hi")
        new = np.flatnonzero(np.r_[True, np.any([part[c][1:] != part[c][:-1] for c in key], axis=0)])
        for at, end in zip(new, np.r_[new[1:], len(part["fp"])], strict=True):
            for a, b in tile({c: v[at:end] for c, v in part.items()}):
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])

    def most(held):
        return sum(int(h["size"].sum()) for h in held) >= 2 * HELD_SHINGLES or sum(len(h["fp"]) for h in held) >= 20_000

    return _by_shard(flush, ("shard", "salt", "lo", "hi", "fp", "rep", "own", "size", "label", "least", "set"), most)


def similar_groups(docs: DataFrame, least: float = 0.8, words: int = 5, seed: int = 42) -> DataFrame:
    """`_similar_groups`, stored, without the tables that were needed on the way."""
    return kept_only(docs.sparkSession, lambda: _similar_groups(docs, least, words, seed))


def _similar_groups(docs: DataFrame, least: float, words: int, seed: int) -> DataFrame:
    """(key, component): groups that pairs of a shingle Jaccard of `least` or more link, for `docs` (key long, text) with
    unique keys that repeat from run to run. The component is the smallest key.

    Texts of one shingle set are folded first. Those that share a band of least hashes meet in a shard. Each is compared
    with the smallest key of a shard; only what this leaves apart is looked up in BK-trees. A large shard is dealt out by
    pairs of its slices, and tasks compare the shingle sets that come along, so that they hand on the links that join
    groups and never all pairs. A pair counts only when its shingles themselves say so, thus nothing is linked wrongly;
    what is missed lies in bands, radius and least hashes alone (0.02 % of pairs at 0.8 share none of 16 bands of 4).
    """
    made = docs.select("key", sketch(F.col("text"), words, seed).alias("s"))
    rows = stored(made.select("key", "s.*"))
    nodes = stored(rows.groupBy("own", "size").agg(F.min_by(F.struct("key", "fp", "bands", "least"), "key").alias("n")).select("own", "size", "n.*").withColumnRenamed("key", "rep"))
    members = nodes.where("size > 0").select("rep", "fp", "size", F.posexplode("bands").alias("k", "band")).select("rep", "fp", "size", F.xxhash64("k", "band").alias("shard"))
    shared = members.groupBy("shard").agg(F.min(F.struct("rep", "fp", "size")).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select("shard", "first")
    live = stored(members.join(shared, "shard"))
    near = F.bit_count(F.col("fp").bitwiseXOR(F.col("first.fp"))) <= FAR
    fits = F.least("size", "first.size") >= F.lit(least) * F.greatest("size", "first.size") - 1e-6
    star = live.where(near & fits & (F.col("rep") != F.col("first.rep"))).groupBy("rep").agg(F.min("first.rep").alias("b")).select(F.col("rep").alias("a"), "b")
    texts = stored(docs.join(live.select(F.col("rep").alias("key")).distinct().hint("shuffle_hash"), "key", "left_semi").select("key", "text"))

    def checked(pairs: DataFrame) -> DataFrame:
        x = pairs.join(texts.select(F.col("key").alias("a"), F.col("text").alias("_x")), "a").join(texts.select(F.col("key").alias("b"), F.col("text").alias("_y")), "b")
        return stored(x.where(alike(F.col("_x"), F.col("_y"), words, least)).select("a", "b"))

    sure = checked(star)
    label = components(sure)
    named = live.select("shard", "rep", "fp", "size").join(label, live.rep == label.v, "left").select("shard", "rep", "fp", "size", F.coalesce("component", "rep").alias("label"))
    slices = F.ceil(F.greatest(F.count(F.lit(1)) / ASKED, F.sum("size") / HELD_SHINGLES)).cast("int")
    apart = named.groupBy("shard").agg(F.min("label").alias("low"), F.max("label").alias("high"), slices.alias("slices")).where("low < high").select("shard", "slices")
    ask = named.join(apart, "shard").withColumn("own", F.pmod(F.xxhash64("rep"), F.col("slices").cast("long")).cast("int"))
    asked = ask.select("rep").distinct().join(texts, F.col("rep") == F.col("key")).select("rep", shingle_set(F.col("text"), words, seed).alias("set"))
    ask = ask.join(asked.join(nodes.select("rep", "least"), "rep").hint("shuffle_hash"), "rep")
    dealt = ask.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("slices") - 1))).withColumn("lo", F.least("own", "other")).withColumn("hi", F.greatest("own", "other"))
    dealt = dealt.withColumn("salt", F.col("lo").cast("long") * (1 << 31) + F.col("hi")).select("shard", "salt", "lo", "hi", "fp", "rep", "own", "size", "label", "least", "set")
    dealt = dealt.repartition("shard", "salt").sortWithinPartitions("shard", "salt", "fp")
    more = stored(dealt.mapInArrow(_joins(FAR, least), "a long, b long").distinct())
    found = components(sure.union(checked(more)))
    whole = nodes.join(found, nodes.rep == found.v, "left").select("own", "size", F.coalesce("component", "rep").alias("component"))
    return rows.select("key", "own", "size").join(whole, ["own", "size"]).select("key", "component")


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
