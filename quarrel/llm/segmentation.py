"""Sampled SentencePiece segmentations without replacement: Gumbel top-k by perturbed A* search over the lattice.

A text's lattice has a node for each place in each of its chunks (pieces don't cross the start of a run of spaces) and an
edge for each piece; backward sums turn piece weights into probabilities of edges. Perturbed log probabilities are drawn
top down: a set of segmentations holds the maximum of its members, one member is drawn to carry it, and what is left,
split by the place where it departs from that member, gets maxima that are cut off there. The best set is opened next, so
the k-th segmentation emitted has the k-th largest perturbed value of all, and all are distinct. The next best value is the
threshold of the inclusion scores.

Many texts of a block are searched in step. Random numbers are hashes of seed, row key, round and place, so a row's
samples don't depend on its neighbours. Piece weights: the vocabulary gives ranks, whose Zipf law is taken as weight.

Defined results: null and empty texts have one segmentation, without pieces; a text with fewer than k segmentations gives
those it has, with inclusion 1; characters without a piece become byte pieces; repeated rows of a key sample alike.
"""

from __future__ import annotations

import re
from functools import lru_cache
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .common import table

SAMPLES = 3
SEED = 1
#: Characters of text whose chunks share a lattice, and that are searched in step.
BLOCK, TOGETHER = 3 << 20, 1 << 19
#: Places of a new sample whose departing sets are told apart at once; all later ones are one set until it is the best.
NEAR = 64
SPACE = "▁"
U = np.uint64
STEP = U(0xD6E8FEB86659FD93)
_CHUNK = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")


def default_model() -> str:
    from quarrel import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _hash(x: np.ndarray, *parts) -> np.ndarray:
    with np.errstate(over="ignore"):
        for p in parts:
            x = _mix((np.asarray(p).astype(U) + U(0x632BE59BD9B4E019)) * U(0x9E3779B97F4A7C15) ^ x)
    return x


def _unit(x: np.ndarray) -> np.ndarray:
    return ((x >> U(12)).astype(np.float64) + 0.5) * 2.0**-52


def _uniform(*parts) -> np.ndarray:
    """Numbers in (0, 1) that hang on the parts alone."""
    return _unit(_hash(U(0x9E3779B97F4A7C15), *parts))


def _uniform_one(*parts) -> float:
    """The same number for single parts, without arrays."""
    x, mask = 0x9E3779B97F4A7C15, 0xFFFFFFFFFFFFFFFF
    for p in parts:
        x ^= ((int(p) + 0x632BE59BD9B4E019) * 0x9E3779B97F4A7C15) & mask
        x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & mask
        x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & mask
        x ^= x >> 31
    return ((x >> 12) + 0.5) * 2.0**-52


class Vocabulary:
    """Pieces with log weights, looked up for all substrings at once by rolling hashes of code points."""

    def __init__(self, pieces: list[tuple[str, int, float]], byte_ids: list[int], byte_weight: float):
        self.byte_ids, self.byte_weight = np.array(byte_ids, np.int64), byte_weight
        spelled = {i: p.encode() for p, i, _ in pieces} | {i: bytes([b]) for b, i in enumerate(byte_ids)}
        #: bytes that each id stands for
        self.spelled = np.empty(max(spelled, default=0) + 1, object)
        self.spelled[list(spelled)] = list(spelled.values())
        self.longest = max((len(p) for p, _, _ in pieces), default=1)
        keys, starts = self._keys([p for p, _, _ in pieces])
        order = np.argsort(keys)
        self.keys, self.ids, self.weights = keys[order], np.array([i for _, i, _ in pieces], np.int32)[order], np.array([w for _, _, w in pieces])[order]
        if (self.keys[1:] == self.keys[:-1]).any():
            raise ValueError("two pieces of one hash")
        # a slot for each value of a key's top bits: the first piece there, or -1; other pieces of the slot follow it
        top, first, many = np.unique((self.keys >> U(44)).astype(np.int64), return_index=True, return_counts=True)
        self.slot = np.full(1 << 20, -1, np.int32)
        self.slot[top] = first
        self.deepest = int(many.max(initial=1))
        #: may a longer piece start like this?
        self.open = np.zeros(1 << 23, bool)
        self.open[(starts >> U(41)).astype(np.int64)] = True

    def find(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of the keys are pieces, and the pieces' places."""
        place = self.slot[(key >> U(44)).astype(np.int64)]
        some = np.flatnonzero(place >= 0)
        place, key = place[some], key[some]
        hit = self.keys[place] == key
        for more in range(1, self.deepest):
            miss = np.flatnonzero(~hit)
            if not len(miss):
                break
            at = np.minimum(place[miss] + more, len(self.keys) - 1)
            same = self.keys[at] == key[miss]
            place[miss[same]] = at[same]
            hit[miss[same]] = True
        return some[hit], place[hit]

    def spells(self, ids: np.ndarray, text: bytes) -> bool:
        """Do the pieces, end to end, have exactly these bytes?"""
        return b"".join(self.spelled[ids].tolist()) == text

    def _keys(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Keys of the pieces, and of all their proper starts."""
        size = np.array([len(p) for p in pieces], np.int64)
        points = self.point(np.frombuffer("".join(pieces).encode("utf-32-le", "surrogatepass"), np.uint32))
        at, h, keys, starts = np.cumsum(size) - size, np.zeros(len(pieces), U), np.zeros(len(pieces), U), [np.zeros(0, U)]
        live = np.arange(len(pieces))
        for n in range(1, self.longest + 1):
            live = live[size[live] >= n]
            h[live] = h[live] * STEP + points[at[live] + n - 1]
            key, whole = _mix(h[live] + U(n)), size[live] == n
            keys[live[whole]] = key[whole]
            starts.append(key[~whole])
        return keys, np.concatenate(starts)

    @staticmethod
    def point(code: np.ndarray) -> np.ndarray:
        return _mix(code.astype(U) + U(1))


@lru_cache(2)
def load(path: str):
    """The processor and its vocabulary."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = sp.get_piece_size()
    plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
    rank = {i: r for r, i in enumerate(sorted(plain, key=lambda i: -sp.get_score(i)))}
    total = np.log(sum(1 / (r + 3) for r in range(n)))
    weights = [(sp.id_to_piece(i), i, -np.log(rank[i] + 3) - total) for i in plain]
    byte_ids = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
    return sp, Vocabulary(weights, byte_ids, -np.log(n + 3) - total)


class Lattice:
    """Lattices of distinct chunks, side by side: nodes, edges by node, probabilities of edges."""

    def __init__(self, chunks: list[str], vocabulary: Vocabulary):
        sizes = np.array([len(c) for c in chunks], np.int64)
        code = np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        chunk = np.repeat(np.arange(len(chunks)), sizes)
        node = (np.arange(len(code)) + chunk).astype(np.int32)
        self.first = (np.cumsum(sizes + 1) - (sizes + 1)).astype(np.int32)
        self.last = (self.first + sizes).astype(np.int32)
        left = (self.last[chunk] - node).astype(np.int32) if len(code) else np.zeros(0, np.int32)
        points = Vocabulary.point(code)
        h, at, room = np.zeros(len(code), U), np.arange(len(code), dtype=np.int32), left
        froms, tos, ids, weights = [], [], [], []
        single = np.zeros(len(code), bool)
        for n in range(1, vocabulary.longest + 1):
            if not len(at):
                break
            h = h * STEP + points[at + np.int32(n - 1)]
            key = _mix(h + U(n))
            some, place = vocabulary.find(key)
            some = at[some]
            froms.append(node[some])
            tos.append(node[some] + np.int32(n))
            ids.append(vocabulary.ids[place])
            weights.append(vocabulary.weights[place])
            if n == 1:
                single[some] = True
            longer = np.flatnonzero(vocabulary.open[(key >> U(41)).astype(np.int64)] & (room > n))
            at, h, room = at[longer], h[longer], room[longer]
        odd = np.flatnonzero(~single)
        width = 1 + (code[odd] > 0x7F) + (code[odd] > 0x7FF) + (code[odd] > 0xFFFF)
        froms.append(node[odd])
        tos.append(node[odd] + np.int32(1))
        ids.append((-1 - code[odd]).astype(np.int32))  # stands for the bytes of this character
        weights.append(vocabulary.byte_weight * width)
        a, b, i, w = (np.concatenate(x) for x in (froms, tos, ids, weights))
        self.nodes = int(self.last[-1]) + 1 if len(chunks) else 0
        to_go = np.zeros(self.nodes, np.int32)
        to_go[node] = left
        # ends first, so that all backward sums of a step are known; long pieces first, as a draw mostly takes one of these
        order = np.argsort((to_go[a].astype(np.int64) * (self.nodes + 1) + a) * 64 + (63 - np.minimum(b - a, 63)))
        self.source, self.target, self.id = a[order], b[order], i[order]
        self._probabilities(w[order], to_go)

    def _probabilities(self, w: np.ndarray, to_go: np.ndarray) -> None:
        back, self.log_p, p = np.zeros(self.nodes), np.zeros(len(w)), np.zeros(len(w))
        ends = np.cumsum(np.bincount(to_go[self.source], minlength=1))
        for r in range(1, len(ends)):
            e = slice(int(ends[r - 1]), int(ends[r]))
            source = self.source[e]
            if not len(source):
                continue
            value = w[e] + back[self.target[e]]
            new = np.flatnonzero(np.concatenate([[True], source[1:] != source[:-1]]))
            top, size = np.maximum.reduceat(value, new), np.diff(np.append(new, len(source)))
            value -= np.repeat(top, size)
            each = np.exp(value)
            all_ = np.add.reduceat(each, new)
            log_all = np.log(all_)
            back[source[new]] = top + log_all
            self.log_p[e] = np.minimum(value - np.repeat(log_all, size), 0.0)
            p[e] = each / np.repeat(all_, size)
        new = np.flatnonzero(np.concatenate([[True], self.source[1:] != self.source[:-1]])) if len(w) else np.zeros(0, np.int64)
        degree = np.diff(np.append(new, len(w)))
        self.begin, self.end = np.zeros(self.nodes, np.int32), np.zeros(self.nodes, np.int32)
        self.begin[self.source[new]], self.end[self.source[new]] = new, new + degree
        self.log_p[new[degree == 1]] = 0.0
        sums = np.cumsum(p)
        self.up_to = sums - np.repeat(np.where(new > 0, sums[new - 1], 0.0), degree)
        self.up_to[new + degree - 1] = 1.0

    def log_rest(self, edges: np.ndarray) -> np.ndarray:
        """Log probabilities of leaving a node by another edge; -inf where there is none."""
        with np.errstate(divide="ignore"):
            return np.log(-np.expm1(self.log_p[edges]))

    def walk(self, node: np.ndarray, last: np.ndarray, u) -> tuple[np.ndarray, np.ndarray]:
        """Random paths of all walkers to their last nodes: edges, and the walker of each, in order of walker and step."""
        taken, walkers, live, step = [], [], np.flatnonzero(node < last), 0
        steps, node, last = np.zeros(len(node), np.int64), node[live], last[live]
        while len(live):
            e, draw = self.begin[node], u(live, step)
            on = np.flatnonzero(self.up_to[e] <= draw)
            while len(on):
                e[on] += 1
                on = on[self.up_to[e[on]] <= draw[on]]
            taken.append(e)
            walkers.append(live)
            node = self.target[e]
            more = np.flatnonzero(node < last)
            live, node, last = live[more], node[more], last[more]
            step += 1
        for live in walkers:
            steps[live] += 1
        begin = np.cumsum(steps) - steps
        edges = np.zeros(int(steps.sum()), np.int32)
        for step, (e, live) in enumerate(zip(taken, walkers, strict=True)):
            edges[begin[live] + step] = e
        return edges, np.repeat(np.arange(len(steps)), steps)


def _cut_off(place: np.ndarray, top: np.ndarray, u: np.ndarray) -> np.ndarray:
    """Gumbel variates of the given locations that stay below `top`."""
    return -np.logaddexp(-top, np.log(-np.log(u)) - place)


def _departure(lattice: Lattice, sample, at: int, value: float, key, round_: int, seed: int, open_: list, of: int, most: int) -> int:
    """Where the best member of the set that departs from `sample` at `at` or later departs; the set's other parts go to
    `open_`, with maxima below its own (the `most` best; no more are ever opened)."""
    edges = sample.edges[at:]
    into = lattice.log_p[sample.edges[:at]].sum() + np.cumsum(lattice.log_p[edges]) - lattice.log_p[edges]
    place = into + lattice.log_rest(edges)
    p = np.exp(place - place.max())
    i = min(int(np.searchsorted(np.cumsum(p), p.sum() * _uniform_one(seed, key, round_, 5, at), "right")), len(edges) - 1)
    below = _cut_off(place, value, _uniform(seed, key, round_, 6, at + np.arange(len(edges))))
    below[(place == -np.inf) | (np.arange(len(edges)) == i)] = -np.inf
    best = np.argsort(-below, kind="stable")[:most]
    open_ += [(float(below[m]), of, at + m, (int(edges[m]),)) for m in best.tolist() if below[m] > -np.inf]
    return at + i


class Sample:
    def __init__(self, edges, words, log_p, value):
        self.edges, self.words, self.log_p, self.value = edges, words, log_p, value


def search(lattice: Lattice, docs: list[np.ndarray], keys: np.ndarray, k: int, seed: int) -> tuple[list[list[Sample]], np.ndarray]:
    """For each text (chunk numbers) its k samples in order, and the perturbed value that comes next."""
    n = len(docs)
    root = -np.log(-np.log(_uniform(seed, keys, 0, 0, 0)))
    found: list[list[Sample]] = [[] for _ in range(n)]
    open_: list[list[tuple]] = [[(root[d], -1, 0, ())] for d in range(n)]  # value, sample that it departs from, where, edges not to take
    threshold = np.full(n, -np.inf)
    for round_ in range(k + 1):
        jobs = []
        for d in range(n):
            if not open_[d]:
                continue
            best = max(range(len(open_[d])), key=lambda i: open_[d][i][0])
            if round_ == k:
                threshold[d] = open_[d][best][0]
                continue
            jobs.append((d, *open_[d].pop(best)))
        if round_ == k or not jobs:
            break
        starts, ends, owner, word = [], [], [], []
        heads: list[tuple[np.ndarray, np.ndarray]] = []
        for j, (d, _, of, at, banned) in enumerate(jobs):
            chunks = docs[d]
            if of < 0:
                head, head_words, from_ = np.zeros(0, np.int64), np.zeros(0, np.int64), 0
            else:
                old = found[d][of]
                if banned is None:
                    at = _departure(lattice, old, at, jobs[j][1], keys[d], round_, seed, open_[d], of, k)
                    banned = (int(old.edges[at]),)
                v = lattice.source[old.edges[at]]
                options = np.array([e for e in range(lattice.begin[v], lattice.end[v]) if e not in banned], np.int64)
                p = np.exp(lattice.log_p[options] - lattice.log_p[options].max())
                e = options[min(int(np.searchsorted(np.cumsum(p), p.sum() * _uniform_one(seed, keys[d], round_, 1, at), "right")), len(options) - 1)]
                w = int(old.words[at])
                head, head_words, from_ = np.append(old.edges[:at], e), old.words[: at + 1], w + 1
                rest = (*banned, int(e))
                taken = np.exp(lattice.log_p[list(rest)]).sum()
                if len(options) > 1 and taken < 1:
                    place = lattice.log_p[old.edges[:at]].sum() + np.log1p(-min(taken, 1 - 1e-15))
                    open_[d].append((float(_cut_off(place, jobs[j][1], _uniform_one(seed, keys[d], round_, 2, at))), of, at, rest))
                if lattice.target[e] < lattice.last[chunks[w]]:
                    starts.append(lattice.target[e : e + 1])
                    ends.append(lattice.last[chunks[w : w + 1]])
                    owner.append(np.array([j]))
                    word.append(np.array([w]))
            heads.append((head, head_words))
            more = chunks[from_:]
            starts.append(lattice.first[more])
            ends.append(lattice.last[more])
            owner.append(np.full(len(more), j))
            word.append(np.arange(from_, len(chunks)))
        start, end, owner, word = (np.concatenate(x) for x in (starts, ends, owner, word))
        key = keys[np.array([job[0] for job in jobs])]
        stream = _hash(_hash(U(0x9E3779B97F4A7C15), seed, key, round_)[owner], 3 + 2 * word)
        edges, walkers = lattice.walk(start, end, lambda live, step: _unit(_hash(stream[live], step)))  # noqa: B023
        words = word[walkers]
        base = np.array([lattice.log_p[h].sum() for h, _ in heads])
        before = np.array([len(h) for h, _ in heads])
        counts = np.bincount(owner[walkers], minlength=len(jobs))
        begin = np.cumsum(counts) - counts
        log_p = lattice.log_p[edges]
        totals = np.zeros(len(jobs))
        if len(edges):
            full = counts > 0
            totals[full] = np.add.reduceat(log_p, begin[full])
        # sets that depart at one of the first places, one by one; those that depart later are one set
        near = np.minimum(counts, NEAR)
        first = np.cumsum(near) - near
        local = np.arange(int(near.sum())) - np.repeat(first, near)
        at = np.repeat(begin, near) + local
        sums = np.cumsum(log_p[at])
        into, log_rest = sums - log_p[at], lattice.log_rest(edges[at])
        place = np.repeat(base - into[np.minimum(first, max(len(at) - 1, 0))] if len(at) else base, near) + into + log_rest
        top = np.array([job[1] for job in jobs])
        stream = _hash(U(0x9E3779B97F4A7C15), seed, key, round_, 2)
        value = _cut_off(place, np.repeat(top, near), _unit(_hash(np.repeat(stream, near), local + np.repeat(before, near) + 1)))
        value[log_rest == -np.inf] = -np.inf
        for j, (d, v, _, _, _) in enumerate(jobs):
            lo, hi = begin[j], begin[j] + counts[j]
            head, head_words = heads[j]
            found[d].append(Sample(np.concatenate([head, edges[lo:hi]]), np.concatenate([head_words, words[lo:hi]]), base[j] + totals[j], v))
            own = value[first[j] : first[j] + near[j]]
            most = k - round_
            best = np.argpartition(own, len(own) - most)[len(own) - most :] if len(own) > most else np.arange(len(own))
            for i in best.tolist():
                if own[i] > -np.inf:
                    open_[d].append((float(own[i]), len(found[d]) - 1, len(head) + i, (int(edges[lo + i]),)))
            if counts[j] > NEAR:
                to = log_p[lo : lo + NEAR].sum()
                rest = totals[j] - to
                if rest < 0:
                    far = _cut_off(base[j] + to + np.log(-np.expm1(rest)), v, _uniform_one(seed, keys[d], round_, 4, before[j]))
                    open_[d].append((float(far), len(found[d]) - 1, len(head) + NEAR, None))
    return found, threshold


def piece_ids(lattice: Lattice, vocabulary: Vocabulary, edges: np.ndarray) -> np.ndarray:
    ids = lattice.id[edges]
    odd = np.flatnonzero(ids < 0)
    if not len(odd):
        return ids
    code = -1 - ids[odd]
    if (code < 128).all():
        ids[odd] = vocabulary.byte_ids[code]
        return ids
    out = np.split(ids, odd)
    coded = [vocabulary.byte_ids[list(chr(c).encode("utf-8", "surrogatepass"))] for c in code.tolist()]
    return np.concatenate([out[0], *(x for c, part in zip(coded, out[1:], strict=True) for x in (c, part[1:]))])


def chunks_of(text: str) -> list[str]:
    """The text cut at the starts of runs of spaces."""
    if text[:1] == SPACE and SPACE * 2 not in text and " " not in text:
        return text.replace(SPACE, " " + SPACE)[1:].split(" ")
    return _CHUNK.findall(text)


class _Numbers(dict):
    """Numbers of chunks in order of appearance."""

    def __missing__(self, chunk: str) -> int:
        n = self[chunk] = len(self)
        return n


def sample_texts(texts: list[str], keys: np.ndarray, model: str, k: int, seed: int):
    """For each text: its normal form and (ids, log probability, perturbed value, log inclusion) of its samples."""
    sp, vocabulary = load(model)
    number = _Numbers()
    whole = [sp.normalize(t) for t in texts]
    docs = [np.array(list(map(number.__getitem__, chunks_of(t))), np.int64) for t in whole]
    lattice = Lattice(list(number), vocabulary)
    at = size = 0
    for i, text in enumerate(whole):
        size += len(text)
        if size < TOGETHER and i + 1 < len(whole):
            continue
        found, threshold = search(lattice, docs[at : i + 1], keys[at : i + 1], k, seed)
        for own, samples, next_ in zip(whole[at : i + 1], found, threshold, strict=True):
            yield own, [(piece_ids(lattice, vocabulary, s.edges), float(s.log_p), float(s.value), _log_inclusion(s.log_p - next_)) for s in samples]
        at, size = i + 1, 0


def _log_inclusion(gap: float) -> float:
    """Log of the chance that a sample, `gap` above the threshold in log probability, is among those found."""
    if gap == np.inf:
        return 0.0
    return float(gap - np.exp(gap) / 2) if gap < -20 else float(np.log(-np.expm1(-np.exp(min(gap, 700)))))


ROW = "doc_id long, sample int, ids array<int>, log_prob double, perturbed double, log_inclusion double"


def _sampled(model: str, k: int, seed: int, digest: bool):
    import pyarrow as pa

    def run(batches):
        from xxhash import xxh64_intdigest

        for b in batches:
            ids, texts, at = b.column("doc_id").to_pylist(), b.column("text"), 0
            held, size = [], 0
            for i in range(len(ids)):
                held.append(texts[i].as_py() or "")
                size += len(held[-1])
                if size < BLOCK and i + 1 < len(ids):
                    continue
                own = ids[at : i + 1]
                keys = np.array([xxh64_intdigest(str(x).encode(), seed) for x in own], U)
                rows = [(x, j, *s, text) for x, text, samples in ((x, t.encode(), s) for x, (t, s) in zip(own, sample_texts(held, keys, model, k, seed), strict=True)) for j, s in enumerate(samples)]
                cols = [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32())]
                numbers = [pa.array([round(r[c], 6) for r in rows], pa.float64()) for c in (3, 4, 5)]  # sums over a block differ in later digits
                if digest:
                    vocabulary = load(model)[1]
                    same = [vocabulary.spells(r[2], r[6]) for r in rows]
                    yield pa.RecordBatch.from_arrays([*cols, pa.array([len(r[2]) for r in rows], pa.int32()), pa.array([crc32(r[2].astype("<u4").tobytes()) for r in rows], pa.int64()), *numbers, pa.array(same)], DIGEST_NAMES)
                else:
                    yield pa.RecordBatch.from_arrays([*cols, pa.array([r[2].astype(np.int32) for r in rows], pa.list_(pa.int32())), *numbers], ["doc_id", "sample", "ids", "log_prob", "perturbed", "log_inclusion"])
                held, size, at = [], 0, i + 1

    return run


DIGEST_NAMES = ["doc_id", "sample", "n_pieces", "ids_crc32", "log_prob", "perturbed", "log_inclusion", "spells_text"]
DIGEST = "doc_id long, sample int, n_pieces int, ids_crc32 long, log_prob double, perturbed double, log_inclusion double, spells_text boolean"


def decode(ids, model: str | None = None) -> str:
    sp, _ = load(model or default_model())
    return sp.decode([int(i) for i in ids])


def encode(text: str, model: str | None = None) -> list[int]:
    """The model's own segmentation."""
    return load(model or default_model())[0].encode(text)


def sample_segmentations(docs: DataFrame, k: int = SAMPLES, seed: int = SEED, model: str | None = None) -> DataFrame:
    """(doc_id, sample, ids, log_prob, perturbed, log_inclusion): k distinct segmentations of each text."""
    return docs.select("doc_id", "text").mapInArrow(_sampled(model or default_model(), k, seed, False), ROW)


def op10_gumbel_segmentation(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return docs.select("doc_id", "text").mapInArrow(_sampled(default_model(), SAMPLES, SEED, True), DIGEST)
