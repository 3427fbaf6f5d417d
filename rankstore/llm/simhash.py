"""SimHash near-copies: shards scanned exactly, then the pairs that share none by equal slots of their sketches; verified edges, components."""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .graph import components
from .kernels import U64, Words, flat_list, ids, mix, over, signed
from .storage import feed, join_small, materialise, one_row, release, scope

BAND_BITS = 8
#: Bits of each band: the eight that tile a code, and six of every eighth bit.
BANDS = [tuple(range(8 * k, 8 * k + 8)) for k in range(8)] + [tuple(range(k, 64, 8)) for k in range(6)]
#: Documents that a shard may have on average; beyond it bands get more bits, and there are more of them.
SHARD_DOCS = 65_536
#: Least share of the codes ``RADIUS`` random bits apart that must have a shard in common.
MIN_SHARED = 0.95
#: Pairs of documents that are enumerated at once; larger blocks meet through equal slots of their sketches.
BLOCK_PAIRS = 200_000
#: Bits apart that codes of near copies may be ...
RADIUS = 12
#: ... and pairs up to here are verified too.
REACH = 16
#: Bands whose shards are compared with the sketches at hand; pairs that share none of these shards are found by :func:`slot_keys`.
FIRST_BANDS = 8
#: Keys that a pair to be found has in common at least, if its sketches have slots enough: others aren't looked up.
HITS = 4
#: Keys of documents that a task takes on average.
TASK_KEYS = 1 << 19
#: Documents whose keys are made and handed on at once: some 150,000 keys, 9 MB.
SEEK_ROWS = 2048
#: Documents of one key that are compared by their distance in the list; more are compared in blocks.
SMALL_GROUP = 64
SLOTS = 128
#: Least similarity (MinHash over word pairs) of a verified edge.
MIN_SIMILARITY = 0.5
LINKS = 8
#: Links that others may add to a node, the nearest ones.
BACK = 24
#: Nodes that every search starts from.
SEEDS = 64
BEAM = 16
#: Documents of a shard that one task takes; a larger shard is cut into parts of half as many, and every two of them meet in a task.
SCAN_CODES = 1 << 19
#: Rows and columns of codes that are compared at once.
SCAN_BLOCK = (16, 8192)
#: Pairs of codes that are handed on at once.
SCAN_PAIRS = 1 << 18
#: Nodes of one graph; a larger shard is several graphs, each searched with all queries of the shard.
GRAPH_NODES = 65_536
#: Pairs of different codes that the audit compares with an exact scan, or all that there are.
AUDIT = 100
MIN_RECALL = 0.95
#: Documents whose near copies :func:`audit` looks up exactly.
AUDIT_QUERIES = 512

#: What a key's task gets of a document: ``least`` is how many keys it must share with its partner, ``used`` and ``low`` are of its digest.
KEYED = np.dtype([("doc", "<i8"), ("root", "<i8"), ("code", "<u8"), ("key", "<u4"), ("least", "u1"), ("used", "<u8", 2), ("low", "<u8", 2)])

_FAR = np.int64(1) << 62
_ID = (np.int64(1) << 39) - 1


def hamming(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b)


def signatures(w: Words) -> tuple[np.ndarray, np.ndarray]:
    """SimHash of the distinct words, and a one-permutation MinHash (16 bits a slot, 0xffff empty) of the distinct word pairs."""
    n = w.n_docs
    key = np.sort(w.doc.astype(U64) << U64(40) | w.h >> U64(24))
    key = key[np.append(True, key[1:] != key[:-1])] if len(key) else key
    code = np.zeros(n, U64)
    doc = (key >> U64(40)).astype(np.int64)
    first = np.searchsorted(doc, np.arange(n + 1))
    has = np.flatnonzero(np.diff(first))
    for a in range(0, len(has), 512):
        d = has[a : a + 512]
        lo, hi = first[d[0]], first[d[-1] + 1]
        bits = np.unpackbits(mix(key[lo:hi] & U64((1 << 40) - 1)).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones = np.add.reduceat(bits, first[d] - lo, axis=0, dtype=np.int32)
        up = ones * 2 > (first[d + 1] - first[d])[:, None]
        code[d] = np.packbits(up, axis=1, bitorder="little").view(U64).ravel()
    g, at = w.grams(2)
    alone = np.flatnonzero(np.diff(w.first) == 1)
    g, gd = np.concatenate([g, mix(w.h[w.first[alone]])]), np.concatenate([w.doc[at], alone.astype(np.int32)])
    key = np.sort(gd.astype(U64) << U64(40) | g >> U64(24))
    slot = (key >> U64(33)).astype(np.int64)  # document and 7 bits
    new = np.append(True, slot[1:] != slot[:-1]) if len(slot) else np.zeros(0, bool)
    sketch = np.full(n * SLOTS, 0xFFFF, np.uint16)
    sketch[slot[new]] = np.minimum(mix(key[new] & U64((1 << 33) - 1)) >> U64(48), 0xFFFE).astype(np.uint16)
    return code, sketch.reshape(n, SLOTS)


def similarity(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Jaccard similarity of two rows of sketches, over the slots that either uses."""
    used = ((a != 0xFFFF) | (b != 0xFFFF)).sum(axis=1)
    return ((a == b) & (a != 0xFFFF)).sum(axis=1) / np.maximum(used, 1)


class Digest:
    """Two bits a slot of each sketch and whether it is used: bounds the similarity from above by a few words a pair."""

    def __init__(self, sketch: np.ndarray):
        planes = (sketch != 0xFFFF, sketch & 1, sketch & 2)
        self.used, self.low, self.high = (np.ascontiguousarray(np.packbits(p.astype(bool), axis=1).view(U64).T) for p in planes)

    def may(self, x: np.ndarray, y: np.ndarray, least: float) -> np.ndarray:
        """Whether :func:`similarity` of rows x and y can reach ``least``: slots that differ in a bit aren't equal."""
        out = np.zeros(len(x), bool)
        for s in range(0, len(x), 16_384):
            xs, ys = x[s : s + 16_384], y[s : s + 16_384]
            equal, used = np.zeros(len(xs), np.int64), np.zeros(len(xs), np.int64)
            for u, p, q in zip(self.used, self.low, self.high):
                a, b = u[xs], u[ys]
                used += np.bitwise_count(a | b)
                equal += np.bitwise_count(a & b & ~((p[xs] ^ p[ys]) | (q[xs] ^ q[ys])))
            out[s : s + 16_384] = equal / np.maximum(used, 1) >= least
        return out


class SmallWorld:
    """Navigable small-world graph over distinct codes, built and searched many nodes at a time."""

    def __init__(self, codes: np.ndarray, links: int = LINKS, beam: int = BEAM, back: int = BACK):
        self.codes = codes
        n = len(codes)
        self.order = np.argsort(mix(codes ^ U64(0xA5A5A5A5A5A5A5A5)), kind="stable")
        self.out = np.full((n, links + back), -1, np.int32)  # own links, then links back
        self.back = np.full((n, back), 255, np.uint8)
        core = self.order[:SEEDS]
        self.seeds = core
        d = hamming(codes[core][:, None], codes[core][None, :]).astype(np.int64)
        np.fill_diagonal(d, 255)
        near = np.argsort(d, axis=1, kind="stable")[:, : min(links, max(0, len(core) - 1))]
        self.out[core[:, None], np.arange(near.shape[1])] = core[near]
        done = len(core)
        while done < n:
            batch = self.order[done : done + done]
            beam_keys = self.search(codes[batch], beam)
            near, dist = (beam_keys >> 1) & _ID, beam_keys >> 40
            k = min(links, near.shape[1])
            ok = beam_keys[:, :k] < _FAR
            self.out[batch, :k] = np.where(ok, near[:, :k], -1)
            self._link_back(near[:, :k][ok], np.repeat(batch, k).reshape(-1, k)[ok], dist[:, :k][ok], links)
            done += len(batch)
        seen = np.bincount(self.out[self.out >= 0], minlength=n)
        seen[core] = 1
        self.seeds = np.concatenate([core, np.flatnonzero(seen == 0)])  # nodes that no link reaches start every search

    def _link_back(self, to: np.ndarray, frm: np.ndarray, dist: np.ndarray, links: int) -> None:
        t = np.unique(to)
        back = self.back.shape[1]
        old_to = np.repeat(t, back)
        old = self.out[t, links:].ravel()
        old_d = self.back[t].ravel()
        has = old >= 0
        to, frm, dist = np.concatenate([old_to[has], to]), np.concatenate([old[has], frm]), np.concatenate([old_d[has], dist]).astype(np.int64)
        order = np.lexsort((frm, dist, to))
        to, frm, dist = to[order], frm[order], dist[order]
        start = np.flatnonzero(np.append(True, to[1:] != to[:-1]))
        rank = np.arange(len(to)) - np.repeat(start, np.diff(np.append(start, len(to))))
        keep = rank < back
        to, frm, dist, rank = to[keep], frm[keep], dist[keep], rank[keep]
        self.out[t, links:] = -1
        self.back[t] = 255
        self.out[to, links + rank] = frm
        self.back[to, rank] = dist

    def search(self, q: np.ndarray, beam: int) -> np.ndarray:
        """Keys (distance << 40 | node << 1 | 1) of the best ``beam`` nodes found for each query, in order."""
        out = np.full((len(q), beam), _FAR, np.int64)
        for a in range(0, len(q), 1024):
            out[a : a + 1024] = self._search(q[a : a + 1024], beam)
        return out

    def _search(self, q: np.ndarray, beam: int) -> np.ndarray:
        keys = np.full((len(q), beam), _FAR, np.int64)
        for a in range(0, len(self.seeds), 256):
            s = self.seeds[a : a + 256]
            k = hamming(q[:, None], self.codes[s][None, :]).astype(np.int64) << 40 | s.astype(np.int64)[None, :] << 1
            keys = np.sort(np.concatenate([keys, k], axis=1), axis=1)[:, :beam]
        active = np.arange(len(q))
        while len(active):
            b = keys[active]
            todo = ((b & 1) == 0) & (b < _FAR)
            live = todo.any(axis=1)
            active, b, todo = active[live], b[live], todo[live]
            if not len(active):
                break
            r = np.arange(len(active))
            at = todo.argmax(axis=1)
            node = (b[r, at] >> 1) & _ID
            b[r, at] |= 1
            nb = self.out[node]
            k = hamming(q[active][:, None], self.codes[nb]).astype(np.int64) << 40 | nb.astype(np.int64) << 1
            k[nb < 0] = _FAR
            k[k >> 40 > (b[:, -1:] >> 40)] = _FAR
            both = np.sort(np.concatenate([b, k], axis=1), axis=1)
            twice = (both[:, :-1] >> 1) == (both[:, 1:] >> 1)
            both[:, :-1][twice] = _FAR
            keys[active] = np.sort(both, axis=1)[:, :beam]
        return keys


def near_codes(codes: np.ndarray, radius: int = RADIUS, reach: int = REACH, beam: int = BEAM, nodes: int = GRAPH_NODES) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (i, j, distance), i < j, of distinct codes within ``radius``, by beam search in one or more graphs; it may miss some, so :func:`groups` doesn't use it.

    Pairs farther apart, up to ``reach``, are returned as far as they were met.

    A beam full of hits is doubled until it isn't.  Queries of a sample are compared with an exact scan until it
    has met ``AUDIT`` pairs of different codes, or with all; below ``MIN_RECALL`` all queries are scanned, which
    costs less than wide beams, and what the beams met beyond the radius stays.
    """
    n = len(codes)
    found = []
    order = np.argsort(mix(codes ^ U64(0x3C3C3C3C3C3C3C3C)), kind="stable")
    for lo in range(0, n, nodes):
        part = codes[lo : lo + nodes]
        graph = SmallWorld(part)

        def beams(todo, w):
            pairs = []
            while len(todo):
                keys = graph.search(codes[todo], w)
                full = (keys < (np.int64(radius + 1) << 40)).all(axis=1) & (w < len(part))
                r, c = np.nonzero((keys < (np.int64(reach + 1) << 40)) & ~full[:, None])
                pairs.append((todo[r], lo + ((keys[r, c] >> 1) & _ID), keys[r, c] >> 40))
                todo, w = todo[full], min(w * 2, len(part))
            return tuple(np.concatenate(x) for x in zip(*pairs))

        true = at = 0
        while at < n and true < AUDIT:
            q = order[at : at + 32]
            true += int((hamming(codes[q][:, None], part[None, :]) <= radius).sum() - ((q >= lo) & (q < lo + len(part))).sum())
            at += len(q)
        i, j, d = beams(np.arange(n), min(beam, len(part)))
        found.append((i, j, d))
        if (np.isin(i, order[:at]) & (d <= radius) & (i != j)).sum() < MIN_RECALL * true:
            for q in range(0, n, 64):
                near = hamming(codes[q : q + 64][:, None], part[None, :])
                r, c = np.nonzero(near <= radius)
                found.append((q + r, lo + c, near[r, c].astype(np.int64)))
    i, j, d = (np.concatenate(x) for x in zip(*found))
    a, b = np.minimum(i, j), np.maximum(i, j)
    keep = a < b
    pair, first = np.unique(a[keep] * n + b[keep], return_index=True)
    return pair // n, pair % n, d[keep][first]


def scan(codes: np.ndarray, reach: int, cut: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Chunks of all pairs (i, j, distance), i < j, of codes within ``reach``; what is held at once doesn't grow with their number.

    With ``cut`` only those of the first ``cut`` codes with the others.
    """
    rows, cols = SCAN_BLOCK
    n = len(codes)
    xor, bits, near = np.empty(rows * cols, U64), np.empty(rows * cols, np.uint8), np.zeros(rows * cols + 8, bool)
    found, held = [], 0
    for b in range(cut or 0, n, cols):
        right = codes[b : b + cols]
        w = len(right)
        top = b + w if cut is None else cut
        for a in range(0, top, rows):
            left = codes[a : min(a + rows, top)]
            m = len(left) * w
            np.bitwise_xor(left[:, None], right[None, :], out=xor[:m].reshape(-1, w))
            np.bitwise_count(xor[:m], out=bits[:m])
            np.less_equal(bits[:m], reach, out=near[:m])
            near[m : m + 8] = False
            eight = np.flatnonzero(near[: m + 7 & ~7].view(U64))  # few are near, so eight are looked at together
            e, k = np.nonzero(near[: m + 7 & ~7].reshape(-1, 8)[eight])
            at = eight[e] * 8 + k
            r = at // w
            i, j = a + r, b + at - r * w
            d = bits[at]
            if a + rows > b:
                keep = i < j
                i, j, d = i[keep], j[keep], d[keep]
            found.append((i, j, d.astype(np.int64)))
            held += len(i)
            if held >= SCAN_PAIRS:
                yield tuple(np.concatenate(x) for x in zip(*found))
                found, held = [], 0
    if held:
        yield tuple(np.concatenate(x) for x in zip(*found))


def near_pairs(codes: np.ndarray, radius: int = RADIUS, reach: int = REACH, cut: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Chunks of all pairs (i, j, distance), i < j, of codes within ``radius`` and ``reach``, however many codes there are; ``cut`` as in :func:`scan`."""
    yield from scan(codes, max(radius, reach), cut)


class Forest:
    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = int(up[x])
        return x

    def labels(self) -> np.ndarray:
        up = self.up
        while True:
            nxt = up[up]
            if (nxt == up).all():
                self.up = up
                return up
            up = nxt

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


class Verifier:
    """Verified edges among the documents of a shard, as far as they join components."""

    def __init__(self, doc: np.ndarray, sketch: np.ndarray, least: float):
        self.doc, self.sketch, self.least = doc, sketch, least
        self.forest, self.edges = Forest(len(doc)), []
        self.digest = Digest(sketch)

    def may(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return self.digest.may(x, y, self.least)

    def pairs(self, x: np.ndarray, y: np.ndarray) -> None:
        for s in range(0, len(x), 100_000):
            xs, ys = x[s : s + 100_000], y[s : s + 100_000]
            root = self.forest.labels()
            on = root[xs] != root[ys]
            xs, ys = xs[on], ys[on]
            on = self.may(xs, ys)
            xs, ys = xs[on], ys[on]
            ok = np.concatenate([np.zeros(0, bool), *(similarity(self.sketch[xs[k : k + 8192]], self.sketch[ys[k : k + 8192]]) >= self.least for k in range(0, len(xs), 8192))])
            for u, v in zip(xs[ok].tolist(), ys[ok].tolist()):
                if self.forest.join(u, v):
                    self.edges.append((int(self.doc[u]), int(self.doc[v])))

    def many(self, who: np.ndarray) -> None:
        """All pairs of many documents: equal sketches are a star, others are compared where a slot of both is equal.

        Similar sketches have at least one equal slot, so no pair is lost, and what is held at once doesn't
        grow with the number of pairs.
        """
        raw = np.ascontiguousarray(self.sketch[who]).view(f"V{2 * SLOTS}").ravel()
        _, first, same = np.unique(raw, return_index=True, return_inverse=True)
        lead = np.minimum(who[first][same], who)
        for u, v in zip(lead.tolist(), who.tolist()):
            if u != v and self.forest.join(u, v):
                self.edges.append((int(self.doc[u]), int(self.doc[v])))
        who = who[np.sort(first)]
        for slot in range(SLOTS):
            value = self.sketch[who, slot]
            order = np.argsort(value, kind="stable")
            order = order[value[order] != 0xFFFF]
            v = value[order]
            start = np.flatnonzero(np.append(True, v[1:] != v[:-1])) if len(v) else np.zeros(0, np.int64)
            size = np.diff(np.append(start, len(v)))
            for k in range(1, int(min(size.max(initial=0), 64))):  # each with the k-th after it, in the groups that are small
                at = np.arange(len(v) - k)
                group = np.searchsorted(start, at, "right") - 1
                ok = (v[k:] == v[:-k]) & (size[group] <= 64)
                self.pairs(who[order[at[ok]]], who[order[at[ok] + k]])
            for lo, n in zip(start[size > 64].tolist(), size[size > 64].tolist()):
                self._group(who[order[lo : lo + n]])

    def _group(self, who: np.ndarray) -> None:
        """Each of a group with all later ones of other components, until there is one component."""
        label = self.forest.labels()[who]
        for a in range(len(who) - 1):
            rest = np.flatnonzero(label[a + 1 :] != label[a]) + a + 1
            if not len(rest):
                if (label == label[0]).all():
                    return
                continue
            near = [r[similarity(self.sketch[who[r]], self.sketch[who[a]][None, :]) >= self.least] for r in np.array_split(rest, 1 + len(rest) // 50_000)]
            hit = np.concatenate(near)
            roots, at = np.unique(label[hit], return_index=True)
            for k in hit[at].tolist():
                if self.forest.join(int(who[a]), int(who[k])):
                    self.edges.append((int(self.doc[who[a]]), int(self.doc[who[k]])))
            label[np.isin(label, roots)] = label[a]


def agree(x: np.ndarray, y: np.ndarray, masks: list[int]) -> np.ndarray:
    """Whether two codes agree in all bits of one of the masks."""
    out, differ = np.zeros(len(x), bool), x ^ y
    for m in masks:
        out |= (differ & U64(m)) == 0
    return out


def shard_edges(doc: np.ndarray, code: np.ndarray, sketch: np.ndarray, radius: int, least: float, elsewhere: list[int] | None = None, right: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the verified candidate pairs among the documents of one shard.

    Pairs that agree in the bits of one of the masks ``elsewhere`` are left out: they meet in a shard of that band.
    With ``right`` (whether a document is of the second of two parts) only pairs of both parts count.
    """
    if right is None:
        cut, (uniq, which) = None, np.unique(code, return_inverse=True)
    else:
        (one, own), (two, other) = (np.unique(code[side], return_inverse=True) for side in (~right, right))
        cut, uniq, which = len(one), np.concatenate([one, two]), np.empty(len(code), np.int64)
        which[~right], which[right] = own, other + cut
    order = np.argsort(which, kind="stable")
    first = np.searchsorted(which[order], np.arange(len(uniq) + 1))
    size = np.diff(first)
    found = Verifier(doc, sketch, least)
    if not elsewhere and right is None:
        own = np.flatnonzero(size > 1)
        _verify(found, own, own, order, first, size)
    for i, j, d in near_pairs(uniq, radius, cut=cut):
        # most pairs are of single documents, and most of these aren't similar
        left = (size[i] > 1) | (size[j] > 1)
        single = np.flatnonzero(~left)
        left[single] = found.may(order[first[i[single]]], order[first[j[single]]])
        i, j, d = i[left], j[left], d[left]
        if elsewhere:
            left = ~agree(uniq[i], uniq[j], elsewhere)
            i, j, d = i[left], j[left], d[left]
        by = np.argsort(d, kind="stable")
        _verify(found, i[by], j[by], order, first, size)
    return found.edges


def _verify(found: Verifier, i: np.ndarray, j: np.ndarray, order: np.ndarray, first: np.ndarray, size: np.ndarray) -> None:
    """All documents of codes i with those of codes j; ``order[first[c]:first[c + 1]]`` are the documents of code c."""
    n = size[i] * size[j]
    for k in np.flatnonzero(n > BLOCK_PAIRS).tolist():
        own = [order[first[c] : first[c + 1]] for c in {int(i[k]), int(j[k])}]
        found.many(np.sort(np.concatenate(own)))
    i, j = i[n <= BLOCK_PAIRS], j[n <= BLOCK_PAIRS]
    many = np.cumsum(size[i] * size[j])
    a = 0
    while a < len(i):
        z = max(a + 1, int(np.searchsorted(many, (many[a - 1] if a else 0) + BLOCK_PAIRS, "right")))
        n = size[i[a:z]] * size[j[a:z]]
        p = np.repeat(np.arange(a, z), n)
        k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        x, y = order[first[i[p]] + k // size[j[p]]], order[first[j[p]] + k % size[j[p]]]
        keep = (i[p] != j[p]) | (x < y)
        found.pairs(x[keep], y[keep])
        a = z


def shared(bits: int, radius: int = RADIUS) -> float:
    """Share of the codes ``radius`` random bits apart that agree in one band of so many bits."""
    return math.prod((64 - radius - k) / (64 - k) for k in range(bits))


def bands(n: int) -> list[tuple[int, ...]]:
    """Bands for ``n`` documents: shards stay at ``SHARD_DOCS`` on average, and codes ``RADIUS`` apart meet in one with ``MIN_SHARED``."""
    bits = BAND_BITS
    while n > SHARD_DOCS << bits and bits < 24:
        bits += 1
    if bits == BAND_BITS:
        return BANDS
    count = math.ceil(math.log(1 - MIN_SHARED) / math.log(1 - shared(bits)))
    rng = np.random.default_rng(bits)
    return [tuple(sorted(rng.choice(64, bits, replace=False).tolist())) for _ in range(count)]


def _shard(k: int, band: tuple[int, ...]):
    """Number of the shard of band k: the band and the value of its bits."""
    if band == tuple(range(band[0], band[0] + len(band))):
        value = F.shiftrightunsigned("code", band[0]).bitwiseAND((1 << len(band)) - 1)
    else:
        value = sum((F.shiftleft(F.shiftrightunsigned("code", at).bitwiseAND(1), b) for b, at in enumerate(band)), F.lit(0))
    return (F.lit(k << len(band)) + value).cast("bigint")


def signed_documents(docs: DataFrame) -> DataFrame:
    """(doc_id, code, worded, sketch, rep) of every document; ``rep`` is the least doc_id with an equal text."""
    own = one_row(feed(docs)).select("doc_id", F.xxhash64("text").alias("a"), F.xxhash64(F.lit(7), "text", F.length("text")).alias("b"), "text")

    def sign(batch):
        w = Words(batch.column(3))
        code, sketch = signatures(w)
        raw = pa.FixedSizeBinaryArray.from_buffers(pa.binary(SLOTS * 2), w.n_docs, [None, pa.py_buffer(sketch.tobytes())]).cast(pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(signed(code)), pa.array(np.diff(w.first) > 0), raw], ["doc_id", "a", "b", "code", "worded", "sketch"])

    signs = own.mapInArrow(over(sign), "doc_id bigint, a bigint, b bigint, code bigint, worded boolean, sketch binary")
    return materialise(signs.withColumn("rep", F.min("doc_id").over(W.partitionBy("a", "b"))).drop("a", "b"), "simhash")


@functools.cache
def slot_pairs(t: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of slots of one class, with the slots in ``t`` classes; each class of more classes lies in one of fewer.

    Of t + h slots at least h pairs are of one class, as every slot beyond the first of its class makes a pair with that.
    """
    slot, low = np.arange(SLOTS), 1 << t.bit_length() - 1
    kind = np.where(slot % low < 2 * low - t, slot % low, slot % (2 * low))
    i, j = np.triu_indices(SLOTS, 1)
    own = kind[i] == kind[j]
    return i[own], j[own]


def slot_keys(sketch: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, key) of two used slots of one class with their values, and for each row how many keys a similar one shares with it at least.

    Two rows of similarity ``least`` have as many slots equal as that share of the slots that the fuller one uses.  Rows with q such
    slots have classes for q - ``HITS``, and the less full of two has all pairs of slots that the fuller one has, so the pair has
    ``HITS`` keys in common; with fewer slots all are one class, and where one equal slot is enough single slots are keys too.
    """
    need = np.ceil(least * (sketch != 0xFFFF).sum(axis=1) - 1e-9).astype(np.int64)
    kind = np.clip(need - HITS, 1, SLOTS - 1)
    rows, keys = [np.zeros(0, np.int64)], [np.zeros(0, U64)]
    single = np.arange(SLOTS)
    for who, (i, j) in [(np.flatnonzero(need <= 1), (single, single)), *((np.flatnonzero(kind == t), slot_pairs(t)) for t in np.unique(kind).tolist())]:
        slots = i.astype(U64) << U64(39) | j.astype(U64) << U64(32)
        step = max(1, (1 << 20) // len(i))
        for s in range(0, len(who), step):
            x, y = sketch[who[s : s + step]][:, i], sketch[who[s : s + step]][:, j]
            r, k = np.nonzero((x != 0xFFFF) & (y != 0xFFFF))
            rows.append(who[s + r])
            keys.append(slots[k] | x[r, k].astype(U64) << U64(16) | y[r, k].astype(U64))
    return np.concatenate(rows), np.concatenate(keys), np.where(need > HITS, HITS, 1).astype(np.uint8)


def keyed_rows(column: pa.BinaryArray) -> np.ndarray:
    """The rows of all values of a column without nulls, where they lie."""
    at = np.frombuffer(column.buffers()[1], np.int32, len(column) + 1, column.offset * 4)
    return np.frombuffer(column.buffers()[2], KEYED, int(at[-1] - at[0]) // KEYED.itemsize, int(at[0]))


def meetings(keyed: np.ndarray, reach: int, masks: list[int], similar: float = 0.0) -> Iterator[tuple[np.ndarray, ...]]:
    """Chunks of (a, b, root of a, root of b, least), a < b, once for every key that two documents of different roots within ``reach`` share.

    Pairs that agree in the bits of one of the masks are left out, as they were compared in a shard, and those whose slots differ
    too often in use and lowest bit to be ``similar``.
    """
    by = np.argsort(keyed["key"], kind="stable")
    doc, root, code, key, least, used, low = (keyed[f][by] for f in KEYED.names)
    start = np.flatnonzero(np.append(True, key[1:] != key[:-1]))[: len(key)]
    size = np.diff(np.append(start, len(key)))
    if len(key):
        open_ = np.maximum.reduceat(root, start) != np.minimum.reduceat(root, start)  # other groups are joined already
        start, size = start[open_], size[open_]

    def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        few = size <= SMALL_GROUP
        end = np.repeat(start[few] + size[few], size[few])
        at = end - np.repeat(np.cumsum(size[few]), size[few]) + np.arange(len(end))
        for k in range(1, SMALL_GROUP):
            left = at + k < end
            at, end = at[left], end[left]
            yield at, at + k
        for lo, n in zip(start[~few].tolist(), size[~few].tolist()):
            value, which, count = np.unique(root[lo : lo + n], return_inverse=True, return_counts=True)
            most = which == count.argmax()  # these needn't meet each other
            order, cut = lo + np.argsort(most, kind="stable"), int((~most).sum())
            for i, j, _ in scan(code[order], reach, cut):
                yield order[i], order[j]
            for i, j, _ in scan(code[order[:cut]], reach):
                yield order[i], order[j]

    found, held = [], 0
    for x, y in pairs():
        on = (root[x] != root[y]) & (hamming(code[x], code[y]) <= reach)
        x, y = x[on], y[on]
        on = ~agree(code[x], code[y], masks)
        x, y = x[on], y[on]
        either, equal = used[x] | used[y], used[x] & used[y] & ~(low[x] ^ low[y])
        on = np.bitwise_count(equal).sum(axis=1) / np.maximum(np.bitwise_count(either).sum(axis=1), 1) >= similar
        x, y = x[on], y[on]
        x, y = np.where(doc[x] < doc[y], x, y), np.where(doc[x] < doc[y], y, x)
        found.append((doc[x], doc[y], root[x], root[y], np.maximum(least[x], least[y]).astype(np.int64)))
        held += len(x)
        if held >= SCAN_PAIRS:
            yield tuple(np.concatenate(c) for c in zip(*found))
            found, held = [], 0
    if held:
        yield tuple(np.concatenate(c) for c in zip(*found))


def far_links(reps: DataFrame, n: int, reach: int, least: float, masks: list[int]) -> DataFrame:
    """(a, b) roots of the verified pairs within ``reach`` that share no shard of the bands of ``masks``, of ``n`` documents (doc_id, code, sketch, root)."""
    tasks = max(1, -(-n * SLOTS // 2 // TASK_KEYS))

    def seek(batches):
        for b in (batch.slice(at, SEEK_ROWS) for batch in batches for at in range(0, batch.num_rows, SEEK_ROWS)):
            code, root = b.column(1).to_numpy().view(U64), b.column(3).to_numpy()
            sketch = np.frombuffer(b"".join(b.column(2).to_pylist()), np.uint16).reshape(-1, SLOTS)
            (row, key, need), digest = slot_keys(sketch, least), Digest(sketch)
            key = mix(key)
            task = (key >> U64(32)) % U64(tasks)
            order = np.argsort(task, kind="stable")
            keyed = np.empty(len(row), KEYED)
            for f, values in (("doc", ids(b)[row]), ("root", root[row]), ("code", code[row]), ("key", (key & U64(0xFFFFFFFF)).astype(np.uint32)), ("least", need[row]), ("used", digest.used.T[row]), ("low", digest.low.T[row])):
                keyed[f] = values[order]
            cut = np.searchsorted(task[order], np.arange(tasks + 1, dtype=U64))
            some = np.flatnonzero(np.diff(cut))
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array([keyed[cut[k] : cut[k + 1]].tobytes() for k in some.tolist()], pa.binary())], ["task", "keyed"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [keyed_rows(b.column(1)) for b in batches]
        for found in meetings(parts[0] if len(parts) == 1 else np.concatenate(parts), reach, masks, least):
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in found], ["a", "b", "ra", "rb", "least"])

    def verify(batches):
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(k).to_pylist()), np.uint16).reshape(-1, SLOTS) for k in (2, 3))
            ok = pa.array(similarity(x, y) >= least)
            yield pa.RecordBatch.from_arrays([b.column(0).filter(ok), b.column(1).filter(ok)], ["a", "b"])

    hits = reps.select("doc_id", "code", "sketch", "root").mapInArrow(seek, "task bigint, keyed binary").groupBy("task").applyInArrow(meet, "a bigint, b bigint, ra bigint, rb bigint, least bigint")
    met = materialise(hits.groupBy("a", "b", "ra", "rb", "least").count().where("count >= least").select("a", "b", "ra", "rb"), "simhash-met")
    own = lambda k: reps.select(F.col("doc_id").alias(k), F.col("sketch").alias(f"sketch_{k}"))
    one = materialise(join_small(own("a"), met, "a", "inner", 32), "simhash-met")
    both = join_small(own("b"), one, "b", "inner", 32 + 2 * SLOTS)
    return both.select("ra", "rb", "sketch_a", "sketch_b").mapInArrow(verify, "a bigint, b bigint")


def groups(docs: DataFrame, radius: int = RADIUS, least: float = MIN_SIMILARITY) -> DataFrame:
    """(doc_id, group_id, kept) of every document: near copies share group_id, the least doc_id of the group, which is kept.

    1. Equal texts collapse to the one of least doc_id.
    2. Documents go to the shards (band, value) of their 64-bit SimHash, the first ``FIRST_BANDS`` of :func:`bands`: up to 16.8
       million documents the eight bytes of the code.  All pairs of a shard's codes are compared; a shard of more than
       ``SCAN_CODES`` documents is cut into parts by hash of the id, and every part meets itself and each other one in a task of
       its own.  A pair that meets in several shards is verified in that of the first band, not again in those of later ones.
    3. Candidates within ``radius`` bits, or ``REACH`` if that is more, are verified by the Jaccard similarity of their word pairs
       (128-slot MinHash of the whole text) and become edges; components are the groups.
    4. Pairs of different groups that share no shard are found by two equal slots of their sketches: :func:`slot_keys` gives any two
       sketches that step 3 would accept keys in common.  They are verified alike and join the groups, so no edge is left out.

    Documents without words are near copies only of equal texts.  A null text counts as empty; rows
    without an id are left out; of repeated ids one row counts.
    """
    if least <= 0:
        raise ValueError("least must be more than 0")
    signs = signed_documents(docs)
    reps = signs.where("doc_id = rep and worded")
    n = reps.count()
    use = bands(n)[:FIRST_BANDS]
    bits = len(use[0])
    shard = F.explode(F.array([_shard(k, band) for k, band in enumerate(use)])).alias("shard")
    spread, task = reps.select(shard, "doc_id", "code", "sketch"), ["shard"]
    large = []
    if n > SCAN_CODES:
        large = reps.select(shard).groupBy("shard").count().where(F.col("count") > SCAN_CODES).collect()  # at most n / SCAN_CODES a band
    if large:
        half = max(1, SCAN_CODES // 2)
        parts = docs.sparkSession.createDataFrame([(r["shard"], -(-r["count"] // half)) for r in large], "shard bigint, parts bigint")
        spread = spread.join(F.broadcast(parts), "shard", "left").na.fill(1, ["parts"]).withColumn("part", F.expr("pmod(xxhash64(doc_id), parts)"))
        meets = F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("parts") - 1)).alias("meets")
        spread = spread.select("shard", "doc_id", "code", "sketch", "part", meets)
        spread = spread.select("shard", F.least("part", "meets").alias("one"), F.greatest("part", "meets").alias("two"), "part", "doc_id", "code", "sketch")
        task = ["shard", "one", "two"]
    cut = bool(large)
    masks = [sum(1 << at for at in band) for band in use]

    def link(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        doc = t.column("doc_id").to_numpy()
        order = np.argsort(doc, kind="stable")
        raw = t.column("sketch").chunk(0) if t.num_rows else None
        sketch = np.frombuffer(raw.buffers()[2], np.uint16, t.num_rows * SLOTS, int(np.frombuffer(raw.buffers()[1], np.int32, 1, raw.offset * 4)[0])).reshape(-1, SLOTS)
        band = t.column("shard")[0].as_py() >> bits if t.num_rows else 0
        right = None
        if cut and t.num_rows and t.column("one")[0] != t.column("two")[0]:
            right = (t.column("part").to_numpy() == t.column("two")[0].as_py())[order]
        edges = shard_edges(doc[order], t.column("code").to_numpy().view(U64)[order], sketch[order], radius, least, masks[:band], right)
        return pa.table({"a": pa.array([e[0] for e in edges], pa.int64()), "b": pa.array([e[1] for e in edges], pa.int64())})

    edges = spread.groupBy(*task).applyInArrow(link, "a bigint, b bigint")
    with scope() as made:
        roots = materialise(components(edges), "simhash-roots")
        release(made, roots)
        first = join_small(signs.select("doc_id", "rep", "code", "worded", "sketch"), roots.withColumnRenamed("id", "rep"), "rep", "left", 24).withColumn("root", F.coalesce("root", "rep"))
        far = far_links(first.where("doc_id = rep and worded"), n, max(radius, REACH), least, masks)
        more = materialise(components(far).withColumnRenamed("root", "group"), "simhash-roots")
        release(made, roots, more)
    near = join_small(first.select("doc_id", "root"), more.withColumnRenamed("id", "root"), "root", "left", 24)
    group = F.coalesce("group", "root")
    return near.select("doc_id", group.alias("group_id"), (F.col("doc_id") == group).alias("kept"))


def audit(docs: DataFrame, queries: int = AUDIT_QUERIES, radius: int = RADIUS, least: float = MIN_SIMILARITY) -> DataFrame:
    """(doc_id, partners, found, recall): how many near copies an exact scan gives ``queries`` documents, and how many :func:`groups` put with them.

    The queries, chosen by hash among those with words whose text is no copy, are broadcast to all documents, whatever their shard; a
    partner is another text within ``radius`` bits that is verified.  ``recall`` is that of all queries
    together (1 where none has a partner).  Without documents there is no row.
    """
    signs = signed_documents(docs)
    reps = signs.where("doc_id = rep and worded")
    asked = reps.orderBy(F.xxhash64("doc_id"), "doc_id").limit(queries).select("doc_id", "code", "sketch").collect()
    ask = docs.sparkSession.sparkContext.broadcast((np.array([r.doc_id for r in asked], np.int64), np.array([r.code for r in asked], np.int64).view(U64), np.frombuffer(b"".join(r.sketch for r in asked), np.uint16).reshape(-1, SLOTS)))

    def scan(batches):
        who, code, sketch = ask.value
        for b in batches:
            if not b.num_rows:
                continue
            own = np.frombuffer(b"".join(b.column(2).to_pylist()), np.uint16).reshape(-1, SLOTS)
            i, j = np.nonzero(hamming(b.column(1).to_numpy().view(U64)[:, None], code[None, :]) <= radius)
            i, j = (x[ids(b)[i] != who[j]] for x in (i, j))
            ok = similarity(own[i], sketch[j]) >= least
            yield pa.RecordBatch.from_arrays([pa.array(who[j[ok]]), pa.array(ids(b)[i[ok]])], ["q", "p"])

    met = reps.select("doc_id", "code", "sketch").mapInArrow(scan, "q bigint, p bigint")
    held = materialise(groups(docs, radius, least).select("doc_id", "group_id"), "audited")
    g = lambda k: held.select(F.col("doc_id").alias(k), F.col("group_id").alias(f"g{k}"))
    met = materialise(met, "partners")
    side = join_small(g("p"), met, "p", "inner", 16)
    both = join_small(g("q"), side, "q", "inner", 24)
    per = both.groupBy(F.col("q").alias("doc_id")).agg(F.count("*").alias("partners"), F.count_if(F.col("gp") == F.col("gq")).alias("found"))
    every = docs.sparkSession.createDataFrame([(r.doc_id,) for r in asked], "doc_id bigint").join(per, "doc_id", "left").na.fill(0, ["partners", "found"])
    total = every.agg(F.when(F.sum("partners") > 0, F.sum("found") / F.sum("partners")).otherwise(1.0).alias("recall"))
    return every.crossJoin(F.broadcast(total)).select("doc_id", "partners", "found", F.round("recall", 6).alias("recall"))  # one row


def deduplicate(docs: DataFrame, **options) -> DataFrame:
    """The first document of each group and all that are in none; of rows with one doc_id one stays, rows without an id stay."""
    with scope() as made:
        gone = materialise(groups(docs, **options).where("not kept").select(F.col("doc_id").alias("__copy")), "copies")
        release(made, gone)
    left = join_small(docs, gone, docs["doc_id"].cast("bigint") == gone["__copy"], "left_anti", 16)
    if docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count():
        left = left.where("doc_id is null").unionAll(left.where("doc_id is not null").dropDuplicates(["doc_id"]))
    return left
