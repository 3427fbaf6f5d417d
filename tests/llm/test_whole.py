"""Operators do the whole of their job: cases that a narrower version missed."""

import math
import re
import resource

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from rankstore.llm import decontam, kernels, pii, simhash, spotsigs, tokencount, toxicity


def words(text):
    return re.findall(r"[^\W_]+", (text or "").lower())

def test_examples_are_copies_only_if_similar():
    docs = pq.read_table("/root/testdata/sf0.01/documents.parquet")
    known = {r["doc_id"]: r["toxic"] for r in pq.read_table("/root/testdata/sf0.01/labels.parquet").to_pylist()}
    text = {i: t or "" for i, t in zip(docs["doc_id"].to_pylist(), docs["text"].to_pylist()) if known.get(i) in (0, 1)}
    order = sorted(text)
    y = np.array([known[i] for i in order])
    _, sketch = simhash.signatures(kernels.Words(pa.array([text[i] for i in order])))
    lead = toxicity.leads(y, sketch)
    pairs = [set(zip(w, w[1:])) for w in (words(text[i]) for i in order)]
    for c in (0, 1):
        own = np.flatnonzero(y == c)
        near = [max((len(pairs[i] & pairs[j]) / max(1, len(pairs[i] | pairs[j])) for j in own[:k]), default=0) for k, i in enumerate(own)]
        assert all(x > 0.3 or len(words(text[order[i]])) < 2 for i, x in zip(own, near) if not lead[i])  # a sketch of 128 slots is off by a few hundredths
        assert lead[own].sum() >= 0.9 * len(own)
    one = np.array([0, 1, 0])
    assert toxicity.leads(one, np.repeat(sketch[:1], 3, axis=0)).tolist() == [True, True, False]


def test_every_document_is_searched(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    known = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = {r.doc_id: r for r in toxicity.scores(docs, known).collect()}
    text = {r.doc_id: words(r.text) for r in docs.select("doc_id", "text").collect()}
    examples = {n.doc_id for r in got.values() for n in r.neighbours}
    common = set().union(*(text[i] for i in examples))
    worded = [i for i, t in text.items() if common & set(t)]
    assert len(worded) > 900 and all(got[i].neighbours for i in worded)


def test_nearest_is_exact_over_all_words():
    rng = np.random.default_rng(3)
    n, v = 1500, 900
    size = rng.integers(1, 60, n)
    first = np.append(0, np.cumsum(size))
    term = np.concatenate([np.sort(rng.choice(v, s, replace=False, p=(w := 1 / np.arange(1, v + 1)) / w.sum())) for s in size])
    tf, idf = rng.integers(1, 5, len(term)), rng.uniform(1, 6, v)
    idf[700:720] *= 40  # terms that rule the vectors that have them: few blocks are left for those
    ix = toxicity.Index(first, term, tf, idf, np.arange(n), rng.integers(0, 2, n), np.ones(2))
    m = np.zeros((n, v))
    m[np.repeat(np.arange(n), size), term] = (1 + np.log(tf)) * idf[term]
    m /= np.linalg.norm(m, axis=1)[:, None]
    sims = m @ m.T
    for i in range(0, n, 50):
        s = slice(first[i], first[i + 1])
        bound = ix.bounds(term[s], m[i, term[s]])
        assert (np.maximum.reduceat(sims[i][ix.rows], np.arange(0, n, toxicity.BLOCK)) <= bound + 1e-9).all()
    np.fill_diagonal(sims, -1)
    whole = []
    all_, ix._all = ix._all, lambda who, *rest: (whole.append(len(who)), all_(who, *rest))
    rows, got = ix.nearest(first, term, tf, 15, np.arange(n))
    assert 0 < sum(whole) < n  # both ways are taken
    want = -np.sort(-np.maximum(sims, 0), axis=1)[:, :15]
    assert np.allclose(got, want, atol=2e-9)
    assert np.allclose(np.where(rows >= 0, np.take_along_axis(sims, np.maximum(rows, 0), 1), 0), want, atol=2e-9)


def isotonic_weighted(rows, base):
    """Pool adjacent violators over (vote, label, weight); each pool has weight four of the base rate besides."""
    pools = []
    for v in sorted({v for v, _, _ in rows}):
        own = [(y, w) for x, y, w in rows if x == v]
        pools.append([v, sum(y * w for y, w in own), sum(w for _, w in own)])
        while len(pools) > 1 and pools[-2][1] / pools[-2][2] >= pools[-1][1] / pools[-1][2]:
            _, y, n = pools.pop()
            pools[-1] = [pools[-1][0], pools[-1][1] + y, pools[-1][2] + n]
    steps, top = [], 0
    for lo, y, n in pools:
        top = max(top, (y + 4 * base) / (n + 4))
        steps.append((lo, top))
    return lambda v: ([p for lo, p in steps if lo <= v] or [steps[0][1]])[-1]


def test_scores_against_brute_force(spark):
    sf = "/root/testdata/sf0.01"
    docs, known = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = {r.doc_id: r for r in toxicity.scores(docs, known).collect()}
    label = {r.doc_id: r.toxic for r in known.collect() if r.toxic in (0, 1)}
    bag = {}
    for r in docs.select("doc_id", "text").collect():
        own = {}
        w = kernels.Words(pa.array([r.text or ""]))
        for x in [w.text(i) for i in range(len(w.h))]:
            own[x] = own.get(x, 0) + 1
        bag[r.doc_id] = own
    text = {r.doc_id: r.text or "" for r in docs.collect()}
    order = sorted(i for i in label if i in bag)
    _, sketch = simhash.signatures(kernels.Words(pa.array([text[i] for i in order])))
    lead = toxicity.leads(np.array([label[i] for i in order]), sketch)
    ex = [i for i, k in zip(order, lead) if k]
    n1 = sum(label[i] for i in ex)
    n0 = len(ex) - n1
    share = {0: sum(v == 0 for v in label.values()) / n0, 1: sum(v == 1 for v in label.values()) / n1}
    df, a, b = {}, {}, {}
    for i, own in bag.items():
        for t in own:
            df[t] = df.get(t, 0) + 1
    for i in ex:
        for t in bag[i]:
            (a if label[i] else b)[t] = (a if label[i] else b).get(t, 0) + 1
    weight = {}
    for t in {*a, *b}:
        x, y = a.get(t, 0), b.get(t, 0)
        g = 0.0
        for seen, expect in ((x, (x + y) * n1 / (n0 + n1)), (y, (x + y) * n0 / (n0 + n1)), (n1 - x, (n0 + n1 - x - y) * n1 / (n0 + n1)), (n0 - y, (n0 + n1 - x - y) * n0 / (n0 + n1))):
            g += 2 * seen * math.log(seen / expect) if seen else 0
        factor = 0.1 + (math.log1p(max(g - 3, 0) / 3) if x * n0 > y * n1 else 0)
        weight[t] = (math.log((1 + len(bag)) / (1 + df[t])) + 1) * factor

    def unit(own):
        v = {t: (1 + math.log(c)) * weight[t] for t, c in own.items() if t in weight}
        n = math.sqrt(sum(x * x for x in v.values()))
        return {t: x / n for t, x in v.items()} if n else {}

    vectors = {i: unit(own) for i, own in bag.items()}
    inverted = {}
    for i in ex:
        for t, x in vectors[i].items():
            inverted.setdefault(t, []).append((i, x))

    def near(i):
        sims = {}
        for t, x in vectors[i].items():
            for j, y in inverted[t]:
                sims[j] = sims.get(j, 0) + x * y
        return sorted(((round(s, 9), -j) for j, s in sims.items() if j != i and s > 1e-12), reverse=True)[:15]

    def vote(n):
        w = [(share[label[-j]] / (1.02 - s), label[-j]) for s, j in n]
        return round(sum(x * y for x, y in w) / sum(x for x, _ in w), 9)

    found = {i: near(i) for i in bag}
    base = share[1] * n1 / (share[0] * n0 + share[1] * n1)
    trained = [i for i in ex if found[i]]
    fitted = isotonic_weighted([(vote(found[i]), label[i], share[label[i]]) for i in trained], base)
    same = 0
    for i in bag:
        assert [r.similarity for r in got[i].neighbours] == pytest.approx([s for s, _ in found[i]], abs=3e-9)
        same += [r.doc_id for r in got[i].neighbours] == [-j for _, j in found[i]]
        assert got[i].score == pytest.approx(fitted(vote(found[i])) if found[i] else base, abs=2e-6)
        assert got[i].toxic == (got[i].score >= 0.5)
    assert same >= 0.99 * len(bag)  # cosines that differ by less than their last place may change places


def test_parts_of_unique_entities_are_removed(make):
    texts = {i: f"the plain words of note {i} go on and on" for i in range(60)}
    texts[3] = "Ask Zorblax first. " + "the plain words go on " * 10 + "mail zorblax.note@corp.example.org soon"
    texts[4] = "card 4111 1111 1111 8237 it was, so the plain one that ends in 8237"
    texts[5] = "here password: Quxify7 and again quxify7, my password"
    got = {r.doc_id: r for r in pii.sanitise(make(texts), report=True).collect()}
    assert got[3].text.startswith("Ask [NAME] first. the plain") and got[3].text.endswith("mail [EMAIL] soon") and got[3].terms == 1
    assert got[4].text == "card [CARD] it was, so the plain one that ends in [NUMBER]"
    assert got[5].text == "here [SECRET] and again [TERM], my password"
    assert all(got[i].text == texts[i] and got[i].terms == 0 for i in texts if i not in (3, 4, 5))


def test_terms_disclose_at_any_distance(make):
    gap = " the plain words go on and on" * 5
    texts = {i: f"the plain words of note {i} go on and on" for i in range(60)}
    for i in range(4):
        texts[i] = f"Zorblax {i}{gap} mail boss@corp.example.org soon"
    got = {r.doc_id: r for r in pii.sanitise(make(texts), report=True).collect()}
    assert all(got[i].text.startswith(f"[NAME] {i} the plain") for i in range(4))


def planted(rng, base, pairs, flips):
    """Distinct random codes with eight common bits; the first ``pairs`` have a partner with so many bits flipped (not the common ones)."""
    codes = rng.integers(0, 2**63, base, dtype=np.uint64) << np.uint64(8)
    f = rng.integers(*flips, pairs)
    masks = np.array([np.bitwise_or.reduce(np.uint64(1) << rng.choice(np.arange(8, 64), k, replace=False).astype(np.uint64)) for k in f])
    return np.unique(np.concatenate([codes, codes[:pairs] ^ masks])), codes[:pairs], codes[:pairs] ^ masks


def test_audited_recall_of_a_large_shard():
    codes, a, b = planted(np.random.default_rng(5), 20_000, 1000, (1, simhash.RADIUS + 1))
    i, j, _ = simhash.near_codes(codes)
    got = set(zip(codes[i].tolist(), codes[j].tolist()))
    assert sum((min(x, y), max(x, y)) in got for x, y in zip(a.tolist(), b.tolist())) >= 0.9 * len(a)


def test_far_codes_share_a_shard(spark):
    rng = np.random.default_rng(6)
    a = rng.integers(-(2**63), 2**63 - 1, 3000)
    flip = np.array([np.bitwise_or.reduce(np.uint64(1) << rng.choice(64, simhash.RADIUS, replace=False).astype(np.uint64)) for _ in a])
    b = (a.view(np.uint64) ^ flip).view(np.int64)
    for n in (10**6, 10**8):
        use = simhash.bands(n)
        assert len(use[0]) == (8 if n == 10**6 else 11)
        shards = [simhash._shard(k, band) for k, band in enumerate(use)]
        both = [np.array(spark.createDataFrame([(int(c),) for c in x], "code bigint").select(*shards).collect()) for x in (a, b)]
        assert (both[0] == both[1]).any(axis=1).mean() >= 0.94
        assert (both[0] >> len(use[0]) == np.arange(len(shards))).all()


def test_many_documents_of_one_code():
    rng = np.random.default_rng(7)
    n = 20_000
    sketch = rng.integers(0, 0xFFFF, (n, simhash.SLOTS)).astype(np.uint16)
    sketch[5000:9000] = sketch[5000]  # equal ones
    sketch[9000:12_000] = sketch[9000]  # near ones: a third of the slots differ
    for k in range(9000, 12_000):
        at = rng.choice(simhash.SLOTS, 42, replace=False)
        sketch[k, at] = rng.integers(0, 0xFFFF, 42)
    limit = resource.getrlimit(resource.RLIMIT_AS)
    resource.setrlimit(resource.RLIMIT_AS, (int(open("/proc/self/statm").read().split()[0]) * 4096 + (2 << 30), limit[1]))
    try:
        edges = simhash.shard_edges(np.arange(n), np.zeros(n, np.uint64), sketch, simhash.RADIUS, 0.4)
    finally:
        resource.setrlimit(resource.RLIMIT_AS, limit)
    forest = simhash.Forest(n)
    for x, y in edges:
        assert forest.join(x, y)
    root = forest.labels()
    assert (root[5000:9000] == 5000).all() and (root[9000:12_000] == 9000).all()
    alone = np.r_[0:5000, 12_000:n]
    assert len(np.unique(root[alone])) == len(alone)


def test_blocks_of_a_shard_against_all_pairs(monkeypatch):
    rng = np.random.default_rng(8)
    for limit in (10, 200_000):
        monkeypatch.setattr(simhash, "BLOCK_PAIRS", limit)
        base = rng.integers(0, 200, (40, simhash.SLOTS)).astype(np.uint16)
        sketch = base[rng.integers(0, 40, 300)]
        sketch = np.where(rng.random(sketch.shape) < 0.25, rng.integers(0, 200, sketch.shape), sketch).astype(np.uint16)
        code = rng.integers(0, 4, 300).astype(np.uint64)
        edges = simhash.shard_edges(np.arange(300), code, sketch, simhash.RADIUS, 0.5)
        got, want = simhash.Forest(300), simhash.Forest(300)
        for x, y in edges:
            got.join(x, y)
        for x in range(300):
            for y in np.flatnonzero(simhash.similarity(sketch[x + 1 :], sketch[x][None, :]) >= 0.5) + x + 1:
                want.join(x, int(y))
        assert (got.labels() == want.labels()).all()


def test_shards_are_scanned_whole(monkeypatch):
    codes, a, b = planted(np.random.default_rng(9), 9001, 900, (1, simhash.REACH + 1))
    parts = list(simhash.scan(codes[:1500], simhash.REACH))
    i, j, d = (np.concatenate(x) for x in zip(*parts))
    every = simhash.hamming(codes[:1500, None], codes[None, :1500])
    assert sorted(zip(i.tolist(), j.tolist())) == sorted(zip(*(x.tolist() for x in np.nonzero(np.triu(every <= simhash.REACH, 1)))))
    assert (every[i, j] == d).all()
    monkeypatch.setattr(simhash, "SmallWorld", None)  # no graph, whose searches cost more than all pairs of a shard of this size
    monkeypatch.setattr(simhash, "SCAN_PAIRS", 1000)
    at = np.searchsorted(codes, np.stack([a, b], axis=1))
    rng = np.random.default_rng(10)
    sketch = rng.integers(0, 0xFFFF, (len(codes), simhash.SLOTS)).astype(np.uint16)
    for x, y in at:
        sketch[y] = sketch[x]
    edges = simhash.shard_edges(np.arange(len(codes)), codes, sketch, simhash.RADIUS, 0.5)
    assert {tuple(sorted(e)) for e in edges} == {tuple(sorted(e)) for e in at.tolist()}


def test_pairs_are_verified_in_one_shard():
    masks = [0xFF, 0xFF00]
    code = np.array([0x010203, 0x010203, 0x010303, 0x010204, 0x010305], np.uint64)
    sketch = np.zeros((5, simhash.SLOTS), np.uint16)
    root = lambda edges: sorted(tuple(sorted(e)) for e in edges)
    assert len(simhash.shard_edges(np.arange(5), code, sketch, simhash.RADIUS, 0.5)) == 4
    assert root(simhash.shard_edges(np.arange(3), code[:3], sketch[:3], simhash.RADIUS, 0.5, masks[:1])) == []
    assert root(simhash.shard_edges(np.arange(5)[[0, 3]], code[[0, 3]], sketch[:2], simhash.RADIUS, 0.5, masks[:1])) == [(0, 3)]
    assert root(simhash.shard_edges(np.arange(5)[[0, 3]], code[[0, 3]], sketch[:2], simhash.RADIUS, 0.5, masks)) == []


def test_pairs_of_a_shard_that_can_t_be_similar_cost_no_sketches(monkeypatch):
    rng = np.random.default_rng(11)
    base = rng.integers(0, 2**63, 4, dtype=np.uint64)
    flips = np.array([np.bitwise_or.reduce(np.uint64(1) << rng.choice(64, 5, replace=False).astype(np.uint64)) for _ in range(1200)])
    codes = np.unique(base[rng.integers(0, 4, 1200)] ^ flips)  # near codes, most of different texts
    n = len(codes)
    sketch = rng.integers(0, 0xFFFF, (n, simhash.SLOTS)).astype(np.uint16)
    sketch[n // 2 : n // 2 + 100] = sketch[n // 2 - 100 : n // 2]
    sketch[rng.random(sketch.shape) < rng.choice([0, 0.3, 0.97], (n, 1))] = 0xFFFF  # some short texts
    x, y = np.triu_indices(n, 1)
    true = np.concatenate([simhash.similarity(sketch[x[s : s + 50_000]], sketch[y[s : s + 50_000]]) for s in range(0, len(x), 50_000)])
    for least in (0.05, 0.5, 1.0):
        assert simhash.Digest(sketch).may(x, y, least)[true >= least].all()
    want = simhash.Forest(n)
    for u, v in zip(*(k[(simhash.hamming(codes[x], codes[y]) <= simhash.REACH) & (true >= 0.5)].tolist() for k in (x, y))):
        want.join(u, v)
    whole, rows = simhash.similarity, []
    monkeypatch.setattr(simhash, "similarity", lambda a, b: rows.append(len(a)) or whole(a, b))
    got = simhash.Forest(n)
    for u, v in simhash.shard_edges(np.arange(n), codes, sketch, simhash.RADIUS, 0.5):
        got.join(u, v)
    assert (got.labels() == want.labels()).all() and len(np.unique(want.labels())) < n
    assert sum(rows) < 0.01 * (simhash.hamming(codes[x], codes[y]) <= simhash.REACH).sum()


def test_groups_don_t_depend_on_where_pairs_are_verified(tables, monkeypatch):
    docs = tables("documents")
    got = []
    for limit in (simhash.SCAN_CODES, 1):  # with 1 no band counts as scanned, so every shard verifies all its pairs
        monkeypatch.setattr(simhash, "SCAN_CODES", limit)
        got.append(sorted(map(tuple, simhash.groups(docs).collect())))
    assert got[0] == got[1]
    assert sum(not r[2] for r in got[0]) > 0


def test_no_pair_of_a_large_shard_is_left_out(monkeypatch):
    codes, _, _ = planted(np.random.default_rng(12), 6000, 2500, (simhash.RADIUS - 2, simhash.REACH + 1))
    every = simhash.hamming(codes[:, None], codes[None, :]) <= simhash.REACH
    want = set(zip(*(x.tolist() for x in np.nonzero(np.triu(every, 1)))))
    monkeypatch.setattr(simhash, "SCAN_CODES", 1000)
    i, j, _ = (np.concatenate(x) for x in zip(*simhash.near_pairs(codes)))
    assert len(i) == len(want) and set(zip(i.tolist(), j.tolist())) == want


def test_parts_of_a_shard_meet():
    rng = np.random.default_rng(13)
    codes, _, _ = planted(rng, 300, 200, (1, simhash.REACH + 1))
    codes = np.concatenate([codes, codes[:50], codes[:50]])  # several documents of one code
    n = len(codes)
    sketch = rng.integers(0, 200, (5, simhash.SLOTS)).astype(np.uint16)[rng.integers(0, 5, n)]
    sketch = np.where(rng.random(sketch.shape) < 0.2, rng.integers(0, 200, sketch.shape), sketch).astype(np.uint16)
    part = rng.integers(0, 3, n)

    def roots(edges):
        f = simhash.Forest(n)
        for x, y in edges:
            f.join(x, y)
        return f.labels().tolist()

    for elsewhere in ([], [0xFF00, 0xFF0000]):
        got = []
        for a, b in ((0, 0), (1, 1), (2, 2), (0, 1), (0, 2), (1, 2)):
            at = np.flatnonzero((part == a) | (part == b))
            edges = simhash.shard_edges(at, codes[at], sketch[at], simhash.RADIUS, 0.5, elsewhere, None if a == b else part[at] == b)
            assert a == b or all({part[x], part[y]} == {a, b} for x, y in edges)
            got += edges
        want = roots(simhash.shard_edges(np.arange(n), codes, sketch, simhash.RADIUS, 0.5, elsewhere))
        assert roots(got) == want and 1 < len(set(want)) < n


def test_groups_of_a_shard_over_the_limit(make, monkeypatch):
    """One shard has all documents and is up to many times the limit: its parts lose no link."""
    rng = np.random.default_rng(14)
    vocab = ["w" + "".join(chr(97 + int(c)) for c in rng.integers(0, 26, 5)) for _ in range(3000)]
    base = [rng.choice(vocab, 80) for _ in range(60)]
    near = [np.where(rng.random(80) < 0.06, rng.choice(vocab, 80), b) for b in base]
    docs = make({k: " ".join(t) for k, t in enumerate(base + near + base[:5])})
    monkeypatch.setattr(simhash, "bands", lambda n: [tuple()])
    monkeypatch.setattr(simhash, "_shard", lambda k, band: simhash.F.lit(0).cast("bigint"))
    want = sorted(map(tuple, simhash.groups(docs).collect()))
    for limit in (60, 7):
        monkeypatch.setattr(simhash, "SCAN_CODES", limit)
        assert sorted(map(tuple, simhash.groups(docs).collect())) == want
    assert sum(not r[2] for r in want) > 50


def test_audit_over_all_shards(spark, tables):
    docs = tables("documents")
    rows = simhash.audit(docs).collect()
    assert len(rows) == min(simhash.AUDIT_QUERIES, len(rows)) and sum(r.partners for r in rows) > 0
    assert rows[0].recall >= 0.9 and rows[0].recall == round(sum(r.found for r in rows) / sum(r.partners for r in rows), 6)
    assert simhash.audit(docs.limit(0)).count() == 0


def test_long_test_items(spark, make):
    rng = np.random.default_rng(9)
    vocab = ["w" + "".join(chr(97 + int(c)) for c in rng.integers(0, 26, 5)) for _ in range(5000)]
    item = " ".join(rng.choice(vocab, 40_000))
    w = item.split()
    texts = {1: item, 2: " ".join(w[:21_000]), 3: " ".join(w[:15_000]), 4: "here it is: " + item.upper() + " and no more", 5: " ".join(rng.choice(vocab, 3000)), 6: " ".join(rng.permutation(w)[:30_000])}
    texts[7] = " ".join(x if rng.random() > 0.1 else "edited" for x in w)
    bench = spark.createDataFrame([(1, item), (1, "short one of five words"), (2, " ".join(w[100:130]))], "item_id bigint, text string")
    got = {(r.doc_id, r.item_id): r for r in decontam.contamination(make(texts), bench).collect()}
    assert {d for d, i in got if i == 1} == {1, 2, 4, 7} and {d for d, i in got if i == 2} == {1, 2, 3, 4, 7}
    assert got[1, 1].score == 1 and (got[4, 1].start_word, got[4, 1].end_word) == (3, 40_003)
    assert abs(got[2, 1].score - 0.525) < 0.005 and got[7, 1].score > 0.6


def test_common_words_load_all_buckets(spark, make):
    n = 4000
    got = tokencount.token_counts(make({i: f"the word {i % 7}" for i in range(n)})).collect()
    assert sorted(r.doc_id for r in got) == list(range(n))
    assert {(r.n_pretokens, r.n_tokens) for r in got} == {(3, 3)}


def test_one_spot_in_all_documents(make):
    n = 20_000
    texts = {i: f"the alpha beta, the a{i // 2}x b{i // 2}x, the c{i}x d{i}x" for i in range(n)}
    got = {r.doc_id: (r.n_spots, r.group_id) for r in spotsigs.groups(make(texts)).collect()}
    assert got == {i: (3, i // 2 * 2) for i in range(n)}


def test_sanitised_texts_against_brute_force(spark):
    """Every text of the table, with entities, co-occurrence and rewriting done by plain dictionaries."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {r.doc_id: r for r in pii.sanitise(docs, report=True).collect()}
    text = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    parsed, seen = {}, {}
    for i, t in text.items():
        w = kernels.Words(pa.array([t]))
        raw = t.encode()
        found = [(m.start(), m.end(), pii.KINDS.index(m.lastgroup)) for m in pii._FIND.finditer(raw)]
        free = [k for k in range(len(w.h)) if not any(w.start[k] < b and w.end[k] > a for a, b, _ in found)]
        names = [w.text(k) for k in range(len(w.h))]
        parsed[i] = (raw, w, found, free, names)
        for t_ in set(names):
            seen[t_] = seen.get(t_, 0) + 1
    docs_of, own_of = {}, {}
    for i, (raw, w, found, free, names) in parsed.items():
        outside = {names[k] for k in free}
        for a, b, kind in found:
            value = raw[a:b].lower()
            e = (kind, value)
            docs_of.setdefault(e, set()).add(i)
            lo = a + min(x for x in (raw[a:b].find(b"="), raw[a:b].find(b":")) if x >= 0) if pii.KINDS[kind] == "SECRET" else a
            parts = {names[k] for k in range(len(names)) if w.start[k] >= lo and w.start[k] < b and w.end[k] - w.start[k] >= 3}
            for p in parts & outside:
                own_of.setdefault((e, p), set()).add(i)
    n = len(text)
    bad = {}
    for e, who in docs_of.items():
        met = {}
        for i in who:
            raw, w, found, free, names = parsed[i]
            for t in {names[k] for k in free}:
                met.setdefault(t, set()).add(i)
        for t, where in met.items():
            enough = len({text[i] for i in where}) >= pii.MIN_SUPPORT and len({text[i] for i in who}) >= pii.MIN_SUPPORT
            own = own_of.get((e, t), set())
            count = where if enough else own
            if (enough or own) and math.log2(len(count) * n / (len(who) * seen[t])) >= pii.DISCLOSURE * math.log2(n / len(who)) - 1e-12:
                bad.setdefault(e, set()).add(t)
    terms = 0
    for i, (raw, w, found, free, names) in parsed.items():
        flags = set()
        for a, b, kind in found:
            flags |= bad.get((kind, raw[a:b].lower()), set())
        cuts = [(a, b, b"[" + pii.KINDS[k].encode() + b"]") for a, b, k in found]
        mine = [k for k in free if names[k] in flags]
        cuts += [(int(w.start[k]), int(w.end[k]), pii.generalise(raw[w.start[k] : w.end[k]])) for k in mine]
        out, at = b"", 0
        for a, b, label in sorted(cuts):
            out, at = out + raw[at:a] + label, b
        terms += len(mine)
        assert (got[i].text or "").encode() == out + raw[at:], i
        assert (got[i].entities, got[i].terms) == (len(found), len(mine))
    assert terms > 0
