"""Each operator against brute force, and on awkward tables."""

import collections
import random
import re

import duckdb
import numpy as np
import pytest

from rankstore.llm import decontam, packing, pii, quality, queries, repeats, rlz, simhash, spotsigs, suffix, tokencount, toxicity
from rankstore.llm.graph import components

WORD = re.compile(r"[^\W_]+")


def words(text):
    return WORD.findall((text or "").lower())


def vocabulary(n, seed=0):
    r = random.Random(seed)
    return ["".join(r.choice("bcdfgklmnprst") + r.choice("aeiou") for _ in range(r.randint(1, 4))) for _ in range(n)]


def prose(r, vocab, n):
    return " ".join(r.choice(vocab) for _ in range(n))


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(2, 1, 0), (5, 0, 1), (6, None, None), (None, 1, 1), (99, 0, 1), (7, 1, 0), (7, 0, 1)], "doc_id bigint, quality int, toxic int")


# 1


def test_plan_fills_exactly_first():
    p = packing.Plan({10: 2, 6: 1, 4: 1, 5: 1, 3: 2, 2: 3, 7: 1}, 10)
    used = collections.Counter()
    for k, lo, hi, base, _ in p.rows:
        for i in range(hi - lo):
            used[base + i] += k
    assert sum(hi - lo for _, lo, hi, _, _ in p.rows) == 11 and max(used.values()) <= 10
    assert p.exact_bins == sum(v == 10 for v in list(used.values())[: p.exact_bins]) >= 4
    assert packing.Plan({}, 8).bins == 0 and packing.Plan({1: 16}, 8).bins == 2


@pytest.mark.parametrize("seed", range(6))
def test_plan_against_plain_best_fit(seed):
    r = random.Random(seed)
    counts = {r.randint(1, 64): r.randint(1, 40) for _ in range(40)}
    p = packing.Plan(counts, 64)
    placed, fill = collections.Counter(), collections.Counter()
    for k, lo, hi, base, _ in p.rows:
        placed[k] += hi - lo
        for i in range(hi - lo):
            fill[base + i] += k
    assert placed == counts and max(fill.values()) <= 64
    bins = []
    for k in sorted((x for x, n in counts.items() for _ in range(n)), reverse=True):
        fit = [b for b in range(len(bins)) if bins[b] >= k]
        if fit:
            bins[min(fit, key=lambda b: bins[b])] -= k
        else:
            bins.append(64 - k)
    assert p.bins <= len(bins) * 1.05 + 1


def test_pack(tables, awkward):
    docs = tables("documents")
    got = packing.pack(docs, 300).collect()
    text = {r[0]: r[1].split() for r in docs.select("doc_id", "text").collect()}
    seen = collections.defaultdict(dict)
    assert sorted(r.bin for r in got) == list(range(len(got)))
    for r in got:
        assert r.used == sum(r.lengths) <= 300
        flat = []
        for d, p, n in zip(r.doc_ids, r.parts, r.lengths):
            assert text[d][p * 300 : p * 300 + 300][:n] == text[d][p * 300 : p * 300 + n]
            seen[d][p] = n
            flat += text[d][p * 300 : p * 300 + n]
        assert r.text.split() == flat
    assert {d: sum(p.values()) for d, p in seen.items()} == {d: len(t) for d, t in text.items() if t}
    total = sum(len(t) for t in text.values())
    assert len(got) <= total / 300 * 1.02 + 1
    odd = packing.pack(awkward).collect()
    assert sorted({d for r in odd for d in r.doc_ids}) == [4, 5, 6, 7, 8] and max(r.used for r in odd) == 2048
    assert packing.pack(awkward.limit(0)).count() == 0


# 2


def test_small_world_recall():
    rng = np.random.default_rng(4)
    base = rng.integers(0, 2**63, 1500, dtype=np.uint64)
    flips = np.array([np.bitwise_xor.reduce(np.uint64(1) << rng.choice(64, rng.integers(1, 9), replace=False).astype(np.uint64)) for _ in range(900)])
    codes = np.unique(np.concatenate([base, base[:900] ^ flips]))
    d = simhash.hamming(codes[:, None], codes[None, :])
    i, j = np.nonzero(np.triu(d <= simhash.RADIUS, 1))
    a, b, dist = simhash.near_codes(codes)
    got = {(x, y) for x, y, z in zip(a.tolist(), b.tolist(), dist.tolist()) if z <= simhash.RADIUS}
    truth = set(zip(i.tolist(), j.tolist()))
    assert got <= truth and len(got) >= 0.9 * len(truth)
    assert all(d[x, y] == z for x, y, z in zip(a, b, dist))
    parts = simhash.near_codes(codes, nodes=700)
    assert len({(x, y) for x, y, z in zip(*parts) if z <= simhash.RADIUS} & truth) >= 0.9 * len(truth)


def test_near_copies(make):
    r, vocab = random.Random(1), vocabulary(4000)
    texts, group, k = {}, {}, 0
    for g in range(60):
        t = prose(r, vocab, r.randint(60, 500))
        for c in range(r.choice([1, 1, 2, 3, 8])):
            w = t.split()
            if c > 1:
                for _ in range(len(w) // 25):
                    w[r.randrange(len(w))] = r.choice(vocab)
            texts[k] = " ".join(w) if c != 1 else t
            group[k] = g
            k += 1
    got = {x.doc_id: x for x in simhash.groups(make(texts)).collect()}
    assert set(got) == set(texts)
    pairs = [(a, b) for a in texts for b in texts if a < b and group[a] == group[b]]
    assert sum(got[a].group_id == got[b].group_id for a, b in pairs) >= 0.9 * len(pairs)
    assert all(group[x.group_id] == group[i] for i, x in got.items())
    left = simhash.deduplicate(make(texts))
    assert left.count() == sum(x.kept for x in got.values()) and left.columns == make(texts).columns


def test_near_copies_awkward(awkward):
    got = {r.doc_id: r for r in simhash.groups(awkward).collect()}
    assert sorted(got) == list(range(1, 9)) and got[2].group_id == 1 and all(got[i].kept for i in (1, 3, 4, 5, 6, 7, 8))
    left = simhash.deduplicate(awkward)
    assert left.columns == awkward.columns
    assert sorted((r[0] or 0) for r in left.select("doc_id").collect()) == [0, 1, 3, 4, 5, 6, 7, 8]
    assert simhash.groups(awkward.limit(0)).count() == 0 and simhash.deduplicate(awkward.limit(0)).count() == 0


def test_components(spark):
    r = random.Random(3)
    edges = [(i, i + 1) for i in range(100, 160)] + [(r.randrange(90), r.randrange(90)) for _ in range(50)]
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    got = dict(components(spark.createDataFrame(edges, "a bigint, b bigint")).collect())
    lonely = {a for a, b in edges if a == b}
    assert all(got[x] == root(x) for x in got) and {x for x in up} - set(got) <= lonely
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


# 3


def test_quality(spark, awkward, labels):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    known = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    train, held = known.where("doc_id % 2 = 0"), {r[0]: r[1] for r in known.where("doc_id % 2 = 1").select("doc_id", "quality").collect()}
    got = {r.doc_id: r for r in quality.scores(docs, train).collect()}
    assert len(got) == docs.count()
    assert sum(got[i].good == bool(y) for i, y in held.items()) >= 0.95 * len(held)
    assert {r.doc_id for r in quality.scores(awkward, labels).collect()} == set(range(1, 9))
    assert {r.probability for r in quality.scores(awkward, labels.limit(0)).collect()} == {0.5}
    assert quality.scores(awkward.limit(0), labels).count() == 0


def test_discriminant_is_the_plain_formula():
    rng = np.random.default_rng(0)
    x = [rng.normal(size=(200, 3)), rng.normal(size=(300, 3)) @ np.diag([2, 1, 0.5]) + 1]
    count = np.array([len(a) for a in x], float)
    m = quality.Discriminant(count, np.array([a.sum(0) for a in x]), np.array([a.T @ a for a in x]), pool=0.0, ridge=0.0)
    z = rng.normal(size=(20, 3))
    want = []
    for v in z:
        s = []
        for k in (0, 1):
            mu, c = x[k].mean(0), np.cov(x[k].T, bias=True)
            s.append(np.log(count[k] / count.sum()) - 0.5 * np.log(np.linalg.det(c)) - 0.5 * (v - mu) @ np.linalg.inv(c) @ (v - mu))
        want.append(s[1] - s[0])
    assert np.allclose(m.score(z), want, atol=1e-5)


# 4


def test_token_counts(tables, awkward):
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(tokencount.VOCABULARY, "rb"))}
    enc = tiktoken.Encoding("own", pat_str=tokencount.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = tables("documents")
    text = dict(docs.select("doc_id", "text").collect())
    got = {r.doc_id: r for r in tokencount.token_counts(docs).collect()}
    assert {i: r.n_tokens for i, r in got.items()} == {i: len(enc.encode_ordinary(t)) for i, t in text.items()}
    odd = {r.doc_id: r.n_tokens for r in tokencount.token_counts(awkward).collect()}
    assert sorted(odd) == list(range(1, 9)) and odd[1] == odd[2] == 0 and odd[7] == len(enc.encode_ordinary("another text of seven"))
    assert tokencount.token_counts(awkward.limit(0)).count() == 0


# 5 and 8


def brute_spans(texts, least):
    first, out = {}, {}
    for d in sorted(texts):
        w = words(texts[d])
        for p in range(len(w) - least + 1):
            g = tuple(w[p : p + least])
            if first.setdefault(g, (d, p)) != (d, p):
                out.setdefault(d, set()).update(range(p, p + least))
    spans = set()
    for d, at in out.items():
        run = sorted(at)
        lo = prev = run[0]
        for x in [*run[1:], None]:
            if x is None or x != prev + 1:
                spans.add((d, lo, prev + 1))
                lo = x
            prev = x
    return spans


def passages(seed):
    r, vocab = random.Random(seed), vocabulary(30, seed)
    shared = [prose(r, vocab, r.randint(5, 60)) for _ in range(6)]
    texts = {}
    for d in range(40):
        parts = [prose(r, vocab, r.randint(0, 40)) for _ in range(3)]
        parts.insert(1, r.choice(shared))
        if d % 5 == 0:
            parts.append(" ".join([r.choice(vocab)] * 40))
        if d % 7 == 0:
            parts += [parts[0], r.choice(shared), r.choice(shared)]
        texts[d] = " ".join(parts)
    texts[40] = texts[3]
    texts[41] = texts[3]
    return texts


@pytest.mark.parametrize("method", [suffix, rlz])
@pytest.mark.parametrize("seed,least,window,block", [(0, 12, 4, 10**6), (1, 8, 3, 50), (2, 20, 16, 200)])
def test_repeated_passages(make, method, seed, least, window, block):
    texts = passages(seed)
    got = set(map(tuple, method.duplicate_spans(make(texts), least, window, block).collect()))
    assert got == brute_spans(texts, least)


@pytest.mark.parametrize("method", [suffix, rlz])
def test_repeated_passages_awkward(method, awkward):
    got = set(map(tuple, method.duplicate_spans(awkward).collect()))
    assert got == {(5, 5, 300_000)}  # the first period of the long text stays
    assert method.duplicate_spans(awkward.limit(0)).count() == 0


def test_suffix_array_order():
    r = random.Random(8)
    for n in (1, 2, 7, 60, 300):
        t = np.array([r.randint(5, 9) for _ in range(n)] + [0])
        sa = suffix.suffix_array(t, 400)
        assert sa.tolist() == sorted(range(n + 1), key=lambda i: t[i:].tolist())
        lcp = suffix.common_prefixes(t, sa, 400)
        for k in range(1, n + 1):
            a, b = t[sa[k - 1] :].tolist(), t[sa[k] :].tolist()
            m = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            assert lcp[k] == m


def test_factors_cover_and_copy():
    texts = passages(4)
    hashes = [np.array([hash(x) & 0xFFFFFFFF for x in words(t)], np.int64) for t in texts.values()]
    b = repeats.Block(np.arange(len(hashes)), np.zeros(len(hashes), np.int64), np.concatenate(hashes), np.array([len(h) for h in hashes]))
    begin, length, source = rlz.parse(rlz.Reference(b, 12, 4))
    assert begin.tolist() == [0, *np.cumsum(length)[:-1].tolist()] and length.sum() == len(b.words)
    for i, n, j in zip(begin.tolist(), length.tolist(), source.tolist()):
        if j >= 0:
            assert b.words[i : i + n].tolist() == b.words[j : j + n].tolist() and b.place[j] < b.place[i]


def test_removal(make):
    texts = {0: "Alpha, beta gamma delta. Tail!", 1: "x ALPHA beta; gamma delta y"}
    got = dict(repeats.remove(make(texts), suffix.duplicate_spans(make(texts), 4, 2)).collect())
    assert got == {1: "x  y"}


# 6


def test_entities(make):
    texts = {1: "write to jane.doe@mail.example.com or +1 (017) 555-7713 now", 2: 'host 10.0.0.1, card 4111 1111 1111 1111 and token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" end', 3: "nothing to hide, in 1999 as in 2024", 4: "É 123-45-6789 ü DE89370400440532013000."}
    got = {r.doc_id: r for r in pii.sanitise(make(texts), report=True).collect()}
    assert got[1].text == "write to [EMAIL] or [PHONE] now"
    assert got[2].text == "host [IP], card [CARD] and [SECRET] end"
    assert got[3].text == texts[3] and got[3].entities == 0
    assert got[4].text == "É [SSN] ü [IBAN]." and got[4].n_chars == len(got[4].text)


def test_disclosing_terms(make):
    r, vocab = random.Random(2), vocabulary(800, 9)
    texts = {}
    for i in range(200):
        texts[i] = prose(r, vocab, 80)
    for i in range(0, 12):
        w = prose(r, vocab, 60).split()
        w[30:30] = ["Zorblax", "wrote", "from", "boss@corp.example.org", "the"]
        texts[i] = " ".join(w)
    for i in range(40, 200):
        texts[i] += " the wrote from the end"
    docs = make(texts)
    found, pairs = pii.disclosures(docs)
    # brute force over all documents
    ctx = {}
    for i, t in texts.items():
        w = t.split()
        if "boss@corp.example.org" in w:
            k = w.index("boss@corp.example.org")
            ctx[i] = {x.lower() for x in w[max(0, k - 8) : k] + w[k + 1 : k + 9]}
    n, ne = len(texts), len(ctx)
    want = set()
    for t in set().union(*ctx.values()):
        net = sum(t in c for c in ctx.values())
        nt = sum(t in words(x) for x in texts.values())
        if net >= 3 and np.log2(net * n / (ne * nt)) >= 0.8 * np.log2(n / ne):
            want.add(t)
    assert "zorblax" in want and "the" not in want and "wrote" not in want
    assert pairs.select("t").distinct().count() == len(want)
    got = {r.doc_id: r for r in pii.sanitise(docs, report=True).collect()}
    assert all("Zorblax" not in got[i].text and "[NAME]" in got[i].text and got[i].terms >= 1 for i in range(12))
    assert all(got[i].text == texts[i] for i in range(12, 200))


def test_sanitise_awkward(awkward):
    out = pii.sanitise(awkward)
    assert out.columns == awkward.columns and out.count() == awkward.count()
    assert {r.doc_id: r.text for r in out.where("doc_id < 4").collect()} == {1: None, 2: "", 3: "   \n"}
    assert pii.sanitise(awkward.limit(0), report=True).count() == 0


# 7


def test_spots_against_all_pairs(make):
    r, vocab = random.Random(6), vocabulary(300, 2) + list(spotsigs.COMMON) * 4
    texts = {}
    for i in range(0, 120, 3):
        t = prose(r, vocab, r.randint(0, 200))
        w = t.split()
        for _ in range(len(w) // 20):
            w[r.randrange(len(w))] = r.choice(vocab)
        texts |= {i: t, i + 1: " ".join(w), i + 2: prose(r, vocab, r.randint(0, 60))}
    texts[120] = texts[0].upper()
    common, anchors = set(spotsigs.COMMON) | set(spotsigs.ANCHORS), set(spotsigs.ANCHORS)
    sets = {}
    for i, t in texts.items():
        w = words(t)
        s = set()
        for k, x in enumerate(w):
            rest = [y for y in w[k + 1 :] if y not in common][:2]
            if x in anchors and len(rest) == 2:
                s.add((x, *rest))
        sets[i] = s
    up = {i: i for i in texts}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in texts:
        for b in texts:
            if a < b and sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.5 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    got = {r.doc_id: (r.n_spots, r.group_id) for r in spotsigs.groups(make(texts)).collect()}
    assert got == {i: (len(sets[i]), root(i)) for i in texts}


def test_large_groups_are_paired_in_blocks():
    rng = np.random.default_rng(1)
    who, part = np.arange(3000), np.full(3000, 2 * 5 + 1)
    spot = rng.integers(0, 2, 3000)
    count = np.bincount(spot)[1:] * 30  # as if the group were larger, so that it has several blocks
    spotsigs_hot = spotsigs.cells(np.array([5]), np.array([1]), np.array([5 * spotsigs.HOT_GROUP]), np.ones(3000, bool), part, spot, who)
    row, _, new = spotsigs_hot
    assert (new[spot[row] == 0] == 11).all() and (spot[row] == 0).sum() == (spot == 0).sum()
    seen: dict = {}
    for r, p in zip(row.tolist(), new.tolist()):
        if spot[r] == 1:
            assert p & 127 == 11
            seen.setdefault(p >> 8, []).append((r, p >> 7 & 1))
    met = np.zeros((3000, 3000), np.int8)
    for cell, rows in seen.items():
        r, side = np.array(rows).T
        pair = np.ones((len(r), len(r)), bool) if cell & 1 == 0 else side[:, None] != side[None, :]
        met[np.ix_(r, r)] += pair
    own = np.flatnonzero(spot == 1)
    assert len(seen) == 15 and (met[np.ix_(own, own)] == 1).all() and count.size == 1


def test_spots_awkward(awkward):
    got = {r.doc_id: r.group_id for r in spotsigs.groups(awkward).collect()}
    assert got == {i: i for i in range(1, 9)}
    assert spotsigs.groups(awkward.limit(0)).count() == 0


# 9


def test_nearest_is_exact():
    rng = np.random.default_rng(7)
    n, v = 700, 40

    def bags(count):
        size = rng.integers(1, 9, count)
        first = np.append(0, np.cumsum(size))
        term = np.concatenate([np.sort(rng.choice(v, s, replace=False)) for s in size])
        return first, term, rng.integers(1, 5, len(term))

    first, term, tf = bags(n)
    idf = rng.uniform(1, 6, v)
    ix = toxicity.Index(first, term, tf, idf, np.arange(n), rng.integers(0, 2, n), np.ones(2))

    def dense(first, term, tf):
        m = np.zeros((len(first) - 1, v))
        m[np.repeat(np.arange(len(first) - 1), np.diff(first)), term] = (1 + np.log(tf)) * idf[term]
        return m / np.linalg.norm(m, axis=1)[:, None]

    q = bags(300)
    sims = np.round(dense(*q) @ dense(first, term, tf).T, 9)
    rows, got = ix.nearest(*q, 15, np.full(300, -1))
    for i in range(300):
        order = np.lexsort((np.arange(n), -sims[i]))
        order = order[sims[i][order] > 0][:15]
        assert np.allclose(got[i][: len(order)], sims[i][order], atol=2e-9)
        kth = sims[i][order[-1]]
        clear = sims[i] > kth + 4e-9
        assert set(np.flatnonzero(clear)) <= set(rows[i].tolist())
    own, _ = ix.nearest(first, term, tf, 5, np.arange(n))
    assert all(i not in own[i] for i in range(n))


def test_toxicity(spark, awkward, labels):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    known = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = {r.doc_id: r for r in toxicity.scores(docs, known).collect()}
    insults = set("trash pathetic idiot worthless disgusting stupid clown scum loser moron".split())
    text = {r[0]: set(words(r[1])) for r in docs.select("doc_id", "text").collect()}
    rude = [i for i, t in text.items() if len(t & insults) >= 2]
    assert rude and all(got[i].toxic for i in rude)
    clean = [r[0] for r in known.where("toxic = 0").select("doc_id").collect()]
    assert sum(got[i].toxic for i in clean) <= 0.03 * len(clean)
    assert all(0 <= r.score <= 1 and len(r.neighbours) <= toxicity.NEIGHBOURS for r in got.values())
    left = toxicity.clean(docs, known)
    assert left.count() == sum(not r.toxic for r in got.values())
    assert {r.doc_id for r in toxicity.scores(awkward, labels).collect()} == set(range(1, 9))
    assert toxicity.clean(awkward, labels.limit(0)).count() == awkward.count()
    assert toxicity.scores(awkward.limit(0), labels).count() == 0


# 10


def best_alignment(a, b):
    h, best = [0] * (len(b) + 1), 0
    for x in a:
        prev = h
        h = [0]
        for j, y in enumerate(b):
            h.append(max(0, prev[j] + (2 if x == y else -1), prev[j + 1] - 1, h[j] - 1))
        best = max(best, *h)
    return best


def test_decontamination(spark, make):
    r, vocab = random.Random(5), vocabulary(2000, 3)
    items = {k: prose(r, vocab, r.randint(12, 50)) for k in range(20)}
    texts = {}
    for i in range(120):
        w = prose(r, vocab, r.randint(20, 300)).split()
        if i % 3 == 0:
            c = items[r.randrange(20)].split()
            for _ in range(len(c) * (i % 4) // 12):
                k = r.randrange(len(c))
                c[k : k + 1] = r.choice([[], [r.choice(vocab)], [c[k], r.choice(vocab)]])
            at = r.randrange(len(w))
            w[at:at] = c
        texts[i] = " ".join(w)
    bench = spark.createDataFrame([*items.items(), (50, None), (51, ""), (None, "x y z"), (52, "a b")], "item_id bigint, text string")
    got = {(x.doc_id, x.item_id): x for x in decontam.contamination(make(texts), bench).collect()}
    want = {}
    for i, t in texts.items():
        for k, item in items.items():
            s = best_alignment(words(item), words(t)) / (2 * len(words(item)))
            if s >= 0.5:
                want[i, k] = s
    assert set(got) <= set(want) and len(got) >= 0.95 * len(want)
    assert all(abs(got[p].score - want[p]) < 1e-6 for p in got)
    assert all(p in got for p, s in want.items() if s >= 0.8)
    for (i, k), x in got.items():
        if x.score == 1:
            assert words(texts[i])[x.start_word : x.end_word] == words(items[k])
    blocks = {(x.doc_id, x.item_id) for x in decontam.contamination(make(texts), bench, block_words=60).collect()}
    assert blocks == set(got)
    assert decontam.decontaminate(make(texts), bench).count() == 120 - len({i for i, _ in got})


def test_decontamination_awkward(awkward, spark):
    bench = spark.createDataFrame([(1, "lorem ipsum dolor sit amet lorem ipsum"), (1, "zzz yyy xxx www")], "item_id bigint, text string")
    got = decontam.contamination(awkward, bench).collect()
    assert [(r.doc_id, r.item_id, r.score) for r in got] == [(5, 1, 1.0)]
    assert decontam.decontaminate(awkward, bench).count() == awkward.count() - 1
    assert decontam.contamination(awkward, bench.limit(0)).count() == 0 and decontam.contamination(awkward.limit(0), bench).count() == 0


# queries


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_sql(spark, sf, name):
    c = duckdb.connect()
    c.execute(f"create view documents as select * from '{sf}/documents.parquet'")
    df = queries.queries()[name](spark, sf)
    cols = sorted(df.columns)
    r = c.execute(queries.oracle_sql()[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    assert sorted(tuple(x[k] for k in cols) for x in df.collect()) == sorted(tuple(x[names.index(k)] for k in cols) for x in r.fetchall())
