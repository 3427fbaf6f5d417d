"""Near copies whose codes share no shard."""

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline as cp
from rankstore.llm import kernels, simhash


def links(code, sketch, least=0.5, reach=simhash.REACH):
    i, j = np.nonzero(np.triu(simhash.hamming(code[:, None], code[None, :]) <= reach, 1))
    ok = simhash.similarity(sketch[i], sketch[j]) >= least
    return i[ok], j[ok]


@pytest.fixture(scope="module")
def apart():
    """Texts in pairs: near copies within ``RADIUS`` or ``REACH`` bits that agree in none of the fourteen bands."""
    rng = np.random.default_rng(21)
    vocab = ["w" + "".join(chr(97 + int(c)) for c in rng.integers(0, 26, 5)) for _ in range(4000)]
    masks, texts, bits = [sum(1 << at for at in band) for band in simhash.BANDS], [], []
    for n in (9, 40, 90, 400):
        base = [rng.choice(vocab, n) for _ in range(3000)]
        near = [np.where(rng.random(n) < 0.16, rng.choice(vocab, n), b) for b in base]
        one, two = ([" ".join(t) for t in side] for side in (base, near))
        (x, p), (y, q) = (simhash.signatures(kernels.Words(pa.array(side))) for side in (one, two))
        d = simhash.hamming(x, y)
        ok = np.flatnonzero((d <= simhash.REACH) & (simhash.similarity(p, q) >= 0.5) & ~simhash.agree(x, y, masks))
        for k in ok[:10].tolist():
            texts += [one[k], two[k]]
            bits.append(int(d[k]))
    assert min(bits) <= simhash.RADIUS < max(bits) and len(bits) > 20
    return texts


def test_near_copies_that_share_no_shard_are_grouped(make, apart):
    got = {r.doc_id: r.group_id for r in simhash.groups(make(dict(enumerate(apart)))).collect()}
    assert all(got[k] == got[k + 1] == k for k in range(0, len(apart), 2))


def test_deduplication_stage_drops_copies_that_share_no_shard(spark, sf, make, apart):
    left = dict(cp.STAGES)["near_dedup"](spark, make(dict(enumerate(apart))), sf)
    assert sorted(r.doc_id for r in left.select("doc_id").collect()) == list(range(0, len(apart), 2))


def test_groups_are_those_of_all_pairs(tables):
    docs = tables("documents")
    rows = simhash.signed_documents(docs).collect()
    reps = [r for r in rows if r.doc_id == r.rep and r.worded]
    code = np.array([r.code for r in reps], np.int64).view(np.uint64)
    sketch = np.frombuffer(b"".join(r.sketch for r in reps), np.uint16).reshape(-1, simhash.SLOTS)
    forest = simhash.Forest(len(reps))
    order = np.argsort([r.doc_id for r in reps])
    for x, y in zip(*links(code[order], sketch[order])):
        forest.join(int(x), int(y))
    ids = [reps[k].doc_id for k in order]
    root = dict(zip(ids, (ids[k] for k in forest.labels())))
    want = {r.doc_id: root.get(r.rep, r.rep) for r in rows}
    assert {r.doc_id: r.group_id for r in simhash.groups(docs).collect()} == want


@pytest.mark.parametrize("least", [0.3, 0.5, 0.9])
def test_similar_sketches_have_keys_in_common(least):
    rng = np.random.default_rng(22)
    base = rng.integers(0, 0xFFFF, (400, simhash.SLOTS)).astype(np.uint16)
    share = rng.choice([0.01, 0.03, 0.1, 0.5, 1.0], 400)[:, None]
    base[rng.random(base.shape) >= share] = 0xFFFF
    near = np.where(rng.random(base.shape) < rng.choice([0.02, 0.1, 0.3, 0.6], 400)[:, None], rng.integers(0, 0xFFFF, base.shape), base).astype(np.uint16)
    near[(base == 0xFFFF) & (rng.random(base.shape) >= 0.3 * share)] = 0xFFFF
    (a, x, p), (b, y, q) = (simhash.slot_keys(s, least) for s in (base, near))
    one, two = ([set() for _ in base] for _ in range(2))
    for sets, row, key in ((one, a, x), (two, b, y)):
        for r, k in zip(row.tolist(), key.tolist()):
            sets[r].add(k)
    alike = np.flatnonzero((simhash.similarity(base, near) >= least) & (base != 0xFFFF).any(axis=1))
    used = (base != 0xFFFF).sum(axis=1)[alike]
    assert len(alike) > 60 and used.min() < 5 and used.max() > 100
    assert all(len(one[k] & two[k]) >= max(p[k], q[k]) for k in alike.tolist())


def test_all_documents_of_a_key_meet():
    rng = np.random.default_rng(23)
    n = 900
    keyed = np.zeros(n, simhash.KEYED)
    keyed["doc"], keyed["least"] = rng.permutation(n), 1
    keyed["root"] = np.where(rng.random(n) < 0.6, 0, keyed["doc"])
    keyed["code"] = rng.integers(0, 2**63, 40).astype(np.uint64)[rng.integers(0, 40, n)] ^ rng.integers(0, 2**10, n).astype(np.uint64)
    keyed["key"] = np.concatenate([np.zeros(400), np.ones(200), rng.integers(2, 40, 300)])
    got = [x for c in simhash.meetings(keyed, 8, [0xFF]) for x in zip(*(v.tolist() for v in c))]
    want = set()
    for x in range(n):
        for y in range(n):
            u, v = keyed[x], keyed[y]
            if u["doc"] < v["doc"] and u["key"] == v["key"] and u["root"] != v["root"] and simhash.hamming(u["code"], v["code"]) <= 8 and (u["code"] ^ v["code"]) & np.uint64(0xFF):
                want.add((int(u["doc"]), int(v["doc"]), int(u["root"]), int(v["root"]), 1))
    assert len(got) == len(want) and set(got) == want and len(want) > 500
    assert list(simhash.meetings(keyed[:0], 8, [])) == []


def test_pairs_that_meet_are_all_that_can_be_similar():
    rng = np.random.default_rng(24)
    base = rng.integers(0, 0xFFFF, (30, simhash.SLOTS)).astype(np.uint16)
    sketch = np.where(rng.random((300, simhash.SLOTS)) < rng.random(300)[:, None] * 0.7, rng.integers(0, 0xFFFF, (300, simhash.SLOTS)), base[np.arange(300) % 30]).astype(np.uint16)
    sketch[rng.random(sketch.shape) < rng.choice([0, 0.3], 300)[:, None]] = 0xFFFF
    digest = simhash.Digest(sketch)
    keyed = np.zeros(300, simhash.KEYED)
    keyed["doc"] = keyed["root"] = np.arange(300)
    keyed["used"], keyed["low"] = digest.used.T, digest.low.T
    got = {x for c in simhash.meetings(keyed, 0, [], 0.5) for x in zip(*(v.tolist() for v in c[:2]))}
    want = set(zip(*(v.tolist() for v in links(np.zeros(300, np.uint64), sketch))))
    assert want <= got and 100 < len(want) and len(got) < 0.5 * 300 * 299 / 2


def test_keys_are_made_in_pieces_of_bounded_size():
    """A batch as Spark hands it on, of full sketches, was one record batch of keys of 49 MB."""

    class Reps:
        def select(self, *_):
            return self

        def mapInArrow(self, fn, _):
            raise StopIteration(fn)

    n, tasks = 10_000, 3
    rng = np.random.default_rng(25)
    sketch = rng.integers(0, 0xFFFF, (n, simhash.SLOTS)).astype(np.uint16)
    code = rng.integers(0, 2**63, n)
    batch = pa.RecordBatch.from_arrays([pa.array(np.arange(n)), pa.array(code), pa.array([s.tobytes() for s in sketch], pa.binary()), pa.array(np.arange(n) // 2)], ["doc_id", "code", "sketch", "root"])
    with pytest.raises(StopIteration) as seek:
        simhash.far_links(Reps(), tasks * simhash.TASK_KEYS * 2 // simhash.SLOTS, simhash.REACH, 0.5, [])
    got, most = [], 0
    for out in seek.value.value(iter([batch.slice(0, 0), batch])):
        most = max(most, out.nbytes)
        assert set(out.column(0).to_pylist()) <= set(range(tasks))
        got += [np.frombuffer(x, simhash.KEYED)[["doc", "root", "code", "key"]] for x in out.column(1).to_pylist()]
    assert most < 16 << 20
    got = np.sort(np.concatenate(got))
    row, key, _ = simhash.slot_keys(sketch, 0.5)
    assert len(got) == len(key) > 700_000
    order = np.lexsort((kernels.mix(key) & np.uint64(0xFFFFFFFF), row))
    assert (got["doc"] == row[order]).all() and (got["root"] == row[order] // 2).all() and (got["code"] == code.view(np.uint64)[row[order]]).all()
    assert (np.sort(got["key"]) == np.sort((kernels.mix(key) & np.uint64(0xFFFFFFFF)).astype(np.uint32))).all()


def test_rows_of_a_column_are_read_where_they_lie():
    rows = np.zeros(9, simhash.KEYED)
    rows["doc"] = np.arange(9)
    column = pa.array([rows[:2].tobytes(), rows[2:3].tobytes(), b"", rows[3:].tobytes()], pa.binary())
    for lo, hi in ((0, 4), (1, 4), (1, 2), (2, 3), (3, 4)):
        part = column.slice(lo, hi - lo)
        assert simhash.keyed_rows(part).tobytes() == b"".join(part.to_pylist())
