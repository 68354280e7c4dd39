import random

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from sketchsim.llm import simhash
from sketchsim.llm.common import connected_components
from sketchsim.llm.itq import near_vectors, plan_tables


def brute_fingerprint(text):
    lower = "".join(c.lower() if "A" <= c <= "Z" else c for c in text)
    words, cur = [], ""
    for c in lower + " ":
        if c in " \t\n\x0b\x0c\r":
            words += [cur] if cur else []
            cur = ""
        else:
            cur += c
    if not words:
        return 0
    parts = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hs = [xxhash.xxh64_intdigest(p.encode(), 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def components(n, linked):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(n):
        for b in range(a):
            if linked(a, b) and (r := sorted((root(a), root(b))))[0] != r[1]:
                up[r[1]] = r[0]
    return [root(i) for i in range(n)]


def test_fingerprint_is_brute_force():
    rng = random.Random(1)
    for _ in range(60):
        text = "".join(rng.choice("aAbB \té\x0c\u00a0") for _ in range(rng.randint(0, 300)))
        assert simhash.fingerprint(text) == brute_fingerprint(text)


def test_fingerprint_equals_spark_hash(spark):
    got = spark.sql("SELECT xxhash64('a b c') AS h").first()[0]
    assert simhash.fingerprint("A b\tC") == got % 2**64


@pytest.mark.parametrize("size", [40, 700])
def test_postings_lose_no_component(size):
    rng = random.Random(size)
    base = rng.getrandbits(64)
    fps = {base}
    while len(fps) < size:
        fps.add(base ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(16)) ^ (1 << rng.randrange(16)))
        if len(fps) % 50 == 0 or len(fps) > 500:
            fps.add(base ^ rng.getrandbits(16))
    fps = sorted(fps)
    links = simhash._posting_links(np.array(fps, np.uint64), list(range(len(fps))), 2)
    near = {frozenset(x) for x in links}
    assert components(len(fps), lambda a, b: frozenset((a, b)) in near) == components(len(fps), lambda a, b: (fps[a] ^ fps[b]).bit_count() <= 2)


@pytest.mark.parametrize("max_bits", [0, 1, 2, 3])
def test_every_link_meets_and_the_count_filter_rejects(max_bits):
    rng = random.Random(max_bits)
    masks = simhash.index_masks(max_bits)
    fell = 0
    for _ in range(300):
        a = rng.getrandbits(64)
        b = a
        for bit in rng.sample(range(64), max_bits):
            b ^= 1 << bit
        met = [m for m, _ in masks if (a ^ b) & m == 0]
        assert met and all(any((a ^ b) & x == 0 for x in more) for m, more in masks if m in met)
        c = a ^ sum(rng.randrange(1, 256) << (8 * p) for p in rng.sample(range(8), 4))  # shares four bytes
        if max_bits == 2 and any((a ^ c) & m == 0 for m, _ in masks):
            fell += 1
            assert simhash._posting_links(np.array([a, c], np.uint64), [1, 2], 2) == []
    assert fell > 10 or max_bits != 2


def test_hot_postings_are_split(spark, monkeypatch):
    """Many fingerprints that share four bytes; the split keeps the components."""
    monkeypatch.setattr(simhash, "HOT_ROWS", 20)
    rng = random.Random(5)
    fps = sorted({(rng.getrandbits(6) << 40 | rng.getrandbits(3) << 9 | rng.getrandbits(2)) for _ in range(300)})
    nodes = spark.createDataFrame([(f, i) for i, f in enumerate(fps)], "fp long, rep long")
    links = {frozenset((r.a, r.b)) for r in simhash.link_fingerprints(nodes).collect()}
    assert all((fps[min(x)] ^ fps[max(x)]).bit_count() <= 2 for x in links)
    assert components(len(fps), lambda a, b: frozenset((a, b)) in links) == components(len(fps), lambda a, b: (fps[a] ^ fps[b]).bit_count() <= 2)


def test_near_duplicates(spark, sf_dir, make_docs):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    ids = sorted(texts)
    fps = [brute_fingerprint(texts[i]) for i in ids]
    expected = components(len(ids), lambda a, b: (fps[a] ^ fps[b]).bit_count() <= 2)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs).collect()}
    assert got == {i: (f"{f:016x}", ids[c]) for i, f, c in zip(ids, fps, expected, strict=True)}


def test_odd_rows(spark, make_docs):
    docs = make_docs([(1, None), (2, ""), (3, " \n"), (4, "one two"), (4, "one two"), (None, "x"), (9, "word " * 30000)])
    got = [tuple(r) for r in simhash.near_duplicates(docs).collect()]
    assert len(got) == 7 and {r[2] for r in got if r[0] in (1, 2, 3)} == {1}
    assert simhash.near_duplicates(make_docs([])).count() == 0
    kept = simhash.keep_one(docs)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id) == [1, 4, 9]


def test_similar_documents(make_docs):
    rng = random.Random(3)
    words = ["w%d" % i for i in range(5000)]
    base = [rng.choice(words) for _ in range(200)]
    near = base[:100] + ["new"] + base[101:]  # 5 of 196 shingles differ
    far = base[:60] + [rng.choice(words) for _ in range(140)]
    other = [rng.choice(words) for _ in range(200)]
    docs = make_docs([" ".join(x) for x in (base, near, far, other, base)] + [None, ""])
    assert {r.doc_id: r.component_id for r in simhash.similar_documents(docs).collect()} == {0: 0, 1: 0, 2: 2, 3: 3, 4: 0, 5: 5, 6: 5}
    assert [r.doc_id for r in simhash.keep_one_similar(docs).orderBy("doc_id").collect()] == [0, 2, 3, 5]


def test_similar_documents_around_a_late_center(make_docs):
    """Variants 0.86 similar to a text of high id and about 0.75 to each other."""
    rng = random.Random(8)
    base = ["b%d" % i for i in range(400)]
    rows = []
    for i in range(120):
        own = list(base)
        for k in rng.sample(range(5, 395), 6):  # 30 of 396 shingles
            own[k] = "v%d_%d" % (i, k)
        rows.append((i, " ".join(own)))
    got = {r.component_id for r in simhash.similar_documents(make_docs([*rows, (900, " ".join(base))])).collect()}
    assert got == {0}


def test_similar_short_documents(make_docs):
    """Texts of 8 against 9 words share four of five shingles."""
    rows = []
    for i in range(60):
        own = ["s%d_%d" % (i, k) for k in range(9)]
        rows += [(2 * i, " ".join(own)), (2 * i + 1, " ".join(own[:8]))]
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(make_docs(rows)).collect()}
    assert got == {i: i - i % 2 for i in range(120)}


def test_prefixes_meet_whatever_is_frequent():
    """Sets of similarity 0.8 or more share a shingle of their first ones in any order."""
    rng = np.random.default_rng(4)
    for _ in range(300):
        n = int(rng.integers(1, 200))
        x = rng.integers(0, 2**63, 2 * n, dtype=np.uint64)
        often = rng.permutation(x)[: rng.integers(0, 2 * n)]
        order = simhash.ShingleOrder(often.view(np.int64).tolist())
        a = np.unique(x[:n])
        k = int(rng.integers(0, n // 8 + 1))
        b = np.unique(np.r_[x[k:n], x[n : n + k]])
        both = len(np.intersect1d(a, b))
        if both >= 0.8 * (len(a) + len(b) - both):
            assert np.isin(order.prefix(a, 0.8), order.prefix(b, 0.8)).any()


def posting_row(order, x, fp=None):
    entries = order.prefix(x, 0.8)
    own = x.tobytes() if len(x) <= 40 else None
    return {"h": simhash._content(x)[0], "n": len(x), "fp": fp or simhash.wide_fingerprint(x), "s": own, "t": simhash.entry_codes(entries)}


def maybe(rows):
    kind = pa.list_(pa.struct([("h", pa.int64()), ("n", pa.int32()), ("fp", pa.binary()), ("s", pa.binary()), ("t", pa.binary())]))
    batch = pa.RecordBatch.from_arrays([pa.array([rows], kind)], names=["x"])
    return {frozenset(r.values()) for out in simhash._maybe(iter([batch]), 0.8) for r in out.to_pylist()}


def test_pairs_under_the_guaranteed_tally_fall():
    """Sets that meet in one shingle fall by the tally alone: their fingerprints agree."""
    rng = np.random.default_rng(9)
    order = simhash.ShingleOrder([])
    x, y = (np.unique(np.r_[np.uint64(7), rng.integers(8, 2**63, 180, dtype=np.uint64)]) for _ in range(2))
    near = np.unique(np.r_[x[:-10], rng.integers(2**62, 2**63, 10, dtype=np.uint64)])
    assert order.prefix(x, 0.8)[0] == order.prefix(y, 0.8)[0] == 7
    fp = simhash.wide_fingerprint(x)
    rows = [posting_row(order, z, fp) for z in (x, y, near)]
    assert maybe(rows) == {frozenset((rows[0]["h"], rows[2]["h"]))}


def test_tally_loses_no_pair(monkeypatch):
    """No pair of similarity 0.8 or more falls, whatever its sizes, the order of the index
    and the entries that go along; sets beyond them go on untallied."""
    rng = np.random.default_rng(10)
    kept = 0
    for trial in range(400):
        monkeypatch.setattr(simhash, "TALLIED", int(rng.choice([3, 20, 512])))
        n = int(rng.integers(1, 60 if trial % 2 else 3000))
        x = rng.integers(0, 2**63, 2 * n, dtype=np.uint64)
        order = simhash.ShingleOrder(rng.permutation(x)[: rng.integers(0, 2 * n)].view(np.int64).tolist())
        a = np.unique(x[:n])
        cut, more = (int(v) for v in rng.integers(0, n // 5 + 1, 2))
        b = np.unique(np.r_[x[cut:n], x[n : n + more]])
        both = len(np.intersect1d(a, b))
        if a.tobytes() != b.tobytes() and both >= 0.8 * (len(a) + len(b) - both):
            kept += 1
            rows = [posting_row(order, z) for z in (a, b)]
            assert maybe(rows) == {frozenset(r["h"] for r in rows)}
    assert kept > 100


def test_repeated_codes_are_counted_apart():
    got = simhash._numbered(np.array([5, 5, 9, 5, 9, 9, 9], "<u2"), np.array([3, 1, 3])).tolist()
    assert got == [5, 5 + (1 << 16), 9, 5, 9, 9 + (1 << 16), 9 + (2 << 16)]


def test_wide_fingerprints_pass_pairs_at_the_border():
    rng, most = np.random.default_rng(4), 0
    for n in (36, 60, 180, 900):
        for _ in range(400):
            x = rng.integers(0, 2**63, n + n // 9, dtype=np.uint64)
            a, b = (np.unpackbits(np.frombuffer(simhash.wide_fingerprint(y), np.uint8)) for y in (x[:n], x[n // 9 :]))
            most = max(most, int((a != b).sum()))
    assert most <= simhash.MAYBE_BITS - 16


def test_recall_of_similar_documents_is_whole(spark):
    """Every pair at 0.8 or more in the given documents is linked, and none below."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    sets = {r.doc_id: set(simhash.shingle_hashes(r.text).tolist()) for r in docs.collect()}
    ids, holders = sorted(sets), {}
    for d in ids:
        for s in sets[d]:
            holders.setdefault(s, []).append(d)
    tally = {}
    for held in holders.values():
        for i, b in enumerate(held):
            for a in held[:i]:
                tally[a, b] = tally.get((a, b), 0) + 1
    linked = {k for k, both in tally.items() if both >= 0.8 * (len(sets[k[0]]) + len(sets[k[1]]) - both)}
    empty = [d for d in ids if not sets[d]]
    linked |= set(zip(empty, empty[1:]))
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(docs).collect()}
    up = {d: d for d in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in linked:
        x, y = sorted((root(a), root(b)))
        up[y] = x
    assert len(linked) > 20 and got == {d: root(d) for d in ids}


def test_postings_of_many_sizes(make_docs):
    """One line in texts of all sizes; each size has a pair at the size limit or past it."""
    rows, expected = [], {}
    for k, n in enumerate((10, 17, 40, 90, 250, 700)):
        own = ["own%d_%d" % (k, i) for i in range(n)]
        for j, extra in enumerate((n // 4, n // 4 + 1)):  # of n + extra shingles n are shared
            d = 10 * k + 3 * j
            long = own + ["tail%d_%d" % (d, i) for i in range(extra)]
            rows += [(d, " ".join(["one", "line", "in", "all", *(f"{w}_{j}" for w in own)])), (d + 1, " ".join(["one", "line", "in", "all", *(f"{w}_{j}" for w in long)]))]
            expected |= {d: d, d + 1: d if n >= 0.8 * (n + extra) else d + 1}
    assert {r.doc_id: r.component_id for r in simhash.similar_documents(make_docs(rows)).collect()} == expected
    assert sum(a != b for a, b in expected.items()) >= 5


def test_groups_and_postings_in_blocks(spark, make_docs, monkeypatch):
    """The results are the same where postings and groups are cut into blocks."""
    rng = random.Random(6)
    base = ["b%d" % i for i in range(120)]
    rows = []
    for i in range(40):
        own = list(base)
        own[rng.randrange(120)] = "v%d" % i
        rows.append(" ".join(own if i % 4 else own + ["tail"] * 60))
    whole = sorted(map(tuple, simhash.similar_documents(make_docs(rows)).collect()))
    monkeypatch.setattr(simhash, "BLOCK_ROWS", 5)
    monkeypatch.setattr(simhash, "BLOCK_SHINGLES", 700)
    assert sorted(map(tuple, simhash.similar_documents(make_docs(rows)).collect())) == whole


def test_connected_components_over_many_tasks(spark, monkeypatch):
    """Long paths contracted in many small tasks need star rounds; a hub and an empty graph."""
    monkeypatch.setattr("sketchsim.llm.common.CONTRACT_LINKS", 40)
    rng = random.Random(3)
    names = rng.sample(range(10_000), 700)
    links = [(names[i], names[i + 1]) for i in range(599) if i != 300] + [(names[600], n) for n in names[601:]]
    rng.shuffle(links)
    expected = {n: min(part) for part in (names[:301], names[301:600], names[600:]) for n in part}
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(links, "a long, b long").repartition(16)).collect()}
    assert got == expected
    assert connected_components(spark.createDataFrame([], "a long, b long")).collect() == []


def test_connected_components(spark):
    chain = [(i, i + 1) for i in range(100, 140)]
    hub = [(1, i) for i in range(2, 60)]
    df = spark.createDataFrame([*chain, *hub, (7, 7), (None, 3)], "a long, b long").repartition(6)
    got = {r.node: r.component for r in connected_components(df).collect()}
    assert got == {i: 100 for i in range(100, 141)} | {i: 1 for i in range(1, 60)}


def test_near_vectors_is_brute_force(spark):
    rng = np.random.default_rng(2)
    x = rng.standard_normal((150, 32))
    for i in range(0, 120, 3):  # pairs near, at and past the threshold
        x[i + 1] = x[i] + rng.standard_normal(32) * 0.3
        x[i + 2] = x[i] + rng.standard_normal(32) * 0.5
    x[140] = x[141]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    rows += [(200, None), (201, [0.0] * 32), (202, [float("nan")] * 32), (203, [None] * 32), (204, [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in near_vectors(df).collect()}
    cos = (x @ x.T) / np.outer(np.linalg.norm(x, axis=1), np.linalg.norm(x, axis=1))
    links = (cos >= 0.9).sum() - 150
    found = sum(v[0] for v in got.values())
    assert 0.9 * links <= found <= links
    assert got[140][1] == 140 and got[141][1] == 140 and not got[141][2]
    assert all(got[i] == (0, i, True) for i in range(200, 205))
    assert near_vectors(df.where("vec_id < 0")).count() == 0
    mixed = spark.createDataFrame([(1, [1.0, 2.0, 3.0]), (2, [1.0, 2.0, 3.1]), (3, [5.0, 0.0]), (3, [5.0, 0.0]), (None, [5.0, 0.0]), (9, [1.0, 2.0, -3.0])], "vec_id long, embedding array<double>")
    wide = mixed.selectExpr("*", "1 AS n_links", "'x' AS h")
    out = near_vectors(wide)
    assert out.columns == ["vec_id", "n_links", "component_id", "kept"]
    assert sorted((r.vec_id or 0, r.n_links, r.component_id or 0) for r in out.collect()) == [(0, 0, 0), (1, 1, 1), (2, 1, 1), (3, 1, 3), (3, 1, 3), (9, 0, 9)]


def test_near_vectors_in_blocks_and_recall_at_the_border(spark, monkeypatch):
    """Pairs just over the threshold; buckets cut into blocks give the same links."""
    from sketchsim.llm import itq

    rng = np.random.default_rng(7)
    x = rng.standard_normal((400, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    side = rng.standard_normal((400, 64))
    side -= (side * x).sum(axis=1, keepdims=True) * x
    y = 0.905 * x + np.sqrt(1 - 0.905**2) * side / np.linalg.norm(side, axis=1, keepdims=True)
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(np.concatenate([x, y]))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    whole = sorted(map(tuple, near_vectors(df).collect()))
    assert sum(r[1] for r in whole) >= 0.9 * 800
    monkeypatch.setattr(itq, "BLOCK", 2)
    assert sorted(map(tuple, near_vectors(df).collect())) == whole


def test_plan_grows_with_rows():
    assert plan_tables(1000, 64, 0.9, 0.03)[0] == 16 and plan_tables(1 << 20, 64, 0.9, 0.03)[0] == 20
