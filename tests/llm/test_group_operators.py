"""Near-duplicates, passages, contamination, chats, and the pipeline."""

from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearstring.llm import _registry, _tiles, chat, decontaminate, embedding_links, passages, simhash

# --- SimHash


def groups(ids, links):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def slow_fingerprint(text):
    import re

    import xxhash

    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    hs = [xxhash.xxh64(" ".join(words[i : i + 4]).encode(), seed=42).intdigest() for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash_query(spark, medium):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{medium}/documents.parquet").collect()}
    found = {r.doc_id: r for r in simhash.op8_simhash_dedup(spark, medium).collect()}
    for i in list(texts)[:60]:
        assert found[i].fingerprint == f"{slow_fingerprint(texts[i]):016x}"
    ids = list(texts)
    fp = np.array([int(found[i].fingerprint, 16) for i in ids], dtype=np.uint64)
    near = np.bitwise_count(fp[:, None] ^ fp[None]) <= 4
    want = groups(ids, [(ids[a], ids[b]) for a, b in zip(*np.nonzero(np.triu(near, 1)))])
    assert {i: found[i].component_id for i in ids} == want


@pytest.mark.parametrize("rows", [1, 10**5, 10**8, 10**11])
def test_masks_lose_no_pair(rows):
    rng = np.random.default_rng(5)
    every = simhash.masks(rows)
    for _ in range(300):
        flipped = sum(1 << int(b) for b in rng.choice(64, 4, replace=False))
        assert any(not flipped & m for m in every)
        assert all(m < 1 << 64 for m in every)


def test_large_bucket_in_tiles(spark, monkeypatch):
    monkeypatch.setattr(simhash, "BUCKET", 16)
    monkeypatch.setattr(simhash, "TILE", 8)
    rng = np.random.default_rng(6)
    base = rng.integers(0, 2**63, 3)
    fps = sorted({int(b) ^ (1 << int(x)) ^ (1 << int(y)) for b in base for x, y in rng.integers(0, 60, (60, 2))})
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    found = groups(fps, [(r.a, r.b) for r in simhash.links(df).collect()])
    want = groups(fps, [(a, b) for a in fps for b in fps if a < b and (a ^ b).bit_count() <= 4])
    assert found == want


def test_simhash_odd_cases(odd, no_docs):
    rows = simhash.near_duplicates(odd).collect()
    assert len(rows) == 11
    by = {r.doc_id: r for r in rows}
    assert by[1].fp == by[2].fp == by[3].fp == 0 and {by[i].component_id for i in (1, 2, 3)} == {1}
    assert by[8].component_id == 7
    assert simhash.near_duplicates(no_docs).count() == 0


def test_runs_of_equal_keys():
    import pyarrow as pa

    keys = np.repeat(np.arange(7), [1, 5, 2, 9, 1, 1, 3])
    batches = [pa.RecordBatch.from_arrays([pa.array(x), pa.array(x * 2)], names=["k", "v"]) for x in np.array_split(keys, 5)]
    batches.insert(2, batches[0].slice(0, 0))
    assert [(t.num_rows, set(t.column("k").to_pylist())) for t in _tiles.runs(iter(batches), ["k"])] == [(n, {k}) for k, n in Counter(keys.tolist()).items()]


# --- embeddings


def test_embeddings_query(spark, medium, same):
    same(embedding_links.op9_embedding_dedup(spark, medium), medium, embedding_links.ORACLE)


@pytest.mark.parametrize("per_cell,bucket", [(1500, 1024), (20, 40), (3, 16)])
def test_embedding_links_are_exact(spark, monkeypatch, per_cell, bucket):
    monkeypatch.setattr(embedding_links, "BUCKET", bucket)
    monkeypatch.setattr(embedding_links, "TILE", 16)
    rng = np.random.default_rng(7)
    base = rng.normal(size=(12, 20))
    x = np.vstack([b + rng.normal(size=(25, 20)) * 0.13 for b in base] + [base, base, base * 3]).astype("f4")
    df = spark.createDataFrame([(i, [float(c) for c in v], i % 2) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    found = {r.vec_id: r for r in embedding_links.near_duplicates(df, embedding_links.Settings(per_cell=per_cell)).collect()}
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    i = np.arange(len(x))
    near = (u @ u.T >= 0.98) & ((i[:, None] - i) % 2 == 0)
    np.fill_diagonal(near, False)
    want = groups(i.tolist(), list(zip(*np.nonzero(np.triu(near)))))
    assert [found[k].n_links for k in i] == near.sum(axis=1).tolist()
    assert all(found[k].component_id == want[k] and found[k].kept == (want[k] == k) for k in i)


def test_embedding_odd_cases(spark):
    rows = [(1, [1.0, 0.0], 1), (2, [2.0, 0.0], 1), (3, [1.0, 0.0], 2), (4, [1.0, 0.0], None), (5, None, 1), (6, [], 1), (7, [0.0, 0.0], 1), (8, [None, 1.0], 1), (9, [float("nan"), 1.0], 1), (10, [1.0, 0.0, 0.0], 1), (11, [1.0, -0.0], 1), (11, [1.0, 0.0], 1), (12, [float("inf"), 1.0], 1)]
    df = spark.createDataFrame([r + ("x",) for r in rows], "vec_id long, embedding array<float>, label int, key string")
    found = sorted((r.vec_id, r.n_links, r.component_id, r.kept) for r in embedding_links.near_duplicates(df).collect())
    linked = [(1, 3, 1, True), (2, 3, 1, False), (11, 3, 1, False), (11, 3, 1, False)]
    assert found == sorted(linked + [(i, 0, i, True) for i in (3, 4, 5, 6, 7, 8, 9, 10, 12)])
    assert embedding_links.near_duplicates(df.limit(0)).count() == 0


# --- contamination


def test_contamination_query(spark, medium, same):
    same(decontaminate.op3_decontaminate(spark, medium), medium, decontaminate.ORACLE)


def test_contamination_cases(spark):
    w = [f"w{i}" for i in range(40)]
    items = [(1, " ".join(w[:15])), (2, "Short item"), (3, ""), (4, None), (5, " ".join(w[20:30])), (5, " ".join(w[20:30]))]
    docs = [
        (1, "x " + " ".join(w[:15]).upper() + " y"), (2, " ".join(w[:9]) + " x " + " ".join(w[9:15])), (3, "a short, item! short item"), (4, None), (5, " ".join(w[3:13])), (6, " ".join(w[20:30]) + " - " + " ".join(w[20:30])), (6, "nothing"), (None, " ".join(w[20:30])),
    ]
    b = spark.createDataFrame([r + ("z",) for r in items], "item_id long, text string, window string")
    d = spark.createDataFrame([r + ("z",) for r in docs], "doc_id long, text string, words string")
    found = sorted(((r.doc_id, r.n_words, r.n_hit, r.n_items, r.contaminated) for r in decontaminate.decontaminate(d, b).collect()), key=repr)
    assert found == sorted([(1, 17, 15, 1, True), (2, 16, 0, 0, False), (3, 5, 4, 1, True), (4, 0, 0, 0, False), (5, 10, 10, 1, True), (6, 20, 20, 1, True), (6, 1, 0, 0, False), (None, 10, 10, 1, True)], key=repr)
    assert {r.n_hit for r in decontaminate.decontaminate(d, b.limit(0)).collect()} == {0}
    assert decontaminate.decontaminate(d.limit(0), b).count() == 0


def test_contamination_odd_cases(odd, spark):
    items = spark.createDataFrame([(1, "the same text of two rows")], "item_id long, text string")
    rows = decontaminate.decontaminate(odd, items).collect()
    assert len(rows) == 11 and {r.doc_id for r in rows if r.contaminated} == {7, 8}


def test_native_plans(spark, small):
    for f in (decontaminate.op3_decontaminate, chat.op5_chat_format):
        plan = f(spark, small)._jdf.queryExecution().executedPlan().toString()
        assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))


# --- chats


def test_chat_query(spark, medium, same):
    same(chat.op5_chat_format(spark, medium), medium, chat.ORACLE)


def test_chat_cases(spark):
    a = [(1, 0, "user", "hi"), (1, 1, "assistant", "hello"), (2, 0, "user", "hi"), (2, 1, "assistant", "hello"), (2, 2, "user", "more"), (3, 5, "user", "hi"), (4, 0, "user", "hi"), (4, 1, "assistant", "hello"), (4, 2, "user", "more")]
    b = [(5, 0, "user", None), (6, 0, "user", ""), (7, 0, None, "x <|end|>"), (None, 0, "user", "hi"), (8, 0, "user", "a"), (8, 0, "user", "a"), (9, None, "user", "a")]
    turns = spark.createDataFrame([r + ("z",) for r in a + b], "conv_id long, turn long, role string, text string, pos string")
    found = {r.conv_id: r for r in chat.chat_texts(turns).collect()}
    assert set(found) == {2, 5, 6, 7, 8} and found[2].n_copies == 2 and found[2].n_turns == 3 and found[8].n_turns == 2
    assert found[2].text == "<|user|>\nhi\n<|end|>\n<|assistant|>\nhello\n<|end|>\n<|user|>\nmore\n<|end|>\n"
    assert found[7].text == "<|unknown|>\nx <\\|end|>\n<|end|>\n"
    assert chat.chat_texts(turns.limit(0)).count() == 0


# --- passages


def test_passages_cover_shared_runs(spark, medium):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{medium}/documents.parquet").collect()}
    words = {i: passages.WORD.findall(t.encode().lower()) for i, t in texts.items()}
    owners = defaultdict(set)
    for i, w in words.items():
        for p in range(len(w) - 49):
            owners[tuple(w[p : p + 50])].add(i)
    want = {i for s in owners.values() if len(s) > 1 for i in s}
    rows = passages.op6_substring_dedup(spark, medium).collect()
    assert want <= {r.doc_id for r in rows} | {r.other_id for r in rows}
    for r in rows:
        a, b = words[r.doc_id][r.start : r.end], words[r.other_id][r.other_start : r.other_end]
        assert r.other_id < r.doc_id and min(len(a), len(b)) >= 50 and r.identity >= 0.8
        assert sum((Counter(a) & Counter(b)).values()) / max(len(a), len(b)) >= r.identity - 1e-9


def test_planted_passages(spark):
    rng = np.random.default_rng(8)
    fresh = lambda n: [f"v{x}" for x in rng.integers(0, 10**9, n)]
    passage = fresh(60)
    edited = passage[:20] + ["new"] + passage[21:40] + passage[41:]
    docs = [(i, " ".join(fresh(100) + passage + fresh(30))) for i in range(1, 6)] + [(6, " ".join(fresh(10) + edited + fresh(5))), (7, " ".join(fresh(200))), (8, " ".join(passage[:30] + fresh(60)))]
    found = passages.shared_passages(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {r.doc_id for r in found} == {2, 3, 4, 5, 6} and {r.other_id for r in found} == {1}
    for r in found:
        assert r.identity > 0.95 and (r.other_start, r.other_end) == (100, 160)


def test_passages_behind_partial_owners(spark):
    rng = np.random.default_rng(11)
    fresh = lambda n: [f"p{x}" for x in rng.integers(0, 10**9, n)]
    docs, want = [], set()
    for base in range(0, 200, 10):
        passage = fresh(60)
        parts = (passage[:30], passage[30:], passage, passage[:40], passage[20:], passage)
        docs += [(base + i, " ".join(fresh(int(rng.integers(20, 60))) + p + fresh(20))) for i, p in enumerate(parts, 1)]
        want.add((base + 6, base + 3))
    period = fresh(10)
    docs += [(300, " ".join(fresh(40) + period * 5 + fresh(9))), (301, " ".join(fresh(7) + period[3:] + period * 5 + fresh(9)))]
    found = passages.shared_passages(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {(r.doc_id, r.other_id) for r in found} == want | {(301, 300)}
    assert all(r.end - r.start >= 60 for r in found if r.doc_id < 300)


def test_passages_behind_many_partial_owners(spark):
    """Ten early documents hold pieces of a passage that two later ones have whole."""
    rng = np.random.default_rng(12)
    fresh = lambda n: [f"m{x}" for x in rng.integers(0, 10**9, n)]
    passage = fresh(80)
    docs = [(i, " ".join(fresh(30) + passage[7 * i : 7 * i + 16] + fresh(30))) for i in range(10)] + [(i, " ".join(fresh(40) + passage + fresh(40))) for i in (1000, 1001)]
    found = passages.shared_passages(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {(r.doc_id, r.other_id, r.end - r.start) for r in found} == {(1001, 1000, 80)}


def test_inexact_passages_of_common_seeds(spark):
    """Many early documents hold pieces of a passage; two later ones have it, one of them with two words changed."""
    rng = np.random.default_rng(14)
    fresh = lambda n: [f"c{x}" for x in rng.integers(0, 10**9, n)]
    passage = fresh(80)
    docs = [(100 * j + i, " ".join(fresh(30) + passage[7 * i : 7 * i + 16] + fresh(30))) for i in range(10) for j in range(6)]
    edited = passage[:40] + ["other"] + passage[41:60] + ["words"] + passage[61:]
    docs += [(1000, " ".join(fresh(40) + passage + fresh(40))), (1001, " ".join(fresh(25) + edited + fresh(40)))]
    shape = "doc_id long, text string"
    found = passages.shared_passages(spark.createDataFrame(docs, shape)).collect()
    assert [(r.doc_id, r.other_id, r.start, r.end, r.other_start, r.other_end) for r in found] == [(1001, 1000, 25, 105, 40, 120)]
    every = passages.shared_passages(spark.createDataFrame(docs, shape), passages.Settings(clique=10**6)).collect()
    assert sorted(found) == sorted(every)


def test_common_seeds_against_all_pairs(spark, medium):
    """What a meeting of all pairs finds lies, in its document, in passages found without it, but for ends."""
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    covered = defaultdict(set)
    for r in passages.shared_passages(docs).collect():
        covered[r.doc_id].update(range(r.start, r.end))
    every = passages.shared_passages(docs, passages.Settings(clique=10**6)).collect()
    assert len(every) > 100
    for r in every:
        assert len(covered[r.doc_id] & set(range(r.start, r.end))) >= 0.8 * (r.end - r.start)


def test_word_codes():
    import pyarrow as pa

    rng = np.random.default_rng(11)
    texts = [None, "", "A b", "a B.", "x" * 600_000, "y z " * 100_000] + ["".join(rng.choice(list("aB9 .\n-é漢"), n)) for n in rng.integers(0, 40, 500)]
    seen = {}
    for text, codes in zip(texts[1:], passages.codes_of(pa.array(texts).slice(1))):
        words = passages.WORD.findall(text.encode().lower())
        assert len(words) == len(codes)
        for word, code in zip(words, codes.tolist()):
            assert seen.setdefault(word, code) == code
    assert len(set(seen.values())) == len(seen)


def test_grown_hits():
    same = np.random.default_rng(12).random((3000, 32)) < np.linspace(0.1, 0.9, 3000)[:, None]
    assert passages._grown_hits(same).tolist() == [passages._grown(row)[1] for row in same]


def test_common_seeds_that_chance_meets(spark):
    s, least = passages.Settings(), np.zeros(2 * passages.Settings().margin, np.uint8)
    # document 9 shares two seeds with 1 on one diagonal, with words beside them that make a passage, and with 2 the same seeds far apart
    like, unlike = least + 7, least + 9
    right = passages.Postings(np.array([1, 1, 2, 2]), np.array([5, 6, 5, 6]), np.array([40, 46, 40, 900], np.int32), np.stack([like, like, like, like]))
    doc, mark, pos, free = np.array([9, 9]), np.array([5, 6]), np.array([140, 146], np.int32), np.array([True, False])

    def met(near):
        return [r for found in passages._met_seeds(right, doc, pos, free, np.stack([near, near]), *right.before(doc, mark), s) for r in zip(*(c.tolist() for c in found))]

    assert met(like) == [(9, 1, 140, 40), (9, 1, 146, 46)]
    assert met(unlike) == []


def test_common_seeds_leave_no_copy_on_the_driver(spark, medium, monkeypatch):
    import os

    sent = []

    class Noted(passages.Shipped):
        def __init__(self, *args):
            super().__init__(*args)
            sent.append(self.blob._path)

    monkeypatch.setattr(passages, "Shipped", Noted)
    monkeypatch.setattr(passages, "SLICE_SEEDS", 200)
    docs = spark.read.parquet(f"{medium}/documents.parquet").where("doc_id % 4 = 0")
    passages.shared_passages(docs).count()
    assert len(sent) > 1 and not any(map(os.path.exists, sent))


def test_passages_against_all_pairs(spark):
    """Every pair's exact passages by brute force: all sharers are connected over the passage, with right offsets."""
    rng = np.random.default_rng(13)
    fresh = lambda n: [f"b{x}" for x in rng.integers(0, 10**9, n)]
    pool = [fresh(int(n)) for n in rng.integers(50, 130, 25)]
    texts = {}
    for i in range(150):
        own = fresh(int(rng.integers(0, 30)))
        for _ in range(int(rng.integers(0, 4))):
            p = pool[int(rng.integers(0, len(pool)))]
            a = int(rng.integers(0, 20)) * int(rng.integers(0, 2))
            own += p[a : len(p) - int(rng.integers(0, 20)) * int(rng.integers(0, 2))] + fresh(int(rng.integers(1, 30)))
        texts[i] = own
    found = passages.shared_passages(spark.createDataFrame([(i, " ".join(t)) for i, t in texts.items()], "doc_id long, text string")).collect()
    between = defaultdict(list)
    for r in found:
        assert r.other_id < r.doc_id and r.identity >= 0.8 and min(r.end - r.start, r.other_end - r.other_start) >= 50
        between[r.doc_id, r.other_id].append(r)
    holders = defaultdict(list)
    for i, t in texts.items():
        for p in range(len(t) - 49):
            holders[tuple(t[p : p + 50])].append((i, p))
    groups_ = [h for h in holders.values() if len({i for i, _ in h}) > 1]
    assert len(groups_) > 300
    for places in groups_:  # all holders of a run are connected by passages that cover it on both sides
        met = [(i, j) for i, a in places for j, b in places if any(r.start <= a and a + 50 <= r.end and r.other_start <= b and b + 50 <= r.other_end for r in between.get((i, j), ()))]
        roots = groups(sorted({i for i, _ in places}), met)
        assert len(set(roots.values())) == 1


@pytest.mark.parametrize("identity, least", [(0.95, 0.97), (0.9, 0.95), (0.85, 0.8)])
def test_recall_of_inexact_passages(spark, identity, least):
    rng = np.random.default_rng(14)
    fresh = lambda n: [f"i{x}" for x in rng.integers(0, 10**9, n)]
    docs = []
    for i in range(0, 400, 2):
        passage = fresh(100)
        changed = [w if rng.random() < identity else fresh(1)[0] for w in passage]
        docs += [(i, " ".join(fresh(40) + passage + fresh(40))), (i + 1, " ".join(fresh(40) + changed + fresh(40)))]
    found = passages.shared_passages(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert all(r.other_id == r.doc_id - 1 for r in found)
    assert len({r.doc_id for r in found}) / 200 >= least


def test_passages_of_repeated_ids(spark):
    long = [f"r{i}" for i in range(300)]
    docs = [(2, " ".join(long)), (2, "hi there"), (3, " ".join(long[20:200])), (3, " ".join(long[20:200])), (3, " ".join(long[100:180])), (4, " ".join(long)), (None, " ".join(long))]
    found = passages.shared_passages(spark.createDataFrame([(*r, "z") for r in docs], "doc_id long, text string, run string")).collect()
    assert {(r.doc_id, r.other_id) for r in found} <= {(3, 2), (4, 2), (4, 3)} and {r.doc_id for r in found} | {r.other_id for r in found} == {2, 3, 4}


def test_long_chains_are_cut_without_recursion():
    xs = np.arange(1300) * 20
    a = np.arange(27_000, dtype=np.uint32)
    b = a + np.uint32(1 << 20)
    for k in range(passages.K):
        b[xs + k] = a[xs + k]
    assert passages.align(a, b, xs, xs, passages.Settings()) == []


def best_chain(x, y, s):
    """Quadratic chaining with the same rules."""
    f = []
    for i in range(len(x)):
        best = float(passages.K)
        for j in range(i):
            if x[j] + passages.K <= x[i] and y[j] + passages.K <= y[i]:
                cost = s.gap * (x[i] - x[j] + y[i] - y[j] - 2 * passages.K)
                if cost <= s.most_cost and f[j] - cost > 0:
                    best = max(best, f[j] - cost + passages.K)
            elif x[i] - x[j] < passages.K and x[i] - y[i] == x[j] - y[j]:
                best = max(best, f[j] + x[i] - x[j])
        f.append(best)
    return max(f)


def test_fenwick_chaining():
    rng = np.random.default_rng(9)
    s = passages.Settings(most_cost=1e9)
    for _ in range(200):
        n = int(rng.integers(1, 25))
        x = np.sort(rng.choice(120, n, replace=False))
        y = np.clip(x + rng.integers(-9, 9, n) * rng.integers(0, 2, n), 0, None)
        order = np.lexsort((y, x))
        x, y = x[order], y[order]
        found = passages.chains(x, y, s)
        assert sorted(np.concatenate(found).tolist()) == list(range(n))
        for c in found:
            assert (np.diff(x[c]) > 0).all() and (np.diff(y[c]) > 0).all()
        scores = []
        for c in found[:1]:
            total = float(passages.K)
            for i, j in zip(c, c[1:]):
                close = x[j] - x[i] < passages.K
                total += x[j] - x[i] if close else passages.K - s.gap * (x[j] - x[i] + y[j] - y[i] - 2 * passages.K)
            scores.append(total)
        assert scores[0] == pytest.approx(best_chain(x.tolist(), y.tolist(), s))


def test_passages_odd_cases(odd, no_docs):
    assert passages.shared_passages(odd).where("doc_id not in (7, 8)").count() == 0
    assert passages.shared_passages(no_docs).count() == 0


# --- pipeline and registry


def test_pipeline(spark, small):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{small}/documents.parquet")
    before, counts = docs, []
    for name, stage in cp.STAGES:
        after = cp.save(stage(spark, before, small), "stage")
        counts.append(after.count())
        if name != cp.STAGES[-1][0]:
            assert after.columns == docs.columns
        before = after
    assert counts == sorted(counts, reverse=True) and counts[0] < docs.count() and before.where("not round_trip").count() == 0
    whole = cp.run(spark, small)
    assert sorted((r.doc_id, tuple(r.ids)) for r in whole.collect()) == sorted((r.doc_id, tuple(r.ids)) for r in before.collect())


def test_stages_by_brute_force(spark, small):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{small}/documents.parquet")
    kept = {r.doc_id for r in cp.one_of_each(spark, docs, small).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    fps = {i: slow_fingerprint(t) for i, t in texts.items()}
    roots = groups(list(texts), [(a, b) for a in texts for b in texts if a < b and (fps[a] ^ fps[b]).bit_count() <= 4])
    assert kept == set(roots.values())
    clean = {r.doc_id for r in cp.drop_contaminated(spark, docs, small).collect()}
    flagged = {r.doc_id for r in decontaminate.op3_decontaminate(spark, small).where("contaminated").collect()}
    assert clean == set(texts) - flagged


def test_stages_odd_cases(spark, odd, no_docs, small):
    import corpus_pipeline as cp

    for table in (odd, no_docs):
        for name, stage in cp.STAGES:
            out = stage(spark, table, small)
            assert out.count() <= table.count()
            if name != cp.STAGES[-1][0]:
                assert out.columns == cp.COLUMNS
    kept = cp.one_of_each(spark, odd, small).where(F.col("doc_id").isin(7, 8)).collect()
    assert [r.doc_id for r in kept] == [7, 7]


def test_registry():
    names = list(_registry.queries())
    assert sorted({int(n[2:].split("_")[0]) for n in names}) == list(range(1, 11))
    assert set(_registry.oracle_sql()) <= set(names)
