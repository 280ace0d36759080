"""The corpus operators against brute force, round trips and held-out accuracy, with the odd cases each one states."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from closurelake.llm import exact_dedup, licenses, lm, mixing, packing, simhash, tokenbin, tokens, topk, toxicity, warc
from closurelake.llm.common import LOWER
from closurelake.runtime import scratch

DOCS = "doc_id long, text string, lang string, source string, n_chars long, h string, size string, shard string"


def docs(spark, rows):
    """Documents with columns that clash with the operators' own names."""
    return spark.createDataFrame([(i, t, "en", s, len(t or ""), "h", "size", "shard") for i, t, s in rows], DOCS)


ODD = [(1, None, "a"), (2, "", "a"), (3, "   \n", None), (4, "Hello World again and again", "b"), (4, "Hello World again and again", "b"), (5, "hello world AGAIN and again", "b"), (6, "Ünïcode tëxt ÄÖÜ", "a"), (7, "word " * 9000, "c"), (None, "no id", "a"), (9, "x" * 70000, None)]


def test_exact_dedup(spark):
    got = collections.Counter((r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in exact_dedup.copy_groups(docs(spark, ODD)).collect())
    fold = lambda t: (t or "").encode().translate(LOWER)
    groups = collections.defaultdict(list)
    for i, t, _ in ODD:
        groups[fold(t)].append(i)
    want = collections.Counter()
    for i, t, _ in ODD:
        g = groups[fold(t)]
        keep = max((x for x in g if x is not None), default=None)
        want[i, keep, len(g), i == keep, hashlib.sha256(fold(t)).hexdigest()] += 1
    assert got == want
    kept = exact_dedup.drop_copies(docs(spark, ODD))
    assert kept.columns == docs(spark, ODD).columns
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted(["2", "3", "5", "6", "7", "None", "9"])
    assert exact_dedup.copy_groups(docs(spark, [])).count() == 0 and exact_dedup.drop_copies(docs(spark, [])).count() == 0


def test_repeat_filter_misses_no_repeat_and_passes_few_others(spark):
    rng = random.Random(1)
    single, twice = [rng.randrange(1 << 63) for _ in range(20_000)], [rng.randrange(1 << 63) for _ in range(500)]
    rows = [(h,) for h in single + twice + twice]
    filters = exact_dedup.repeat_filter(spark.createDataFrame(rows, "h long").repartition(5), len(rows))
    probe = lambda x: exact_dedup._probe(filters, np.array(x, np.uint64))
    assert probe(twice).all() and probe(single).mean() < 0.02
    small = exact_dedup.repeat_filter(spark.createDataFrame(rows, "h long"), len(rows), max_filter_bytes=1024)  # saturated: still no miss
    assert exact_dedup._probe(small, np.array(twice, np.uint64)).all()


def slow_fingerprint(text):
    w = (text or "").encode().translate(LOWER).split()
    if not w:
        return 0
    k = min(4, len(w))
    hs = [xxhash.xxh64_intdigest(b" ".join(w[i : i + k]), 42) for i in range(len(w) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def slow_components(fps, ids, radius=4):
    p = list(range(len(ids)))

    def find(x):
        while p[x] != x:
            x = p[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            if bin(fps[i] ^ fps[j]).count("1") <= radius:
                p[find(i)] = find(j)
    low = {}
    for i in range(len(ids)):
        if ids[i] is not None:
            low[find(i)] = min(low.get(find(i), ids[i]), ids[i])
    return [low.get(find(i)) for i in range(len(ids))]


def test_simhash(spark):
    rng = random.Random(2)
    base = [" ".join(rng.choice("abcdefghij") * rng.randint(1, 5) for _ in range(150)) for _ in range(6)]
    rows = list(ODD)
    for n in range(60):
        w = rng.choice(base).split()
        w[rng.randrange(len(w))] = "changed"
        rows.append((100 + n, " ".join(w), "a"))
    got = collections.Counter((r.doc_id, r.fingerprint, r.component_id) for r in simhash.near_groups(docs(spark, rows)).collect())
    fps = [slow_fingerprint(t) for _, t, _ in rows]
    want = collections.Counter((i, f"{f:016x}", c) for (i, _, _), f, c in zip(rows, fps, slow_components(fps, [r[0] for r in rows]), strict=True))
    assert got == want
    kept = simhash.drop_near_copies(docs(spark, rows))
    assert kept.columns == docs(spark, rows).columns
    comps = slow_components(fps, [r[0] for r in rows])
    assert sorted(r.doc_id for r in kept.where("doc_id is not null").collect()) == sorted({i for (i, _, _), c in zip(rows, comps, strict=True) if i is not None and i == c})
    assert simhash.near_groups(docs(spark, [])).count() == 0


@pytest.mark.parametrize("n,groups", [(1, 1), (700, 30), (3000, 1), (65, 1)])
def test_bit_sliced_links(n, groups):
    rng = np.random.default_rng(n)
    v = rng.integers(0, 2**63, size=max(1, n // 5), dtype=np.uint64)[rng.integers(0, max(1, n // 5), n)]
    for _ in range(3):
        v = v ^ np.where(rng.random(n) < 0.7, np.uint64(1) << rng.integers(0, 64, n).astype(np.uint64), np.uint64(0))
    v = np.unique(v)
    g = np.sort(rng.integers(0, groups, len(v)))
    label = simhash.link_runs(v, g, 4)
    p = list(range(len(v)))

    def find(x):
        while p[x] != x:
            p[x] = p[p[x]]
            x = p[x]
        return x

    for i in range(len(v)):
        for j in np.flatnonzero((np.bitwise_count(v[i + 1 :] ^ v[i]) <= 4) & (g[i + 1 :] == g[i])) + i + 1:
            p[find(i)] = find(int(j))
    roots = [find(i) for i in range(len(v))]
    assert len(set(zip(roots, label.tolist(), strict=True))) == len(set(roots)) == len(set(label.tolist()))


def test_rows_with_a_possible_partner_are_marked():
    """Bit-sliced marks against every pair of a run, one by one."""
    rng = np.random.default_rng(5)
    for _ in range(25):
        rows = int(rng.integers(1, 250))
        key, n = np.sort(rng.integers(0, max(1, rows // 20) + 1, rows)), rng.integers(1, 60, rows)
        order = np.lexsort((n, key))
        key, n = key[order], n[order]
        f = rng.integers(0, 2**63, (5, 8), dtype=np.uint64)[rng.integers(0, 5, rows)]
        for _ in range(40):
            f = f ^ np.where(rng.random((rows, 8)) < 0.3, np.uint64(1) << rng.integers(0, 64, (rows, 8)).astype(np.uint64), np.uint64(0))
        label, apart = rng.integers(0, rows, rows), rng.random(rows) < 0.3
        own = [sorted({int(k), *rng.integers(0, rows // 20 + 2, int(rng.integers(0, 4))).tolist()}) for k in key]
        has = np.array([len(k) for k in own])
        keys = np.zeros((rows, has.max()), np.int64)
        for i, k in enumerate(own):
            keys[i, : len(k)] = k
        want = np.zeros(rows, np.bool_)
        for v in range(rows):
            for u in range(v):
                if key[u] == key[v] and n[u] >= math.ceil(0.8 * n[v] - 1e-9) and label[u] != label[v] and not (apart[u] and apart[v]) and min(set(own[u]) & set(own[v])) == key[u]:
                    if n[u] < simhash.TINY or np.bitwise_count(f[u] ^ f[v]).sum() <= 126:
                        want[u] = want[v] = True
        assert (simhash.marked(key, key, n, label, apart, keys, has, f, 0.8, 126, lanes=int(rng.choice([1, 30, 4096]))) == want).all()


def test_sets_of_a_block_join_exactly():
    rng = np.random.default_rng(6)
    for _ in range(40):
        m = int(rng.integers(1, 50))
        pool = [np.unique(rng.integers(0, 200, int(rng.integers(1, 60))).astype(np.uint64)) for _ in range(4)]
        sets = []
        for _ in range(m):
            x = pool[rng.integers(0, 4)]
            x = x[rng.random(len(x)) > rng.choice([0, 0.05, 0.1, 0.3])]
            sets.append(x if len(x) else np.array([7], np.uint64))
        sets.sort(key=len)
        label, apart = np.where(rng.random(m) < 0.3, rng.integers(1000, 1003, m), np.arange(m)), rng.random(m) < 0.3
        got = simhash.joined(sets, label, apart, 0.8)
        p = list(range(m))

        def find(x):
            while p[x] != x:
                x = p[x]
            return x

        for v in range(m):
            for u in range(v):
                both = len(np.intersect1d(sets[u], sets[v]))
                if label[u] == label[v] or (not (apart[u] and apart[v]) and both >= 0.8 * (len(sets[u]) + len(sets[v]) - both) - 1e-9):
                    p[find(v)] = find(u)
        roots = [find(i) for i in range(m)]
        assert len(set(zip(roots, got.tolist(), strict=True))) == len(set(roots)) == len(set(got.tolist()))


def test_frequent_keys_and_keys_of_several_blocks_lose_no_link(spark):
    """Copies that share everything, with keys far above both limits, and a passage that many unrelated texts share."""
    rng = random.Random(7)
    words = [f"w{i}" for i in range(4000)]
    base, passage = [rng.choice(words) for _ in range(120)], [rng.choice(words) for _ in range(80)]
    rows = []
    for _ in range(60):
        copy = list(base)
        for _ in range(rng.randint(0, 3)):
            copy[rng.randrange(len(copy))] = rng.choice(words)
        rows.append(copy)
    rows += [passage + [rng.choice(words) for _ in range(rng.choice([10, 40, 90]))] for _ in range(60)]
    sets = [{tuple(t[j : j + 5]) for j in range(len(t) - 4)} for t in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both >= 0.8 * (len(sets[i]) + len(sets[j]) - both):
                a, b = label[i], label[j]
                label = [min(a, b) if x in (a, b) else x for x in label]
    narrow, groups = simhash.similar_groups(docs(spark, [(i, " ".join(t), "a") for i, t in enumerate(rows)]), hot=10, block=16)
    got = {r.doc_id: r.component_id for r in narrow.join(groups, "sid").collect()}
    assert [got[i] for i in range(len(rows))] == label


def test_pigeonhole_keys_cover_every_radius_4_pair():
    rng = random.Random(3)
    for rows in (10**3, 10**7, 10**9):
        masks = simhash.block_masks(rows)
        for _ in range(300):
            diff = sum(1 << b for b in rng.sample(range(64), 4))
            assert any(diff & m == 0 for m in masks)


def test_targets():
    assert mixing.targets([], []) == []
    for sizes in ([10, 10, 10], [100, 1, 5, 7], [0, 3], [1]):
        w = [(5, 2, 1)[i % 3] for i in range(len(sizes))]
        t = mixing.targets(sizes, w)
        assert all(x <= 2 * s + 1e-9 for x, s in zip(t, sizes, strict=True)) and math.isclose(sum(t), 1.5 * sum(sizes))
        free = [x / v for x, v, s in zip(t, w, sizes, strict=True) if x < 2 * s - 1e-9]
        assert not free or max(free) - min(free) < 1e-9


def test_splitting_tree_is_exact_and_disjoint():
    tree = mixing.SplittingTree([10, 0, 33, 7], 8)
    leaves = tree.leaves()
    assert leaves.sum(0).tolist() == [10, 0, 33, 7] and set(leaves.sum(1).tolist()) == {6, 7}
    s, p = np.repeat([0, 2, 3], [10, 33, 7]), np.concatenate([np.arange(n) for n in (10, 33, 7)])
    shard = tree.shard_of(s, p)
    assert all(((s == a) & (shard == b)).sum() == leaves[b, a] for a in range(4) for b in range(8))
    for n in (1, 2, 3, 17, 64):
        assert sorted(mixing.permuted(np.arange(n), np.full(n, n), np.full(n, 5))) == list(range(n))


def slow_takes(rows, words, block_words, shard_blocks):
    """The mix one document at a time: blocks in the order of their places until the quota is full, then dealt from explicit leaves."""
    from pyspark.sql import SparkSession

    spark = SparkSession.getActiveSession()
    h = {}
    table = docs(spark, rows).select(F.col("doc_id"), F.col("source"), mixing._place().alias("h"), F.col("text"))
    every = [(r.doc_id, r.source, r.h, words(r.text)) for r in table.collect()]
    sources = sorted({r[1] for r in every}, key=lambda s: (s is None, s or ""))
    size_of = [sum(r[3] for r in every if r[1] == s) for s in sources]
    goal = mixing.targets(size_of, [(5, 2, 1)[i % 3] for i in range(len(sources))])
    low = -(1 << 63)
    found, quota = [], []
    for sid, s in enumerate(sources):
        own = [r for r in every if r[1] == s]
        passes, rest = divmod(round(goal[sid]), size_of[sid]) if size_of[sid] else (0, 0)
        blocks = max(1, round(size_of[sid] / block_words))
        place = lambda r: int(mixing.permuted(np.array([min(int(r[2] * blocks), blocks - 1)]), np.array([blocks]), np.array([sid]))[0])  # noqa: B023, E731
        groups = collections.defaultdict(list)
        for r in own:
            groups[place(r), r[2], low if r[0] is None else r[0], r[3]].append(r)
        left, end = rest, -1
        for key in sorted(groups):
            n, share = len(groups[key]), key[3]
            got = share if left >= n * share else left // n if share else 0
            if share and left > 0:
                end = key[0]
            left = max(0, left - n * share)
            found += [(r[0], r[3], size_of[sid], round(goal[sid], 6), passes * r[3] + got, sid, key[0]) for r in groups[key]]
        quota.append(passes * blocks + end + 1)
    tree = mixing.SplittingTree(quota, max(1, math.ceil(sum(quota) / shard_blocks)))
    ends = np.cumsum(tree.leaves(), axis=0)
    return [(*f[:5], int(np.searchsorted(ends[:, f[5]], f[6], "right")) if f[4] else None) for f in found]


def test_mixing(spark):
    rng = random.Random(6)
    rows = ODD + [(100 + i, "w " * rng.randint(0, 60), rng.choice(["a", "b", "c", None])) for i in range(200)]
    a = mixing.takes(docs(spark, rows), block_words=50, shard_blocks=4).collect()
    b = mixing.takes(docs(spark, rows), block_words=50, shard_blocks=4).collect()
    assert collections.Counter(map(tuple, a)) == collections.Counter(map(tuple, b)) and len(a) == len(rows)
    words = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    assert collections.Counter((r.doc_id, r["size"]) for r in a) == collections.Counter((i, words(t)) for i, t, _ in rows)
    assert all(0 <= r.taken <= 2 * r["size"] for r in a)
    by = collections.defaultdict(lambda: [0, 0])
    for r in a:
        by[r.target, r.source_size][0] += r.taken
    assert all(abs(v[0] - t) <= 1 for (t, _), v in by.items())
    assert collections.Counter((r.doc_id, r["size"], r.source_size, round(r.target, 6), r.taken, r.shard) for r in a) == collections.Counter(slow_takes(rows, words, 50, 4))
    mixed = mixing.mix(docs(spark, rows), block_words=50, shard_blocks=4)
    assert mixed.columns == docs(spark, rows).columns and mixed.count() > len(rows) / 2
    assert mixing.takes(docs(spark, [])).count() == 0 and mixing.mix(docs(spark, [])).count() == 0


def greedy_best_fit(lengths, capacity):
    import bisect

    rooms, n = [], 0
    for x in sorted(lengths, reverse=True):
        k = bisect.bisect_left(rooms, x)
        if k == len(rooms):
            n, room = n + 1, capacity
        else:
            room = rooms.pop(k)
        if room - x:
            bisect.insort(rooms, room - x)
    return n


def test_best_fit_rules_equal_one_by_one_packing():
    for seed in range(150):
        rng = random.Random(seed)
        capacity = rng.choice([7, 16, 100])
        lengths = [rng.randint(1, capacity) for _ in range(rng.randint(0, 150))]
        _, bins = packing.best_fit_rules(collections.Counter(lengths), capacity)
        assert bins == greedy_best_fit(lengths, capacity)


def encode(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.default_path())
    return [e.ids + [1] for e in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_packing(spark):
    got = packing.pack(docs(spark, ODD)).collect()
    want = collections.Counter()
    for (i, _, _), ids in zip(ODD, encode([t for _, t, _ in ODD]), strict=True):
        for k, at in enumerate(range(0, len(ids), 4096)):
            piece = ids[at : at + 4096]
            want[i, k, at, len(piece), crc(piece)] += 1
    assert collections.Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want
    bins = collections.defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for b in bins.values():
        b.sort()
        assert [o for o, _ in b] == [sum(n for _, n in b[:k]) for k in range(len(b))] and sum(n for _, n in b) <= 4096
    assert len(bins) == greedy_best_fit([r.length for r in got], 4096)
    assert packing.pack(docs(spark, [])).count() == 0
    some = docs(spark, [(1, "a b c", "s"), (2, "d e", "s")])
    whole = packing.sequences(some, packing.pack(some)).collect()
    assert sorted(sum((r.ids for r in whole), [])) == sorted(sum(encode(["a b c", "d e"]), []))


def test_word_encoder_equals_the_tokenizer():
    rng = random.Random(1)
    alphabet = "aAéÉ.,'\"0 1\n\t́ΣσςßİıK ﬃ<|>ǅ中"
    texts = ["<|endoftext|> a<|startoftext|>b. <|EndOfText|>", "don't. it's, I'LL 3.5, ½ １２", ""] + ["".join(rng.choice(alphabet) for _ in range(50)) for _ in range(500)]
    import pyarrow as pa

    def check(texts):
        ids, cut = tokens.encoder(tokens.default_path()).encode(pa.array(texts, pa.string()), 1)
        assert [ids[a:b].tolist() for a, b in zip(cut.tolist(), cut.tolist()[1:])] == encode(texts)

    check(texts)
    check(["x.", ".y", ",", "", None, "a, b. c.d. e.,", "z."])  # stops at the borders of texts
    check([])
    check(["", None])
    check([" ".join(f"w{i}{t}" for t in ("", ".", ",", ",.")) for i in range(3000)])


@pytest.mark.parametrize("planes", ["bit", "byte"])
def test_token_files(spark, planes):
    got = [tuple(r) for r in tokenbin.round_trip(docs(spark, ODD), planes=planes).collect()]
    rows = sorted(((i, crc(ids), len(ids)) for (i, _, _), ids in zip(ODD, encode([t for _, t, _ in ODD]), strict=True)), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    at, want = 0, []
    for i, c, n in rows:
        want.append((i, at, n, c))
        at += n
    assert sorted(got, key=lambda r: r[1]) == want
    assert tokenbin.round_trip(docs(spark, [])).count() == 0


def test_token_file_random_access(tmp_path):
    import pyarrow.fs

    rng = np.random.default_rng(3)
    for bits, by_byte in ((16, False), (32, False), (16, True)):
        fs = pyarrow.fs.LocalFileSystem()
        with fs.open_output_stream(str(tmp_path / "t")) as sink:
            w = tokenbin.TokenFileWriter(sink, bits, by_byte, block=1000)
            parts = [rng.integers(0, 1 << (bits - 1), n) for n in (0, 10, 2500, 999, 1)]
            for k, p in enumerate(parts):
                w.add(k, p.astype(f"<u{bits // 8}"))
            w.close()
        with fs.open_input_file(str(tmp_path / "t")) as source:
            f = tokenbin.TokenFile(source)
            whole = np.concatenate(parts)
            assert f.total == len(whole) and np.array_equal(f.ids(0, f.total), whole) and np.array_equal(f.ids(990, 1530), whole[990:2520])


def vectors(spark, rows):
    return spark.createDataFrame([(i, v, 0, "x") for i, v in rows], "vec_id long, embedding array<float>, label int, score string")


def test_top_k(spark):
    rng = random.Random(8)
    rows = [(i, [rng.gauss(0, 0.3) for _ in range(8)]) for i in range(400)]
    rows += [(400 + i, rows[3][1]) for i in range(300)]  # a crowd of equal vectors
    rows += [(1000, None), (1001, [1.0] * 7 + [None]), (1002, [float("nan")] * 8), (1050, [0.5, 0.25]), (1100, [0.5, -0.25]), (1150, []), (None, [0.1] * 8)]
    got = collections.defaultdict(list)
    for r in topk.top_k(vectors(spark, rows), F.col("vec_id") % 50 == 0).collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    whole = {i: np.floor(np.array(v, np.float32).astype(float) * 256).astype(int) for i, v in rows if i is not None and v is not None and None not in v and np.isfinite(v).all()}
    want = {}
    for q, x in whole.items():
        if q % 50 == 0:
            best = sorted((-int(x @ y), i) for i, y in whole.items() if i != q and len(y) == len(x))[:5]
            want[q] = [(k, i, -s) for k, (s, i) in enumerate(best, 1)]
    assert {q: sorted(v) for q, v in got.items()} == {q: v for q, v in want.items() if v}
    rounds = topk.top_k(vectors(spark, rows), F.col("vec_id") % 50 == 0, query_bytes=500).count()
    assert rounds == sum(map(len, want.values()))
    assert topk.top_k(vectors(spark, []), F.col("vec_id") % 50 == 0).count() == 0


def test_exact_vectors_are_read_only_where_bounds_leave_a_doubt(tmp_path):
    import pyarrow.fs

    rng = np.random.default_rng(4)
    x = rng.integers(-40, 40, (4096, 16))
    x[7] = 120 * np.sign(x[9])
    (tmp_path / "v").write_bytes(x.astype("<i8").tobytes())
    ids, q = np.arange(4096), np.stack([x[9], x[50]])
    exact = topk.ExactRows(pyarrow.fs.LocalFileSystem(), str(tmp_path / "v"), 4096, 16)
    monkey, topk.READ = topk.READ, 0
    try:
        best = topk.Best(2, 5)
        topk.search_block(best, np.array([9, 50]), q, ids, exact, *topk.approximate(x))
    finally:
        topk.READ = monkey
        exact.close()
    for r, own in enumerate((9, 50)):
        scores = sorted((-int(x[i] @ q[r]), i) for i in range(4096) if i != own)[:5]
        assert list(zip((-best.score[r]).tolist(), best.id[r].tolist(), strict=True)) == scores
    assert 10 <= exact.read < 2 * 4096 / 4


def pages(spark, rows):
    return spark.createDataFrame([(i, u, h, "x") for i, u, h in rows], "page_id long, url string, html string, digest string")


PAGES = [(5, "http://www.Example.com:80/a b?q=1#f", "<p>x</p>"), (3, "https://example.com/b", "<p>x</p>"), (7, None, None), (8, "http://[bad", ""), (9, "http://other.org/é\r\nX: 1", "<p>ü</p>\r\n\r\nmore"), (9, "http://other.org/2", "<p>ü</p>\r\n\r\nmore"), (None, "http://n.org", "<p>x</p>"), (11, "http://l.org", "y" * 300_000)]


def test_warc(spark):
    got = collections.Counter(tuple(r) for r in warc.round_trip(pages(spark, PAGES)).collect())
    first = {}
    for i, _, h in PAGES:
        if i is not None:
            first[h or ""] = min(first.get(h or "", i), i)
    want = collections.Counter()
    for i, _, h in PAGES:
        own = i is None or i == first[h or ""]
        want[i, len((h or "").encode()), warc._digest((h or "").encode()), "response" if own else "revisit", None if own else first[h or ""]] += 1
    assert got == want
    assert warc.round_trip(pages(spark, [])).count() == 0


def test_capture_index(spark):
    rows = [(i, f"http://h{i % 7}.example.org/p/{i // 3}", f"<p>{i}</p>") for i in range(300)]
    base = scratch(spark, "warc-test")
    directory = warc.build_index(warc.write_archives(pages(spark, rows), base), base, block_lines=10)
    assert directory.count() >= 30
    for url in ("http://h3.example.org/p/1", "http://h0.example.org/p/0", "http://h6.example.org/p/99"):
        found = warc.lookup(directory, base, url)
        assert sorted(c["page"] for c in found) == [i for i, u, _ in rows if u == url]
        assert [warc.fetch(base, c).payload.decode() for c in found] == [f"<p>{c['page']}</p>" for c in found]
    assert warc.lookup(directory, base, "http://nowhere.org/") == []
    assert warc.url_key("https://WWW.Example.com:8080/A?b=C") == "com,example,www:8080)/a?b=c"


def test_language_model(spark, sf):
    table = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "source")
    rows = [(r.doc_id, r.text, r.source) for r in table.collect()] + [(10_001, None, "a"), (10_002, "", "a"), (None, "The of", "a"), (10_003, "z" * 5000, None)]
    got = lm.score(docs(spark, rows)).collect()
    split = {id(r): (r[1] or "").encode().translate(LOWER).split() + [None] for r in rows}
    train = [split[id(r)] for r in rows if r[0] is not None and zlib.crc32(str(r[0]).encode()) % 5 != 1]
    c = collections.Counter(w for t in train for w in t)
    n, v = sum(c.values()), len(c)
    want = sorted((str(r[0]), len(t), sum(c[w] > 0 for w in t), n, round(sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t), 5)) for r in rows for t in [split[id(r)]])
    assert sorted((str(r.doc_id), r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in got) == want
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    assert all(r.score <= 0 for r in got)
    assert lm.score(docs(spark, [])).count() == 0


def test_language_model_is_a_distribution():
    stats = {"tokens": 100, "distinct": 40, "heads": np.arange(1, 31, dtype=np.uint64) * np.uint64(1 << 40), "counts": np.arange(30, 0, -1), "tail_tokens": np.full(32, 3.0), "tail_distinct": np.full(32, 2.0)}
    m = lm.Model(stats)
    rng = np.random.default_rng(0)
    m.first += rng.normal(size=m.first.shape).astype(np.float32)
    m.second += rng.normal(size=m.second.shape).astype(np.float32)
    k = np.arange(32)
    same = [np.zeros(32, np.int64)] * 4
    a, b = m.layers(k, same, same[:3])
    assert np.allclose(np.exp(a).sum(1), 1, atol=1e-4) and np.allclose(np.exp(b).sum(1), 1, atol=1e-4)


def test_toxicity_folding():
    assert toxicity.fold("ІDІОТ m0r0n!! é-ü ｓｃｕｍ sc​um") == ["idiot", "moron", "e", "u", "scum", "scum"]
    for text, word in (("1d10t", "idiot"), ("$tup1d", "stupid"), ("c1own", "clown"), ("1mbec11e", "imbecile"), ("p@th3tic", "pathetic")):
        assert word in toxicity.fold(text)
    lex = toxicity.Lexicon({"trash": 2.0, "vequ*": 3.0})
    assert lex.hits(toxicity.fold("such trash, Vequée and vequ")) == 8.0
    assert lex.hits(toxicity.fold("put it in the trash can")) == 0.0
    assert lex.hits(toxicity.fold("trashy")) == 0.0 and lex.hits([]) == 0.0


def test_toxicity(spark):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8)))
    rows, labels = [], []
    for i in range(600):
        words = [word() for _ in range(rng.randint(5, 80))]
        toxic = i % 5 == 0
        if toxic:
            for _ in range(3):
                words.insert(rng.randrange(len(words)), rng.choice(["zorgle", "Z0rgl3", "kwimp" + word(), "idiot"]))
        rows.append((i, " ".join(words), "a"))
        labels.append((i, 1, int(toxic)))
    rows += [(10_000, None, "a"), (10_001, "", "a"), (None, "x", "a"), (10_002, "w " * 30_000, "a")]
    table = docs(spark, rows)
    lexicon = toxicity.learn(table, spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))
    assert any(e.startswith("zorgl") for e in lexicon.weights) and any(e.startswith("kwimp") for e in lexicon.weights)
    got = {r.doc_id: r for r in toxicity.score(table, lexicon).collect()}
    assert len(got) == len(rows)
    held = [i for i, _, _ in labels if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all(got[i].held_out for i in held)
    assert sum(got[i].predicted == int(i % 5 == 0) for i in held) >= 0.98 * len(held)
    assert got[10_000].score == got[10_001].score < 0.3 and got[10_002].predicted == 0
    kept = toxicity.drop_toxic(table, lexicon)
    assert kept.columns == table.columns and kept.count() == sum(not r.predicted for r in got.values())
    none = toxicity.learn(table, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert toxicity.score(docs(spark, [(1, "you idiot", "a"), (2, "fine", "a")]), none).where("predicted = 1").count() == 1
    assert toxicity.score(docs(spark, []), none).count() == 0


def test_licenses(spark):
    c = licenses.train()
    texts = [("Licensed under CC BY-NC 4.0.", "CC-BY-NC-4.0"), ("Released under the MIT License.", "MIT"), ("# This work is licensed under the GNU General Public License, version 3.", "GPL-3.0"), ("Licensed under the Apache License, Version 2.0.", "Apache-2.0"), ("you need a license to drive a car", "unknown"), ("", "unknown")]
    for t, want in texts:
        assert c.predict(t)[0] == want
    rng = random.Random(77)
    held = [(licenses._variant(t, rng), f) for f, ts in licenses.TEMPLATES.items() for t in ts for _ in range(6)]
    assert sum(c.predict(t)[0] == f for t, f in held) >= 0.85 * len(held)
    rows = [(1, "prose\n\nLicensed under CC BY-NC 4.0.\nmore", "a"), (1, None, "a"), (2, "the of and", "a"), (3, "Released under the MIT License.\n" * 3, "a")]
    assert sorted((r.doc_id, r.family, r.occurrences) for r in licenses.scan(docs(spark, rows), c).collect()) == [(1, "CC-BY-NC-4.0", 1), (3, "MIT", 3)]
    assert licenses.scan(docs(spark, []), c).count() == 0


def test_licenses_in_usual_wording(spark):
    c = licenses.train()
    gnu = "This {what} is free software: you can redistribute it and/or modify it under the terms of the GNU {name} as published by\nthe Free Software Foundation, either version {v} of the License, or (at your option) any later version."
    usual = [
        (gnu.format(what="program", name="General Public License", v=3), {"GPL-3.0"}),
        (gnu.format(what="program", name="General Public License", v=2), {"GPL-2.0"}),
        (gnu.format(what="library", name="Lesser General Public License", v=3), {"LGPL-3.0"}),
        (gnu.format(what="program", name="Affero General Public License", v=3), {"AGPL-3.0"}),
        ("GNU GENERAL PUBLIC LICENSE\nVersion 3, 29 June 2007", {"GPL-3.0"}), ("under version 2 of the GNU General Public License", {"GPL-2.0"}), ("licensed under the GPLv3", {"GPL-3.0"}),
        ("SPDX-License-Identifier: CC-BY-4.0", {"CC-BY-4.0"}), ("SPDX-License-Identifier: MIT OR Apache-2.0", {"MIT", "Apache-2.0"}), ("SPDX-License-Identifier: (LGPL-3.0-or-later AND BSD-3-Clause)", {"LGPL-3.0", "BSD-3-Clause"}),
        ("MIT License", {"MIT"}), ("license = \"MIT\"", {"MIT"}), ("Apache License\nVersion 2.0, January 2004", {"Apache-2.0"}), ("Mozilla Public License Version 2.0", {"MPL-2.0"}), ("New BSD License", {"BSD-3-Clause"}),
        ("Creative Commons Attribution-ShareAlike 4.0 International", {"CC-BY-SA-4.0"}), ("CC0 1.0 Universal", {"CC0-1.0"}), ("Code: MIT License;\ntexts: CC BY-SA 4.0", {"MIT", "CC-BY-SA-4.0"}),
        ("Licensed under CC BY-ND 4.0", {"unknown"}), ("Licensed under CC BY-NC-SA 4.0", {"unknown"}), ("GNU General Public License, version 1", {"unknown"}),
        ("Copyright law differs between countries", {"unknown"}), ("Licence fees were raised", {"unknown"}),
        ("NOT released under the MIT License", {"unknown"}), ("This is not licensed under the GPLv3", {"unknown"}), ("Simplified BSD License", {"BSD-2-Clause"}), ("GNU Lesser General Public License v2.1", {"LGPL-2.1"}), ("Released under the ISC License", {"ISC"}), ("Eclipse Public License 2.0", {"EPL-2.0"}),
        (licenses.TEMPLATES["BSD-2-Clause"][1], {"BSD-2-Clause"}), (licenses.TEMPLATES["BSD-3-Clause"][2], {"BSD-3-Clause"}), (licenses.TEMPLATES["ISC"][1], {"ISC"}), (licenses.TEMPLATES["Unlicense"][0], {"Unlicense"}),
    ]
    for text, want in usual:
        assert {f for f, _, _ in c.families_of(text.replace("\n", " "))} == want, text
    got = {(r.doc_id, r.family) for r in licenses.scan(docs(spark, [(i, t, "a") for i, (t, _) in enumerate(usual)]), c).collect()}
    assert {(i, f) for i, (_, want) in enumerate(usual) for f in want} <= got


def test_license_chances_are_calibrated():
    """Of the paragraphs given a chance, about that share is right; a piece of a template is unknown, and said to be so."""
    c = licenses.train()
    rng = random.Random(5)
    texts = [(licenses._variant(rng.choice(ts), rng), f) for f, ts in licenses.TEMPLATES.items() for _ in range(40)] + [(licenses._variant(rng.choice(licenses.OTHERS), rng), "unknown") for _ in range(200)]
    p = np.array([c.chances(licenses.words_of(t)) for t, _ in texts])
    right = np.array([c.families[k] == f for k, (_, f) in zip(p.argmax(1), texts, strict=True)])
    assert right.mean() > 0.95 and abs(p.max(1).mean() - right.mean()) < 0.1
    for text in ("the terms of the license are met by the following conditions", "you may not use this file on the train"):
        family, chance, _ = c.predict(text)
        assert family == "unknown" and chance > 0.5


def test_license_recall_on_documents(spark, sf):
    """Every line of the table that names a licence in words is found with its family."""
    wanted = {"gnu general public license, version 3": "GPL-3.0", "cc by-nc 4.0": "CC-BY-NC-4.0", "mit license": "MIT", "apache license, version 2.0": "Apache-2.0"}
    table = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet").select("doc_id", "text")
    truth = {(r.doc_id, f) for r in table.collect() for n, f in wanted.items() if n in (r.text or "").lower()}
    got = {(r.doc_id, r.family) for r in licenses.scan(table).collect()}
    assert len(truth) > 10 and len(truth & got) >= 0.9 * len(truth)


def test_rare_toxic_words_are_learnt_whatever_the_number_of_labels(spark):
    rng = random.Random(4)
    counts = {"zorgle": (19_000, 0), "blivet": (39, 0), "common": (4000, 30_000)}
    chosen = toxicity.choose(counts, 20_000, 60_000)
    assert set(chosen) == {"zorgle", "blivet"}
    assert set(toxicity.cover(chosen, [["zorgle"]] * 19_000 + [["blivet"]] * 4, toxicity.NEW_DOCUMENTS)) == {"zorgle", "blivet"}
    # a large vocabulary that toxic and clean documents share, with more than 50 000 forms that are more frequent
    words = ["".join(rng.choice("acdefghijk") for _ in range(9)) for _ in range(12_000)]
    texts = [[] for _ in range(600)]
    for w in words:
        for i in rng.sample(range(150), 15) + rng.sample(range(150, 600), 15):
            texts[i].append(w)
    learnt = [i for i in range(150) if zlib.crc32(str(i).encode()) % 3 != 1]
    for k, i in enumerate(learnt):
        texts[i].append("blivet" if k < 6 else "zorgle")
    table = docs(spark, [(i, " ".join(t), "a") for i, t in enumerate(texts)])
    weights = toxicity.learn(table, spark.createDataFrame([(i, 1, int(i < 150)) for i in range(600)], "doc_id long, quality int, toxic int")).weights
    assert any(e.startswith("zor") for e in weights) and any(e.startswith("bli") for e in weights)
