"""Exact, near, passage and embedding duplicates against brute force on small and awkward inputs."""

import hashlib
import math
import random

import numpy as np
import xxhash

from tilegraph.llm import components, embedding_dedup, exact_dedup, simhash, substring_dedup

AWKWARD = [
    (1, "a b c"), (2, None), (3, ""), (4, "a b c"), (5, "x" * 50_000), (6, "x" * 50_000), (7, "x" * 49_999 + "y"), (8, "é  b"), (8, "é  b"), (9, " "), (None, "a b c"), (10, "a b c "),
]


def docs_of(spark, rows, extra=True):
    ddl = "doc_id long, text string, lang string, source string, n_chars long" + (", rep long, id string, fp int, component_id string" if extra else "")
    full = [(*r, "en", "s", 1) + ((1, "q", 2, "w") if extra else ()) for r in rows]
    return spark.createDataFrame(full, ddl)


def union_find(ids, links):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_radix_groups_match_equality():
    rng = random.Random(1)
    bodies = [bytes(rng.choice(b"ab") for _ in range(rng.choice([0, 1, 7, 8, 9, 24, 25, 100]))) for _ in range(400)] + [b"z" * 1000] * 3 + [b"z" * 1001]
    groups = exact_dedup.radix_groups(bodies)
    assert sorted(i for g in groups for i in g) == list(range(len(bodies)))
    assert sorted(sorted(g) for g in groups) == sorted([i for i, b in enumerate(bodies) if b == x] for x in set(bodies))


def test_exact_copies(spark):
    for buffer, heavy in ((32 << 20, 64 << 20), (100, 1)):
        got = exact_dedup.exact_copies(docs_of(spark, AWKWARD).repartition(3), buffer, heavy).collect()
        want = []
        for i, t in AWKWARD:
            same = [j for j, u in AWKWARD if (u or "") == (t or "")]
            keep = max(j for j in same if j is not None)
            want.append((i, keep, len(same), i == keep, hashlib.sha256((t or "").encode()).hexdigest()))
        assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))


def test_exact_copies_of_hot_groups_and_long_shared_beginnings(spark):
    """A third of the rows is one text, and a thousand texts share length and the first 10,000 bytes."""
    head = "same beginning " * 700
    rows = [(i, "the hot text") for i in range(1500)] + [(2000 + i, f"{head}{i % 1000:04d}") for i in range(1100)] + [(9000 + i, f"{i:04d}") for i in range(300)]
    want = {}
    for i, t in rows:
        want.setdefault(t, []).append(i)
    for buffer, group in ((4000, 3000), (200_000, 100_000)):
        got = exact_dedup.exact_copies(spark.createDataFrame(rows, "doc_id long, text string").repartition(6), buffer, group).collect()
        assert sorted((r["doc_id"], r["keep_id"], r["group_size"]) for r in got) == sorted((i, max(want[t]), len(want[t])) for i, t in rows)
    led = exact_dedup._with_lead(spark.createDataFrame(rows, "doc_id long, text string"), 100_000)
    sizes = led.selectExpr("octet_length(lead) as n", "octet_length(body) as b").distinct().collect()
    assert max(r["n"] for r in sizes) > 10_000  # split until the texts differ
    assert {r["n"] for r in sizes if r["b"] == 12} == {12}  # copies alone split nothing


def test_tree_of_shared_bits_finds_all_within_the_radius():
    rng = np.random.default_rng(7)
    members = rng.integers(0, 1 << 63, 3000, dtype=np.uint64)
    members[1000:2000] = members[:1000] ^ (np.uint64(1) << rng.integers(0, 64, 1000, dtype=np.uint64))
    members = members[np.argsort(simhash.gray_rank(members))]
    tree = simhash._Tree(members, members)
    assert len(tree.levels) == 3 and len(tree.levels[-1][0]) <= simhash.FAN
    for radius in (0, 2, 5):
        got = {(a, b) for who, at in tree.within(members[:200], radius) for a, b in zip(who.tolist(), at.tolist(), strict=True)}
        assert got == {(a, b) for a in range(200) for b in np.flatnonzero(np.bitwise_count(members[a] ^ members) <= radius).tolist()}
    assert simhash.ranges_of(0) == 1 and simhash.ranges_of(250_000) == 64 and simhash.ranges_of(10**7) == 152 and simhash.ranges_of(10**12) == 4096


def test_each_pair_of_blocks_meets_once_and_no_block_meets_all():
    n = 41
    asks = [[b for b in range(n) if a != b and embedding_dedup._visits(a, b)] for a in range(n)]
    assert all((b in asks[a]) != (a in asks[b]) for a in range(n) for b in range(a))
    assert max(sum(b in x for x in asks) for b in range(n)) <= n // 2 + 1


def test_repeated_vector_ids_and_double_vectors(spark):
    v = [1.0, 0.0, 0.0]
    rows = [(1, v, 1), (1, v, 1), (1, [0.0, 1.0, 0.0], 1), (2, [1.0, 1e-9, 0.0], 1), (3, [0.0, 0.0, 1.0], 1)]
    out = embedding_dedup.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"))
    got = sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in out.collect())
    assert got == [(1, 0, 1), (1, 2, 1), (1, 2, 1), (2, 2, 1), (3, 0, 3)]


def test_drop_copies_keeps_one_row_of_each_text_and_all_columns(spark):
    docs = docs_of(spark, AWKWARD)
    out = exact_dedup.drop_copies(docs)
    assert out.columns == docs.columns
    texts = [r["text"] or "" for r in out.collect()]
    assert sorted(texts) == sorted({t or "" for _, t in AWKWARD})


def test_empty_tables(spark):
    docs = docs_of(spark, [], False)
    assert exact_dedup.exact_copies(docs).count() == 0
    assert exact_dedup.drop_copies(docs).count() == 0
    assert simhash.near_copies(docs).count() == 0
    assert substring_dedup.duplicate_spans(docs).count() == 0
    assert embedding_dedup.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def slow_fingerprint(text):
    words = (text or "").encode()
    words = bytes(c + 32 if 65 <= c <= 90 else c for c in words).split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprint_matches_definition():
    rng = random.Random(2)
    for t in [None, "", " ", "One", "one TWO", "A b\tc", "É è x y z", *(" ".join(rng.choice("ABcd") * rng.randint(1, 3) for _ in range(n)) for n in (3, 4, 20, 300))]:
        assert simhash.fingerprint(t) == slow_fingerprint(t)


def test_gray_rank_inverts_gray_code():
    x = np.arange(1000, dtype=np.uint64)
    assert (simhash.gray_rank(x ^ (x >> np.uint64(1))) == x).all()


def test_near_copies_against_all_pairs(spark):
    rng = random.Random(3)
    rows, base = [], []
    for k in range(60):
        base.append(" ".join(f"w{rng.randint(0, 5000)}" for _ in range(rng.randint(1, 200))))
    for i in range(700):
        words = rng.choice(base).split()
        if rng.random() < 0.5:
            words[rng.randrange(len(words))] = f"v{rng.randint(0, 9)}"
        rows.append((i, " ".join(words)))
    rows += [(1000 + i, t) for i, (_, t) in enumerate(AWKWARD)]
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.near_copies(docs_of(spark, rows), n_ranges=8).collect()}
    prints = {i: slow_fingerprint(t) for i, t in rows}
    ids = list(prints)
    links = [(a, b) for x, a in enumerate(ids) for b in ids[:x] if (prints[a] ^ prints[b]).bit_count() <= 2]
    root = union_find(ids, links)
    assert got == {i: (f"{prints[i]:016x}", root[i]) for i in ids}


def test_near_copies_with_null_ids(spark):
    out = simhash.near_copies(docs_of(spark, [(None, "a b c d"), (4, "a b c d"), (None, "only here")])).collect()
    assert sorted((str(r["doc_id"]), str(r["component_id"])) for r in out) == [("4", "4"), ("None", "4"), ("None", "None")]
    assert simhash.drop_near_copies(docs_of(spark, [(None, "a"), (4, "q r s t"), (9, "q r s t")])).count() == 2


def test_components_of_a_long_path(spark):
    n = 300
    edges = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(1000, 1001), (5, 5)], "a long, b long")
    got = {r["id"]: r["component_id"] for r in components.components(edges).collect()}
    assert got == {**{i: 0 for i in range(n + 1)}, 1000: 1000, 1001: 1000}


def brute_passages(rows, window):
    first = {}
    words = [(i, (t or "").encode().split()) for i, t in rows]
    for i, w in words:
        if i is not None:
            for k in range(len(w) - window + 1):
                key = tuple(w[k : k + window])
                first[key] = min(i, first.get(key, i))
    out = []
    for i, w in words:
        gone = set()
        for k in range(len(w) - window + 1):
            if i is not None and first.get(tuple(w[k : k + window]), i) < i:
                gone.update(range(k, k + window))
        kept = [x for k, x in enumerate(w) if k not in gone]
        out.append((str(i), len(w), len(gone), hashlib.sha256(b" ".join(kept)).hexdigest()))
    return sorted(out)


def test_passages_against_all_windows(spark):
    rng = random.Random(4)
    passages = [[f"p{k}_{j}" for j in range(rng.randint(10, 40))] for k in range(12)]
    rows = []
    for i in range(150):
        w = []
        for _ in range(rng.randint(0, 4)):
            w += [f"w{rng.randint(0, 3000)}" for _ in range(rng.randint(0, 15))]
            p = rng.choice(passages)
            a = rng.randint(0, 5)
            w += p[a:]
        rows.append((i, " \n".join(w)))
    rows += [(200, "aa " * 60), (201, "aa " * 30), (202, None), (203, "bb " * 500), (204, rows[3][1]), (204, rows[5][1]), (None, rows[6][1]), (None, rows[6][1] + " tail")]
    for block, shard in ((8 << 20, 16 << 20), (1500, 300)):
        got = substring_dedup.duplicate_spans(docs_of(spark, rows), block_bytes=block, shard_bytes=shard).collect()
        assert sorted((str(r["doc_id"]), r["n_words"], r["n_removed"], r["kept_sha256"]) for r in got) == brute_passages(rows, 13)
        assert all(r["n_removed"] == sum(s["end"] - s["start"] for s in r["spans"]) for r in got)


def test_vectors_against_all_pairs(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(15, 16))
    rows, n = [], 500
    for i in range(n):
        v = centres[rng.integers(15)] + rng.normal(size=16) * rng.choice([0.05, 0.2, 1.0])
        rows.append((i, [float(np.float32(x)) for x in v], int(rng.integers(3))))
    rows += [(n + k, rows[7][1], rows[7][2]) for k in range(5)] + [(900, [2.0 * x for x in rows[7][1]], rows[7][2])]
    rows += [(901, None, 1), (902, [], 1), (903, [0.0] * 16, 1), (904, [math.nan] + [1.0] * 15, 1), (905, [math.inf] + [1.0] * 15, 1), (906, [None] + [1.0] * 15, 1), (907, rows[0][1], None), (908, [1.0, 2.0], 1), (909, [2.0, 4.0], 1)]
    df = spark.createDataFrame([(*r, "z") for r in rows], "vec_id long, embedding array<float>, label int, links string")
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.near_vectors(df, list_size=20, block_size=16).collect()}
    ok = {i: np.array(v, np.float32).astype(float) for i, v, l in rows if l is not None and v and None not in v and np.isfinite(v).all() and any(v)}
    label = {i: l for i, _, l in rows}
    ids, links = [r[0] for r in rows], []
    for a in ok:
        for b in ok:
            if a < b and label[a] == label[b] and len(ok[a]) == len(ok[b]) and ok[a] @ ok[b] / math.sqrt((ok[a] @ ok[a]) * (ok[b] @ ok[b])) >= 0.93:
                links.append((a, b))
    root = union_find(ids, links)
    count = {i: sum(i in p for p in links) for i in ids}
    assert len(links) > 100
    assert got == {i: (count[i], root[i], root[i] == i) for i in ids}
