import random

import numpy as np
import pytest
import xxhash

from focusmatch.llm.q_simhash import op3_simhash_near_dedup
from focusmatch.llm.shingles import shingle_hashes, simhash
from focusmatch.llm.simhash import BKTree, block_keys, fingerprint_components, finer_keys, keep_one_of_each_group, near_duplicate_groups, print_frame, shard_links, sketch_similarity

import re


def plain_print(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    grams = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hs = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def plain_components(prints, radius):
    ids = sorted(prints)
    label = {i: i for i in ids}
    todo = set(ids)
    while todo:
        start = min(todo)
        stack, found = [start], set()
        while stack:
            x = stack.pop()
            if x in found:
                continue
            found.add(x)
            stack += [y for y in todo - found if (prints[x] ^ prints[y]).bit_count() <= radius]
        for x in found:
            label[x] = start
        todo -= found
    return label


def test_query_against_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    prints = {d.doc_id: plain_print(d.text) for d in docs}
    got = op3_simhash_near_dedup(spark, sf).collect()
    assert {g.doc_id: g.fingerprint for g in got} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {g.doc_id: g.component_id for g in got} == plain_components(prints, 2)


def test_close_prints_and_hot_shards(spark):
    rnd = random.Random(5)
    base = [rnd.getrandbits(64) for _ in range(20)]
    prints = {}
    for i in range(700):
        p = base[0] if i % 2 else rnd.choice(base)
        for _ in range(rnd.randint(0, 3)):
            p ^= 1 << rnd.randrange(64)
        prints[i] = p
    df = spark.createDataFrame([(i, p - (1 << 64) if p >> 63 else p) for i, p in prints.items()], "doc_id long, print long")
    want = plain_components(prints, 2)
    for settings in ({}, {"most": 0}, {"part": 40}, {"part": 40, "most": 0}):  # broadcast or not, shards cut anew or not
        assert {r.doc_id: r.component_id for r in fingerprint_components(df, **settings).collect()} == want
    members = df.selectExpr("1 as shard", "doc_id as node", "print")
    from focusmatch.plans.components import connected_components

    whole = {r.node: r.component for r in connected_components(shard_links(members, 2, part=64)).collect()}
    label = plain_components(prints, 2)
    assert {i: whole.get(i, i) for i in prints} == label


def test_bk_tree():
    rnd = random.Random(1)
    values = [rnd.getrandbits(12) for _ in range(300)]
    tree = BKTree()
    for v in values:
        tree.add(v)
    for q in range(0, 4096, 97):
        assert sorted(tree.within(q, 2)) == [k for k, v in enumerate(values) if (v ^ q).bit_count() <= 2]


def test_block_keys_miss_nothing():
    rnd = random.Random(2)
    for _ in range(300):
        a = rnd.getrandbits(64)
        b = a ^ (1 << rnd.randrange(64)) ^ (1 << rnd.randrange(64))
        assert any(a & m == b & m for _, m in block_keys(2, 4))


def test_finer_keys_miss_nothing():
    rnd = random.Random(3)
    for _ in range(300):
        a = rnd.getrandbits(64)
        b = a ^ (1 << rnd.randrange(64)) ^ (1 << rnd.randrange(64))
        masks = [m for _, m in block_keys(2, 4)]
        for free in (32, 16, 8, 4):
            masks = [m for m in masks if a & m == b & m]
            assert masks and all(64 - m.bit_count() == free for m in masks)
            masks = [x for m in masks for x in finer_keys(m, 2, 4)]


def test_packed_tree():
    rnd = random.Random(4)
    tree = BKTree()
    for _ in range(200):
        tree.add(rnd.getrandbits(64))
    other = BKTree.unpacked(tree.packed())
    assert (other.prints, other.children) == (tree.prints, tree.children)


def test_hot_shard_of_near_copies(spark):
    # 3,000 texts that differ in one word share most min-hashes; others have a passage in common
    words = [f"w{k}" for k in range(60)]
    texts = {k: " ".join(words[:30] + [f"x{k}"] + words[30:]) for k in range(3000)}
    texts |= {k: " ".join([f"y{k}-{j}" for j in range(20)] + words[:12]) for k in range(3000, 3300)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(8)
    for part in (1024, 100):  # parts that meet each other, and more than may
        got = {r.doc_id: r.group_id for r in near_duplicate_groups(docs, part=part).collect()}
        assert got == {k: 0 if k < 3000 else k for k in texts}


def test_columns_with_clashing_names_stay(spark):
    docs = spark.createDataFrame([(1, "a b c", 7, 8, 9), (2, "a b c", 7, 8, 9)], "doc_id long, text string, _row_number int, node int, group_id int")
    got = keep_one_of_each_group(docs)
    assert got.columns == docs.columns and [tuple(r) for r in got.collect()] == [(1, "a b c", 7, 8, 9)]


def test_nulls_repeats_and_empty_table(spark):
    rows = [(1, None, 5), (2, "", 5), (3, " \n", 5), (None, "", 5), (4, "a", 5), (4, "a", 5), (5, "w " * 50_000, 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, print int")
    got = {(r.doc_id, r.component_id) for r in fingerprint_components(print_frame(docs, 3)).collect()}
    assert got == {(1, 1), (2, 1), (3, 1), (None, 1), (4, 4), (5, 5)}
    assert fingerprint_components(print_frame(docs.limit(0), 3)).collect() == []
    groups = {(r.doc_id, r.group_id) for r in near_duplicate_groups(docs).collect()}
    assert groups == got
    assert near_duplicate_groups(docs.limit(0)).collect() == []


def test_near_groups_at_similarity(spark):
    rnd = random.Random(9)
    texts = {}
    for k in range(40):
        words = [f"w{rnd.randrange(5000)}" for _ in range(rnd.choice([60, 200, 900]))]
        texts[2 * k] = " ".join(words)
        for _ in range(max(1, len(words) // 80) if k % 2 else len(words) // 3):
            words[rnd.randrange(len(words))] = f"x{rnd.randrange(5000)}"
        texts[2 * k + 1] = " ".join(words)
    got = {r.doc_id: r.group_id for r in near_duplicate_groups(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    for k in range(40):
        a, b = (set(shingle_hashes(texts[i].encode(), 5).tolist()) for i in (2 * k, 2 * k + 1))
        j = len(a & b) / len(a | b)
        if j >= 0.8:
            assert got[2 * k + 1] == 2 * k
        if j < 0.8 and j > 0:
            assert got[2 * k + 1] == 2 * k + 1


def test_sketch_is_exact_for_small_sets():
    a, b = np.arange(0, 60, dtype="<u4"), np.arange(10, 90, dtype="<u4")
    assert sketch_similarity(a.tobytes(), b.tobytes(), 256) == pytest.approx(50 / 90)
    assert simhash(shingle_hashes(None, 3)) == 0


def test_long_texts_are_judged_on_all_shingles(spark):
    rnd = random.Random(3)
    texts, want = {}, {}
    for k in range(60):  # unions of about 1,000 shingles, similarities close to either side of 0.8
        words = [f"w{rnd.randrange(10**9)}" for _ in range(1000)]
        other = words[: 886 + k % 9] + [f"x{rnd.randrange(10**9)}" for _ in range(114 - k % 9)]
        texts[2 * k], texts[2 * k + 1] = " ".join(words), " ".join(other)
        a, b = (set(shingle_hashes(texts[i].encode(), 5).tolist()) for i in (2 * k, 2 * k + 1))
        want[2 * k + 1] = 2 * k if len(a & b) / len(a | b) >= 0.8 else 2 * k + 1
    assert 15 < sum(want[i] % 2 for i in want) < 45
    got = {r.doc_id: r.group_id for r in near_duplicate_groups(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert {i: got[i] for i in want} == want


def test_no_pair_is_lost_before_its_similarity_is_taken(spark):
    rnd = random.Random(6)
    texts = {}
    while len(texts) < 80:  # four of five shingles the same, fingerprints over 20 bits apart
        words = [f"w{rnd.randrange(10**9)}" for _ in range(9)]
        a, b = " ".join(words[:8]), " ".join(words)
        if (simhash(shingle_hashes(a.encode(), 5)) ^ simhash(shingle_hashes(b.encode(), 5))).bit_count() > 20:
            texts[len(texts)] = a
            texts[len(texts)] = b
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = {i: i - i % 2 for i in texts}
    assert {r.doc_id: r.group_id for r in near_duplicate_groups(docs).collect()} == want
    assert {r.doc_id: r.group_id for r in near_duplicate_groups(docs, keys=1, radius=0).collect()} == want


def test_exact_groups_by_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    sets = {r.doc_id: frozenset(shingle_hashes((r.text or "").encode(), 5).tolist()) for r in docs.collect()}
    where, shared = {}, {}
    for i in sorted(sets):
        counts = {}
        for h in sets[i]:
            for j in where.setdefault(h, []):
                counts[j] = counts.get(j, 0) + 1
            where[h].append(i)
        shared |= {(j, i): n for j, n in counts.items()}
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for (a, b), n in shared.items():
        if n / (len(sets[a]) + len(sets[b]) - n) >= 0.8:
            a, b = root(a), root(b)
            up[max(a, b)] = min(a, b)
    empty = [i for i in sorted(sets) if not sets[i]]
    for i in empty:
        up[i] = empty[0]
    got = {r.doc_id: r.group_id for r in near_duplicate_groups(docs, keys=1, radius=2).collect()}
    assert got == {i: root(i) for i in sets}
