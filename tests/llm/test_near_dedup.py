import random
from collections import Counter
from itertools import combinations

import numpy as np

from nnvote.llm import near_dedup
from nnvote.llm.components import connected_components
from nnvote.sources.tables import table
from tests.llm import brute

SCHEMA = "doc_id long, text string, fp string"


def test_every_pair_within_the_radius_meets_in_some_table():
    for radius in (1, 2, 3):
        masks = near_dedup.covering_masks(list(range(64)), radius)
        assert len(masks) == 2 ** (radius + 1) - 1
        rng = random.Random(1)
        sets = combinations(range(64), radius) if radius < 3 else (rng.sample(range(64), 3) for _ in range(5000))
        for places in sets:
            change = sum(1 << p for p in places)
            assert any((m & change) == 0 for m in masks)


def test_second_level_covers_what_the_first_leaves_out():
    masks = near_dedup.covering_masks(list(range(64)), 3)
    rng = random.Random(2)
    for mask in masks:
        free = near_dedup._outside(mask)
        inner = near_dedup.covering_masks(free, 3)
        assert all(64 - (m & ((1 << 64) - 1)).bit_count() - (64 - len(free)) <= 17 for m in inner)
        for _ in range(300):
            change = sum(1 << p for p in rng.sample(free, 3))
            assert any((m & change) == 0 for m in inner)


def test_whole_table(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    prints = {r.doc_id: brute.simhash(r.text) for r in docs.collect()}
    want = brute.components(prints)
    got = near_dedup.simhash_components(docs).collect()
    assert {r.doc_id: r.fingerprint for r in got} == {i: f"{x:016x}" for i, x in prints.items()}
    assert {r.doc_id: r.component_id for r in got} == want


def test_odd_rows(spark):
    long = " ".join(f"word{i % 977} of{i}" for i in range(9000))
    rows = [(1, None, "x"), (2, "", "x"), (3, " \t", "x"), (4, "One", "x"), (5, "one", "x"), (6, "one two", "x"), (7, long, "x"), (8, long + " end", "x"), (8, long + " end", "x"), (9, "Été été a b", "x")]
    got = near_dedup.simhash_components(spark.createDataFrame(rows, SCHEMA)).collect()
    prints = {i: brute.simhash(t) for i, t, _ in rows}
    want = brute.components(prints)
    assert len(got) == len(rows)
    assert all(r.component_id == want[r.doc_id] and r.fingerprint == f"{prints[r.doc_id]:016x}" for r in got)
    docs = spark.createDataFrame([*rows, (None, "lone words of nobody at all", "x"), (None, "other words of nobody", "x"), (7, "another text under one id", "x")], SCHEMA)
    kept = near_dedup.without_near_copies(docs)
    assert kept.columns == ["doc_id", "text", "fp"]
    assert Counter((r.doc_id, r.text) for r in kept.collect()) == Counter([(1, None), (4, "One"), (6, "one two"), (7, long), (9, "Été été a b"), (7, "another text under one id"), (None, "lone words of nobody at all"), (None, "other words of nobody")])
    assert near_dedup.without_near_copies(docs.limit(0)).count() == 0
    assert near_dedup.simhash_components(spark.createDataFrame([], SCHEMA)).count() == 0


def test_crowded_buckets_lose_no_link(spark):
    rng = np.random.default_rng(3)
    base = int(rng.integers(1, 2**62))
    prints = {0: base}
    for i in range(1, 400):  # one dense cloud around a fingerprint, and far ones
        x = base if i < 300 else int(rng.integers(1, 2**62))
        for b in rng.choice(64, int(rng.integers(1, 9)), replace=False):
            x ^= 1 << int(b)
        prints[i] = x
    prints = {i: x for x, i in {x: i for i, x in prints.items()}.items()}
    nodes = spark.createDataFrame([(i, int(np.uint64(x).view(np.int64))) for i, x in prints.items()], "node long, fp long")
    want = {i: r for i, r in brute.components(prints).items()}
    for block in (4096, 5):
        labels = {r.node: r.component for r in connected_components(near_dedup.near_links(nodes, block_size=block)).collect()}
        assert {i: labels.get(i, i) for i in prints} == want


def test_components_of_chains_stars_and_rings(spark):
    edges = [(i, i + 1) for i in range(100, 200)] + [(5, i) for i in range(6, 90)] + [(300 + i, 300 + (i + 1) % 7) for i in range(7)] + [(7, 7)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "u long, v long").repartition(8)).collect()}
    assert got == {**{i: 100 for i in range(100, 201)}, **{i: 5 for i in range(5, 90)}, **{i: 300 for i in range(300, 307)}}


def _changed(words, share, rng):
    out = list(words)
    for i in rng.sample(range(len(words)), round(share * len(words))):
        out[i] = f"new{rng.randrange(10**6)}"
    return " ".join(out)


def test_planted_copies_from_a_similarity_of_four_fifths(spark):
    """Of pairs at 0.82 to 0.95 nearly all are found, of those below 0.7 none, and unlike texts with a shared passage stay."""
    rng = random.Random(8)
    texts, pairs = [], []
    for n in range(240):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.randint(80, 400))]
        texts += [" ".join(words), _changed(words, rng.choice((0.004, 0.01, 0.015, 0.02, 0.06, 0.1)), rng)]
        a, b = (brute.shingles(t) for t in texts[-2:])
        pairs.append(len(a & b) / len(a | b))
    shared = " ".join(f"s{i}" for i in range(60))
    texts += [shared + " " + " ".join(f"u{rng.randrange(10**6)}" for _ in range(90)) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    for block in (4096, 20):
        kept = {r.doc_id for r in near_dedup.without_near_copies(docs, block_size=block).collect()}
        near, far = [i for i, s in enumerate(pairs) if s >= 0.82], [i for i, s in enumerate(pairs) if s < 0.7]
        assert len(near) > 60 and len(far) > 30
        assert sum(2 * i + 1 not in kept for i in near) >= 0.97 * len(near)
        assert all(2 * i + 1 in kept for i in far) and all(2 * i in kept for i in range(240))
        assert set(range(480, 540)) <= kept
