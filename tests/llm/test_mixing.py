import hashlib
from collections import defaultdict

import pytest

from nnvote.llm import mixing
from nnvote.sources.tables import table

SCHEMA = "doc_id long, text string, source string, size string, target string"


def targets(sizes, weights=(3, 1, 2), share=1.5, cap=2):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % 3] for i, s in enumerate(order)}
    out, open_ = {}, set(order)
    left = share * sum(sizes.values())
    while open_:
        total = sum(w[s] for s in open_)
        over = {s for s in open_ if left * w[s] / total > cap * sizes[s] + 1e-9}
        if not over:
            return out | {s: left * w[s] / total for s in open_}
        for s in over:
            out[s] = cap * sizes[s]
            left -= out[s]
        open_ -= over
    return out


def check(rows, out):
    size = {i: len((t or "").encode().split()) for i, t, *_ in rows}
    by = defaultdict(int)
    for i, _, s, *_ in rows:
        by[s] += size[i]
    goal = targets(by)
    assert len(out) == len(rows)
    taken = defaultdict(int)
    for r in out:
        assert r.size == size[r.doc_id] and r.source_size == by[r.source]
        assert r.target == pytest.approx(goal[r.source], rel=1e-9, abs=1e-6)
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
    for s in by:
        assert taken[s] == int(goal[s] + 1e-6)
    # whole epochs first, then documents in the order of the seeded key
    for s in by:
        own = sorted((r for r in out if r.source == s and r.size), key=lambda r: hashlib.md5(f"7:{r.doc_id}".encode()).hexdigest())
        rest = [r.taken - (int(goal[s] + 1e-6) // by[s]) * r.size for r in own]
        part = [x for x, r in zip(rest, own) if x != r.size]
        assert all(x == 0 for x in part[1:])


def test_odd_rows(spark):
    rows = [(i, "w " * (i % 7), f"s{i % 4}" if i % 9 else None, "c", "c") for i in range(200)] + [(900, None, "empty", "c", "c"), (901, " ", "empty", "c", "c"), (902, "one " * 50_000, "long", "c", "c")]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(4)
    out = mixing.mix(docs, slice_rows=16).collect()
    check(rows, out)
    again = mixing.mix(docs.repartition(3), slice_rows=50_000).collect()
    assert sorted(map(repr, out)) == sorted(map(repr, again))
    assert mixing.mix(docs.limit(0)).count() == 0
    alone = mixing.mix(docs.filter("source = 's1'")).collect()
    assert {r.target for r in alone} == {1.5 * alone[0].source_size}


def test_documents_of_the_mix_hold_the_words_taken(spark):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    plan = {r.doc_id: (r.size, r.taken) for r in mixing.mix(docs).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    got = defaultdict(list)
    for r in mixing.mixed_documents(docs).collect():
        got[r.doc_id].append(r.text)
    assert set(got) == {i for i, (_, t) in plan.items() if t}
    for i, copies in got.items():
        assert sum(len(c.encode().split()) for c in copies) == plan[i][1]
        assert all(texts[i].encode().split()[: len(c.encode().split())] == c.encode().split() for c in copies)
    assert mixing.mixed_documents(docs).columns == docs.columns
