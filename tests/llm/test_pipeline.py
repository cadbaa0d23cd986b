"""Each stage against the plain version, on the whole smallest table."""

import re
from collections import Counter

import corpus_pipeline
from nnvote.llm import quality
from nnvote.sources.tables import table
from tests.llm import brute
from tests.llm.test_packing import check

SF = "/root/testdata/sf0.001"


def test_stages_one_by_one(spark):
    docs = table(spark, SF, "documents")
    columns, before, seen = docs.columns, docs.count(), {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        rows = {r.doc_id: r for r in docs.collect()}
        out = stage(spark, docs, SF).cache()
        kept = Counter(r.doc_id for r in out.collect())
        seen[name] = len(kept)
        assert out.columns == columns
        if name == "quality":
            want = {r.doc_id for r in quality.classify(docs, table(spark, SF, "labels")).collect() if r.kept}
            assert set(kept) == want and len(want) > 0.7 * before
        elif name == "exact":
            best = {}
            for i, r in rows.items():
                key = re.sub(r"[\x20\x09-\x0D]", "", r.text or "")
                best[key] = min(best.get(key, (1, 0)), (-len(r.text or ""), i))
            assert set(kept) == {i for _, i in best.values()}
        elif name == "near":
            ids = sorted(rows)
            strong, weak = (brute.near_copies([rows[i].text for i in ids], least) for least in (0.87, 0.72))
            by = {c: [i for i, x in zip(ids, weak) if x == c] for c in weak}
            assert all(members[0] in kept for members in by.values())  # one of each class stays, and every clean document
            assert max(Counter(x for i, x in zip(ids, strong) if i in kept).values()) == 1
        else:
            words = sum(len((r.text or "").encode().split()) for r in rows.values())
            taken = sum(len(r.text.encode().split()) for r in out.collect())
            assert abs(taken - 1.5 * words) <= 25 and max(kept.values()) <= 2
            assert all(r.n_chars == len(r.text) for r in out.collect())
        docs = out
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF).collect()
    check([(r.doc_id, r.text) for r in docs.collect()], packed)
    assert sorted(map(repr, corpus_pipeline.run(spark, SF).collect())) == sorted(map(repr, packed))
