import math
import time
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from nnvote.llm import quality
from nnvote.sources.storage import SHUFFLES_FREED
from nnvote.sources.tables import table

SF = "/root/testdata/sf0.001"


def again(words, common):
    return [w if not i or words[i - 1] != w or w in common else "<again>" for i, w in enumerate(words)]


class Reference:
    """Interpolated modified Kneser-Ney on lists of words, by the definitions."""

    def __init__(self, texts):
        self.words = Counter(w for d in texts for w in d)
        self.common = {w for w, n in self.words.items() if n * quality.COMMON >= sum(self.words.values())}
        docs = [again(d, self.common) for d in texts]
        grams = Counter(g for d in docs if d for g in zip(["<s>", *d], d, [*d[1:], "</s>"]))
        c2 = Counter(g[1:] for g in grams)
        c1 = Counter(g[1:] for g in c2)
        self.counts = [c1, c2, grams]
        self.d = [self.discounts(c) for c in self.counts]
        self.follow = [defaultdict(list) for _ in self.counts]
        for c, f in zip(self.counts, self.follow):
            for g, v in c.items():
                f[g[:-1]].append(v)
        self.follow = [{h: (sum(vs), sum(min(d[min(v, 3) - 1], v) for v in vs)) for h, vs in f.items()} for f, d in zip(self.follow, self.d)]
        types = Counter(quality.shape_of(w.encode()) for w in self.words)
        self.shape = lambda w: (types[quality.shape_of(w.encode())] + 1) / (sum(types.values()) + quality.SHAPES)

    @staticmethod
    def discounts(c):
        n = [max(1, sum(v == i for v in c.values())) for i in (1, 2, 3, 4)]
        y = n[0] / (n[0] + 2 * n[1])
        return [min(max(k - (k + 1) * y * n[k] / n[k - 1], 0.05), k) for k in (1, 2, 3)]

    def p(self, gram):
        c, d, follow = self.counts[len(gram) - 1], self.d[len(gram) - 1], self.follow[len(gram) - 1]
        seen = follow.get(gram[:-1])
        lower = self.p(gram[1:]) if len(gram) > 1 else self.shape("" if gram[0] in ("</s>", "<again>") else gram[0])
        if not seen:
            return lower
        total, held = seen[0], seen[1] / seen[0]
        v = c.get(gram, 0)
        own = max(v - d[min(v, 3) - 1], 0) / total if v else 0
        return own + held * lower

    def nll(self, d):
        if not d:
            return 0.0
        d = again(d, self.common)
        return -math.log(self.p((d[0],))) - sum(math.log(self.p(g)) for g in zip(["<s>", *d], d, [*d[1:], "</s>"]))


def split(text):
    return [w.decode() for w in (text or "").encode().split()]


def roles(spark, labels, held_out=4):
    """{id: 1 training text, 2 held out} by the stated hash of the id."""
    good = labels.groupBy("doc_id").agg(F.max("quality").alias("q")).filter("q = 1 and doc_id is not null")
    return {r.doc_id: 2 if r.h % held_out == 0 else 1 for r in good.select("doc_id", F.pmod(F.xxhash64("doc_id"), F.lit(held_out)).alias("h")).collect()}


def brute(spark, rows, labels, quantile=0.995, prior_documents=200.0, prior_tokens=10.0):
    """[(doc_id, n_tokens, perplexity, threshold, kept)] for rows (doc_id, text, lang)."""
    role = roles(spark, labels)
    docs = [(i, split(t), lang) for i, t, lang in rows]
    model = Reference([w for i, w, _ in docs if role.get(i) == 1])
    scored = [(i, lang, len(w), len(w) + bool(w), model.nll(w)) for i, w, lang in docs]
    chosen = [x for x in scored if role.get(x[0]) == 2] or [x for x in scored if role.get(x[0]) == 1]
    mean = sum(x[4] for x in chosen) / max(1, sum(x[3] for x in chosen))
    perplexity = lambda x: math.exp((x[4] + prior_tokens * mean) / (x[3] + prior_tokens))
    level = lambda xs: math.log(sorted(map(perplexity, xs))[max(0, math.ceil(quantile * len(xs)) - 1)])
    everywhere, by_lang = level(chosen), defaultdict(list)
    for x in chosen:
        by_lang[x[1]].append(x)
    out = []
    for x in scored:
        own = by_lang.get(x[1])
        t = math.exp((level(own) * len(own) + everywhere * prior_documents) / (len(own) + prior_documents)) if own else math.exp(everywhere)
        out.append((x[0], x[2], perplexity(x), t, perplexity(x) <= t))
    return out


def same(got, want):
    key = lambda r: (r[0] is None, r[0] or 0, r[1], r[2])
    got = sorted(((r.doc_id, r.n_tokens, r.perplexity, r.threshold, r.kept) for r in got), key=key)
    want = sorted(want, key=key)
    assert [g[:2] for g in got] == [w[:2] for w in want]
    for i in (2, 3):
        assert [g[i] for g in got] == pytest.approx([w[i] for w in want], rel=2e-4)
    close = [abs(math.log(w[2] / w[3])) < 1e-3 for w in want]
    assert [g[4] for g, c in zip(got, close) if not c] == [w[4] for w, c in zip(want, close) if not c]


def test_the_query_equals_the_definitions_on_the_whole_smallest_table(spark):
    """Perplexity, threshold and verdict; several shards, and frequent words dealt to many."""
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    rows = [(r.doc_id, r.text, r.lang) for r in docs.collect()]
    want = brute(spark, rows, labels)
    assert len({w[3] for w in want}) == len({r[2] for r in rows})  # each language has a threshold of its own
    same(quality.classify(docs, labels).collect(), want)
    same(quality.classify(docs.repartition(3), labels, shard=4_000).collect(), want)


def test_frequent_words_are_dealt_to_several_shards(spark):
    plan = quality.Plan(6, [b"the"], {3: 9})
    a = np.arange(1000) | quality.HASHED
    got = quality.shards_of(plan, a, np.full(1000, 3))
    assert set(got.tolist()) <= set(quality.shards_of_word(plan, 3)) and len(set(got.tolist())) > 5
    assert len(set(quality.shards_of(plan, a, np.full(1000, 4)).tolist())) == 1
    found = quality.heavy_words(spark.createDataFrame([("the " * 10 + " ".join(f"w{i}" for i in range(5000)),)] * 3, "text string"), 15_030)
    assert found == {}
    found = quality.heavy_words(spark.createDataFrame([("the " * 900 + " ".join(f"w{i}" for i in range(5000)),)] * 3, "text string"), 17_700)
    assert found == {b"the": 2700}


def test_rounds_leave_no_shuffle_files(spark):
    """Disk holds a round's trigrams at a time: what a round shuffles is gone after it."""
    folders = list(spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs())
    held = lambda: sum(f.stat().st_size for d in folders for f in Path(d.getPath()).rglob("shuffle_*.data"))
    before, key = held(), next(iter(SHUFFLES_FREED))
    setting = spark.conf.get(key, None)
    out = quality.classify(table(spark, SF, "documents"), table(spark, SF, "labels"), shard=20_000)
    for _ in range(50):
        if (left := held() - before) < 50_000:  # those of the thresholds stay
            break
        time.sleep(0.2)
    assert left < 50_000 and spark.conf.get(key, None) == setting and out.count() == table(spark, SF, "documents").count()


def test_shapes():
    kind = lambda c: "a" if c.islower() else "A" if c.isupper() else "0" if c.isdigit() else c
    for word in ("", "word", "Word", "a1b22", "\u00e9\u00c9t\u00e9", "\u4e2d\u4e2dx", "--..--..--..--", "McX99%%", "x" * 500 + "Y"):
        runs = [c for i, c in enumerate(map(kind, word)) if not i or kind(word[i - 1]) != c][:8]
        assert quality.shape(word) == "".join(runs)
        assert quality.shape_of(word.encode()) == zlib.crc32("".join(runs).encode()) % quality.SHAPES


def test_packs_are_read_back(spark):
    rng = np.random.default_rng(3)
    code = lambda n: np.where(rng.random(n) < 0.5, rng.integers(0, quality.LISTED, n), rng.integers(0, quality.HASHED, n) | quality.HASHED)
    b = np.sort(np.repeat(code(20), rng.integers(1, 9, 20)))
    parts = code(len(b)), b, code(len(b)), rng.integers(0, 1 << 21, len(b)), rng.integers(1, 300, len(b))
    assert all((x == y).all() for x, y in zip(quality.trigrams_in(quality.trigram_blob(*parts)), parts))


def test_labels_that_neither_training_nor_thresholds_have_seen(spark):
    """A third split: every fifth label is withheld from the operator and judged by it."""
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents"), table(spark, "/root/testdata/sf0.1", "labels")
    tested = F.pmod(F.xxhash64("doc_id", F.lit("test")), F.lit(5)) == 0
    label = {r.doc_id: r.quality for r in labels.filter(tested).collect()}
    out = quality.classify(docs, labels.filter(~tested)).collect()
    assert len(out) == docs.count()
    tally = defaultdict(Counter)
    for r in out:
        if r.doc_id in label:
            tally[label[r.doc_id]][r.kept] += 1
    print(dict(tally))
    assert tally[1][False] / sum(tally[1].values()) < 0.02
    assert tally[0][False] / sum(tally[0].values()) > 0.95


def test_odd_rows(spark):
    rows = [(1, "good words here", "en", "c"), (2, None, "en", "c"), (3, "", None, "c"), (4, "z " * 100_000, None, "c"), (4, "z " * 100_000, None, "c"), (4, "x" * 1_000_000 + " y", None, "c"), (None, "good words", "xx", "c"), (None, "good words", None, "c"), (5, "good words again", "en", "c"), (6, "good words", "en", "c"), (7, "good", "en", "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, perplexity string")
    labels = spark.createDataFrame([(1, 1), (5, 1), (5, None), (6, 1), (7, 1), (99, 1), (None, 1), (4, 0), (2, None)], "doc_id long, quality int")
    out = quality.classify(docs, labels).collect()
    same(out, brute(spark, [r[:3] for r in rows], labels))
    assert all(r.kept for r in out if r.doc_id in (2, 3))
    none = quality.classify(docs, labels.limit(0)).collect()
    assert len(none) == len(rows) and all(r.kept and r.perplexity is None for r in none)
    assert quality.classify(docs.limit(0), labels).count() == 0
    assert quality.trusted_quality(docs, labels).columns == docs.columns
