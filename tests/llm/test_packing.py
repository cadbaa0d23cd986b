import random
import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from nnvote.llm import packing
from nnvote.sources.tables import table

ENCODER = packing.Encoder(packing.tokenizer_path())


def whole(text):
    return ENCODER.tokenizer.encode(text, add_special_tokens=False).ids


def test_ids_equal_the_tokenizers_on_the_whole_table(spark):
    for r in table(spark, "/root/testdata/sf0.01", "documents").collect():
        assert np.frombuffer(ENCODER.ids(r.text), "<u4").tolist() == whole(r.text)


ODD = ["a", "B", "É", "é", "é", "́", "ß", "İ", "Σ", "ς", "'s", "'", "9", "²", "½", "!", "<|endoftext|>", "<|", "|>", " ", "\n", "\t", "\r", "\x0b", "\x1c", "\x85", "\xa0", "\xad", " ", "ſ", "ŉ", "日本", "😀", "\x00", "ª", "ĲNG"]


@given(st.lists(st.one_of(st.sampled_from(ODD), st.characters(max_codepoint=0x250), st.text(max_size=3)), max_size=30))
@settings(max_examples=600, deadline=None)
def test_ids_equal_the_tokenizers_on_odd_texts(parts):
    text = "".join(parts).encode("utf-8", "replace").decode()
    assert np.frombuffer(ENCODER.ids(text), "<u4").tolist() == whole(text)


def test_merge_engine_equals_the_tokenizer_on_joined_vocabulary():
    rng = random.Random(1)
    words = [t.removesuffix("</w>") for t in ENCODER.tokenizer.get_vocab() if t.removesuffix("</w>").isascii() and t.removesuffix("</w>").isalpha()]
    assert ENCODER.merge is not None
    for _ in range(20_000):
        text = "".join(rng.choice(words) for _ in range(rng.choice([1, 2, 2, 3, 4]))).lower()
        assert ENCODER.piece(text) == whole(text)


def test_best_fit_and_search_keep_every_piece():
    rng = random.Random(5)
    for n in (0, 1, 2, 7, 300, 1500):
        lengths = [rng.randint(1, 2048) if rng.random() < 0.7 else rng.randint(1, 90) for _ in range(n)]
        first = packing.best_fit(lengths, 2048)
        squares = sum(sum(lengths[i] for i in b) ** 2 for b in first)
        last = packing.local_search([list(b) for b in first], lengths, 2048)
        assert sorted(i for b in last for i in b) == list(range(n))
        assert all(0 < sum(lengths[i] for i in b) <= 2048 for b in last)
        assert len(last) <= len(first)
        assert sum(sum(lengths[i] for i in b) ** 2 for b in last) >= squares


def test_search_empties_a_bin_that_best_fit_leaves():
    lengths = [6, 6, 5, 5, 4, 4]  # ten each: three bins, from a poor start of four
    start = [[0, 3], [1, 2], [4], [5]]
    assert len(packing.local_search(start, lengths, 12)) == 3


def test_search_finds_partners_behind_many_fuller_bins():
    lengths = [44, 24, 24, 22, 21, 17, 8, 8, 6, 6] + [59] * 64
    first = packing.best_fit(lengths, 60)
    assert len(first) == 68
    assert len(packing.local_search(first, lengths, 60)) == 67


def helpful(bins, lengths, capacity):
    """Some exchange of one or two pieces for one or none that raises the squared fills, by enumeration."""
    for a in bins:
        for b in bins:
            fa, fb = (sum(lengths[i] for i in x) for x in (a, b))
            out = [*((i,) for i in a), *((i, j) for i in a for j in a if i < j)]
            for there in out if a is not b else []:
                for back in [(), *((j,) for j in b)]:
                    g = sum(lengths[i] for i in there) - sum(lengths[j] for j in back)
                    if 0 < g <= capacity - fb and (fa - g) ** 2 + (fb + g) ** 2 > fa**2 + fb**2:
                        return there, back
    return None


def test_search_ends_only_where_no_exchange_helps():
    rng = random.Random(9)
    for _ in range(60):
        capacity = rng.choice([20, 60, 200])
        lengths = [rng.randint(1, max(2, capacity * 2 // 3)) for _ in range(rng.randint(1, 40))]
        last = packing.local_search(packing.best_fit(lengths, capacity), lengths, capacity)
        assert sorted(i for b in last for i in b) == list(range(len(lengths)))
        assert helpful(last, lengths, capacity) is None


def check(rows, out, capacity=2048):
    texts = {}
    for i, t in rows:
        texts.setdefault(i, []).append(t or "")
    by_doc, by_sequence = {}, {}
    for r in out:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
    assert by_doc.keys() == texts.keys()
    for i, own in by_doc.items():
        ids = [whole(t) + [0] for t in texts[i]]
        want = sorted((k, lo, len(x[lo : lo + capacity]), zlib.crc32(np.array(x[lo : lo + capacity], "<u4").tobytes())) for x in ids for k, lo in enumerate(range(0, len(x), capacity)))
        assert sorted((r.piece, r.start, r.length, r.ids_crc32) for r in own) == want
    for own in by_sequence.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= capacity
    return len(by_sequence), sum(r.length for r in out)


def test_pack_whole_table(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    sequences, tokens = check([(r.doc_id, r.text) for r in docs.collect()], packing.pack(docs).collect())
    assert sequences <= -(-tokens // 2048) * 1.02 + 1


def test_pack_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "word " * 9000), (5, "one"), (5, "one"), (6, "<|endoftext|> x"), (None, "two")]
    docs = spark.createDataFrame([(i, t, 1, "x") for i, t in rows], "doc_id long, text string, length long, lot string")
    check(rows, packing.pack(docs).collect())
    check(rows, packing.pack(docs, capacity=16, lot_pieces=50).collect(), 16)
    assert packing.pack(docs.limit(0)).count() == 0
