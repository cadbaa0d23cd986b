import random

from hypothesis import given, settings
from hypothesis import strategies as st

from nnvote.llm import token_counts as T
from nnvote.sources.tables import table

COUNTER = T.Counter(T.vocabulary_path())
ALPHABET = [" ", "  ", "\n", "a", "Bc", "'s", "'", "9", "é", "!!", "<|endoftext|>", "\t ", "　", "word", "日本"]


def whole(text):
    return len(COUNTER.tokenizer.encode(text, add_special_tokens=False).ids)


def apply(text, start, stop, new):
    start = min(max(start, 0), len(text))
    stop = min(max(stop, start), len(text))
    return text[:start] + new + text[stop:]


@given(st.lists(st.sampled_from(ALPHABET), max_size=60), st.lists(st.tuples(st.integers(-3, 200), st.integers(-3, 260), st.lists(st.sampled_from(ALPHABET), max_size=5)), max_size=6))
@settings(max_examples=400, deadline=None)
def test_edits_equal_a_fresh_count(parts, edits):
    text = "".join(parts)
    tree = T.TokenTree(COUNTER, text)
    for start, stop, new in edits:
        text = apply(text, start, stop, "".join(new))
        tree.edit(start, stop, "".join(new))
        assert tree.text == text
        assert [int(n) for lengths, _ in tree.leaves for n in lengths] == [len(p) for p in COUNTER.pattern.findall(text)]
        assert tree.total == whole(text)


def test_long_documents_touch_little():
    rng = random.Random(3)
    text = " ".join(rng.choice(["alpha", "beta,", "gamma.", "x"]) for _ in range(60_000))
    tree = T.TokenTree(COUNTER, text)
    for _ in range(50):
        at = rng.randrange(len(text))
        text = apply(text, at, at + 5, "new text")
        tree.edit(at, at + 5, "new text")
    assert tree.total == whole(text)
    assert tree.encoded < 50 * 12
    assert T.TokenTree(COUNTER, text, tree.to_bytes()).total == tree.total


def test_whole_table(spark):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    got = {r.doc_id: r for r in T.edited_counts(T.revision(docs)).collect()}
    for r in T.revision(docs).collect():
        text = r.text
        assert got[r.doc_id].n_tokens == whole(text)
        for e in r.edits:
            text = apply(text, e.start, e.stop, e.replacement)
        assert got[r.doc_id].n_tokens_after == whole(text)


def test_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, "c"), (2, "", "c"), (3, "a" * 300_000, "c"), (4, "x y", "c"), (4, "x y", "c"), (None, "z", "c")], "doc_id long, text string, n_tokens string")
    log = spark.createDataFrame([(1, 0, 5, 9, "new"), (3, 1, 10, 20, None), (3, 0, None, None, "q"), (4, 0, -5, 1, "long word "), (77, 0, 0, 0, "x")], "doc_id long, seq int, start long, stop long, replacement string")
    out = sorted((r.doc_id or 0, r.n_tokens, r.n_edits, r.n_tokens_after) for r in T.edited_counts(T.with_edits(docs, log)).collect())
    assert out == sorted([(1, 0, 1, 1), (2, 0, 0, 0), (3, whole("a" * 300_000), 1, whole("a" * 299_990)), (4, 2, 1, whole("long word  y")), (4, 2, 1, whole("long word  y")), (0, 1, 0, 1)])
    assert T.edited_counts(T.revision(docs.limit(0))).count() == 0


def test_kept_trees_spare_the_next_revision_whole_texts(spark):
    """Two revisions after another start from written trees: the same counts as anew, only touched regions encoded."""
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    kept = T.tree_table(docs)
    assert kept.columns == ["doc_id", "text", "tree", "n_tokens"]
    first = T.edited_counts(T.revision(kept), tree_col="tree", with_state=True)
    anew = {r.doc_id: r for r in T.edited_counts(T.revision(docs)).collect()}
    rows = first.collect()
    for r in rows:
        own = anew[r.doc_id]
        assert (r.n_tokens, r.n_tokens_after, r.pretokens_after, r.pretokens_encoded) == (own.n_tokens, own.n_tokens_after, own.pretokens_after, own.pretokens_encoded)
    again = T.edited_counts(T.revision(first.select("doc_id", "text", "tree")), tree_col="tree").collect()
    texts = {r.doc_id: r.text for r in rows}
    for r in again:
        assert r.n_tokens == whole(texts[r.doc_id])
        assert r.pretokens_encoded <= 100
    assert sum(r.pretokens_encoded for r in again) < 0.3 * sum(r.pretokens_after for r in again)


def test_a_kept_tree_is_not_tokenised(monkeypatch):
    text = "alpha beta " * 5000
    state = T.TokenTree(COUNTER, text).to_bytes()
    monkeypatch.setattr(T.Counter, "counts", lambda self, pieces: (_ for _ in ()).throw(AssertionError("tokenised")))
    assert T.TokenTree(COUNTER, text, state).total == whole(text)
