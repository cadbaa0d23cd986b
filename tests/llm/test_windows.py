import random

import pytest

from nnvote.llm import line_dedup, substring_dedup, windows
from nnvote.sources.tables import table
from tests.llm import brute

SF = "/root/testdata/sf0.01"
SCHEMA = "doc_id long, text string, starts string"


@pytest.mark.parametrize("window", range(2, 41))
def test_any_two_equal_windows_share_an_aligned_anchor(window):
    period, cover, width = substring_dedup.plan_cover(window)
    for i in range(period):
        for j in range(period):
            assert any((i + s) % period in cover and (j + s) % period in cover for s in range(period))
    assert period - 1 + width <= window and width >= 1


def test_substrings_of_the_whole_table(spark):
    docs = table(spark, SF, "documents")
    want = brute.substrings({r.doc_id: r.text for r in docs.collect()})
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.substring_dedup(docs).collect()}
    assert got == want


def test_substrings_with_odd_rows(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(6)]
    rows = {i: " ".join(rng.choice(words) for _ in range(rng.randint(0, 60))) for i in range(30)}
    rows |= {100: None, 101: "", 102: " \t\n", 103: "a " * 200, 104: "b\x0bb " * 30, 105: "x y " * 25, 106: rows[3], -5: rows[7]}
    data = [(i, t, "clash") for i, t in rows.items()]
    for window in (2, 5, 20):
        out = substring_dedup.substring_dedup(spark.createDataFrame(data, SCHEMA).repartition(5), window=window, with_text=True).collect()
        assert {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in out} == brute.substrings(rows, window)
    twice = substring_dedup.substring_dedup(spark.createDataFrame(data + data + [(None, rows[3], "")], SCHEMA)).collect()
    want = brute.substrings(rows)
    assert len(twice) == 2 * len(data) + 1
    assert all((r.n_words, r.n_removed, r.kept_sha256) == want[r.doc_id] for r in twice if r.doc_id is not None)
    assert [r.n_removed for r in twice if r.doc_id is None] == [0]
    assert substring_dedup.substring_dedup(spark.createDataFrame([], SCHEMA)).count() == 0


def test_lines_of_the_whole_table(spark):
    docs = table(spark, SF, "documents")
    want = brute.lines({r.doc_id: r.text for r in docs.collect()})
    got = {r.doc_id: (r.n_lines, r.n_removed, r.kept_sha256) for r in line_dedup.line_dedup(docs).collect()}
    assert got == want


def test_lines_with_odd_rows(spark):
    rows = {1: "a\nb\nc\nd", 2: "x\na \nb\r\nc\ny", 3: None, 4: "", 5: "\n\n\n\n\n\n", 6: "a\nb", 7: "q\nq\nq\nq\nq", 8: "é\n" * 500, 9: "a\nb\nc\nd"}
    out = line_dedup.line_dedup(spark.createDataFrame([(i, t, "clash") for i, t in rows.items()], SCHEMA), with_text=True).collect()
    assert {r.doc_id: (r.n_lines, r.n_removed, r.kept_sha256) for r in out} == brute.lines(rows)
    assert {r.doc_id: r.kept_text for r in out}[2] == "x\ny"
    assert line_dedup.line_dedup(spark.createDataFrame([], SCHEMA)).count() == 0


def _clashing(rng, sep):
    """Texts of equal, shorter and longer length under one id, one of them repeated, and a very long piece."""
    own = lambda n: sep.join(rng.choice("abcdef") for _ in range(n))
    base = own(60)
    return [(1, base), (1, own(60)), (1, own(10)), (1, base + sep + own(90)), (1, base), (2, base), (2, "x" * 1_000_000 + sep + own(40)), (3, None), (3, base[20:]), (None, base), (None, own(30)), (9, "x" * 1_000_000 + sep + own(40))]


@pytest.mark.parametrize("bits", [None, 15])
def test_different_texts_under_one_id(spark, monkeypatch, bits):
    """Each is a document of its own, in the order of (id, key of the text); packed in one level and in two."""
    import hashlib

    if bits:
        monkeypatch.setattr(substring_dedup, "buckets_for", lambda n: bits)
        monkeypatch.setattr(line_dedup, "buckets_for", lambda n: bits)
        monkeypatch.setattr(windows, "COARSE", 3)
    for sep, run, plain in ((" ", lambda d: substring_dedup.substring_dedup(d, window=5), lambda d: brute.substrings(d, 5)), ("\n", line_dedup.line_dedup, brute.lines)):
        rows = _clashing(random.Random(7), sep)
        key = lambda r: (r[0], hashlib.md5((r[1] or "").encode()).digest())
        named = {key(r): r[1] for r in rows if r[0] is not None}
        want = plain(named)
        got = run(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
        count = "n_words" if sep == " " else "n_lines"
        found = sorted((r.doc_id, r[count], r.n_removed, r.kept_sha256) for r in got if r.doc_id is not None)
        assert found == sorted((r[0], *want[key(r)]) for r in rows if r[0] is not None)
        assert [r.n_removed for r in got if r.doc_id is None] == [0, 0]


def test_memory_of_tokens_is_bounded_in_bytes():
    known = windows.Hashes()
    known.of([b"a" * 300, b"b" * 200, b"c"])
    assert sorted(map(len, known)) == [1, 200]
