"""Substring dedup with difference-cover anchors.

A window is `window` consecutive words of one document. Every word goes that is
covered by a window whose word sequence also starts earlier, in the order of
(doc_id, start); windows are judged on the input.

Hashing every window of a corpus would shuffle several times its size. Instead short
runs of words (anchors) are hashed only where their start, modulo a period, lies in a
difference cover: for any two positions some shift below the period brings both onto
the cover, so two equal windows always share an aligned anchor. Anchors that occur once
clear all windows around them. What is left is extended to whole windows, keyed by 96
bits, of which the earliest occurrence stays.

Plan: one pass for anchors, one over documents that hold a repeated anchor, one to
cut; the two later ones share a single shuffle of the texts by doc_id.

Defined results: a null text has no words. Documents shorter than a window lose
nothing. A null doc_id takes no part and loses nothing. Rows that repeat a doc_id with
its text are one document and get the same verdict each; different texts under one id
are documents of their own, in the order of (doc_id, 128-bit key of the text). Words and
texts of any length are taken whole. Further columns are ignored; an empty table gives no
rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nnvote.llm.windows import PACKED, Hashes, Packer, buckets_for, covered, documents, rolled, settled_starts, texts, with_starts

#: Perfect difference sets: period -> cover. Any difference modulo the period is one of two members.
COVERS = {3: (0, 1), 7: (0, 1, 3), 13: (0, 1, 3, 9), 21: (0, 1, 4, 14, 16)}
#: Fixed value: average bytes of a word and its space, from which bucket counts are planned.
WORD_BYTES = 5


def plan_cover(window: int) -> tuple[int, tuple[int, ...], int]:
    """Period, cover and anchor width: the largest period that leaves anchors of 8 words, or half the window."""
    least = min(8, max(1, window // 2))
    period = max([p for p in COVERS if window - p + 1 >= least], default=1)
    return period, COVERS.get(period, (0,)), window - period + 1


def _anchors(window: int, bits: int):
    period, cover, width = plan_cover(window)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, packer = Hashes(), Packer(bits, first_only=False)
        for batch in batches:
            for doc_id, text, _, slot in texts(batch):
                words = text.split()
                if doc_id is None or len(words) < window:
                    continue
                keys = rolled(known.of(words), width)
                at = np.concatenate([np.arange(c, len(keys), period) for c in cover])
                yield from packer.add(doc_id, keys[at], np.zeros(len(at), np.uint32), at, slot)
        yield from packer.flush()

    return run


def _windows(window: int, bits: int):
    period, _, _ = plan_cover(window)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, packer = Hashes(), Packer(bits, first_only=True)
        for batch in batches:
            for doc_id, text, anchors, slot in texts(batch):
                if not len(anchors):
                    continue
                words = text.split()
                hashes = known.of(words)
                n = len(words) - window + 1
                first = np.maximum(anchors - period + 1, 0)
                change = np.zeros(n + 1, np.int32)
                np.add.at(change, np.minimum(first, n), 1)
                np.add.at(change, np.minimum(anchors + 1, n), -1)
                starts = np.flatnonzero(np.cumsum(change[:n]) > 0)
                extra = (rolled(hashes, window, 1)[starts] >> np.uint64(32)).astype(np.uint32)
                yield from packer.add(doc_id, rolled(hashes, window)[starts], extra, starts, slot)
        yield from packer.flush()

    return run


def _cut(window: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, text, starts, _ in texts(batch):
                words = text.split()
                kept = words
                if len(starts):
                    gone = covered(starts, window, len(words))
                    kept = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                joined = b" ".join(kept)
                rows.append((doc_id, len(words), len(words) - len(kept), hashlib.sha256(joined).hexdigest(), joined.decode("utf-8", "replace") if with_text else None))
            columns = list(zip(*rows, strict=True)) or [()] * 5
            types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            names = ["doc_id", "n_words", "n_removed", "kept_sha256", "kept_text"]
            n = 5 if with_text else 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in list(zip(columns, types, strict=True))[:n]], names=names[:n])

    return run


def substring_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 20, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, with_text, kept_text (kept words joined by one space)."""
    if window < 2:
        raise ValueError("a window has two words at least")
    source, size = documents(docs, id_col, text_col)
    bits = buckets_for(size // WORD_BYTES // 3)
    anchors = settled_starts(source.mapInArrow(_anchors(window, bits), PACKED), first_only=False, bits=bits)
    windows = with_starts(source, anchors, size).mapInArrow(_windows(window, bits), PACKED)
    starts = settled_starts(windows, first_only=True, bits=bits)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    return with_starts(source, starts, size).mapInArrow(_cut(window, with_text), schema)


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
s AS (SELECT doc_id, words, unnest(range(greatest(len(words) - 19, 0))) AS start FROM d),
k AS (SELECT doc_id, start, md5(array_to_string(list_slice(words, start + 1, start + 20), ' ')) AS key FROM s),
r AS (SELECT doc_id, start FROM k QUALIFY row_number() OVER (PARTITION BY key ORDER BY doc_id, start) > 1),
g AS (SELECT doc_id, list(DISTINCT start + o) AS gone FROM r, range(20) t(o) GROUP BY doc_id),
c AS (SELECT d.doc_id, d.words, list_sort(g.gone) AS gone FROM d LEFT JOIN g USING (doc_id)),
e AS (SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) - 1 AS place FROM c),
m AS (SELECT DISTINCT r.doc_id, r.start + t.o AS place FROM r, range(20) t(o))
SELECT c.doc_id, len(c.words) AS n_words, coalesce(len(c.gone), 0) AS n_removed,
       sha256(coalesce((SELECT string_agg(e.word, ' ' ORDER BY e.place) FROM e LEFT JOIN m ON m.doc_id = e.doc_id AND m.place = e.place WHERE e.doc_id = c.doc_id AND m.place IS NULL), '')) AS kept_sha256
FROM c
"""
