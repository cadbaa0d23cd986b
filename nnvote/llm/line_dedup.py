"""Line dedup with overlapping windows of three lines.

A window is three consecutive lines of a document (the separator is \\n; a line counts
with its trailing \\r and blanks cut). Windows are keyed by 96 bits of their three
lines and met globally; every window that also starts earlier, in the order of
(doc_id, line), marks its lines, marks of overlapping windows merge, and marked lines
go. Windows without any letter or digit (three blank lines) mark nothing.

Defined results: a null text is empty, which is one empty line. Documents of fewer
than three lines lose nothing. A null doc_id takes no part and loses nothing. Rows
that repeat a doc_id with its text get the same verdict each; different texts under one
id are documents of their own, in the order of (doc_id, 128-bit key of the text). Lines of
any length are taken whole. Further columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nnvote.llm.windows import PACKED, Hashes, Packer, buckets_for, covered, documents, rolled, settled_starts, texts, with_starts

#: Fixed value: average bytes of a line, from which bucket counts are planned.
LINE_BYTES = 40


def _lines(text: bytes) -> list[bytes]:
    return [line.rstrip() for line in text.split(b"\n")]


def _windows(window: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, packer = Hashes(), Packer(bits, first_only=True)
        for batch in batches:
            for doc_id, text, _, slot in texts(batch):
                lines = _lines(text)
                if doc_id is None or len(lines) < window:
                    continue
                hashes = known.of(lines)
                filled = np.array([bool(line) for line in lines])
                starts = np.flatnonzero(np.convolve(filled, np.ones(window, int), "valid") > 0)
                extra = (rolled(hashes, window, 1)[starts] >> np.uint64(32)).astype(np.uint32)
                yield from packer.add(doc_id, rolled(hashes, window)[starts], extra, starts, slot)
        yield from packer.flush()

    return run


def _cut(window: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, text, starts, _ in texts(batch):
                lines = text.split(b"\n")
                kept = lines
                if len(starts):
                    gone = covered(starts, window, len(lines)).tolist()
                    kept = [x for x, g in zip(lines, gone, strict=True) if not g]
                joined = b"\n".join(kept)
                rows.append((doc_id, len(lines), len(lines) - len(kept), hashlib.sha256(joined).hexdigest(), joined.decode("utf-8", "replace") if with_text else None))
            columns = list(zip(*rows, strict=True)) or [()] * 5
            types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            names = ["doc_id", "n_lines", "n_removed", "kept_sha256", "kept_text"]
            n = 5 if with_text else 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in list(zip(columns, types, strict=True))[:n]], names=names[:n])

    return run


def line_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 3, with_text: bool = False) -> DataFrame:
    """doc_id, n_lines, n_removed, kept_sha256 and, with_text, kept_text (kept lines joined by \\n)."""
    source, size = documents(docs, id_col, text_col)
    bits = buckets_for(size // LINE_BYTES)
    packs = source.mapInArrow(_windows(window, bits), PACKED)
    starts = settled_starts(packs, first_only=True, bits=bits)
    schema = "doc_id long, n_lines long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    return with_starts(source, starts, size).mapInArrow(_cut(window, with_text), schema)


ORACLE = r"""
WITH l AS (
  SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS raw FROM documents),
e AS (SELECT doc_id, unnest(raw) AS line, generate_subscripts(raw, 1) AS pos FROM l),
r AS (SELECT doc_id, pos, line, regexp_replace(line, '[\x20\x09-\x0D]+$', '') AS cut FROM e),
w AS (SELECT doc_id, pos, cut,
             lead(cut, 1) OVER d AS next1, lead(cut, 2) OVER d AS next2
      FROM r WINDOW d AS (PARTITION BY doc_id ORDER BY pos)),
k AS (SELECT doc_id, pos, row_number() OVER (PARTITION BY cut, next1, next2 ORDER BY doc_id, pos) AS nth
      FROM w WHERE next2 IS NOT NULL AND (cut <> '' OR next1 <> '' OR next2 <> '')),
m AS (SELECT DISTINCT doc_id, pos + o.i AS pos FROM k, (VALUES (0), (1), (2)) AS o(i) WHERE nth > 1)
SELECT r.doc_id, count(*) AS n_lines, count(m.pos) AS n_removed,
       sha256(coalesce(string_agg(r.line, chr(10) ORDER BY r.pos) FILTER (WHERE m.pos IS NULL), '')) AS kept_sha256
FROM r LEFT JOIN m ON m.doc_id = r.doc_id AND m.pos = r.pos
GROUP BY r.doc_id
"""
