"""Edit-aware token counting with a segment tree over the pre-tokens of each document.

A byte-level BPE counts pre-token by pre-token, and its splitting pattern never looks
back, so scanning may start at any pre-token boundary. A document keeps its pre-tokens'
lengths and token counts in leaves of up to `LEAF` pre-tokens below a binary tree of
sums. An edit descends to its leaf by characters, starts two pre-tokens before it
(the pattern looks one character ahead), and scans until a boundary behind the edit
falls on an old boundary. Only those pre-tokens are encoded again; their leaf changes
and so do the sums on the path to the root. A leaf that grows too long is split and
the levels above are summed up again.

Trees are kept: `tree_table` writes them beside their documents, and `edited_counts` takes them up from there, so a
later run encodes the touched regions alone, whatever the length of the texts, and hands on the changed trees. The query
does both: it writes the trees of all documents, then counts a revision from them.

Defined results: a null text is empty and has 0 tokens. Edits of a document apply in
their order, each to the text the one before it left; offsets count characters and are
clamped to the text; a null replacement deletes; a null edit does nothing. Strings of
special tokens are ordinary text. Rows that repeat are counted each. Further columns
are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnvote.sources.storage import materialize

LEAF = 512
#: Pre-tokens whose counts a worker keeps, and the longest among them: some 200 MB at most.
CACHE, CACHED_LETTERS = 1_000_000, 64
COUNTS = "doc_id long, n_tokens long, n_edits int, n_tokens_after long, pretokens_after long, pretokens_encoded long"


class Counter(dict):
    """Token count of a pre-token, remembered up to a bound."""

    def __init__(self, path: str):
        from nnvote import _tokenizer_assets
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)

    def __missing__(self, piece: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        value = len(self.tokenizer.encode(piece, add_special_tokens=False).ids)
        if len(piece) <= CACHED_LETTERS:
            self[piece] = value
        return value

    def counts(self, pieces: list[str]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, pieces), np.int32, len(pieces))


def _packed(x: np.ndarray) -> bytes:
    """Integers in the least of 1, 2 or 4 bytes each, after their number and size."""
    top = int(x.max()) if len(x) else 0
    size = 1 if top < 1 << 8 else 2 if top < 1 << 16 else 4
    return np.array([len(x), size], "<i4").tobytes() + x.astype(f"<u{size}").tobytes()


def _unpacked(data: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(data):
        n, size = np.frombuffer(data, "<i4", 2, at)
        out.append(np.frombuffer(data, f"<u{size}", n, at + 8).astype(np.int32))
        at += 8 + int(n) * int(size)
    return out


class TokenTree:
    """Pre-token lengths and counts in leaves, and levels of (characters, tokens) sums above them."""

    def __init__(self, counter: Counter, text: str, state: bytes | None = None):
        self.counter, self.text, self.encoded = counter, text, 0
        if state is None:
            pieces = counter.pattern.findall(text)
            lengths, counts = np.fromiter(map(len, pieces), np.int32, len(pieces)), counter.counts(pieces)
        else:
            lengths, counts = _unpacked(state)
        self.leaves = [(lengths[i : i + LEAF], counts[i : i + LEAF]) for i in range(0, max(1, len(lengths)), LEAF)]
        self._sum_up()

    def to_bytes(self) -> bytes:
        return b"".join(_packed(np.concatenate([leaf[i] for leaf in self.leaves])) for i in (0, 1))

    def _sum_up(self) -> None:
        size = 1 << max(0, (len(self.leaves) - 1).bit_length())
        base = np.zeros((size, 2), np.int64)
        for i, (lengths, counts) in enumerate(self.leaves):
            base[i] = lengths.sum(), counts.sum()
        self.levels = [base]
        while len(self.levels[-1]) > 1:
            self.levels.append(self.levels[-1].reshape(-1, 2, 2).sum(1))

    @property
    def total(self) -> int:
        return int(self.levels[-1][0, 1])

    @property
    def pretokens(self) -> int:
        return sum(len(lengths) for lengths, _ in self.leaves)

    def _leaf_at(self, char: int) -> tuple[int, int]:
        """Leaf that holds the character, and the characters before that leaf."""
        node, before = 0, 0
        for level in reversed(self.levels[:-1]):
            node *= 2
            left = int(level[node, 0])
            if char - before >= left and node + 1 < len(level) and level[node + 1, 0] > 0:
                before += left
                node += 1
        return min(node, len(self.leaves) - 1), before

    def _update(self, leaf: int) -> None:
        lengths, counts = self.leaves[leaf]
        self.levels[0][leaf] = lengths.sum(), counts.sum()
        node = leaf
        for below, level in zip(self.levels, self.levels[1:], strict=False):
            node //= 2
            level[node] = below[2 * node] + below[2 * node + 1]

    def edit(self, start: int, stop: int, replacement: str) -> None:
        """Replace text[start:stop]."""
        size = len(self.text)
        start = min(max(start, 0), size)
        stop = min(max(stop, start), size)
        first, origin = self._leaf_at(start)
        if first and start - origin < 2 * 64:  # the context may reach into the leaf before
            first -= 1
            origin -= int(self.levels[0][first, 0])
        lengths = self.leaves[first][0]
        ends = origin + np.cumsum(lengths)
        at = max(0, int(np.searchsorted(ends, start, side="left")) - 2) if len(ends) else 0
        if at == 0 and first:  # long pre-tokens: go one leaf further back
            first -= 1
            origin -= int(self.levels[0][first, 0])
            lengths = self.leaves[first][0]
            ends = origin + np.cumsum(lengths)
            at = max(0, len(ends) - 2)
        begin = int(ends[at - 1]) if at else origin
        shift = len(replacement) - (stop - start)
        self.text = self.text[:start] + replacement + self.text[stop:]
        last, last_origin = first, origin
        old_ends = ends
        pieces: list[str] = []
        where, settled = begin, None
        for found in self.counter.pattern.finditer(self.text, begin):
            pieces.append(found.group())
            where = found.end()
            old = where - shift
            if old < stop or where < start + len(replacement):
                continue
            while last + 1 < len(self.leaves) and (not len(old_ends) or old > int(old_ends[-1])):
                last_origin += int(self.levels[0][last, 0])
                last += 1
                old_ends = last_origin + np.cumsum(self.leaves[last][0])
            hit = int(np.searchsorted(old_ends, old))
            if hit < len(old_ends) and int(old_ends[hit]) == old:
                settled = hit + 1
                break
        if settled is None:
            last, settled = len(self.leaves) - 1, len(self.leaves[-1][0])
        self.encoded += len(pieces)
        new_lengths = np.fromiter(map(len, pieces), np.int32, len(pieces))
        joined = [
            np.concatenate([self.leaves[first][i][:at], new, self.leaves[last][i][settled:]]).astype(np.int32)
            for i, new in enumerate((new_lengths, self.counter.counts(pieces)))
        ]
        if first == last and len(joined[0]) <= 2 * LEAF:
            self.leaves[first] = (joined[0], joined[1])
            self._update(first)
        else:
            self.leaves[first : last + 1] = [(joined[0][i : i + LEAF], joined[1][i : i + LEAF]) for i in range(0, max(1, len(joined[0])), LEAF)]
            self._sum_up()


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from nnvote import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def _trees(path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(path or vocabulary_path())
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                built = [TokenTree(counter, text or "") for text in part.column("text").to_pylist()]
                columns = [*part.columns, pa.array([t.to_bytes() for t in built], pa.binary()), pa.array([t.total for t in built], pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "text", "tree", "n_tokens"])

    return run


def tree_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None) -> DataFrame:
    """doc_id, text, tree, n_tokens of every row, written in the shared folder: what later revisions start from."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return materialize(source.mapInArrow(_trees(tokenizer), "doc_id long, text string, tree binary, n_tokens long"), "token-trees", "zstd")


def _counted(path: str | None, kept: bool, with_state: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(path or vocabulary_path())
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                rows = []
                states = part.column("tree").to_pylist() if kept else [None] * part.num_rows
                for doc_id, text, edits, state in zip(*(part.column(c).to_pylist() for c in ("doc_id", "text", "edits")), states, strict=True):
                    tree = TokenTree(counter, text or "", state)
                    before, done = tree.total, 0
                    for e in edits or ():
                        if e is not None and e["start"] is not None:
                            tree.edit(e["start"], e["start"] if e["stop"] is None else e["stop"], e["replacement"] or "")
                            done += 1
                    rows.append((doc_id, before, done, tree.total, tree.pretokens, tree.encoded, *((tree.text, tree.to_bytes()) if with_state else ())))
                names = ["doc_id", "n_tokens", "n_edits", "n_tokens_after", "pretokens_after", "pretokens_encoded", *(("text", "tree") if with_state else ())]
                types = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types)], names=names)

    return run


def edited_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits_col: str = "edits", tree_col: str | None = None, tokenizer: str | None = None, with_state: bool = False) -> DataFrame:
    """Token counts before and after each document's edits, an array of (start, stop, replacement). No shuffle.

    tree_col names the kept trees; rows without one are tokenised whole. with_state adds the text and tree after the edits."""
    edits = F.transform(edits_col, lambda e: F.struct(e["start"].cast("long").alias("start"), e["stop"].cast("long").alias("stop"), e["replacement"].alias("replacement")))
    columns = [F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), edits.alias("edits")]
    if tree_col:
        columns.append(F.col(tree_col).alias("tree"))
    return docs.select(*columns).mapInArrow(_counted(tokenizer, tree_col is not None, with_state), COUNTS + ", text string, tree binary" * with_state)


def with_edits(docs: DataFrame, edits: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """docs with the column edits gathered from rows (id, seq, start, stop, replacement). The edit log alone is grouped."""
    own = edits.groupBy(F.col(id_col).alias("__id")).agg(F.array_sort(F.collect_list(F.struct("seq", "start", "stop", "replacement"))).alias("edits"))
    return docs.join(own, docs[id_col] == F.col("__id"), "left").drop("__id")


def revision(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with the column edits of a redaction: a note put in at one third, a cut of 40 characters at the half,
    a new opening word and a closing line."""
    size = F.length(F.coalesce(F.col(text_col), F.lit("")))
    edit = lambda start, stop, new: F.struct(start.cast("long").alias("start"), stop.cast("long").alias("stop"), F.lit(new).alias("replacement"))
    third, half = F.floor(size / 3), F.floor(size / 2)
    return docs.withColumn("edits", F.array(edit(third, third, " [note: revised] "), edit(half, half + 40, ""), edit(F.lit(0), F.lit(3), "Draft"), edit(size * 2 + 100, size * 2 + 100, "\n-- end --")))
