"""Best-fit packing of token sequences with a swap-based local search.

Documents become token ids with an end id appended; only what is longer than the
capacity is cut, into full pieces and a rest. Full pieces are sequences of their own.
The rest are dealt at random into lots of about lot_pieces; each lot is packed by best
fit on falling lengths, then improved: of all pairs of underfull bins one gives one or two
pieces for one or none of the other's until nothing raises the sum of squared fills, which
drives small bins towards empty. Lots lose at most part of one bin each.

Tokens: texts are split at spaces, line feeds and tabs, which the tokenizer's own rules
never cross, and the ids of each piece between them are looked up in a bounded memory
of earlier encodings, so each distinct piece is encoded about once per worker.

Defined results: a null or blank text gives the end id alone. Rows that repeat an id
are packed each. A null id stays null. Further columns are ignored; an empty table
gives no rows.
"""

from __future__ import annotations

import struct
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnvote.sources.storage import materialize

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
PACKED = PIECES + ", sequence_id long, offset long"
#: Encodings that a Python worker keeps, and the longest run of letters among them: some 200 MB at most.
CACHE, CACHED_LETTERS = 700_000, 64


def _byte_letters() -> list[str]:
    """The letter that stands for each byte in a byte-level vocabulary: printable Latin-1 for itself, others from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return [chr(b) if b in plain else chr(256 + rest.index(b)) for b in range(256)]


def merge_engine(model: dict):
    """The vocabulary's merge table in the byte-pair engine of tiktoken, whose ranks then are the ids.

    The end-of-word mark becomes the byte FF, which UTF-8 never holds: single letters
    join it first, as their ids say. None if the vocabulary isn't of that kind.
    """
    import tiktoken

    vocabulary, mark = model["vocab"], model["end_of_word_suffix"]
    merged = [vocabulary["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
    if model["type"] != "BPE" or not mark or merged != sorted(set(merged)):
        return None
    byte_of = {c: bytes([b]) for b, c in enumerate(_byte_letters())}
    ranks = {}
    for token, rank in vocabulary.items():
        stem = token.removesuffix(mark)
        if all(c in byte_of for c in stem):
            ranks[b"".join(byte_of[c] for c in stem) + b"\xff" * (stem != token)] = rank
    if len(ranks) != len(vocabulary) or any(bytes([b]) not in ranks for b in range(256)):
        return None
    return tiktoken._tiktoken.CoreBPE(ranks, {}, r"\S+")


class Encoder(dict):
    """Ids of a run of text without spaces, as little-endian unsigned 32-bit bytes.

    Printable runs below U+0180 are lower-cased and split here by the vocabulary's own
    pattern, and the merge table alone is applied to each pre-token; the rest, and what
    might hold a special token, goes through the whole tokenizer. The ids are the same.
    """

    def __init__(self, path: str):
        import json

        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        state = json.loads(self.tokenizer.to_str())
        steps = [x["type"] for x in (state["normalizer"] or {}).get("normalizers", [])]
        split = ((state["pre_tokenizer"] or {}).get("pretokenizers") or [{}])[0]
        plain = steps == ["NFC", "Replace", "Lowercase"] and split.get("type") == "Split" and split["behavior"] == "Removed" and split["invert"]
        engine = merge_engine(state["model"]) if plain else None
        self.merge = engine and engine.encode_single_piece
        self.findall = regex.compile(split["pattern"]["Regex"]).findall if engine else None

    def piece(self, pretoken: str) -> list[int]:
        return self.merge(pretoken.encode() + b"\xff")

    def __missing__(self, run: str) -> bytes:
        if len(self) >= CACHE:
            self.clear()
        if self.merge is None or not run or not (run.isascii() or (max(run) < "\u0180" and "\u0130" not in run)):
            ids = self.whole(run)
        elif run.isalpha():  # letters alone are one pre-token
            ids = self.merge(run.lower().encode() + b"\xff")
        elif run[-1] in ",.;:!?" and run[:-1].isalpha():
            ids = self.piece(run[:-1].lower()) + self.piece(run[-1])
        elif run.isprintable() and "<|" not in run:
            ids = [i for p in self.findall(run.lower()) for i in self.piece(p)]
        else:
            ids = self.whole(run)
        value = struct.pack(f"<{len(ids)}I", *ids)
        if len(run) <= CACHED_LETTERS:
            self[run] = value
        return value

    def whole(self, run: str) -> list[int]:
        return self.tokenizer.encode(run, add_special_tokens=False).ids

    def ids(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, text.replace("\n", " ").replace("\t", " ").split(" ")))


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from nnvote import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def _pieces(path: str | None, capacity: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(path or tokenizer_path())
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                rows = []
                for doc_id, text in zip(part.column("doc_id").to_pylist(), part.column("text").to_pylist(), strict=True):
                    data = encoder.ids(text or "") + end
                    for i, lo in enumerate(range(0, len(data), 4 * capacity)):
                        cut = data[lo : lo + 4 * capacity]
                        rows.append((doc_id, i, lo // 4, len(cut) // 4, zlib.crc32(cut)))
                columns = zip(*rows, strict=True)
                types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


def best_fit(lengths: list[int], capacity: int) -> list[list[int]]:
    """Bins of piece indexes: longest first, each into the fullest bin that still holds it."""
    bins: list[list[int]] = []
    by_room: dict[int, list[int]] = {}
    rooms: list[int] = []  # sorted rooms that some bin has
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        at = bisect_left(rooms, lengths[i])
        if at == len(rooms):
            b, room = len(bins), capacity
            bins.append([])
        else:
            room = rooms[at]
            b = by_room[room].pop()
            if not by_room[room]:
                del by_room[room], rooms[at]
        bins[b].append(i)
        left = room - lengths[i]
        if left not in by_room:
            insort(rooms, left)
            by_room[left] = []
        by_room[left].append(b)
    return bins


def local_search(bins: list[list[int]], lengths: list[int], capacity: int) -> list[list[int]]:
    """Raise the sum of squared fills by moves and swaps between underfull bins until none helps.

    Every underfull bin in turn, fullest first, takes one or two pieces of another for one
    or none of its own, choosing among all other bins what raises the squares most. Passes
    go on until one changes nothing. A bin that loses its last piece disappears.
    """
    fill = [sum(lengths[i] for i in b) for b in bins]
    index = _Units(capacity)
    for b, members in enumerate(bins):
        if 0 < fill[b] < capacity:
            index.add(b, fill[b], [lengths[i] for i in members])
    changed = True
    while changed:
        changed = False
        for b in sorted(index.sums, key=lambda b: (-fill[b], b)):
            if b not in index.sums:
                continue
            index.remove(b, fill[b])
            while found := _best_exchange(index, [lengths[i] for i in bins[b]], fill[b], capacity):
                a, total, back = found
                index.remove(a, fill[a])
                there = _unit(bins[a], lengths, total)
                _shift(bins, fill, lengths, a, b, there, [next(i for i in bins[b] if lengths[i] == back)] if back else [])
                if fill[a]:
                    index.add(a, fill[a], [lengths[i] for i in bins[a]])
                changed = True
            if fill[b] < capacity:
                index.add(b, fill[b], [lengths[i] for i in bins[b]])
    return [b for b in bins if b]


class _Units:
    """The underfull bins by the lengths they can give: of one of their pieces or of two together."""

    def __init__(self, capacity: int):
        self.givers: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]  # by length: sorted (fill, bin)
        self.least = np.full(capacity + 1, capacity * 4, np.int64)  # by length: the least fill of a giver
        self.sums: dict[int, list[int]] = {}

    def add(self, b: int, fill: int, own: list[int]) -> None:
        kinds, times = np.unique(own, return_counts=True)
        x, y = np.triu_indices(len(kinds), 1)
        self.sums[b] = np.unique(np.concatenate([kinds, kinds[x] + kinds[y], 2 * kinds[times > 1]])).tolist()
        for n in self.sums[b]:
            insort(self.givers[n], (fill, b))
            self.least[n] = self.givers[n][0][0]

    def remove(self, b: int, fill: int) -> None:
        for n in self.sums.pop(b):
            del self.givers[n][bisect_left(self.givers[n], (fill, b))]
            self.least[n] = self.givers[n][0][0] if self.givers[n] else 4 * (len(self.least) - 1)


def _best_exchange(index: _Units, own: list[int], fill: int, capacity: int) -> tuple[int, int, int] | None:
    """Giver, length given and length given back (or 0) that raise the squares most; None if nothing does.
    A gain g from a bin of fill f adds 2 g (fill - f + g) to them."""
    room, best, found = capacity - fill, 0, None
    gains = np.arange(1, room + 1)
    for back in sorted({0, *own}) if room else ():
        raised = gains * (fill - index.least[back + 1 : back + room + 1] + gains)
        at = int(raised.argmax())
        if raised[at] > best:
            best, found = int(raised[at]), (index.givers[back + 1 + at][0][1], back + 1 + at, back)
    return found


def _unit(members: list[int], lengths: list[int], total: int) -> list[int]:
    """One piece of this length, or two that have it together."""
    seen: dict[int, int] = {}
    for i in members:
        if lengths[i] == total:
            return [i]
    for i in members:
        if total - lengths[i] in seen:
            return [seen[total - lengths[i]], i]
        seen[lengths[i]] = i
    raise ValueError(f"no unit of {total}")


def _shift(bins, fill, lengths, a, b, there, back) -> None:
    for i in there:
        bins[a].remove(i)
        bins[b].append(i)
    for j in back:
        bins[b].remove(j)
        bins[a].append(j)
    moved = sum(lengths[i] for i in there) - sum(lengths[j] for j in back)
    fill[a] -= moved
    fill[b] += moved


def _pack(capacity: int):
    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")])
        lengths = group.column("length").to_pylist()
        lot = group.column("lot")[0].as_py()
        sequence, offset = [0] * len(lengths), [0] * len(lengths)
        for s, members in enumerate(local_search(best_fit(lengths, capacity), lengths, capacity)):
            at = 0
            for i in members:
                sequence[i], offset[i] = (lot << 32) + s, at
                at += lengths[i]
        kept = group.select(["doc_id", "piece", "start", "length", "ids_crc32"])
        return kept.append_column("sequence_id", pa.array(sequence, pa.int64())).append_column("offset", pa.array(offset, pa.int64()))

    return run


def token_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = 2048, end_id: int = 0, tokenizer: str | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of each document's pieces. tokenizer: path of a tokenizer file; None: the word vocabulary installed with the workers."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return source.mapInArrow(_pieces(tokenizer, capacity, end_id), PIECES)


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = 2048, end_id: int = 0, tokenizer: str | None = None, lot_pieces: int = 10_000) -> DataFrame:
    """Pieces with sequence_id and offset. Only piece rows are shuffled; texts and ids stay where they are."""
    pieces = materialize(token_pieces(docs, id_col, text_col, capacity, end_id, tokenizer), "pieces")
    lots = max(1, round(pieces.count() / lot_pieces))
    order = F.xxhash64("doc_id", "piece", "start", "ids_crc32")
    lot = F.pmod(order, F.lit(lots)).cast("long")
    return pieces.withColumn("lot", lot).groupBy("lot").applyInArrow(_pack(capacity), PACKED)
