"""Quality classifier: perplexity under an interpolated modified Kneser-Ney model of trusted text.

Tokens are words between white space [\\x20\\x09-\\x0D]; a document is START w1 .. wn END, of which w1 has the
probability of a lone word and the others that of a trigram. Trusted documents (label 1) are split by a hash of their id: three quarters are training text, a quarter sets the thresholds.

The log probability of a document is a sum over its trigrams (a, b, c) of values that are looked up independently and
count nothing where training text lacks the n-gram:

    u(b)        log p(b) - log of what an unseen word of b's shape gets + log back-off of b
    d2(b, c)    log p(c | b) - log back-off of b - log p(c)
    x3(a, b)    log back-off of a b
    d3(a, b, c) log p(c | a b) - log back-off of a b - log p(c | b)

All four belong to the middle word, so words, counts and documents meet in shards of the middle word, a shuffle each:

1. Shards of the training text's trigrams count them, and the bigrams' continuations, and are written.
2. Joins between the counts of single words give p(c) and discounts; every shard gets p(c) of the rarer words it holds, and
   works out p(c | b) and back-offs from its own trigrams. No n-gram and no word is left out.
3. Shards of the documents' trigrams, with the written shards of their middle words beside them, sum up the values for
   each document; a last grouping adds the shards' sums. Documents come in up to ROUNDS rounds by a hash of their id and
   text, and the shuffle files of a round go when it ends: disk holds the trigrams of training text, but only a round's
   share of all documents' trigrams at a time.

Below single words lies the distribution of shapes (runs of lower case, upper case, digits and each other sign; 65,536
hashed shapes, fitted on the distinct training words), which p(c) interpolates with. An unseen word has the probability of
its shape, so perplexity is that of words or shapes: made-up but ordinary words are cheap, odd spelling and foreign signs
aren't. A repetition of
the word just before it is the token AGAIN, unless the word makes up a thousandth of training text. Words travel
as codes: the 65,000 most frequent by rank, all others by 40 bits of their hash. A word that makes up much of the corpus
has its trigrams dealt to several shards by their first word, and equal trigrams of a document travel once.

A document is rejected if its perplexity, its log likelihood drawn towards the trusted mean with the weight of
prior_tokens tokens, exceeds its language's threshold: the given quantile of the held-out trusted documents of the
language, drawn (in logarithms) towards that of all languages with the weight of prior_documents documents.

Defined results: a null or blank text has no tokens and the trusted mean's perplexity, so it is kept. A text as likely
as its threshold is kept. Texts of any length are read whole. A null language is a language of its own. Labels without a
document, or null labels, count for nothing; of repeated labels the largest counts. Without any trusted document there is
no model: perplexity and threshold are null and all is kept; without held-out ones training documents set the
thresholds. Repeated rows get one row each, and a label holds for all rows of its id. Further columns are ignored; an
empty table gives no rows.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import reduce
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnvote.llm.rows import text_key
from nnvote.plans.broadcasts import bounded
from nnvote.sources.storage import SHUFFLES_FREED, discard, materialize, scratch, settings

START, END, AGAIN, FIRST = 0, 1, 2, 3
#: Codes below this are ranks; an unlisted word has this bit and 40 bits of its hash.
LISTED, HASHED = (1 << 16) - 1, 1 << 40
SHAPES = 1 << 16
#: Words that make up 1 / COMMON of training text may repeat themselves; there are COMMON of them at most.
COMMON = 1000
#: Trigrams a task gathers before it sends a pack, and those a shard is planned to hold.
PACK, SHARD = 500_000, 2_000_000
#: Rounds in which documents meet the tables; corpora of fewer shards take one for each shard.
ROUNDS = 8
#: Documents of a pack at most, and trigrams of a shard that are looked up at once.
ROWS, SLICE = 1 << 20, 250_000
#: Distinct words a worker remembers, and the longest of them.
CACHE, CACHED_BYTES = 150_000, 64
#: Whole texts travel to Python by fewer rows than usual.
SMALL_BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": "500"}
#: Fixed value: average bytes of a word and its space.
WORD_BYTES = 6
PACKED = "bucket long, kind int, pack long, data binary"
SHARDS = "bucket long, b long, c long, n long, data binary"
#: Rows of SHARDS by b: its trigrams; how many trigrams and bigrams have n, c = 1 to 4 times; its words. From 0 on, bigrams of frequent words.
GRAMS, TRIGRAMS, BIGRAMS, WORDS = -4, -3, -2, -1
SUMS = "pack long, header boolean, data binary"
SCORES = "doc_id long, lang string, n_tokens long, nll double, train int"


class Kinds(dict):
    """Code point -> the sign of its kind."""

    def __missing__(self, point: int) -> str:
        c = chr(point)
        self[point] = k = "a" if c.islower() else "A" if c.isupper() else "0" if c.isdigit() else c
        return k


KINDS, RUNS = Kinds(), re.compile(r"(.)\1+", re.DOTALL)


def shape(word: str, longest: int = 8) -> str:
    return RUNS.sub(r"\1", word.translate(KINDS))[:longest]


PLAIN = bytes(ord(shape(chr(i))) if i < 128 else i for i in range(256))
#: Shapes by a word's signs, runs not yet drawn together; few words have signs of their own.
_shapes: dict[bytes | str, int] = {}


def shape_of(word: bytes) -> int:
    signs = word.translate(PLAIN) if word.isascii() else word.decode("utf-8", "replace").translate(KINDS)
    found = _shapes.get(signs)
    if found is None:
        text = signs.decode("ascii") if isinstance(signs, bytes) else signs
        found = zlib.crc32(shape(text).encode()) % SHAPES
        if len(signs) <= CACHED_BYTES:
            if len(_shapes) >= 50_000:
                _shapes.clear()
            _shapes[signs] = found
    return found


class Plan(NamedTuple):
    """How trigrams are dealt: bits of a shard's number, listed words, into how many parts frequent ones go; and the words
    that may repeat themselves."""

    bits: int
    listed: list[bytes]
    parts: dict[int, int]
    common: frozenset[bytes] = frozenset()


#: Of END and AGAIN.
NO_SHAPE = shape_of(b"")


class Codes(dict):
    """word -> its code in the lower 44 bits and its shape above them."""

    def __init__(self, plan: Plan):
        super().__init__()
        self.listed = {w: i + FIRST for i, w in enumerate(plan.listed)}
        self.common = np.array(sorted(self.listed[w] for w in plan.common), np.int64)
        self.lasting: dict[bytes, int] = {}

    def __missing__(self, word: bytes) -> int:
        code = self.listed.get(word)
        if code is None:
            code = HASHED | (xxhash.xxh3_64_intdigest(word) >> 24)
        value = code | (shape_of(word) << 44)
        if code < LISTED:
            self.lasting[word] = value
        if len(word) <= CACHED_BYTES:
            if len(self) >= CACHE:
                self.clear()
                self.update(self.lasting)
            self[word] = value
        return value

    def of(self, text: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Codes and shapes of a text's words."""
        words = text.split()
        v = np.fromiter(map(self.__getitem__, words), np.int64, len(words))
        code, kind = v & ((1 << 44) - 1), v >> 44
        again = np.flatnonzero(v[1:] == v[:-1]) + 1
        again = again[~np.isin(code[again], self.common)]
        code[again], kind[again] = AGAIN, NO_SHAPE
        return code, kind


def mixed(x: np.ndarray) -> np.ndarray:
    """Well-spread 64-bit hashes of integers."""
    h = x.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def pair_key(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """One 64-bit key of two."""
    return mixed(mixed(x) + y.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))


def triple_key(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
    return pair_key(pair_key(a, b), c)


def _places(plan: Plan, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hashes whose highest bits are a shard's number: of the middle word, or its part."""
    h = mixed(b)
    for code, parts in plan.parts.items():
        own = b == code
        if own.any():
            h[own] = mixed(h[own] + mixed(a[own]) % np.uint64(parts))
    return h


def shards_of(plan: Plan, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (_places(plan, a, b) >> np.uint64(64 - plan.bits)).astype(np.int64)


def shards_of_word(plan: Plan, code: int) -> list[int]:
    """All shards that hold trigrams with this middle word."""
    h = mixed(np.array([code]))
    parts = plan.parts.get(int(code))
    if parts:
        h = mixed(h + np.arange(parts, dtype=np.uint64))
    return sorted({int(x) for x in h >> np.uint64(64 - plan.bits)})


def _codes_out(x: np.ndarray) -> list[bytes]:
    rank = np.where(x < LISTED, x, LISTED).astype("<u2")
    rest = x[x >= LISTED] & (HASHED - 1)
    return [rank.tobytes(), (rest & 0xFFFFFFFF).astype("<u4").tobytes(), (rest >> 32).astype(np.uint8).tobytes()]


def _codes_in(parts: list[bytes]) -> np.ndarray:
    out = np.frombuffer(parts[0], "<u2").astype(np.int64)
    out[out == LISTED] = np.frombuffer(parts[1], "<u4").astype(np.int64) | (np.frombuffer(parts[2], np.uint8).astype(np.int64) << 32) | HASHED
    return out


def _narrow(x: np.ndarray) -> bytes:
    top = int(x.max()) if len(x) else 0
    size = 1 if top < 1 << 8 else 2 if top < 1 << 16 else 4 if top < 1 << 32 else 8
    return bytes([size]) + x.astype(f"<u{size}").tobytes()


def _widen(data: bytes) -> np.ndarray:
    return np.frombuffer(data, f"<u{data[0]}", offset=1).astype(np.int64)


def _blob(parts: list[bytes]) -> bytes:
    return np.array([len(p) for p in parts], "<u4").tobytes() + b"".join(parts)


def _unblob(data: bytes, n: int) -> list[bytes]:
    sizes = np.frombuffer(data, "<u4", n).astype(np.int64)
    return [data[e - s : e] for e, s in zip(4 * n + np.cumsum(sizes), sizes, strict=True)]


def _mostly_ones(n: np.ndarray) -> list[bytes]:
    """Counts by the gaps between those above 1, and these."""
    at = np.flatnonzero(n != 1)
    return [_narrow(np.diff(at, prepend=0)), _narrow(n[at])]


def _counts(parts: list[bytes], size: int) -> np.ndarray:
    n = np.ones(size, np.int64)
    n[np.cumsum(_widen(parts[0]))] = _widen(parts[1])
    return n


def _run_starts(*columns: np.ndarray) -> np.ndarray:
    """Where a row differs from the one before it."""
    if not len(columns[0]):
        return np.zeros(0, np.int64)
    new = np.zeros(len(columns[0]), bool)
    new[0] = True
    for x in columns:
        new[1:] |= x[1:] != x[:-1]
    return np.flatnonzero(new)


def gram_blob(a, b, c, n) -> bytes:
    """Trigrams sorted by b and a: values and run lengths of b and of a, then c and count of each."""
    new_b, new = _run_starts(b), _run_starts(b, a)
    runs = np.diff(np.searchsorted(new, np.append(new_b, len(b))))
    return _blob([*_codes_out(b[new_b]), _narrow(runs), *_codes_out(a[new]), _narrow(np.diff(np.append(new, len(b)))), *_codes_out(c), *_mostly_ones(n)])


def grams_in(p: list[bytes]) -> tuple[np.ndarray, ...]:
    sizes, c = _widen(p[7]), _codes_in(p[8:11])
    a, b = _codes_in(p[4:7]), np.repeat(_codes_in(p[0:3]), _widen(p[3]))
    return np.repeat(a, sizes), np.repeat(b, sizes), c, _counts(p[11:13], len(c))


def trigram_blob(a, b, c, doc, n) -> bytes:
    """Trigrams as in gram_blob, and the document of each."""
    return _blob([gram_blob(a, b, c, n), _narrow(doc)])


def trigrams_in(data: bytes) -> tuple[np.ndarray, ...]:
    grams, doc = _unblob(data, 2)
    a, b, c, n = grams_in(_unblob(grams, 13))
    return a, b, c, _widen(doc), n


def _row(bucket: int, kind: int, pack: int, data: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([bucket], pa.int64()), pa.array([kind], pa.int32()), pa.array([pack], pa.int64()), pa.array([data], pa.binary())], names=["bucket", "kind", "pack", "data"])


def _sequence(codes: np.ndarray) -> np.ndarray:
    return np.concatenate([[START], codes, [END]]).astype(np.int64)


def _dealt(plan: Plan, grams: list[np.ndarray], docs: list[np.ndarray], pack: int) -> Iterator[pa.RecordBatch]:
    """Packed trigrams (rows a, b, c) of a pack by shard, equal ones of a document once. The lists are emptied."""
    if not grams:
        return
    (a, b, c), doc = np.concatenate(grams, axis=1), np.concatenate(docs)
    grams.clear()
    docs.clear()
    # one sort by shard and middle word, first word, the rest: words of equal hashes only make shorter runs
    low = np.uint64(min(40, 64 - plan.bits))
    half = low >> np.uint64(1)
    key = _places(plan, a, b) >> low << low
    key |= mixed(a) >> (np.uint64(64) - low) >> half << half
    key |= mixed(c + (doc << 41)) >> (np.uint64(64) - half)
    order = np.argsort(key)
    shard = (key[order] >> np.uint64(64 - plan.bits)).astype(np.int64)
    del key
    a, b, c, doc = a[order], b[order], c[order], doc[order]
    new = _run_starts(a, b, c, doc)
    n = np.diff(np.append(new, len(a)))
    a, b, c, doc, shard = a[new], b[new], c[new], doc[new], shard[new]
    for bucket, s in _by_shard(shard):
        yield _row(bucket, 0, pack, trigram_blob(a[s], b[s], c[s], doc[s], n[s]))


def _training(plan: Plan):
    """Training text to packs of distinct trigrams with their counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, held, grams = Codes(plan), 0, []

        def flush():
            yield from _dealt(plan, grams, [np.zeros(g.shape[1], np.int64) for g in grams], 0)

        for batch in batches:
            for text in _texts(batch):
                t = _sequence(codes.of(text)[0])
                if len(t) == 2:
                    continue
                grams.append(np.stack([t[:-2], t[1:-1], t[2:]]))
                held += len(t) - 2
                if held >= PACK:
                    yield from flush()
                    held, grams = 0, []
        yield from flush()

    return run


def _texts(batch: pa.RecordBatch, step: int = 256) -> Iterator[bytes]:
    for at in range(0, batch.num_rows, step):
        yield from (t or b"" for t in batch.slice(at, step).column("text").cast(pa.binary()).to_pylist())


def _summed(a, b, c, n) -> tuple[np.ndarray, ...]:
    """Distinct trigrams, sorted by (b, a, c), with summed counts."""
    order = np.lexsort((c, a, b))
    a, b, c, n = a[order], b[order], c[order], n[order]
    if not len(a):
        return a, b, c, n
    new = _run_starts(a, b, c)
    return a[new], b[new], c[new], np.add.reduceat(n, new)


def _joined(blobs: list[bytes]) -> tuple[np.ndarray, ...]:
    read = [trigrams_in(x) for x in blobs]
    return tuple(np.concatenate(x) for x in zip(*read, strict=True))


def _count_shard(hot: tuple[int, ...]):
    """A shard's rows: its trigrams; how many n-grams occur 1 to 4 times; its words, with how many different words each
    comes after; and the bigrams of frequent words, which several shards count and a join sums, as these words' share of
    the rest is left to that."""

    def run(group: pa.Table) -> pa.Table:
        a, b, c, _, n = _joined(group.column("data").to_pylist())
        a, b, c, n = _summed(a, b, c, n)
        order = np.lexsort((c, b))
        b2, c2 = b[order], c[order]
        new = _run_starts(b2, c2)
        n2 = np.diff(np.append(new, len(b2)))
        b2, c2 = b2[new], c2[new]
        own = ~np.isin(b2, hot)
        words, follow = np.unique(np.concatenate([c2[own], c2[~own], b2[_run_starts(b2)]]), return_inverse=True)
        follow = np.bincount(follow[: int(own.sum())], minlength=len(words))
        many = [int((n == i).sum()) for i in (1, 2, 3, 4)] + [int((n2[own] == i).sum()) for i in (1, 2, 3, 4)]
        rows = [
            ([GRAMS], [0], [0]),
            ([TRIGRAMS] * 4 + [BIGRAMS] * 4, [1, 2, 3, 4] * 2, many),
            (np.full(len(words), WORDS), words, follow),
            (b2[~own], c2[~own], n2[~own]),
        ]
        columns = [pa.array(np.concatenate(x).astype(np.int64)) for x in zip(*rows, strict=True)]
        size = len(columns[0])
        data = pa.chunked_array([pa.array([gram_blob(a, b, c, n)], pa.binary()), pa.nulls(size - 1, pa.binary())])
        return pa.table([pa.array(np.full(size, group.column("bucket")[0].as_py())), *columns, data], names=["bucket", "b", "c", "n", "data"])

    return run


def discounts(n1: int, n2: int, n3: int, n4: int) -> list[float]:
    """Three discounts from the numbers of n-grams seen once to four times."""
    n1, n2, n3, n4 = (max(1, x) for x in (n1, n2, n3, n4))
    y = n1 / (n1 + 2 * n2)
    return [min(max(k - (k + 1) * y * b / a, 0.05), float(k)) for k, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]


def _of_counts(counts: DataFrame, n: str) -> list[float]:
    return discounts(*counts.agg(*[F.count_if(F.col(n) == i) for i in (1, 2, 3, 4)]).first())


def _taken(n: Column, d: list[float]) -> Column:
    return F.when(n == 1, d[0]).when(n == 2, d[1]).otherwise(d[2])


class Tables(NamedTuple):
    """packs: all shards' tables (kind 1: a frequent word's bigrams with the logs of p(c | b) and d2; 2: unlisted words
    with log p and its distance from that of an unseen word; 4: trigrams); log p and distance of listed words; u of
    frequent words; discounts; log p of END; and the log probability of an unseen word by shape."""

    packs: DataFrame
    listed: np.ndarray
    beyond: np.ndarray
    hot: dict[int, float]
    d2: list[float]
    d3: list[float]
    end: float
    unseen: np.ndarray


def heavy_words(texts: DataFrame, tokens: int, share: int = 256) -> dict[bytes, int]:
    """Occurrences of the words that make up 1 / share of some stretch of a million words, over all documents: at most
    `share` a stretch leave it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally, held = Counter(), 0

        def flush():
            found = [(w, n) for w, n in tally.items() if n * share >= held]
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in found], pa.binary()), pa.array([n for _, n in found], pa.int64())], names=["w", "n"])

        for batch in batches:
            for text in _texts(batch):
                words = text.split()
                tally.update(words)
                held += len(words)
                if held >= 1_000_000:
                    yield from flush()
                    tally, held = Counter(), 0
        yield from flush()

    found = texts.select("text").mapInArrow(run, "w binary, n long").groupBy("w").agg(F.sum("n").alias("n")).filter(F.col("n") * share * 2 >= tokens)
    return {bytes(r.w): r.n for r in found.collect()}  # at most 2 * share words


def _word_table(texts: DataFrame) -> DataFrame:
    """(w, n): the distinct training words."""
    words = texts.select(F.explode(F.regexp_extract_all("text", F.lit(r"([^\x20\x09-\x0D]+)"))).alias("w"))
    return materialize(words.groupBy("w").agg(F.count("*").alias("n")), "kn-words")


def _coded(words: DataFrame, plan: Plan) -> DataFrame:
    """(c, shape) of the distinct training words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes = Codes(plan)
        for batch in batches:
            v = np.fromiter((codes[w] for w in batch.column("w").cast(pa.binary()).to_pylist()), np.int64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([pa.array(v & ((1 << 44) - 1)), pa.array((v >> 44).astype(np.int32))], names=["c", "shape"])

    return words.select("w").mapInArrow(run, "c long, shape int").groupBy("c").agg(F.min("shape").alias("shape"))


def train(texts: DataFrame, plan: Plan, words: DataFrame) -> Tables:
    """The tables of training text by shard."""
    spark = texts.sparkSession
    counted = materialize(texts.mapInArrow(_training(plan), PACKED).groupBy("bucket").applyInArrow(_count_shard(tuple(plan.parts)), SHARDS), "kn-shards")
    many = {(r.b, r.c): r.n for r in counted.filter(F.col("b").isin(TRIGRAMS, BIGRAMS)).groupBy("b", "c").agg(F.sum("n").alias("n")).collect()}
    d3 = discounts(*(many.get((TRIGRAMS, i), 0) for i in (1, 2, 3, 4)))
    more, after = [0] * 4, counted.filter((F.col("b") == WORDS) & (F.col("n") > 0)).select("c", "n")
    if plan.parts:  # frequent words were counted in several shards, each with first words of its own
        summed = materialize(counted.filter("b >= 0").groupBy("b", "c").agg(F.sum("n").alias("n")), "kn-hot")
        more = summed.agg(*[F.count_if(F.col("n") == i) for i in (1, 2, 3, 4)]).first()
        after = after.unionByName(summed.select("c", F.lit(1).cast("long").alias("n")))
    d2 = discounts(*(many.get((BIGRAMS, i), 0) + more[i - 1] for i in (1, 2, 3, 4)))
    singles = materialize(after.groupBy("c").agg(F.sum("n").alias("n")), "kn-singles")
    d1 = _of_counts(singles, "n")
    total, held = singles.agg(F.sum("n"), F.sum(_taken(F.col("n"), d1))).first()
    coded = materialize(_coded(words, plan), "kn-coded")
    shapes = {r.shape: r.n for r in coded.groupBy("shape").agg(F.count("*").alias("n")).collect()}  # at most SHAPES rows
    types = np.ones(SHAPES)
    for s, n in shapes.items():
        types[s] += n
    unseen = np.log(held / total * types / types.sum())
    n_words = singles.count()
    by_shape = F.broadcast(spark.createDataFrame(pa.table({"shape": pa.array(np.arange(SHAPES, dtype=np.int32)), "q": pa.array(unseen)}), "shape int, q double"))
    p1 = singles.join(bounded(coded, n_words, 24)[0], "c", "left").join(by_shape, "shape", "left").withColumn("q", F.coalesce("q", F.lit(float(unseen[NO_SHAPE]))))
    p1 = materialize(p1.select("c", "q", F.log((F.col("n") - _taken(F.col("n"), d1)) / total + F.exp("q")).alias("p")), "kn-p1")
    discard(singles, coded)
    listed, beyond = np.zeros(LISTED), np.zeros(LISTED)
    few = p1.filter(F.col("c") < LISTED).toArrow()  # at most LISTED rows
    at, p = few.column("c").to_numpy(), few.column("p").to_numpy()
    listed[at], beyond[at] = p, p - few.column("q").to_numpy()
    rare = counted.filter((F.col("b") == WORDS) & (F.col("c") >= LISTED)).select("bucket", "c")
    rare = rare.join(bounded(p1.select("c", F.col("p").cast("float").alias("p"), (F.col("p") - F.col("q")).cast("float").alias("d")), n_words, 20)[0], "c")
    packs = counted.filter(F.col("b") == GRAMS).select("bucket", F.lit(4).alias("kind"), F.lit(0).cast("long").alias("pack"), "data")
    packs = packs.unionByName(materialize(rare.mapInArrow(_words_packed, PACKED), "kn-rare"))
    hot = {}
    if plan.parts:
        n = F.col("n")
        sums = summed.groupBy("b").agg(F.sum("n").alias("t"), F.sum(_taken(n, d2)).alias("taken"))
        hot = {r.b: float(beyond[r.b] + np.log(r.taken / r.t)) for r in sums.collect()}  # a row for each frequent word
        back = F.log(F.col("taken") / F.col("t"))
        pairs = summed.join(F.broadcast(sums), "b").select("b", "c", ((n - _taken(n, d2)) / F.col("t")).alias("own"), back.alias("back"))
        pairs = pairs.join(bounded(p1.select("c", F.col("p").alias("q")), n_words, 24)[0], "c")
        lp = F.log(F.col("own") + F.exp(F.col("back") + F.col("q")))
        pairs = pairs.select("b", "c", lp.cast("float").alias("p"), (lp - F.col("back") - F.col("q")).cast("float").alias("d"))
        packs = packs.unionByName(materialize(pairs.mapInArrow(_pairs_packed(plan), PACKED), "kn-pairs"))
        discard(summed)
    end = p1.filter(F.col("c") == END).first().p
    discard(p1, words)
    return Tables(packs, listed, beyond, hot, d2, d3, float(end), unseen)


def _gathered(batches: Iterator[pa.RecordBatch], flush) -> Iterator[pa.RecordBatch]:
    """flush over tables of some PACK rows."""
    parts, held = [], 0
    for batch in batches:
        parts.append(batch)
        held += batch.num_rows
        if held >= PACK:
            yield from flush(pa.Table.from_batches(parts))
            parts, held = [], 0
    if held:
        yield from flush(pa.Table.from_batches(parts))


def _by_shard(shard: np.ndarray) -> Iterator[tuple[int, slice]]:
    cuts = np.append(_run_starts(shard), len(shard))
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        yield int(shard[lo]), slice(lo, hi)


def _words_packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Values of unlisted words (bucket, c, p, d) to packs by shard."""

    def flush(t: pa.Table) -> Iterator[pa.RecordBatch]:
        shard, c, p, d = (t.column(x).to_numpy() for x in ("bucket", "c", "p", "d"))
        order = np.lexsort((c, shard))
        shard, c, p, d = shard[order], c[order], p[order], d[order]
        for bucket, s in _by_shard(shard):
            yield _row(bucket, 2, 0, _blob([*_codes_out(c[s]), p[s].astype("<f4").tobytes(), d[s].astype("<f4").tobytes()]))

    return _gathered(batches, flush)


def _pairs_packed(plan: Plan):
    """Bigrams of frequent words (b, c, p, d) to packs for all shards of these words."""
    shards = {code: np.array(shards_of_word(plan, code)) for code in plan.parts}

    def flush(t: pa.Table) -> Iterator[pa.RecordBatch]:
        b, c, p, d = (t.column(x).to_numpy() for x in ("b", "c", "p", "d"))
        spread = [(np.flatnonzero(b == code), own) for code, own in shards.items()]
        at = np.concatenate([np.tile(rows, len(own)) for rows, own in spread])
        shard = np.concatenate([np.repeat(own, len(rows)) for rows, own in spread])
        order = np.lexsort((b[at], shard))
        at, shard = at[order], shard[order]
        for bucket, s in _by_shard(shard):
            x = at[s]
            yield _row(bucket, 1, 0, _blob([*_codes_out(b[x]), *_codes_out(c[x]), p[x].astype("<f4").tobytes(), d[x].astype("<f4").tobytes()]))

    return lambda batches: _gathered(batches, flush)


def _all_documents(plan: Plan, unseen: np.ndarray, end: float, extra: tuple[str, ...]):
    """Documents to packs of their trigrams by shard, and a header for each pack: what its documents are, and what they
    would have if all their words were unseen."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        codes, number = Codes(plan), TaskContext.get().partitionId() << 24
        held, grams, docs, rows = 0, [], [], []

        def flush():
            yield from _dealt(plan, grams, docs, number)
            sink = pa.BufferOutputStream()
            table = pa.Table.from_pylist(rows, schema=_header_schema(extra))
            with pa.ipc.new_stream(sink, table.schema) as w:
                w.write_table(table)
            yield _row(-1 - number, 3, number, sink.getvalue().to_pybytes())

        for batch in batches:
            own = batch.drop_columns(["text"]).to_pylist()
            for row, text in zip(own, _texts(batch), strict=True):
                word, kinds = codes.of(text)
                t, first = _sequence(word), len(rows)
                base = float(unseen[kinds].sum() + end) if len(word) else 0.0
                rows.append({**row, "n_tokens": len(word), "base": base})
                if len(word):
                    grams.append(np.stack([t[:-2], t[1:-1], t[2:]]))
                    docs.append(np.full(len(t) - 2, first, np.int64))
                    held += len(t) - 2
                if held >= PACK or len(rows) >= ROWS:
                    yield from flush()
                    number += 1
                    held, grams, docs, rows = 0, [], [], []
        if rows:
            yield from flush()

    return run


def _header_schema(extra: tuple[str, ...]) -> pa.Schema:
    return pa.schema([("doc_id", pa.int64()), ("lang", pa.string()), ("train", pa.int32()), *[(x, pa.binary()) for x in extra], ("n_tokens", pa.int64()), ("base", pa.float64())])


def _joint(i: np.ndarray, code: np.ndarray, many: int) -> np.ndarray:
    """Keys of pairs of a number below many and a code of 41 bits: exact and ascending up to 4 million numbers, else hashes."""
    return (i << 41) | code if many <= 1 << 22 else pair_key(i, code).view(np.int64)


def _at(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of wanted are among keys, which ascend, and where."""
    if not len(keys):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    hit = np.flatnonzero(keys[at] == wanted)
    return hit, at[hit]


def _find(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Values of wanted keys, 0 for those that aren't there; keys ascend."""
    out = np.zeros(len(wanted))
    hit, at = _at(keys, wanted)
    out[hit] = values[at]
    return out


def _table(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    order = np.argsort(keys, kind="stable")
    return keys[order], *(v[order] for v in values)


def _discounted(n: np.ndarray, d: list[float]) -> np.ndarray:
    return np.array([0.0, *d])[np.minimum(n, 3)]


class Shard:
    """The tables of a shard's middle words, as sorted keys with values."""

    def __init__(self, rows: list[dict], t: dict):
        none, nothing = np.zeros(0, np.int64), np.zeros(0)
        grams = [grams_in(_unblob(r["data"], 13)) for r in rows if r["kind"] == 4]
        a, b, c, n = grams[0] if grams else [none] * 4
        rare = [_unblob(r["data"], 5) for r in rows if r["kind"] == 2]
        pairs = [_unblob(r["data"], 8) for r in rows if r["kind"] == 1]
        floats = lambda packs, i: np.concatenate([np.frombuffer(p[i], "<f4") for p in packs] or [nothing]).astype(np.float64)
        codes = lambda packs, i: np.concatenate([_codes_in(p[i : i + 3]) for p in packs] or [none])
        self.rare = _table(codes(rare, 0), floats(rare, 3), floats(rare, 4))
        self.listed, self.beyond = t["listed"], t["beyond"]
        hot_b, hot_c = codes(pairs, 0), codes(pairs, 3)
        self.b = np.union1d(b, hot_b)
        bi, many = np.searchsorted(self.b, b), len(self.b)
        # bigrams: how many different words come before them
        key = _joint(bi, c, many)
        order = np.argsort(key, kind="stable")
        new = _run_starts(key[order])
        n2, own = np.diff(np.append(new, len(b))), order[new]
        b2, taken = bi[own], _discounted(n2, t["d2"])
        sums = np.bincount(b2, n2, many), np.bincount(b2, taken, many)
        with np.errstate(divide="ignore", invalid="ignore"):  # frequent words without trigrams here
            back = np.log(sums[1] / sums[0])
        lower = self.single(c[own])
        lp = np.log((n2 - taken) / sums[0][b2] + np.exp(back[b2] + lower))
        plain = ~np.isin(self.b[b2], list(t["hot"]))  # the others were counted over all their shards
        keys, p2, d2 = key[own], lp, lp - back[b2] - lower
        self.k2, p2, self.d2 = _table(*(np.concatenate([x[plain], y]) for x, y in ((keys, _joint(np.searchsorted(self.b, hot_b), hot_c, many)), (p2, floats(pairs, 6)), (d2, floats(pairs, 7)))))
        self.u = self.single(self.b, beyond=True) + back
        for code, u in t["hot"].items():
            self.u[self.b == code] = u
        # trigrams
        new = _run_starts(bi, a)
        sizes = np.diff(np.append(new, len(b)))
        taken = np.minimum(_discounted(n, t["d3"]), n)
        total = np.add.reduceat(n, new).astype(float) if len(new) else nothing
        back = np.log(np.add.reduceat(taken, new) / total) if len(new) else nothing
        lower, backs = _find(self.k2, p2, key), np.repeat(back, sizes)
        d3 = np.log((n - taken) / np.repeat(total, sizes) + np.exp(backs + lower)) - backs - lower
        self.k3, self.d3 = _table(_joint(np.repeat(np.arange(len(new)), sizes), c, len(new)), d3)
        self.kx, self.x, self.back = _table(_joint(bi[new], a[new], many), np.arange(len(new)), back)

    def single(self, code: np.ndarray, beyond: bool = False) -> np.ndarray:
        """log p of words, or its distance from that of an unseen one."""
        out = _find(self.rare[0], self.rare[1 + beyond], code)
        few = code < LISTED
        out[few] = (self.beyond if beyond else self.listed)[code[few]]
        return out

    def values(self, a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
        out = np.zeros(len(b))
        seen, bi = _at(self.b, b)
        out[seen] = self.u[bi]
        a, c, many = a[seen], c[seen], len(self.b)
        hit, at = _at(self.k2, _joint(bi, c, many))
        out[seen[hit]] += self.d2[at]
        hit, at = _at(self.kx, _joint(bi, a, many))
        seen, c = seen[hit], c[hit]
        out[seen] += self.back[at]
        hit, at = _at(self.k3, _joint(self.x[at], c, len(self.x)))
        out[seen[hit]] += self.d3[at]
        return out


def _score_shard(t: dict):
    """t: listed, beyond, hot, d2 and d3 of Tables."""

    def run(group: pa.Table) -> pa.Table:
        rows = group.to_pylist()
        if rows[0]["kind"] == 3:
            return pa.table({"pack": pa.array([r["pack"] for r in rows], pa.int64()), "header": pa.array([True] * len(rows)), "data": pa.array([r["data"] for r in rows], pa.binary())})
        packs, out = [r for r in rows if r["kind"] == 0], []
        shard = Shard(rows, t) if packs else None
        for some in _slices(packs):
            read = [trigrams_in(r["data"]) for r in some]
            a, b, c, doc, n = (np.concatenate(x) for x in zip(*read, strict=True))
            of = np.repeat(np.arange(len(some)), [len(x[0]) for x in read])
            where, at = np.unique((of << 32) | doc, return_inverse=True)
            sums = np.bincount(at, weights=shard.values(a, b, c) * n).astype("<f4")
            cuts = np.searchsorted(where >> 32, np.arange(len(some) + 1))
            out += [(r["pack"], _blob([_narrow(where[lo:hi] & 0xFFFFFFFF), sums[lo:hi].tobytes()])) for r, lo, hi in zip(some, cuts[:-1], cuts[1:], strict=True)]
        return pa.table({"pack": pa.array([x for x, _ in out], pa.int64()), "header": pa.array([False] * len(out), pa.bool_()), "data": pa.array([x for _, x in out], pa.binary())})

    return run


def _slices(packs: list[dict]) -> Iterator[list[dict]]:
    """Packs of a shard in runs of some SLICE trigrams, of at least five bytes each."""
    some, held = [], 0
    for r in packs:
        some.append(r)
        held += len(r["data"]) // 5
        if held >= SLICE:
            yield some
            some, held = [], 0
    if some:
        yield some


def _added(extra: tuple[str, ...]):
    def run(group: pa.Table) -> pa.Table:
        rows = group.to_pylist()
        t = pa.ipc.open_stream(next(r["data"] for r in rows if r["header"])).read_all()
        log_p = t.column("base").to_numpy().copy()
        for r in sorted((r["data"] for r in rows if not r["header"])):
            where, sums = _unblob(r, 2)
            log_p[_widen(where)] += np.frombuffer(sums, "<f4")
        return t.drop_columns(["base"]).append_column("nll", pa.array(-log_p)).select(["doc_id", "lang", *extra, "n_tokens", "nll", "train"])

    return run


def score(docs: DataFrame, tables: Tables, plan: Plan, extra: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, lang, extra columns, n_tokens, nll and train of every row of docs (doc_id, text, lang, train, extra)."""
    schema = SCORES.replace("n_tokens", "".join(f"{x} binary, " for x in extra) + "n_tokens")
    packs = docs.mapInArrow(_all_documents(plan, tables.unseen, tables.end, extra), PACKED)
    values = {x: getattr(tables, x) for x in ("listed", "beyond", "hot", "d2", "d3")}
    sums = packs.unionByName(tables.packs).groupBy("bucket").applyInArrow(_score_shard(values), SUMS)
    return sums.groupBy("pack").applyInArrow(_added(extra), schema)


def deal(docs: DataFrame, words: DataFrame, shard: int = SHARD) -> Plan:
    """The plan for a corpus: shards by its size, ranks for the most frequent training words, parts for heavy words."""
    tokens = max(1, (docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // WORD_BYTES)
    heavy = heavy_words(docs, tokens)
    by_count, room, least = sorted(((r.n, r["count"]) for r in words.groupBy("n").count().collect()), reverse=True), LISTED - FIRST - 1024, 1 << 62
    for n, many in by_count:  # how often the rarest word is seen that gets a rank
        if many > room:
            break
        room, least = room - many, n
    common = [r.w.encode() for r in words.filter(F.col("n") >= least).orderBy(F.desc("n"), "w").collect()]
    listed = list(dict.fromkeys([*heavy, *common]))[: LISTED - FIRST]
    rank = {w: i + FIRST for i, w in enumerate(listed[: len(heavy)])}
    bits = max(1, int(np.ceil(np.log2(tokens / shard + 1))))
    parts = {rank[w]: int(4 * n // shard) for w, n in heavy.items() if w in rank and 4 * n >= 2 * shard}
    trained = words.agg(F.sum("n")).first()[0]
    common = [r.w.encode() for r in words.filter(F.col("n") * COMMON >= trained).select("w").collect()]
    return Plan(bits, listed, parts, frozenset(common) & frozenset(listed))


def classify(
    docs: DataFrame,
    labels: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    lang_col: str = "lang",
    label_col: str = "quality",
    held_out: int = 4,
    quantile: float = 0.995,
    prior_documents: float = 200.0,
    prior_tokens: float = 10.0,
    shard: int = SHARD,
    keyed: bool = False,
) -> DataFrame:
    """doc_id, lang, n_tokens, perplexity, threshold, kept for every document, and key (rows.text_key) if keyed.
    Of held_out trusted documents one sets thresholds, the others are training text."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    own = ["doc_id", "lang"]
    if keyed:
        source, own = source.withColumn("key", text_key()), [*own, "key"]
    trusted = labels.groupBy(F.col(id_col).cast("long").alias("doc_id")).agg(F.max(label_col).alias("q")).filter("q = 1 and doc_id is not null")
    held = F.pmod(F.xxhash64("doc_id"), F.lit(held_out)) == 0
    trusted = materialize(trusted.select("doc_id", F.when(held, 2).otherwise(1).alias("train")), "trusted")
    side, _ = bounded(trusted, trusted.count(), 32)
    # train: 0 other documents, 1 training text, 2 held out
    marked = source.join(side, "doc_id", "left").withColumn("train", F.coalesce("train", F.lit(0)))
    sample = marked.filter("train = 1").select("text")
    with scratch() as kept, settings(docs.sparkSession, SHUFFLES_FREED | SMALL_BATCHES):
        words = _word_table(sample)
        scores = None
        if not words.isEmpty():
            plan = deal(source, words, shard)
            tables = train(sample, plan, words)
            rounds = min(ROUNDS, 1 << plan.bits)
            for i in range(rounds):
                some = marked.filter(F.pmod(F.xxhash64("doc_id", "text"), F.lit(rounds)) == i)
                kept.append(materialize(score(some.select(*own, "text", "train"), tables, plan, tuple(own[2:])), "quality-scores"))
            scores = reduce(DataFrame.unionByName, kept)
    if scores is None:
        nothing = F.lit(None).cast("double")
        return source.select(*own, F.lit(None).cast("long").alias("n_tokens"), nothing.alias("perplexity"), nothing.alias("threshold"), F.lit(True).alias("kept"))
    chosen = scores.filter("train = 2")
    if chosen.isEmpty():
        chosen = scores.filter("train = 1")
    tokens, nll = chosen.agg(F.sum(_scored_tokens()), F.sum("nll")).first()
    mean = (nll or 0.0) / (tokens or 1)
    perplexity = F.exp((F.col("nll") + prior_tokens * mean) / (_scored_tokens() + prior_tokens))
    level = F.log(F.percentile_approx(perplexity, quantile, 200_000))
    everywhere = chosen.agg(level).first()[0]
    by_lang = chosen.groupBy("lang").agg(level.alias("l"), F.count("*").alias("n"))
    by_lang = by_lang.select(F.col("lang").alias("__lang"), F.exp((F.col("l") * F.col("n") + everywhere * prior_documents) / (F.col("n") + prior_documents)).alias("t"))
    by_lang, _ = bounded(by_lang, by_lang.count(), 64)
    out = scores.join(by_lang, F.col("lang").eqNullSafe(F.col("__lang")), "left")
    out = out.select(*own, "n_tokens", perplexity.alias("perplexity"), F.coalesce("t", F.exp(F.lit(everywhere))).alias("threshold"))
    return out.withColumn("kept", F.col("perplexity") <= F.col("threshold"))


def _scored_tokens() -> Column:
    """Words and the end of a document that has any."""
    return F.col("n_tokens") + (F.col("n_tokens") > 0).cast("long")


def trusted_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **how) -> DataFrame:
    """The rows of docs that are kept, with all their columns. The verdict is the row's own: its text and language decide, not its id."""
    lost = classify(docs, labels, id_col, text_col, lang_col, keyed=True, **how).filter(~F.col("kept")).select("doc_id", "lang", "key")
    lost = materialize(lost.distinct(), "lost").select(F.col("doc_id").alias("__id"), F.col("lang").alias("__lang"), F.col("key").alias("__key"))
    lost, _ = bounded(lost, lost.count(), 80)
    own = text_key(text_col).eqNullSafe(F.col("__key")) & docs[id_col].eqNullSafe(F.col("__id")) & docs[lang_col].eqNullSafe(F.col("__lang"))
    return docs.join(lost, own, "left_anti")
