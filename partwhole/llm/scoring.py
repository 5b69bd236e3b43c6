"""Masked pseudo-likelihood of documents.

A token's class is itself if it is a frequent word of the corpus or, for the rest, one
of a fixed number of shapes. A small network sees the classes of a window on both
sides of a place, never the place itself, and predicts its class. For a word of a
shape, its log-probability within the shape is added, from smoothed counts of all
words of the corpus; a document's score is the sum of the conditional
log-probabilities of all its tokens.

Training covers every document. Each task makes one pass of gradient steps over its
own documents, and the parameters are averaged over tasks, weighted by tokens,
through a shuffle; rounds start from the average before. What is gathered is
word counts and parameter sums, both growing with the corpus; the driver sees the
fixed-size vocabulary and model. Words meet their counts in a join: a task lists the
documents of each word, so a word crosses the shuffle once for each task, not for each place.
"""

from __future__ import annotations

import math
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, written

WORDS, SHAPES, SIDE, WIDTH = 95, 32, 2, 16
PARTS = ["chunk", "word", "at", "doc_id", "n_tokens", "value"]
EDGE = WORDS + SHAPES  # stands outside a document
ONES = np.ones(EDGE, np.float32)
BLOCK = 416  # places at once: outputs stay in a core's cache, products are small enough for the library's kernels that copy nothing
ROWS = np.arange(BLOCK)
HELD, HELD_BYTES = 2_000_000, 2**27  # words, and their bytes, that a task holds before it counts or lists them
BATCH = 4096  # places of a gradient step
GROUP, CHARACTERS = 65536, 2**24  # words or documents, and characters, that are taken together
ADDED = 0.5  # to the count of every word of a shape, and of one not seen


def tokens(text: str | None) -> list[str]:
    return (text or "").lower().split()


class Tails(dict):
    """The hash of a word's last two characters."""

    def __missing__(self, tail: str) -> int:
        if len(self) > 100_000:
            self.clear()
        out = self[tail] = zlib.crc32(tail.encode("utf-8", "surrogatepass")) % 8
        return out


TAILS = Tails()


def shape(word: str) -> int:
    """One of SHAPES: length, and a hash of the last two characters."""
    n = len(word)
    return WORDS + ((n // 4 if n < 12 else 3) * 8 + TAILS[word[-2:]]) % SHAPES


def shape_sql(word: str = "word") -> str:
    """:func:`shape` in SQL."""
    return f"{WORDS} + CAST((least(length({word}) DIV 4, 3) * 8 + crc32(encode(right({word}, 2), 'UTF-8')) % 8) % {SHAPES} AS int)"


class Ids(dict):
    """Token ids by word; ``vocabulary`` lists the frequent words."""

    def __init__(self, vocabulary: list[str]):
        super().__init__((w, i) for i, w in enumerate(vocabulary))
        self.fixed = dict(self)

    def __missing__(self, word: str) -> int:
        if len(self) > 300_000:
            self.clear()
            self.update(self.fixed)
        out = self[word] = shape(word)
        return out


def classes(words: pa.Array, vocabulary: pa.Array) -> np.ndarray:
    """What :class:`Ids` gives, for many words at once."""
    known = pa.compute.index_in(words, vocabulary).fill_null(-1).to_numpy()
    tails = pa.compute.utf8_slice_codeunits(words, -2).dictionary_encode()
    hashes = np.array([TAILS[t] for t in tails.dictionary.to_pylist()], np.int32)
    lengths = np.minimum(pa.compute.utf8_length(words).to_numpy() // 4, 3)
    return np.where(known < 0, WORDS + (lengths * 8 + hashes[tails.indices.to_numpy()]) % SHAPES, known)


def groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Array, pa.Array, np.ndarray]]:
    """Ids of documents, all their words and how many each has, for about GROUP words or documents, or CHARACTERS, at a time."""
    docs: list[int | None] = []
    words: list[str] = []
    lengths: list[int] = []
    size = 0
    for b in batches:
        for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            found = tokens(text)
            docs.append(doc_id)
            words += found
            lengths.append(len(found))
            size += len(text or "")
            if max(len(words), len(docs)) >= GROUP or size >= CHARACTERS:
                yield pa.array(docs, pa.int64()), pa.array(words, pa.string()), np.array(lengths)
                docs, words, lengths, size = [], [], [], 0
    if docs:
        yield pa.array(docs, pa.int64()), pa.array(words, pa.string()), np.array(lengths)


def stretches(ids: np.ndarray, lengths: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The ids of up to BATCH places of documents at once and those on both sides of each, one row a place; no place sees another document."""
    places = np.repeat(np.arange(1, len(lengths) + 1) * SIDE, lengths)
    places += np.arange(len(places))
    padded = np.full(len(places) + (len(lengths) + 1) * SIDE, EDGE)
    padded[places] = ids
    for a in range(0, len(ids), BATCH):
        at = places[a : a + BATCH]
        yield ids[a : a + BATCH], np.stack([padded.take(at + k) for k in range(-SIDE, SIDE + 1) if k]).T


def windows(ids: np.ndarray) -> np.ndarray:
    """The ids on both sides of every place of one document, one row each."""
    return np.concatenate([np.empty((0, 2 * SIDE), np.int64), *(seen for _, seen in stretches(ids, np.array([len(ids)])))])


class Network:
    """Embeddings of the window, one hidden layer, a softmax over the tokens."""

    SHAPES = ((2 * SIDE * (EDGE + 1), WIDTH), (WIDTH,), (WIDTH, EDGE), (EDGE,))

    def __init__(self, flat: np.ndarray | None = None):
        if flat is None:
            rng = np.random.default_rng(3)
            flat = np.concatenate([rng.normal(0, 0.1, int(np.prod(s))) for s in self.SHAPES])
        self.flat = flat.astype(np.float32).copy()
        ends = np.cumsum([0, *(int(np.prod(s)) for s in self.SHAPES)])
        self.e, self.b, self.w, self.c = (self.flat[a:z].reshape(s) for a, z, s in zip(ends, ends[1:], self.SHAPES, strict=False))
        self.out = self.flat[ends[2] :].reshape(WIDTH + 1, EDGE)  # w and below it c, the weights of a constant
        self.slot = np.arange(2 * SIDE, dtype=np.int32) * (EDGE + 1)
        self.inside, self.outputs = np.ones((BLOCK, WIDTH + 1), np.float32), np.empty((BLOCK, EDGE), np.float32)
        self.changed()

    def changed(self) -> None:
        """To be called when parameters have changed."""
        self.tables = self.e.reshape(2 * SIDE, EDGE + 1, WIDTH).copy()
        self.tables[0] += self.b
        self.bounded = np.abs(self.w).sum(0).max() + np.abs(self.c).max() <= 75  # no output can be larger than this; up to there neither exp nor its products leave the range

    def forward(self, seen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The hidden layer and the outputs; outputs of up to BLOCK places hold until the next call."""
        n = len(seen)
        inside, z = (self.inside[:n], self.outputs[:n]) if n <= BLOCK else (np.ones((n, WIDTH + 1), np.float32), None)
        h = self.tables[0].take(seen[:, 0], 0)
        for k in range(1, 2 * SIDE):
            h += self.tables[k].take(seen[:, k], 0)
        inside[:, :WIDTH] = np.tanh(h, out=h)
        z = np.matmul(inside, self.out, out=z)
        if not self.bounded:
            z -= z.max(1, keepdims=True)
        return h, z

    def log_probabilities(self, ids: np.ndarray, seen: np.ndarray | None = None) -> np.ndarray:
        """Of every token given both its sides; ``seen`` are its windows, by default those of one document."""
        out, seen = np.empty(len(ids), np.float64), windows(ids) if seen is None else seen
        for a in range(0, len(ids), BLOCK):
            _, z = self.forward(seen[a : a + BLOCK])
            picked = z[ROWS[: len(z)], ids[a : a + BLOCK]].astype(np.float64)
            out[a : a + BLOCK] = picked - np.log(np.exp(z, out=z) @ ONES)
        return out

    def step(self, ids: np.ndarray, seen: np.ndarray, rate: float) -> None:
        """One gradient step; the gradient is summed over blocks that stay in a core's cache."""
        scale, n = np.float32(rate / math.sqrt(len(ids))), len(ids)
        w, c, back = np.zeros_like(self.w), np.zeros_like(self.c), np.empty((n, WIDTH), np.float32)
        turned = np.ascontiguousarray(self.w.T)
        for a in range(0, n, BLOCK):
            h, z = self.forward(seen[a : a + BLOCK])
            total = np.exp(z, out=z) @ ONES
            z[ROWS[: len(z)], ids[a : a + BLOCK]] -= total
            shares = scale / total  # applied to the narrow hidden layer instead of all outputs
            held = h * shares[:, None]
            w += held.T @ z
            c += shares @ z
            np.multiply(z @ turned, shares[:, None] - h * held, out=back[a : a + BLOCK])
        self.w -= w
        self.c -= c
        self.b -= back.sum(0)
        for k in range(2 * SIDE):
            at = seen[:, k].astype(np.int16)  # small enough for a radix sort
            order = np.argsort(at, kind="stable")
            at = at.take(order)
            firsts = np.flatnonzero(np.diff(at, prepend=np.int16(-1)))
            self.e[at[firsts] + self.slot[k]] -= np.add.reduceat(back.take(order, 0), firsts)
        self.changed()


def word_counts(docs: DataFrame) -> DataFrame:
    """``(word, n)`` for every word of the corpus. Tasks count their own words before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out() -> pa.RecordBatch:
            counts = pa.chunked_array(held, pa.string()).value_counts()
            return pa.RecordBatch.from_arrays([counts.field(0), counts.field(1)], names=["word", "n"])

        held: list[pa.Array] = []
        for _, words, _ in groups(batches):
            held.append(words)
            if sum(map(len, held)) > HELD or sum(w.nbytes for w in held) > HELD_BYTES:
                yield out()
                held = []
        if held:
            yield out()

    return written(docs.mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")))


def frequent(counts: DataFrame) -> list[str]:
    """The WORDS most frequent words; ties by word."""
    return [r.word for r in counts.orderBy(F.desc("n"), "word").limit(WORDS).collect()]


def vocabulary(docs: DataFrame) -> list[str]:
    return frequent(word_counts(docs))


def average(docs: DataFrame, words: list[str], start: np.ndarray, rate: float) -> np.ndarray:
    """One pass over all documents from ``start``; the token-weighted mean of the tasks' parameters, the same for the same tasks."""
    shared = docs.sparkSession.sparkContext.broadcast((words, start))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, start = shared.value
        vocabulary, net, seen = pa.array(words, pa.string()), Network(start), 0
        for _, found, lengths in groups(batches):
            for ids, around in stretches(classes(found, vocabulary), lengths):
                net.step(ids, around, rate)
            seen += len(found)
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(net.flat), dtype=np.int32)), pa.array(net.flat.astype(np.float64) * seen), pa.array(np.full(len(net.flat), seen, np.int64))], names=["at", "value", "n"])

    sums = docs.mapInArrow(run, "at int, value double, n long").groupBy("at").agg((F.sum(F.col("value").cast("decimal(38,12)")).cast("double") / F.sum("n")).alias("value"))  # decimals: the order of tasks does not matter
    got = sums.toPandas()  # one row per parameter
    out = start.copy()
    out[got["at"].to_numpy()] = got["value"].to_numpy()
    return out


def train(docs: DataFrame, rounds: int = 1, rate: float = 0.08, id_col: str = "doc_id", text_col: str = "text") -> tuple[list[str], Network, DataFrame]:
    t = id_text(docs, id_col, text_col)
    counts = word_counts(t)
    words = frequent(counts)
    flat = Network().flat
    for _ in range(rounds):
        flat = average(t, words, flat, rate)
    return words, Network(flat), counts


def scores(docs: DataFrame, words: list[str], net: Network, counts: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, log_probability, mean_log_probability`` per input row.

    ``counts`` are those of the corpus (by default of ``docs``). Within a shape of N
    places and V words, a word with n of them has (n + ADDED) / (N + ADDED * (V + 1)),
    and one not counted ADDED / (N + ADDED * (V + 1)).
    Empty and null texts have no tokens, sum 0 and mean null; null ids stay null;
    repeated rows each return a row.
    """
    t = id_text(docs, id_col, text_col)
    counts = word_counts(t) if counts is None else counts
    shared = docs.sparkSession.sparkContext.broadcast((words, net.flat))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """One row for each document (word null, ``at`` its number) and one for each rarer word of a chunk (``at`` the numbers of its places' documents)."""
        words, flat = shared.value
        vocabulary, net = pa.array(words, pa.string()), Network(flat)
        rare: list[pa.Array] = []
        of: list[np.ndarray] = []
        first = size = volume = 0
        chunk = uuid.uuid4().int >> 65

        def listed() -> pa.RecordBatch:
            coded = pa.concat_arrays(rare).dictionary_encode()
            number, names = coded.indices.to_numpy(), coded.dictionary
            pairs = np.sort(number.astype(np.int64) << 32 | np.concatenate(of))
            ends, n = np.cumsum(np.bincount(number, minlength=len(names))), len(names)
            at = pa.ListArray.from_arrays(pa.array(np.append(0, ends).astype(np.int32)), pa.array((pairs & 0xFFFFFFFF).astype(np.int32)))
            return pa.RecordBatch.from_arrays([pa.array(np.full(n, chunk)), names, at, pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.float64())], names=PARTS)

        for doc_ids, found, lengths in groups(batches):
            n, ids = len(doc_ids), classes(found, vocabulary)
            doc = np.repeat(np.arange(n), lengths)
            values = np.concatenate([np.empty(0), *(net.log_probabilities(i, seen) for i, seen in stretches(ids, lengths))])
            at = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32)), pa.array(np.arange(first, first + n, dtype=np.int32)))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, chunk)), pa.nulls(n, pa.string()), at, doc_ids, pa.array(lengths, pa.int64()), pa.array(np.bincount(doc, values, n), pa.float64())], names=PARTS)
            keep = ids >= WORDS
            rare.append(found.filter(pa.array(keep)))
            of.append((doc[keep] + first).astype(np.int32))
            first, size, volume = first + n, size + len(found), volume + rare[-1].nbytes
            if size > 3 * HELD or volume > HELD_BYTES:
                yield listed()
                rare, of, size, volume = [], [], 0, 0
        if rare:
            yield listed()

    parts = written(t.mapInArrow(run, "chunk long, word string, at array<int>, doc_id long, n_tokens long, value double"))
    kinds = counts.where(~F.col("word").isin(words)) if words else counts
    held = {r.shape: (r.n, r.v) for r in kinds.groupBy(F.expr(shape_sql()).alias("shape")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect()}  # SHAPES rows
    below = [math.log(n + ADDED * (v + 1)) for n, v in (held.get(WORDS + k, (0, 0)) for k in range(SHAPES))]
    known = kinds.select(F.col("word").alias("w"), F.log(F.col("n") + F.lit(ADDED)).alias("above"))
    term = F.coalesce("above", F.lit(math.log(ADDED))) - F.element_at(F.array(*map(F.lit, below)), F.expr(f"{shape_sql()} - {WORDS - 1}"))
    rare = parts.where("word IS NOT NULL").join(known, F.col("word") == F.col("w"), "left").select("chunk", "at", "doc_id", "n_tokens", term.alias("value"))
    dealt = rare.unionByName(parts.where("word IS NULL").select("chunk", "at", "doc_id", "n_tokens", "value")).repartition("chunk")

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Adds the terms of a chunk's words to its documents; what is held is a sum and a row for each document of the partition."""
        sums: dict[int, np.ndarray] = {}
        rows: list[tuple[int, np.ndarray, pa.RecordBatch]] = []
        for b in batches:
            chunks, at = np.asarray(b.column(0)), b.column(1)
            of = np.repeat(np.arange(len(b)), np.asarray(pa.compute.list_value_length(at)))
            docs, values = np.asarray(at.flatten()), np.asarray(b.column(4))[of]
            for c in np.unique(chunks).tolist():
                here = chunks[of] == c
                got = np.bincount(docs[here], values[here])
                old = sums.get(c, got[:0])
                if len(old) < len(got):
                    old, got = got, old
                old[: len(got)] += got
                sums[c] = old
                whole = b.filter(pa.compute.and_(pa.array(chunks == c), pa.compute.is_valid(b.column(3))))
                if len(whole):
                    rows.append((c, np.asarray(whole.column(1).flatten()), whole.select([2, 3])))
        for c, number, whole in rows:
            yield pa.RecordBatch.from_arrays([*whole.columns, pa.array(sums[c][number])], names=["doc_id", "n_tokens", "log_probability"])

    out = dealt.mapInArrow(add, "doc_id long, n_tokens long, log_probability double")
    return out.withColumn("mean_log_probability", F.expr("CASE WHEN n_tokens > 0 THEN log_probability / n_tokens END"))


def pseudo_likelihood(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Trains on all documents and scores them."""
    return scores(docs, *train(docs, id_col=id_col, text_col=text_col), id_col=id_col, text_col=text_col)
