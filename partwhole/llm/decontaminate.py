"""Benchmark decontamination by pigeonhole edit matching.

An item with an error budget of k is cut into k + 1 pieces; a passage within k
edits keeps one piece whole, so exact piece hits (one Aho-Corasick pass over a
document) find every such passage. The text around a hit is verified with
Myers' bit-parallel edit distance, the item's bits in one integer.

Texts are compared as lower-case words: everything but letters and digits
counts as one space, so markup or punctuation between words costs nothing.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from functools import reduce

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, written

MARKS = re.compile(r"[^\w\s]+|_+")


def plain(text: str | None) -> str:
    return " ".join(MARKS.sub(" ", (text or "").lower()).split())


def pieces(item: str, budget: int) -> list[tuple[int, str]]:
    """``(offset, piece)`` of budget + 1 pieces of nearly equal length."""
    n = min(budget + 1, max(1, len(item)))
    cuts = [i * len(item) // n for i in range(n + 1)]
    return [(a, item[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)]


def myers(item: str, text: str, budget: int) -> tuple[int, int] | None:
    """Least edit distance of ``item`` to any substring of ``text`` and the first end where it is reached; None over the budget."""
    m = len(item)
    if not m:
        return 0, 0
    masks: dict[str, int] = {}
    for i, c in enumerate(item):
        masks[c] = masks.get(c, 0) | 1 << i
    full, top = (1 << m) - 1, 1 << (m - 1)
    up, down, score, best = full, 0, m, None
    for j, c in enumerate(text):
        eq = masks.get(c, 0)
        x = eq | down
        d0 = ((((eq & up) + up) ^ up) | x) & full
        right = down | (full & ~(d0 | up))
        left = up & d0
        if right & top:
            score += 1
        elif left & top:
            score -= 1
        right, left = (right << 1) & full, (left << 1) & full
        up = left | (full & ~(d0 | right))
        down = right & d0
        if score <= budget and (best is None or score < best[0]):
            best = score, j + 1
    return best


class Matcher:
    """The items of one block of a benchmark, searched together."""

    _ready: tuple[str, Matcher] | None = None

    @classmethod
    def load(cls, name: str, items: list[tuple[int, str]], rate: float) -> Matcher:
        """The matcher of the block ``name``: a worker builds it once and holds one."""
        if cls._ready is None or cls._ready[0] != name:
            cls._ready = name, cls(items, rate)
        return cls._ready[1]

    def __init__(self, items: list[tuple[int, str]], rate: float):
        self.items, found = [], {}
        for item_id, text in items:
            if item := plain(text):
                k = int(len(item) * rate)
                self.items.append((item_id, item, k))
                for off, piece in pieces(item, k):
                    found.setdefault(piece, []).append((len(self.items) - 1, off))
        self.automaton = ahocorasick.Automaton()
        for piece, at in found.items():
            self.automaton.add_word(piece, (len(piece), at))
        if found:
            self.automaton.make_automaton()

    def search(self, text: str | None) -> list[tuple[int, int, int]]:
        """``(number of the item, distance, end)``, one row per item within its budget: its least distance, then its first end."""
        doc = plain(text)
        if not self.items or not doc:
            return []
        spans: dict[int, list[list[int]]] = {}
        for end, (n, at) in self.automaton.iter(doc):
            for k, off in at:
                _, item, budget = self.items[k]
                a = max(0, end + 1 - n - off - budget)
                b = min(len(doc), end + 1 - n - off + len(item) + budget)
                held = spans.setdefault(k, [])
                if held and a <= held[-1][1] and held[-1][0] <= b:  # hits of one passage, or passages that touch
                    held[-1] = [min(a, held[-1][0]), max(b, held[-1][1])]
                else:
                    held.append([a, b])
        out = []
        for k, held in spans.items():
            _, item, budget = self.items[k]
            ends = [(r[0], a + r[1]) for a, b in held if (r := myers(item, doc[a:b], budget))]
            if ends:
                out.append((k, *min(ends)))
        return out


def blocks(benchmark: DataFrame, item_col: str, item_text: str, most: int) -> Iterator[list[tuple[int, str]]]:
    """Items in order of their ids, in blocks of at most ``most`` characters (a longer item stands alone); the driver holds one block."""
    items = benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.coalesce(F.col(item_text).cast("string"), F.lit("")).alias("text"))
    block, size = [], 0
    for r in items.orderBy("item_id", "text").toLocalIterator():
        if block and size + len(r.text) > most:
            yield block
            block, size = [], 0
        block.append((r.item_id, r.text))
        size += len(r.text)
    if block:
        yield block


def contaminated(docs: DataFrame, benchmark: DataFrame, rate: float = 0.08, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", most: int = 2 << 20) -> DataFrame:
    """``doc_id, item_id, distance, item_chars, end``: each benchmark item that a document holds within ``rate`` edits per character.

    Documents without one have no row. Offsets count the plain form of
    :func:`plain`. Null and empty texts hold nothing; items without letters or
    digits are held by nothing; repeated rows of documents or items each give
    their rows; null ids stay null. The benchmark is a stated query set: it is
    sent to the executors in blocks of at most ``most`` characters, so that the automaton of one
    fits a worker. Each block is one pass over the documents; where there are several,
    each pass is written before the next block is read.
    """
    t = id_text(docs, id_col, text_col)
    schema, done, held = "doc_id long, item_id long, distance int, item_chars int, end int", [], None
    for block in blocks(benchmark, item_col, item_text, most):
        if held is not None:
            done.append(written(t.mapInArrow(_search(held, rate), schema)))
            held.destroy()
        held = docs.sparkSession.sparkContext.broadcast(block)
    if held is None:
        return docs.sparkSession.createDataFrame([], schema)
    last = t.mapInArrow(_search(held, rate), schema)
    return reduce(DataFrame.unionByName, done, written(last) if done else last)


def _search(held, rate: float):
    name = uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher.load(name, held.value, rate)
        for b in batches:
            rows = [(d, matcher.items[k][0], n, len(matcher.items[k][1]), e) for d, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for k, n, e in matcher.search(text)]
            cols = list(zip(*rows, strict=True)) or [()] * 5
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["doc_id", "item_id", "distance", "item_chars", "end"])

    return run


def _without(held, rate: float, at: int):
    name = uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher.load(name, held.value, rate)
        for b in batches:
            yield b.filter(pa.array([not matcher.search(text) for text in b.column(at).to_pylist()], pa.bool_()))

    return run


def clean(docs: DataFrame, benchmark: DataFrame, rate: float = 0.08, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", most: int = 2 << 20) -> DataFrame:
    """``docs`` without the rows whose text holds a benchmark item, with all their columns.

    Each row is judged by its own text, where it is: ids do not matter, and nothing
    is shuffled. Null and empty texts stay. Blocks as in :func:`contaminated`.
    """
    docs = docs.withColumn(text_col, F.col(text_col).cast("string"))
    at, held = docs.columns.index(text_col), None
    for block in blocks(benchmark, item_col, item_text, most):
        if held is not None:
            docs = written(docs.mapInArrow(_without(held, rate, at), docs.schema))
            held.destroy()
        held = docs.sparkSession.sparkContext.broadcast(block)
    return docs if held is None else docs.mapInArrow(_without(held, rate, at), docs.schema)
