"""Repeated byte strings by merging Burrows-Wheeler transforms.

A string of LENGTH bytes that starts in two places has one anchor in common: the
least hash of the ANCHOR-grams inside it, chosen alike wherever it stands. So only
the surroundings of anchors that occur again can hold repeats, and all places
of one repeat meet at one anchor. Surroundings that are equal as a whole are one
class (its places are repeats throughout); of each class one text is kept.

A string around an anchor reaches 0 to LENGTH - ANCHOR bytes to its left. All strings of a
range of reaches have a core in common, so two places share one of them only if their
cores are equal. Places meet by the cores of the two halves of the reaches, and then
of smaller ranges: a place whose core no other place has holds no repeat there, and
places that agree on all a range can cover are repeats throughout. What is left are
places that agree on a core and differ beside it.

In their texts the core becomes one symbol, so that a string of LENGTH bytes is one of
RANGE symbols. The texts are cut into shards. Each shard gets its own transform; the
transforms are merged by refining the interleave of their rows, one wide symbol in
each step, without sorting the suffixes of the union. A step also splits the groups of rows
with a common prefix, so at the end the groups of two or more places are the repeats.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, release, written

LENGTH, ANCHOR = 200, 64
SPAN = LENGTH - ANCHOR + 1  # anchors inside one string
ODD = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)  # bases of the two hashes
SIDES = ((0, SPAN // 2 - 1), (SPAN // 2, SPAN - 1))  # halves of the reaches to the left of an anchor
RANGE = 16  # reaches in a smaller range
BUCKET, SHARDS = 1 << 17, 3  # symbols merged at once, small enough for a core's cache; transforms they are cut into


class Powers:
    """Powers of an odd base and of its inverse modulo 2^64, as far as asked for."""

    def __init__(self, base: int):
        self.base, self.inverse = np.uint64(base), np.uint64(pow(base, -1, 1 << 64))
        self.up, self.down = np.ones(1, np.uint64), np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            size = max(n, 2 * len(self.up), 1 << 16)
            self.up, self.down = (np.cumprod(np.concatenate([[np.uint64(1)], np.full(size, b, np.uint64)])) for b in (self.base, self.inverse))
        return self.up, self.down


POWERS = [Powers(b) for b in ODD]


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


def prefix(data: np.ndarray, which: int) -> np.ndarray:
    up, _ = POWERS[which].to(len(data) + 1)
    return np.concatenate([[np.uint64(0)], np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)])])


def anchors(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of all texts together: index of the text, place, hash of the anchor there, hash of its surroundings.

    The least hash of every window is a sliding minimum from minima within
    blocks; the place is in the low bits, so of equal hashes the first one counts.
    """
    data = np.frombuffer(b"".join(texts), np.uint8)
    sizes = np.array([len(t) for t in texts], np.int64)
    n, ends = len(data), np.cumsum(sizes)
    if n < LENGTH:
        return np.empty(0, np.int64), np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int64)
    sums = prefix(data, 0)
    grams = mixed((sums[ANCHOR:] - sums[:-ANCHOR]) * POWERS[0].down[: n - ANCHOR + 1])
    bits = np.uint64(max(1, int(n).bit_length()))
    low = (np.uint64(1) << bits) - np.uint64(1)
    rows = -(-len(grams) // SPAN)
    keyed = np.full(rows * SPAN, np.iinfo(np.uint64).max, np.uint64)
    keyed[: len(grams)] = (grams & ~low) | np.arange(len(grams), dtype=np.uint64)
    keyed = keyed.reshape(rows, SPAN)
    before = np.minimum.accumulate(keyed, axis=1).ravel()
    after = np.minimum.accumulate(keyed[:, ::-1], axis=1)[:, ::-1].ravel()
    windows = n - LENGTH + 1
    least = (np.minimum(after[:windows], before[SPAN - 1 : SPAN - 1 + windows]) & low).astype(np.int64)
    whole = np.repeat(ends - LENGTH, sizes)[:windows] >= np.arange(windows)  # windows that end inside their text
    least = least[whole]
    at = least[np.flatnonzero(np.diff(least, prepend=-1))]
    text = np.searchsorted(ends, at, "right")
    start = (ends - sizes)[text]
    lo, hi = np.maximum(at - (LENGTH - ANCHOR), start), np.minimum(at + LENGTH, ends[text])
    other = prefix(data, 1)
    around = mixed((other[hi] - other[lo]) * POWERS[1].down[lo] + (at - lo).astype(np.uint64) * np.uint64(ODD[0]) + (hi - at).astype(np.uint64))
    return text, (at - start).astype(np.int32), grams[at].view(np.int64), around.view(np.int64)


WIDE = 4  # places in a wide symbol of the transforms: every step refines by so many


def wide_symbols(parts: list[np.ndarray]) -> list[np.ndarray]:
    """At every place of each cyclic text the rank of the WIDE symbols that start there, ranked over all texts."""
    ends = np.cumsum([len(t) for t in parts])[:-1]
    step = 1
    while step < WIDE:
        top = max(int(t.max()) for t in parts) + 1
        known, ranks = np.unique(np.concatenate([t * top + np.roll(t, -step) for t in parts]), return_inverse=True)
        parts, step = np.split(ranks.astype(np.int64), ends), 2 * step
    return [t.astype(np.uint16 if len(known) <= 1 << 16 else np.int32) for t in parts]


def transform(text: np.ndarray, stride: int = 1, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """Order of the rotations of a cyclic text by at least ``length`` places, and the symbol before each.

    A symbol stands for ``stride`` places, so the one before a rotation starts ``stride`` earlier.
    """
    rank, step = text.astype(np.int64), stride
    while step < length:
        pair = rank * (int(rank.max()) + 1) + np.roll(rank, -step)
        order = np.argsort(pair)
        ranked = pair[order]
        fresh = np.zeros(len(pair), np.int64)
        np.cumsum(ranked[1:] != ranked[:-1], out=fresh[1:])
        rank[order] = fresh
        step *= 2
        if fresh[-1] + 1 == len(rank):
            break
    order = np.argsort(rank)
    return order, text[order - stride]


def merge(transforms: list[np.ndarray], steps: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """Interleave of the rows of several transforms, and where a row differs from the one above within ``steps`` symbols.

    Row i of the result is the next unused row of transform ``interleave[i]``.
    """
    ends = np.cumsum([0, *map(len, transforms)])
    source = np.repeat(np.arange(len(transforms), dtype=np.uint8), np.diff(ends))
    group = np.zeros(len(source), np.int32)
    at = np.empty(len(source), transforms[0].dtype)
    first = np.ones(len(source), bool)
    for _ in range(steps):
        for k, symbols in enumerate(transforms):
            at[source == k] = symbols
        order = np.argsort(at, kind="stable")
        before, above = at[order], group[order]
        np.not_equal(before[1:], before[:-1], out=first[1:])
        first[1:] |= above[1:] != above[:-1]
        source = source[order]
        group = np.cumsum(first, dtype=np.int32)
        if group[-1] == len(group):
            break
    return source, first


def repeated(flat: np.ndarray, sizes: np.ndarray, doc: np.ndarray, start: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Text and offset of the strings of ``length`` symbols that start in two places or more.

    ``flat`` holds the texts one after the other, each with a 0 at its end; ``sizes`` count it. ``doc`` and
    ``start`` give each text's document and place there; texts of one document may overlap.
    """
    ends = np.cumsum(sizes)
    cut = np.unique(np.append(ends[np.searchsorted(ends, ends[-1] * np.arange(1, SHARDS) // SHARDS)], ends[-1]))
    orders, rows = [], []
    for base, symbols in zip(np.append(0, cut[:-1]), wide_symbols(np.split(flat, cut[:-1])), strict=True):
        order, before = transform(symbols, WIDE, length)
        orders.append(order + base)
        rows.append(before)
    source, first = merge(rows, -(-length // WIDE))
    row = np.empty(len(source), np.int64)
    for k, order in enumerate(orders):
        row[source == k] = order
    text = np.searchsorted(ends, row, "right")
    off = row - (ends - sizes)[text]
    spot = (doc[text] << 40) + start[text] + off
    heads = np.flatnonzero(first)
    apart = np.minimum.reduceat(spot, heads) != np.maximum.reduceat(spot, heads)
    good = np.repeat(apart, np.diff(np.append(heads, len(first)))) & (off + length < sizes[text])
    return text[good], off[good]


def runs(starts: np.ndarray, ends: np.ndarray) -> list[tuple[int, int]]:
    """Union of intervals, sorted."""
    out: list[list[int]] = []
    for a, b in sorted(zip(starts.tolist(), ends.tolist(), strict=True)):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


KEY = ["doc_id", "tag"]
CUTS = "doc_id long, tag long, side byte, at int, left short, core long, bytes binary"


def raw(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "surrogatepass")


def find_anchors(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, len(b), 64):
                part = b.slice(i, 64)
                text, at, gram, around = anchors([raw(t) for t in part.column(2).to_pylist()])
                n = pa.array(text)
                yield pa.RecordBatch.from_arrays([part.column(0).take(n), part.column(1).take(n), pa.array(at), pa.array(gram), pa.array(around)], names=[*KEY, "at", "gram", "around"])

    return docs.mapInArrow(run, "doc_id long, tag long, at int, gram long, around long")


def covered(left: int, right: int, low: int, high: int) -> tuple[int, int] | None:
    """Reaches from ``low`` to ``high`` that strings around an anchor have, with ``left`` bytes before its start and ``right`` from it on."""
    low, high = max(low, LENGTH - right), min(high, left)
    return (low, high) if low <= high else None


def surroundings(asked: DataFrame, docs: DataFrame) -> DataFrame:
    """The bytes around one place of each class that meets another class, a row for each side that strings have."""
    wanted = asked.groupBy(*KEY).agg(F.collect_list("at").alias("cuts"))
    joined = same_document(wanted, docs).select("doc_id", "tag", "text", "cuts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, len(b), 256):
                rows = []
                for doc_id, tag, text, cuts in zip(*(c.to_pylist() for c in b.slice(i, 256).columns), strict=True):
                    data = raw(text)
                    for at in cuts:
                        for side, (low, high) in enumerate(SIDES):
                            if has := covered(at, len(data) - at, low, high):
                                core = xxhash.xxh64_intdigest(data[at - low : at + LENGTH - high], side)
                                rows.append((doc_id, tag, side, at, has[1], core - (1 << 63), data[at - has[1] : at + LENGTH - has[0]]))
                kinds = (pa.int64(), pa.int64(), pa.int8(), pa.int32(), pa.int16(), pa.int64(), pa.binary())
                cols = list(zip(*rows, strict=True)) or [()] * 7
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[*KEY, "side", "at", "left", "core", "bytes"])

    return joined.mapInArrow(run, CUTS)


def same_document(small: DataFrame, docs: DataFrame, how: str = "inner") -> DataFrame:
    """``docs`` with the columns of ``small``, on the id (NULL ids match) and a hash of the text."""
    other = small.withColumnsRenamed({k: f"_{k}" for k in KEY})
    return docs.join(other, F.col("doc_id").eqNullSafe(F.col("_doc_id")) & (F.col("tag") == F.col("_tag")), how)


Place = tuple[int | None, int, int]  # id, tag, where the anchor starts


class Spans(dict):
    """What is repeated around each place: all strings there hold the anchor, so that is one span."""

    def add(self, place: Place, start: int, end: int) -> None:
        old = self.get(place)
        self[place] = (start, end) if old is None else (min(start, old[0]), max(end, old[1]))


class Asked:
    """Texts to merge, as the bytes before and after a core that several texts have."""

    def __init__(self) -> None:
        self.cores, self.size = 0, 0
        self.texts: list[tuple[Place, int, int, int, bytes, bytes]] = []  # place, start, core, its symbols, before, after

    def add(self, core: int, width: int, place: Place, start: int, before: bytes, after: bytes) -> None:
        self.texts.append((place, start, core, width, before, after))
        self.size += len(before) + width + len(after) + 1

    def merge(self, spans: Spans) -> None:
        """Moves what the merged transforms find to ``spans``."""
        if not self.texts:
            return
        docs: dict[tuple, int] = {}
        places, starts, cores, widths, before, after = zip(*self.texts, strict=True)
        doc = np.array([docs.setdefault(p[:2], len(docs)) for p in places])
        flat = np.frombuffer(b"".join([x for b, w, a in zip(before, widths, after, strict=True) for x in (b, bytes(w), a, b"\0")]), np.uint8).astype(np.int64) + 1
        lead, width = np.fromiter(map(len, before), np.int64), np.array(widths)
        sizes = lead + width + np.fromiter(map(len, after), np.int64) + 1
        ends = np.cumsum(sizes)
        flat[ends - 1] = 0
        begin = np.repeat(ends - sizes + lead - (np.cumsum(width) - width), width) + np.arange(width.sum())
        flat[begin] = 257 + np.repeat(np.array(cores), width)
        text, off = repeated(flat, sizes, doc, np.array(starts), RANGE)
        order = np.lexsort((off, text))
        text, off = text[order], off[order]
        heads = np.flatnonzero(np.diff(text, prepend=-1))
        for i, a, z in zip(text[heads].tolist(), off[heads].tolist(), off[np.append(heads[1:], len(text)) - 1].tolist(), strict=True) if len(text) else ():
            spans.add(places[i], starts[i] + a, starts[i] + z + LENGTH)
        self.__init__()


def settle(side: int, texts: dict[tuple[int, bytes], list[Place]], spans: Spans, asked: Asked) -> None:
    """Of the texts that have the core of a side in common: what is known to be repeated goes to ``spans``, what must be merged to ``asked``.

    The key of a text is its reach to the left of the anchor and its bytes.
    """
    first, last = SIDES[side]
    for low in range(first, last + 1, RANGE):
        high = min(low + RANGE - 1, last)
        met: dict[bytes, dict[tuple[int, bytes], list[Place]]] = {}
        for (left, data), places in texts.items():
            if has := covered(left, len(data) - left, low, high):
                whole = has[1], data[left - has[1] : left + LENGTH - has[0]]
                met.setdefault(data[left - low : left + LENGTH - high], {}).setdefault(whole, []).extend(places)
        for core, kinds in met.items():
            for (reach, data), places in kinds.items():
                if len(places) > 1:
                    for p in places:
                        spans.add(p, p[2] - reach, p[2] - reach + len(data))
                if len(kinds) > 1:
                    asked.add(asked.cores, RANGE - (high - low), places[0], places[0][2] - reach, data[: reach - low], data[reach - low + len(core) :])
            asked.cores += len(kinds) > 1


def merged_repeats(cuts: DataFrame) -> DataFrame:
    """``(doc_id, tag, lo, hi)``: repeats among texts that meet at a core; what :func:`settle` leaves is merged bucket by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spans, asked, rest = Spans(), Asked(), None

        def out() -> pa.RecordBatch:
            rows = [(*p[:2], a, z) for p, (a, z) in spans.items()]
            spans.clear()
            cols = list(zip(*rows, strict=True)) or [()] * 4
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)], names=[*KEY, "lo", "hi"])

        def groups() -> Iterator[pa.RecordBatch]:
            """Rows of one core, where there are two or more."""
            nonlocal rest
            for b in batches:
                if rest is not None:
                    b = pa.Table.from_batches([rest, b]).combine_chunks().to_batches()[0]
                core = np.asarray(b.column(5))
                ends = np.append(np.flatnonzero(core[1:] != core[:-1]) + 1, len(core))
                starts = np.append(0, ends[:-1])
                for a, z in zip(starts[:-1].tolist(), ends[:-1].tolist(), strict=True):
                    if z - a > 1:
                        yield b.slice(a, z - a)
                rest = b.slice(int(starts[-1]))
            if rest is not None and len(rest) > 1:
                yield rest

        for g in groups():
            side, texts = g.column(2)[0].as_py(), {}
            for doc_id, tag, at, left, data in zip(*(g.column(k).to_pylist() for k in (0, 1, 3, 4, 6)), strict=True):
                texts.setdefault((left, data), []).append((doc_id, tag, at))
            settle(side, texts, spans, asked)
            if asked.size >= BUCKET or len(spans) >= BUCKET:  # texts of one core stay together
                asked.merge(spans)
                yield out()
        asked.merge(spans)
        yield out()

    ordered = cuts.repartition("core").sortWithinPartitions("core")
    return ordered.mapInArrow(run, "doc_id long, tag long, lo int, hi int")


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept``, one row per input row.

    Every byte of a string of LENGTH bytes that starts at two places or more is
    removed; what remains of a text is ``kept`` (binary). Null texts are empty; null ids are kept
    apart by their texts; repeated rows are two places. An empty table returns no rows.
    """
    t = id_text(docs, id_col, text_col).select("doc_id", F.xxhash64("text").alias("tag"), "text")
    anchors_of = written(find_anchors(t))
    found = anchors_of.where("gram IS NOT NULL AND around IS NOT NULL")  # always so; said here, joins need not add it, and both uses of classes share one exchange
    classes = found.groupBy("gram", "around").agg(F.count(F.lit(1)).alias("n"))
    again = classes.groupBy("gram").agg(F.count("around").alias("kinds"), F.sum("n").alias("total")).where("total > 1")
    shared = classes.join(again.select(F.col("gram").alias("g"), "kinds"), F.col("gram") == F.col("g")).select(F.col("gram").alias("g"), F.col("around").alias("a"), "n", "kinds")
    placed = written(found.join(shared, (F.col("gram") == F.col("g")) & (F.col("around") == F.col("a"))).select(*KEY, "at", "gram", "around", "n", "kinds"), keep_shuffles=False)
    release(anchors_of)
    one = placed.where("kinds > 1").groupBy("gram", "around").agg(F.min(F.struct(*KEY, "at")).alias("p")).select("p.*")
    differing = merged_repeats(surroundings(one, t))
    equal = placed.where("n > 1").select(*KEY, F.greatest(F.col("at") - (LENGTH - ANCHOR), F.lit(0)).alias("lo"), (F.col("at") + LENGTH).alias("hi"))
    found_spans = written(equal.unionByName(differing), keep_shuffles=False)  # the texts shuffled for the merges go before those of the last join come
    release(placed)
    spans = found_spans.groupBy(*KEY).agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    joined = same_document(spans, t, "left").select("doc_id", "text", "spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                rows = []
                for text, spans in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True):
                    data, kept, at, n, gone = raw(text), [], 0, 0, 0
                    if spans:
                        ends = np.array([(s["lo"], min(s["hi"], len(data))) for s in spans])
                        for a, z in runs(ends[:, 0], ends[:, 1]):
                            if z > a:
                                kept.append(data[at:a])
                                at, n, gone = z, n + 1, gone + z - a
                    kept.append(data[at:])
                    rest = b"".join(kept)
                    rows.append((len(data), gone, n, hashlib.sha256(rest).hexdigest(), rest))
                cols = list(zip(*rows, strict=True)) or [()] * 5
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
