"""Embedding near-duplicates by NN-descent.

Equal vectors become one class first. Random hyperplanes cut each label into
leaves of bounded size, several times over; the best neighbours within the leaves
are the first graph. Rounds of NN-descent then join each vector's neighbours
with their neighbours and keep what is closer. A list holds the ``k`` nearest,
and is enlarged to all links where there are more. A vector is dense if more than CAP links
fill its list from one leaf, or if its leaf cannot be cut to BLOCK vectors: its list is then enlarged to
its whole label, block by block, and kept as a number of links, the links that join it to vectors that are not dense, and
stars that connect what its other links connect, so that no group is written out as pairs. Another bounded
sample each turn is compared with everything to audit recall; leaves are added while
it falls short, and where they do not help, or samples have too few links to tell,
all vectors that are left count as dense. Edges at or over the threshold are the links.
"""

from __future__ import annotations

import logging
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import empty, release, written
from .components import connected_components

EDGE = "u long, v long, cos double"
LOG = logging.getLogger(__name__)
BLOCK = 1024  # vectors compared at once
CAP = 64  # links in the list of a vector from one leaf


def classes(vectors: DataFrame, id_col: str, vec_col: str, label_col: str) -> tuple[DataFrame, DataFrame]:
    """All rows with a hash of label and vector (null if the vector links with nothing), and one row per distinct vector."""
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("vec"), F.col(label_col).cast("string").alias("label"))
    usable = "label IS NOT NULL AND vec IS NOT NULL AND vec_id IS NOT NULL AND size(vec) > 0 AND forall(vec, x -> x IS NOT NULL AND NOT isnan(x) AND abs(x) < double('Infinity')) AND exists(vec, x -> x <> 0)"
    rows = rows.withColumn("key", F.expr(f"CASE WHEN {usable} THEN xxhash64(label, vec) END"))
    held = rows.where("key IS NOT NULL").groupBy("key", "label", "vec").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("copies"))
    return rows, held


def unit(vec: pa.ListArray) -> np.ndarray:
    x = np.asarray(vec.flatten()).reshape(len(vec), -1)
    x = x / np.abs(x).max(1, keepdims=True)  # first, so that squares neither overflow nor vanish
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def leaf_edges(held: DataFrame, threshold: float, k: int, floor: float, trees: range, leaf: int) -> DataFrame:
    """Edges ``(u, v, cos)`` with u < v from the leaves of the given trees: the k best and all links; dense vectors have a row with u = v.

    Of a vector with more than CAP links in a leaf the best CAP are there.
    """
    sizes = held.groupBy("label", F.size("vec").alias("dim")).count()
    bits = F.least(F.lit(40), F.greatest(F.lit(0), F.ceil(F.log2(F.col("count") / leaf)))).cast("int")
    sized = held.select("rep", "label", "vec", F.size("vec").alias("dim")).join(sizes.select("label", "dim", bits.alias("bits")), ["label", "dim"])
    first, last = trees.start, trees.stop

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planes: dict[tuple[int, int], np.ndarray] = {}
        for b in batches:
            dims = np.asarray(b.column(4))
            for dim in np.unique(dims):
                part = b.filter(pa.array(dims == dim))
                x, bits = unit(part.column(2)), np.asarray(part.column(3))
                for t in range(first, last):
                    if (t, dim) not in planes:
                        planes[t, dim] = np.random.default_rng([t, dim]).standard_normal((dim, 40))
                    code = ((x @ planes[t, dim]) > 0).astype(np.int64) @ (1 << np.arange(40, dtype=np.int64)) & ((1 << bits.astype(np.int64)) - 1)
                    yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(4), pa.array(np.full(len(part), t, np.int32)), pa.array(code)], names=["rep", "label", "dim", "tree", "code"])

    where = ["label", "dim", "tree", "code"]
    codes = written(sized.select("rep", "label", "vec", "bits", "dim").mapInArrow(cut, "rep long, label string, dim int, tree int, code long"))
    counted = codes.join(codes.groupBy(*where).agg(F.count(F.lit(1)).alias("n")), where)
    over = counted.where(F.col("n") > BLOCK).select(F.col("rep").alias("u"), F.col("rep").alias("v"), F.lit(2.0).alias("cos"))
    vec = held.select(F.col("rep").alias("r"), "vec")
    meet = counted.where(F.col("n").between(2, BLOCK)).join(vec, F.col("rep") == F.col("r"))
    grouped = meet.select(F.xxhash64(*where).alias("leaf"), "label", "dim", "rep", "vec").repartition("leaf").sortWithinPartitions("leaf", "label", "dim")

    def compared(rep: np.ndarray, x: np.ndarray) -> pa.RecordBatch:
        us, vs, cs = [], [], []
        for a in range(0, len(rep), 512):  # a leaf is bounded; its products are taken in strips all the same
            cos = x[a : a + 512] @ x.T
            cos[np.arange(len(cos)), a + np.arange(len(cos))] = -2
            least = np.full(len(cos), floor)
            if len(rep) > k:
                least = np.maximum(np.partition(cos, -k, axis=1)[:, -k], floor)
            full = (cos >= threshold).sum(1) > CAP
            least = np.minimum(least, threshold)
            if full.any():
                least[full] = np.partition(cos[full], -CAP, axis=1)[:, -CAP]
            i, j = np.nonzero(cos >= least[:, None])
            dense = rep[a : a + 512][full]
            us += [rep[a + i], dense]
            vs += [rep[j], dense]
            cs += [cos[i, j], np.full(len(dense), 2.0)]
        u, v = np.concatenate(us), np.concatenate(vs)
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v)), pa.array(np.concatenate(cs))], names=["u", "v", "cos"])

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in groups(batches, 3):
            yield compared(np.asarray(t.column(3)), unit(t.column(4).chunk(0)))

    return grouped.mapInArrow(join, EDGE).unionByName(over).groupBy("u", "v").agg(F.max("cos").alias("cos"))


def groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Sorted rows as one table for each value of the first ``keys`` columns."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not len(b):
            continue
        fresh = np.zeros(len(b), bool)
        for c in b.columns[:keys]:
            fresh[1:] |= np.asarray(pa.compute.not_equal(c[1:], c[:-1]))
        cuts = [0, *np.flatnonzero(fresh).tolist(), len(b)]
        for start, end in zip(cuts, cuts[1:], strict=False):
            piece = b.slice(start, end - start)
            if held and any(held[-1].column(k)[0] != piece.column(k)[0] for k in range(keys)):
                yield pa.Table.from_batches(held).combine_chunks()
                held = []
            held.append(piece)
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def stars(link: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges that connect the same vectors as ``link``: from the least of each component to its other members."""
    rows, cols = link.any(1), link.any(0)
    link, left, right = link[rows][:, cols], left[rows], right[cols]
    if not len(left):
        return left, right
    far, of_left, of_right = np.iinfo(np.int64).max, left, right
    while True:
        to_right = np.minimum(of_right, np.where(link, of_left[:, None], far).min(0))
        to_left = np.minimum(of_left, np.where(link, to_right, far).min(1))
        if (to_left == of_left).all() and (to_right == of_right).all():
            break
        of_left, of_right = to_left, to_right
    root, member = np.concatenate([of_left, of_right]), np.concatenate([left, right])
    return root[root != member], member[root != member]


def in_full(held: DataFrame, dense: DataFrame, threshold: float) -> DataFrame:
    """``(a, b, cos, n)`` from comparing the dense vectors (``rep``) with their whole label, block by block.

    Rows with ``n`` are parts of the number of links of a = b, copies included; rows with ``cos`` are
    links of a dense vector with one that is not; the others connect dense vectors.
    """
    marked = held.join(dense.select(F.col("rep").alias("d")), F.col("rep") == F.col("d"), "left").select("rep", "label", "vec", "copies", F.size("vec").alias("dim"), F.col("d").isNotNull().alias("dense"))
    sizes = marked.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("dense").cast("long")).alias("m")).where("m > 0")
    salts = sizes.select("label", "dim", *[F.ceil(F.col(c) / BLOCK).cast("int").alias(s) for c, s in (("n", "others"), ("m", "owns"))])
    rows = marked.join(salts, ["label", "dim"])
    own = rows.where("dense").withColumn("x", F.expr("pmod(xxhash64(rep, 1), owns)")).withColumn("y", F.explode(F.expr("sequence(0L, others - 1L)"))).withColumn("own", F.lit(True))
    other = rows.withColumn("y", F.expr("pmod(xxhash64(rep, 2), others)")).withColumn("x", F.explode(F.expr("sequence(0L, owns - 1L)"))).withColumn("own", F.lit(False))
    met = own.unionByName(other).select(F.xxhash64("label", "dim", "x", "y").alias("block"), "label", "dim", "x", "y", "own", "rep", "vec", "copies", "dense")
    kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows(a: np.ndarray, b: np.ndarray, cos: np.ndarray | None = None, n: np.ndarray | None = None) -> pa.RecordBatch:
            cols = (np.minimum(a, b), np.maximum(a, b), cos, n)
            return pa.RecordBatch.from_arrays([pa.nulls(len(a), k) if c is None else pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["a", "b", "cos", "n"])

        for t in groups(batches, 5):
            mine = np.asarray(t.column(5))
            rep, x, copies, dense = np.asarray(t.column(6)), unit(t.column(7).chunk(0)), np.asarray(t.column(8)), np.asarray(t.column(9))
            left, right = np.flatnonzero(mine), np.flatnonzero(~mine)
            for a in range(0, len(left), BLOCK):  # blocks come out somewhat over BLOCK
                here = left[a : a + BLOCK]
                cos = x[here] @ x[right].T
                link = (cos >= threshold) & (rep[here][:, None] != rep[right])
                yield rows(rep[here], rep[here], n=link @ copies[right])
                i, j = np.nonzero(link & ~dense[right])
                yield rows(rep[here[i]], rep[right[j]], cos=cos[i, j])
                yield rows(*stars(link[:, dense[right]], rep[here], rep[right][dense[right]]))

    return met.repartition("block").sortWithinPartitions("block", "label", "dim", "x", "y").mapInArrow(run, "a long, b long, cos double, n long")


def cosines(pairs: DataFrame, held: DataFrame, at_least: float) -> DataFrame:
    """``(u, v, cos)`` of candidate pairs at or over ``at_least``."""
    vec = held.select(F.col("rep").alias("r"), "vec")
    left = pairs.join(vec, F.col("u") == F.col("r")).select("u", "v", F.col("vec").alias("a"))
    both = left.join(vec, F.col("v") == F.col("r")).select("u", "v", "a", F.col("vec").alias("b")).where(F.size("a") == F.size("b"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dims = np.asarray(pa.compute.list_value_length(b.column(2)))
            for dim in np.unique(dims):
                p = b.filter(pa.array(dims == dim))
                cos = np.einsum("ij,ij->i", unit(p.column(2)), unit(p.column(3)))
                yield pa.RecordBatch.from_arrays([p.column(0), p.column(1), pa.array(cos)], names=["u", "v", "cos"]).filter(pa.array(cos >= at_least))

    return both.mapInArrow(run, EDGE)


def descend(edges: DataFrame, held: DataFrame, threshold: float, k: int, floor: float, rounds: int, fresh: DataFrame | None = None) -> DataFrame:
    """NN-descent: rounds until none finds a new edge, ``rounds`` at the most; ``fresh`` are the edges not yet joined, all by default.

    A vector meets the lists of its ``k`` nearest, and of those it is among the ``k``
    nearest of. The lists met hold all links, so the work grows with the links, not
    with the square of a list.
    """
    fresh = edges if fresh is None else fresh
    for _ in range(rounds):
        marked = edges.join(fresh.select("u", "v", F.lit(True).alias("new")), ["u", "v"], "left").select("u", "v", "cos", F.coalesce("new", F.lit(False)).alias("new"))
        ends = marked.unionByName(marked.select(F.col("v").alias("u"), F.col("u").alias("v"), "cos", "new"))
        nth = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("cos"), "v"))
        lists = written(ends.withColumn("nth", nth).where((F.col("nth") <= k) | (F.col("cos") >= threshold)))
        best = lists.where(F.col("nth") <= k)
        best = best.select(F.col("u").alias("from"), F.col("v").alias("mid"), "new").unionByName(best.select(F.col("v").alias("from"), F.col("u").alias("mid"), "new")).distinct()
        far = lists.select(F.col("u").alias("mid"), F.col("v").alias("end"), F.col("new").alias("late"))
        paths = best.join(far, "mid").where((F.col("new") | F.col("late")) & (F.col("from") != F.col("end")))
        pairs = paths.select(F.least("from", "end").alias("u"), F.greatest("from", "end").alias("v")).distinct().join(edges.select("u", "v"), ["u", "v"], "left_anti")
        found = written(cosines(pairs, held, floor))
        release(lists)
        if empty(found.where(F.col("cos") >= threshold)):
            release(found)
            break
        edges, fresh = written(edges.unionByName(found)), found
    return edges


def audit(held: DataFrame, edges: DataFrame, threshold: float, turn: int, sample: int = 1000, most: int = 16000, evidence: int = 100, block: int = 4096) -> tuple[float | None, DataFrame]:
    """Share of the true links of a sample of classes that ``edges`` holds, and those links.

    Every ``turn`` draws other classes. The share is the lesser of that of all links
    and the mean over classes that have links. A sample with less than ``evidence``
    links is drawn again four times as large; the share is None if ``most`` classes,
    still not all, have too few.
    """
    spark, total = held.sparkSession, held.count()
    while True:
        asked = held.orderBy(F.xxhash64("rep", F.lit(turn)), "rep").limit(sample).select("rep", "label", "vec").toArrow()  # a bounded sample
        true = written(links_of(held, spark.sparkContext.broadcast(asked), threshold, block))
        ends = true.select("asked", F.least("asked", "v").alias("u"), F.greatest("asked", "v").alias("v"), "cos")
        found = ends.join(edges.select("u", "v", F.lit(1).alias("hit")), ["u", "v"], "left").groupBy("asked").agg(F.count(F.lit(1)).alias("n"), F.count("hit").alias("hits"))
        n, hits, mean = found.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("hits"), F.lit(0)), F.avg(F.col("hits") / F.col("n"))).first()
        links = ends.select("u", "v", "cos").distinct()
        if n >= evidence or sample >= total:
            return (min(hits / n, mean) if n else 1.0), links
        if sample >= most:
            return None, links
        sample = min(4 * sample, most)


def links_of(held: DataFrame, shared: Broadcast, threshold: float, block: int) -> DataFrame:
    """``(asked, v, cos)``: every link of the classes in ``shared``, by brute force."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, groups = shared.value.combine_chunks(), {}
        if not len(table):
            return
        labels, sizes = table.column("label").to_pylist(), pa.compute.list_value_length(table.column("vec")).to_pylist()
        for i, key in enumerate(zip(labels, sizes, strict=True)):
            groups.setdefault(key, []).append(i)
        known = {key: (np.asarray(table.column("rep"))[i], unit(table.column("vec").take(pa.array(i)).combine_chunks())) for key, i in groups.items()}
        for b in batches:
            keys = list(zip(b.column(1).to_pylist(), pa.compute.list_value_length(b.column(2)).to_pylist(), strict=True))
            for key in set(keys) & set(known):
                p = b.filter(pa.array([q == key for q in keys]))
                (rep, x), own, y = known[key], np.asarray(p.column(0)), unit(p.column(2))
                for a in range(0, len(rep), block):
                    i, j = np.nonzero((cos := y @ x[a : a + block].T) >= threshold)
                    v, asked, c = own[i], rep[a + j], cos[i, j]
                    ok = asked != v
                    yield pa.RecordBatch.from_arrays([pa.array(asked[ok]), pa.array(v[ok]), pa.array(c[ok])], names=["asked", "v", "cos"])

    return held.select("rep", "label", "vec").mapInArrow(run, "asked long, v long, cos double")


def near_duplicates(vectors: DataFrame, threshold: float = 0.93, k: int = 12, floor: float = 0.8, trees: int = 16, leaf: int = 48, rounds: int = 6, target: float = 0.999, turns: int = 4, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", recalls: list[float | None] | None = None) -> DataFrame:
    """``vec_id, n_links, component_id, kept``, one row per input row.

    The recall of every audit is logged, and appended to ``recalls``; None means that samples had too few
    links to tell, upon which, as where the last turn misses the target, all vectors are compared in full.

    Links join vectors of one label, one length and a cosine of at least
    ``threshold``. A null id, label or vector, a zero vector, and a null or
    non-finite component link with nothing: such a row is its own component.
    Copies link with each other. Repeated ids count as one more vector. An empty table
    returns no rows.
    """
    rows, held = classes(vectors, id_col, vec_col, label_col)
    held = written(held)
    found = written(leaf_edges(held, threshold, k, floor, range(trees), leaf))
    dense = written(found.where("u = v").select(F.col("u").alias("rep")))
    plain, edges = written(outside(held, dense)), written(between(found, dense))
    release(found)
    fresh = audited = None  # what audits find is kept apart, so that none scores the links of another
    for turn in range(1, turns + 1):
        edges = descend(edges, plain, threshold, k, floor, rounds, fresh)
        share, true = audit(plain, edges, threshold, turn)
        LOG.info("audit %d: recall %s", turn, share)
        if recalls is not None:
            recalls.append(share)
        audited = true if audited is None else audited.unionByName(true)
        if share is not None and share >= target:
            break
        if share is None or turn == turns:
            dense, edges = held.select("rep"), edges.limit(0)
            break
        again = written(leaf_edges(plain, threshold, k, floor, range(trees * turn, trees * (turn + 1)), leaf))
        more = written(again.where("u = v").select(F.col("u").alias("rep")))
        if not empty(more):
            dense, plain, edges = written(dense.unionByName(more)), written(outside(plain, more)), written(between(edges, more))
        fresh = written(between(again, more).join(edges.select("u", "v"), ["u", "v"], "left_anti"))
        edges = written(edges.unionByName(fresh))
    whole = written(in_full(held, dense, threshold))
    cross = whole.where("cos IS NOT NULL").select(F.col("a").alias("u"), F.col("b").alias("v"), "cos")
    links = written(edges.where(F.col("cos") >= threshold).unionByName(audited).unionByName(cross).groupBy("u", "v").agg(F.max("cos").alias("cos")))
    both = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    weight = held.select(F.col("rep").alias("v"), "copies")
    sums = both.join(weight, "v").groupBy(F.col("u").alias("rep")).agg(F.sum("copies").alias("some"))
    full = whole.where("n IS NOT NULL").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("whole"))
    roots = connected_components(links.select("u", "v").unionByName(whole.where("cos IS NULL AND a <> b").select(F.col("a").alias("u"), F.col("b").alias("v"))), "u", "v")
    of = held.join(sums, "rep", "left").join(full, "rep", "left").join(roots, F.col("rep") == F.col("node"), "left")
    others = F.coalesce("whole", "some", F.lit(0)) + F.col("copies") - 1
    of = of.select(F.col("key").alias("k"), F.col("label").alias("l"), F.col("vec").alias("x"), others.alias("n"), F.coalesce("root", "rep").alias("c"))
    out = rows.join(of, (F.col("key") == F.col("k")) & (F.col("label") == F.col("l")) & (F.col("vec") == F.col("x")), "left")
    root = F.coalesce("c", "vec_id")
    return out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), root.alias("component_id"), (F.col("vec_id") == root).alias("kept"))


def outside(held: DataFrame, dense: DataFrame) -> DataFrame:
    """Vectors that are not dense."""
    return held.join(dense, "rep", "left_anti")


def between(edges: DataFrame, dense: DataFrame) -> DataFrame:
    """Edges between vectors that are not dense."""
    for end in ("u", "v"):
        edges = edges.join(dense.select(F.col("rep").alias(end)), end, "left_anti")
    return edges.select("u", "v", "cos").where("u <> v")


def oracle(threshold: float = 0.93) -> str:
    """DuckDB SQL for the rows of :func:`near_duplicates`: every pair of a label, then reachability."""
    return f"""WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
        AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
    pairs AS (SELECT a.vec_id AS u, b.vec_id AS w FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id
        WHERE list_dot_product(a.e, b.e) / sqrt(list_dot_product(a.e, a.e)) / sqrt(list_dot_product(b.e, b.e)) >= {threshold}),
    reach(u, w) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT r.u, p.w FROM reach r JOIN pairs p ON r.w = p.u),
    least AS (SELECT u, min(w) AS c FROM reach GROUP BY u),
    degree AS (SELECT u, count(*) AS n FROM pairs GROUP BY u)
    SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, c AS component_id, vec_id = c AS kept
    FROM embeddings LEFT JOIN least ON vec_id = least.u LEFT JOIN degree ON vec_id = degree.u"""
