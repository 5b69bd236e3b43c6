"""SimHash near-duplicates by multi-index hashing.

A 64-bit fingerprint is cut into two halves. Two fingerprints within three bits
agree on one half up to one bit, so each fingerprint looks up the Hamming ball
of radius one around both its halves in a table keyed by half, and every hit is
verified over all 64 bits. Only distinct fingerprints take part: copies meet in
a partial aggregate before anything is shuffled. All joins are merge joins by hint:
Spark's estimate of the probes leaves out that a ball multiplies rows, so it would send
them all to the driver to broadcast them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, written
from .components import connected_components

LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
SEED = 42
BLOCK = 1 << 15


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """Unsigned 64-bit SimHash of the word shingles of one text; 0 without words."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(LOWER).split()  # splits at 0x20 and 0x09-0x0D
    if not words:
        return 0
    if len(words) < shingle:
        grams, n = [words], 1
    else:
        grams, n = zip(*(words[i:] for i in range(shingle)), strict=False), len(words) - shingle + 1
    digest, join = xxhash.xxh64_intdigest, b" ".join
    hashes = np.fromiter((digest(join(g), SEED) for g in grams), np.uint64, n)
    ones = np.zeros(64, np.int64)
    for i in range(0, n, BLOCK):
        part = hashes[i : i + BLOCK]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, id_type: str = "long") -> DataFrame:
    """``(doc_id, fp)``, one row per input row, ``fp`` as a signed long. Null text counts as empty (0)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.array([fingerprint(t, shingle) for t in b.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps)], names=["doc_id", "fp"])

    rows = docs.select(F.col(id_col).cast(id_type).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, f"doc_id {id_type}, fp long")


def hamming_links(fps: DataFrame, radius: int = 3, halves: int = 2) -> DataFrame:
    """``(a, b)`` with a < b for all distinct ``fp`` values within ``radius`` bits, each pair once or twice.

    ``radius`` must be under 4: each of two 32-bit halves is searched with a ball
    of radius ``radius // 2``, at most one bit.
    """
    if not 0 <= radius < 4 or halves != 2:
        raise ValueError("radius 0 to 3 over two halves")
    masks = [0, *((1 << i) for i in range(32))] if radius >= 2 else [0]
    ball = F.explode(F.array(*[F.lit(m).cast("long") for m in masks]))
    low = F.lit(0xFFFFFFFF).cast("long")
    probes = stored = None
    for k, value in enumerate((F.col("fp").bitwiseAND(low), F.shiftrightunsigned("fp", 32))):
        held = fps.select(F.col("fp").alias("a"), (value * 2 + k).alias("slot"))
        asked = fps.select("fp", ball.alias("mask")).select(F.col("fp").alias("b"), (value.bitwiseXOR(F.col("mask")) * 2 + k).alias("slot"))
        stored = held if stored is None else stored.unionByName(held)
        probes = asked if probes is None else probes.unionByName(asked)
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius
    return probes.join(stored.hint("merge"), "slot").where((F.col("a") < F.col("b")) & near).select("a", "b")


def components(per_row: DataFrame, best: Column, radius: int) -> DataFrame:
    """``(fp, best)``: each fingerprint with the least ``best`` of its component."""
    distinct = written(per_row.groupBy("fp").agg(F.min(best).alias("best")))
    roots = connected_components(hamming_links(distinct, radius))
    rooted = distinct.join(roots.hint("merge"), F.col("fp") == F.col("node"), "left").select("fp", "best", F.coalesce("root", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("best").alias("best"))
    return rooted.select("fp", "root").join(least.hint("merge"), "root").select("fp", "best")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 3, shingle: int = 3) -> DataFrame:
    """One row per input row: ``doc_id, fingerprint, component_id``.

    ``component_id`` is the smallest id among all rows reachable over links of
    ``radius`` bits or fewer. Rows without an id keep a fingerprint and take part
    in linking; their component_id is null only if no linked row has an id. Empty
    and null texts share fingerprint zero. Repeated rows each return a row. An
    empty table returns no rows.
    """
    per_row = written(fingerprints(docs, id_col, text_col, shingle))
    of = components(per_row, F.col("doc_id"), radius).select(F.col("fp").alias("key"), F.col("best").alias("component_id"))
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint")
    return per_row.join(of.hint("merge"), F.col("fp") == F.col("key")).select("doc_id", hexed, "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 3, shingle: int = 3) -> DataFrame:
    """One row of each component, with all its columns.

    It is the row with the smallest id, rows without an id coming last; of rows with
    that id the one with the least hash of its text. Rows equal in id and text are
    copies, of which one stays. Rows are told apart by id and text, so one that only shares its
    id with another stays. Empty and null texts are one component. Columns of any name pass.
    """
    spark_id, text = F.col(id_col).cast("long"), F.col(text_col).cast("string")
    keys = {"at": F.coalesce(spark_id, F.lit(0)), "unnamed": spark_id.isNull(), "hash": F.coalesce(F.xxhash64(text), F.lit(0)), "size": F.coalesce(F.length(text), F.lit(-1))}
    named = {k: fresh(f"_{k}", docs) for k in keys}
    per_row = written(fingerprints(docs.select(text.alias("text"), F.struct(*[keys[k].alias(k) for k in ("unnamed", "at", "hash", "size")]).alias("row")), "row", "text", shingle, "struct<unnamed:boolean,at:long,hash:long,size:int>"))
    winners = components(per_row, F.col("doc_id"), radius).select(*[F.col(f"best.{k}").alias(n) for k, n in named.items()]).distinct()
    marked = docs.withColumns({n: keys[k] for k, n in named.items()})
    return marked.join(winners.hint("merge"), list(named.values()), "left_semi").dropDuplicates(list(named.values())).select(*docs.columns)
