"""Stages of the pipeline against brute-force versions, with repeated and null ids, empty tables and clashing columns, and the queries over the small tables."""

from __future__ import annotations

import random
from collections import Counter

import corpus_pipeline
import numpy as np
from partwhole import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from partwhole.llm import decontaminate, pieces, pii, simhash, toxicity
from partwhole.llm.queries import QUERIES

SF = "/root/testdata/sf0.001"
STAGES = dict(corpus_pipeline.STAGES)
CLASHING = ["_kept", "_nth", "_bad", "_text", "token_ids", "fp", "row", "key", "_at", "_hash", "_unnamed", "_size", "best", "found", "k", "y"]


def prose(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join("".join(r.choice(["th", "er", "on", "an", "re", "ti", "sa"]) for _ in range(r.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    """Whole small table, rows that repeat an id with the same and with other texts, rows without an id, and columns with names used inside."""
    base = spark.read.parquet(f"{SF}/documents.parquet")
    item = spark.read.parquet(f"{SF}/benchmark.parquet").first().text
    a, b = prose(1, 60), prose(2, 60)
    odd = [(1_000_001, b), (1_000_005, a), (1_000_005, b), (1_000_007, prose(3, 50)), (1_000_007, prose(4, 50)), (1_000_007, prose(4, 50)), (None, None), (None, ""), (None, prose(5, 40)), (None, prose(5, 40)), (1_000_009, item), (1_000_009, prose(6, 40)), (1_000_010, "write to a@b.org"), (None, item), (1_000_011, "x" * 70_000), (1_000_012, None)]
    more = spark.createDataFrame([(i, t, "en", "x", len(t or "")) for i, t in odd], base.schema)
    return base.unionByName(more).withColumns({c: F.lit(i) for i, c in enumerate(CLASHING)}).cache()


def table(df):
    return Counter(map(tuple, df.collect()))


def test_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near-duplicates", "decontamination", "personal-data", "encoding"] and corpus_pipeline.ORACLE_SQL is None


@pytest.mark.parametrize("name", list(STAGES))
def test_empty_and_columns(spark, docs, name):
    none = STAGES[name](spark, docs.where("false"), SF)
    want = docs.columns if name != "encoding" else [*[c for c in docs.columns if c != "token_ids"], "token_ids"]
    assert none.count() == 0 and none.columns == want


def test_toxicity_stage(spark, docs):
    model = toxicity.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    rows = docs.collect()
    want = Counter(tuple(r) for r, s in zip(rows, model.rate([r.text for r in rows]), strict=True) if s < 0.5)
    assert table(STAGES["toxicity"](spark, docs, SF)) == want and 0 < sum(want.values()) < len(rows)


def kept_by_brute_force(rows: list) -> set[int]:
    """Numbers of the rows that stay: of every component the least (id, hash of the text), one of equal ones."""
    fps = [simhash.fingerprint(r.text) for r in rows]
    root = list(range(len(rows)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(fps):
        for j in range(i):
            if (x ^ fps[j]).bit_count() <= 3:
                root[max(top(i), top(j))] = min(top(i), top(j))
    least = {}
    for i, r in enumerate(rows):
        rank = (r.doc_id is None, r.doc_id or 0, r.h, len(r.text) if r.text is not None else -1)
        least[top(i)] = min(least.get(top(i), (rank, i)), (rank, i))
    return {i for _, i in least.values()}


def test_near_duplicates_stage(spark, docs):
    marked = docs.withColumn("h", F.xxhash64("text"))
    rows = marked.collect()
    want = Counter(tuple(rows[i]) for i in kept_by_brute_force(rows))
    assert table(STAGES["near-duplicates"](spark, marked, SF)) == want
    kept = Counter((r[0], r[1]) for r in want)
    assert kept[1_000_001, prose(2, 60)] == kept[1_000_005, prose(1, 60)] == kept[1_000_007, prose(3, 50)] == kept[1_000_007, prose(4, 50)] == kept[None, prose(5, 40)] == 1
    assert kept[1_000_005, prose(2, 60)] == 0


def distance(item: str, text: str) -> int:
    """Least edit distance of an item to any part of a text, row by row."""
    t = np.array(list(text))
    row = np.zeros(len(t) + 1, int)
    for i, c in enumerate(item, 1):
        best = np.minimum(row[1:] + 1, row[:-1] + (t != c))
        new = np.concatenate([[i], best])
        row = np.minimum.accumulate(new - np.arange(len(new))) + np.arange(len(new))
    return int(row.min())


def test_decontamination_by_brute_force(spark):
    r = random.Random(5)
    items = [(i, prose(50 + i, r.randint(3, 14)).title()) for i in range(12)] + [(3, prose(90, 9)), (None, prose(91, 8)), (20, "..."), (21, None)]

    def edited(t, n):
        for _ in range(n):
            k = r.randrange(len(t))
            t = t[:k] + r.choice(["", "q", "zz"]) + t[k + 1 :]
        return t

    texts = [" ".join([prose(100 + k, r.randint(0, 20)), edited(r.choice(items[:14])[1], r.randint(0, 9)), prose(200 + k, r.randint(0, 20))]) for k in range(150)]
    rows = [(k if k % 7 else None, t) for k, t in enumerate(texts)] + [(4, texts[4]), (200, None), (201, "")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    want, dirty = Counter(), set()
    for n, (d, t) in enumerate(rows):
        for i, text in items:
            if plain := decontaminate.plain(text):
                k = distance(plain, decontaminate.plain(t))
                if k <= int(len(plain) * 0.08):
                    want[d, i, k, len(plain)] += 1
                    dirty.add(n)
    assert 20 < len(dirty) < 140
    clean = Counter(x for n, x in enumerate(rows) if n not in dirty)
    for most in (2 << 20, 100):  # one block, and several
        got = decontaminate.contaminated(frame, bench, most=most).collect()
        assert Counter((x.doc_id, x.item_id, x.distance, x.item_chars) for x in got) == want
        assert table(decontaminate.clean(frame, bench, most=most)) == clean


def test_decontamination_stage(spark, docs):
    items = [decontaminate.plain(x.text) for x in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    rows, got = docs.collect(), table(STAGES["decontamination"](spark, docs, SF))
    found = decontaminate.Matcher(list(enumerate(items)), 0.08)
    assert got == Counter(tuple(x) for x in rows if not found.search(x.text))
    held = Counter(r[0] for r in got)
    assert held[1_000_009] == 1 and not any(i in decontaminate.plain(r[1]) for r in got for i in items if i)


def test_personal_data_stage(spark, docs):
    spans = {(r.text, r.spans) for r in docs.select("text").distinct().withColumn("doc_id", F.xxhash64("text")).join(pii.personal_data(docs.withColumn("doc_id", F.xxhash64("text"))).select("doc_id", "spans").distinct(), "doc_id").collect()}
    want = {}
    for text, listed in spans:
        out, at = "", 0
        for kind, a, b in sorted((x.split(":") for x in listed.split(",") if x), key=lambda x: (int(x[1]), pii.KINDS.index(x[0]))):
            a, b = int(a), int(b)
            if a >= at:
                out += text[at:a] + f"<{kind.upper()}>"
            at = max(at, b)
        want[text] = None if text is None else out + text[at:]
    new = lambda r: tuple(want[r.text] if c == "text" else (None if want[r.text] is None else len(want[r.text])) if c == "n_chars" else r[c] for c in docs.columns)
    assert table(STAGES["personal-data"](spark, docs, SF)) == Counter(map(new, docs.collect()))
    assert "write to <EMAIL>" in want.values()


def test_encoding_stage(spark, docs):
    got = STAGES["encoding"](spark, docs, SF)
    v = pieces.Vocabulary.load(_tokenizer_assets.path("piece_bpe_32k.model"))
    for r in got.collect():
        assert r.token_ids == v.encode(r.text).tolist() and v.decode(np.array(r.token_ids, np.uint32)) == (r.text or "")
    assert got.count() == docs.count()


def test_run(spark):
    out = corpus_pipeline.run(spark, SF)
    assert out.columns == [*spark.read.parquet(f"{SF}/documents.parquet").columns, "token_ids"] and 0 < out.count() < 200


@pytest.mark.parametrize("name", list(QUERIES))
def test_queries(spark, name):
    assert QUERIES[name](spark, SF).count() > 0
